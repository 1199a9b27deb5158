"""Column expressions of the probability model."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def noisy_or(p: Column | str) -> Column:
    """Aggregate: probability that at least one of independent events happens."""
    p = F.col(p) if isinstance(p, str) else p
    return 1 - F.product(1 - p)


def product_of(values: Column) -> Column:
    """Product of an array of doubles."""
    return F.aggregate(values, F.lit(1.0), lambda a, v: a * v)


def evaluation_cost(x: Column | str, min_sup: Column | float, eps: float = 0.4, delta: float = 0.4) -> Column:
    """Modelled cost of an expected support with ``x`` embeddings: the cheaper of sampling and exact evaluation."""
    x = F.col(x) if isinstance(x, str) else x
    s = F.lit(min_sup) if isinstance(min_sup, (int, float)) else min_sup
    return F.least(sampling_cost(s, eps, delta), exact_cost(x))


def sampling_cost(min_sup: Column | float, eps: float = 0.4, delta: float = 0.4) -> Column:
    s = F.lit(min_sup) if isinstance(min_sup, (int, float)) else min_sup
    return F.lit(math.log(2 / delta)) / F.pow(eps * s, F.lit(2.0))


def exact_cost(x: Column | str) -> Column:
    x = F.col(x) if isinstance(x, str) else x
    return F.pow(F.lit(2.0), x - 5) / x


def unit_hash(*columns: Column | str) -> Column:
    """A number in (0, 1] that depends on the columns alone: seeded randomness that a task that runs again repeats."""
    return (F.pmod(F.xxhash64(*columns), F.lit(1 << 40)) + 1) / float(1 << 40)


def label_key(lu: Column, lv: Column, le: Column, directed: bool = False) -> Column:
    """The 64-bit key of a label triple; the vertex labels are in order unless edges are directed."""
    one, two = (lu, lv) if directed else (F.least(lu, lv), F.greatest(lu, lv))
    return F.xxhash64(one, two, le)
