"""In which order the graphs of a candidate are evaluated, and when its decision is certain.

The confirmed sum only grows and, as each expected support is at most its bound, confirmed + remaining bound only falls.
So a candidate is frequent as soon as the former reaches the threshold, and infrequent as soon as the latter is below it.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from uncertain_patterns.functions.probability import evaluation_cost
from uncertain_patterns.operators.support import DELTA, EPS
from uncertain_patterns.plans.staging import small_table
from uncertain_patterns.schema import TOLERANCE

ORDERS = ("cbr", "cost", "benefit", "none")


def cost_by_benefit(cost: Column, bound: Column) -> Column:
    return cost / bound


#: Parts of an order: so many for each doubling of its key, or of all graphs where the key is the same for all.
PARTS = 64


def _parts(pairs: DataFrame, min_sup: float, order: str, eps: float, delta: float) -> tuple[DataFrame, Column]:
    """Pairs with ``cost``, ``cbr`` and ``part``, and the key that they are ordered by (ties by graph)."""
    out = pairs.withColumn("cost", evaluation_cost(F.col("x").cast("double"), min_sup, eps, delta))
    out = out.withColumn("cbr", cost_by_benefit(F.col("cost"), F.col("bound")))
    by = {"cbr": F.col("cbr"), "cost": F.col("cost"), "benefit": -F.col("bound"), "none": F.lit(0.0)}[order]
    key = F.round(by, 9)
    if order == "none":
        ids = pairs.agg(F.min("graph_id").alias("lo"), F.max("graph_id").alias("hi")).first()
        part = F.floor((F.col("graph_id") - F.lit(ids["lo"] or 0)) / F.lit(((ids["hi"] or 0) - (ids["lo"] or 0)) // PARTS + 1))
    else:
        doublings = F.floor(F.log2(F.abs(key)) * PARTS)
        part = F.when(key < 0, -doublings).when(key > 0, doublings).otherwise(F.lit(1 << 20) if order == "benefit" else F.lit(-(1 << 20)))
    return out.withColumn("part", part.cast("int")), key


def ranked(pairs: DataFrame, min_sup: float, order: str = "cbr", eps: float = EPS, delta: float = DELTA) -> DataFrame:
    """``pairs`` (pid, graph_id, x, bound, ...) with ``cost``, ``cbr``, ``rank`` within the candidate (ties by graph) and
    ``part``: consecutive ranks that lie together.

    A candidate's pairs are cut into parts by their key, and numbered within a part after the one exchange there is, so a
    candidate whose list has all graphs is ranked by many tasks.  Only the sizes of the parts are joined to them; they are
    counted by a pass of its own, so that no pair is written.
    """
    out, key = _parts(pairs, min_sup, order, eps, delta)
    sizes = out.groupBy("pid", "part").agg(F.count("*").alias("_size"))
    before = sizes.select("pid", "part", (F.sum("_size").over(W.partitionBy("pid").orderBy("part")) - F.col("_size")).alias("_before"))
    within = F.row_number().over(W.partitionBy("pid", "part").orderBy(key, "graph_id"))
    numbered = out.withColumn("rank", within).join(small_rows(before), ["pid", "part"])
    return numbered.withColumn("rank", (F.col("rank") + F.col("_before")).cast("bigint")).drop("_before")


def small_rows(df: DataFrame) -> DataFrame:
    """A table of at most some rows for each candidate, broadcast if it is small enough."""
    return small_table(df.sparkSession, [tuple(r) for r in df.collect()], df.schema)


def running(pairs: DataFrame) -> DataFrame:
    """Ranked pairs with ``confirmed`` (sum of esup so far) and ``remaining`` (sum of the bounds that follow): sums within
    each part, and of the parts before and after it."""
    parts = pairs.groupBy("pid", "part").agg(F.sum("esup").alias("e"), F.sum("bound").alias("b"))
    p = W.partitionBy("pid").orderBy("part")
    ahead = lambda w: w.rowsBetween(1, W.unboundedFollowing)
    around = parts.select("pid", "part", (F.sum("e").over(p) - F.col("e")).alias("_before"), F.coalesce(F.sum("b").over(ahead(p)), F.lit(0.0)).alias("_after"))
    part, w = W.partitionBy("pid", "part"), W.partitionBy("pid", "part").orderBy("rank").rowsBetween(W.unboundedPreceding, 0)
    # what follows is what there is less what was; a frame up to the end would be summed anew for each row
    inside = pairs.withColumn("confirmed", F.sum("esup").over(w)).withColumn("remaining", F.sum("bound").over(part) - F.sum("bound").over(w))
    joined = inside.join(around, ["pid", "part"])
    return joined.withColumns({"confirmed": F.col("confirmed") + F.col("_before"), "remaining": F.col("remaining") + F.col("_after")}).drop("_before", "_after")


def replay(pairs: DataFrame, min_sup: float, n: int, order: str = "cbr", eps: float = EPS, delta: float = DELTA) -> DataFrame:
    """(pid, n_list, n_eval, modelled, frequent): evaluations that the schedule needs when all outcomes are known."""
    need = min_sup * n - TOLERANCE
    out, key = _parts(pairs, min_sup, order, eps, delta)
    sums = [F.count("*").alias("_n"), *(F.sum(c).alias(f"_{c}") for c in ("esup", "bound", "cost"))]
    p = W.partitionBy("pid").orderBy("part")
    before = lambda c: (F.sum(c).over(p) - F.col(c)).alias(f"{c}_before")
    after = F.coalesce(F.sum("_bound").over(p.rowsBetween(1, W.unboundedFollowing)), F.lit(0.0)).alias("_after")
    around = small_rows(out.groupBy("pid", "part").agg(*sums).select("pid", "part", "_bound", after, *(before(c) for c in ("_n", "_esup", "_cost"))))
    w = W.partitionBy("pid", "part").orderBy(key, "graph_id").rowsBetween(W.unboundedPreceding, 0)
    seen = out.select("pid", "part", F.count("*").over(w).alias("n"), *(F.sum(c).over(w).alias(c) for c in ("esup", "bound", "cost"))).join(around, ["pid", "part"])
    confirmed, remaining = F.col("esup") + F.col("_esup_before"), F.col("_bound") - F.col("bound") + F.col("_after")
    accept, reject = confirmed >= need, confirmed + remaining < need
    at = F.struct((F.col("n") + F.col("_n_before")).alias("n_eval"), (F.col("cost") + F.col("_cost_before")).alias("modelled"))
    first = seen.groupBy("pid").agg(F.count("*").alias("n_list"), F.coalesce(F.min(F.when(accept | reject, at)), F.max(at)).alias("at"), F.max(accept).alias("frequent"))
    return first.select("pid", "n_list", F.col("at.n_eval").alias("n_eval"), F.col("at.modelled").alias("modelled"), "frequent")


@dataclass
class Progress:
    """What is known of a candidate: confirmed sum, bound of the graphs not yet looked at, how many were, and how many had
    been when the decision fell."""

    left: float
    n_list: int
    low: float = 0.0
    seen: int = 0
    decided_at: int | None = None
    routes: Counter = field(default_factory=Counter)

    def decided(self, need: float) -> bool:
        return self.low >= need or self.low + self.left < need or self.seen == self.n_list

    def high(self) -> float:
        return self.low if self.seen == self.n_list else self.low + max(0.0, self.left)


#: Evaluates pairs: each of them with its esup (0 where the graph does not hold the pattern), route and bound.
Evaluate = Callable[[DataFrame], DataFrame]
FIRST_WAVE, WAVE_GROWTH = 64, 4


def waves(ranks: DataFrame, state: dict[int, Progress], need: float, evaluate: Evaluate, first: int = FIRST_WAVE, growth: int = WAVE_GROWTH, finish: bool = False) -> None:
    """Bring the progress of each candidate of ranked pairs to its decision: ranges of ranks that grow by ``growth`` are
    evaluated for all undecided candidates at once; a decision inside a wave holds at its end.  Pairs beyond are not
    touched, but with ``finish`` for candidates that turn out frequent.  The driver holds a few numbers a candidate."""
    spark, start, size = ranks.sparkSession, 1, first
    goes_on = lambda p: not p.decided(need) or finish and p.low >= need and p.seen < p.n_list
    while undecided := [pid for pid, p in state.items() if goes_on(p)]:
        whole = start == 1 and len(undecided) == len(state) and all(p.n_list < size for p in state.values())
        wave = ranks if whole else ranks.where(F.col("rank").between(start, start + size - 1)).join(small_table(spark, [(pid,) for pid in undecided], "pid int"), "pid", "left_semi")
        for r in evaluate(wave).groupBy("pid", "route").agg(F.sum("esup").alias("s"), F.sum("bound").alias("b"), F.count("*").alias("n")).collect():
            p = state[r["pid"]]
            p.low += r["s"]
            p.left -= r["b"]
            p.seen += r["n"]
            p.routes[r["route"]] += r["n"]
        for p in state.values():
            if p.decided_at is None and p.decided(need):
                p.decided_at = p.seen
        start, size = start + size, size * growth


def next_stop(p: Progress, need: float, parts: np.ndarray, n: np.ndarray, bounds: np.ndarray, at: int | None) -> int:
    """The part that the next wave ends with: the first after which the bounds allow a decision, if that at least doubles what
    was seen; the last one of a candidate that is frequent already."""
    k = 0 if at is None else int(np.searchsorted(parts, at, "right"))
    gained, seen = np.cumsum(bounds[k:]), np.cumsum(n[k:])
    may = (p.low + gained >= need) | (p.low + p.left - gained < need)
    enough = np.flatnonzero(may & (seen >= p.seen))
    return int(parts[-1] if p.low >= need or not len(enough) else parts[k + enough[0]])


def progress_of(pairs: DataFrame) -> dict[int, Progress]:
    """The start of each candidate: its whole list and the sum of its bounds."""
    return {r["pid"]: Progress(r["left"], r["n"]) for r in pairs.groupBy("pid").agg(F.sum("bound").alias("left"), F.count("*").alias("n")).collect()}


def sequential(ranks: DataFrame, min_sup: float, n: int, evaluator: str = "exact", eps: float = EPS, delta: float = DELTA, seed: int = 42) -> DataFrame:
    """(pid, esup_low, esup_high, frequent, n_eval) of ranked pairs with their clauses, one graph after the other: each is
    evaluated only when its turn comes.  A candidate is one group, so its list must fit a task."""
    from uncertain_patterns.operators.support import evaluate_one

    need = min_sup * n - TOLERANCE

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("rank")
        bounds = rows["bound"].to_numpy()
        after = np.r_[np.cumsum(bounds[::-1])[::-1][1:], 0.0]
        low, k = 0.0, 0
        for clauses, bound in zip(rows["clauses"], bounds):
            low += min(bound, evaluate_one(clauses, min_sup, evaluator, eps, delta, seed + k))
            k += 1
            if low >= need or low + after[k - 1] < need:
                break
        return pd.DataFrame({"pid": [rows["pid"].iloc[0]], "esup_low": [low / n], "esup_high": [(low + after[k - 1]) / n], "frequent": [low >= need], "n_eval": [k]})

    chosen = ranks.select("pid", "rank", "bound", "clauses")
    return chosen.groupBy("pid").applyInPandas(run, "pid int, esup_low double, esup_high double, frequent boolean, n_eval bigint")


def sure_reject(confirmed: Column, remaining: Column, n_left: Column, need: float, confidence: float) -> Column:
    """Experimental: infrequent with the given confidence.  Unread graphs' supports lie between 0 and their bounds; with
    mean at most half of these, their sum exceeds half the remaining bound by more than t with probability at most
    exp(-2 t^2 / n_left) (Hoeffding, bounds at most one)."""
    margin = F.sqrt(-n_left * F.log(F.lit(1 - confidence)) / 2)
    return confirmed + remaining / 2 + margin < need
