"""Joins with a table of counted keys in which no key's rows meet in one task.

A key that more than one in ``MOST_HOT`` of the rows have is hot; as the counts add up to the number of rows, there are
fewer than MOST_HOT such keys, whatever the data.  So the hot keys' entries are broadcast, with a proven bound, and
their rows stay where they are; only the other rows are exchanged.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MOST_HOT = 1000


def join_counted(rows: DataFrame, counted: DataFrame, on: list[str], total: int, n: str = "n") -> DataFrame:
    """``rows`` joined with ``counted`` on ``on``; ``counted``: one row a key, ``n``: how many of at most ``total`` rows
    have it."""
    limit = max(1, total // MOST_HOT)
    hot, cold = counted.where(F.col(n) > limit), counted.where(F.col(n) <= limit)
    kept = rows.join(F.broadcast(hot.select(*on)), on, "left_anti")
    return rows.join(F.broadcast(hot), on).unionByName(kept.join(cold, on))
