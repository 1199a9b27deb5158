"""Connected components of a table of edges, by rounds of joins over staged tables."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uncertain_patterns.llm.hot_keys import join_counted
from uncertain_patterns.llm.storage import staged


def components(edges: DataFrame) -> DataFrame:
    """(node, component): the smallest node that each node of ``edges`` (a, b) is linked with.

    Rounds of two steps: every node links its larger neighbours to the smallest node it knows, then its smaller ones.
    The number of edges never grows, and the rounds are about the logarithm of the longest chain.  Only a count and a
    checksum reach the driver.
    """
    now = staged(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    state = None
    while True:
        before, state = state, tuple(now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())
        if state == before:
            return now.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct())
        # larger neighbours to the smallest of the neighbourhood
        both = now.unionByName(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        large = to_smallest(both, 2 * state[0]).where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b")
        # smaller neighbours, and the node itself, to the smallest of them
        small = to_smallest(large.distinct(), 2 * state[0])
        small = small.select(F.explode(F.array(F.struct(F.col("b").alias("a"), F.col("m").alias("b")), F.struct("a", F.col("m").alias("b")))).alias("e")).select("e.*").where("a <> b")
        now = staged(small.distinct(), "edges")


def to_smallest(links: DataFrame, total: int) -> DataFrame:
    """(a, b, m) of links (a, b), at most ``total``: m is the smallest of a and its neighbours.  A node with very many
    neighbours is a hot key."""
    smallest = links.groupBy("a").agg(F.min("b").alias("m"), F.count("*").alias("n")).select("a", F.least("a", "m").alias("m"), "n")
    return join_counted(links, smallest, ["a"], total).select("a", "b", "m")
