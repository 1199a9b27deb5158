"""What is asked of mined patterns: maximal, closed, top-k, the pattern lattice, and graphs that hold one pattern."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uncertain_patterns.operators.index import Index, label_triples
from uncertain_patterns.operators.mine import Mined, Options, indexed
from uncertain_patterns.operators.patterns import Code, direct_subpatterns, multiplicities, to_text
from uncertain_patterns.operators.support import expected_support
from uncertain_patterns.plans.staging import small_table


def lattice(mined: Mined) -> DataFrame:
    """(sub, super): direct subpatterns among the frequent patterns."""
    known = {d.code for d in mined.frequent()}
    rows = [(to_text(s), to_text(d.code)) for d in mined.frequent() for s in sorted(direct_subpatterns(d.code)) if s in known]
    return mined.spark.createDataFrame(rows, "sub string, super string")


def maximal(mined: Mined) -> DataFrame:
    """Frequent patterns without a frequent direct superpattern."""
    return mined.patterns().join(lattice(mined).select(F.col("sub").alias("code")), "code", "left_anti")


def closed(mined: Mined, tolerance: float = 1e-9) -> DataFrame:
    """Frequent patterns without a direct superpattern of equal expected support (which must be complete)."""
    p, q = mined.patterns(), mined.patterns().select(F.col("code").alias("super"), F.col("esup").alias("super_esup"))
    covered = lattice(mined).join(p.select(F.col("code").alias("sub"), F.col("esup").alias("sub_esup")), "sub").join(q, "super")
    equal = covered.where(F.abs(F.col("sub_esup") - F.col("super_esup")) <= tolerance)
    return p.join(equal.select(F.col("sub").alias("code")), "code", "left_anti")


def top_k(index: Index, k: int, max_edges: int, start: float = 0.5, shrink: float = 0.5, least: float = 1e-6) -> DataFrame:
    """The k patterns of largest expected support: the threshold is lowered until k patterns reach it, so that all of the
    k are above it; ties at the end by text."""
    threshold = start
    while True:
        mined = indexed(index, threshold, Options(max_edges=max_edges, evaluator="exact"))
        if len(mined.frequent()) >= k or threshold <= least:
            return mined.patterns().orderBy(F.desc("esup"), "code").limit(k)
        threshold = max(least, threshold * shrink)


def containing(index: Index, code: Code, at_least: float) -> DataFrame:
    """(graph_id, esup): graphs that hold a pattern with a probability of ``at_least`` or more.  The index bounds come
    first: only graphs whose bound reaches it are matched."""
    spark = index.edges.sparkSession
    wanted = small_table(spark, [(*t, m) for t, m in multiplicities(code).items()], "lu string, lv string, le string, mult int")
    keys = label_triples(index.labelled, index.directed).join(wanted, ["lu", "lv", "le"]).select("key", "mult")
    lists = index.edges.join(keys, "key").groupBy("graph_id").agg(F.count("*").alias("n"), F.product(F.pow("p_key", F.col("mult").cast("double"))).alias("bound"))
    left = lists.where((F.col("n") == len(multiplicities(code))) & (F.col("bound") >= at_least)).select("graph_id")
    near = index.adj.join(left, "graph_id", "left_semi")
    return expected_support(spark, {0: code}, near, evaluator="exact").where(F.col("esup") >= at_least).select("graph_id", "esup")
