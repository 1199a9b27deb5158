"""Measures: what a database is like, what a run costs, and how good a sampled result is."""

from __future__ import annotations

import math
import time
from collections.abc import Callable
from typing import Any

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from uncertain_patterns.functions.probability import evaluation_cost
from uncertain_patterns.operators.mine import Mined
from uncertain_patterns.operators.model import labelled_edges
from uncertain_patterns.schema import GraphDB


def db_stats(db: GraphDB) -> DataFrame:
    """One row: graphs, vertices, edges, distinct labels and triples, sizes, probabilities."""
    lab = labelled_edges(db)
    v = db.vertices.agg(F.count("*").alias("vertices"), F.countDistinct("label").alias("vertex_labels"))
    e = lab.agg(F.count("*").alias("edges"), F.countDistinct("label").alias("edge_labels"), F.countDistinct("key").alias("triples"), F.round(F.min("p"), 6).alias("p_min"), F.round(F.avg("p"), 6).alias("p_avg"), F.round(F.max("p"), 6).alias("p_max"))
    sizes = [F.round(F.avg("n_vertices"), 6).alias("v_avg"), F.min("n_vertices").cast("bigint").alias("v_min"), F.max("n_vertices").cast("bigint").alias("v_max"), F.round(F.avg("n_edges"), 6).alias("e_avg"), F.min("n_edges").cast("bigint").alias("e_min"), F.max("n_edges").cast("bigint").alias("e_max")]
    return db.graphs.agg(F.count("*").alias("graphs"), *sizes).crossJoin(v).crossJoin(e)


def triple_ratio(db: GraphDB) -> DataFrame:
    return labelled_edges(db).agg((F.countDistinct("key") / F.count("*")).alias("ratio"))


def probability_histogram(db: GraphDB, bins: int = 10) -> DataFrame:
    """(bin, n): edges with p in ((bin - 1) / bins, bin / bins]."""
    return db.edges.groupBy(F.least(F.lit(bins), F.greatest(F.lit(1), F.ceil(F.col("p") * bins))).cast("bigint").alias("bin")).agg(F.count("*").alias("n"))


def triple_frequency(db: GraphDB) -> DataFrame:
    """(lu, lv, le, n_edges, n_graphs) of each triple."""
    lu, lv = (F.col("lu"), F.col("lv")) if db.directed else (F.least("lu", "lv"), F.greatest("lu", "lv"))
    return labelled_edges(db).groupBy(lu.alias("lu"), lv.alias("lv"), F.col("label").alias("le")).agg(F.count("*").alias("n_edges"), F.countDistinct("graph_id").alias("n_graphs"))


def test_counts(baseline: Mined, ours: Mined) -> dict[str, float]:
    """Candidates, frequent patterns, tests of both miners, and the share of tests that is left."""
    b, o = baseline.tests(), ours.tests()
    return {"candidates": len(baseline.decisions), "frequent": len(ours.frequent()), "tests_scan": b, "tests_indexed": o, "percent": 100 * o / b if b else 0.0}


def pruning_power(mined: Mined) -> DataFrame:
    """(n_edges, stage, n): candidates by what decided them, with totals."""
    return mined.table().cube("n_edges", "stage").agg(F.count("*").alias("n"), F.sum("n_tests").cast("bigint").alias("n_tests"))


def quality(found: DataFrame, truth: DataFrame) -> DataFrame:
    """(n_both, n_false, n_missed, precision, recall) of a set of codes against the true one."""
    j = found.select("code", F.lit(1).alias("f")).join(truth.select("code", F.lit(1).alias("t")), "code", "full")
    c = j.agg(F.sum(F.when(F.col("f").isNotNull() & F.col("t").isNotNull(), 1).otherwise(0)).alias("n_both"), F.sum(F.when(F.col("t").isNull(), 1).otherwise(0)).alias("n_false"), F.sum(F.when(F.col("f").isNull(), 1).otherwise(0)).alias("n_missed"))
    ratio = lambda a, b: F.when(a + b > 0, a / (a + b)).otherwise(1.0)
    return c.withColumns({"precision": ratio(F.col("n_both"), F.col("n_false")), "recall": ratio(F.col("n_both"), F.col("n_missed"))})


def sampling_error(sampled: DataFrame, exact: DataFrame, min_sup: float, eps: float) -> DataFrame:
    """(n, mean_error, max_error, hit_rate): sampled against exact expected supports; a hit is within half the interval."""
    e = sampled.join(exact.select("pid", "graph_id", F.col("esup").alias("true")), ["pid", "graph_id"]).select(F.abs(F.col("esup") - F.col("true")).alias("d"))
    return e.agg(F.count("*").alias("n"), F.avg("d").alias("mean_error"), F.max("d").alias("max_error"), F.avg((F.col("d") <= eps * min_sup / 2).cast("double")).alias("hit_rate"))


def cost_table(spark: SparkSession, min_sups: list[float], most_x: int = 40, eps: float = 0.4, delta: float = 0.4) -> DataFrame:
    """(x, min_sup, cost, sampled): the modelled cost over a grid, and which route it takes."""
    s = spark.createDataFrame([(m,) for m in min_sups], "min_sup double")
    grid = spark.range(1, most_x + 1).select(F.col("id").alias("x")).crossJoin(F.broadcast(s))
    cost = evaluation_cost(F.col("x").cast("double"), F.col("min_sup"), eps, delta)
    exact = F.pow(F.lit(2.0), F.col("x") - 5) / F.col("x")
    return grid.select("x", "min_sup", F.round(cost, 6).alias("cost"), (exact > cost).alias("sampled"))


def timed(work: Callable[[], Any]) -> tuple[Any, float]:
    """Result and wall seconds."""
    start = time.perf_counter()
    out = work()
    return out, time.perf_counter() - start


def growth_exponent(points: list[tuple[float, float]]) -> float:
    """Slope of log time over log size: about 1 is linear."""
    xs, ys = zip(*((math.log(n), math.log(max(t, 1e-9))) for n, t in points))
    mx, my = sum(xs) / len(xs), sum(ys) / len(ys)
    return sum((x - mx) * (y - my) for x, y in zip(xs, ys)) / sum((x - mx) ** 2 for x in xs)
