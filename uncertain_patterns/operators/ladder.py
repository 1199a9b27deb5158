"""Pruning by the index alone: rungs that drop candidates, or graphs of a candidate, before any match.

A candidate's list has the graphs that hold all its label triples, with a bound of its expected support there: the
product of the triples' probabilities, one factor for each pattern edge.  It is made from its parent's list and the
postings of the one new triple, so a level costs one join.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from uncertain_patterns.operators.index import BloomShape, Index, probe
from uncertain_patterns.operators.patterns import Code, path_pairs, triple_of
from uncertain_patterns.plans.staging import small_table, staged
from uncertain_patterns.schema import TOLERANCE

#: Estimates of embeddings stop here; evaluation of so many is sampled at any threshold.
MOST_EMBEDDINGS = 1_000_000


@dataclass(frozen=True)
class Rungs:
    """Switches.  ``multiplicity_filter``: a graph needs as many edges of a triple as the pattern has.  ``tight_bound``: the
    factor of a triple is the probability of so many edges of it, not that of one to the power."""

    use_edges: bool = True
    use_count_bound: bool = True
    use_paths: bool = True
    use_prob_bound: bool = True
    multiplicity_filter: bool = False
    tight_bound: bool = False


def candidates(spark, grown: list[tuple[int, int, Code]], keys: dict[tuple[str, str, str], int], l_max: int, directed: bool) -> DataFrame:
    """(cid, pid, key, mult, needed): the triple that a child adds, how often it has it, and its path label pairs."""
    rows = []
    for cid, pid, code in grown:
        triple = triple_of(code[-1])
        mult = sum(triple_of(e) == triple for e in code)
        rows.append((cid, pid, *triple, mult, sorted(path_pairs(code, l_max, directed))))
    listed = small_table(spark, [(r[0], r[1], keys[r[2:5]], r[5], r[6]) for r in rows], "cid int, pid int, key bigint, mult int, needed array<struct<len:int,la:string,lb:string>>")
    return listed


def intersect(parents: DataFrame, cands: DataFrame, edges: DataFrame) -> DataFrame:
    """(cid, graph_id, bound, x, n_edges, mult): graphs of the parent's list with the new triple.

    ``x`` is an estimate of the embeddings from the index alone, so that no graph is matched to be ranked: the parent's
    times the edges of the new triple that are left for it (each embedding of the child is one of the parent and an edge).
    Where the postings have ``tails``, the bound is of so many edges of the triple, and graphs without them go.
    """
    tight = "tails" in edges.columns
    asked = parents.withColumnRenamed("bound", "parent_bound").withColumnRenamed("x", "parent_x").join(cands.select("cid", "pid", "key", "mult"), "pid")
    joined = asked.join(edges.select("graph_id", "key", "p_key", "n_edges", *(["tails"] * tight)), ["graph_id", "key"])
    if tight:
        joined = joined.withColumn("p_key", tail_factor(F.col("mult"), F.col("tails"), F.col("p_key"))).where("p_key > 0")
    x = F.least(F.lit(MOST_EMBEDDINGS), F.col("parent_x") * F.greatest(F.lit(1), F.col("n_edges") - F.col("mult") + 1))
    return joined.select("cid", "graph_id", (F.col("parent_bound") * F.col("p_key")).alias("bound"), x.cast("bigint").alias("x"), "n_edges", "mult")


def tail_factor(mult: Column, tails: Column, p_key: Column) -> Column:
    """What one more edge of a triple, its ``mult``-th, multiplies a bound by: the chance of so many edges given one less.
    It is never above ``p_key``, which stands for it beyond the tails that are kept."""
    fewer = F.get(tails, mult - 2)
    given = F.when(fewer > 0, F.get(tails, mult - 1) / fewer).otherwise(0.0)
    return F.when((mult > 1) & (mult <= F.size(tails)), F.least(p_key, given)).otherwise(p_key)


def observed_extensions(lists: DataFrame, vertex_labels: DataFrame, postings: DataFrame, need: float) -> DataFrame:
    """(pid, key): the triples that meet a pattern at a label of its vertices in at least ``need`` of its graphs; lists:
    (pid, graph_id), vertex_labels: (pid, label), postings: (graph_id, key, label) with a row for each end label."""
    met = lists.select("pid", "graph_id").join(vertex_labels, "pid").join(postings, ["graph_id", "label"]).select("pid", "key", "graph_id").distinct()
    return met.groupBy("pid", "key").agg(F.count("*").alias("n")).where(F.col("n") >= need).select("pid", "key")


def path_lists(index: Index) -> DataFrame:
    """(graph_id, paths): what ``path_filter`` asks of each graph: its filters by length, or hashes of its pairs."""
    if index.bloom is not None:
        return index.bloom.groupBy("graph_id").agg(F.map_from_entries(F.collect_list(F.struct("len", "bits"))).alias("paths"))
    return index.paths.groupBy("graph_id").agg(F.collect_set(F.xxhash64("len", "la", "lb")).alias("paths"))


def path_filter(pairs: DataFrame, cands: DataFrame, lists: DataFrame, shape: BloomShape | None) -> DataFrame:
    """Pairs whose graph has every path label pair of the candidate."""
    if shape is None:
        asked = F.transform("needed", lambda x: F.xxhash64(x["len"], x["la"], x["lb"]))
        has = F.size(F.array_except("asked", F.coalesce("paths", F.array().cast("array<bigint>")))) == 0
    else:
        asked = F.transform("needed", lambda x: F.struct(x["len"].alias("len"), shape.places(x["la"], x["lb"]).alias("places")))
        has = F.forall("asked", lambda x: F.coalesce(probe(F.try_element_at("paths", x["len"]), x["places"]), F.lit(False)))
    needs = cands.select("cid", asked.alias("asked"))
    return pairs.join(needs, "cid").join(lists, "graph_id", "left").where(has).drop("asked", "paths")


@dataclass
class Rung:
    """What the ladder found for a candidate: list lengths before and after the path index, the sum of bounds, and the
    rung that dropped it ('count', 'bound') or 'match'."""

    n_edge: int
    n_path: int = 0
    bound: float = 0.0
    stage: str = "match"


def climb(pairs: DataFrame, cands: DataFrame, lists: DataFrame | None, shape: BloomShape | None, n: int, min_sup: float, rungs: Rungs) -> tuple[DataFrame, dict[int, Rung]]:
    """The pairs (pid, graph_id, bound, x) that are left, and the rungs of each candidate with a list; ``pairs``: a written
    table.  Two aggregations by candidate reach the driver, which says what goes on."""
    need, spark = min_sup * n - TOLERANCE, pairs.sparkSession
    if rungs.multiplicity_filter:
        pairs = pairs.where(F.col("n_edges") >= F.col("mult"))
    report = {r["cid"]: Rung(r["n"]) for r in pairs.groupBy("cid").agg(F.count("*").alias("n")).collect()}
    for r in report.values():
        if rungs.use_count_bound and r.n_edge < need:
            r.stage = "count"
    left = _of(spark, pairs, [cid for cid, r in report.items() if r.stage == "match"], len(report))
    if rungs.use_paths and lists is not None:
        left = path_filter(left, cands, lists, shape)
    left = staged(left.select(F.col("cid").alias("pid"), "graph_id", "bound", "x"), "ladder")
    for row in left.groupBy("pid").agg(F.count("*").alias("n"), F.sum("bound").alias("bound")).collect():
        report[row["pid"]].n_path, report[row["pid"]].bound = row["n"], row["bound"]
    for r in report.values():
        if rungs.use_prob_bound and r.stage == "match" and r.bound < need:
            r.stage = "bound"
    alive = [cid for cid, r in report.items() if r.stage == "match"]
    return _of(spark, left, alive, sum(r.n_path > 0 for r in report.values()), "pid"), report


def _of(spark, pairs: DataFrame, cids: list[int], n: int, name: str = "cid") -> DataFrame:
    """The pairs of some of ``n`` candidates."""
    return pairs if len(cids) == n else pairs.join(small_table(spark, [(c,) for c in cids] or [(-1,)], f"{name} int"), name, "left_semi")
