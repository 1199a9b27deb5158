"""Embeddings of patterns in graphs.

The main matcher extends embeddings edge by edge with equi-joins against the adjacency; two others (state space search,
candidate refinement) work on whole graphs in Arrow batches and give the same embeddings.
An embedding has one vertex for each pattern vertex (``vmap``) and its edges sorted by id.  Matches are injective and
not induced.  Maps that differ by a symmetry of the pattern are kept, as growth may need any of them, but count once:
an embedding's identity is its set of edges.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from uncertain_patterns.operators.patterns import Code, labels, links
from uncertain_patterns.plans.staging import small_table

EDGE = "array<struct<eid:int,p:double>>"
STEP = "cid int, pid int, i int, j int, fresh boolean, la string, le string, way int, lb string"


def steps(spark: SparkSession, grown: Iterable[tuple[int, int, Code]]) -> DataFrame:
    """The last edge of each (cid, pid, code), as a table."""
    rows = []
    for cid, pid, code in grown:
        i, j, li, (le, way), lj = code[-1]
        rows.append((cid, pid, i, j, i < j, li, le, way, lj))
    return small_table(spark, rows, STEP)


def first_embeddings(adj: DataFrame, first: DataFrame) -> DataFrame:
    """(pid, graph_id, vmap, edges) of single-edge patterns; ``first``: their ``steps``."""
    found = adj.join(first.select("cid", "la", "le", "way", "lb"), ["la", "le", "way", "lb"])
    return found.select(F.col("cid").alias("pid"), "graph_id", F.array("a", "b").alias("vmap"), F.array(F.struct("eid", "p")).cast(EDGE).alias("edges"))


def extend(embeddings: DataFrame, grown: DataFrame, adj: DataFrame, pairs: DataFrame | None = None) -> DataFrame:
    """Embeddings of children: those of their parents by one edge more.  ``pairs`` (cid, graph_id): only there."""
    if pairs is None:
        asked = embeddings.join(grown.drop("la"), "pid")
    else:
        asked = embeddings.join(pairs.select("cid", "graph_id").join(grown.drop("la"), "cid"), ["pid", "graph_id"])
    asked = asked.withColumn("a", F.get("vmap", F.col("i")))
    near = adj.select("graph_id", "a", "le", "way", "lb", "b", "eid", "p")
    joined = asked.join(near, ["graph_id", "a", "le", "way", "lb"])
    fits = F.when(F.col("fresh"), ~F.array_contains("vmap", F.col("b"))).otherwise(F.col("b") == F.get("vmap", F.col("j")))
    vmap = F.when(F.col("fresh"), F.array_append("vmap", F.col("b"))).otherwise(F.col("vmap"))
    edges = F.array_sort(F.array_append("edges", F.struct("eid", "p").cast("struct<eid:int,p:double>")))
    return joined.where(fits).select(F.col("cid").alias("pid"), "graph_id", vmap.alias("vmap"), edges.alias("edges"))


def embeddings_of(spark: SparkSession, codes: dict[int, Code], adj: DataFrame, pairs: DataFrame | None = None) -> DataFrame:
    """Embeddings of each code by itself, prefix by prefix; codes with a common prefix share the work.  ``pairs``
    (cid, graph_id): only there."""
    number: dict[Code, int] = {}
    for code in codes.values():
        for k in range(1, len(code) + 1):
            number.setdefault(code[:k], len(number))
    out, wanted = None, {number[c]: pid for pid, c in codes.items()}
    if pairs is not None:  # a prefix is asked for wherever a code that starts with it is
        uses = small_table(spark, [(pid, number[c[:k]]) for pid, c in codes.items() for k in range(1, len(c) + 1)], "cid int, prefix int")
        asked = pairs.select("cid", "graph_id").join(uses, "cid").select(F.col("prefix").alias("cid"), "graph_id").distinct()
    names = small_table(spark, [(k, pid) for k, pid in wanted.items()], "pid int, wanted int")
    level = None
    for k in range(1, max(map(len, codes.values())) + 1):
        grown = steps(spark, [(n, number.get(c[:-1], -1), c) for c, n in number.items() if len(c) == k])
        level = first_embeddings(adj, grown) if k == 1 else extend(level, grown, adj, None if pairs is None else asked)
        if k == 1 and pairs is not None:
            level = level.join(asked.withColumnRenamed("cid", "pid"), ["pid", "graph_id"], "left_semi")
        done = level.join(names, "pid").select(F.col("wanted").alias("pid"), "graph_id", "vmap", "edges")
        out = done if out is None else out.unionByName(done)
    return out


def clauses(embeddings: DataFrame) -> DataFrame:
    """(pid, graph_id, clauses, x): the distinct edge sets of a pattern in a graph, and their number."""
    return embeddings.groupBy("pid", "graph_id").agg(F.array_sort(F.collect_set("edges")).alias("clauses")).withColumn("x", F.size("clauses"))


def contains(spark: SparkSession, codes: dict[int, Code], adj: DataFrame) -> DataFrame:
    """(pid, graph_id): the graphs that hold each pattern."""
    return embeddings_of(spark, codes, adj).select("pid", "graph_id").distinct()


# ---- matchers on whole graphs


STEPS = ("a", "la", "b", "lb", "le", "way", "eid", "p")


class View:
    """One graph for a matcher: vertices by label, and neighbours of a vertex by what the step to them looks like."""

    def __init__(self, steps: Iterable[tuple]):
        """``steps``: STEPS of each edge, seen from both ends."""
        self.label: dict[int, str] = {}
        self.steps: dict[tuple, list[tuple[int, int]]] = {}
        self.edge: dict[tuple[int, int], tuple[str, int, int]] = {}
        self.near: dict[int, set[int]] = {}
        self.by_label: dict[str, list[int]] = {}
        self.prob: dict[int, float] = {}
        for a, la, b, lb, le, way, eid, p in steps:
            if a not in self.label:
                self.label[a] = la
                self.by_label.setdefault(la, []).append(a)
            self.steps.setdefault((a, le, way, lb), []).append((b, eid))
            self.edge[a, b] = (le, way, eid)
            self.near.setdefault(a, set()).add(b)
            self.prob[eid] = p


Found = Iterator[tuple[tuple[int, ...], list[int]]]  # a vertex for each pattern vertex, and the ids of the edges


def state_search(code: Code, graph: View) -> Found:
    """All maps by depth-first search, extending a partial map along the code."""

    def go(k: int, vmap: tuple[int, ...], used: list[int]) -> Found:
        if k == len(code):
            yield vmap, used
            return
        i, j, _, (le, way), lj = code[k]
        for b, eid in graph.steps.get((vmap[i], le, way, lj), ()):
            if b not in vmap if i < j else b == vmap[j]:
                yield from go(k + 1, (*vmap, b) if i < j else vmap, [*used, eid])

    for v in graph.by_label.get(labels(code)[0], ()):
        yield from go(0, (v,), [])


def refinement_search(code: Code, graph: View) -> Found:
    """All maps from a matrix of candidates: a candidate falls when a pattern neighbour has none beside it, until nothing
    changes, before each choice."""
    want, bonds, edge = labels(code), links(code), graph.edge

    def refine(options: list[set[int]]) -> bool:
        changed = True
        while changed:
            changed = False
            for v, others in bonds.items():
                for b, le, _ in others:
                    bad = {x for x in options[v] if not any(edge[x, y][:2] == le for y in graph.near[x] & options[b])}
                    if bad:
                        options[v] = options[v] - bad
                        changed = True
                if not options[v]:
                    return False
        return True

    def go(v: int, options: list[set[int]]) -> Iterator[tuple[int, ...]]:
        if v == len(options):
            yield tuple(next(iter(o)) for o in options)
            return
        for x in sorted(options[v]):
            left = [o - {x} if k != v else {x} for k, o in enumerate(options)]
            if all(left) and refine(left):
                yield from go(v + 1, left)

    first = [set(graph.by_label.get(want[v], ())) for v in range(len(want))]
    if all(first) and refine(first):
        for vmap in go(0, first):
            yield vmap, [edge[vmap[i], vmap[j]][2] for i, j, *_ in code]


SEARCHES: dict[str, Callable[[Code, View], Found]] = {"state": state_search, "refine": refinement_search}


def graph_rows(adj: DataFrame) -> DataFrame:
    """(graph_id, steps): a row for each graph, for matchers on whole graphs; a graph must fit a task."""
    return adj.groupBy("graph_id").agg(F.collect_list(F.struct(*STEPS)).alias("steps"))


FOUND = f"pid int, graph_id bigint, x int, esup double, route string, clauses array<{EDGE}>, n_tests bigint"
_clause = pa.list_(pa.list_(pa.struct([("eid", pa.int32()), ("p", pa.float64())])))
#: (edge sets, probability of each edge, a seed) -> (esup, route)
Evaluator = Callable[[list[tuple[int, ...]], dict[int, float], int], tuple[float, str]]


def _views(batch: pa.RecordBatch) -> Iterator[View]:
    """The graphs of a batch's ``steps``, column by column rather than struct by struct."""
    steps = batch.column("steps")
    offsets = steps.offsets.to_pylist()
    rows = list(zip(*(c.to_pylist() for c in steps.values.flatten())))
    return (View(rows[lo:hi]) for lo, hi in zip(offsets, offsets[1:]))


def _search(rows: DataFrame, codes: dict[int, Code], matcher: str, evaluate: Evaluator, whole: bool, pids_of: Callable[[pa.RecordBatch, int], list[int]]) -> DataFrame:
    search = SEARCHES[matcher]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = (pa.int32(), pa.int64(), pa.int32(), pa.float64(), pa.string(), _clause, pa.int64())
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                part = pa.RecordBatch.from_arrays([pa.concat_arrays([c]) for c in batch.slice(lo, 256).columns], names=batch.schema.names)
                out = []
                for i, graph in enumerate(_views(part)):
                    graph_id, pids = part.column("graph_id")[i].as_py(), pids_of(part, i)
                    for pid in pids:
                        sets = sorted({tuple(sorted(used)) for _, used in search(codes[pid], graph)})
                        if sets:
                            esup, route = evaluate(sets, graph.prob, zlib.crc32(f"{graph_id} {codes[pid]}".encode()))
                            clauses = [[{"eid": e, "p": graph.prob[e]} for e in s] for s in sets] if whole or route == "sampled" else None
                            out.append((pid, graph_id, len(sets), esup, route, clauses, 0))
                    out.append((-1, graph_id, 0, 0.0, None, None, len(pids)))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), kinds)], names=["pid", "graph_id", "x", "esup", "route", "clauses", "n_tests"])

    return rows.mapInArrow(run, FOUND)


def search_pairs(codes: dict[int, Code], graphs: DataFrame, pairs: DataFrame, evaluate: Evaluator, matcher: str = "state", whole: bool = False) -> DataFrame:
    """(pid, graph_id, x, esup, route, clauses): the pairs (pid, graph_id) whose graph holds the pattern, by a matcher on
    whole graphs (``graph_rows``), evaluated where they are found; clauses of sampled ones, or of all (``whole``).  Only
    graphs that are asked for are looked at."""
    asked = pairs.groupBy("graph_id").agg(F.collect_list("pid").alias("pids"))
    found = _search(graphs.join(asked, "graph_id").select("graph_id", "steps", "pids"), codes, matcher, evaluate, whole, lambda part, i: part.column("pids")[i].as_py())
    return found.where("pid >= 0").drop("n_tests")


def match_graphs(codes: dict[int, Code], adj: DataFrame, matcher: str) -> DataFrame:
    """(pid, graph_id, vmap, edges) by a matcher on whole graphs: every map, as the join matcher gives them."""
    search = SEARCHES[matcher]
    kinds = (pa.int32(), pa.int64(), pa.list_(pa.int64()), pa.list_(pa.struct([("eid", pa.int32()), ("p", pa.float64())])))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            part = pa.RecordBatch.from_arrays([pa.concat_arrays([c]) for c in batch.columns], names=batch.schema.names)
            out = []
            for graph_id, graph in zip(part.column("graph_id").to_pylist(), _views(part)):
                out += [(pid, graph_id, vmap, [{"eid": e, "p": graph.prob[e]} for e in sorted(used)]) for pid, code in codes.items() for vmap, used in search(code, graph)]
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), kinds)], names=["pid", "graph_id", "vmap", "edges"])

    return graph_rows(adj).mapInArrow(run, f"pid int, graph_id bigint, vmap array<bigint>, edges {EDGE}")


def test_every_graph(codes: dict[int, Code], graphs: DataFrame, evaluate: Evaluator, matcher: str = "state") -> DataFrame:
    """FOUND: every pattern searched for in every graph, from scratch, and evaluated where it is found.  A row for each
    pattern that a graph holds, and one of pid -1 for each graph with the number of searches that were made in it."""
    every = sorted(codes)
    return _search(graphs, codes, matcher, evaluate, False, lambda part, i: every)
