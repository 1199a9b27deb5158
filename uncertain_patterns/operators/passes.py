"""Levels decided by passes over whole graphs: what the ladder asks of a list, and what matching finds in it, as numbers a
candidate.  No list, posting or embedding is written: a pass makes them anew for a batch of graphs and keeps the sums.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uncertain_patterns.operators.batches import Batch, Evaluator, each_batch, symmetries
from uncertain_patterns.operators.filters import sizes as bits
from uncertain_patterns.operators.index import BloomShape, Index
from uncertain_patterns.operators.ladder import MOST_EMBEDDINGS, Rung, Rungs
from uncertain_patterns.operators.patterns import Code, Triple, path_pairs, triple_of
from uncertain_patterns.operators.support import DELTA, EPS
from uncertain_patterns.schema import TOLERANCE

Grown = list[tuple[int, int, Code]]


def single_edges(index: Index) -> DataFrame:
    """(lu, lv, le, s, k): each triple with the sum of its probabilities and the number of its graphs."""

    def work(batch: Batch) -> pa.RecordBatch:
        triples, cuts, graphs, p, _ = batch.triples
        one, two = triples // len(batch.kinds) // batch.n_labels, triples // len(batch.kinds) % batch.n_labels
        if not batch.directed:
            names = sorted(batch.labels, key=lambda w: (w is None, (w or "").encode()))
            place = np.empty(batch.n_labels, np.int64)
            place[[batch.labels[w] for w in names]] = np.arange(batch.n_labels)
            one, two = np.where(place[two] < place[one], two, one), np.where(place[two] < place[one], one, two)
        labels, kinds = (pa.array(list(names), pa.string()) for names in (batch.labels, batch.kinds))
        s, k = np.add.reduceat(p, cuts) if len(cuts) else np.zeros(0), np.diff(np.append(cuts, len(graphs)))
        columns = [labels.take(pa.array(one)), labels.take(pa.array(two)), kinds.take(pa.array(triples % max(len(batch.kinds), 1))), pa.array(s), pa.array(k)]
        return pa.RecordBatch.from_arrays(columns, names=["lu", "lv", "le", "s", "k"])

    parts = each_batch(index.rows, work, "lu string, lv string, le string, s double, k bigint", index.directed)
    return parts.groupBy("lu", "lv", "le").agg(F.sum("s").alias("s"), F.sum("k").alias("k"))


@dataclass(frozen=True)
class Order:
    """How the graphs of a list are ordered, and how far the lists of frequent patterns were followed.

    A list is cut into parts by cost by benefit.  ``stops``: by pattern the last part that was looked at; of patterns that are
    not there the whole list was.  Graphs looked at that do not hold the pattern are no more in its list.
    """

    min_sup: float
    eps: float = EPS
    delta: float = DELTA
    stops: dict[Code, int] = field(default_factory=dict)

    def parts(self, x: np.ndarray, bound: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            cost = np.minimum(math.log(2 / self.delta) / (self.eps * self.min_sup) ** 2, 2.0 ** (x - 5.0) / x)
        key = np.round(cost / bound, 9)
        out = np.full(len(key), FIRST_PART)
        out[key > 0] = np.floor(np.log2(key[key > 0]) * WAVE_PARTS)
        return out


#: Parts of a list for each doubling of cost by benefit, and the part of those that cost nothing.
WAVE_PARTS, FIRST_PART = 8, -(1 << 20)


class _Lists:
    """Lists of a batch: the graphs that hold a parent, and their bounds."""

    def __init__(self, batch: Batch, shape: BloomShape | None = None, order: Order | None = None, l_max: int = 3):
        self.batch, self.shape, self.order, self.l_max = batch, shape, order, l_max
        self.stops = order.stops if order else {}
        self.known: dict[Triple, np.ndarray] = {}
        self.joined: dict[tuple, np.ndarray] = {}
        self.parents: dict[Code, tuple[np.ndarray, np.ndarray]] = {}
        self.seen: dict[Code, np.ndarray] = {}
        self.numbers: dict[Code, np.ndarray] = {}

    def parent(self, code: Code) -> tuple[np.ndarray, np.ndarray]:
        """(mask of the graphs that hold it, or were not looked at, bounds)."""
        if code not in self.parents:
            bound = np.ones(self.batch.n)
            for e in code:
                bound = bound * self.batch.p_key(triple_of(e), self.known)
            if len(code) == 1:
                held = bound > 0
            else:
                held = np.zeros(self.batch.n, bool)
                held[self.batch.graph[self.batch.embeddings(code)[1][0]]] = True
            if code in self.stops:
                mask = self.whole(code)
                self.seen[code] = np.zeros(self.batch.n, bool)
                self.seen[code][mask] = self.part(code, mask) <= self.stops[code]
                held = mask & (held | ~self.seen[code])
            self.parents[code] = held, bound
        return self.parents[code]

    def edges(self, code: Code) -> tuple[np.ndarray, np.ndarray]:
        held, bound = self.parent(code[:-1])
        p = self.batch.p_key(triple_of(code[-1]), self.known)
        return held & (p > 0), bound * p

    def paths(self, needed: set[tuple[int, str, str]], mask: np.ndarray) -> np.ndarray:
        for need in needed:
            mask = mask & self.batch.joined(need, self.joined, self.shape)
        return mask

    def whole(self, code: Code) -> np.ndarray:
        return self.paths(path_pairs(code, self.l_max), self.edges(code)[0])

    def x(self, code: Code) -> np.ndarray:
        """Edge sets of a parent in each graph that was looked at; in others they are estimated."""
        if code not in self.numbers:
            if len(code) == 1:
                out = self.batch.n_edges(triple_of(code[0]))
            else:
                sets = self.batch.sets(code, symmetries(code) > 1)
                out = np.bincount(self.batch.graph[sets[:, 0]], minlength=self.batch.n)
                self.parent(code)
                if code in self.seen:
                    out = np.where(self.seen[code], out, self.estimate(code))
            self.numbers[code] = out
        return self.numbers[code]

    def estimate(self, code: Code) -> np.ndarray:
        """Embeddings from what is known of the parent, as ``ladder.intersect`` has them."""
        triple = triple_of(code[-1])
        mult = sum(triple_of(e) == triple for e in code)
        return np.minimum(MOST_EMBEDDINGS, self.x(code[:-1]) * np.maximum(1, self.batch.n_edges(triple) - mult + 1))

    def part(self, code: Code, mask: np.ndarray) -> np.ndarray:
        """The part of each graph of a mask in the order of a pattern's list."""
        return self.order.parts(self.estimate(code)[mask].astype(float), self.edges(code)[1][mask])


def _rows(out: list[tuple], names: str) -> pa.RecordBatch:
    """Rows of numbers; ``names``: as in a schema of int, bigint and double."""
    kinds = {"int": pa.int32(), "bigint": pa.int64(), "double": pa.float64()}
    fields = [n.split() for n in names.split(", ")]
    columns = list(zip(*out)) if out else [()] * len(fields)
    return pa.RecordBatch.from_arrays([pa.array(c, kinds[kind]) for c, (_, kind) in zip(columns, fields)], names=[n for n, _ in fields])


def sizes(index: Index) -> tuple[int, int, int]:
    """Distinct triples, postings, and words of the path filters."""
    shape, l_max = index.shape or BloomShape.for_rate(index.fpp), index.l_max
    names = "words bigint"

    def work(batch: Batch) -> pa.RecordBatch:
        counts = (np.bincount(batch.paths(length)[1], minlength=batch.n) for length in range(2, l_max + 1))
        return _rows([(int(sum(bits(c, shape).sum() for c in counts)) // 64,)], names)

    singles = single_edges(index).agg(F.count("*"), F.sum("k")).first()
    words = each_batch(index.rows, work, names, index.directed).agg(F.sum("words")).first()[0]
    return singles[0], singles[1] or 0, words or 0


def climb(index: Index, grown: Grown, min_sup: float, rungs: Rungs, order: Order | None = None) -> dict[int, Rung]:
    """What ``ladder.climb`` reports, of lists made in batches; path filters have the bits of the index's."""
    need, shape = min_sup * index.n - TOLERANCE, index.shape
    by_parent = sorted((code, cid, path_pairs(code, index.l_max) if rungs.use_paths else set()) for cid, _, code in grown)

    def work(batch: Batch) -> pa.RecordBatch:
        lists, out = _Lists(batch, shape, order), []
        for code, cid, needed in by_parent:
            mask, bound = lists.edges(code)
            if n := int(mask.sum()):
                left = lists.paths(needed, mask)
                out.append((cid, n, int(left.sum()), float(bound[left].sum())))
        columns = list(zip(*out)) if out else [()] * 4
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int32(), pa.int64(), pa.int64(), pa.float64()))], names=["cid", "n_edge", "n_path", "bound"])

    parts = each_batch(index.rows, work, "cid int, n_edge bigint, n_path bigint, bound double", index.directed)
    report = {}
    for r in parts.groupBy("cid").agg(F.sum("n_edge").alias("n_edge"), F.sum("n_path").alias("n_path"), F.sum("bound").alias("bound")).collect():
        rung = report[r["cid"]] = Rung(r["n_edge"])
        if rungs.use_count_bound and rung.n_edge < need:
            rung.stage = "count"
            continue
        rung.n_path, rung.bound = r["n_path"], r["bound"] if r["n_path"] else 0.0
        if rungs.use_prob_bound and rung.bound < need:
            rung.stage = "bound"
    return report


def order_of(index: Index, codes: dict[int, Code], order: Order) -> dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """By candidate the parts of its list in their order, and their graphs and bounds."""
    ordered, shape, l_max = sorted((code, pid) for pid, code in codes.items()), index.shape, index.l_max
    names = "pid int, part int, n bigint, bound double"

    def work(batch: Batch) -> pa.RecordBatch:
        lists, out = _Lists(batch, shape, order, l_max), []
        for code, pid in ordered:
            mask = lists.whole(code)
            if mask.any():
                parts, which, n = np.unique(lists.part(code, mask), return_inverse=True, return_counts=True)
                bounds = np.bincount(which, lists.edges(code)[1][mask])
                out += [(pid, *row) for row in zip(parts.tolist(), n.tolist(), bounds.tolist())]
        return _rows(out, names)

    rows: dict[int, list] = {}
    for r in each_batch(index.rows, work, names, index.directed).groupBy("pid", "part").agg(F.sum("n").alias("n"), F.sum("bound").alias("bound")).collect():
        rows.setdefault(r["pid"], []).append((r["part"], r["n"], r["bound"]))
    return {pid: tuple(np.array(c) for c in zip(*sorted(parts))) for pid, parts in rows.items()}


#: From where to where a list is looked at: after a part, up to a part; None: from the start, to the end.
Span = tuple[int | None, int | None]


def sums(index: Index, codes: dict[int, Code], evaluate: Evaluator, by_paths: bool = True, order: Order | None = None, spans: dict[int, Span] | None = None) -> DataFrame:
    """(pid, n, bound, n_hosts, n_sampled, s): of the graphs of each candidate's list, or of a span of it, how many there are,
    their bounds, how many hold it, and the sum of their expected supports."""
    spans, shape, l_max = spans or {}, index.shape, index.l_max
    ordered = sorted((code, pid, symmetries(code) > 1, path_pairs(code, l_max) if by_paths else set(), spans.get(pid, (None, None))) for pid, code in codes.items())
    names = "pid int, n bigint, bound double, n_hosts bigint, n_sampled bigint, s double"

    def work(batch: Batch) -> pa.RecordBatch:
        lists, out = _Lists(batch, shape, order, l_max), []
        for code, pid, symmetric, needed, (after, upto) in ordered:
            mask, bound = lists.edges(code)
            mask = lists.paths(needed, mask)
            if after is not None or upto is not None:
                part = lists.part(code, mask)
                mask = mask.copy()
                mask[mask] = (after is None or part > after) & (upto is None or part <= upto)
            if mask.any():
                graphs, _, esup, route, _ = batch.supports(code, batch.sets(code, symmetric, mask), evaluate)
                batch.forget([code])
                out.append((pid, int(mask.sum()), float(bound[mask].sum()), len(graphs), int((route == "sampled").sum()), float(np.minimum(esup, bound[graphs]).sum())))
        return _rows(out, names)

    parts = each_batch(index.rows, work, names, index.directed)
    return parts.groupBy("pid").agg(*(F.sum(c).alias(c) for c in ("n", "bound", "n_hosts", "n_sampled", "s")))


def scan(index: Index, codes: dict[int, Code], evaluate: Evaluator) -> DataFrame:
    """(pid, n_tests, n_hosts, n_sampled, s): every pattern searched for from scratch in every graph of every batch."""
    ordered = sorted((code, pid, symmetries(code) > 1) for pid, code in codes.items())
    names = "pid int, n_tests bigint, n_hosts bigint, n_sampled bigint, s double"

    def work(batch: Batch) -> pa.RecordBatch:
        out = []
        for code, pid, symmetric in ordered:
            graphs, _, esup, route, _ = batch.supports(code, batch.sets(code, symmetric, keep=False), evaluate)
            out.append((pid, batch.n, len(graphs), int((route == "sampled").sum()), float(esup.sum())))
        return _rows(out, names)

    parts = each_batch(index.rows, work, names, index.directed)
    return parts.groupBy("pid").agg(*(F.sum(c).alias(c) for c in ("n_tests", "n_hosts", "n_sampled", "s")))


def hosts(index: Index, codes: dict[int, Code], evaluate: Evaluator | None) -> DataFrame:
    """(pid, graph_id, x, esup, bound) of the graphs that hold each pattern; esup is null without an evaluator."""
    symmetric = {pid: symmetries(code) > 1 for pid, code in codes.items()}
    ordered = sorted(codes.items(), key=lambda c: c[1])

    def work(batch: Batch) -> pa.RecordBatch:
        lists, out = _Lists(batch), []
        for pid, code in ordered:
            rows = batch.sets(code, symmetric[pid])
            if not len(rows):
                continue
            if evaluate is None:
                graphs, x = np.unique(batch.graph[rows[:, 0]], return_counts=True)
                esup = np.full(len(graphs), np.nan)
            else:
                graphs, x, esup, _, _ = batch.supports(code, rows, evaluate)
            bound = np.ones(batch.n)
            for e in code:
                bound = bound * batch.p_key(triple_of(e), lists.known)
            out.append((np.full(len(graphs), pid, np.int32), graphs, x.astype(np.int32), esup, bound[graphs]))
        columns = [np.concatenate(c) for c in zip(*out)] if out else [np.zeros(0, t) for t in (np.int32, np.int64, np.int32, float, float)]
        return pa.RecordBatch.from_arrays([pa.array(columns[0]), pa.array(batch.ids, pa.int64()).take(pa.array(columns[1])), pa.array(columns[2]), pa.array(columns[3], mask=np.isnan(columns[3])), pa.array(columns[4])], names=["pid", "graph_id", "x", "esup", "bound"])

    return each_batch(index.rows, work, "pid int, graph_id bigint, x int, esup double, bound double", index.directed)
