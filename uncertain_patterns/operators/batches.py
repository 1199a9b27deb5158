"""Whole graphs in batches: triples, label pairs of paths, embeddings and expected supports as array operations.

A search follows the code edge by edge in all graphs of a batch at once.  It gives the embeddings that the matchers of
``match`` give, and the same supports: of few overlapping edge sets by inclusion and exclusion, of many by the evaluator.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from uncertain_patterns.operators import support
from uncertain_patterns.operators.filters import Filters
from uncertain_patterns.operators.index import BloomShape
from uncertain_patterns.operators.match import View, state_search
from uncertain_patterns.operators.patterns import Code, Triple

#: Edge sets up to which supports are summed for many graphs at once, edges of these (bits of a word), and terms at once.
MOST_AT_ONCE, MOST_BITS, TERMS_AT_ONCE = 8, 62, 1 << 20
#: Edges of the graphs that are worked on together; a larger graph is alone.
EDGES_AT_ONCE = 200_000


@dataclass(frozen=True)
class Evaluator:
    """How one pattern in one graph is evaluated, as ``support.evaluate_sets``."""

    min_sup: float
    evaluator: str = "hybrid"
    eps: float = support.EPS
    delta: float = support.DELTA
    seed: int = 42

    def __call__(self, sets: list[tuple[int, ...]], probability: dict[int, float], salt: int) -> tuple[float, str]:
        return support.evaluate_sets(sets, probability, self.min_sup, self.evaluator, self.eps, self.delta, self.seed ^ salt)

    def exact(self, x: int) -> bool:
        """Whether so many overlapping sets are evaluated exactly, whatever their edges."""
        return self.evaluator == "exact" or self.evaluator == "hybrid" and 2.0 ** (x - 5) / x <= np.log(2 / self.delta) / (self.eps * self.min_sup) ** 2


def symmetries(code: Code) -> int:
    """Maps of a pattern onto itself."""
    steps = [s for k, (i, j, li, (le, way), lj) in enumerate(code) for s in ((i, li, j, lj, le, way, k, 1.0), (j, lj, i, li, le, -way, k, 1.0))]
    return sum(1 for _ in state_search(code, View(steps)))


def _coded(*columns: pa.Array) -> tuple[list[np.ndarray], dict[str | None, int]]:
    coded = pa.chunked_array(columns).combine_chunks().dictionary_encode()
    n = len(coded.dictionary)
    codes = coded.indices.fill_null(n).to_numpy(zero_copy_only=False).astype(np.int64)
    return np.split(codes, np.cumsum([len(c) for c in columns])[:-1]), {**{v: k for k, v in enumerate(coded.dictionary.to_pylist())}, None: n}


def _few(values: np.ndarray, below: int) -> np.ndarray:
    """A stable order; of few values by radix."""
    return np.argsort(values.astype(np.uint16) if below <= 1 << 16 else values, kind="stable")


class Batch:
    """Graphs of a record batch (graph_id, edges)."""

    def __init__(self, batch: pa.RecordBatch, directed: bool = False):
        edges = batch.column("edges")
        self.directed, self.n = directed, batch.num_rows
        self.ids = batch.column("graph_id").to_pylist()
        offsets = edges.offsets.to_numpy()
        lo, self.first = offsets[0], offsets - offsets[0]
        values = edges.values.slice(lo, offsets[-1] - lo)
        field = dict(zip([f.name for f in values.type], values.flatten()))
        number = lambda name: field[name].to_numpy(zero_copy_only=False)
        self.graph = np.repeat(np.arange(self.n), np.diff(self.first))
        self.eid, self.p = number("eid"), number("p")
        (self.lu, self.lv), self.labels = _coded(field["lu"], field["lv"])
        (self.le,), self.kinds = _coded(field["label"])
        self.src, self.dst, self.n_labels = number("src"), number("dst"), len(self.labels)
        self.looks = len(self.kinds) * 2 * self.n_labels
        self._known: dict[Code, tuple[list[np.ndarray], list[np.ndarray]]] = {}

    def _vertices(self) -> tuple[np.ndarray, np.ndarray]:
        """The ends of each edge, by numbers that are the vertex's own in the batch."""
        if not len(self.src):
            return self.src, self.dst
        held = np.diff(self.first) > 0
        most = np.zeros(self.n, np.int64)
        most[held] = np.maximum.reduceat(np.maximum(self.src, self.dst), self.first[:-1][held])
        if min(self.src.min(), self.dst.min()) >= 0 and int(most.max()) <= 4 * len(self.src) and int(most.sum()) <= 8 * len(self.src):
            base = (np.cumsum(most + 1) - most - 1)[self.graph]
            return base + self.src, base + self.dst
        vid, graph = np.concatenate([self.src, self.dst]), np.concatenate([self.graph, self.graph])
        order = np.lexsort((vid, graph))
        new = np.r_[True, (vid[order][1:] != vid[order][:-1]) | (graph[order][1:] != graph[order][:-1])]
        out = np.empty(len(vid), np.int64)
        out[order] = np.cumsum(new) - 1
        return tuple(np.split(out, 2))

    # ---- steps: each edge from both ends, in the order of (vertex, what the step looks like)

    @cached_property
    def _steps(self) -> tuple[np.ndarray, ...]:
        src, dst = self._vertices()
        at, to, la, lb = (np.concatenate(c) for c in ((src, dst), (dst, src), (self.lu, self.lv), (self.lv, self.lu)))
        back = np.zeros(len(at), np.int64)
        back[len(src) :] = self.directed
        look = (np.concatenate([self.le, self.le]) * 2 + back) * self.n_labels + lb
        place = at * self.looks + look
        order = np.argsort(place)
        edge = np.concatenate([np.arange(len(src))] * 2)
        return at[order], to[order], la[order], lb[order], look[order], edge[order], place[order]

    at, to, la, lb, look, edge, place = (property(lambda self, k=k: self._steps[k]) for k in range(7))

    @cached_property
    def _firsts(self) -> tuple[np.ndarray, np.ndarray]:
        first = self.la * self.looks + self.look
        order = _few(first, self.n_labels * self.looks)
        return order, first[order]

    @cached_property
    def _runs(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The distinct places of steps, where the steps of each start, and how many there are."""
        cuts = np.flatnonzero(np.r_[True, self.place[1:] != self.place[:-1]]) if len(self.place) else np.zeros(0, np.int64)
        return self.place[cuts], cuts, np.diff(np.append(cuts, len(self.place)))

    def _found(self, want: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Where the steps of some places start, and how many there are."""
        places, cuts, n = self._runs
        if not len(places):
            return np.zeros(len(want), np.int64), np.zeros(len(want), np.int64)
        k = np.minimum(np.searchsorted(places, want), len(places) - 1)
        return cuts[k], np.where(places[k] == want, n[k], 0)

    # ---- what the index would say

    @cached_property
    def triples(self) -> tuple[np.ndarray, ...]:
        """Coded triples in order, where the postings of each start, and the postings: the graph, the probability that it has
        an edge of the triple, and how many it has."""
        one, two = (self.lu, self.lv) if self.directed else (np.minimum(self.lu, self.lv), np.maximum(self.lu, self.lv))
        triple = (one * self.n_labels + two) * len(self.kinds) + self.le
        order = _few(triple, self.n_labels * self.n_labels * len(self.kinds))
        if not len(order):
            return (np.zeros(0, np.int64),) * 5
        t, g = triple[order], self.graph[order]
        at = np.flatnonzero(np.r_[True, (t[1:] != t[:-1]) | (g[1:] != g[:-1])])
        p = 1 - np.multiply.reduceat(1 - self.p[order], at)
        t = t[at]
        cuts = np.flatnonzero(np.r_[True, t[1:] != t[:-1]])
        return t[cuts], cuts, g[at], p, np.diff(np.append(at, len(order)))

    def postings(self, triple: Triple) -> slice:
        """Where the postings of a triple are."""
        u, v, e = self.coded(triple)
        known, cuts, graphs, _, _ = self.triples
        code = (u * self.n_labels + v) * len(self.kinds) + e
        k = int(np.searchsorted(known, code))
        if min(u, v, e) < 0 or k == len(known) or known[k] != code:
            return slice(0, 0)
        return slice(int(cuts[k]), int(cuts[k + 1]) if k + 1 < len(cuts) else len(graphs))

    def coded(self, triple: Triple) -> tuple[int, int, int]:
        u, v, e = self.labels.get(triple[0], -1), self.labels.get(triple[1], -1), self.kinds.get(triple[2], -1)
        return (u, v, e) if self.directed or u <= v else (v, u, e)

    def p_key(self, triple: Triple, known: dict[Triple, np.ndarray]) -> np.ndarray:
        """For each graph the probability that it has an edge of the triple, 0 where there is none."""
        if triple not in known:
            known[triple] = np.zeros(self.n)
            of, (_, _, graphs, p, _) = self.postings(triple), self.triples
            known[triple][graphs[of]] = p[of]
        return known[triple]

    def n_edges(self, triple: Triple) -> np.ndarray:
        """For each graph its edges of the triple."""
        out = np.zeros(self.n, np.int64)
        of, (_, _, graphs, _, n) = self.postings(triple), self.triples
        out[graphs[of]] = n[of]
        return out

    @cached_property
    def near(self) -> tuple[np.ndarray, np.ndarray]:
        """Where the steps of each vertex start and end."""
        n = int(self.at[-1]) + 1 if len(self.at) else 0
        cuts = np.searchsorted(self.at, np.arange(n + 1))
        return cuts[:-1], cuts[1:]

    def _each(self, rows: np.ndarray, vertices: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Every step from the vertex of each row: the row, and the step."""
        lo, hi = self.near
        n = hi[vertices] - lo[vertices]
        starts = np.repeat(lo[vertices] - np.cumsum(n) + n, n)
        return np.repeat(rows, n), starts + np.arange(n.sum())

    @cached_property
    def _paths2(self) -> tuple[np.ndarray, np.ndarray]:
        """Pairs of coded labels and the graphs that join them by a simple path of two edges (undirected)."""
        row, step = self._each(np.arange(len(self.at)), self.at)
        keep = self.to[row] < self.to[step]
        return self._pairs(self.graph[self.edge[row[keep]]], self.lb[row[keep]], self.lb[step[keep]])

    @cached_property
    def _paths3(self) -> tuple[np.ndarray, np.ndarray]:
        """The same of three edges."""
        middle = np.flatnonzero(self.at < self.to)
        row, left = self._each(middle, self.at[middle])
        keep = self.to[left] != self.to[row]
        row, left = row[keep], left[keep]
        k, right = self._each(np.arange(len(row)), self.to[row])
        keep = (self.to[right] != self.at[row[k]]) & (self.to[right] != self.to[left[k]])
        k, right = k[keep], right[keep]
        return self._pairs(self.graph[self.edge[row[k]]], self.lb[left[k]], self.lb[right])

    def _pairs(self, graph: np.ndarray, one: np.ndarray, two: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        key = np.unique((np.minimum(one, two) * self.n_labels + np.maximum(one, two)) * self.n + graph)
        return key // max(self.n, 1), key % max(self.n, 1)

    def paths(self, length: int) -> tuple[np.ndarray, np.ndarray]:
        return {2: lambda: self._paths2, 3: lambda: self._paths3}[length]()

    @cached_property
    def _by_pair(self) -> dict[int, dict[int, np.ndarray]]:
        return {}

    @cached_property
    def _filters(self) -> dict[int, Filters]:
        return {}

    def filters(self, length: int, shape: BloomShape) -> Filters:
        """The path filters of the graphs; labels of a pair are in the order of their bytes, null ones are in no pair."""
        if length not in self._filters:
            words = sorted((w for w in self.labels if w is not None), key=str.encode)
            place = np.full(self.n_labels, -1, np.int64)
            place[[self.labels[w] for w in words]] = np.arange(len(words))
            pair, graph = self.paths(length)
            one, two = place[pair // self.n_labels], place[pair % self.n_labels]
            named = (one >= 0) & (two >= 0)
            one, two, graph = one[named], two[named], graph[named]
            self._filters[length] = Filters(words, np.minimum(one, two), np.maximum(one, two), graph, self.n, shape)
        return self._filters[length]

    def joined(self, need: tuple[int, str, str], known: dict[tuple, np.ndarray], shape: BloomShape | None = None) -> np.ndarray:
        """The graphs that have a path label pair, or whose filter of a shape says so, as a mask."""
        if need not in known:
            length, *ends = need
            if shape is not None:
                known[need] = self.filters(length, shape).have(*ends)
                return known[need]
            if length not in self._by_pair:
                pair, graph = self.paths(length)
                cuts = np.flatnonzero(np.r_[True, pair[1:] != pair[:-1]]) if len(pair) else np.zeros(0, int)
                self._by_pair[length] = dict(zip(pair[cuts].tolist(), np.split(graph, cuts[1:])))
            a, b = sorted(self.labels.get(end, -1) for end in ends)
            known[need] = np.zeros(self.n, bool)
            known[need][self._by_pair[length].get(a * self.n_labels + b, np.zeros(0, int)) if a >= 0 else np.zeros(0, int)] = True
        return known[need]

    # ---- embeddings and supports

    def embeddings(self, code: Code, keep: bool = True) -> tuple[list[np.ndarray], list[np.ndarray]]:
        """Every map of a pattern: a column for each vertex, and one for each edge.  ``keep``: those of prefixes are kept and
        used; without, the search is made from scratch."""
        if keep and code in self._known:
            return self._known[code]
        i, j, li, (le, way), lj = code[-1]
        look = (self.kinds.get(le, -1) * 2 + (way < 0)) * self.n_labels + self.labels.get(lj, -1)
        if le not in self.kinds or lj not in self.labels or li not in self.labels:
            look = -1
        if len(code) == 1:
            first = self.labels.get(li, -1) * self.looks + look if look >= 0 else -1
            by_first, sorted_firsts = self._firsts
            lo, hi = np.searchsorted(sorted_firsts, [first, first + 1])
            steps = by_first[lo:hi]
            out = [self.at[steps], self.to[steps]], [self.edge[steps]]
        else:
            vertices, edges = self.embeddings(code[:-1], keep)
            if look < 0:
                vertices, edges = [v[:0] for v in vertices], [e[:0] for e in edges]
            want = vertices[i] * self.looks + look
            lo, n = self._found(want)
            row = np.repeat(np.arange(len(n)), n)
            step = np.repeat(lo - np.cumsum(n) + n, n) + np.arange(len(row))
            to = self.to[step]
            fits = np.logical_and.reduce([to != v[row] for v in vertices]) if i < j else to == vertices[j][row]
            row, step, to = row[fits], step[fits], to[fits]
            out = [*(v[row] for v in vertices), *([to] if i < j else [])], [*(e[row] for e in edges), self.edge[step]]
        if keep:
            self._known[code] = out
        return out

    def forget(self, codes: Iterable[Code]) -> None:
        for code in codes:
            self._known.pop(code, None)

    def sets(self, code: Code, symmetric: bool, asked: np.ndarray | None = None, keep: bool = True) -> np.ndarray:
        """The distinct edge sets of a pattern as rows, graph by graph; ``asked``: a mask of graphs."""
        _, edges = self.embeddings(code, keep)
        rows = np.stack(edges, axis=1)
        if asked is not None:
            rows = rows[asked[self.graph[rows[:, 0]]]]
        if symmetric:
            rows = np.sort(rows, axis=1)
            rows = rows[np.lexsort(rows.T[::-1])]
        else:
            rows = rows[np.argsort(rows[:, 0])] if len(rows) else rows  # edges are numbered graph by graph
        if symmetric and len(rows):
            rows = rows[np.r_[True, (rows[1:] != rows[:-1]).any(1)]]
        return rows

    def supports(self, code: Code, rows: np.ndarray, evaluate: Evaluator) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(graphs, x, esup, route, where their rows start) of the graphs that hold a pattern."""
        graph = self.graph[rows[:, 0]] if len(rows) else np.zeros(0, int)
        at = np.flatnonzero(np.r_[True, graph[1:] != graph[:-1]]) if len(rows) else np.zeros(0, int)
        x = np.diff(np.append(at, len(rows)))
        esup, route = np.zeros(len(at)), np.full(len(at), "closed", object)
        p = self.p[rows].prod(axis=1) if len(rows) else np.zeros(0)
        esup[x == 1] = p[at[x == 1]]
        for k in np.unique(x[x > 1]):
            chosen = np.flatnonzero(x == k)
            if k <= MOST_AT_ONCE and k * rows.shape[1] <= MOST_BITS and evaluate.exact(int(k)):
                esup[chosen], overlap = _any_of(rows[at[chosen][:, None] + np.arange(k)], self.p)
                route[chosen[overlap]] = "exact"
                continue
            for c in chosen:
                some = rows[at[c] : at[c] + k]
                sets = sorted(tuple(sorted(int(e) for e in s)) for s in self.eid[some])
                probability = dict(zip(self.eid[some].ravel().tolist(), self.p[some].ravel().tolist()))
                esup[c], route[c] = evaluate(sets, probability, zlib.crc32(f"{self.ids[graph[at[c]]]} {code}".encode()))
        return graph[at], x, esup, route, at


def _any_of(sets: np.ndarray, p: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Probability that one of some edge sets exists, for many graphs (graph, set, edge) at once, and whether sets of a graph
    overlap: by inclusion and exclusion, an edge counts once in a union.  A union with one set more is the union before and the
    edges that it lacks, so the terms are doubled set by set."""
    n, x, k = sets.shape
    flat = sets.reshape(n, x * k)
    place = (flat[:, :, None] == flat[:, None, :]).argmax(2)  # the first place of the same edge
    overlap = (place != np.arange(x * k)).any(1)
    bit, q, out = np.int64(1) << place, p[flat], np.zeros(n)
    for lo in range(0, n, max(1, TERMS_AT_ONCE >> x)):
        some = slice(lo, lo + max(1, TERMS_AT_ONCE >> x))
        union, term = np.zeros((len(bit[some]), 1), np.int64), np.ones((len(bit[some]), 1))
        for c in range(x):
            more, less = union, -term
            for e in range(c * k, c * k + k):
                b = bit[some, e : e + 1]
                less = np.where(union & b, less, less * q[some, e : e + 1])
                more = more | b
            union, term = np.concatenate([union, more], axis=1), np.concatenate([term, less], axis=1)
        out[some] = -term[:, 1:].sum(axis=1)
    return out, overlap


def each_batch(rows: DataFrame, work: Callable[[Batch], pa.RecordBatch | None], schema: str, directed: bool = False, at_once: int = EDGES_AT_ONCE) -> DataFrame:
    """``work`` on batches of ``rows`` (graph_id, edges)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        n = 0
        for batch in batches:
            offsets = batch.column("edges").offsets.to_numpy()
            lo = 0
            while lo < batch.num_rows:
                hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + at_once - n, "right")) - 1)
                held.append(batch.slice(lo, hi - lo))
                n += int(offsets[hi] - offsets[lo])
                lo = hi
                if n >= at_once or lo < batch.num_rows:
                    yield from done(held)
                    held, n = [], 0
        if held:
            yield from done(held)

    def done(held: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = work(Batch(pa.Table.from_batches(held).combine_chunks().to_batches()[0], directed))
        if out is not None and out.num_rows:
            yield out

    return rows.mapInArrow(run, schema)
