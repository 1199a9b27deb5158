"""Uncertain graphs from raw edges, by batches of whole graphs: merging, numbering and labelling as array operations."""

from __future__ import annotations

import math
from collections.abc import Iterator
from decimal import ROUND_HALF_UP, Decimal

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

GRAPH = "graph_id bigint, edges array<struct<eid:int,src:bigint,dst:bigint,label:string,p:double,lu:string,lv:string>>"
#: Raw edges that are worked on at once; a graph of more is taken whole.
BATCH_EDGES = 200_000
_NO_GRAPH = -(1 << 63)


def _ordered(*columns: pa.Array) -> tuple[list[np.ndarray], pa.Array]:
    """Columns of strings as places in the ordered list of their values (by bytes), -1 for null, and that list."""
    coded = pa.chunked_array(columns).combine_chunks().dictionary_encode()
    order = pc.sort_indices(coded.dictionary).to_numpy()
    place = np.empty(len(order) + 1, np.int64)
    place[order], place[-1] = np.arange(len(order)), -1
    codes = place[coded.indices.fill_null(len(order)).to_numpy(zero_copy_only=False)]
    return np.split(codes, np.cumsum([len(c) for c in columns])[:-1]), coded.dictionary.take(pa.array(order))


def _order(*columns: np.ndarray) -> np.ndarray:
    """Rows by columns of small numbers, the first one first; as one key where it fits 62 bits."""
    low = [int(c.min()) for c in columns]
    spans = [int(c.max()) - lo + 1 for c, lo in zip(columns, low)]
    if math.prod(spans) >= 1 << 62:
        return np.lexsort(columns[::-1])
    key = np.zeros(len(columns[0]), np.int64)
    for c, lo, span in zip(columns, low, spans):
        key = key * span + (c - lo)
    return np.argsort(key)


def _starts(*columns: np.ndarray) -> np.ndarray:
    """Where sorted rows differ from the row before."""
    new = np.ones(len(columns[0]), bool)
    new[1:] = np.logical_or.reduce([c[1:] != c[:-1] for c in columns])
    return np.flatnonzero(new)


def _six_places(p: np.ndarray) -> np.ndarray:
    """Rounded as Spark rounds doubles: halves of the shortest decimal form go up."""
    p = np.maximum(p, 1e-6)
    scaled = p * 1e6
    out = np.floor(scaled + 0.5) / 1e6
    for k in np.flatnonzero(np.abs(scaled - np.floor(scaled) - 0.5) < 1e-6):
        out[k] = float(Decimal(repr(float(p[k]))).quantize(Decimal("0.000001"), ROUND_HALF_UP))
    return out


def graphs_of(raw: pa.RecordBatch, directed: bool) -> pa.RecordBatch:
    """GRAPH of the raw edges of whole graphs."""
    ids = raw.column("graph_id").fill_null(_NO_GRAPH).to_numpy(zero_copy_only=False)
    at = _starts(ids)
    ids, graph = ids[at], np.repeat(np.arange(len(at)), np.diff(np.append(at, len(ids))))  # graphs by their place
    (u, v), _ = _ordered(raw.column("u_key"), raw.column("v_key"))
    (lu, lv), names = _ordered(raw.column("u_label"), raw.column("v_label"))
    (le,), kinds = _ordered(raw.column("e_label"))
    p, none = raw.column("p").to_numpy(zero_copy_only=False), len(names)
    lu, lv = np.where(lu < 0, none, lu), np.where(lv < 0, none, lv)  # the least label of an end is not null if any is not
    if not directed:
        swap = u > v
        u, v, lu, lv = np.where(swap, v, u), np.where(swap, u, v), np.where(swap, lv, lu), np.where(swap, lu, lv)
    # parallel edges of a label
    order = _order(graph, u, v, le)
    graph, u, v, le, lu, lv, p = (c[order] for c in (graph, u, v, le, lu, lv, p))
    at = _starts(graph, u, v, le)
    p = np.where(np.diff(np.append(at, len(p))) == 1, p[at], 1 - np.multiply.reduceat(1 - p, at))
    lu, lv = np.minimum.reduceat(lu, at), np.minimum.reduceat(lv, at)
    graph, u, v, le = (c[at] for c in (graph, u, v, le))
    # of several labels on a pair the likeliest, then the least
    at = _starts(graph, u, v)
    if len(at) < len(graph):
        order = np.lexsort((lv, lu, le, -p, v, u, graph))
        graph, u, v, le, lu, lv, p = (c[order][at] for c in (graph, u, v, le, lu, lv, p))
    # vertices: both ends, numbered within the graph in the order of their keys
    graphs, key, label = np.concatenate([graph, graph]), np.concatenate([u, v]), np.concatenate([lu, lv])
    order = _order(graphs, key)
    at = _starts(graphs[order], key[order])
    number = np.repeat(np.arange(len(at)), np.diff(np.append(at, len(order))))
    first = _starts(graphs[order][at])
    vid = 1 + np.arange(len(at)) - np.repeat(first, np.diff(np.append(first, len(at))))
    least = np.minimum.reduceat(label[order], at)
    vertex = np.empty(len(order), np.int64)
    vertex[order] = number
    src, dst = np.split(vid[vertex], 2)
    lu, lv = np.split(least[vertex], 2)
    order = _order(graph, src, dst)
    graph, src, dst, le, lu, lv, p = (c[order] for c in (graph, src, dst, le, lu, lv, p))
    first = _starts(graph)
    eid = 1 + np.arange(len(graph)) - np.repeat(first, np.diff(np.append(first, len(graph))))
    text = lambda values, codes, null: values.take(pa.array(codes, mask=codes == null)).cast(pa.string())
    columns = (pa.array(eid.astype(np.int32)), pa.array(src), pa.array(dst), text(kinds, le, -1), pa.array(_six_places(p)), text(names, lu, none), text(names, lv, none))
    edges = pa.StructArray.from_arrays(list(columns), names=["eid", "src", "dst", "label", "p", "lu", "lv"])
    ids = ids[graph[first]]
    offsets = pa.array(np.append(first, len(graph)).astype(np.int32))
    return pa.RecordBatch.from_arrays([pa.array(ids, mask=ids == _NO_GRAPH), pa.ListArray.from_arrays(offsets, edges)], names=["graph_id", "edges"])


def graphs(raw: DataFrame, directed: bool) -> DataFrame:
    """GRAPH of raw edges of which those of a graph follow each other in one task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        n = 0
        for batch in batches:
            if not batch.num_rows:
                continue
            held.append(batch)
            n += batch.num_rows
            if n >= BATCH_EDGES:
                whole = pa.Table.from_batches(held).combine_chunks().to_batches()[0]
                graph = whole.column("graph_id").fill_null(_NO_GRAPH).to_numpy(zero_copy_only=False)
                last = int(_starts(graph)[-1])  # the last graph may go on
                if last:
                    yield graphs_of(whole.slice(0, last), directed)
                held, n = [whole.slice(last)], whole.num_rows - last
        if n:
            yield graphs_of(pa.Table.from_batches(held).combine_chunks().to_batches()[0], directed)

    return raw.mapInArrow(run, GRAPH)
