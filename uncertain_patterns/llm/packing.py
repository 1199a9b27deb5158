"""Operator 4: best-fit packing with certified bounds.

Documents become token ids; those longer than a sequence are cut into pieces of its capacity.  Full pieces stand
alone.  The others are dealt evenly into partitions; each packs its own by best-fit decreasing and proves a lower
bound on its bin count with dual feasible functions.  A partition that meets its bound gives up only its emptiest bin
(what partitions have over adds up to whole bins).  One with a gap gives up its worst bins, some for each bin over the
bound.  Documents given up meet the ones of other partitions, fewer and fewer, and are packed again, until one
partition or no round is left.  Every document is placed exactly once.

``certificate`` proves the result as a whole: the same bounds over the lengths of all pieces.  The gap that is left is
what the bound or the packing misses; either may be not tight.

Defined cases: null or empty text is the end id alone (one token); repeated rows are packed each by itself; an empty
table gives no rows; other columns are not read; pieces of equal length are taken in order of their row.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uncertain_patterns.llm.storage import frugal, set_aside, staged
from uncertain_patterns.llm.stretches import slices
from uncertain_patterns.llm.word_encoder import word_encoder

#: Pieces of a partition, about, and partitions of the first round where a thousand pieces each are left for so many.
PARTITION_PIECES, FIRST_PARTITIONS = 50_000, 16
#: In the last of so many rounds nothing is given up.
MOST_ROUNDS = 30


def token_pieces(docs: DataFrame, tokenizer: str, capacity: int, end_id: int | None = 1, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32[, ids]) of each piece of at most ``capacity`` tokens; no shuffle."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = word_encoder(tokenizer)
        for batch in batches:
            for part in slices(batch, 1):
                rows = []
                texts = [t or "" for t in part.column(1).to_pylist()]
                for doc_id, payload in zip(part.column(0).to_pylist(), encoder.encode(texts, end_id)):
                    for k, start in enumerate(range(0, len(payload), 4 * capacity)):
                        ids = payload[start : start + 4 * capacity]
                        rows.append((doc_id, k, start // 4, len(ids) // 4, zlib.crc32(ids), ids))
                columns = list(zip(*rows)) or [()] * 6
                kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in list(zip(columns, kinds))[: 5 + with_ids]], names=["doc_id", "piece", "start", "length", "ids_crc32", "ids"][: 5 + with_ids])

    chosen = docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return chosen.mapInArrow(frugal(cut), "doc_id bigint, piece int, start bigint, length bigint, ids_crc32 bigint" + ", ids binary" * with_ids)


def lower_bound(lengths: np.ndarray, capacity: int, counts: np.ndarray | None = None) -> int:
    """The largest bound on the bin count over two families of dual feasible functions, and the plain sum; ``counts``:
    how often each (distinct) length occurs."""
    sizes, n = np.unique(lengths, return_counts=True) if counts is None else (lengths, counts)
    if not len(sizes):
        return 0
    best = -(-int(sizes @ n) // capacity)
    for eps in {0, *sizes[sizes <= capacity // 2].tolist()}:
        # sizes over capacity - eps count whole, sizes under eps not at all
        value = np.where(sizes > capacity - eps, capacity, np.where(sizes < eps, 0, sizes))
        best = max(best, -(-int(value @ n) // capacity))
    for k in range(1, 33):
        # steps of 1/k, in units of 1/(k * capacity); a size on a step keeps its value
        steps = (k + 1) * sizes
        value = np.where(steps % capacity == 0, sizes * k, steps // capacity * capacity)
        best = max(best, -(-int(value @ n) // (k * capacity)))
    return best


def best_fit_decreasing(lengths: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray]:
    """Bin and offset of each length.  Bins are found by their room: a bit for each room that some open bin has."""
    order = np.argsort(-lengths, kind="stable")
    bins, offsets = np.empty(len(lengths), np.int64), np.empty(len(lengths), np.int64)
    open_bins: list[list[int]] = [[] for _ in range(capacity + 1)]
    rooms, n = 0, 0
    for i in order.tolist():
        size = int(lengths[i])
        fitting = rooms >> size
        if fitting:
            room = size + (fitting & -fitting).bit_length() - 1
            b = open_bins[room].pop()
            if not open_bins[room]:
                rooms ^= 1 << room
        else:
            room, b, n = capacity, n, n + 1
        bins[i], offsets[i] = b, capacity - room
        left = room - size
        if left:
            open_bins[left].append(b)
            rooms |= 1 << left
    return bins, offsets


def pack_partition(lengths: np.ndarray, capacity: int, last: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray, int]:
    """Bin, offset, whether given up, and the bound.  Given up: the emptiest bins, some for each bin over the bound."""
    bins, offsets = best_fit_decreasing(lengths, capacity)
    n, bound = int(bins.max(initial=-1)) + 1, lower_bound(lengths, capacity)
    gap = n - bound
    room = capacity - np.bincount(bins, lengths, n).astype(np.int64)
    given = np.zeros(n, bool)
    # whole gaps of partitions add up to bins that can be saved; so do their emptiest bins, even without a gap
    worst = np.argsort(-room, kind="stable")[: 1 if gap <= 0 else 4 * gap + 4]
    given[worst[room[worst] > 0]] = not last
    return bins, offsets, given[bins], bound


def bucket_packer(capacity: int, turn: int, last: bool) -> Callable[[pd.DataFrame], pd.DataFrame]:
    """Packs the rows (uid, length, bucket) of one partition; sequence ids hold the round, the partition and the bin."""

    def pack_bucket(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values(["length", "uid"], ascending=[False, True])
        bins, offsets, given, bound = pack_partition(rows["length"].to_numpy(), capacity, last)
        ids = (np.int64(turn) << 56) + (rows["bucket"].to_numpy() << 24) + bins
        return pd.DataFrame({"uid": rows["uid"], "length": rows["length"], "sequence_id": ids, "offset": offsets, "given": given, "bound": bound})

    return pack_bucket


def pack(pieces: DataFrame, capacity: int) -> DataFrame:
    """``pieces`` (any columns, with ``length`` of 1..capacity) with ``sequence_id`` and ``offset``.

    Each round is one exchange of (row number, length) dealt by a hash, so that partitions are even whatever the
    documents are, and is staged; later rounds hold only what was given up.
    """
    pieces = set_aside(pieces, ("uid", "sequence_id", "offset"))
    pieces = staged(pieces.withColumn("uid", F.monotonically_increasing_id()), "pieces")
    left = pieces.where(F.col("length") < capacity).select("uid", "length")
    n, first, placed, turn = left.count(), True, [], 0
    while n:
        buckets = max(1, min(FIRST_PARTITIONS, n // 1000) if first else 1, -(-n // PARTITION_PIECES))
        last = buckets == 1 or turn == MOST_ROUNDS - 1
        dealt = left.withColumn("bucket", F.pmod(F.xxhash64("uid", F.lit(turn)), F.lit(buckets)))
        done = staged(dealt.groupBy("bucket").applyInPandas(bucket_packer(capacity, turn, last), "uid bigint, length bigint, sequence_id bigint, offset bigint, given boolean, bound bigint"), "packed")
        placed.append(done.where(~F.col("given")).select("uid", "sequence_id", "offset"))
        left, first, turn = done.where("given").select("uid", "length"), False, turn + 1
        n = 0 if last else left.count()
    whole = pieces.where(F.col("length") == capacity).withColumns({"sequence_id": -1 - F.col("uid"), "offset": F.lit(0).cast("bigint")})
    if not placed:
        return whole.drop("uid")
    places = placed[0]
    for more in placed[1:]:
        places = places.unionByName(more)
    return pieces.where(F.col("length") < capacity).join(places, "uid").unionByName(whole).drop("uid")


def certificate(packed: DataFrame, capacity: int) -> DataFrame:
    """One row: sequences used, the bound below which no packing of the same pieces can go, and the gap between them.
    What reaches the driver is a count for each length, at most ``capacity`` of them."""
    sizes = packed.groupBy("length").count().collect()
    n = packed.select("sequence_id").distinct().count()
    whole = sum(r["count"] for r in sizes if r["length"] == capacity)
    rest = [r for r in sizes if r["length"] < capacity]
    bound = whole + lower_bound(np.array([r["length"] for r in rest], np.int64), capacity, np.array([r["count"] for r in rest], np.int64))
    return packed.sparkSession.createDataFrame([(n, bound, n - bound)], "n_sequences bigint, bound bigint, gap bigint")


def pack_documents(docs: DataFrame, tokenizer: str, capacity: int = 4096, end_id: int | None = 1, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32[, ids], sequence_id, offset) of every piece."""
    return pack(token_pieces(docs, tokenizer, capacity, end_id, id_col, text_col, with_ids), capacity)
