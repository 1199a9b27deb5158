"""Operator 7: repeated substrings removed, exactly, with a column-wise construction over aligned documents.

Every ``LENGTH``-byte string that starts at two places or more is removed at all of them.

A string's anchor is the least-hashed ``GRAM``-byte gram in it (the first of equal ones), so equal strings have equal
anchors at equal distances, and about every 75th byte is an anchor of some strings.  One pass over the texts yields the
anchors with the strings that are theirs: a stretch of places before the anchor, called its context.  Only contexts
whose anchor occurs twice go on.

* Contexts equal as a whole, by a 128-bit digest of their bytes, are settled: all their strings repeat.
* Distinct contexts of an anchor are compared symbol by symbol.  They are short documents aligned at the anchor; each
  round inserts one symbol per document, from the last column to the first, and updates the order of their suffixes
  (the collection's Burrows-Wheeler transform is the symbols in that order) and the common prefixes of neighbours.  A
  string repeats exactly if the common prefix with a neighbour in that order reaches LENGTH.
* An anchor with more than ``MANY_CONTEXTS`` distinct contexts is spread out: the hashes of its strings are counted
  with map-side combination.

Memory is bounded by blocks of contexts; between steps everything is in sequential files in the shared folder.  Texts
never move: contexts and spans are exchanged by row address (see ``side_files``).

Defined cases: null text is empty; texts shorter than LENGTH have nothing to remove; repeated rows repeat each other;
overlapping occurrences in one document count; an empty table gives no rows; other columns stay.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uncertain_patterns.llm.hot_keys import join_counted
from uncertain_patterns.llm.side_files import address_of, addressed, lookup, scan_of, write_side
from uncertain_patterns.llm.storage import frugal, staged

LENGTH, GRAM = 200, 50
SPAN = LENGTH - GRAM + 1
COLUMNS = 2 * LENGTH - GRAM
SEGMENT = 1 << 17
MANY_CONTEXTS = 50_000
BLOCK_CONTEXTS = 16_384
SLICE = 128
BASE = np.uint64(0xD6E8FEB86659FD93)
_inverse = np.uint64(pow(int(BASE), -1, 2**64))
_powers: list[np.ndarray] = []


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of BASE and of its inverse, below ``n``."""
    if not _powers or len(_powers[0]) < n:
        size = max(n, 1 << 16)
        _powers[:] = [np.multiply.accumulate(np.r_[np.uint64(1), np.full(size, b)]) for b in (BASE, _inverse)]
    return _powers[0][:n], _powers[1][:n]


def mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(32))) * np.uint64(0x9FB21C651E98DF25)
    return h ^ (h >> np.uint64(29))


def sliding_least(x: np.ndarray, w: int) -> np.ndarray:
    """Least value of each w neighbours, by running minima of blocks from both sides."""
    n = len(x)
    blocks = np.r_[x, np.full(-n % w, np.iinfo(x.dtype).max, x.dtype)].reshape(-1, w)
    ahead = np.minimum.accumulate(blocks, axis=1).ravel()
    back = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(back[: n - w + 1], ahead[w - 1 : n])


def anchors(data: bytes) -> tuple[np.ndarray, ...]:
    """(hash, place, first and last start of its strings) of each anchor of a text."""
    data = np.frombuffer(data, np.uint8)
    found = []
    for at in range(0, max(0, len(data) - LENGTH + 1), SEGMENT):
        part = data[at : at + SEGMENT + LENGTH - 1]
        up, down = powers(len(part) + 1)
        sums = np.empty(len(part) + 1, np.uint64)
        sums[0] = 0
        np.cumsum((part.astype(np.uint64) + np.uint64(1)) * up[:-1], out=sums[1:])
        grams = mix((sums[GRAM:] - sums[:-GRAM]) * down[: len(part) - GRAM + 1])
        # the place in the low bits makes the first of equal hashes the least
        keys = (grams >> np.uint64(20) << np.uint64(20)) | np.arange(len(grams), dtype=np.uint64)
        chosen = (sliding_least(keys, SPAN) & np.uint64((1 << 20) - 1)).astype(np.int64)
        first = np.flatnonzero(np.r_[True, chosen[1:] != chosen[:-1]])
        last = np.r_[first[1:], len(chosen)] - 1
        place = chosen[first]
        found.append((grams[place].view(np.int64), place + at, first + at, last + at))
    return tuple(np.concatenate(c) for c in zip(*found)) if found else tuple(np.array([], np.int64) for _ in range(4))


def context_digests(data: bytes, place: np.ndarray, first: np.ndarray, last: np.ndarray) -> list[bytes]:
    """128 bits of each context: its bytes and where its anchor is."""
    made = zip((place - first).tolist(), first.tolist(), (last + LENGTH).tolist())
    return [hashlib.blake2b(data[lo:hi], digest_size=16, salt=before.to_bytes(8, "little")).digest() for before, lo, hi in made]


def repeated_starts(contexts: np.ndarray, group: np.ndarray) -> np.ndarray:
    """(contexts, SPAN) booleans: whether the string from each of the first SPAN columns occurs in another row of the
    same group.  ``contexts``: rows of COLUMNS symbols aligned at the anchor; rows of a group (0, 1 ..) follow each other.

    One symbol per row and round, from the right.  ``order`` has the rows by group and suffix; ``common[i]`` is the
    common prefix of the suffixes of order[i - 1] and order[i].
    """
    n = len(contexts)
    order, common = np.arange(n), np.full(n + 1, COLUMNS, np.int32)
    common[np.flatnonzero(np.r_[True, group[1:] != group[:-1], True])] = 0
    common[:-1][common[:-1] == COLUMNS] = 0  # empty suffixes have nothing in common, but are in one order
    out = np.zeros((n, SPAN), bool)
    narrow = group.astype(np.uint16) if n and group[-1] < 65536 else group
    for column in range(COLUMNS - 1, -1, -1):
        symbols = contexts[order, column].astype(np.uint16)
        # a stable sort by symbol, then by group, keeps suffixes of equal first symbols in order
        by_symbol = np.argsort(symbols, kind="stable")
        moved = by_symbol[np.argsort(narrow[order][by_symbol], kind="stable")]
        new_order, new_symbols = order[moved], symbols[moved]
        same = np.r_[False, (new_symbols[1:] == new_symbols[:-1]) & (group[new_order[1:]] == group[new_order[:-1]])]
        at = np.flatnonzero(same)
        new_common = np.zeros(n + 1, np.int32)
        if len(at):
            # the least common prefix on the way from the one before, in the old order
            bounds = np.empty(2 * len(at), np.int64)
            bounds[::2], bounds[1::2] = moved[at - 1] + 1, moved[at] + 1
            new_common[at] = np.minimum.reduceat(common, bounds)[::2] + 1
        order, common = new_order, new_common
        if column < SPAN:
            out[order, column] = np.maximum(common[:-1], common[1:]) >= LENGTH
    return out


def runs(flags: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, first, last) of each run of true values of each row."""
    edge = np.diff(np.pad(flags.astype(np.int8), ((0, 0), (1, 1))), axis=1)
    row, first = np.nonzero(edge == 1)
    return row, first, np.nonzero(edge == -1)[1] - 1


ANCHORS = "_file bigint, _row bigint, anchors array<struct<hash:bigint,context:binary,place:bigint,first:bigint,last:bigint>>"


def find_anchors(docs: DataFrame, text_col: str) -> DataFrame:
    kind = pa.list_(pa.struct([("hash", pa.int64()), ("context", pa.binary()), *((c, pa.int64()) for c in ("place", "first", "last"))]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, SLICE):
                part = batch.slice(lo, SLICE)
                found, digests = [], []
                for text in part.column(2).to_pylist():
                    data = (text or "").encode()
                    found.append(anchors(data))
                    digests += context_digests(data, *found[-1][1:])
                ends = np.cumsum([0, *(len(f[0]) for f in found)])
                hashes, place, first, last = (pa.array(np.concatenate(c)) for c in zip(*found))
                flat = pa.StructArray.from_arrays([hashes, pa.array(digests, pa.binary()), place, first, last], fields=list(kind.value_type))
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), flat, type=kind)], names=["_file", "_row", "anchors"])

    return docs.select(*address_of(docs), F.col(text_col).cast("string")).mapInArrow(frugal(run), ANCHORS)


def cut_contexts(docs: DataFrame, folder: str, n: int, text_col: str) -> DataFrame:
    """(hash, context, n_contexts, before, lo, hi, bytes) of each wanted context, from its row's text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, SLICE):
                part, out = batch.slice(lo, SLICE), []
                for i, wanted in lookup(part, folder, n).items():
                    data = (part.column(2)[i].as_py() or "").encode()
                    out += [(h, c, m, p - first, p - last, data[first : last + LENGTH]) for h, c, m, p, first, last in wanted]
                if out:
                    kinds = (pa.int64(), pa.binary(), pa.int64(), pa.int16(), pa.int16(), pa.binary())
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), kinds)], names=["hash", "context", "n_contexts", "most", "least", "bytes"])

    return docs.select(*address_of(docs), F.col(text_col).cast("string")).mapInArrow(frugal(run), "hash bigint, context binary, n_contexts bigint, most smallint, least smallint, bytes binary")


REPEATS = "hash bigint, context binary, least smallint, most smallint"


def compare_contexts(contexts: DataFrame) -> DataFrame:
    """(hash, context, least, most): runs of distances before the anchor at which a context's string is in another one."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        for batch in batches:
            rows = list(zip(*(c.to_pylist() for c in batch.columns)))
            for row in rows:
                if len(held) >= BLOCK_CONTEXTS and row[0] != held[-1][0]:
                    yield from compare(held)
                    held = []
                held.append(row)
        if held:
            yield from compare(held)

    def compare(rows: list[tuple]) -> Iterator[pa.RecordBatch]:
        table = np.full((len(rows), COLUMNS), 256, np.uint16)
        for i, (_, _, most, _, data) in enumerate(rows):
            table[i, SPAN - 1 - most : SPAN - 1 - most + len(data)] = np.frombuffer(data, np.uint8)
        hashes, most, least = (np.array([r[k] for r in rows], np.int64) for k in (0, 2, 3))
        flags = repeated_starts(table, np.cumsum(np.r_[0, hashes[1:] != hashes[:-1]]))
        distance = SPAN - 1 - np.arange(SPAN)
        flags &= (distance >= least[:, None]) & (distance <= most[:, None])
        row, first, last = runs(flags)
        if len(row):
            yield pa.RecordBatch.from_arrays([pa.array(hashes[row]), pa.array([rows[i][1] for i in row.tolist()], pa.binary()), pa.array(SPAN - 1 - last, pa.int16()), pa.array(SPAN - 1 - first, pa.int16())], names=["hash", "context", "least", "most"])

    few = contexts.where(F.col("n_contexts") <= MANY_CONTEXTS).select("hash", "context", "most", "least", "bytes")
    return few.repartition("hash").sortWithinPartitions("hash").mapInArrow(frugal(run), REPEATS)


def count_strings(contexts: DataFrame) -> DataFrame:
    """The same for anchors with very many contexts: the strings' own hashes are counted."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in zip(*(c.to_pylist() for c in batch.columns)):
                h, context, most, least, data = row
                at = range(most - least + 1)
                digests = [hashlib.blake2b(data[i : i + LENGTH], digest_size=16, key=h.to_bytes(8, "little", signed=True)).digest() for i in at]
                yield pa.RecordBatch.from_pydict({"hash": [h] * len(at), "context": pa.array([context] * len(at), pa.binary()), "distance": pa.array([most - i for i in at], pa.int16()), "digest": pa.array(digests, pa.binary())})

    many = contexts.where(F.col("n_contexts") > MANY_CONTEXTS).select("hash", "context", "most", "least", "bytes")
    strings = staged(many.mapInArrow(frugal(run), "hash bigint, context binary, distance smallint, digest binary"), "strings")
    repeated = strings.groupBy("hash", "distance", "digest").agg(F.count("*").alias("n")).where("n > 1").drop("n")
    return strings.join(repeated, ["hash", "distance", "digest"]).select("hash", "context", F.col("distance").alias("least"), F.col("distance").alias("most"))


def repeated_spans(docs: DataFrame, text_col: str) -> DataFrame:
    """(_file, _row, start, end) of bytes covered by repeated strings; spans of a row may overlap.  ``docs``: a scan."""
    found = staged(find_anchors(docs, text_col), "anchors")
    total = found.agg(F.coalesce(F.sum(F.size("anchors")), F.lit(0))).first()[0]
    repeated = found.select(F.explode("anchors.hash").alias("hash")).groupBy("hash").agg(F.count("*").alias("n")).where("n > 1")
    each = found.select("_file", "_row", F.explode("anchors").alias("a")).select("_file", "_row", "a.*")
    met = staged(join_counted(each, repeated, ["hash"], total).drop("n"), "met")
    distinct = staged(met.groupBy("hash", "context").agg(F.count("*").alias("n"), F.min(F.struct("_file", "_row", "place", "first", "last")).alias("at")), "contexts")
    several = distinct.groupBy("hash").agg(F.count("*").alias("n_contexts")).where("n_contexts > 1")
    wanted = join_counted(distinct, several, ["hash"], distinct.count(), "n_contexts").select("at._file", "at._row", "hash", "context", "n_contexts", "at.place", "at.first", "at.last")
    contexts = staged(cut_contexts(docs, *write_side(wanted, "wanted"), text_col), "cut")
    repeats = compare_contexts(contexts)
    if not several.where(F.col("n_contexts") > MANY_CONTEXTS).isEmpty():
        repeats = repeats.unionByName(count_strings(contexts))
    whole = distinct.where("n > 1").select("hash", "context", F.lit(0).cast("smallint").alias("least"), F.lit(SPAN - 1).cast("smallint").alias("most"))
    # a context has one row for each run of its repeated strings, all of them here
    runs_of = repeats.unionByName(whole).groupBy("hash", "context").agg(F.collect_set(F.struct("least", "most")).alias("runs"))
    runs_of = staged(runs_of.join(distinct.select("hash", "context", "n"), ["hash", "context"]), "runs")
    places = join_counted(met, runs_of, ["hash", "context"], total).withColumn("r", F.explode("runs"))
    start = F.greatest("first", F.col("place") - F.col("r.most"))
    return places.select("_file", "_row", start.alias("start"), (F.least("last", F.col("place") - F.col("r.least")) + LENGTH).alias("end"))


def merge_spans(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for start, end in sorted(spans):
        if out and start <= out[-1][1]:
            out[-1] = (out[-1][0], max(end, out[-1][1]))
        else:
            out.append((start, end))
    return out


def with_spans(docs: DataFrame, text_col: str, schema, make: Callable[[pa.RecordBatch, list[bytes], list[list[tuple[int, int]]]], pa.RecordBatch]) -> DataFrame:
    """Map over ``docs`` with each row's text as bytes and its merged spans; the address columns come last."""
    folder, n = write_side(repeated_spans(docs, text_col), "spans")
    at = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, SLICE):
                part = batch.slice(lo, SLICE)
                address = part.select([part.num_columns - 2, part.num_columns - 1])
                known = lookup(address, folder, n)
                spans = [merge_spans(known.get(i, [])) for i in range(part.num_rows)]
                yield make(part.select(list(range(part.num_columns - 2))), [(t or "").encode() for t in part.column(at).to_pylist()], spans)

    return addressed(docs).mapInArrow(frugal(run), schema)


def kept_bytes(data: bytes, spans: list[tuple[int, int]]) -> bytes:
    at, out = 0, []
    for start, end in spans:
        out.append(data[at:start])
        at = end
    return b"".join([*out, data[at:]])


def removal_digests(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256) of each row."""

    def make(part: pa.RecordBatch, texts: list[bytes], spans: list[list[tuple[int, int]]]) -> pa.RecordBatch:
        columns = {
            "doc_id": part.column(0).cast(pa.int64()),
            "n_bytes": pa.array([len(t) for t in texts], pa.int64()),
            "n_removed": pa.array([sum(e - s for s, e in x) for x in spans], pa.int64()),
            "n_spans": pa.array([len(x) for x in spans], pa.int64()),
            "kept_sha256": [hashlib.sha256(kept_bytes(t, x)).hexdigest() for t, x in zip(texts, spans)],
        }
        return pa.RecordBatch.from_pydict(columns)

    return with_spans(scan_of(docs).select(id_col, text_col), text_col, "doc_id bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string", make)


def whole_characters(data: bytes, start: int, end: int) -> tuple[int, int]:
    """The span without the parts of characters at its ends."""
    while start < end and data[start] & 0xC0 == 0x80:
        start += 1
    while end > start and end < len(data) and data[end] & 0xC0 == 0x80:
        end -= 1
    return start, end


def dedup_substrings(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """``docs`` with the repeated strings taken out of their texts (whole characters); all rows and columns stay."""
    docs = scan_of(docs)
    at = docs.columns.index(text_col)

    def make(part: pa.RecordBatch, texts: list[bytes], spans: list[list[tuple[int, int]]]) -> pa.RecordBatch:
        kept = [kept_bytes(t, [whole_characters(t, *s) for s in x]).decode() if x else None for t, x in zip(texts, spans)]
        old = part.column(at).to_pylist()
        return part.set_column(at, part.schema.field(at), pa.array([o if k is None else k for o, k in zip(old, kept)], part.schema.field(at).type))

    return with_spans(docs, text_col, docs.schema, make)
