"""Operator 2: similarity join on word n-grams (Jaccard), with Bayesian pruning of candidates.

1. One pass over the texts gives each document its set of hashed word 5-grams (words between white space, in lower
   case), the digest of that set, and a MinHash signature: ``BANDS`` x ``ROWS`` values, kept as band keys for candidate
   search and as one byte each for pruning.  At a similarity of 0.8 a pair misses all bands with probability 1e-7.
2. Documents of equal sets are one class; only classes go on.  So copies never meet as pairs.
3. Classes that share a band key are candidates.  Within a bucket, signatures are compared a stretch at a time; a pair
   is dropped as soon as the posterior probability that its similarity reaches the threshold (uniform prior) is below
   ``TOLERANCE``.  Survivors give edges of a spanning forest of the bucket, not all pairs.  A bucket of more than
   ``BUCKET_BLOCK`` classes is dealt into blocks, and every pair of blocks is compared by itself, a strip at a time.
4. Components of these edges hold every candidate pair.  Each component's sets are gathered in blocks of bounded size,
   every block pair is one unit of work, and all similarities are exact, from products of incidence matrices.  Links
   are counted where they are found; pairs are not written.

The result has a row per document: its class (the least id linked with it, over links of links), its number of links
(other texts of similarity at or above the threshold, each distinct text once) and the number of documents with its
very set.

Defined cases: texts of one to four words have one shingle, all their words; null and empty texts have none, are
copies of each other and link to nothing else; repeated rows are copies; null ids sort last; an empty table gives no
rows; other columns are not read, whatever their names; a text is read whole, however long.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uncertain_patterns.llm.components import components
from uncertain_patterns.llm.hot_keys import join_counted
from uncertain_patterns.llm.remembered import Computed
from uncertain_patterns.llm.side_files import address_of, addressed, lookup, scan_of, write_side
from uncertain_patterns.llm.storage import frugal, staged

WORDS = 5
#: The threshold as a fraction, for exact comparisons.
THRESHOLD = (4, 5)
BANDS, ROWS = 40, 5
TOLERANCE = 1e-6
STEP = 40
BUCKET_BLOCK, STRIP = 2048, 64
BLOCK_SHINGLES, BLOCK_CLASSES = 1_000_000, 1024
CACHE_ENTRIES = 100_000
SLICE = 256
_mixing = np.random.default_rng(20_240_229).integers(1, 2**63, size=(4, BANDS * ROWS), dtype=np.uint64)
ADD, MULTIPLY, JOIN = _mixing[0][:, None], (_mixing[1] | np.uint64(1))[:, None], (_mixing[2] | np.uint64(1)).reshape(BANDS, ROWS)
_hashes = Computed(xxhash.xxh3_64_intdigest, CACHE_ENTRIES)


def mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0x9FB21C651E98DF25)
    return h ^ (h >> np.uint64(28))


def shingles(text: str) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the word n-grams."""
    words = text.lower().split()
    if not words:
        return np.array([], np.uint64)
    h = np.fromiter(map(_hashes.__getitem__, words), np.uint64, len(words))
    _hashes.trim()
    n = min(WORDS, len(words))
    out = np.full(len(words) - n + 1, n, np.uint64)
    with np.errstate(over="ignore"):
        for k in range(n):
            out = mix(out * np.uint64(0x9E3779B97F4A7C15) + h[k : k + len(out)])
    return np.unique(out)


def signature(hashed: np.ndarray) -> np.ndarray:
    """The least value of each hash function over the set."""
    best = np.full(BANDS * ROWS, 2**64 - 1, np.uint64)
    with np.errstate(over="ignore"):
        for lo in range(0, len(hashed), 256):
            best = np.minimum(best, ((hashed[lo : lo + 256] ^ ADD) * MULTIPLY).min(axis=1))
    return best >> np.uint64(32)


def band_keys(values: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        return mix((mix(values.reshape(BANDS, ROWS) + JOIN) * JOIN).sum(axis=1, dtype=np.uint64)).view(np.int64)


def least_matches(threshold: float = THRESHOLD[0] / THRESHOLD[1], tolerance: float = TOLERANCE) -> list[tuple[int, int]]:
    """(values compared, fewest matches that keep a pair).  Bytes match by chance once in 256; with a uniform prior the
    posterior tail of a Beta distribution is a binomial sum."""
    p, out = threshold + (1 - threshold) / 256, []
    for n in range(STEP, BANDS * ROWS + 1, STEP):
        tail, k = 0.0, -1
        while tail < tolerance:
            k += 1
            tail += math.comb(n + 1, k) * p**k * (1 - p) ** (n + 1 - k)
        out.append((n, k))
    return out


def surviving(left: np.ndarray, right: np.ndarray, sketches: np.ndarray) -> np.ndarray:
    """Which pairs of rows of ``sketches`` stay, compared a step at a time."""
    alive, matches, lo = np.arange(len(left)), np.zeros(len(left), np.int64), 0
    for n, least in least_matches():
        matches[alive] += (sketches[left[alive], lo:n] == sketches[right[alive], lo:n]).sum(axis=1)
        alive, lo = alive[matches[alive] >= least], n
    return alive


def describe(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(_file, _row, doc_id, text_key, set_key, n_shingles, bands, sketch) of each row of a scan."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = (pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.binary(), pa.int32(), pa.list_(pa.int64()), pa.binary())
        names = ["_file", "_row", "doc_id", "text_key", "set_key", "n_shingles", "bands", "sketch"]
        for batch in batches:
            for lo in range(0, batch.num_rows, SLICE):
                part, rows = batch.slice(lo, SLICE), []
                for file, row, doc_id, text in zip(*(c.to_pylist() for c in part.columns)):
                    hashed = shingles(text or "")
                    values = signature(hashed)
                    keys = (hashlib.md5((text or "").encode()).digest(), hashlib.blake2b(hashed.tobytes(), digest_size=16).digest())
                    rows.append((file, row, doc_id, *keys, len(hashed), band_keys(values) if len(hashed) else None, values.astype("u1").tobytes()))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names=names)

    chosen = docs.select(*address_of(docs), F.col(id_col).cast("bigint"), F.col(text_col).cast("string"))
    return chosen.mapInArrow(frugal(run), "_file bigint, _row bigint, doc_id bigint, text_key binary, set_key binary, n_shingles int, bands array<bigint>, sketch binary")


def pruned_edges(members: DataFrame) -> DataFrame:
    """Edges (a, b) of a spanning forest of the surviving pairs of each bucket; members: (key, node, sketch)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: pa.Table | None = None
        for batch in batches:
            table = pa.Table.from_batches([batch])
            held = table if held is None else pa.concat_tables([held, table])
            keys = held.column(0).to_numpy()
            if keys[0] == keys[-1]:
                continue
            cut = int(np.flatnonzero(keys != keys[-1])[-1]) + 1
            yield from edges(held.slice(0, cut))
            held = held.slice(cut)
        if held is not None:
            yield from edges(held)

    def edges(table: pa.Table) -> Iterator[pa.RecordBatch]:
        keys, nodes = table.column(0).to_numpy(), table.column(1).to_pylist()
        sketches = np.frombuffer(b"".join(table.column(2).to_pylist()), np.uint8).reshape(len(nodes), -1)
        starts = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
        sizes = np.diff(np.r_[starts, len(keys)])
        lo = 0
        while lo < len(starts):  # some buckets at a time, so that their pairs stay few
            hi = lo + max(1, int(np.searchsorted(np.cumsum(sizes[lo:].astype(np.int64) ** 2), 400_000)))
            left, right = [], []
            for s, n in zip(starts[lo:hi].tolist(), sizes[lo:hi].tolist()):
                if n == 2:
                    left.append([s])
                    right.append([s + 1])
                elif n > 2:
                    i, j = np.triu_indices(n, 1)
                    left.append(s + i)
                    right.append(s + j)
            lo = hi
            if not left:
                continue
            left, right = np.concatenate(left), np.concatenate(right)
            parent: dict[int, int] = {}
            out = []
            for k in surviving(left, right, sketches).tolist():
                a, b = (root(parent, int(x[k])) for x in (left, right))
                if a != b:
                    parent[b] = a
                    out.append((nodes[left[k]], nodes[right[k]]))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.binary()) for c in zip(*out)], names=["a", "b"])

    return members.repartition("key").sortWithinPartitions("key").select("key", "node", "sketch").mapInArrow(frugal(run), "a binary, b binary")


def block_edges(members: DataFrame) -> DataFrame:
    """The same for buckets of more than BUCKET_BLOCK classes, dealt into blocks; members: (key, n, node, sketch)."""
    n_blocks = F.ceil(F.col("n") / BUCKET_BLOCK).cast("int")
    dealt = members.withColumn("block", F.pmod(F.xxhash64("node"), n_blocks).cast("int"))
    pair = F.transform(F.sequence(F.lit(0), n_blocks - 1), lambda j: F.struct(F.least("block", j).alias("one"), F.greatest("block", j).alias("two")))
    dealt = dealt.withColumn("pair", F.explode(pair)).select("key", "pair.one", "pair.two", "block", "node", "sketch")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        group, held = None, []
        for batch in batches:
            for row in zip(*(c.to_pylist() for c in batch.columns)):
                if row[:3] != group:
                    yield from edges(group, held)
                    group, held = row[:3], []
                held.append(row[3:])
        yield from edges(group, held)

    def edges(group: tuple | None, held: list[tuple]) -> Iterator[pa.RecordBatch]:
        first = [h for h in held if h[0] == group[1]]
        second = first if group is None or group[1] == group[2] else [h for h in held if h[0] == group[2]]
        if not first or not second:
            return
        nodes, parent, out = [h[1] for h in first + second], {}, []
        a, b = (np.frombuffer(b"".join(h[2] for h in part), np.uint8).reshape(len(part), -1) for part in (first, second))
        whole = np.concatenate((a, b))
        for lo in range(0, len(a), STRIP):
            # the first stretch of a strip against the whole other block, the rest for what is left
            n, least = least_matches()[0]
            matches = np.zeros((len(a[lo : lo + STRIP]), len(b)), np.int16)
            for k in range(n):
                matches += a[lo : lo + STRIP, k][:, None] == b[:, k][None]
            i, j = np.nonzero(matches >= least)
            i += lo
            if first is second:
                i, j = i[i < j], j[i < j]
            left, right = i, j + len(first)
            for k in surviving(left, right, whole).tolist():
                x, y = int(left[k]), int(right[k]) - (len(first) if first is second else 0)
                p, q = root(parent, x), root(parent, y)
                if p != q:
                    parent[q] = p
                    out.append((nodes[x], nodes[y]))
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.binary()) for c in zip(*out)], names=["a", "b"])

    placed = dealt.repartition("key", "one", "two").sortWithinPartitions("key", "one", "two")
    return placed.mapInArrow(frugal(run), "a binary, b binary")


def root(parent: dict[int, int], x: int) -> int:
    while (up := parent.get(x, x)) != x:
        parent[x] = x = parent.get(up, up)
    return x


def similar_in_block(sets: list[np.ndarray], first: np.ndarray, same: bool) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Exact links between sets, (i repeated, j) for one i after the other: i in the first block (``first``) and j in the
    second; within one block i < j.

    Shingles that only one set has add nothing; the others are columns of an incidence matrix, some at a time.
    """
    sizes = np.array([len(s) for s in sets], np.int64)
    values, number, count = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    owner = np.repeat(np.arange(len(sets)), sizes)
    shared = count > 1
    column = np.cumsum(shared) - 1
    keep = shared[number]
    owner, number = owner[keep], column[number[keep]]
    order = np.argsort(number, kind="stable")
    owner, number = owner[order], number[order]
    ones, others = np.flatnonzero(first), np.flatnonzero(first if same else ~first)
    common = np.zeros((len(ones), len(others)), np.float32)
    width = max(256, min(4096, 2_000_000 // max(1, len(sets))))
    for lo in range(0, int(shared.sum()), width):
        a, b = np.searchsorted(number, [lo, lo + width])
        x = np.zeros((len(sets), width), np.float32)
        x[owner[a:b], number[a:b] - lo] = 1
        common += x[ones] @ x[others].T
    up, down = THRESHOLD
    for k, i in enumerate(ones):
        row = common[k].astype(np.int64)
        j = np.flatnonzero(row * (up + down) >= up * (sizes[i] + sizes[others]))
        j = others[j]
        j = j[j > i] if same else j
        if len(j):
            yield np.full(len(j), i), j


def exact_links(blocks: DataFrame) -> DataFrame:
    """(node, links, other): links of each node found in a block pair, weighted by texts, and forest edges; blocks:
    (component, one, two, block, node, n_texts, shingles) sorted by the first three."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def rows() -> Iterator[tuple]:
            for batch in batches:
                for i in range(batch.num_rows):
                    yield tuple(c[i].as_py() for c in batch.columns)

        group, held = None, []
        for row in rows():
            if row[:3] != group:
                if len(held) > 1:
                    yield links(group, held)
                group, held = row[:3], []
            held.append((row[3], row[4], row[5], np.frombuffer(row[6], np.uint64)))
        if len(held) > 1:
            yield links(group, held)

    def links(group: tuple, held: list[tuple]) -> pa.RecordBatch:
        _, one, two = group
        first = np.array([h[0] == one for h in held])
        nodes, weight = [h[1] for h in held], np.array([h[2] for h in held], np.int64)
        total, part = np.zeros(len(held), np.int64), np.arange(len(held))
        edges = []
        if first.any() and (one == two or not first.all()):
            for i, j in similar_in_block([h[3] for h in held], first, one == two):
                total[i[0]] += weight[j].sum()
                total[j] += weight[i[0]]
                a = int(i[0])
                while len(j := j[part[j] != part[a]]):
                    edges.append((a, int(j[0])))
                    part[part == part[j[0]]] = part[a]
        linked = np.flatnonzero(total)
        out = [(nodes[i], int(total[i]), None) for i in linked] + [(nodes[a], 0, nodes[b]) for a, b in edges]
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(list(zip(*out)) or [(), (), ()], (pa.binary(), pa.int64(), pa.binary()))], names=["node", "links", "other"])

    return blocks.mapInArrow(frugal(run), "node binary, links bigint, other binary")


def ngram_join(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", with_address: bool = False) -> DataFrame:
    """(doc_id, class_id, n_links, n_copies) of each row of ``docs``; see the module's docstring.

    ``with_address`` adds each row's address (``docs`` must then be a scan; see ``side_files``) and ``leads``, true for
    one row of each class: of its least id, the first by address.
    """
    docs = scan_of(docs)
    described = staged(describe(docs, id_col, text_col), "described")
    least = F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "_file", "_row")
    texts = described.groupBy("set_key", "text_key").agg(F.count("*").alias("n"), F.min(least).alias("least"), *(F.first(c).alias(c) for c in ("bands", "sketch", "n_shingles")))
    classes = texts.groupBy(F.col("set_key").alias("node")).agg(F.sum("n").alias("n_copies"), F.count("*").alias("n_texts"), F.min("least").alias("least"), *(F.first(c).alias(c) for c in ("bands", "sketch", "n_shingles")))
    classes = staged(classes, "classes")
    banded = classes.where("bands IS NOT NULL").select("node", F.explode("bands").alias("key"))
    met = banded.groupBy("key").agg(F.count("*").alias("n")).where("n > 1")
    members = staged(join_counted(banded, met, ["key"], BANDS * classes.count()), "members")
    sketched = members.join(classes.select("node", "sketch"), "node")
    edges = pruned_edges(sketched.where(F.col("n") <= BUCKET_BLOCK)).unionByName(block_edges(sketched.where(F.col("n") > BUCKET_BLOCK)))
    placed = components(edges)
    placed = staged(placed.join(classes.select("node", "least", "n_texts", "n_shingles"), "node"), "placed")
    sizes = placed.groupBy("component").agg(F.greatest(F.ceil(F.sum("n_shingles") / BLOCK_SHINGLES), F.ceil(F.count("*") / BLOCK_CLASSES)).cast("int").alias("n_blocks"))
    placed = placed.join(sizes, "component").withColumn("block", F.pmod(F.xxhash64("node"), F.col("n_blocks")).cast("int"))
    wanted = placed.select("least._file", "least._row", "component", "node", "n_texts", "n_blocks", "block")
    sets = gather_sets(docs, wanted, text_col)
    block_pairs = F.transform(F.sequence(F.lit(0), F.col("n_blocks") - 1), lambda j: F.struct(F.least("block", j).alias("one"), F.greatest("block", j).alias("two")))
    blocks = sets.withColumn("pair", F.explode(block_pairs)).select("component", "pair.one", "pair.two", "block", "node", "n_texts", "shingles")
    blocks = blocks.repartition("component", "one", "two").sortWithinPartitions("component", "one", "two")
    found = staged(exact_links(blocks), "links")
    links = found.groupBy("node").agg(F.sum("links").alias("links"))
    joined = components(found.where("other IS NOT NULL").select(F.col("node").alias("a"), F.col("other").alias("b")))
    labelled = classes.select("node", "n_copies", "n_texts", "least").join(joined, "node", "left").join(links, "node", "left").withColumn("component", F.coalesce("component", "node"))
    first = labelled.groupBy("component").agg(F.min("least").alias("first"))
    labelled = labelled.join(first, "component").select(F.col("node").alias("set_key"), "first", (F.coalesce("links", F.lit(0)) + F.col("n_texts") - 1).alias("n_links"), "n_copies")
    out = described.select("_file", "_row", "doc_id", "set_key").join(labelled, "set_key")
    columns = ["doc_id", F.col("first.doc_id").alias("class_id"), "n_links", "n_copies"]
    if with_address:
        columns += ["_file", "_row", ((F.col("_file") == F.col("first._file")) & (F.col("_row") == F.col("first._row"))).alias("leads")]
    return out.select(*columns)


def gather_sets(docs: DataFrame, wanted: DataFrame, text_col: str) -> DataFrame:
    """``wanted`` with the shingles of each class, from the text of its first document."""
    folder, n = write_side(wanted, "wanted")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = (pa.binary(), pa.binary(), pa.int64(), pa.int32(), pa.int32(), pa.binary())
        for batch in batches:
            for lo in range(0, batch.num_rows, SLICE):
                part = batch.slice(lo, SLICE)
                known = lookup(part, folder, n)
                out = [(*row, shingles(part.column(2)[i].as_py() or "").tobytes()) for i, rows in known.items() for row in rows]
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), kinds)], names=["component", "node", "n_texts", "n_blocks", "block", "shingles"])

    chosen = docs.select(*address_of(docs), F.col(text_col).cast("string"))
    return chosen.mapInArrow(frugal(run), "component binary, node binary, n_texts bigint, n_blocks int, block int, shingles binary")


def first_of_each_class(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with one row of each class of near duplicates: the least id's.  No text is moved."""
    docs = scan_of(docs)
    folder, n = write_side(ngram_join(docs, id_col, text_col, with_address=True).where("leads").select("_file", "_row", "leads"), "leaders")

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            width = batch.num_columns - 2
            known = lookup(batch.select([width, width + 1]), folder, n)
            kept = pa.array(sorted(known), pa.int64())
            yield batch.select(list(range(width))).take(kept)

    return addressed(docs).mapInArrow(frugal(keep), docs.schema)
