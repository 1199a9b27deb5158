"""Operator 9: token ids as compressed files with a shared dictionary.

Documents are ranged by id; each range becomes one shard file.  A shard holds one zstandard frame per document,
compressed by itself with a dictionary that all shards share, then an index, then a trailer:

    magic | frames ... | index (zstandard): n, width; ids, null flags, frame ends, token counts, checksums | length of index | magic

so one document is read with two small reads.  The dictionary lies beside the shards as ``<hash>.zdict`` and every
shard names its hash.  It is trained on a bounded sample: the first ``SAMPLE_IDS`` ids of each of the first
``DICTIONARY_DOCUMENTS`` documents (it changes sizes, never contents; the shards hold every id of every document).  Shards are written under a temporary name and renamed, so a task that runs again replaces its own output.

Defined cases: null text is an empty document (its end id only); null ids come first; equal ids stay apart, in order
of their text's hash; no documents give no shards.
"""

from __future__ import annotations

import functools
import hashlib
import struct
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from uncertain_patterns.llm.storage import file_system, frugal, new_path
from uncertain_patterns.llm.stretches import slices
from uncertain_patterns.llm.word_encoder import word_encoder

MAGIC = b"IDSHARD1"
DICTIONARY_DOCUMENTS, DICTIONARY_BYTES, SAMPLE_IDS = 1024, 65536, 16384
SLICE = 256
LEVEL = 3


def narrow(payload: bytes, width: int) -> bytes:
    """Ids in ``width`` bytes each."""
    return np.frombuffer(payload, "<u4").astype(f"<u{width}").tobytes()


def train_dictionary(samples: list[bytes]) -> bytes:
    """A zstandard dictionary, or none where the samples are too few to train one."""
    try:
        return zstandard.train_dictionary(DICTIONARY_BYTES, samples).as_bytes()
    except zstandard.ZstdError:
        return b""


def dictionary_hash(data: bytes) -> str:
    return hashlib.sha256(data).hexdigest()


@functools.lru_cache(maxsize=2)
def load_dictionary(folder: str, name: str) -> zstandard.ZstdCompressionDict | None:
    fs, path = file_system(f"{folder}/{name}.zdict")
    with fs.open_input_file(path) as f:
        data = f.read()
    if dictionary_hash(data) != name:
        raise ValueError(f"{path} is not the dictionary {name}")
    return zstandard.ZstdCompressionDict(data) if data else None


@functools.lru_cache(maxsize=2)
def compressor_of(folder: str, name: str) -> zstandard.ZstdCompressor:
    """A compressor whose tables of the dictionary are made once, not for each document."""
    dictionary = load_dictionary(folder, name)
    if dictionary is not None:
        dictionary.precompute_compress(level=LEVEL)
    return zstandard.ZstdCompressor(level=LEVEL, dict_data=dictionary, write_content_size=True)


class ShardWriter:
    def __init__(self, uri: str, compressor: zstandard.ZstdCompressor, name: str, width: int):
        self.fs, self.path = file_system(uri)
        self.partial = f"{self.path}.{uuid.uuid4().hex}.partial"
        self.out = self.fs.open_output_stream(self.partial)
        self.out.write(MAGIC)
        self.compressor = compressor
        self.name, self.width, self.end = name, width, len(MAGIC)
        self.ids, self.nulls, self.ends, self.counts, self.sums = [], [], [], [], []

    def add(self, doc_id: int | None, payload: bytes) -> None:
        frame = self.compressor.compress(narrow(payload, self.width))
        self.out.write(frame)
        self.end += len(frame)
        self.ids.append(doc_id or 0)
        self.nulls.append(doc_id is None)
        self.ends.append(self.end)
        self.counts.append(len(payload) // 4)
        self.sums.append(zlib.crc32(payload))

    def close(self) -> None:
        columns = (np.array(self.ids, "<i8"), np.array(self.nulls, "u1"), np.array(self.ends, "<u8"), np.array(self.counts, "<u8"), np.array(self.sums, "<u4"))
        index = zstandard.compress(struct.pack("<QB32s", len(self.ids), self.width, bytes.fromhex(self.name)) + b"".join(c.tobytes() for c in columns))
        self.out.write(index + struct.pack("<Q", len(index)) + MAGIC)
        self.out.close()
        self.fs.move(self.partial, self.path)


class ShardReader:
    """A shard opened for reading: documents one after the other, or one by its id."""

    def __init__(self, folder: str, shard: str):
        fs, path = file_system(f"{folder}/{shard}")
        self.file = fs.open_input_file(path)
        size = self.file.size()
        tail = self.file.read_at(16, size - 16)
        if tail[8:] != MAGIC:
            raise ValueError(f"{path} has no end: it was not closed")
        (length,) = struct.unpack("<Q", tail[:8])
        index = zstandard.decompress(self.file.read_at(length, size - 16 - length))
        n, self.width, name = struct.unpack_from("<QB32s", index)
        at, columns = struct.calcsize("<QB32s"), []
        for kind in ("<i8", "u1", "<u8", "<u8", "<u4"):
            columns.append(np.frombuffer(index, kind, n, at))
            at += n * np.dtype(kind).itemsize
        self.ids, self.nulls, self.ends, self.counts, self.sums = columns
        self.starts = np.r_[np.uint64(len(MAGIC)), self.ends[:-1]] if n else self.ends
        self.decompressor = zstandard.ZstdDecompressor(dict_data=load_dictionary(folder, name.hex()))

    def document(self, i: int) -> np.ndarray:
        """Ids of the i-th document, checked against its count and checksum."""
        frame = self.file.read_at(int(self.ends[i] - self.starts[i]), int(self.starts[i]))
        ids = np.frombuffer(self.decompressor.decompress(frame), f"<u{self.width}").astype("<u4")
        if len(ids) != self.counts[i] or zlib.crc32(ids.tobytes()) != self.sums[i]:
            raise ValueError(f"document {i} is damaged")
        return ids

    def find(self, doc_id: int) -> list[np.ndarray]:
        """Ids of each document with this id; ids are ascending after the nulls."""
        first = int(self.nulls.sum())
        lo, hi = (first + int(np.searchsorted(self.ids[first:], doc_id, side)) for side in ("left", "right"))
        return [self.document(i) for i in range(lo, hi)]


def write_token_files(docs: DataFrame, tokenizer: str, folder: str | None = None, end_id: int | None = 1, id_col: str = "doc_id", text_col: str = "text", width: int = 2) -> tuple[str, list]:
    """Write the shards; returns the folder and a manifest row (shard, n_docs, n_ids, first_id) per shard, in order.

    ``width``: bytes of an id, 2 where the vocabulary has at most 65,536 ids.  The manifest grows with the number of
    partitions, not of documents.
    """
    spark = docs.sparkSession
    folder = folder or new_path(spark, "token-files")

    def payloads(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = word_encoder(tokenizer)
        for batch in batches:
            for part in slices(batch, 0):
                got = encoder.encode([t or "" for t in part.column(0).to_pylist()], end_id)
                yield pa.RecordBatch.from_arrays([pa.array([narrow(p[: 4 * SAMPLE_IDS], width) for p in got], pa.binary())], names=["ids"])

    sample = docs.select(F.col(text_col).cast("string")).limit(DICTIONARY_DOCUMENTS).mapInArrow(frugal(payloads), "ids binary").collect()
    data = train_dictionary([bytes(r[0]) for r in sample])
    name = dictionary_hash(data)
    fs, path = file_system(folder)
    fs.create_dir(path, recursive=True)
    with fs.open_output_stream(f"{path}/{name}.zdict") as f:
        f.write(data)

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, shard, writer, n_ids, first = word_encoder(tokenizer), f"part-{TaskContext.get().partitionId():07d}.ids", None, 0, None
        for batch in batches:
            for part in slices(batch, 1):
                ids = part.column(0).to_pylist()
                for doc_id, payload in zip(ids, encoder.encode([t or "" for t in part.column(1).to_pylist()], end_id)):
                    if writer is None:
                        writer, first = ShardWriter(f"{folder}/{shard}", compressor_of(folder, name), name, width), doc_id
                    writer.add(doc_id, payload)
                    n_ids += len(payload) // 4
        if writer is not None:
            writer.close()
            yield pa.RecordBatch.from_pydict({"shard": [shard], "n_docs": [len(writer.ids)], "n_ids": [n_ids], "first_id": pa.array([first], pa.int64())})

    ranged = docs.select(F.col(id_col).cast("bigint").alias("id"), F.col(text_col).cast("string").alias("text"), F.xxhash64(text_col).alias("tie"))
    ranged = ranged.repartitionByRange("id", "tie").sortWithinPartitions("id", "tie").select("id", "text")
    manifest = ranged.mapInArrow(frugal(write), "shard string, n_docs bigint, n_ids bigint, first_id bigint").collect()
    return folder, sorted(manifest, key=lambda r: r["shard"])


def read_token_files(spark: SparkSession, folder: str, manifest: list, with_ids: bool = False) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32[, ids]) of every document, from the files; one task or more for each few shards."""
    rows, base = [], 0
    for r in manifest:
        rows.append((r["shard"], base))
        base += r["n_ids"]

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for shard, base in zip(*(c.to_pylist() for c in batch.columns)):
                reader = ShardReader(folder, shard)
                starts = base + np.cumsum(reader.counts.astype(np.int64)) - reader.counts.astype(np.int64)
                for lo in range(0, len(reader.ids), SLICE):
                    at = range(lo, min(lo + SLICE, len(reader.ids)))
                    got = [reader.document(i) for i in at]
                    columns = {
                        "doc_id": pa.array([None if reader.nulls[i] else int(reader.ids[i]) for i in at], pa.int64()),
                        "start": pa.array(starts[lo : lo + SLICE]),
                        "n_tokens": pa.array([len(x) for x in got], pa.int64()),
                        "ids_crc32": pa.array([zlib.crc32(x.tobytes()) for x in got], pa.int64()),
                    }
                    if with_ids:
                        columns["ids"] = pa.array([x.tolist() for x in got], pa.list_(pa.int64()))
                    yield pa.RecordBatch.from_pydict(columns)

    shards = spark.createDataFrame(rows, "shard string, base bigint")
    if rows:
        shards = shards.repartition(min(len(rows), 10_000), "shard")
    return shards.mapInArrow(frugal(read), "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint" + ", ids array<bigint>" * with_ids)


def read_document(spark: SparkSession, folder: str, manifest: list, doc_id: int) -> list[np.ndarray]:
    """One document's ids, by the manifest and the index of the shards that can hold it."""
    firsts = [r["first_id"] if r["first_id"] is not None else -(2**63) for r in manifest]
    hi = next((i for i, first in enumerate(firsts) if first > doc_id), len(firsts))
    lo = max(0, next((i for i, first in enumerate(firsts) if first >= doc_id), len(firsts)) - 1)
    return [x for r in manifest[lo:hi] for x in ShardReader(folder, r["shard"]).find(doc_id)]
