"""Rows of a file scan joined with small per-row data without moving the scan's texts.

A scanned row has a stable address: the hash of its file's path and its index in the file, whatever splits or executors
read it.  Data keyed by address is written once as Parquet in the shared folder, dealt by file and window of
``WINDOW_ROWS`` rows, so that a large file is spread out; the task that maps over a file's rows reads one window at a
time, in row groups that its sorted order prunes.  Where a DataFrame is no file scan it is staged first.
"""

from __future__ import annotations

import functools

import pyarrow as pa
import pyarrow.dataset as ds
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from uncertain_patterns.llm.storage import file_system, new_path, set_aside, staged

ADDRESS = ("_file", "_row")
WINDOW_ROWS, GROUP_ROWS = 8192, 16_384


def address_of(docs: DataFrame) -> tuple[Column, Column]:
    """The address of a scan's rows, as columns; a data column named like the hidden one does not hide it."""
    hidden = docs.metadataColumn("_metadata")
    return F.xxhash64(hidden["file_path"]).alias("_file"), hidden["row_index"].alias("_row")


def addressed(docs: DataFrame) -> DataFrame:
    """``docs`` with its rows' addresses as the last two columns, under names that no other column has; ``docs`` itself
    must be scanned again for the same addresses."""
    free = set_aside(docs.limit(0), ADDRESS).columns
    return docs.select(*(docs[f"`{c}`"].alias(f) for c, f in zip(docs.columns, free)), *address_of(docs))


def scan_of(docs: DataFrame) -> DataFrame:
    """``docs`` if it is a plain scan of Parquet files, else a staged copy."""
    try:
        docs.select(*address_of(docs)).schema
        return docs
    except AnalysisException:
        return staged(docs, "scan")


def write_side(side: DataFrame, label: str) -> tuple[str, int]:
    """Write ``side`` (with ADDRESS and other columns) by bucket of file and window; the folder and the number of buckets."""
    spark = side.sparkSession
    n = max(16, int(spark.conf.get("spark.sql.shuffle.partitions")))
    folder = new_path(spark, label)
    window = F.floor(F.col("_row") / WINDOW_ROWS)
    bucket = F.pmod(F.pmod(F.col("_file"), F.lit(n)) + window, F.lit(n)).cast("int")
    dealt = side.withColumn("bucket", bucket).repartition(n, "bucket").sortWithinPartitions("bucket", *ADDRESS)
    dealt.write.partitionBy("bucket").option("compression", "zstd").option("parquet.block.row.count.limit", GROUP_ROWS).parquet(folder)
    return folder, n


@functools.lru_cache(maxsize=2)
def _window(folder: str, n: int, file: int, window: int) -> pa.Table | None:
    fs, path = file_system(f"{folder}/bucket={(file % n + window) % n}")
    if fs.get_file_info(path).type.name == "NotFound":
        return None
    row, first = ds.field("_row"), window * WINDOW_ROWS
    wanted = (ds.field("_file") == file) & (row >= first) & (row < first + WINDOW_ROWS)
    return ds.dataset(path, filesystem=fs, format="parquet").to_table(filter=wanted).sort_by("_row")


def side_rows(folder: str, n: int, file: int, rows: list[int]) -> dict[int, list[tuple]]:
    """What the side table has for rows of a file: by row, the values of its other columns, in their order."""
    out: dict[int, list[tuple]] = {}
    windows: dict[int, list[int]] = {}
    for row in rows:
        windows.setdefault(row // WINDOW_ROWS, []).append(row)
    for window, inside in windows.items():
        table = _window(folder, n, file, window)
        if table is None:
            continue
        keys = table.column("_row").to_numpy()
        lo, hi = (int(keys.searchsorted(x, side)) for x, side in ((min(inside), "left"), (max(inside), "right")))
        part = table.slice(lo, hi - lo)
        others = [part.column(c).to_pylist() for c in part.column_names if c not in ADDRESS]
        for row, *values in zip(keys[lo:hi].tolist(), *others):
            out.setdefault(row, []).append(tuple(values))
    return out


def lookup(part: pa.RecordBatch, folder: str, n: int) -> dict[int, list[tuple]]:
    """What the side table has for the rows of a batch whose first columns are their addresses: by place in the batch."""
    files, rows = part.column(0).to_numpy(), part.column(1).to_numpy()
    out: dict[int, list[tuple]] = {}
    for file in set(files.tolist()):
        at = (files == file).nonzero()[0]
        known = side_rows(folder, n, file, rows[at].tolist())
        if known:
            out.update((i, known[row]) for i, row in zip(at.tolist(), rows[at].tolist()) if row in known)
    return out
