"""Shared storage of the operators: staged tables and files that every executor can read.

Staged data goes to the folder that the session names in ``spark.checkpoint.dir``; only in local mode, where it may be
unset (tests), a folder of this process is made.  Lineage is cut by Parquet tables there, so a lost executor costs the
tasks that ran on it and nothing that was staged.  Staged data stays until its maker deletes it: ``recorded`` tells
what was made meanwhile, ``delete`` removes it once nothing lazy reads it.
"""

from __future__ import annotations

import contextlib
import ctypes
import gc
import tempfile
import uuid
from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession

#: Row groups of staged tables: small, as a writer holds one in memory for each task.
ROW_GROUP_BYTES = 16 << 20
_own: dict[str, str] = {}
_records: list[list[str]] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share, as a URI or path without a trailing slash."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        named = _own.setdefault(spark.sparkContext.applicationId, "file://" + tempfile.mkdtemp(prefix="staged-"))
    return named.rstrip("/")


def new_path(spark: SparkSession, label: str) -> str:
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex[:12]}"
    for made in _records:
        made.append(path)
    return path


def staged(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` once and return the written table."""
    spark = df.sparkSession
    path = new_path(spark, label)
    df.write.option("compression", "zstd").option("parquet.block.size", ROW_GROUP_BYTES).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


@contextlib.contextmanager
def recorded() -> Iterator[list[str]]:
    """The paths that are made inside."""
    made: list[str] = []
    _records.append(made)
    try:
        yield made
    finally:
        _records.remove(made)


def delete(spark: SparkSession, paths: list[str]) -> None:
    """Delete staged data that nothing reads any more, and forget the paths."""
    jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
    while paths:
        path = jvm.org.apache.hadoop.fs.Path(paths.pop())
        path.getFileSystem(conf).delete(path, True)


def set_aside(df: DataFrame, taken: Iterable[str], but: str = "") -> DataFrame:
    """``df`` with every column (but one) whose name is taken renamed: ``_input`` is added until the name is free."""
    used = {c.lower() for c in df.columns} | {t.lower() for t in taken}
    wanted, names = {t.lower() for t in taken}, []
    for c in df.columns:
        if c.lower() in wanted and c != but:
            while c.lower() in used:
                c += "_input"
            used.add(c.lower())
        names.append(c)
    return df.toDF(*names) if names != df.columns else df


def frugal(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """``run`` for ``mapInArrow``, with what a task freed given back to the system at its end: workers live on after their
    tasks, and what they keep adds up over the operators that follow each other on an executor."""

    def mapped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from run(batches)
        give_back()

    return mapped


def give_back() -> None:
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # not glibc
        pass


def file_system(uri: str) -> tuple[pafs.FileSystem, str]:
    """pyarrow's file system for a URI (file, hdfs, s3, gs ...) or a plain path, for use on executors."""
    if "://" not in uri:
        uri = "file://" + uri.removeprefix("file:")
    return pafs.FileSystem.from_uri(uri)
