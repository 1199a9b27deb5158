"""Tables written between rounds, and broadcasts behind a check of size.

Lineage is cut by Parquet tables in the folder that the session names in ``spark.checkpoint.dir``, which all executors
share; only in local mode, where it may be unset (tests), a folder of this process is made.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_own: dict[str, str] = {}
#: Rows up to which a driver-made table is broadcast; beyond it Spark chooses the join.
BROADCAST_ROWS = 100_000


def shared_dir(spark: SparkSession) -> str:
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        named = _own.setdefault(spark.sparkContext.applicationId, "file://" + tempfile.mkdtemp(prefix="rounds-"))
    return named.rstrip("/")


def staged(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` once and return the written table."""
    path = f"{shared_dir(df.sparkSession)}/{label}-{uuid.uuid4().hex[:12]}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def small_table(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    """A driver-made table, broadcast if it is small enough."""
    df = spark.createDataFrame(rows, schema)
    return F.broadcast(df) if len(rows) <= BROADCAST_ROWS else df


def operators_of(df: DataFrame) -> str:
    """The physical plan as text, for tests of plan shape."""
    return df._jdf.queryExecution().executedPlan().toString()
