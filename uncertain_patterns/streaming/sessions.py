"""Graphs from an event stream, and index maintenance on a stream of graphs."""

from __future__ import annotations

import json
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from uncertain_patterns.functions.probability import label_key
from uncertain_patterns.operators import index as ix
from uncertain_patterns.operators.model import labelled_edges
from uncertain_patterns.plans.staging import shared_dir
from uncertain_patterns.schema import GraphDB
from uncertain_patterns.sources.builders import conv_turns


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``events`` as a stream, with a time that watermarks accept."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    # a pattern, as the table may be one file or a folder of part files
    read = spark.readStream.schema(schema).format("parquet").load(f"{sf_dir}/events.parque[t]")
    return read.withColumn("ts", F.col("ts").cast("timestamp"))


def session_graphs(events: DataFrame, gap: str = "6 hours", late: str = "1 hour") -> DataFrame:
    """(user_id, start, end, n_events, p_none): a session is a graph of its events in order; ``p_none`` is the probability
    that none of its edges exists.  Events later than the watermark are left out."""
    window = F.session_window("ts", gap)
    grouped = events.withWatermark("ts", late).groupBy("user_id", window.alias("w"))
    out = grouped.agg(F.count("*").alias("n_events"), F.sum(F.log1p(-1 / (1 + F.col("value") / 50) * 0.999999)).alias("log_none"))
    return out.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n_events", F.exp("log_none").alias("p_none"))


def run_to_table(stream: DataFrame, mode: str = "append") -> DataFrame:
    """What a stream gives for the input that is there now."""
    spark = stream.sparkSession
    folder = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex[:12]}"
    query = stream.writeStream.format("parquet").option("path", f"{folder}/out").option("checkpointLocation", f"{folder}/state").outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.parquet(f"{folder}/out")


def session_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions and their events by user, in a micro-batch of everything that is closed at the end: the batch result."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    closing = events.agg(F.max("ts").alias("last"))
    streamed = run_to_table(session_graphs(event_stream(spark, sf_dir)))
    done = streamed.crossJoin(F.broadcast(closing)).where(F.col("end") <= F.col("last") - F.expr("INTERVAL 1 HOUR"))
    return done.groupBy("user_id").agg(F.count("*").alias("n_sessions"), F.sum("n_events").cast("bigint").alias("n_events"))


BUCKETS = 16


class Snapshot:
    """An edge index in buckets of graphs, each a folder of its own.  The file ``current`` names the valid folder of every
    bucket and the last batch in them; it is replaced as a whole by a rename, so readers and a restarted stream see the
    state before a batch or after it, nothing between."""

    def __init__(self, spark: SparkSession, folder: str):
        self.spark, self.folder = spark, folder
        self.path = lambda name: spark._jvm.org.apache.hadoop.fs.Path(f"{folder}/{name}")
        self.fs = self.path("").getFileSystem(spark._jsc.hadoopConfiguration())

    def current(self) -> dict:
        """{"batch": number, "buckets": {bucket: folder}}; no batch and no buckets where nothing was written."""
        if not self.fs.exists(self.path("current")):
            return {"batch": -1, "buckets": {}}
        stream = self.fs.open(self.path("current"))
        try:
            return json.loads(bytes(stream.readAllBytes()).decode())
        finally:
            stream.close()

    def point_to(self, state: dict) -> None:
        jvm, partial = self.spark._jvm, f"current-{uuid.uuid4().hex}"
        out = self.fs.create(self.path(partial), True)
        out.write(bytearray(json.dumps(state).encode()))
        out.close()
        context = jvm.org.apache.hadoop.fs.FileContext.getFileContext(self.path("").toUri(), self.spark._jsc.hadoopConfiguration())
        options = self.spark.sparkContext._gateway.new_array(jvm.org.apache.hadoop.fs.Options.Rename, 1)
        options[0] = jvm.org.apache.hadoop.fs.Options.Rename.OVERWRITE
        context.rename(self.path(partial), self.path("current"), options)

    def read(self) -> DataFrame:
        folders = sorted(self.current()["buckets"].values())
        found = self.spark.read.schema(ENTRIES).parquet(*folders) if folders else self.spark.createDataFrame([], ENTRIES)
        return found

    def replace(self, batch: int, entries: DataFrame, touched: list[int]) -> None:
        """Write the ``touched`` buckets of ``entries`` (with ``bucket``) anew and point to them."""
        state = self.current()
        target = f"{self.folder}/batch-{batch:09d}-{uuid.uuid4().hex[:8]}"
        entries.repartition(len(touched), "bucket").write.partitionBy("bucket").parquet(target)
        state["batch"] = batch
        for b in touched:
            written = f"{target}/bucket={b}"
            if self.fs.exists(self.spark._jvm.org.apache.hadoop.fs.Path(written)):
                state["buckets"][str(b)] = written
            else:
                state["buckets"].pop(str(b), None)
        self.point_to(state)


ENTRIES = "key bigint, graph_id bigint, p_key double, n_edges int"


def bucket_of(graph_id: str = "graph_id"):
    return F.pmod(F.xxhash64(graph_id), F.lit(BUCKETS)).cast("int").alias("bucket")


def create_snapshot(spark: SparkSession, folder: str, edge_index: DataFrame) -> Snapshot:
    """A snapshot of a whole edge index, to be maintained."""
    out = Snapshot(spark, folder)
    out.replace(-1, edge_index.select("key", "graph_id", "p_key", "n_edges", bucket_of()), list(range(BUCKETS)))
    return out


def maintain(folder: str, batches: DataFrame, spark: SparkSession, directed: bool = False) -> DataFrame:
    """Keep a snapshot in step with a stream of changed edges (graph_id, eid, src, lu, dst, lv, label, p); the index at the
    end of what has arrived.

    Each micro-batch makes the entries of the graphs that it touches anew, and writes only the buckets of these.  The
    snapshot itself knows its last batch: called again, also after a restart, it goes on from there, and a batch that was
    written but not acknowledged is not taken twice.
    """
    snapshot = Snapshot(spark, folder)

    def apply(batch: DataFrame, number: int) -> None:
        if number <= snapshot.current()["batch"]:
            return
        entries = batch.withColumn("key", label_key(F.col("lu"), F.col("lv"), F.col("label"), directed))
        touched = sorted(r[0] for r in batch.select(bucket_of()).distinct().collect())
        if not touched:
            return
        old = snapshot.read().select("key", "graph_id", "p_key", "n_edges", bucket_of()).where(F.col("bucket").isin(touched))
        kept = old.join(batch.select("graph_id").distinct(), "graph_id", "left_anti").select(old.columns)
        new = ix.build_edge_index(entries).select("key", "graph_id", "p_key", "n_edges", bucket_of())
        snapshot.replace(number, kept.unionByName(new), touched)

    query = batches.writeStream.foreachBatch(apply).option("checkpointLocation", f"{folder}/stream").trigger(availableNow=True).start()
    query.awaitTermination()
    return snapshot.read()


def maintained_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The edge index of the conversations: two thirds built at once, the rest arriving as a stream."""
    db = conv_turns(spark, sf_dir)
    third = F.col("graph_id") % 3 == 0
    base = f"{shared_dir(spark)}/maintained-{uuid.uuid4().hex[:12]}"
    first = GraphDB(*(df.where(~third) for df in (db.graphs, db.vertices, db.edges)))
    create_snapshot(spark, f"{base}/index", ix.build_edge_index(labelled_edges(first)))
    arriving = labelled_edges(db).select("graph_id", "eid", "src", "lu", "dst", "lv", "label", "p").where(third)
    arriving.repartition(4, "graph_id").write.parquet(f"{base}/arriving")
    stream = spark.readStream.schema(arriving.schema).option("maxFilesPerTrigger", 2).parquet(f"{base}/arriving")
    found = maintain(f"{base}/index", stream, spark).join(ix.label_triples(labelled_edges(db)), "key")
    return found.select("lu", "lv", "le", "graph_id", F.round("p_key", 6).alias("p_key"), F.col("n_edges").cast("bigint").alias("n_edges"))
