"""Graphs as lines of text: ``t # id``, then ``v id label`` and ``e id id label probability`` lines, tab-separated.

Files are written a graph per record and read with the graph's first line as record separator, so that large files split.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from uncertain_patterns.schema import GraphDB
from uncertain_patterns.sources.builders import catalogue

_escape = [("\\", "\\\\"), ("\t", "\\t"), ("\n", "\\n")]


def _escaped(column):
    for a, b in _escape:
        column = F.replace(column, F.lit(a), F.lit(b))
    return column


def _unescaped(column):
    column = F.regexp_replace(column, r"(?<!\\)((?:\\\\)*)\\t", "$1\t")
    column = F.regexp_replace(column, r"(?<!\\)((?:\\\\)*)\\n", "$1\n")
    return F.replace(column, F.lit("\\\\"), F.lit("\\"))


def to_lines(db: GraphDB) -> DataFrame:
    """(value): the text of each graph."""
    v = db.vertices.select("graph_id", F.struct(F.lit(0).alias("kind"), F.col("vid").alias("n"), F.concat_ws("\t", F.lit("v"), "vid", _escaped(F.col("label"))).alias("line")).alias("l"))
    e = db.edges.select("graph_id", F.struct(F.lit(1).alias("kind"), F.col("eid").cast("bigint").alias("n"), F.concat_ws("\t", F.lit("e"), "src", "dst", _escaped(F.col("label")), F.col("p").cast("string")).alias("line")).alias("l"))
    lines = v.unionByName(e).groupBy("graph_id").agg(F.array_sort(F.collect_list("l")).alias("ls"))
    return lines.select(F.concat(F.lit("t # "), F.col("graph_id").cast("string"), F.lit("\n"), F.array_join(F.transform("ls", lambda x: x["line"]), "\n")).alias("value"))


def write(db: GraphDB, folder: str) -> None:
    to_lines(db).write.text(folder)


def read(spark: SparkSession, folder: str) -> GraphDB:
    records = spark.read.option("lineSep", "t # ").text(folder).where("length(value) > 0")
    lines = records.select(F.split("value", "\n").alias("ls")).select(F.get("ls", F.lit(0)).cast("bigint").alias("graph_id"), F.posexplode("ls").alias("k", "line"))
    parts = lines.select("graph_id", "k", F.split("line", "\t").alias("f")).where("k > 0")
    at = lambda i: F.get("f", F.lit(i))
    vertices = parts.where(at(0) == "v").select("graph_id", at(1).cast("bigint").alias("vid"), _unescaped(at(2)).alias("label"))
    listed = parts.where(at(0) == "e")
    first = listed.groupBy("graph_id").agg(F.min("k").alias("k0"))
    edges = listed.join(first, "graph_id").select("graph_id", (F.col("k") - F.col("k0") + 1).cast("int").alias("eid"), at(1).cast("bigint").alias("src"), at(2).cast("bigint").alias("dst"), _unescaped(at(3)).alias("label"), at(4).cast("double").alias("p"))
    return GraphDB(catalogue(vertices, edges, "text"), vertices, edges)
