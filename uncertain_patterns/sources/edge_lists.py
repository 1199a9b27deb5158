"""Databases as edge lists in CSV or JSON: a row for each edge, with the keys and labels of its ends."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from uncertain_patterns.operators.model import labelled_edges
from uncertain_patterns.schema import GraphDB
from uncertain_patterns.sources.builders import RAW, assemble

ROWS = "graph_id bigint, u_key bigint, u_label string, v_key bigint, v_label string, e_label string, p double"
FORMATS = {"csv": {"header": "true", "escape": '"', "multiLine": "true", "mode": "FAILFAST"}, "json": {"mode": "FAILFAST"}}


def rows_of(db: GraphDB) -> DataFrame:
    """The columns of ``ROWS`` for each edge."""
    names = {"u_key": "src", "u_label": "lu", "v_key": "dst", "v_label": "lv", "e_label": "label"}
    return labelled_edges(db).select(*(F.col(names.get(c, c)).alias(c) for c in RAW))


def write(db: GraphDB, folder: str, fmt: str = "csv") -> None:
    rows_of(db).write.format(fmt).options(**{k: v for k, v in FORMATS[fmt].items() if k in ("header", "escape")}).save(folder)


def read(spark: SparkSession, folder: str, fmt: str = "csv", directed: bool = False) -> GraphDB:
    """Vertices are numbered anew within a graph, in the order of their keys; rows that do not parse are an error.  Lines of
    JSON split; CSV may have line ends inside quotes, so one of its files is one task."""
    return assemble(spark.read.schema(ROWS).format(fmt).options(**FORMATS[fmt]).load(folder), fmt, directed)
