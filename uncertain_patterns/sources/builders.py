"""Uncertain graph databases from the given tables.

Each builder makes raw rows (graph_id, u_key, u_label, v_key, v_label, e_label, p); ``assemble`` turns them into a
database: ends in order, parallel edges merged, ids numbered within the graph.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from uncertain_patterns.plans.staging import BROADCAST_ROWS, staged
from uncertain_patterns.schema import EDGES, VERTICES, GraphDB
from uncertain_patterns.sources import within

RAW = ["graph_id", "u_key", "u_label", "v_key", "v_label", "e_label", "p"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def assemble(raw: DataFrame, origin: str, directed: bool = False, together: bool = False) -> GraphDB:
    """Database of raw rows: loops, null ends and p <= 0 go; parallel edges of a label merge by noisy-or; of several
    labels on a pair the likeliest stays, then the smallest.

    One exchange, by graph, and none where the rows of a graph are ``together`` already.  Merging, numbering and labelling
    work within a graph, on batches of graphs; the graphs are written once, a row for each.
    """
    text = ("u_key", "u_label", "v_key", "v_label", "e_label")
    raw = raw.where("p > 0 AND u_key IS NOT NULL AND v_key IS NOT NULL AND u_key <> v_key")
    raw = raw.select(F.col("graph_id").cast("bigint").alias("graph_id"), *(F.col(c).cast("string").alias(c) for c in text), F.col("p").cast("double").alias("p"))
    if not together:
        raw = raw.repartition("graph_id").sortWithinPartitions("graph_id")
    rows = staged(within.graphs(raw, directed), "graphs")
    labelled = rows.select("graph_id", F.inline("edges")).select("graph_id", "eid", "src", "dst", "label", "p", "lu", "lv")
    ends = F.array_distinct(F.flatten(F.transform("edges", lambda e: F.array(F.struct(e["src"].alias("vid"), e["lu"].alias("label")), F.struct(e["dst"].alias("vid"), e["lv"].alias("label"))))))
    # vertices are numbered without gaps, and each has an edge
    most = F.array_max(F.transform("edges", lambda e: F.greatest(e["src"], e["dst"])))
    graphs = rows.select("graph_id", most.cast("int").alias("n_vertices"), F.size("edges").alias("n_edges"), F.lit(origin).alias("origin"))
    return GraphDB(graphs, rows.select("graph_id", F.inline(ends)), labelled.drop("lu", "lv"), directed, labelled, rows)


def catalogue(vertices: DataFrame, edges: DataFrame, origin: str) -> DataFrame:
    """Graphs with at least one edge."""
    sizes = edges.groupBy("graph_id").agg(F.count("*").cast("int").alias("n_edges"))
    counts = vertices.groupBy("graph_id").agg(F.count("*").cast("int").alias("n_vertices"))
    return sizes.join(counts, "graph_id").select("graph_id", "n_vertices", "n_edges", F.lit(origin).alias("origin"))


def literal(spark: SparkSession, vertices: list[tuple], edges: list[tuple], empty: tuple[int, ...] = (), directed: bool = False) -> GraphDB:
    """Database of literal rows (graph, vid, label) and (graph, eid, src, dst, label, p); ``empty``: graphs without edges."""
    v, e = spark.createDataFrame(vertices, VERTICES), spark.createDataFrame(edges, EDGES)
    graphs = catalogue(v, e, "literal")
    if empty:
        graphs = graphs.unionByName(spark.createDataFrame([(i, 0, 0, "literal") for i in empty], graphs.schema))
    return GraphDB(graphs, v, e, directed)


def toy_star(spark: SparkSession, sf_dir: str = "") -> GraphDB:
    """A centre B with three leaves A: two edges p of noisy-or 0.92, one edge q of 0.3."""
    return literal(spark, [(1, 1, "A"), (1, 2, "A"), (1, 3, "A"), (1, 4, "B")], [(1, 1, 1, 4, "p", 0.8), (1, 2, 2, 4, "p", 0.6), (1, 3, 3, 4, "q", 0.3)])


def _lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    suppliers = table(spark, sf_dir, "supplier")
    regions = suppliers.join(F.broadcast(table(spark, sf_dir, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(table(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    regions = regions.select(F.col("s_suppkey").alias("l_suppkey"), "r_name")
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_quantity", "l_discount", "l_linestatus", "l_returnflag")
    return lines.join(F.broadcast(regions) if suppliers.count() <= BROADCAST_ROWS else regions, "l_suppkey")


def _gathered(lines: DataFrame, graph: str, columns: tuple[str, ...]) -> DataFrame:
    """The rows with those of a graph together; no exchange where they come from a join by ``graph``."""
    return lines.groupBy(graph).agg(F.collect_list(F.struct(*columns)).alias("rows")).select(graph, F.inline("rows"))


def order_flow(spark: SparkSession, sf_dir: str) -> GraphDB:
    parts = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), "p_type")
    lines = _lines(spark, sf_dir).join(parts, "l_partkey").join(table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey")), "l_orderkey")
    lines = _gathered(lines, "l_orderkey", ("l_partkey", "l_suppkey", "p_type", "r_name", "l_linestatus", "l_quantity", "l_discount"))
    part_key, supplier_key = F.concat(F.lit("p"), F.col("l_partkey").cast("string")), F.concat(F.lit("s"), F.col("l_suppkey").cast("string"))
    edge = lambda *values: F.struct(*(v.alias(c) for v, c in zip(values, RAW[1:])))
    a = edge(F.lit("o"), F.lit("order"), part_key, F.col("p_type"), F.col("l_linestatus"), F.col("l_quantity") / 50)
    b = edge(part_key, F.col("p_type"), supplier_key, F.col("r_name"), F.lit("by"), 1 - 5 * F.col("l_discount"))
    return assemble(lines.select(F.col("l_orderkey").alias("graph_id"), F.inline(F.array(a, b))), "order_flow", together=True)


def cust_net(spark: SparkSession, sf_dir: str) -> GraphDB:
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey", "o_orderstatus")
    lines = _lines(spark, sf_dir).join(orders, "l_orderkey")
    return assemble(
        lines.select(
            F.col("o_custkey").cast("bigint").alias("graph_id"),
            F.concat(F.lit("o"), F.col("l_orderkey").cast("string")).alias("u_key"),
            F.col("o_orderstatus").alias("u_label"),
            F.concat(F.lit("s"), F.col("l_suppkey").cast("string")).alias("v_key"),
            F.col("r_name").alias("v_label"),
            F.col("l_returnflag").alias("e_label"),
            (F.col("l_quantity") / 50).alias("p"),
        ),
        "cust_net",
    )


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").withColumn("step_p", 1 / (1 + F.col("value") / 50))


def event_day(spark: SparkSession, sf_dir: str) -> GraphDB:
    w = W.partitionBy("graph_id").orderBy("ts", "event_id")
    e = _events(spark, sf_dir).withColumn("graph_id", F.col("user_id") * 1000 + F.dayofyear("ts"))
    e = e.withColumns({"v_key": F.lead("event_id").over(w).cast("string"), "v_label": F.lead("event_type").over(w)})
    return assemble(e.select("graph_id", F.col("event_id").cast("string").alias("u_key"), F.col("event_type").alias("u_label"), "v_key", "v_label", F.lit("next").alias("e_label"), F.col("step_p").alias("p")), "event_day")


def user_trans(spark: SparkSession, sf_dir: str) -> GraphDB:
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    e = _events(spark, sf_dir).withColumn("u_key", F.concat("event_type", F.floor(F.hour("ts") / 12).cast("string")))
    e = e.withColumn("v_key", F.lead("u_key").over(w))
    return assemble(e.select(F.col("user_id").alias("graph_id"), "u_key", F.col("u_key").alias("u_label"), "v_key", F.col("v_key").alias("v_label"), F.lit("next").alias("e_label"), F.col("step_p").alias("p")), "user_trans")


def _adjacent(words: DataFrame, origin: str) -> GraphDB:
    """Edges of 0.5 between neighbours of the array ``words``."""
    pairs = words.where(F.size("words") > 1).select("graph_id", F.explode(F.arrays_zip(F.slice("words", 1, F.size("words") - 1).alias("u"), F.slice("words", 2, F.size("words") - 1).alias("v"))).alias("w"))
    u, v = F.col("w.u"), F.col("w.v")
    return assemble(pairs.select("graph_id", u.alias("u_key"), u.alias("u_label"), v.alias("v_key"), v.alias("v_label"), F.lit("adj").alias("e_label"), F.lit(0.5).alias("p")), origin)


def doc_bigram(spark: SparkSession, sf_dir: str) -> GraphDB:
    words = F.regexp_extract_all(F.lower("text"), F.lit(r"\p{L}+"), F.lit(0))
    return _adjacent(table(spark, sf_dir, "documents").select(F.col("doc_id").alias("graph_id"), words.alias("words")), "doc_bigram")


def page_tags(spark: SparkSession, sf_dir: str) -> GraphDB:
    tags = F.regexp_extract_all("html", F.lit("<([a-z][a-z0-9]*)"), F.lit(1))
    return _adjacent(table(spark, sf_dir, "pages").select(F.col("page_id").alias("graph_id"), tags.alias("words")), "page_tags")


def vec_sim(spark: SparkSession, sf_dir: str) -> GraphDB:
    e = table(spark, sf_dir, "embeddings").select(
        F.floor(F.col("vec_id") / 10).alias("graph_id"), F.col("vec_id").alias("id"), F.concat(F.lit("L"), (F.col("label") % 3).cast("string")).alias("label"), F.transform("embedding", lambda x: x.cast("double")).alias("x")
    )
    e = e.withColumn("norm", F.sqrt(F.aggregate("x", F.lit(0.0), lambda a, v: a + v * v)))
    u, v = (e.select("graph_id", *(F.col(c).alias(f"{s}_{c}") for c in ("id", "label", "x", "norm"))) for s in "uv")
    dot = F.aggregate(F.zip_with("u_x", "v_x", lambda a, b: a * b), F.lit(0.0), lambda a, x: a + x)
    pairs = u.join(v, "graph_id").where("u_id < v_id").withColumn("c", dot / (F.col("u_norm") * F.col("v_norm"))).where("c > 0.1")
    return assemble(pairs.select("graph_id", F.col("u_id").cast("string").alias("u_key"), "u_label", F.col("v_id").cast("string").alias("v_key"), "v_label", F.lit("sim").alias("e_label"), F.least(F.lit(1.0), 0.5 + F.col("c")).alias("p")), "vec_sim")


def conv_turns(spark: SparkSession, sf_dir: str) -> GraphDB:
    t = table(spark, sf_dir, "conversations")
    u, v = (t.select(F.col("conv_id").alias("graph_id"), F.col("turn").alias(f"{s}_turn"), F.col("role").alias(f"{s}_label"), F.length("text").alias(f"{s}_len")) for s in "uv")
    gap = F.col("v_turn") - F.col("u_turn")
    pairs = u.join(v, "graph_id").where(gap.isin(1, 2))
    return assemble(
        pairs.select("graph_id", F.col("u_turn").cast("string").alias("u_key"), "u_label", F.col("v_turn").cast("string").alias("v_key"), "v_label", F.when(gap == 1, "next").otherwise("skip").alias("e_label"), F.try_divide(F.lit(1.0), gap + F.col("u_len") / 200).alias("p")), "conv_turns"
    )


BUILDERS: dict[str, Callable[[SparkSession, str], GraphDB]] = {f.__name__: f for f in (order_flow, cust_net, event_day, user_trans, doc_bigram, page_tags, vec_sim, conv_turns)}
