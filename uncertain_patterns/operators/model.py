"""The probability model: checks, adjacency, possible worlds, probability assignments."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from uncertain_patterns.functions.probability import label_key, product_of, unit_hash
from uncertain_patterns.schema import GraphDB

MOST_WORLD_EDGES, MOST_DATABASE_WORLDS = 16, 4096


def violations(db: GraphDB) -> DataFrame:
    """(rule, graph_id, eid) of each edge that breaks the model: probability outside (0, 1], a loop, an end that is no
    vertex, or a second edge on a pair."""
    e = db.edges
    known = db.vertices.select("graph_id", F.col("vid").alias("end"))
    ends = e.select("graph_id", "eid", F.explode(F.array("src", "dst")).alias("end"))
    doubled = e.groupBy("graph_id", F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).agg(F.count("*").alias("n"), F.max("eid").alias("eid")).where("n > 1")
    rule = lambda df, name: df.select(F.lit(name).alias("rule"), "graph_id", "eid")
    return (
        rule(e.where("p IS NULL OR NOT (p > 0 AND p <= 1)"), "probability")
        .unionByName(rule(e.where("src = dst"), "loop"))
        .unionByName(rule(ends.join(known, ["graph_id", "end"], "left_anti"), "vertex"))
        .unionByName(rule(doubled, "parallel"))
    )


def labelled_edges(db: GraphDB) -> DataFrame:
    """Edges with the labels of their ends and the key of their label triple."""
    if db.labelled is not None:
        return db.labelled.withColumn("key", label_key(F.col("lu"), F.col("lv"), F.col("label"), db.directed))
    u = db.vertices.select("graph_id", F.col("vid").alias("src"), F.col("label").alias("lu"))
    v = db.vertices.select("graph_id", F.col("vid").alias("dst"), F.col("label").alias("lv"))
    e = db.edges.join(u, ["graph_id", "src"]).join(v, ["graph_id", "dst"])
    return e.withColumn("key", label_key(F.col("lu"), F.col("lv"), F.col("label"), db.directed))


def adjacency(labelled: DataFrame, directed: bool = False) -> DataFrame:
    """(graph_id, a, la, b, lb, le, way, key, eid, p): each edge seen from both ends.  ``way`` is 1 from source to
    target and -1 back in directed graphs, 0 otherwise."""
    way = lambda w: F.lit(w if directed else 0).alias("way")
    there = labelled.select("graph_id", F.col("src").alias("a"), F.col("lu").alias("la"), F.col("dst").alias("b"), F.col("lv").alias("lb"), F.col("label").alias("le"), way(1), "key", "eid", "p")
    back = labelled.select("graph_id", F.col("dst").alias("a"), F.col("lv").alias("la"), F.col("src").alias("b"), F.col("lu").alias("lb"), F.col("label").alias("le"), way(-1), "key", "eid", "p")
    return there.unionByName(back)


def possible_worlds(edges: DataFrame, max_edges: int = MOST_WORLD_EDGES) -> DataFrame:
    """(graph_id, world, eids, prob): every exact graph that a graph implies; a set bit of ``world`` keeps the edge of that
    place.  A graph has 2^edges of them, so one of more than ``max_edges`` edges is an error, not left out."""
    listed = edges.groupBy("graph_id").agg(F.array_sort(F.collect_list(F.struct("eid", "p"))).alias("es"))
    message = F.concat(F.lit("graph "), F.col("graph_id").cast("string"), F.lit(f" has more than {max_edges} edges, so too many worlds"))
    listed = listed.withColumn("es", F.when(F.size("es") <= max_edges, F.col("es")).otherwise(F.raise_error(message)))
    each = listed.withColumn("world", F.explode(F.sequence(F.lit(0).cast("bigint"), F.call_function("shiftleft", F.lit(1).cast("bigint"), F.size("es")) - 1)))
    bit = lambda i: F.call_function("shiftright", F.col("world"), i).bitwiseAND(F.lit(1).cast("bigint"))
    prob = product_of(F.transform("es", lambda e, i: F.when(bit(i) == 1, e["p"]).otherwise(1 - e["p"])))
    kept = F.filter("es", lambda e, i: bit(i) == 1)
    return each.select("graph_id", "world", F.transform(kept, lambda e: e["eid"]).alias("eids"), prob.alias("prob"))


def possible_databases(edges: DataFrame) -> DataFrame:
    """(db_world, worlds map graph -> world, prob) of a database whose graphs imply at most MOST_DATABASE_WORLDS databases."""
    graphs = [r[0] for r in edges.select("graph_id").distinct().orderBy("graph_id").limit(13).collect()]
    worlds = possible_worlds(edges)
    counts = {r[0]: r[1] for r in worlds.groupBy("graph_id").count().collect()}
    total = 1
    for g in graphs:
        total *= counts.get(g, MOST_DATABASE_WORLDS + 1)
    if total > MOST_DATABASE_WORLDS:
        raise ValueError(f"the database implies more than {MOST_DATABASE_WORLDS} exact ones")
    out = edges.sparkSession.range(1).select(F.expr("map()").cast("map<bigint,bigint>").alias("worlds"), F.lit(1.0).alias("prob"))
    for g in graphs:
        of = worlds.where(F.col("graph_id") == g).select(F.create_map("graph_id", "world").alias("w"), F.col("prob").alias("q"))
        out = out.crossJoin(F.broadcast(of)).select(F.map_concat("worlds", "w").alias("worlds"), (F.col("prob") * F.col("q")).alias("prob"))
    return out


def assign_by_label(db: GraphDB, half_width: float = 0.1, seed: int = 42) -> GraphDB:
    """Probabilities by label: each label has a number uniform in (0, 1]; an edge is uniform within ``half_width`` of the
    mean of its three labels' numbers, clipped into (0, 1]."""
    e = labelled_edges(db)
    of = lambda c: unit_hash(F.col(c), F.lit(seed))
    jitter = (2 * unit_hash("graph_id", "eid", F.lit(seed)) - 1) * half_width
    p = F.round(F.least(F.lit(1.0), F.greatest(F.lit(1e-6), (of("lu") + of("lv") + of("label")) / 3 + jitter)), 6)
    return GraphDB(db.graphs, db.vertices, e.select("graph_id", "eid", "src", "dst", "label", p.alias("p")), db.directed)


def assign_by_vertex_mean(db: GraphDB, vertex_value: DataFrame) -> GraphDB:
    """An edge's probability is the mean of its ends' values; ``vertex_value``: (graph_id, vid, value in (0, 1])."""
    u, v = (vertex_value.select("graph_id", F.col("vid").alias(c), F.col("value").alias(f"{c}_value")) for c in ("src", "dst"))
    e = db.edges.drop("p").join(u, ["graph_id", "src"]).join(v, ["graph_id", "dst"])
    p = F.round(F.least(F.lit(1.0), F.greatest(F.lit(1e-6), (F.col("src_value") + F.col("dst_value")) / 2)), 6)
    return GraphDB(db.graphs, db.vertices, e.select("graph_id", "eid", "src", "dst", "label", p.alias("p")), db.directed)


def assign_column(db: GraphDB, value: Column) -> GraphDB:
    """Probabilities from a column over the edges, clipped into (0, 1]."""
    p = F.least(F.lit(1.0), F.greatest(F.lit(1e-6), value))
    return GraphDB(db.graphs, db.vertices, db.edges.withColumn("p", p), db.directed)


def certain(db: GraphDB) -> GraphDB:
    """The exact graphs with every edge."""
    return assign_column(db, F.lit(1.0))
