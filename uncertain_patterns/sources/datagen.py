"""Generated databases for the scaling experiments; every row depends on its ids and the seed alone."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from uncertain_patterns.functions.probability import unit_hash
from uncertain_patterns.operators.model import labelled_edges
from uncertain_patterns.plans.staging import staged
from uncertain_patterns.schema import GraphDB
from uncertain_patterns.sources.builders import assemble, catalogue


def random_graphs(spark: SparkSession, n_graphs: int, avg_edges: int = 40, vertex_labels: int = 30, edge_labels: int = 3, chord_share: float = 0.2, seed: int = 42, prefix: str = "g", first_id: int = 0) -> GraphDB:
    """Connected graphs: a random recursive tree with chords.  Sizes are uniform within half the mean; labels uniform."""
    g = spark.range(first_id, first_id + n_graphs).withColumnRenamed("id", "graph_id").withColumn("m", (avg_edges * (0.5 + unit_hash("graph_id", F.lit(seed)))).cast("int"))
    g = g.withColumn("tree", F.greatest(F.lit(1), (F.col("m") * (1 - chord_share)).cast("int")))
    e = g.select("graph_id", "tree", F.explode(F.sequence(F.lit(1), F.col("m"))).alias("k"))
    pick = lambda name, below: F.floor(unit_hash("graph_id", "k", F.lit(name), F.lit(seed)) * 0.999999 * below).cast("int")
    in_tree = F.col("k") <= F.col("tree")
    u = F.when(in_tree, F.col("k")).otherwise(pick("u", F.col("tree") + 1))
    v = F.when(in_tree, pick("v", F.col("k"))).otherwise(pick("w", F.col("tree") + 1))
    e = e.select("graph_id", "k", u.alias("u"), v.alias("v"))
    name = lambda c: F.concat(F.lit(f"{prefix}v"), F.floor(unit_hash("graph_id", c, F.lit("label"), F.lit(seed)) * 0.999999 * vertex_labels).cast("string"))
    le = F.concat(F.lit(f"{prefix}e"), F.floor(unit_hash("graph_id", "k", F.lit("edge"), F.lit(seed)) * 0.999999 * edge_labels).cast("string"))
    raw = e.select("graph_id", F.lpad(F.col("u").cast("string"), 6, "0").alias("u_key"), name("u").alias("u_label"), F.lpad(F.col("v").cast("string"), 6, "0").alias("v_key"), name("v").alias("v_label"), le.alias("e_label"), unit_hash("graph_id", "k", F.lit("p"), F.lit(seed)).alias("p"))
    return assemble(raw, "random")


def replicate(db: GraphDB, times: int) -> GraphDB:
    """Each graph ``times`` times under ids of its own; expected supports stay as they are."""
    copies = lambda df: df.withColumn("copy", F.explode(F.sequence(F.lit(0), F.lit(times - 1)))).withColumn("graph_id", F.col("graph_id") * times + F.col("copy")).drop("copy")
    return GraphDB(copies(db.graphs), copies(db.vertices), copies(db.edges), db.directed, *(None if df is None else copies(df) for df in (db.labelled, db.rows)))


def union(a: GraphDB, b: GraphDB) -> GraphDB:
    """Both databases; their graph ids must differ."""
    both = lambda x, y: None if x is None or y is None else x.unionByName(y)
    return GraphDB(a.graphs.unionByName(b.graphs), a.vertices.unionByName(b.vertices), a.edges.unionByName(b.edges), a.directed, both(a.labelled, b.labelled), both(a.rows, b.rows))


def extend(db: GraphDB, extra: int, seed: int = 42) -> GraphDB:
    """With ``extra`` graphs on labels of their own and at low probabilities: no pattern of theirs gets frequent, and the
    expected supports of the others shrink by the size."""
    first = db.graphs.agg(F.max("graph_id")).first()[0] + 1
    new = random_graphs(db.spark, extra, vertex_labels=2000, edge_labels=50, seed=seed, prefix="x", first_id=first)
    return union(db, new)


def sample_graphs(db: GraphDB, n: int, seed: int = 42) -> GraphDB:
    """The n graphs of the least hash."""
    ids = staged(db.graphs.select("graph_id").orderBy(F.xxhash64("graph_id", F.lit(seed))).limit(n), "sampled")
    keep = lambda df: df.join(ids, "graph_id", "left_semi")
    return GraphDB(keep(db.graphs), keep(db.vertices), keep(db.edges), db.directed, None if db.labelled is None else keep(db.labelled))


def relabel(db: GraphDB, n_triples: int, seed: int = 42) -> GraphDB:
    """About ``n_triples`` distinct label triples on the same graphs: edges are dealt to triples by a hash of theirs, which
    is written into the edge label, so that vertices keep their labels."""
    old = labelled_edges(db)
    base = max(1, old.select("key").distinct().count())
    spread = max(1, round(n_triples / base))
    label = F.concat("label", F.lit("#"), F.pmod(F.xxhash64("graph_id", "eid", F.lit(seed)), F.lit(spread)).cast("string"))
    return GraphDB(db.graphs, db.vertices, db.edges.withColumn("label", label), db.directed, None if db.labelled is None else db.labelled.withColumn("label", label))


def lambda_family(db: GraphDB, lambdas: list[float], graphs: int = 1572, extra: int = 428, seed: int = 42) -> dict[float, GraphDB]:
    """Databases of equal shape whose distinct triples are about each share of their edges: a sample of ``db`` and
    ``extra`` generated graphs, relabelled."""
    base = sample_graphs(db, graphs, seed)
    first = db.graphs.agg(F.max("graph_id")).first()[0] + 1
    base = union(base, random_graphs(db.spark, extra, avg_edges=81, seed=seed, first_id=first))
    m = base.edges.count()
    return {share: relabel(base, round(share * m), seed) for share in lambdas}


def edge_list(db: GraphDB) -> DataFrame:
    """Edges with their ends' labels, for writing."""
    return labelled_edges(db).select("graph_id", "eid", "src", "lu", "dst", "lv", "label", "p")


__all__ = ["catalogue", "edge_list", "extend", "lambda_family", "random_graphs", "relabel", "replicate", "sample_graphs", "union"]
