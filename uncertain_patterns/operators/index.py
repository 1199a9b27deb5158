"""The index: label triples with their probability in each graph, and label pairs joined by paths."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass
from functools import cached_property, reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from uncertain_patterns.functions.probability import noisy_or
from uncertain_patterns.operators.model import adjacency, labelled_edges
from uncertain_patterns.plans.staging import staged
from uncertain_patterns.schema import GraphDB

LONGEST_PATH = 3

# ---- edge index


def label_triples(labelled: DataFrame, directed: bool = False) -> DataFrame:
    """(key, lu, lv, le) of each distinct label triple."""
    lu, lv = (F.col("lu"), F.col("lv")) if directed else (F.least("lu", "lv"), F.greatest("lu", "lv"))
    return labelled.select("key", lu.alias("lu"), lv.alias("lv"), F.col("label").alias("le")).distinct()


def build_edge_index(labelled: DataFrame) -> DataFrame:
    """(key, graph_id, p_key, n_edges): the probability that a graph has an edge of the triple.  One shuffle, combined
    before it."""
    return labelled.groupBy("key", "graph_id").agg(noisy_or("p").alias("p_key"), F.count("*").cast("int").alias("n_edges"))


#: Tails are kept up to this many edges of a triple.
MOST_TAILS = 8


def edge_tails(labelled: DataFrame, most: int = MOST_TAILS) -> DataFrame:
    """(key, graph_id, tails): the probabilities that a graph has at least 1, 2, .. ``most`` edges of the triple.  Each edge
    moves mass one place up, so a fold over the edges of a triple in one graph gives them all."""
    moved = lambda tails, p: F.transform(tails, lambda t, i: t * (1 - p) + F.when(i == 0, 1.0).otherwise(F.get(tails, i - 1)) * p)
    none = F.array(*[F.lit(0.0)] * most)
    listed = labelled.groupBy("key", "graph_id").agg(F.array_sort(F.collect_list("p")).alias("ps"))
    return listed.select("key", "graph_id", F.aggregate("ps", none, moved).alias("tails"))


def postings(index: DataFrame, keys: DataFrame) -> DataFrame:
    """Entries of the given keys."""
    return index.join(keys.select("key"), "key", "left_semi")


def add_graphs(index: DataFrame, added: GraphDB) -> DataFrame:
    return index.unionByName(build_edge_index(labelled_edges(added)))


def remove_graphs(index: DataFrame, graph_ids: DataFrame) -> DataFrame:
    """Without the graphs; a key whose last entry goes is gone."""
    return index.join(graph_ids.select("graph_id"), "graph_id", "left_anti")


def update_graphs(index: DataFrame, changed: GraphDB) -> DataFrame:
    """Entries of changed graphs made anew, all others as they are."""
    return remove_graphs(index, changed.graphs).select(index.columns).unionByName(build_edge_index(labelled_edges(changed)))


def edge_stats(index: DataFrame, n: int) -> DataFrame:
    """Keys, postings, selectivity (mean share of graphs in a list) and bytes by the model of 16 a posting."""
    lists = index.groupBy("key").count()
    return lists.agg(
        F.count("*").alias("n_keys"),
        F.sum("count").alias("n_postings"),
        (F.avg("count") / F.lit(n)).alias("selectivity"),
        F.max("count").alias("longest"),
        (F.sum("count") * 16).alias("bytes"),
    )


def edge_stats_rollup(index: DataFrame, triples: DataFrame) -> DataFrame:
    """Postings and edges by (lu, lv, le), with totals by prefix of these."""
    return index.join(triples, "key").rollup("lu", "lv", "le").agg(F.count("*").alias("n_postings"), F.sum("n_edges").cast("bigint").alias("n_edges"), F.sum("p_key").alias("sum_p"))


# ---- path index


def path_pairs(adj: DataFrame, l_max: int = LONGEST_PATH, directed: bool = False) -> DataFrame:
    """(graph_id, len, la, lb), la <= lb: label pairs joined by a simple path of each length 2..l_max.

    Up to length 3 in undirected graphs the neighbours of a vertex are first summed up by label, so that a hub costs as
    many pairs as it has labels around it, not neighbours; beyond, every simple path is followed.
    """
    if directed or l_max > 3:
        return _followed_pairs(adj, l_max, directed)
    around = adj.groupBy("graph_id", "a", "lb").agg(F.count("*").alias("n"), F.min("b").alias("lo"), F.max("b").alias("hi"))
    around = around.groupBy("graph_id", "a").agg(F.collect_list(F.struct(F.col("lb").alias("l"), "n", "lo", "hi")).alias("near"))
    pair = lambda x, y: F.struct(F.least(x["l"], y["l"]).alias("la"), F.greatest(x["l"], y["l"]).alias("lb"))
    # over a middle vertex: two labels around it, or one label twice
    two = F.flatten(F.transform("near", lambda x: F.transform(F.filter("near", lambda y: (x["l"] < y["l"]) | ((x["l"] == y["l"]) & (x["n"] > 1))), lambda y: pair(x, y))))
    out = [(2, around.select("graph_id", F.explode(two).alias("pair")))] if l_max >= 2 else []
    if l_max >= 3:
        # over a middle edge: what is around each end without the other; one vertex around both is no path
        edge = adj.where("a < b").select("graph_id", "a", "la", "b", "lb")
        side = lambda v, near: around.select("graph_id", F.col("a").alias(v), F.col("near").alias(near))
        both = edge.join(side("a", "at_a"), ["graph_id", "a"]).join(side("b", "at_b"), ["graph_id", "b"])

        def others(near: str, label: str, vertex: str) -> Column:
            """Labels around an end, without the other end: the label, how many, and the vertex if it is one."""
            less = lambda x: F.when(x["l"] == F.col(label), x["n"] - 1).otherwise(x["n"])
            only = lambda x: F.when(less(x) == 1, F.when(x["lo"] == F.col(vertex), x["hi"]).otherwise(x["lo"]))
            return F.filter(F.transform(near, lambda x: F.struct(x["l"].alias("l"), less(x).alias("n"), only(x).alias("only"))), lambda x: x["n"] > 0)

        both = both.select("graph_id", others("at_a", "lb", "b").alias("xs"), others("at_b", "la", "a").alias("ys"))
        apart = lambda x, y: ~F.coalesce(x["only"] == y["only"], F.lit(False))
        three = F.flatten(F.transform("xs", lambda x: F.transform(F.filter("ys", lambda y: apart(x, y)), lambda y: pair(x, y))))
        out.append((3, both.select("graph_id", F.explode(F.array_distinct(three)).alias("pair"))))
    found = [df.select("graph_id", F.lit(length).alias("len"), "pair.la", "pair.lb").distinct() for length, df in out]
    return reduce(DataFrame.unionByName, found)


def _followed_pairs(adj: DataFrame, l_max: int, directed: bool) -> DataFrame:
    """The same by following every simple path: a pair may be joined at several lengths; a path and its reverse are
    followed once."""
    if directed:
        adj = adj.where("way >= 0")
    step = adj.select("graph_id", F.col("a").alias("end"), F.col("b").alias("next"), F.col("lb").alias("next_label"))
    walks = adj.select("graph_id", F.array("a", "b").alias("path"), F.col("la").alias("first"), F.col("b").alias("end"))
    out = None
    for length in range(2, l_max + 1):
        walks = walks.join(step, ["graph_id", "end"]).where(~F.array_contains("path", F.col("next")))
        walks = walks.select("graph_id", F.array_append("path", F.col("next")).alias("path"), "first", F.col("next").alias("end"), F.col("next_label").alias("last"))
        done = walks if directed else walks.where(F.get("path", F.lit(0)) < F.col("end"))
        la, lb = (F.col("first"), F.col("last")) if directed else (F.least("first", "last"), F.greatest("first", "last"))
        pairs = done.select("graph_id", F.lit(length).alias("len"), la.alias("la"), lb.alias("lb")).distinct()
        out = pairs if out is None else out.unionByName(pairs)
        walks = walks.drop("last")
    return out


@dataclass(frozen=True)
class BloomShape:
    """Hash functions of a filter and bits for each item.  Every graph has filters of its own size, a multiple of 64 bits,
    so that one large graph does not set the size of all."""

    hashes: int
    bits_per_item: float

    @staticmethod
    def for_rate(fpp: float = 0.01) -> BloomShape:
        return BloomShape(max(1, round(-math.log2(fpp))), -math.log(fpp) / math.log(2) ** 2)

    def bits(self, n: Column) -> Column:
        return (F.greatest(F.lit(1), F.ceil(n * F.lit(self.bits_per_item) / 64)) * 64).cast("bigint")

    def fpp(self, n: Column) -> Column:
        """Modelled rate of false positives of a filter with ``n`` items."""
        return F.pow(1 - F.exp(-self.hashes * n / self.bits(n)), F.lit(float(self.hashes)))

    def places(self, la: Column | str, lb: Column | str) -> Column:
        """Hashes of a label pair; each modulo a filter's size is the place of a bit."""
        return F.array(*(F.xxhash64(la, lb, F.lit(k)) for k in range(self.hashes)))


def path_bloom(pairs: DataFrame, shape: BloomShape) -> DataFrame:
    """(graph_id, len, bits): one filter a graph and length, as 64-bit words."""
    sizes = pairs.groupBy("graph_id", "len").agg(shape.bits(F.count("*")).alias("size"))
    bit = pairs.join(sizes, ["graph_id", "len"]).select("graph_id", "len", "size", F.explode(shape.places("la", "lb")).alias("hash"))
    bit = bit.withColumn("bit", F.pmod("hash", "size"))
    words = bit.groupBy("graph_id", "len", "size", F.floor(F.col("bit") / 64).cast("int").alias("word")).agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("bigint"), (F.col("bit") % 64).cast("int"))).alias("bits"))
    by_word = words.groupBy("graph_id", "len", "size").agg(F.map_from_entries(F.collect_list(F.struct("word", "bits"))).alias("m"))
    filled = F.transform(F.sequence(F.lit(0), (F.col("size") / 64 - 1).cast("int")), lambda w: F.coalesce(F.try_element_at("m", w), F.lit(0).cast("bigint")))
    return by_word.select("graph_id", "len", filled.alias("bits"))


def probe(bits: Column, hashes: Column) -> Column:
    """Whether a filter has all the bits."""
    place = lambda h: F.pmod(h, F.size(bits).cast("bigint") * 64)
    return F.forall(hashes, lambda h: F.call_function("shiftright", F.get(bits, F.floor(place(h) / 64).cast("int")), (place(h) % 64).cast("int")).bitwiseAND(F.lit(1).cast("bigint")) == 1)


def bloom_false_positives(pairs: DataFrame, bloom: DataFrame, shape: BloomShape) -> DataFrame:
    """(len, n_absent, n_false, measured, modelled): pairs of the whole vocabulary that a graph lacks and its filter has."""
    vocabulary = pairs.select("len", "la", "lb").distinct()
    asked = bloom.join(vocabulary, "len").join(pairs, ["graph_id", "len", "la", "lb"], "left_anti")
    sizes = pairs.groupBy("graph_id", "len").count()
    model = sizes.groupBy("len").agg(F.avg(shape.fpp(F.col("count"))).alias("modelled"))
    hit = probe(F.col("bits"), shape.places("la", "lb")).cast("int")
    return asked.groupBy("len").agg(F.count("*").alias("n_absent"), F.sum(hit).cast("bigint").alias("n_false"), F.avg(hit).alias("measured")).join(model, "len")


def maintain_paths(bloom: DataFrame, changed: GraphDB, shape: BloomShape, l_max: int = LONGEST_PATH) -> DataFrame:
    """Filters of changed graphs made anew: bits cannot be taken back."""
    new = path_bloom(path_pairs(adjacency(labelled_edges(changed), changed.directed), l_max, changed.directed), shape)
    return bloom.join(changed.graphs.select("graph_id"), "graph_id", "left_anti").select(bloom.columns).unionByName(new)


class Index:
    """What the miner needs of a database.  Parts are made on first use, and written once, so that a lost executor costs
    no rebuild; ``keep`` says how (with none, a part is computed where it is read)."""

    def __init__(self, labelled: DataFrame, n: int, l_max: int = LONGEST_PATH, directed: bool = False, summary: str = "exact", fpp: float = 0.01, keep: Callable[[DataFrame, str], DataFrame] | None = staged, rows: DataFrame | None = None):
        self.given = rows
        self.keep = keep or (lambda df, label: df)
        self._labelled, self.n, self.l_max, self.directed, self.summary, self.fpp = labelled, n, l_max, directed, summary, fpp

    @property
    def spark(self) -> SparkSession:
        return self._labelled.sparkSession

    @cached_property
    def labelled(self) -> DataFrame:
        return self._labelled if self.given is not None else self.keep(self._labelled, "labelled")

    @cached_property
    def rows(self) -> DataFrame:
        """(graph_id, edges): the labelled edges, a row for each graph."""
        if self.given is not None:
            return self.given
        columns = ("eid", "src", "dst", "label", "p", "lu", "lv")
        return self.keep(self.labelled.groupBy("graph_id").agg(F.collect_list(F.struct(*columns)).alias("edges")), "graphs")

    @cached_property
    def adj(self) -> DataFrame:
        return adjacency(self.labelled, self.directed)

    @cached_property
    def edges(self) -> DataFrame:
        return self.keep(build_edge_index(self.labelled), "edge-index")

    @cached_property
    def paths(self) -> DataFrame:
        return self.keep(path_pairs(self.adj, self.l_max, self.directed), "path-index")

    @cached_property
    def shape(self) -> BloomShape | None:
        return BloomShape.for_rate(self.fpp) if self.summary == "bloom" else None

    @cached_property
    def bloom(self) -> DataFrame | None:
        return self.keep(path_bloom(self.paths, self.shape), "path-filters") if self.shape else None


    def of_edges(self, adj: DataFrame) -> Index:
        """A path index over some edges only: where patterns can have no others, it denies more and costs less."""
        out = Index(self._labelled, self.n, self.l_max, self.directed, self.summary, self.fpp, self.keep, self.given)
        out.paths = self.keep(path_pairs(adj, self.l_max, self.directed), "path-index")
        return out

    def with_filters(self, fpp: float = 0.01) -> Index:
        """The same index with path filters; parts that are made already are shared."""
        out = Index(self._labelled, self.n, self.l_max, self.directed, "bloom", fpp, self.keep, self.given)
        out.__dict__.update({name: part for name, part in self.__dict__.items() if name in ("labelled", "rows", "adj", "edges", "paths")})
        return out


def build_index(db: GraphDB, l_max: int = LONGEST_PATH, summary: str = "bloom", fpp: float = 0.01, stage: bool = True) -> Index:
    """``summary``: "bloom" keeps label pairs of paths in filters of the given rate, "exact" as rows."""
    return Index(labelled_edges(db), db.size(), l_max, db.directed, summary, fpp, staged if stage else None, db.rows)


def save_index(index: Index, folder: str, buckets: int = 64) -> None:
    """The parts as Parquet: entries sorted by key in buckets of keys (frequent keys prune files and row groups), the
    others by graph; and a row that says how they were made."""
    by_key = index.edges.withColumn("key_bucket", F.pmod("key", F.lit(buckets)).cast("int"))
    by_key.repartition(buckets, "key_bucket").sortWithinPartitions("key", "graph_id").write.partitionBy("key_bucket").parquet(f"{folder}/edge_index")
    index.labelled.repartitionByRange("graph_id").sortWithinPartitions("graph_id").write.parquet(f"{folder}/labelled")
    paths = index.paths if index.bloom is None else index.bloom
    paths.repartitionByRange("graph_id").sortWithinPartitions("graph_id").write.parquet(f"{folder}/paths")
    made = [(index.n, index.l_max, index.directed, index.summary, index.fpp, buckets)]
    index.edges.sparkSession.createDataFrame(made, "n bigint, l_max int, directed boolean, summary string, fpp double, buckets int").write.parquet(f"{folder}/made")


def load_index(spark: SparkSession, folder: str) -> Index:
    """A saved index; nothing is computed anew (an index with filters has no label pairs, only the filters)."""
    made = spark.read.parquet(f"{folder}/made").first()
    out = Index(spark.read.parquet(f"{folder}/labelled"), made["n"], made["l_max"], made["directed"], made["summary"], made["fpp"], None)
    out.edges = spark.read.parquet(f"{folder}/edge_index").drop("key_bucket")
    if made["summary"] == "bloom":
        out.bloom = spark.read.parquet(f"{folder}/paths")
    else:
        out.paths = spark.read.parquet(f"{folder}/paths")
    return out


def saved_postings(spark: SparkSession, folder: str, keys: list[int]) -> DataFrame:
    """Entries of some keys of a saved index: only their buckets are listed, only their row groups read."""
    buckets = spark.read.parquet(f"{folder}/made").first()["buckets"]
    return spark.read.parquet(f"{folder}/edge_index").where(F.col("key_bucket").isin([k % buckets for k in keys]) & F.col("key").isin(keys)).drop("key_bucket")


def index_memory(index: Index) -> DataFrame:
    """Bytes by the model: 16 a posting, 8 a word of the filters (or 16 a pair)."""
    edges = index.edges.agg(F.count("*").alias("n_postings"))
    paths = index.paths.agg((F.count("*") * 16).alias("path_bytes")) if index.bloom is None else index.bloom.agg(F.sum(F.size("bits") * 8).cast("bigint").alias("path_bytes"))
    return edges.crossJoin(paths).select("n_postings", (F.col("n_postings") * 16).alias("edge_bytes"), "path_bytes")
