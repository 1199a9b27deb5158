"""The query catalogue: every method and workload as (spark, sf_dir) -> DataFrame.

Handles of indexes and mined results are kept per session and input, as several queries ask for the same one; their
data is staged, not cached, and ``forget`` drops the handles.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from uncertain_patterns import experiments
from uncertain_patterns.operators import index as ix
from uncertain_patterns.operators import ladder, match, measure, mine, model, passes, patterns, post, schedule, support
from uncertain_patterns.operators.batches import Evaluator
from uncertain_patterns.plans.staging import small_table, staged
from uncertain_patterns.sources import datagen
from uncertain_patterns.sources.builders import BUILDERS, table, toy_star
from uncertain_patterns.streaming import sessions

Query = Callable[[SparkSession, str], DataFrame]
#: Database -> (threshold, most edges) of its mining query; EVERY_LEVEL: until no candidate is frequent.
EVERY_LEVEL = 1 << 30
MINING = {
    "page_tags": (0.04, EVERY_LEVEL),
    "user_trans": (0.2, 3),
    "conv_turns": (0.04, EVERY_LEVEL),
    "order_flow": (0.004, 3),
    "doc_bigram": (0.04, EVERY_LEVEL),
    "vec_sim": (0.1, EVERY_LEVEL),
    "cust_net": (0.06, 2),
    "event_day": (0.004, EVERY_LEVEL),
}
#: The same with the parameter of most edges at 3.
THREE_EDGES = ("page_tags", "conv_turns")
SCAN_ALL = ("conv_turns", "vec_sim", "page_tags")
EXACT_GRAPHS = {"conv_turns": (0.3, 3), "vec_sim": (0.3, 3), "event_day": (0.01, 2), "page_tags": (0.3, 3)}
PATHS = ("order_flow", "page_tags", "conv_turns", "cust_net")
ESUP2 = ("conv_turns", "event_day", "order_flow", "user_trans")
LADDER = {"order_flow": 0.01, "cust_net": 0.06}
TEST_COUNTS = ("cust_net", (0.04, 0.06, 0.08))
REPLAY = ("order_flow", 0.02)
MIN_SUPS = [0.04, 0.06, 0.08, 0.10, 0.12, 0.14]
_kept: dict[tuple, object] = {}


def _once(spark: SparkSession, key: tuple, make: Callable[[], object]) -> object:
    key = (spark.sparkContext.applicationId, *key)
    if key not in _kept:
        _kept[key] = make()
    return _kept[key]


def database(spark: SparkSession, sf_dir: str, name: str):
    return _once(spark, (sf_dir, name, "db"), lambda: BUILDERS[name](spark, sf_dir))


def forget() -> None:
    """Drop all handles, so that the next query builds what it needs."""
    _kept.clear()


def index_of(spark: SparkSession, sf_dir: str, name: str, summary: str = "exact") -> ix.Index:
    if summary == "bloom":
        return _once(spark, (sf_dir, name, summary), lambda: index_of(spark, sf_dir, name).with_filters())
    return _once(spark, (sf_dir, name, summary), lambda: ix.build_index(database(spark, sf_dir, name), summary=summary))


def mined(spark: SparkSession, sf_dir: str, name: str, min_sup: float, max_edges: int, method: str = "indexed", **options) -> mine.Mined:
    """Mined without schedule, filters and sampling unless ``options`` say so: what ladders and measures are read from."""

    def run() -> mine.Mined:
        work = {"indexed": mine.indexed, "scan_all": mine.scan_all}[method]
        return work(index_of(spark, sf_dir, name), min_sup, mine.Options(max_edges=max_edges, **{"evaluator": "exact", "plan": "all", **options}))

    return _once(spark, (sf_dir, name, min_sup, max_edges, method, repr(options)), run)


def mined_whole(spark: SparkSession, sf_dir: str, name: str, min_sup: float, max_edges: int) -> mine.Mined:
    """Mined by the proposed method as a whole: edge index, path filters, bounds, graphs by cost and benefit with early
    stop, hybrid evaluation; then the sums of frequent patterns are finished.  Document graphs have too many paths to list
    them all: there the filters are of the edges of frequent triples."""
    options = mine.Options(max_edges=max_edges, observed=True, paths="frequent" if name == "doc_bigram" else "whole")
    make = lambda: mine.indexed(index_of(spark, sf_dir, name, "bloom"), min_sup, options)
    return _once(spark, (sf_dir, name, min_sup, max_edges, "whole"), make)


# ---- databases and their statistics


def build_edges(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return database(spark, sf_dir, name).edges.select("graph_id", "src", "dst", "label", "p")


def stats(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return measure.db_stats(database(spark, sf_dir, name))


def prob_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measure.probability_histogram(database(spark, sf_dir, "order_flow"))


def triple_frequency(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measure.triple_frequency(database(spark, sf_dir, "cust_net"))


def triple_ratio(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measure.triple_ratio(database(spark, sf_dir, "doc_bigram")).select(F.round("ratio", 6).alias("ratio"))


# ---- index


def named_index(index: DataFrame, triples: DataFrame) -> DataFrame:
    return index.join(triples, "key").select("lu", "lv", "le", "graph_id", F.round("p_key", 6).alias("p_key"), F.col("n_edges").cast("bigint").alias("n_edges"))


def edge_index(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    i = index_of(spark, sf_dir, name)
    return named_index(i.edges, ix.label_triples(i.labelled))


def _split(db, keep):
    from uncertain_patterns.schema import GraphDB

    return GraphDB(*(df.where(keep) for df in (db.graphs, db.vertices, db.edges)), db.directed)


def edge_index_after_add(spark: SparkSession, sf_dir: str) -> DataFrame:
    db = database(spark, sf_dir, "conv_turns")
    third = F.col("graph_id") % 3 == 0
    built = ix.build_edge_index(model.labelled_edges(_split(db, ~third)))
    return named_index(ix.add_graphs(built, _split(db, third)), ix.label_triples(model.labelled_edges(db)))


def edge_index_after_remove(spark: SparkSession, sf_dir: str) -> DataFrame:
    db = database(spark, sf_dir, "conv_turns")
    gone = db.graphs.where(F.col("graph_id") % 3 == 0)
    left = ix.remove_graphs(index_of(spark, sf_dir, "conv_turns").edges, gone)
    return named_index(left, ix.label_triples(model.labelled_edges(db)))


def edge_index_after_update(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The graphs of ids divisible by 3 get half the probabilities."""
    db = database(spark, sf_dir, "conv_turns")
    changed = _split(model.assign_column(db, F.col("p") / 2), F.col("graph_id") % 3 == 0)
    return named_index(ix.update_graphs(index_of(spark, sf_dir, "conv_turns").edges, changed), ix.label_triples(model.labelled_edges(db)))


def edge_stats_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    i = index_of(spark, sf_dir, "cust_net")
    return ix.edge_stats_rollup(i.edges, ix.label_triples(i.labelled)).withColumn("sum_p", F.round("sum_p", 4))


def edge_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    i = index_of(spark, sf_dir, "order_flow")
    return ix.edge_stats(i.edges, i.n).withColumn("selectivity", F.round("selectivity", 6))


def path_pairs(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return index_of(spark, sf_dir, name).paths.select("graph_id", F.col("len").cast("bigint").alias("len"), "la", "lb")


def path_bloom_no_false_negative(spark: SparkSession, sf_dir: str) -> DataFrame:
    i = index_of(spark, sf_dir, "vec_sim", "bloom")
    denied = i.paths.join(i.bloom, ["graph_id", "len"], "left").where(~F.coalesce(ix.probe(F.col("bits"), i.shape.places("la", "lb")), F.lit(False)))
    return denied.agg(F.count("*").alias("n_denied"))


def path_bloom_fpp(spark: SparkSession, sf_dir: str) -> DataFrame:
    i = index_of(spark, sf_dir, "order_flow", "bloom")
    return ix.bloom_false_positives(i.paths, i.bloom, i.shape)


def index_memory(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ix.index_memory(index_of(spark, sf_dir, "order_flow", "bloom"))


# ---- worked example and definitions


def toy_worlds(spark: SparkSession, sf_dir: str) -> DataFrame:
    return model.possible_worlds(toy_star(spark).edges).select("world", F.round("prob", 6).alias("prob"))


def toy_esup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mine.indexed(ix.build_index(toy_star(spark)), 0.0001, mine.Options(max_edges=3, evaluator="exact")).patterns()


def mine_naive_toy(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mine.naive(toy_star(spark), 0.0001, 3).patterns()


def toy_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    i = ix.build_index(toy_star(spark))
    edges = named_index(i.edges, ix.label_triples(i.labelled)).select(F.concat_ws(",", "lu", "lv", "le").alias("entry"), F.col("p_key").alias("value"))
    return edges.unionByName(i.paths.select(F.concat_ws(",", "la", "lb", F.col("len").cast("string")).alias("entry"), F.lit(1.0).alias("value")))


def worlds(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    w = model.possible_worlds(database(spark, sf_dir, name).edges)
    return w.select("graph_id", "world", F.size("eids").cast("bigint").alias("n_kept"), F.round("prob", 6).alias("prob"))


def support_distribution_conv(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Law of the number of conversations that hold (assistant)-[next]-(user)."""
    i = index_of(spark, sf_dir, "conv_turns")
    key = ix.label_triples(i.labelled).where("lu = 'assistant' AND lv = 'user' AND le = 'next'").select("key")
    per_graph = i.edges.join(key, "key").select(F.lit(0).alias("pid"), "graph_id", F.col("p_key").alias("esup"))
    return support.distribution(per_graph, i.n).select(F.col("k").cast("bigint").alias("k"), F.round("prob", 6).alias("prob"))


def _two_edge_codes(i: ix.Index) -> dict[int, patterns.Code]:
    triples = [tuple(r) for r in ix.label_triples(i.labelled).select("lu", "lv", "le").collect()]
    first = {k: patterns.single_edge(t) for k, t in enumerate(sorted(triples))}
    return dict(enumerate([*first.values(), *(c for _, c in patterns.grow(first, triples))]))


def pairs2(spark: SparkSession, sf_dir: str, name: str) -> tuple[dict[int, patterns.Code], DataFrame]:
    """Codes of up to two edges that may occur, and (pid, graph_id, clauses, x) where they do."""

    def make():
        i = index_of(spark, sf_dir, name)
        codes = _two_edge_codes(i)
        return codes, staged(match.clauses(match.embeddings_of(spark, codes, i.adj)), "pairs")

    return _once(spark, (sf_dir, name, "pairs2"), make)


def _named(spark: SparkSession, codes: dict[int, patterns.Code], n_edges: int | None = None) -> DataFrame:
    return small_table(spark, [(k, patterns.to_text(c)) for k, c in codes.items() if n_edges in (None, len(c))], "pid int, code string")


def exact_support(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    codes, pairs = pairs2(spark, sf_dir, name)
    sup = support.exact_support(pairs, index_of(spark, sf_dir, name).n)
    return sup.join(_named(spark, codes), "pid").select("code", F.round("sup", 6).alias("sup"))


def esup1(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    i = index_of(spark, sf_dir, name)
    sums = i.edges.groupBy("key").agg(F.round(F.sum("p_key") / i.n, 5).alias("esup"))
    return sums.join(ix.label_triples(i.labelled), "key").select("lu", "lv", "le", "esup")


def esup2(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    codes, pairs = pairs2(spark, sf_dir, name)
    two = pairs.join(_named(spark, codes, 2), "pid")
    esup = support.per_database(support.evaluate(two, 0.1, "exact"), index_of(spark, sf_dir, name).n)
    return esup.join(_named(spark, codes), "pid").select("code", F.round("esup", 6).alias("esup"))


def esup3(name: str, rings: bool, spark: SparkSession, sf_dir: str) -> DataFrame:
    """Expected supports of three-edge patterns: triangles, or paths and stars."""
    codes2, pairs = pairs2(spark, sf_dir, name)
    i = index_of(spark, sf_dir, name)
    met = {r[0] for r in pairs.select("pid").distinct().collect()}
    triples = [tuple(r) for r in ix.label_triples(i.labelled).select("lu", "lv", "le").collect()]
    grown = (c for _, c in patterns.grow({k: c for k, c in codes2.items() if k in met and len(c) == 2}, triples))
    codes = dict(enumerate(c for c in grown if (len(patterns.labels(c)) == 3) == rings))
    if not codes:
        return spark.createDataFrame([], "code string, esup double")
    found = support.evaluate(match.clauses(match.embeddings_of(spark, codes, i.adj)), 0.1, "exact")
    return support.per_database(found, i.n).join(_named(spark, codes), "pid").select("code", F.round("esup", 6).alias("esup"))


def esup_routes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Largest difference between the exact routes on the pairs with several embeddings (0); inclusion-exclusion, which
    has 2^x terms, only where there are at most 12."""
    codes, pairs = pairs2(spark, sf_dir, "conv_turns")
    hard = pairs.where("x > 1")
    joined = support.evaluate(hard, 0.1, "exact")
    for r in support.ROUTES:
        asked = hard.where("x <= 12") if r == "incl_excl" else hard
        joined = joined.join(support.evaluate(asked, 0.1, "exact", exact_route=r, closed=False).select("pid", "graph_id", F.col("esup").alias(r)), ["pid", "graph_id"], "left")
    worst = F.max(F.greatest(*(F.abs(F.col(r) - F.col("esup")) for r in support.ROUTES)))
    return joined.agg(F.round(worst, 6).alias("worst"))


# ---- ladder, schedule, miners


def ladder_report(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    m = mined(spark, sf_dir, name, LADDER[name], 2)
    t = m.table().where("n_edges = 2")
    return t.select("code", "n_edge", "n_path", F.round("ub", 6).alias("ub"), F.when(F.col("stage").isin("empty", "count", "bound"), F.col("stage")).otherwise("match").alias("stage"))


def bound_soundness(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs whose expected support exceeds the index bound (0)."""
    i = index_of(spark, sf_dir, "cust_net")
    codes, pairs = pairs2(spark, sf_dir, "cust_net")
    keys = {(r["lu"], r["lv"], r["le"]): r["key"] for r in ix.label_triples(i.labelled).collect()}
    rows = [(pid, keys[t], float(m)) for pid, c in codes.items() for t, m in patterns.multiplicities(c).items()]
    asked = small_table(spark, rows, "pid int, key bigint, mult double")
    bounds = i.edges.join(asked, "key").groupBy("pid", "graph_id").agg(F.product(F.pow("p_key", F.col("mult"))).alias("bound"))
    both = support.evaluate(pairs, 0.1, "exact").join(bounds, ["pid", "graph_id"])
    return both.where(F.col("esup") > F.col("bound") + 1e-9).agg(F.count("*").alias("n_above"))


def tight_bound_soundness(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Candidates whose bound by multiplicity is above the plain one, or below their expected support, and frequent
    patterns that are lost by it (0)."""
    plain, tight = (mined(spark, sf_dir, "conv_turns", 0.04, 3, rungs=ladder.Rungs(tight_bound=t)) for t in (False, True))
    ub = F.col("ub").isNotNull()
    both = tight.table().where(ub).join(plain.table().where(ub).select("code", F.col("ub").alias("plain")), "code", "left")
    wrong = both.where((F.col("ub") > F.col("plain") + 1e-9) | (F.col("esup_low") > F.col("ub") + 1e-9)).select("code")
    return wrong.unionByName(plain.patterns().exceptAll(tight.patterns()).select("code")).agg(F.count("*").alias("n_wrong"))


def mine_depth_first(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One branch after the other, at most three edges; a branch costs the jobs of a level, so this is for small databases."""
    return mined(spark, sf_dir, "conv_turns", MINING["conv_turns"][0], 3, traversal="depth", observed=True).patterns()


def mine_indexed(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return mined_whole(spark, sf_dir, name, *MINING[name]).patterns()


def mine_three_edges(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same with at most three edges."""
    return mined_whole(spark, sf_dir, name, MINING[name][0], 3).patterns()


def mine_unscheduled(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every pair that the index leaves is evaluated, exactly; path pairs as rows."""
    return mined(spark, sf_dir, name, MINING[name][0], min(3, MINING[name][1])).patterns()


def mine_scan_all(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return mined(spark, sf_dir, name, *MINING[name], method="scan_all").patterns()


def mining_work(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """What deciding cost both miners, by number of edges: candidates, graphs searched, evaluations by route."""
    out = None
    for miner, m in (("scan all", mined(spark, sf_dir, name, *MINING[name], method="scan_all")), ("indexed", mined_whole(spark, sf_dir, name, *MINING[name]))):
        work = m.table().groupBy("n_edges").agg(F.count("*").alias("n_candidates"), F.sum(F.col("frequent").cast("bigint")).alias("n_frequent"), *(F.sum(c).alias(c) for c in ("n_tests", "n_eval", "n_sampled", "n_complete")))
        work = work.select(F.lit(miner).alias("miner"), "*")
        out = work if out is None else out.unionByName(work)
    return out


def mine_exact_graphs(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    min_sup, most = EXACT_GRAPHS[name]
    return mine.exact_graphs(database(spark, sf_dir, name), min_sup, mine.Options(max_edges=most, evaluator="exact")).patterns()


def miner_equivalence(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Patterns, or their expected supports, that one of the miners, matchers, plans or ladders finds and another does not (0)."""
    base = mined(spark, sf_dir, "conv_turns", 0.04, 3, "scan_all").patterns()
    bare = ladder.Rungs(use_edges=False, use_count_bound=False, use_paths=False, use_prob_bound=False)
    others = [
        mined(spark, sf_dir, "conv_turns", 0.04, 3),
        mined_whole(spark, sf_dir, "conv_turns", 0.04, 3),
        mined(spark, sf_dir, "conv_turns", 0.04, 3, plan="sequential"),
        mined(spark, sf_dir, "conv_turns", 0.04, 3, matcher="join"),
        mined(spark, sf_dir, "conv_turns", 0.04, 3, matcher="refine"),
        mined(spark, sf_dir, "conv_turns", 0.04, 3, rungs=bare),
    ]
    diffs = [d for o in others for d in (base.exceptAll(o.patterns()), o.patterns().exceptAll(base))]
    out = diffs[0]
    for d in diffs[1:]:
        out = out.unionByName(d)
    return out.agg(F.count("*").alias("n_different"))


def cost_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measure.cost_table(spark, MIN_SUPS)


def two_edge_hosts(spark: SparkSession, sf_dir: str, name: str, min_sup: float) -> tuple[ix.Index, dict[int, patterns.Code]]:
    """The index, and the 2-edge candidates that pass the ladder."""

    def make():
        i = index_of(spark, sf_dir, name)
        single = mine.single_edges(i, min_sup)
        grown = [(k, pid, c) for k, (pid, c) in enumerate(patterns.grow({k: d.code for k, d in enumerate(single)}, [patterns.triple_of(d.code[0]) for d in single]))]
        report = passes.climb(i, grown, min_sup, ladder.Rungs()) if grown else {}
        return i, {k: c for k, _, c in grown if k in report and report[k].stage == "match"}

    return _once(spark, (sf_dir, name, min_sup, "two"), make)


def early_stop_replay(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Evaluations that each order needs, by pattern."""
    name, min_sup = REPLAY
    i, codes = two_edge_hosts(spark, sf_dir, name, min_sup)
    pairs, names = staged(passes.hosts(i, codes, Evaluator(min_sup, "exact")), "hosts"), _named(spark, codes)
    out = None
    for order in schedule.ORDERS:
        one = schedule.replay(pairs, min_sup, i.n, order).join(names, "pid").select("code", F.lit(order).alias("ordering"), F.col("n_list"), "n_eval", F.round("modelled", 4).alias("modelled"), "frequent")
        out = one if out is None else out.unionByName(one)
    return out


def cbr_rank(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Places in the order by cost and benefit; nothing is evaluated for it, and no pair is written."""
    name, min_sup = REPLAY
    i, codes = two_edge_hosts(spark, sf_dir, name, min_sup)
    r = schedule.ranked(passes.hosts(i, codes, None).drop("esup"), min_sup).join(_named(spark, codes), "pid")
    return r.select("code", "graph_id", F.col("rank").cast("bigint").alias("rank"), F.round("cost", 6).alias("cost"), F.round("cbr", 6).alias("cbr"))


def test_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Candidates that occur, frequent ones, and searches that both miners made for them at two edges, by threshold."""
    name, sups = TEST_COUNTS
    codes, pairs = pairs2(spark, sf_dir, name)
    occur = {codes[r[0]] for r in pairs.select("pid").distinct().collect() if len(codes[r[0]]) == 2}
    rows = []
    for s in sups:
        two = lambda m: [d for d in m.decisions if len(d.code) == 2 and d.code in occur]
        scan, ours = two(mined(spark, sf_dir, name, s, 2, "scan_all")), two(mined(spark, sf_dir, name, s, 2))
        rows.append((s, len(scan), sum(d.frequent for d in ours), sum(d.n_tests for d in scan), sum(d.n_tests for d in ours)))
    return spark.createDataFrame(rows, "min_sup double, n_candidates bigint, n_frequent bigint, tests_scan bigint, tests_indexed bigint")


def pruning_power(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measure.pruning_power(mined(spark, sf_dir, "order_flow", *MINING["order_flow"]))


def ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs matched and evaluated with rungs and schedule switched on one after the other."""
    rungs = {
        "edge index": ladder.Rungs(use_count_bound=False, use_paths=False, use_prob_bound=False),
        "count bound": ladder.Rungs(use_paths=False, use_prob_bound=False),
        "path index": ladder.Rungs(use_prob_bound=False),
        "probability bound": ladder.Rungs(),
        "multiplicities": ladder.Rungs(multiplicity_filter=True),
        "bound by multiplicity": ladder.Rungs(tight_bound=True),
    }
    rows = []
    for name, r in rungs.items():
        m = mined(spark, sf_dir, "vec_sim", 0.1, 2, rungs=r)
        rows.append((name, m.tests(), sum(d.n_eval for d in m.decisions), len(m.frequent())))
    m = mined(spark, sf_dir, "vec_sim", 0.1, 2, plan="waves", complete=False)
    rows.append(("early stop", m.tests(), sum(d.n_eval for d in m.decisions), len(m.frequent())))
    return spark.createDataFrame(rows, "config string, n_tests bigint, n_eval bigint, n_frequent bigint")


# ---- after mining


def maximal_patterns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return post.maximal(mined_whole(spark, sf_dir, "conv_turns", *MINING["conv_turns"]))


def closed_patterns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return post.closed(mined_whole(spark, sf_dir, "conv_turns", *MINING["conv_turns"]))


def pattern_lattice(spark: SparkSession, sf_dir: str) -> DataFrame:
    return post.lattice(mined_whole(spark, sf_dir, "conv_turns", *MINING["conv_turns"]))


def top_k_patterns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return post.top_k(index_of(spark, sf_dir, "conv_turns"), 10, EVERY_LEVEL)


def containing_graphs(spark: SparkSession, sf_dir: str) -> DataFrame:
    code = patterns.parse_text("(assistant)-[next]-(user)-[next]-(assistant)")
    return post.containing(index_of(spark, sf_dir, "conv_turns"), code, 0.2).select("graph_id", F.round("esup", 6).alias("esup"))


# ---- workloads


def replicate_invariance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Patterns whose expected support changes when each graph is taken three times (0)."""
    min_sup, most = MINING["conv_turns"]
    one = mined(spark, sf_dir, "conv_turns", min_sup, most).patterns()
    three = mine.indexed(ix.build_index(datagen.replicate(database(spark, sf_dir, "conv_turns"), 3)), min_sup, mine.Options(max_edges=most, evaluator="exact")).patterns()
    return one.join(three.withColumnRenamed("esup", "e3"), ["code", "n_edges"], "full").where("esup IS NULL OR e3 IS NULL OR abs(esup - e3) > 2e-6").agg(F.count("*").alias("n_different"))


def extend_invariance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Patterns that differ when as many graphs on other labels are added and the threshold is halved (0): none of the
    added graphs' patterns gets frequent, and all others stay."""
    min_sup, most = MINING["conv_turns"]
    db = database(spark, sf_dir, "conv_turns")
    n = db.size()
    one = mined(spark, sf_dir, "conv_turns", min_sup, most).patterns().select("code")
    two = mine.indexed(ix.build_index(datagen.extend(db, n)), min_sup / 2, mine.Options(max_edges=most, evaluator="exact")).patterns().select("code")
    return one.exceptAll(two).unionByName(two.exceptAll(one)).agg(F.count("*").alias("n_different"))


def assign_by_label(spark: SparkSession, sf_dir: str) -> DataFrame:
    return model.assign_by_label(database(spark, sf_dir, "event_day")).edges


def assign_by_vertex_mean(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each turn's value is 1 / (1 + its number); an edge has the mean."""
    db = database(spark, sf_dir, "conv_turns")
    return model.assign_by_vertex_mean(db, db.vertices.select("graph_id", "vid", (1 / F.col("vid")).alias("value"))).edges.select("graph_id", "src", "dst", "label", "p")


def lambda_family(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct triples by their wanted share of the edges."""
    rows = []
    for share, db in datagen.lambda_family(database(spark, sf_dir, "order_flow"), [0.02, 0.04, 0.08, 0.12, 0.16, 0.20]).items():
        lab = model.labelled_edges(db)
        rows.append(lab.agg(F.lit(share).alias("share"), F.count("*").alias("n_edges"), F.countDistinct("key").alias("n_triples"), F.countDistinct("graph_id").alias("n_graphs")))
    out = rows[0]
    for r in rows[1:]:
        out = out.unionByName(r)
    return out


def random_graphs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measure.db_stats(datagen.random_graphs(spark, 200))


def esup_sampled_error(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sampled against exact expected supports of 2-edge pairs with several embeddings."""
    codes, pairs = pairs2(spark, sf_dir, "vec_sim")
    hard = pairs.where("x > 3")
    sampled = support.evaluate(hard, 0.1, "sampled", closed=False)
    return measure.sampling_error(sampled, support.evaluate(hard, 0.1, "exact"), 0.1, support.EPS)


def mining_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Precision and recall of the sampled miner against the exact one."""
    s = mined(spark, sf_dir, "vec_sim", 0.1, 3, evaluator="sampled").patterns()
    return measure.quality(s, mined(spark, sf_dir, "vec_sim", 0.1, 3).patterns())


# ---- experiments


def exp_threshold(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return experiments.thresholds(database(spark, sf_dir, name), 2 if name == "cust_net" else EVERY_LEVEL, (0.04, 0.08, 0.12))


def exp_shares(spark: SparkSession, sf_dir: str) -> DataFrame:
    return experiments.shares(database(spark, sf_dir, "order_flow"), 0.08, 2, (0.02, 0.08, 0.20))


def exp_copies(spark: SparkSession, sf_dir: str) -> DataFrame:
    return experiments.copies(database(spark, sf_dir, "conv_turns"), 0.08, 3, (1, 3, 5))


def exp_new_graphs(spark: SparkSession, sf_dir: str) -> DataFrame:
    db = database(spark, sf_dir, "conv_turns")
    n = db.size()
    return experiments.new_graphs(db, 0.08, 3, (0, n // 2, n))


def exp_accuracy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of several embeddings, over a grid of the sampler's tolerances."""
    _, pairs = pairs2(spark, sf_dir, "vec_sim")
    return experiments.accuracy(pairs.where("x > 1"), 0.1, (0.2, 0.4, 0.8))


def exp_path_lengths(spark: SparkSession, sf_dir: str) -> DataFrame:
    return experiments.path_lengths(database(spark, sf_dir, "conv_turns"), 0.08, 4)


def stream_session_graphs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sessions.session_counts(spark, sf_dir)


def stream_index_maintenance(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sessions.maintained_index(spark, sf_dir)


def _per(names, f: Callable, prefix: str) -> dict[str, Query]:
    return {f"{prefix}{name}{'_edges' if f is build_edges else ''}": partial(f, name) for name in names}


QUERIES: dict[str, Query] = {
    **_per(BUILDERS, build_edges, "build_"),
    **_per(BUILDERS, stats, "stats_"),
    **_per(BUILDERS, edge_index, "edge_index_"),
    **_per(PATHS, path_pairs, "path_pairs_"),
    **_per(("conv_turns", "event_day"), worlds, "worlds_"),
    **_per(("conv_turns", "order_flow", "vec_sim"), exact_support, "exact_support_"),
    **_per(BUILDERS, esup1, "esup1_"),
    **_per(ESUP2, esup2, "esup2_"),
    "esup_tree3_user_trans": partial(esup3, "user_trans", False),
    "esup_triangle_user_trans": partial(esup3, "user_trans", True),
    **_per(LADDER, ladder_report, "ladder_"),
    "mine_depth_first_conv_turns": mine_depth_first,
    **_per(MINING, mine_indexed, "mine_indexed_"),
    **_per(THREE_EDGES, mine_three_edges, "mine_three_edges_"),
    **_per(("conv_turns", "order_flow"), mine_unscheduled, "mine_unscheduled_"),
    **_per(("conv_turns", "cust_net"), exp_threshold, "exp_threshold_"),
    **_per(SCAN_ALL, mine_scan_all, "mine_scan_all_"),
    **_per(("conv_turns", "vec_sim", "page_tags"), mining_work, "mining_work_"),
    **_per(EXACT_GRAPHS, mine_exact_graphs, "mine_exact_graphs_"),
    **{
        f.__name__: f
        for f in (
            prob_histogram, triple_frequency, triple_ratio, edge_index_after_add, edge_index_after_remove, edge_index_after_update, edge_stats_rollup, edge_stats,
            path_bloom_no_false_negative, path_bloom_fpp, index_memory, toy_worlds, toy_esup, mine_naive_toy, toy_index, support_distribution_conv, esup_routes,
            bound_soundness, tight_bound_soundness, miner_equivalence, cost_table, early_stop_replay, cbr_rank, test_counts, pruning_power, ablation, maximal_patterns, closed_patterns,
            pattern_lattice, top_k_patterns, containing_graphs, replicate_invariance, extend_invariance, assign_by_label, assign_by_vertex_mean, lambda_family,
            random_graphs, esup_sampled_error, mining_quality, stream_session_graphs, stream_index_maintenance,
            exp_shares, exp_copies, exp_new_graphs, exp_accuracy, exp_path_lengths,
        )
    },
}


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Frequent patterns of up to three edges in the order graphs."""
    return mine.indexed(ix.build_index(BUILDERS["order_flow"](spark, sf_dir)), 0.01, mine.Options(max_edges=3, observed=True)).patterns()


__all__ = ["QUERIES", "flagship", "table"]
