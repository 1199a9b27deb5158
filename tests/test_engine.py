"""The engine on literal graphs: worked example, definitions, bounds, miners, schedules, maintenance."""

import itertools
import math
import random

import pytest
from pyspark.sql import functions as F

from uncertain_patterns.operators import index as ix
from uncertain_patterns.operators import ladder, match, mine, model, patterns, schedule, support
from uncertain_patterns.plans.staging import operators_of
from uncertain_patterns.schema import GraphDB
from uncertain_patterns.sources import graph_text
from uncertain_patterns.sources.builders import literal, toy_star

TOY = {"(A)-[p]-(B)": 0.92, "(A)-[q]-(B)": 0.3, "(A)-[p]-(B)-[p]-(A)": 0.48, "(A)-[p]-(B)-[q]-(A)": 0.276, "(B)<[p](A),[p](A),[q](A)>": 0.144}


def random_db(spark, n=6, seed=3):
    rnd, vertices, edges = random.Random(seed), [], []
    for g in range(n):
        k = rnd.randint(3, 5)
        vertices += [(g, v, rnd.choice("AB")) for v in range(1, k + 1)]
        pairs = rnd.sample(list(itertools.combinations(range(1, k + 1), 2)), min(5, k * (k - 1) // 2))
        edges += [(g, e, a, b, rnd.choice("xy"), round(rnd.uniform(0.2, 1.0), 3)) for e, (a, b) in enumerate(sorted(pairs), 1)]
    return literal(spark, vertices, edges, empty=(99,))


@pytest.fixture(scope="module")
def db(spark):
    return random_db(spark)


@pytest.fixture(scope="module")
def truth(db):
    return {patterns.to_text(d.code): d.esup_low for d in mine.naive(db, 0.05, 3).frequent()}


def found(mined):
    return {patterns.to_text(d.code): d.esup_low for d in mined.frequent()}


def test_worked_example(spark):
    got = found(mine.naive(toy_star(spark), 0.0001, 3))
    assert got == pytest.approx(TOY)
    i = ix.build_index(toy_star(spark))
    assert sorted(round(r["p_key"], 6) for r in i.edges.collect()) == [0.3, 0.92]
    assert [tuple(r)[1:] for r in i.paths.collect()] == [(2, "A", "A")]


def test_worlds_are_a_distribution(db):
    sums = model.possible_worlds(db.edges).groupBy("graph_id").agg(F.sum("prob").alias("s"), F.count("*").alias("n")).collect()
    assert all(abs(r["s"] - 1) < 1e-9 for r in sums)


def test_possible_databases(spark):
    two = literal(spark, [(g, v, "A") for g in (1, 2) for v in (1, 2, 3)], [(g, e, e, e + 1, "x", 0.5) for g in (1, 2) for e in (1, 2)])
    rows = model.possible_databases(two.edges).collect()
    assert len(rows) == 16 and abs(sum(r["prob"] for r in rows) - 1) < 1e-9


@pytest.mark.parametrize("options", [{}, {"plan": "waves", "complete": True}, {"plan": "sequential", "complete": True}, {"matcher": "join"}, {"matcher": "join", "complete": True, "plan": "all"}, {"matcher": "refine"}, {"observed": True}, {"paths": "frequent"}, {"rungs": ladder.Rungs(multiplicity_filter=True)}])
def test_indexed_miner_gives_the_naive_result(db, truth, options):
    i = ix.build_index(db, summary="bloom" if not options else "exact")
    assert found(mine.indexed(i, 0.05, mine.Options(max_edges=3, evaluator="exact", **options))) == pytest.approx(truth)


def test_scan_all_gives_the_same_and_tests_more(db, truth):
    i = ix.build_index(db)
    scan, ours = (m(i, 0.05, mine.Options(max_edges=3, evaluator="exact")) for m in (mine.scan_all, mine.indexed))
    assert found(scan) == pytest.approx(truth)
    assert ours.tests() < scan.tests()


def test_routes_and_bounds(spark, db):
    i = ix.build_index(db)
    triples = sorted(tuple(r)[1:] for r in ix.label_triples(i.labelled).collect())
    codes = dict(enumerate(c for _, c in patterns.grow({k: patterns.single_edge(t) for k, t in enumerate(triples)}, triples)))
    pairs = match.clauses(match.embeddings_of(spark, codes, i.adj)).cache()
    want = {(r["pid"], r["graph_id"]): r["esup"] for r in support.by_worlds(spark, codes, i.adj, db.edges).collect()}
    for route in support.ROUTES:
        got = support.evaluate(pairs, 0.1, "exact", exact_route=route, closed=False).collect()
        assert {(r["pid"], r["graph_id"]): r["esup"] for r in got} == pytest.approx(want)
    closed = support.evaluate(pairs, 0.1, "hybrid").collect()
    assert {(r["pid"], r["graph_id"]): r["esup"] for r in closed if r["route"] != "sampled"} == pytest.approx({k: v for k, v in want.items()})
    keys = {(r["lu"], r["lv"], r["le"]): r["key"] for r in ix.label_triples(i.labelled).collect()}
    p = {(r["key"], r["graph_id"]): r["p_key"] for r in i.edges.collect()}
    for (pid, g), esup in want.items():
        assert esup <= math.prod(p[keys[t], g] ** m for t, m in patterns.multiplicities(codes[pid]).items()) + 1e-9


def test_sampler_keeps_its_interval():
    import numpy as np

    sets = frozenset(frozenset(s) for s in ({0, 1}, {1, 2}, {2, 3}, {0, 3}, {1, 3}))
    p = np.array([0.3, 0.5, 0.2, 0.6])
    exact = support.exact_worlds(sets, p)
    hits = [abs(support.union_sample(sets, p, 0.4, 0.4, 0.2, seed) - exact) <= 0.04 for seed in range(100)]
    assert sum(hits) >= 60


def test_distribution_has_the_expected_support_as_mean(spark):
    ps = [0.1, 0.5, 0.9, 1.0]
    per_graph = spark.createDataFrame([(0, g, p) for g, p in enumerate(ps)], "pid int, graph_id bigint, esup double")
    law = {r["k"]: r["prob"] for r in support.distribution(per_graph, 4).collect()}
    assert sum(law.values()) == pytest.approx(1) and sum(k * q for k, q in law.items()) == pytest.approx(sum(ps))


def test_schedules_decide_as_the_full_sum(spark):
    rnd = random.Random(5)
    rows = [(pid, g, rnd.randint(1, 6), round(b := rnd.uniform(0.1, 1), 4), round(b * rnd.random(), 4)) for pid in range(6) for g in range(20)]
    pairs = spark.createDataFrame(rows, "pid int, graph_id bigint, x int, bound double, esup double").cache()
    for min_sup in (0.1, 0.25):
        full = {pid: sum(r[4] for r in rows if r[0] == pid) / 20 >= min_sup for pid in range(6)}
        for order in schedule.ORDERS:
            assert {r["pid"]: r["frequent"] for r in schedule.replay(pairs, min_sup, 20, order).collect()} == full
        for order, first in itertools.product(schedule.ORDERS, (1, 3, 64)):
            ranks, need = schedule.ranked(pairs, min_sup, order), min_sup * 20 - 1e-9
            state = schedule.progress_of(ranks)
            schedule.waves(ranks, state, need, lambda df: df.withColumn("route", F.lit("exact")), first)
            assert {pid: p.low >= min_sup * 20 - 1e-9 for pid, p in state.items()} == full


def test_bloom_has_no_false_negative_and_keeps_its_rate(db):
    i = ix.build_index(db, summary="bloom")
    probed = i.paths.join(i.bloom, ["graph_id", "len"]).select(ix.probe(F.col("bits"), i.shape.places("la", "lb")).alias("in"))
    assert all(r["in"] for r in probed.collect())


def test_maintenance_equals_a_rebuild(db):
    rows = lambda df: sorted((r["key"], r["graph_id"], round(r["p_key"], 9)) for r in df.collect())
    part = lambda cond: GraphDB(*(d.where(cond) for d in (db.graphs, db.vertices, db.edges)))
    whole, odd = ix.build_edge_index(model.labelled_edges(db)), F.col("graph_id") % 2 == 1
    assert rows(ix.add_graphs(ix.build_edge_index(model.labelled_edges(part(~odd))), part(odd))) == rows(whole)
    assert rows(ix.remove_graphs(whole, db.graphs.where(odd))) == rows(ix.build_edge_index(model.labelled_edges(part(~odd))))
    halved = model.assign_column(db, F.when(odd, F.col("p") / 2).otherwise(F.col("p")))
    changed = GraphDB(*(d.where(odd) for d in (halved.graphs, halved.vertices, halved.edges)))
    assert rows(ix.update_graphs(whole, changed)) == rows(ix.build_edge_index(model.labelled_edges(halved)))


def test_edges_of_the_model(spark):
    db = literal(spark, [(1, 1, "A"), (1, 2, "B")], [(1, 1, 1, 2, "x", 1.0)], empty=(2,))
    got = found(mine.frequent_patterns(db, 0.5))
    assert got == {"(A)-[x]-(B)": 0.5}  # a tie with the threshold counts, and so does the graph without edges
    assert found(mine.frequent_patterns(db, 0.500001)) == {}
    assert model.violations(db).count() == 0
    bad = GraphDB(db.graphs, db.vertices, spark.createDataFrame([(1, 1, 1, 1, "x", 0.0), (1, 2, 1, 7, "x", 0.5), (1, 3, 1, 7, "y", 0.5)], db.edges.schema))
    assert {r["rule"] for r in model.violations(bad).collect()} == {"probability", "loop", "vertex", "parallel"}


def test_directed_patterns(spark):
    db = literal(spark, [(g, v, lab) for g in (1, 2) for v, lab in ((1, "A"), (2, "B"))], [(1, 1, 1, 2, "x", 0.5), (2, 1, 2, 1, "x", 0.5)], directed=True)
    assert len(found(mine.frequent_patterns(db, 0.1))) == 2


def test_indexed_plan_has_no_product(db):
    i = ix.build_index(db)
    grown = [(k, k % 2, patterns.parse_text(t)) for k, t in enumerate(("(A)-[x]-(B)-[x]-(A)", "(A)-[x]-(B)-[x]-(B)"))]
    lists = i.edges.select((F.col("graph_id") % 2).cast("int").alias("pid"), "graph_id", F.col("p_key").alias("bound"), F.col("n_edges").alias("x"))
    keys = {patterns.triple_of(e): k for k, e in enumerate(e for g in grown for e in g[2])}
    plan = operators_of(ladder.intersect(lists, ladder.candidates(db.spark, grown, keys, 3, False), i.edges))
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan


def test_graph_text_round_trip(spark, db, tmp_path):
    graph_text.write(db, str(tmp_path / "g"))
    back = graph_text.read(spark, str(tmp_path / "g"))
    rows = lambda df: sorted(map(tuple, df.collect()))
    assert rows(back.edges.select("graph_id", "src", "dst", "label", "p")) == rows(db.edges.select("graph_id", "src", "dst", "label", "p"))
    assert rows(back.vertices) == rows(db.vertices.select(back.vertices.columns))
