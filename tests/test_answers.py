"""Large graphs, directed graphs, saved indexes, streams that restart, and what both miners count."""

import itertools
import random
import re

import pytest
from pyspark.errors import PySparkException
from pyspark.sql import functions as F

from uncertain_patterns import experiments
from uncertain_patterns.operators import index as ix
from uncertain_patterns.operators import measure, mine, model, patterns, post, support
from uncertain_patterns.sources.builders import BUILDERS, assemble, literal
from uncertain_patterns.sources.datagen import random_graphs
from uncertain_patterns.streaming import sessions


def path_of(spark, n, p=0.5):
    return literal(spark, [(1, v, "A") for v in range(1, n + 2)], [(1, e, e, e + 1, "x", p) for e in range(1, n + 1)])


def test_naive_miner_on_a_graph_of_many_edges(spark):
    db = path_of(spark, 17)
    naive = {patterns.to_text(d.code): d.esup_low for d in mine.naive(db, 0.5, 1).frequent()}
    ours = {patterns.to_text(d.code): d.esup_low for d in mine.indexed(ix.build_index(db), 0.5, mine.Options(max_edges=1)).frequent()}
    assert naive == pytest.approx(ours) and naive == pytest.approx({"(A)-[x]-(A)": 1 - 0.5**17})


def test_too_many_worlds_are_an_error(spark):
    with pytest.raises(PySparkException, match="too many worlds"):
        model.possible_worlds(path_of(spark, 17).edges).count()
    assert model.possible_worlds(path_of(spark, 10).edges).count() == 1024


def directed_db(spark):
    return literal(spark, [(g, v, lab) for g in (1, 2) for v, lab in ((1, "B"), (2, "A"), (3, "A"))], [(1, 1, 2, 1, "x", 0.5), (1, 2, 2, 3, "x", 0.9), (2, 1, 1, 2, "x", 0.8)], directed=True)


def test_containing_and_frequencies_on_directed_graphs(spark):
    db = directed_db(spark)
    i = ix.build_index(db)
    ab = patterns.single_edge(("A", "B", "x"), True)
    assert [tuple(r) for r in post.containing(i, ab, 0.2).collect()] == [(1, 0.5)]
    assert post.containing(i, ab, 0.6).count() == 0
    assert [tuple(r) for r in post.containing(i, patterns.single_edge(("B", "A", "x"), True), 0.2).collect()] == [(2, 0.8)]
    assert {(r["lu"], r["lv"]): r["n_edges"] for r in measure.triple_frequency(db).collect()} == {("A", "B"): 1, ("A", "A"): 1, ("B", "A"): 1}


def test_directed_miners_agree(spark):
    rnd, vertices, edges = random.Random(8), [], []
    for g in range(6):
        vertices += [(g, v, rnd.choice("AB")) for v in range(1, 5)]
        pairs = rnd.sample(list(itertools.combinations(range(1, 5), 2)), 4)
        edges += [(g, e, *rnd.sample(pair, 2), "x", round(rnd.uniform(0.3, 1), 3)) for e, pair in enumerate(sorted(pairs), 1)]
    db = literal(spark, vertices, edges, directed=True)
    texts = lambda m: {d.code: d.esup_low for d in m.frequent()}
    want = texts(mine.naive(db, 0.1, 3))
    i = ix.build_index(db)
    assert len(want) > 8
    assert texts(mine.indexed(i, 0.1, mine.Options(max_edges=3))) == pytest.approx(want)
    assert texts(mine.scan_all(i, 0.1, mine.Options(max_edges=3, evaluator="exact"))) == pytest.approx(want)


def test_a_saved_index_is_read_and_mined(spark, tmp_path):
    db = random_graphs(spark, 30, avg_edges=12, vertex_labels=3, edge_labels=1)
    for summary in ("bloom", "exact"):
        built, folder = ix.build_index(db, summary=summary), str(tmp_path / summary)
        ix.save_index(built, folder, 8)
        back = ix.load_index(spark, folder)
        of = lambda i: {d.code: round(d.esup_low, 9) for d in mine.indexed(i, 0.3, mine.Options(max_edges=2)).frequent()}
        assert of(back) == of(built) and back.n == 30
        key = built.edges.first()["key"]
        found = ix.saved_postings(spark, folder, [key])
        assert found.count() == built.edges.where(F.col("key") == key).count()
        assert re.search(r"PartitionFilters: \[[^\]]*key_bucket", found._jdf.queryExecution().toString())


def test_path_pairs_by_label_are_those_of_every_path(spark):
    for seed, labels in ((1, 2), (2, 5)):
        adj = ix.build_index(random_graphs(spark, 25, avg_edges=10, vertex_labels=labels, chord_share=0.4, seed=seed)).adj
        rows = lambda df: sorted(map(tuple, df.collect()))
        assert rows(ix.path_pairs(adj)) == rows(ix._followed_pairs(adj, 3, False))


def test_labels_carried_by_the_builder_are_those_of_the_vertices(spark):
    raw = spark.createDataFrame([(1, "b", "B", "a", "A", "x", 0.5), (1, "a", "A", "b", "B", "x", 0.5), (1, "b", "B", "c", "C", "y", 0.4), (1, "b", "B", "c", "C", "x", 0.4), (2, "z", "Z", "z", "Z", "x", 1.0)], "graph_id int, u_key string, u_label string, v_key string, v_label string, e_label string, p double")
    db = assemble(raw, "t")
    rows = lambda df: sorted(map(tuple, df.select("graph_id", "eid", "src", "dst", "label", "p", "lu", "lv").collect()))
    assert rows(db.labelled) == rows(model.labelled_edges(type(db)(db.graphs, db.vertices, db.edges))) == [(1, 1, 1, 2, "x", 0.75, "A", "B"), (1, 2, 2, 3, "x", 0.4, "B", "C")]


def test_a_stream_goes_on_after_a_restart(spark, tmp_path):
    """Graphs 1 and 2 indexed, 3 streamed, then a new stream of 4 (and 2 once more): all four are there."""
    db = literal(spark, [(g, v, "A") for g in range(1, 5) for v in (1, 2)], [(g, 1, 1, 2, "x", g / 10) for g in range(1, 5)])
    lab = model.labelled_edges(db).select("graph_id", "eid", "src", "lu", "dst", "lv", "label", "p")
    folder, arriving = str(tmp_path / "index"), str(tmp_path / "arriving")
    sessions.create_snapshot(spark, folder, ix.build_edge_index(model.labelled_edges(db).where("graph_id <= 2")))
    stream = lambda: spark.readStream.schema(lab.schema).parquet(arriving)
    lab.where("graph_id = 3").write.mode("append").parquet(arriving)
    assert sorted(r["graph_id"] for r in sessions.maintain(folder, stream(), spark).collect()) == [1, 2, 3]
    lab.where("graph_id = 4").unionByName(lab.where("graph_id = 2").withColumn("p", F.lit(0.9))).write.mode("append").parquet(arriving)
    got = {r["graph_id"]: round(r["p_key"], 6) for r in sessions.maintain(folder, stream(), spark).collect()}
    assert got == {1: 0.1, 2: 0.9, 3: 0.3, 4: 0.4}
    untouched = {b: f for b, f in sessions.Snapshot(spark, folder).current()["buckets"].items() if "batch-0000000-1" in f or "batch--" in f}
    assert untouched  # buckets of graphs that no batch touched are not written again


def test_both_miners_count_their_searches(spark):
    db = random_graphs(spark, 40, avg_edges=10, vertex_labels=4, edge_labels=2, seed=4)
    i = ix.build_index(db)
    scan = mine.scan_all(i, 0.1, mine.Options(max_edges=3, evaluator="exact"))
    ours = mine.indexed(i, 0.1, mine.Options(max_edges=3))
    quick = mine.indexed(i, 0.1, mine.Options(max_edges=3, complete=False))
    texts = lambda m: {d.code: round(d.esup_low, 9) for d in m.frequent()}
    assert texts(scan) == texts(ours) and set(texts(quick)) == set(texts(scan))
    assert scan.tests() == 40 * len(scan.decisions)
    assert 0 < quick.tests() <= ours.tests() + sum(d.n_complete for d in ours.decisions) < scan.tests()
    assert all(d.esup_low <= e + 1e-9 for d in quick.frequent() for e in [texts(scan)[d.code]])


def test_early_stop_saves_searches_of_long_lists(spark):
    db = random_graphs(spark, 400, avg_edges=8, vertex_labels=2, edge_labels=1, seed=6)
    i = ix.build_index(db)
    quick, every = (mine.indexed(i, 0.05, mine.Options(max_edges=2, complete=False, plan=plan)) for plan in ("waves", "all"))
    assert {d.code for d in quick.frequent()} == {d.code for d in every.frequent()}
    assert quick.tests() < 0.8 * every.tests()


def test_accuracy_keeps_its_promise(spark):
    clauses = [[(e, 0.3 + e / 20), (e + 1, 0.3 + (e + 1) / 20)] for e in range(8)]
    pairs = spark.createDataFrame([(0, g, clauses[: 3 + g % 5], 3 + g % 5, 1.0) for g in range(40)], "pid int, graph_id bigint, clauses array<array<struct<eid:int,p:double>>>, x int, bound double")
    for r in experiments.accuracy(pairs, 0.2, (0.4, 0.8)).collect():
        assert r["hit_rate"] >= r["promised"] and r["n"] == 40


def test_experiment_points_move_as_published(spark):
    db = random_graphs(spark, 60, avg_edges=10, vertex_labels=4, edge_labels=1, seed=9)
    rows = experiments.thresholds(db, 2, (0.1, 0.3)).collect()
    assert rows[0]["frequent"] >= rows[1]["frequent"] and rows[0]["tests_indexed"] >= rows[1]["tests_indexed"]
    assert all(r["tests_indexed"] < r["tests_scan"] and r["percent"] < 100 for r in rows)
    more = experiments.copies(db, 0.3, 2, (1, 2)).collect()
    assert more[1]["graphs"] == 120 and more[0]["frequent"] == more[1]["frequent"] and more[1]["index_bytes"] == 2 * more[0]["index_bytes"]


def test_law_of_a_long_list(spark):
    rnd = random.Random(3)
    ps = [rnd.random() for _ in range(1500)]
    per_graph = spark.createDataFrame([(0, g, p) for g, p in enumerate(ps)], "pid int, graph_id bigint, esup double")
    law = [r["prob"] for r in support.distribution(per_graph, 1500, bucket_graphs=100).orderBy("k").collect()]
    assert len(law) == 1501 and sum(law) == pytest.approx(1) and sum(k * q for k, q in enumerate(law)) == pytest.approx(sum(ps))


def test_every_builder_is_registered():
    assert set(BUILDERS) == {"order_flow", "cust_net", "event_day", "user_trans", "doc_bigram", "page_tags", "vec_sim", "conv_turns"}
