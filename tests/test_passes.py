"""Passes over whole graphs against the ladder and the matchers, and what the queries write."""

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from uncertain_patterns import catalogue
from uncertain_patterns.operators import index as ix
from uncertain_patterns.operators import batches, filters, ladder, mine, passes, patterns, schedule, support
from uncertain_patterns.operators.batches import Evaluator
from uncertain_patterns.plans import staging
from uncertain_patterns.sources import datagen
from uncertain_patterns.sources.builders import literal

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def graphs(spark):
    return datagen.random_graphs(spark, 60, avg_edges=12, vertex_labels=3, edge_labels=2)


@pytest.fixture
def written(tmp_path, monkeypatch):
    """Labels of the tables that a query writes."""
    monkeypatch.setattr(staging, "shared_dir", lambda spark: f"file://{tmp_path}")

    def run(query, spark) -> set[str]:
        catalogue.forget()
        query(spark, SF).write.format("noop").mode("overwrite").save()
        catalogue.forget()
        return {p.name.rsplit("-", 1)[0] for p in tmp_path.iterdir()}

    return run


def test_cbr_rank_writes_graphs_only(spark, written):
    assert written(catalogue.cbr_rank, spark) == {"graphs"}


def test_replay_writes_graphs_and_pairs_only(spark, written):
    assert written(catalogue.early_stop_replay, spark) == {"graphs", "hosts"}


def test_unscheduled_mining_writes_graphs_only(spark, written):
    assert written(catalogue.pruning_power, spark) == {"graphs"}


def test_passes_decide_as_lists_do(graphs):
    i = ix.build_index(graphs, summary="exact")
    options = {"max_edges": 2, "plan": "all", "evaluator": "exact"}
    ours, lists = (mine.indexed(i, 0.04, mine.Options(matcher=m, **options)) for m in ("state", "refine"))
    columns = [F.round(c, 9).alias(c) if kind == "double" else F.col(c) for c, kind in ours.table().dtypes]
    assert {len(d.code) for d in ours.frequent()} == {1, 2}
    assert sorted(ours.table().select(*columns).collect(), key=repr) == sorted(lists.table().select(*columns).collect(), key=repr)


def test_ranks_are_whole_in_every_order(graphs):
    i = ix.build_index(graphs, summary="exact")
    triples = [patterns.triple_of(d.code[0]) for d in mine.single_edges(i, 0.1)]
    codes = {k: c for k, (_, c) in enumerate(patterns.grow({k: patterns.single_edge(t) for k, t in enumerate(triples)}, triples))}
    assert any(r.n_path for r in passes.climb(i, [(k, -1, c) for k, c in codes.items()], 0.1, ladder.Rungs()).values())
    pairs = passes.hosts(i, codes, Evaluator(0.1, "exact")).toPandas()
    frame = i.spark.createDataFrame(pairs)
    for order, key in (("cbr", "cbr"), ("cost", "cost"), ("benefit", "bound"), ("none", None)):
        got = schedule.ranked(frame, 0.1, order).toPandas()
        by = 0 * got["rank"] if key is None else (got[key] * (-1 if key == "bound" else 1)).round(9)
        want = got.assign(by=by).sort_values(["pid", "by", "graph_id"]).groupby("pid").cumcount() + 1
        assert (want.sort_index() == got["rank"]).all() and len(got) == len(pairs)


def test_filters_have_the_bits_of_the_index(spark, graphs):
    words = ["", "a", "äö", "next", "abcdefgh", "x" * 31, "x" * 32, "é" * 40]
    pairs = [(a, b) for a in range(len(words)) for b in range(len(words))]
    shape = ix.BloomShape.for_rate(0.01)
    frame = spark.createDataFrame([(k, words[a], words[b]) for k, (a, b) in enumerate(pairs)], "k int, la string, lb string")
    want = [r["h"] for r in frame.select("k", shape.places("la", "lb").alias("h")).orderBy("k").collect()]
    assert filters.pair_hashes(words, *np.array(pairs).T, shape.hashes).tolist() == want
    i = ix.build_index(graphs, fpp=0.4)
    options = {"max_edges": 3, "plan": "all", "evaluator": "exact"}
    ours, lists = (mine.indexed(i, 0.04, mine.Options(matcher=m, **options)) for m in ("state", "refine"))
    asked = lambda m: sorted((patterns.to_text(d.code), d.stage, d.n_edge, d.n_path, d.n_tests, d.n_hosts) for d in m.decisions)
    assert asked(ours) == asked(lists) and passes.sizes(i) == (i.edges.select("key").distinct().count(), i.edges.count(), ix.index_memory(i).first()["path_bytes"] // 8)


def test_waves_over_graphs_decide_as_lists_do(spark):
    i = ix.build_index(datagen.random_graphs(spark, 500, avg_edges=9, vertex_labels=2, edge_labels=2, seed=8))
    ours, lists = (mine.indexed(i, 0.03, mine.Options(max_edges=3, matcher=m, observed=True)) for m in ("state", "refine"))
    assert {(d.code, round(d.esup_low, 9)) for d in ours.frequent()} == {(d.code, round(d.esup_low, 9)) for d in lists.frequent()}
    assert [(d.code, d.n_edge, d.n_path) for d in ours.decisions] == [(d.code, d.n_edge, d.n_path) for d in lists.decisions]
    assert max(len(d.code) for d in ours.frequent()) == 3 and any(0 < d.n_tests < d.n_path for d in ours.decisions)
    quick = mine.indexed(i, 0.03, mine.Options(max_edges=3, complete=False, evaluator="exact"))
    true = {d.code: d.esup_low for d in mine.indexed(i, 0.03, mine.Options(max_edges=3, plan="all", evaluator="exact")).decisions}
    assert {d.code for d in quick.frequent()} == {d.code for d in ours.frequent()}
    assert all(d.esup_low - 1e-9 <= true[d.code] <= d.esup_high + 1e-9 for d in quick.decisions if d.n_tests)
    assert any(d.frequent and d.n_tests < d.n_path for d in quick.decisions)


def test_scheduled_mining_writes_graphs_only(spark, written):
    assert written(catalogue.QUERIES["mine_indexed_order_flow"], spark) == {"graphs"}


def test_scan_by_passes_is_the_baseline(spark, graphs, written):
    i = ix.build_index(graphs)
    ours, rows = (mine.scan_all(i, 0.04, mine.Options(max_edges=3, matcher=m)) for m in ("state", "refine"))
    told = lambda m: sorted((patterns.to_text(d.code), d.stage, d.n_tests, d.n_hosts, d.n_sampled, round(d.esup_low, 9)) for d in m.decisions)
    assert told(ours) == told(rows) and max(len(d.code) for d in ours.frequent()) > 1
    few = mine.scan_all(i, 0.3, mine.Options(max_edges=2), singles=False)
    every = mine.scan_all(i, 0.3, mine.Options(max_edges=2))
    assert few.n_others and (few.tests(), few.n_candidates()) == (every.tests(), len(every.decisions))
    assert [d.code for d in few.frequent()] == [d.code for d in every.frequent()]


def test_thresholds_write_graphs_only(spark, written):
    assert written(catalogue.QUERIES["exp_threshold_cust_net"], spark) == {"graphs"}


def test_new_graphs_write_graphs_only(spark, written):
    assert written(catalogue.exp_new_graphs, spark) == {"graphs"}


def test_copies_and_unions_keep_whole_graphs(spark, graphs):
    both = datagen.union(datagen.replicate(graphs, 2), datagen.random_graphs(spark, 5, first_id=1000))
    assert both.rows.count() == both.size() == 125
    flat = both.rows.select("graph_id", F.inline("edges")).select(both.labelled.columns)
    assert flat.exceptAll(both.labelled).isEmpty() and both.labelled.exceptAll(flat).isEmpty()


def test_unions_of_many_sets_are_summed_at_once(monkeypatch):
    rng = np.random.default_rng(5)
    p = rng.uniform(0.05, 1, 12)
    for x in (2, 5, 8):
        sets = np.stack([np.stack([rng.choice(12, 3, replace=False) for _ in range(x)]) for _ in range(40)])
        monkeypatch.setattr(batches, "TERMS_AT_ONCE", 1000)
        got, overlap = batches._any_of(sets, p)
        want = [support.exact_factor(frozenset(frozenset(map(int, s)) for s in g), p) for g in sets]
        assert np.allclose(got, want, atol=1e-12) and overlap.tolist() == [len(np.unique(g)) < 3 * x for g in sets]


def test_stars_need_no_evaluator(spark, monkeypatch):
    star = [(1, k, 1, k + 1, "e", 0.2 * k) for k in range(1, 5)]
    i = ix.build_index(literal(spark, [(1, 1, "A"), *((1, k, "B") for k in range(2, 6))], star), summary="exact")
    edges = pa.array([[r.asDict() for r in i.rows.first()["edges"]]], pa.list_(pa.struct([("eid", pa.int32()), ("src", pa.int64()), ("dst", pa.int64()), ("label", pa.string()), ("p", pa.float64()), ("lu", pa.string()), ("lv", pa.string())])))
    batch = batches.Batch(pa.RecordBatch.from_arrays([pa.array([1]), edges], names=["graph_id", "edges"]))
    monkeypatch.setattr(Evaluator, "__call__", lambda *a: pytest.fail("evaluated one by one"))
    (code,) = [c for _, c in patterns.grow({0: patterns.single_edge(("A", "B", "e"))}, [("A", "B", "e")]) if list(patterns.labels(c).values()).count("B") == 2]
    _, x, esup, route, _ = batch.supports(code, batch.sets(code, True), Evaluator(0.1, "exact"))
    none = np.prod([1 - 0.2 * k for k in range(1, 5)])
    assert x.tolist() == [6] and route.tolist() == ["exact"]
    assert esup[0] == pytest.approx(1 - none - sum(0.2 * k * none / (1 - 0.2 * k) for k in range(1, 5)))
