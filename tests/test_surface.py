"""Depth-first order, bounds by multiplicity, edge lists, and what SQL sees."""

import itertools

import pytest
from pyspark.sql import functions as F

from tests.test_engine import found, random_db
from uncertain_patterns import sql
from uncertain_patterns.operators import index as ix
from uncertain_patterns.operators import ladder, match, mine, patterns, support
from uncertain_patterns.sources import edge_lists
from uncertain_patterns.sources.builders import literal


@pytest.fixture(scope="module")
def db(spark):
    return random_db(spark)


@pytest.fixture(scope="module")
def truth(db):
    return found(mine.naive(db, 0.05, 3))


@pytest.mark.parametrize("matcher", ["state", "join"])
def test_depth_first_finds_the_same_patterns(db, truth, matcher):
    m = mine.indexed(ix.build_index(db), 0.05, mine.Options(max_edges=3, matcher=matcher, traversal="depth", evaluator="exact"))
    assert found(m) == pytest.approx(truth)
    codes = [d.code for d in m.decisions]
    assert len(set(codes)) == len(codes)
    sizes = [len(c) for c in codes]
    assert any(b < a for a, b in zip(sizes, sizes[1:])), "a branch is left before the next is begun"


def test_tails_are_those_of_independent_edges(spark):
    ps = [0.5, 0.3, 0.9]
    one = literal(spark, [(1, v, "A") for v in range(1, 5)], [(1, k, 1, k + 1, "x", p) for k, p in enumerate(ps, 1)])
    want = [0.0] * 4
    for kept in itertools.product((0, 1), repeat=3):
        q = 1.0
        for k, p in zip(kept, ps):
            q *= p if k else 1 - p
        for m in range(1, sum(kept) + 1):
            want[m - 1] += q
    got = ix.edge_tails(ix.build_index(one).labelled, 4).collect()
    assert len(got) == 1 and got[0]["tails"] == pytest.approx(want)


def test_bound_by_multiplicity_is_sound_and_never_looser(spark, db, truth):
    i = ix.build_index(db)
    loose = mine.Options(max_edges=3, evaluator="exact", plan="all")
    tight = mine.Options(max_edges=3, evaluator="exact", plan="all", rungs=ladder.Rungs(tight_bound=True))
    a, b = mine.indexed(i, 0.05, loose), mine.indexed(i, 0.05, tight)
    assert found(b) == pytest.approx(truth) == found(a)
    bounds = {d.code: d.ub for d in a.decisions if d.ub is not None}
    both = [(d.ub, bounds[d.code], d.esup_high) for d in b.decisions if d.ub is not None and d.code in bounds]
    assert all(t <= loose_one + 1e-9 for t, loose_one, _ in both) and any(t < loose_one - 1e-6 for t, loose_one, _ in both)
    assert all(d.esup_low <= d.ub + 1e-9 for d in b.decisions if d.ub is not None)


def test_tails_beyond_those_kept_fall_back(spark):
    rows = [(m, [0.9, 0.5], 0.9) for m in (1, 2, 3)] + [(2, [0.0, 0.0], 0.9)]
    df = spark.createDataFrame(rows, "mult int, tails array<double>, p double")
    got = [r[0] for r in df.select(ladder.tail_factor(F.col("mult"), F.col("tails"), F.col("p"))).collect()]
    assert got == pytest.approx([0.9, 0.5 / 0.9, 0.9, 0.0])


@pytest.mark.parametrize("fmt", ["csv", "json"])
def test_edge_lists_round_trip(spark, tmp_path, fmt):
    labels = ['a"b', "c,d", "e\nf"]
    db = literal(spark, [(g, v, labels[v - 1]) for g in (1, 2) for v in (1, 2, 3)], [(g, e, e, e + 1, "x y", 0.25 * e) for g in (1, 2) for e in (1, 2)])
    edge_lists.write(db, str(tmp_path / fmt), fmt)
    back = edge_lists.read(spark, str(tmp_path / fmt), fmt)
    for part in ("vertices", "edges"):
        a, b = getattr(db, part), getattr(back, part)
        assert sorted(a.collect()) == sorted(b.select(a.columns).collect())


def test_sql_surface(spark, db):
    i = ix.build_index(db)
    m = mine.indexed(i, 0.05, mine.Options(max_edges=2))
    sql.register(spark, i, m)
    assert spark.table("up_patterns").count() == len(m.frequent())
    assert spark.table("up_edge_index").count() == i.edges.count() and spark.table("up_edges").count() == db.edges.count()
    cost, cbr = spark.sql("SELECT up_cost(6, 0.1), up_cbr(6, 0.5, 0.1)").first()
    assert cost == pytest.approx(2 / 6) and cbr == pytest.approx(4 / 6)
    codes = {0: patterns.parse_text("(A)-[x]-(B)-[x]-(A)"), 1: patterns.parse_text("(A)-[x]-(B)-[y]-(A)")}
    pairs = match.clauses(match.embeddings_of(spark, codes, i.adj))
    pairs.createOrReplaceTempView("up_pairs")
    audited = spark.sql("SELECT pid, graph_id, sum(prob) AS esup FROM up_pairs, LATERAL up_possible_worlds(clauses) WHERE holds GROUP BY ALL")
    exact = {(r["pid"], r["graph_id"]): r["esup"] for r in support.evaluate(pairs, 0.1, "exact").collect()}
    assert exact and {(r["pid"], r["graph_id"]): r["esup"] for r in audited.collect()} == pytest.approx(exact)
    below = spark.sql("SELECT code FROM up_subpatterns('(A)-[x]-(B)-[y]-(A)') ORDER BY code")
    assert [r[0] for r in below.collect()] == ["(A)-[x]-(B)", "(A)-[y]-(B)"]
    grown = spark.sql("SELECT code FROM up_grow_pattern('(A)-[x]-(B)', array(named_struct('lu', 'B', 'lv', 'C', 'le', 'y')))")
    assert [r[0] for r in grown.collect()] == ["(A)-[x]-(B)-[y]-(C)"]
