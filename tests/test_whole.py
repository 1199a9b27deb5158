"""Registered queries against brute force over whole inputs."""

import random
import re
from collections import Counter, defaultdict

from pyspark.sql import functions as F

from uncertain_patterns import catalogue
from uncertain_patterns.operators import mine, support
from uncertain_patterns.operators.patterns import direct_subpatterns, to_text


def test_document_graphs_hold_every_word(spark, tmp_path):
    rnd = random.Random(5)
    rows = [(1, " ".join(rnd.choice("abcdefghijklmnop") * rnd.randint(1, 2) for _ in range(300))), (2, " ".join(f"w{chr(97 + k // 26)}{chr(97 + k % 26)}" for k in range(200)) + ". Last, words"), (3, "one"), (4, None)]
    spark.createDataFrame(rows, "doc_id bigint, text string").write.parquet(str(tmp_path / "documents.parquet"))
    want, sums = Counter(), defaultdict(float)
    for i, text in rows:
        words = re.findall(r"[a-z]+", (text or "").lower())
        times = Counter(tuple(sorted(p)) for p in zip(words, words[1:]) if p[0] != p[1])
        for pair, n in times.items():
            sums[pair] += 1 - 0.5**n
        want[i] = len(times)
    run = lambda q: catalogue.QUERIES[q](spark, str(tmp_path)).collect()
    assert Counter(r["graph_id"] for r in run("build_doc_bigram_edges")) == +want
    assert {(r["lu"], r["lv"]): r["esup"] for r in run("esup1_doc_bigram")} == {p: round(round(s, 6) / 2, 5) for p, s in sums.items()}
    assert run("stats_doc_bigram")[0]["edges"] == len(run("edge_index_doc_bigram")) == sum(want.values())
    assert run("triple_ratio")[0]["ratio"] == round(len(sums) / sum(want.values()), 6)


def test_conversation_patterns_go_beyond_three_edges(spark, tmp_path):
    rows = [(c, t, "user" if t % 2 == 0 else "assistant", "x") for c in (1, 2) for t in range(4)]
    spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string").write.parquet(str(tmp_path / "conversations.parquet"))
    run = lambda q: catalogue.QUERIES[q](spark, str(tmp_path)).collect()
    found = mine.naive(catalogue.database(spark, str(tmp_path), "conv_turns"), 0.04, 9).frequent()
    every = {to_text(d.code): (len(d.code), round(d.esup_low, 6)) for d in found}
    assert max(n for n, _ in every.values()) == 5
    assert {r["code"]: (r["n_edges"], r["esup"]) for r in run("mine_indexed_conv_turns")} == every
    above = {}
    for d in found:
        for s in direct_subpatterns(d.code):
            above.setdefault(to_text(s), []).append(to_text(d.code))
    assert {r["code"] for r in run("maximal_patterns")} == {c for c in every if c not in above}
    assert {r["code"] for r in run("closed_patterns")} == {c for c in every if all(every[s][1] != every[c][1] for s in above.get(c, []))}
    assert len(run("pattern_lattice")) == sum(map(len, above.values()))
    best = sorted(every, key=lambda c: (-every[c][1], c))[:10]
    assert [r["code"] for r in run("top_k_patterns")] == best and any(every[c][0] > 2 for c in best)


def test_worlds_of_six_turns(spark, tmp_path):
    rows = [(1, t, "user", "x") for t in range(6)]
    spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string").write.parquet(str(tmp_path / "conversations.parquet"))
    got = catalogue.QUERIES["worlds_conv_turns"](spark, str(tmp_path)).collect()
    assert sorted(r["world"] for r in got) == list(range(2**9)) and abs(sum(r["prob"] for r in got) - 1) < 1e-3


def test_ranking_holds_every_graph(spark, monkeypatch):
    pairs = spark.createDataFrame([(0, g, 1, 0.5, (g + 1) / 40) for g in range(30)], "pid int, graph_id bigint, x bigint, esup double, bound double")
    names = spark.createDataFrame([(0, "(a)-[b]-(c)")], "pid int, code string")
    monkeypatch.setattr(catalogue, "hosts_with_bounds", lambda *_: (pairs, names, 30))
    got = {r["rank"]: r["graph_id"] for r in catalogue.QUERIES["cbr_rank"](spark, "").collect()}
    assert got == {k + 1: 29 - k for k in range(30)}


def test_routes_are_compared_on_pairs_of_many_embeddings(spark, monkeypatch):
    clauses = [[(e, 0.5), (e + 1, 0.5)] for e in range(14)]
    pairs = spark.createDataFrame([(0, 1, clauses, 14), (0, 2, clauses[:3], 3)], "pid int, graph_id bigint, clauses array<array<struct<eid:int,p:double>>>, x bigint")
    monkeypatch.setattr(catalogue, "pairs2", lambda *_: ({}, pairs))
    assert catalogue.QUERIES["esup_routes"](spark, "").collect()[0]["worst"] == 0
    right = support.evaluate

    def wrong(df, *a, **k):
        out = right(df, *a, **k)
        return out.withColumn("esup", F.col("esup") + F.when(F.col("x") > 12, 0.25).otherwise(0)) if k.get("exact_route") == "worlds" else out

    monkeypatch.setattr(support, "evaluate", wrong)
    assert catalogue.QUERIES["esup_routes"](spark, "").collect()[0]["worst"] == 0.25
