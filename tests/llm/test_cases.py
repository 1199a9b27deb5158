"""Cases that every operator defines: clashing names, nulls, empty tables, very long texts, ties, repeated rows, hot keys."""

import math
import random
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from uncertain_patterns.llm import chat, components, decontaminate, hot_keys, line_dedup, ngram_join, packing, quality, suffix_dedup, token_counts, token_files, url_rules
from uncertain_patterns.llm.queries import tokenizer_path

from test_texts import edited, prose

BYTES, WORDS = tokenizer_path("byte_bpe_50k.json"), tokenizer_path("word_bpe_49k.json")
TAKEN = ("_file", "_row", "_metadata", "__row", "row", "removed", "kept", "kept_text", "posterior", "n_words", "votes", "_words", "uid", "leads")


@pytest.fixture()
def clashing(spark, tmp_path):
    """Documents with columns of names that operators use themselves, each with a value of its own."""

    def make(rows):
        df = spark.createDataFrame(rows, "doc_id bigint, text string")
        df = df.select("doc_id", "text", *(F.lit(k).alias(c) for k, c in enumerate(TAKEN)))
        df.write.parquet(str(tmp_path / "clash"))
        return spark.read.parquet(str(tmp_path / "clash"))

    return make


def test_clashing_columns_stay(clashing):
    rnd = random.Random(1)
    rows = [(k, prose(rnd, 70) + ".\nA shared line of text.") for k in range(8)] + [(8, None), (9, "")]
    docs = clashing(rows)
    values = {k: c for k, c in enumerate(TAKEN)}
    for out in (quality.keep_good(docs), ngram_join.first_of_each_class(docs), suffix_dedup.dedup_substrings(docs), decontaminate.drop_leaking(docs, docs.limit(0).select(F.col("doc_id").alias("item_id"), "text"))):
        assert out.columns == docs.columns
        for r in out.collect():
            assert all(r[c] == k for k, c in values.items())
    lines = line_dedup.dedup_units(docs).collect()
    assert len(lines) == 10 and all(r["row"] == TAKEN.index("row") and r["removed_input"] == TAKEN.index("removed") and r["__row_input"] == TAKEN.index("__row") for r in lines)
    judged = quality.judge_quality(docs).collect()
    assert all(r["kept_input"] == TAKEN.index("kept") and r["n_words_input"] == TAKEN.index("n_words") for r in judged)
    packed = packing.pack(docs.select("uid", F.lit(5).cast("bigint").alias("length")), 10).collect()
    assert all(r["uid_input"] == TAKEN.index("uid") for r in packed)


def test_clashing_columns_of_pages_stay(spark):
    pages = spark.createDataFrame([("http://a.com/en/1", 1, 2, 3)], "url string, host int, verdict int, _hit int")
    r = url_rules.judge_urls(pages, url_rules.CONTRACT_RULES).first()
    assert (r["host"], r["host_input"], r["verdict"], r["verdict_input"], r["_hit_input"]) == ("a.com", 1, "block", 2, 3)


def test_empty_tables_give_no_rows(spark, docs):
    none, pages = docs([]), spark.createDataFrame([], "page_id bigint, url string")
    bench = spark.createDataFrame([(1, "some words of an item")], "item_id bigint, text string")
    turns = spark.createDataFrame([], "conv_id bigint, turn bigint, role string, text string")
    results = (
        token_counts.token_counts(none, BYTES), ngram_join.ngram_join(none), decontaminate.find_leaks(none, bench), decontaminate.drop_leaking(none, bench),
        packing.pack_documents(none, WORDS), line_dedup.dedup_units(none), line_dedup.removal_counts(none), url_rules.judge_urls(pages, url_rules.CONTRACT_RULES),
        suffix_dedup.removal_digests(none), suffix_dedup.dedup_substrings(none), chat.conversation_digests(chat.format_conversations(turns)),
        token_files.read_token_files(spark, *token_files.write_token_files(none, WORDS)), quality.judge_quality(none),
    )
    assert [df.count() for df in results] == [0] * len(results)


def test_very_long_texts_are_read_whole(spark, docs, tmp_path):
    """A passage beyond every buffer and segment counts as one at the start."""
    rnd = random.Random(2)
    long = " ".join(f"w{k}" for k in range(150_000))
    passage = prose(rnd, 60)
    rows = [(1, f"{long}\n{passage}"), (2, passage), (3, long[:-40] + " other end"), (4, "x" * 700_000)]
    df = docs(rows, tmp_path / "d")
    bench = spark.createDataFrame([(7, passage)], "item_id bigint, text string")
    assert {r["doc_id"] for r in decontaminate.find_leaks(df, bench).collect()} == {1, 2}
    assert {r["doc_id"]: r["n_removed"] for r in line_dedup.removal_counts(df).collect()} == {1: 0, 2: 1, 3: 0, 4: 0}
    cut = {r["doc_id"]: r["n_removed"] for r in suffix_dedup.removal_digests(df).collect()}
    assert cut[2] == len(passage) and cut[4] == 700_000 and cut[1] >= len(passage) + len(long) - 240
    classes = {r["doc_id"]: r["class_id"] for r in ngram_join.ngram_join(df).collect()}
    assert classes == {1: 1, 2: 2, 3: 1, 4: 4}
    library = Tokenizer.from_file(BYTES)
    want = {i: len(library.encode(t, add_special_tokens=False).ids) for i, t in rows if i != 4}
    got = {r["doc_id"]: r["n_tokens"] for r in token_counts.token_counts(df, BYTES).collect()}
    assert {i: got[i] for i in want} == want
    judged = {r["doc_id"]: r for r in quality.judge_quality(df).collect()}
    assert judged[1]["n_words"] == 150_060 and judged[4]["word_chars"] == 700_000


def test_repeated_rows_are_copies(docs):
    text = " ".join(f"word{k}" for k in range(60))
    rows = [(1, text), (1, text), (1, text)]
    assert [(r["class_id"], r["n_links"], r["n_copies"]) for r in ngram_join.ngram_join(docs(rows)).collect()] == [(1, 0, 3)] * 3
    assert ngram_join.first_of_each_class(docs(rows)).count() == 1
    assert sorted(r["n_removed"] for r in line_dedup.removal_counts(docs(rows)).collect()) == [0, 1, 1]
    assert all(r["n_removed"] == len(text) for r in suffix_dedup.removal_digests(docs(rows)).collect())
    judged = quality.judge_quality(docs(rows)).collect()
    assert len(judged) == 3 and len({r["posterior"] for r in judged}) == 1


def test_hot_keys_join_as_others(spark):
    rows = spark.createDataFrame([(0 if k % 3 else k, k) for k in range(6000)], "key bigint, v bigint")
    counted = rows.groupBy("key").agg(F.count("*").alias("n"))
    joined = hot_keys.join_counted(rows, counted, ["key"], 6000)
    assert joined.count() == 6000
    want = Counter(r["key"] for r in rows.collect())
    assert all(r["n"] == want[r["key"]] for r in joined.collect())


def test_components_of_a_star_and_a_chain(spark):
    star = [(bytes([9, 9]), bytes([k, 1])) for k in range(200)]
    chain = [(bytes([k, 2]), bytes([k + 1, 2])) for k in range(60)]
    got = {bytes(r["node"]): bytes(r["component"]) for r in components.components(spark.createDataFrame(star + chain, "a binary, b binary")).collect()}
    assert {got[a] for a, _ in star} == {got[b] for _, b in star} == {bytes([0, 1])}
    assert {got[x] for e in chain for x in e} == {bytes([0, 2])}


def test_long_sequences_are_counted_as_the_library_does():
    rnd, table, library = random.Random(5), token_counts.MergeTable(BYTES), Tokenizer.from_file(BYTES)
    for text in ("a" * 9000, "ab" * 5000, "".join(rnd.choice("abcdefgh") for _ in range(9000)), "".join(rnd.choice(["the", "ing", "tion", "qq"]) for _ in range(4000)), "漢字" * 3000):
        assert len(text.encode()) > token_counts.LONG_SEQUENCE
        assert table.count_texts([text]) == [len(library.encode(text, add_special_tokens=False).ids)]


def best_local(a, b):
    row, best = [0] * (len(b) + 1), 0
    for x in a:
        new = [0]
        for j, y in enumerate(b, 1):
            new.append(max(0, row[j - 1] + (2 if x == y else -1), row[j] - 1, new[j - 1] - 1))
        row, best = new, max(best, max(new))
    return best


def test_leaks_against_aligning_everything(spark, docs):
    """Every document against every item: what is found is what aligns and shares three words in a row."""
    rnd = random.Random(12)
    items = [(k, prose(rnd, rnd.randint(12, 30))) for k in range(6)]
    rows = [(100, prose(rnd, 60)), (101, None)]
    for k, item in items:
        for edits in (0, 2, 4, 6, 9):
            rows.append((len(rows), f"{prose(rnd, 15)} {edited(rnd, item, edits)} {prose(rnd, 15)}"))
    grams = lambda t: {tuple(t[k : k + 3]) for k in range(len(t) - 2)}
    want, aligned = set(), set()
    for i, text in rows:
        words = (text or "").split()
        for k, item in items:
            if best_local(item.split(), words) >= decontaminate.THRESHOLD * 2 * len(item.split()):
                aligned.add((i, k))
                if grams(words) & grams(item.split()):
                    want.add((i, k))
    bench = spark.createDataFrame(items, "item_id bigint, text string")
    got = {(r["doc_id"], r["item_id"]) for r in decontaminate.find_leaks(docs(rows), bench).collect()}
    assert got == want and len(want) >= 0.95 * len(aligned) and len(want) >= 18


def plain_em(votes, rounds=60):
    """Expectation maximisation over documents one by one."""
    n_rules = votes.shape[1]
    start = {c: np.tile(np.array(quality.START[c]), (n_rules, 1)) for c in ("good", "bad")}
    good, table = quality.START_GOOD, start
    for step in range(rounds + 1):
        odds = np.full(len(votes), math.log(good / (1 - good)))
        for k in range(n_rules):
            odds += np.log(table["good"][k][votes[:, k] + 1] / table["bad"][k][votes[:, k] + 1])
        p = 1 / (1 + np.exp(-odds))
        if step == rounds:
            return p
        table = {}
        for c, w in (("good", p), ("bad", 1 - p)):
            counts = quality.PRIOR_DOCUMENTS * start[c]
            for k in range(n_rules):
                for v in (-1, 0, 1):
                    counts[k, v + 1] += w[votes[:, k] == v].sum()
            table[c] = counts / counts.sum(axis=1, keepdims=True)
        good = (quality.PRIOR_DOCUMENTS * quality.START_GOOD + p.sum()) / (quality.PRIOR_DOCUMENTS + len(p))


def test_votes_against_plain_expectation_maximisation():
    rng = np.random.default_rng(4)
    truth = rng.random(3000) < 0.85
    says = lambda right, abstains: np.where(rng.random(3000) < abstains, 0, np.where(rng.random(3000) < right, 1, -1) * np.where(truth, 1, -1))
    # four rules of use, one that says bad at random, one that mostly abstains on bad documents
    votes = np.stack([says(0.9, 0.1), says(0.85, 0.3), says(0.8, 0.2), says(0.9, 0.4), np.where(rng.random(3000) < 0.3, -1, 1), np.where(truth, 1, 0)], axis=1)
    names = [f"r{k}" for k in range(6)]
    patterns = sorted(Counter(map(tuple, votes.tolist())).items())
    model = quality.fit_votes(patterns, names)
    want = plain_em(votes)
    got = np.array([model.posterior(tuple(v), names) for v in votes.tolist()])
    assert np.abs(got - want).max() < 1e-9
    kept = got >= 0.5
    assert (kept == truth).mean() > 0.97
    one_bad, no_bad = (votes == -1).sum(axis=1) == 1, (votes == -1).sum(axis=1) == 0
    assert kept[one_bad & truth].mean() > 0.95  # a single bad vote is overruled
    assert (~kept[no_bad & ~truth]).any()  # and silence can convict


def test_certificate_of_a_packing(spark):
    pieces = spark.createDataFrame([(k, 6 if k % 2 else 4) for k in range(40)] + [(99, 10)], "doc_id bigint, length bigint")
    proof = packing.certificate(packing.pack(pieces, 10), 10).first()
    assert (proof["n_sequences"], proof["bound"], proof["gap"]) == (21, 21, 0)


def test_thousands_of_url_rules(spark):
    rules = tuple(url_rules.host_rule(f"site{k}.com/a/", url_rules.BLOCK) for k in range(2000))
    pages = spark.createDataFrame([(f"http://www.site{k}.com/a/x",) for k in range(0, 2000, 97)] + [("http://site5.com/b/",), ("http://other.com/a/",)], "url string")
    got = {r["url"]: (r["verdict"], r["n_rules_run"]) for r in url_rules.judge_urls(pages, rules).collect()}
    assert all(got[f"http://www.site{k}.com/a/x"] == ("block", 1) for k in range(0, 2000, 97))
    assert got["http://site5.com/b/"][0] == got["http://other.com/a/"][0] == "allow"
