"""The pipeline's stages against brute force, each on its own input."""

import random
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from uncertain_patterns.llm import packing, suffix_dedup
from uncertain_patterns.llm.queries import CAPACITY, END_ID, tokenizer_path
from uncertain_patterns.llm.word_encoder import WordEncoder

from test_cases import best_local
from test_texts import edited, measures, prose

corpus_pipeline = pytest.importorskip("corpus_pipeline")


def shingles(text):
    w = (text or "").lower().split()
    n = min(5, len(w))
    return {tuple(w[k : k + n]) for k in range(len(w) - n + 1)} if w else set()


@pytest.fixture(scope="module")
def stages(spark, tmp_path_factory):
    """The input and the result of every stage."""
    rnd, folder = random.Random(21), tmp_path_factory.mktemp("pipeline")
    item, shared = prose(rnd, 24), prose(rnd, 55)
    sentences = lambda n: ". ".join(prose(rnd, 11).capitalize() for _ in range(n)) + " of the and to."
    base = [sentences(rnd.randint(6, 14)) for _ in range(40)]
    texts = [*base, base[0], edited(rnd, base[1], 1), f"{sentences(4)} {shared} {sentences(4)}", f"{sentences(5)} {shared}", f"{sentences(3)} {item} {sentences(3)}", f"{sentences(3)} {edited(rnd, item, 4)} {sentences(3)}"]
    texts += [" ".join(w + "###" for w in prose(rnd, 90).split()) for _ in range(6)] + ["too short", "", None, "same words here " * 60]
    rows = [(k, t, "en", "s", len(t) if t is not None else None) for k, t in enumerate(texts)]
    spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint").write.parquet(str(folder / "documents.parquet"))
    spark.createDataFrame([(1, item), (2, prose(rnd, 20))], "item_id bigint, text string").write.parquet(str(folder / "benchmark.parquet"))
    docs, seen = spark.read.parquet(str(folder / "documents.parquet")), []
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        kept = stage(spark, docs, str(folder))
        kept.write.parquet(str(folder / f"out{k}"))
        out = spark.read.schema(kept.schema).parquet(str(folder / f"out{k}"))
        seen.append((docs.collect(), out.collect(), docs.columns, out.columns))
        docs = out
    whole = corpus_pipeline.run(spark, str(folder))
    return {"seen": seen, "item": item, "whole": whole.collect(), "columns": whole.columns}


def test_stages_but_the_last_keep_the_columns(stages):
    for before, after, old, new in stages["seen"][:-1]:
        assert old == new and 0 < len(after) <= len(before)


def test_quality_rules(stages):
    before, after, *_ = stages["seen"][0]
    passed = {r["doc_id"] for r in before if (n := measures(r["text"]))[0] >= 50 and 100 * n[4] <= 50 * n[0]}
    assert {r["doc_id"] for r in after} == {i for i in passed if "###" not in before[[r["doc_id"] for r in before].index(i)]["text"]}


def test_near_duplicates(stages):
    before, after, *_ = stages["seen"][1]
    sets = {r["doc_id"]: shingles(r["text"]) for r in before}
    root = {i: i for i in sets}
    for _ in sets:
        for a in sets:
            root[a] = min(root[b] for b in sets if 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]))
    assert sorted(r["doc_id"] for r in after) == sorted(set(root.values())) and len(after) < len(before)


def test_repeated_substrings(stages):
    before, after, *_ = stages["seen"][2]
    data = {r["doc_id"]: r["text"].encode() for r in before}
    count = Counter(d[k : k + 200] for d in data.values() for k in range(len(d) - 199))
    want = {}
    for i, d in data.items():
        spans = suffix_dedup.merge_spans([(k, k + 200) for k in range(len(d) - 199) if count[d[k : k + 200]] > 1])
        want[i] = suffix_dedup.kept_bytes(d, [suffix_dedup.whole_characters(d, *s) for s in spans]).decode()
    got = {r["doc_id"]: r["text"] for r in after}
    assert got == want and all(r["n_chars"] == len(r["text"]) for r in after)
    assert sum(len(t) for t in got.values()) < sum(len(d) for d in data.values())


def test_benchmark_leaks(stages):
    before, after, *_ = stages["seen"][3]
    item = stages["item"].split()
    clean = {r["doc_id"] for r in before if best_local(item, r["text"].replace(".", " ").lower().split()) < 0.5 * 2 * len(item)}
    assert {r["doc_id"] for r in after} == clean and len(clean) == len(before) - 2


def test_packing(stages):
    before, after, *_ = stages["seen"][4]
    encoder, pieces = WordEncoder(tokenizer_path("word_bpe_49k.json")), defaultdict(dict)
    sequences = defaultdict(list)
    for r in after:
        pieces[r["doc_id"]][r["piece"]] = r
        sequences[r["sequence_id"]].append((r["offset"], r["length"]))
    for r in before:
        payload = encoder.encode([r["text"] or ""], END_ID)[0]
        cut = [payload[k : k + 4 * CAPACITY] for k in range(0, len(payload), 4 * CAPACITY)]
        assert [(p["length"], p["ids_crc32"]) for _, p in sorted(pieces[r["doc_id"]].items())] == [(len(c) // 4, zlib.crc32(c)) for c in cut]
    for places in sequences.values():
        at = 0
        for offset, length in sorted(places):
            assert offset == at
            at += length
        assert at <= CAPACITY
    assert len(sequences) == packing.lower_bound(np.array([r["length"] for r in after]), CAPACITY)


def test_run_gives_the_last_stage(stages):
    key = lambda rows: sorted((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in rows)
    assert key(stages["whole"]) == key(stages["seen"][-1][1]) and stages["columns"] == stages["seen"][-1][3]
