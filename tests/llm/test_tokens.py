"""Token operators against the tokenizers library, packing and token files against their definitions."""

import random
import zlib
from collections import defaultdict

import numpy as np
import pytest
from tokenizers import Tokenizer

from uncertain_patterns.llm import packing, storage, token_counts, token_files
from uncertain_patterns.llm.queries import tokenizer_path
from uncertain_patterns.llm.word_encoder import WordEncoder

BYTES, WORDS = tokenizer_path("byte_bpe_50k.json"), tokenizer_path("word_bpe_49k.json")


def odd_texts(n):
    rnd = random.Random(n)
    pool = [chr(c) for c in range(1, 0x3000)] + list(" \t\n\x0b\x1c\x85\xa0'strvemlld  aaAΣςİßé<|>漢字🙂") * 60
    fixed = ["", "a" * 5000, "ab " * 3000, "<|endoftext|> hi <|startoftext|><|endoftext|>", "x<|endoftext|>", "I'LL we'll 'Sa's", "a   b", "\n  a", "a  "]
    return ["".join(rnd.choice(pool) for _ in range(rnd.randint(0, 40))) for _ in range(n)] + fixed


def test_counts_are_the_librarys():
    texts, library = odd_texts(1500), Tokenizer.from_file(BYTES)
    assert token_counts.MergeTable(BYTES).count_texts(texts) == [len(e.ids) for e in library.encode_batch(texts, add_special_tokens=False)]


def test_ids_are_the_librarys():
    texts, encoder = odd_texts(1500), WordEncoder(WORDS)
    want = [np.array(e.ids, "<u4").tobytes() for e in encoder.library.encode_batch(texts, add_special_tokens=False)]
    assert encoder.encode(texts) == want


def test_counts_of_nulls_and_repeated_rows(spark, docs):
    rows = token_counts.token_counts(docs([(1, None), (2, ""), (2, ""), (None, "hi there")]), BYTES).collect()
    assert sorted((r["doc_id"] or 0, r["n_bytes"], r["n_tokens"]) for r in rows) == [(0, 8, 2), (1, 0, 0), (2, 0, 0), (2, 0, 0)]
    assert token_counts.token_counts(docs([]), BYTES).count() == 0


def test_files_round_trip(spark, docs):
    texts = {i: f"word{i} " * (i % 7) for i in range(40)} | {40: None, 41: "long " * 9000}
    df = docs([*texts.items(), (7, "again"), (None, "no id")])
    folder, manifest = token_files.write_token_files(df, WORDS)
    rows = token_files.read_token_files(spark, folder, manifest, with_ids=True).collect()
    assert len(rows) == 44
    encoder, at = WordEncoder(WORDS), 0
    for r in sorted(rows, key=lambda r: r["start"]):
        assert r["start"] == at and r["ids"][-1] == 1 and r["n_tokens"] == len(r["ids"])
        assert r["ids_crc32"] == zlib.crc32(np.array(r["ids"], "<u4").tobytes())
        at += r["n_tokens"]
    ids = [r["doc_id"] for r in sorted(rows, key=lambda r: r["start"])]
    assert ids == sorted(ids, key=lambda i: (i is not None, i or 0))
    by_id = {r["doc_id"]: r["ids"] for r in rows}
    for i in (3, 40, 41):
        assert np.array(by_id[i], "<u4").tobytes() == encoder.encode([texts[i] or ""], 1)[0]
        assert [x.tolist() for x in token_files.read_document(spark, folder, manifest, i)] == [by_id[i]]
    assert len(token_files.read_document(spark, folder, manifest, 7)) == 2
    empty = token_files.write_token_files(docs([]), WORDS)
    assert token_files.read_token_files(spark, *empty).count() == 0


def test_best_fit_and_bound():
    rnd = np.random.default_rng(1)
    for _ in range(30):
        sizes = rnd.integers(1, 101, rnd.integers(1, 60))
        bins, offsets = packing.best_fit_decreasing(sizes, 100)
        used = defaultdict(list)
        for s, b, o in zip(sizes, bins, offsets):
            used[b].append((o, s))
        for places in used.values():
            at = 0
            for o, s in sorted(places):
                assert o == at
                at += s
            assert at <= 100
        assert packing.lower_bound(sizes, 100) <= len(used)
    assert packing.lower_bound(np.array([60] * 5), 100) == 5


def test_no_piece_is_lost_when_partitions_never_become_one(spark, monkeypatch):
    monkeypatch.setattr(packing, "PARTITION_PIECES", 1)
    pieces = spark.createDataFrame([(k, 3) for k in range(6)], "doc_id bigint, length bigint")
    out = packing.pack(pieces, 10).collect()
    assert sorted(r["doc_id"] for r in out) == list(range(6))
    held = defaultdict(list)
    for r in out:
        held[r["sequence_id"]].append(r["offset"])
    assert all(sorted(o) == [3 * k for k in range(len(o))] and len(o) <= 3 for o in held.values())


def test_packing_places_every_token_once(spark, docs):
    rnd = random.Random(2)
    rows = [(i, "stone river " * rnd.randint(0, 120)) for i in range(150)] + [(3, "stone"), (200, None), (201, "cloud " * 1000)]
    out = packing.pack_documents(docs(rows), WORDS, capacity=256).collect()
    sequences = defaultdict(list)
    for r in out:
        sequences[r["sequence_id"]].append((r["offset"], r["length"]))
        assert r["start"] == 256 * r["piece"]
    for places in sequences.values():
        at = 0
        for o, n in sorted(places):
            assert o == at
            at += n
        assert at <= 256
    total = sum(r["length"] for r in out)
    assert total == sum(len(p) // 4 for p in WordEncoder(WORDS).encode([t or "" for _, t in rows], 1))
    bound = packing.lower_bound(np.array([r["length"] for r in out]), 256)
    assert bound <= len(sequences) <= 1.05 * bound + 1
    assert packing.pack_documents(docs([]), WORDS).count() == 0


def test_shared_folder_of_the_session(spark):
    with storage.recorded() as made:
        kept = storage.staged(spark.range(3), "x")
    assert made[0].startswith(storage.shared_dir(spark)) and kept.count() == 3
    other = storage.staged(spark.range(4), "y")
    storage.delete(spark, made)
    assert made == [] and other.count() == 4  # only what was recorded goes


def test_columns_of_taken_names_are_set_aside(spark):
    df = spark.createDataFrame([(1, 2, 3, 4)], "a int, Kept int, kept_input int, text int")
    assert storage.set_aside(df, ("kept", "text"), but="text").columns == ["a", "Kept_input_input", "kept_input", "text"]
