"""Duplicate, leak, quality, URL and chat operators against brute force on small tables."""

import hashlib
import random
import re
from collections import Counter, defaultdict

import numpy as np
import pytest


from uncertain_patterns.llm import chat, decontaminate, line_dedup, ngram_join, quality, queries, suffix_dedup, template, url_rules

WORDS = "the of and harbor quiet lantern meadow copper signal winter garden river stone cloud paper forest bridge candle market window".split()


def prose(rnd, n):
    return " ".join(rnd.choice(WORDS) + rnd.choice("abcdefgh") + rnd.choice("xyz") for _ in range(n))


def edited(rnd, text, k):
    words = text.split()
    for _ in range(k):
        words[rnd.randrange(len(words))] = "edited" + str(rnd.randrange(99))
    return " ".join(words)


def corpus(seed=1):
    rnd = random.Random(seed)
    base = [prose(rnd, rnd.randint(30, 150)) for _ in range(12)]
    rows = [*base, base[0], base[0], *(edited(rnd, base[1], 1) for _ in range(5)), edited(rnd, base[2], 9), "", None, "one two", "one two", "é" * 300 + base[3][:250], "漢" * 90 + base[3][:260]]
    return list(enumerate(rows))


def test_ngram_join_is_exact(spark, docs, tmp_path, monkeypatch):
    rows = corpus()
    sets = {}
    for i, t in rows:
        w = (t or "").lower().split()
        n = min(5, len(w))
        sets[i] = frozenset(tuple(w[k : k + n]) for k in range(len(w) - n + 1)) if w else frozenset()
    text = {i: t or "" for i, t in rows}
    alike = lambda a, b: text[a] == text[b] or bool(sets[a]) and 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b])
    links = {a: {text[b] for b, _ in rows if text[b] != text[a] and alike(a, b)} for a, _ in rows}
    root = {i: i for i, _ in rows}
    for _ in rows:
        for a, _ in rows:
            root[a] = min(root[b] for b, _ in rows if alike(a, b))
    for limit in (2048, 2):  # the second deals buckets into blocks
        monkeypatch.setattr(ngram_join, "BUCKET_BLOCK", limit)
        got = {r["doc_id"]: r for r in ngram_join.ngram_join(docs(rows, tmp_path / f"d{limit}")).collect()}
        assert {i: (r["class_id"], r["n_links"]) for i, r in got.items()} == {i: (root[i], len(links[i])) for i, _ in rows}
    kept = ngram_join.first_of_each_class(docs(rows, tmp_path / "k")).collect()
    assert sorted(r["doc_id"] for r in kept) == sorted(set(root.values()))
    assert ngram_join.ngram_join(docs([], tmp_path / "e")).count() == 0


@pytest.mark.parametrize("many", [50_000, 1])
def test_suffix_dedup_is_exact(spark, docs, tmp_path, monkeypatch, many):
    monkeypatch.setattr(suffix_dedup, "MANY_CONTEXTS", many)
    rnd = random.Random(4)
    shared = prose(rnd, 60)
    rows = [*corpus(), (100, prose(rnd, 20) + shared[:230] + prose(rnd, 20)), (101, shared), (102, "q" * 450), (103, shared[40:] + "é" + shared[40:])]
    data = {i: (t or "").encode() for i, t in rows}
    count = Counter(d[k : k + 200] for d in data.values() for k in range(len(d) - 199))
    df = docs(rows, tmp_path / "d")
    for r in suffix_dedup.removal_digests(df).collect():
        d = data[r["doc_id"]]
        spans = suffix_dedup.merge_spans([(k, k + 200) for k in range(len(d) - 199) if count[d[k : k + 200]] > 1])
        kept = suffix_dedup.kept_bytes(d, spans)
        assert (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) == (len(d), len(d) - len(kept), len(spans), hashlib.sha256(kept).hexdigest())
    cut = {r["doc_id"]: r["text"] for r in suffix_dedup.dedup_substrings(df).collect()}
    assert set(cut) == set(data) and cut[101] == "" and cut[5] == rows[5][1]


def test_leaks_are_found_and_clean_documents_stay(spark, docs, tmp_path):
    rnd = random.Random(6)
    items = [(k, prose(rnd, 25)) for k in range(5)] + [(5, None), (6, "rare pair")]
    bench = spark.createDataFrame(items, "item_id bigint, text string")
    clean = [(k, prose(rnd, 80)) for k in range(20)]
    dirty = [(50, prose(rnd, 30) + " " + items[0][1].upper() + ". " + prose(rnd, 30)), (51, edited(rnd, items[1][1], 4)), (52, " ".join(items[2][1].split()[:10] + ["added"] * 3 + items[2][1].split()[12:])), (53, "a Rare, pair!")]
    df = docs([*clean, *dirty, (60, None), (61, "")])
    got = decontaminate.find_leaks(df, bench).collect()
    assert {(r["doc_id"], r["item_id"]) for r in got} == {(50, 0), (51, 1), (52, 2), (53, 6)}
    r = next(r for r in got if r["doc_id"] == 50)
    assert r["score"] == 1.0 and dirty[0][1][r["start"] : r["end"]].rstrip(".") == items[0][1].upper()
    assert sorted(x["doc_id"] for x in decontaminate.drop_leaking(df, bench).collect()) == [*range(20), 60, 61]
    assert decontaminate.find_leaks(df, bench.limit(0)).count() == 0


@pytest.mark.parametrize("every", [4, 5])
def test_an_intact_copy_does_not_hide_an_edited_one(spark, docs, every):
    rnd = random.Random(9)
    item = prose(rnd, 40)
    changed = " ".join("changed" if k % every == every - 1 else w for k, w in enumerate(item.split()))
    rows = [(1, f"{prose(rnd, 50)} {item} {prose(rnd, 50)}"), (2, f"{prose(rnd, 50)} {changed} {prose(rnd, 50)}"), (3, prose(rnd, 90)), *((k, item) for k in range(10, 14))]
    bench = spark.createDataFrame([(7, item)], "item_id bigint, text string")
    got = {r["doc_id"]: r["score"] for r in decontaminate.find_leaks(docs(rows), bench).collect()}
    assert set(got) == {1, 2, 10, 11, 12, 13} and got[1] == 1 and 0.5 <= got[2] < 0.75
    assert [r["doc_id"] for r in decontaminate.drop_leaking(docs(rows), bench).collect()] == [3]


def test_copies_after_each_other_are_each_reported(spark, docs):
    rnd = random.Random(10)
    item, between = prose(rnd, 20), prose(rnd, 5)
    bench = spark.createDataFrame([(7, item)], "item_id bigint, text string")
    text = f"{item} {between} {edited(rnd, item, 2)} {item}"
    got = sorted(tuple(r) for r in decontaminate.find_leaks(docs([(1, text)]), bench).select("start", "end").collect())
    assert len(got) == 3 and text[slice(*got[0])] == text[slice(*got[2])] == item


def test_alignment_against_the_plain_table():
    rnd = random.Random(8)
    for _ in range(60):
        a, b = ([rnd.randrange(4) for _ in range(rnd.randint(1, 9))] for _ in range(2))
        h = defaultdict(int)
        for i in range(1, len(a) + 1):
            for j in range(1, len(b) + 1):
                h[i, j] = max(0, h[i - 1, j - 1] + (2 if a[i - 1] == b[j - 1] else -1), h[i - 1, j] - 1, h[i, j - 1] - 1)
        assert decontaminate.align(np.array(a), np.array(b))[0] == max(h.values())


def test_the_bound_on_an_alignment_holds():
    rnd = random.Random(11)
    for _ in range(200):
        a, b = (np.array([rnd.randrange(6) for _ in range(rnd.randint(1, 12))]) for _ in range(2))
        assert decontaminate.most(a, b) >= decontaminate.align(a, b)[0]


def test_lines_keep_their_first_occurrence(spark, docs):
    line = "a line of more than five words"
    rows = [(2, f"{line}\nother\n{line.upper()}"), (1, f"x\n{line}"), (3, None), (4, "short line\nshort line")]
    got = {r["doc_id"]: r for r in line_dedup.dedup_units(docs(rows), least_words=5).collect()}
    assert got[1]["kept_text"] == rows[1][1] and got[2]["kept_text"] == "other\n" and got[4]["kept_text"] == rows[3][1]
    assert got[3]["kept_text"] is None
    counts = {r["doc_id"]: (r["n_removed"], r["n_removed_chars"]) for r in line_dedup.removal_counts(docs(rows), least_words=5).collect()}
    assert counts == {1: (0, 0), 2: (2, 2 * len(line)), 3: (0, 0), 4: (0, 0)}


def test_the_query_takes_short_lines_too(spark, docs, tmp_path):
    rows = [(1, "Read more\nAll rights reserved.\n\n \n" + "漢" * 300), (2, "read  MORE\n\n \nown\n" + "漢" * 300), (3, "All rights reserved."), (4, None), (5, "\n\n")]
    docs(rows, tmp_path / "documents.parquet")
    seen, want = set(), {}
    for i, text in rows:
        units = [" ".join(line.lower().split()) for line in (text or "").split("\n")]
        lines = list(zip((text or "").split("\n"), units))
        gone = []
        for line, unit in lines:
            if unit and unit in seen:
                gone.append(len(line))
            seen.add(unit)
        want[i] = (len(gone), sum(gone))
    got = {r["doc_id"]: (r["n_removed"], r["n_removed_chars"]) for r in queries.QUERIES["op5_line_dedup"](spark, str(tmp_path)).collect()}
    assert got == want == {1: (0, 0), 2: (2, 310), 3: (1, 20), 4: (0, 0), 5: (0, 0)}


def measures(text):
    text = text or ""
    words, seen, doubled = re.findall(r"[^\x20\x09-\x0D]+", text), set(), 0
    for line in text.split("\n"):
        if re.search(r"[^\x20\x09-\x0D]", line):
            doubled += line in seen
            seen.add(line)
    count = Counter(tuple(words[k : k + 3]) for k in range(len(words) - 2))
    covered = {k + d for k in range(len(words) - 2) if count[tuple(words[k : k + 3])] > 1 for d in range(3)}
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), doubled, len(covered)


def test_quality_measures_and_votes(spark, docs):
    rnd = random.Random(3)
    good = [(k, ". ".join(prose(rnd, 12).capitalize() for _ in range(8)) + ".") for k in range(60)]
    bad = [(100 + k, " ".join(w.upper() + "!!" + "#" for w in prose(rnd, 80).split())) for k in range(20)]
    odd = [(200, None), (201, ""), (202, "a a a a a"), (203, " a b  c\n\na b c\x0b\x1fx\n a b c d\n"), (204, "x y x y x y z\nq\nq")]
    judged = quality.judge_quality(docs([*good, *bad, *odd])).collect()
    for r in judged:
        n = measures(r["text"])
        assert tuple(r[c] for c in quality.FEATURES) == n
        assert r["base_failed"] == (n[0] < 50 or 100 * n[4] > 50 * n[0])
        assert r["kept"] == (r["doc_id"] < 100)
    assert quality.judge_quality(docs([])).count() == 0


def test_url_verdicts(spark):
    urls = ["http://A.Example.com/en/70?x", "https://x.com/en/1", "http://a.net/de/8#t", "http://example.net/de/8", "ftp://org/es/", "no url", None, "http://evilcom/en/", "http://b.org/login", "http://1.2.3.4/x", "http://q.com", "http://ex.com/EN/7"]
    rows = {r["url"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in url_rules.judge_urls(spark.createDataFrame([(u,) for u in urls], "url string"), url_rules.CONTRACT_RULES + url_rules.GENERIC_RULES).collect()}
    assert [rows[u] for u in urls] == [
        ("a.example.com", "/en/70", "example.com/en/7", "allow"),
        ("x.com", "/en/1", "com/en/", "block"),
        ("a.net", "/de/8", "net/de/", "allow"),
        ("example.net", "/de/8", "example.net/de/8", "block"),
        ("org", "/es/", "org/es/", "block"),
        ("", "", None, "allow"),
        ("", "", None, "allow"),
        ("evilcom", "/en/", None, "allow"),
        ("b.org", "/login", "login", "block"),
        ("1.2.3.4", "/x", "address", "block"),
        ("q.com", "", None, "allow"),
        ("ex.com", "/EN/7", None, "allow"),
    ]


def test_chat_round_trip_and_escapes():
    rnd = random.Random(1)
    pool = [*chat.CONTROL, *"␛</s>[INST] ]aé\n"]
    some = lambda: "".join(rnd.choice(pool) for _ in range(rnd.randint(0, 9)))
    run = template.compile_template(chat.TEMPLATE)
    for _ in range(800):
        turns = [(rnd.choice(["user", "assistant", "system", "", "us[ROLE]er"]), some()) for _ in range(rnd.randint(0, 5))]
        chunks = list(run({"messages": iter({"role": chat.escape(r), "text": chat.escape(t)} for r, t in turns)}))
        out = "".join(c for c, _ in chunks)
        cuts = sorted(rnd.randint(0, len(out)) for _ in range(4))
        assert list(chat.parse_turns(out[a:b] for a, b in zip([0, *cuts], [*cuts, len(out)]))) == turns
        assert "".join(chat.unescape(c) for c, learn in chunks if learn) == "".join(t for r, t in turns if r == "assistant")


def test_chat_in_parts(spark, monkeypatch):
    monkeypatch.setattr(chat, "PART_CHARS", 50)
    rows = [(1, t, "user" if t % 2 == 0 else "assistant", f"turn {t} " * 4) for t in range(30)] + [(2, 0, None, None), (None, 0, "user", "x")]
    df = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string")
    got = {r["conv_id"]: r for r in chat.conversation_digests(chat.format_conversations(df)).collect()}
    assert got[1]["n_turns"] == 30 and got[2]["n_turns"] == 1 and got[None]["n_turns"] == 1
    whole = "".join(f"{r}\n{t}\n" for _, _, r, t in rows[:30])
    assert got[1]["turns_sha256"] == hashlib.sha256(whole.encode()).hexdigest()


def test_template_language():
    run = lambda s, **c: "".join(t for t, _ in template.compile_template(s)(c))
    assert template.parse_template("{{ 1 + 2 ~ 'x' }}{% if false %}a{% else %}b{% endif %}") == [("text", "3xb")]
    assert run("{% for m in ms %}{{ loop.index }}{{ m.r | upper }}{% if not loop.last %}, {% endif %}{% endfor %}", ms=[{"r": "a"}, {"r": "b"}]) == "1A, 2B"
    assert run("{% set x = 3 %}{{ x * 2 if x > 2 else 0 }}") == "6"
    assert run("{{ x.__class__ }}", x={}) == ""
    for bad in ("{% for x in %}", "{{ f() }}", "{% if x %}", "{{ x | eval }}", "{% import os %}"):
        with pytest.raises(template.TemplateError):
            template.compile_template(bad)
