"""Operator 10: quality rules combined by weak supervision (DataFrame functions only).

Each rule looks at one kind of evidence and votes good (1), bad (-1) or abstains (0) on a document: between its two
limits, or where it has too little to go by.  Rules overlap (a text of table cells has few plain words, few function
words and many symbols) and none is made of others.  Votes of all documents are counted by pattern; the patterns, at
most 3 to the number of rules whatever the corpus, are what expectation maximisation needs to estimate without labels
how often each rule says what on good and on bad documents, and the share of good ones.  A document is kept when the
posterior probability that it is good reaches the threshold, so reliable rules overrule unreliable ones either way.

Defined cases: null or empty text has no words and fails the base test; repeated rows are judged alike; an empty table
gives no rows and the prior accuracies; other columns stay as they are, those named like a result column come back
with ``_input`` added to their names; a text is judged whole, however long.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from uncertain_patterns.llm.storage import set_aside, staged

WORD = r"[^\x20\x09-\x0D]+"
SYMBOL_CLASS = r"[#*$%&|<>]"
#: A stretch of letters with one mark of punctuation at most, at its end.
PLAIN_WORD = r"(?<![^\x20\x09-\x0D])\p{L}+[.,;:!?]?(?![^\x20\x09-\x0D])"
#: Very common words of English, German, Spanish and French.
_COMMON = """the of and to in is that for it was with as on be at by this have from or not are
der die das und ist nicht ein eine zu von mit auf den im sich dem
de la que el en y los del se las un por con no una su para es al
le les des et est une dans du pour qui au par sur pas plus"""
FUNCTION_WORDS = sorted({f(w) for w in _COMMON.split() for f in (str, str.capitalize)})
LEAST_WORDS = 50
FEATURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def let(value: Column, use: Callable[[Column], Column]) -> Column:
    """``use`` of a value that is computed once, however often ``use`` names it."""
    return F.get(F.transform(F.array(value), use), F.lit(0))


def with_features(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """``docs`` with the counts of FEATURES, base_failed, and the helpers that votes use; projections only.

    A window of three words is known by its 64-bit hash.
    """
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    count = lambda pattern: F.regexp_count(text, F.lit(pattern))
    # characters of white space other than these six are word characters
    out = docs.withColumn("_words", F.array_remove(F.split(text, r"[\x20\x09-\x0D]+"), ""))
    n = F.size("_words")
    windows = F.transform(F.arrays_zip(F.slice("_words", 1, n - 2), F.slice("_words", 2, n - 2), F.slice("_words", 3, n - 2)), lambda w: F.xxhash64(w))
    out = out.withColumn("_windows", F.when(n >= 3, windows).otherwise(F.array().cast("array<bigint>")))
    lines = F.filter(F.split(text, "\n"), lambda line: F.rlike(line, F.lit(WORD)))
    out = out.withColumns(
        {
            "n_words": n.cast("bigint"),
            "word_chars": F.length(F.array_join("_words", "")).cast("bigint"),
            "n_symbols": count(SYMBOL_CLASS).cast("bigint"),
            "n_dup_lines": let(lines, lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("bigint"),
            "n_repeat_words": F.when(F.size(F.array_distinct("_windows")) < F.size("_windows"), repeated_cover(F.col("_windows"))).otherwise(F.lit(0)).cast("bigint"),
            "_caps": count(r"\p{Lu}"),
            "_marks": count("[!?]"),
            "_stops": count("[.]"),
            "_digits": count("[0-9]"),
            "_plain": count(PLAIN_WORD),
            "_lines": F.size(lines),
            "_function_words": F.size(F.array_intersect("_words", F.array(*(F.lit(w) for w in FUNCTION_WORDS)))),
        }
    )
    failed = (F.col("n_words") < LEAST_WORDS) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    return out.drop("_words", "_windows").withColumn("base_failed", failed)


def repeated_cover(windows: Column) -> Column:
    """Words in windows that occur twice or more: sorted with their places, windows like a neighbour's are repeated;
    in order of place, each adds the words up to the next one, three at most."""
    placed = F.sort_array(F.transform(windows, lambda w, i: F.struct(w.alias("w"), i.alias("i"))))
    like = lambda s, x, k: F.coalesce(F.get(s, k)["w"] == x["w"], F.lit(False))
    repeated = let(placed, lambda s: F.sort_array(F.array_compact(F.transform(s, lambda x, k: F.when(like(s, x, k - 1) | like(s, x, k + 1), x["i"])))))
    added = let(repeated, lambda s: F.transform(s, lambda i, k: F.coalesce(F.least(F.get(s, k + 1) - i, F.lit(3)), F.lit(3))))
    return F.aggregate(added, F.lit(0), lambda a, x: a + x)


def default_votes() -> dict[str, Column]:
    """Rules by name: each a measure with a limit from which it says good and one from which it says bad."""
    words, chars = F.greatest(F.col("n_words"), F.lit(1)), F.greatest(F.col("word_chars"), F.lit(1))
    vote = lambda good, bad: F.when(bad, -1).when(good, 1).otherwise(0)
    low = lambda m, good, bad: let(m, lambda x: vote(x <= good, x >= bad))
    high = lambda m, good, bad: let(m, lambda x: vote(x >= good, x < bad))
    length, stops = F.col("word_chars") / words, F.col("_stops") / words
    return {
        "symbols": low(F.col("n_symbols") / words, 0.02, 0.10),
        "capitals": low(F.col("_caps") / chars, 0.15, 0.40),
        "exclaims": low(F.col("_marks") / words, 0.05, 0.30),
        "digits": low(F.col("_digits") / chars, 0.05, 0.30),
        "repeats": low(F.col("n_repeat_words") / words, 0.05, 0.35),
        "same lines": let(F.col("n_dup_lines") / F.greatest(F.col("_lines"), F.lit(1)), lambda x: vote((x == 0) & (F.col("_lines") > 2), x > 0.30)),
        "plain words": high(F.col("_plain") / words, 0.80, 0.50),
        "function words": high(F.col("_function_words"), 4, 1),
        "word length": let(length, lambda x: vote((x >= 3) & (x <= 8), (x < 2) | (x > 12))),
        "sentences": let(stops, lambda x: vote((x >= 0.01) & (x <= 0.25), (x < 0.002) | (x > 0.5))),
    }


@dataclass(frozen=True)
class VoteModel:
    """P(good) and, by rule, P(vote | good) and P(vote | bad) for the votes -1, 0, 1."""

    good: float
    given_good: dict[str, tuple[float, float, float]]
    given_bad: dict[str, tuple[float, float, float]]

    def posterior(self, votes: tuple[int, ...], names: list[str]) -> float:
        """P(good) after the votes of the rules of these names."""
        odds = math.log(self.good / (1 - self.good)) + sum(math.log(self.given_good[n][v + 1] / self.given_bad[n][v + 1]) for n, v in zip(names, votes))
        return 1 / (1 + math.exp(-max(-500.0, min(500.0, odds))))

    def log_odds(self, votes: dict[str, Column]) -> Column:
        """Of good against bad, as a column; each vote is named once."""
        total = F.lit(math.log(self.good / (1 - self.good)))
        for name, vote in votes.items():
            ratios = F.array(*(F.lit(math.log(g / b)) for g, b in zip(self.given_good[name], self.given_bad[name])))
            total = total + F.get(ratios, vote + 1)
        return total


#: What is taken of every rule before any document is seen: votes (bad, abstains, good) of good and of bad documents,
#: and the share of good ones.  A rule is right more often than wrong; that alone fixes which class is the good one.
START, START_GOOD = {"good": (0.02, 0.18, 0.80), "bad": (0.50, 0.25, 0.25)}, 0.9
#: The start counts as so many documents of each class, which keeps probabilities inside (0, 1).
PRIOR_DOCUMENTS = 2.0


def fit_votes(patterns: list[tuple[tuple[int, ...], int]], names: list[str], rounds: int = 60) -> VoteModel:
    """Expectation maximisation over counted vote patterns: each class has a probability of each vote of each rule, votes
    are independent given the class."""
    model = VoteModel(START_GOOD, {n: START["good"] for n in names}, {n: START["bad"] for n in names})
    for _ in range(rounds):
        sums = {c: {n: [PRIOR_DOCUMENTS * x for x in START[c]] for n in names} for c in START}
        total = {"good": PRIOR_DOCUMENTS * START_GOOD, "bad": PRIOR_DOCUMENTS * (1 - START_GOOD)}
        for votes, count in patterns:
            p = model.posterior(votes, names)
            for c, w in (("good", p * count), ("bad", (1 - p) * count)):
                total[c] += w
                for n, v in zip(names, votes):
                    sums[c][n][v + 1] += w
        given = {c: {n: tuple(x / sum(s) for x in s) for n, s in sums[c].items()} for c in sums}
        model = VoteModel(total["good"] / (total["good"] + total["bad"]), given["good"], given["bad"])
    return model


def learn_votes(scored: DataFrame, votes: dict[str, Column]) -> VoteModel:
    """The model of the votes on the documents that pass the base test."""
    names = list(votes)
    counted = scored.groupBy("base_failed", *(v.alias(f"v{i}") for i, v in enumerate(votes.values()))).count()
    return fit_votes(sorted((tuple(r[1:-1]), r[-1]) for r in counted.collect() if not r["base_failed"]), names)


RESULT = (*FEATURES, "base_failed", "votes", "posterior", "kept")
HELPERS = ("_words", "_windows", "_caps", "_marks", "_stops", "_digits", "_plain", "_lines", "_function_words", "_once")


def judge_quality(docs: DataFrame, text_col: str = "text", threshold: float = 0.5, keep_columns: bool = True) -> DataFrame:
    """``docs`` (or, without ``keep_columns``, all columns but the text) with FEATURES, base_failed, votes (rule -> vote),
    posterior and kept.

    With ``keep_columns`` nothing is written: one pass counts vote patterns, and the result is a projection of ``docs``,
    so that no text is staged or shuffled.  Without, the measures are staged, which saves the second pass.
    """
    docs = set_aside(docs, (*RESULT, *HELPERS), but=text_col)
    measured = with_features(docs, text_col)
    if not keep_columns:
        measured = staged(measured.drop(text_col), "quality").withColumn("_once", F.lit(0))
    else:
        # a condition on ``kept`` is not to be pushed below the measures, which it would compute once more for each use
        measured = measured.withColumn("_once", F.monotonically_increasing_id())
    votes = default_votes()
    model = learn_votes(measured, votes)
    out = measured.withColumn("posterior", 1 / (1 + F.exp(-model.log_odds(votes))))
    out = out.withColumn("kept", ~F.col("base_failed") & (F.col("posterior") >= threshold) & (F.col("_once") >= 0))
    listed = F.create_map(*(x for name, vote in votes.items() for x in (F.lit(name), vote)))
    return out.withColumn("votes", listed).drop(*HELPERS)


def keep_good(docs: DataFrame, text_col: str = "text", threshold: float = 0.5) -> DataFrame:
    """The rows of ``docs`` that are kept, with its own columns whatever their names."""
    free = set_aside(docs, (*RESULT, *HELPERS), but=text_col).columns
    kept = judge_quality(docs, text_col, threshold).where("kept")
    return kept.select(*(F.col(f"`{f}`").alias(c) for f, c in zip(free, docs.columns)))


def contract_columns(judged: DataFrame) -> DataFrame:
    return judged.select("doc_id", *FEATURES, "base_failed", "kept", F.round("posterior", 6).alias("posterior"))
