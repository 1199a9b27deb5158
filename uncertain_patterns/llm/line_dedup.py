"""Operator 5: duplicate lines or paragraphs, found by digests of normalised units.

A unit is a line, or a paragraph (lines up to an empty one).  Normalised (lower case, white space runs as one space),
its 128-bit digest groups it with its copies everywhere.  The earliest occurrence by (document, place) stays, all later
ones are removed; removed spans are offsets of the original text.  Digests are counted with map-side combination, and
only the repeated ones are joined back: very frequent ones, few by their count, by broadcast, so that a line that is in
every document is no hot spot (see ``hot_keys``).

Every unit with a word is taken, however short; ``least_words`` leaves shorter ones alone where a caller asks for it.
Defined cases: null text is empty and has no units; repeated rows are later occurrences of the first (rows of one id
are told apart by their place in the table); documents without an id come first; an empty table gives no rows; other
columns of the documents stay, those named like a result column come back with ``_input`` added to their names.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uncertain_patterns.llm.hot_keys import join_counted
from uncertain_patterns.llm.storage import frugal, set_aside, staged

LEAST_WORDS = 1
RESULT = ("removed", "n_removed_chars", "kept_text")
_cuts = {"line": re.compile(r"\n"), "paragraph": re.compile(r"\n[ \t\r]*\n\s*")}


def split_units(text: str, unit: str = "line") -> Iterator[tuple[int, int]]:
    """[start, end) of each unit, without what separates them."""
    start = 0
    for m in _cuts[unit].finditer(text):
        yield start, m.start()
        start = m.end()
    yield start, len(text)


def unit_digest(line: str, least_words: int = LEAST_WORDS) -> bytes | None:
    words = line.lower().split()
    return hashlib.blake2b(" ".join(words).encode(), digest_size=16).digest() if len(words) >= least_words else None


def long_units(docs: DataFrame, unit: str, least_words: int, id_col: str, text_col: str) -> DataFrame:
    """(row, doc_id, digest, start, end) of each unit, and a row without digest whose end is the text's length."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, 512):
                part = batch.slice(lo, 512)
                rows, ids, digests, starts, ends = [], [], [], [], []
                for row, doc_id, text in zip(*(c.to_pylist() for c in part.columns)):
                    text = text or ""
                    found = [(None, 0, len(text))]
                    found += [(d, s, e) for s, e in split_units(text, unit) if (d := unit_digest(text[s:e], least_words))]
                    for digest, start, end in found:
                        rows.append(row)
                        ids.append(doc_id)
                        digests.append(digest)
                        starts.append(start)
                        ends.append(end)
                yield pa.RecordBatch.from_arrays([pa.array(rows, pa.int64()), pa.array(ids, pa.int64()), pa.array(digests, pa.binary()), pa.array(starts, pa.int32()), pa.array(ends, pa.int32())], names=["row", "doc_id", "digest", "start", "end"])

    return docs.select("__row", F.col(id_col).cast("bigint"), F.col(text_col).cast("string")).mapInArrow(frugal(cut), "row bigint, doc_id bigint, digest binary, start int, end int")


def repeated_units(units: DataFrame) -> DataFrame:
    """(row, start, end) of every unit that is not its earliest occurrence; ``units``: a written table."""
    found = units.where("digest IS NOT NULL")
    rank = F.struct(F.col("doc_id").isNotNull().alias("known"), "doc_id", "row", "start")
    first = found.groupBy("digest").agg(F.count("*").alias("n"), F.min(rank).alias("first")).where("n > 1")
    first = first.select("digest", "n", F.col("first.row").alias("first_row"), F.col("first.start").alias("first_start"))
    later = join_counted(found.select("row", "digest", "start", "end"), first, ["digest"], units.count())
    return later.where((F.col("row") != F.col("first_row")) | (F.col("start") != F.col("first_start"))).select("row", "start", "end")


def dedup_units(docs: DataFrame, unit: str = "line", least_words: int = LEAST_WORDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with ``removed`` (sorted [start, end) spans of characters), ``n_removed_chars`` and ``kept_text``.

    A removed unit takes the separator after it along; at the end of a text, the one before it.
    """
    docs = set_aside(docs, (*RESULT, "__row", "__of"), but=text_col)
    numbered = staged(docs.withColumn("__row", F.monotonically_increasing_id()), "numbered")
    units = staged(long_units(numbered, unit, least_words, id_col, text_col), "units")
    spans = repeated_units(units).groupBy(F.col("row").alias("__of")).agg(F.array_sort(F.collect_list(F.struct("start", "end"))).alias("removed"))
    joined = numbered.join(spans, F.col("__row") == F.col("__of"), "left").drop("__row", "__of")
    kept = F.aggregate(
        "removed",
        F.struct(F.lit("").alias("text"), F.lit(0).alias("at")),
        lambda a, s: F.struct(F.concat(a["text"], F.substr(F.col(text_col), a["at"] + 1, s["start"] - a["at"])).alias("text"), (s["end"] + 1).alias("at")),
    )
    whole = F.when(F.col("removed").isNull(), F.col(text_col)).otherwise(F.concat(kept["text"], F.expr(f"substr(`{text_col}`, aggregate(removed, 0, (a, s) -> s.end + 1) + 1)")))
    return joined.withColumns({"kept_text": whole, "n_removed_chars": F.coalesce(F.aggregate("removed", F.lit(0), lambda a, s: a + s["end"] - s["start"]), F.lit(0)).cast("bigint")})


def removal_counts(docs: DataFrame, unit: str = "line", least_words: int = LEAST_WORDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_removed, n_removed_chars, removed_spans): what ``dedup_units`` removes, without moving a text."""
    numbered = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).withColumn("__row", F.monotonically_increasing_id())
    units = staged(long_units(numbered, unit, least_words, "doc_id", "text"), "units")
    spans = repeated_units(units).groupBy("row").agg(F.array_sort(F.collect_list(F.struct("start", "end"))).alias("spans"))
    joined = units.where("digest IS NULL").select("row", "doc_id").join(spans, "row", "left")
    empty = F.coalesce("spans", F.array().cast("array<struct<start:int,end:int>>"))
    return joined.select("doc_id", F.size(empty).cast("bigint").alias("n_removed"), F.aggregate(empty, F.lit(0).cast("bigint"), lambda a, s: a + s["end"] - s["start"]).alias("n_removed_chars"), F.to_json(empty).alias("removed_spans"))
