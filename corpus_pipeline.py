"""A training corpus in five stages: quality rules, near duplicates, repeated substrings, benchmark leaks, packing.

Every stage works on all rows that its predecessor kept, and its result is written as Parquet and read again.  All
stages but the last return the columns of ``documents``; the last returns the pieces of token ids, packed.
"""

from __future__ import annotations

import functools
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from uncertain_patterns.llm import decontaminate, ngram_join, packing, quality, suffix_dedup
from uncertain_patterns.llm.queries import CAPACITY, END_ID, table, tokenizer_path
from uncertain_patterns.llm.storage import delete, recorded, shared_dir

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]
#: What the last stage over an input staged; its result is written before the next stage is called, which deletes it.
_spent: dict[tuple[str, str], list[str]] = {}


def _stage(work: Stage) -> Stage:
    """``work``, after the staged data of the stage before it is deleted."""

    @functools.wraps(work)
    def run_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        key = (spark.sparkContext.applicationId, sf_dir)
        delete(spark, _spent.pop(key, []))
        with recorded() as made:
            kept = work(spark, docs, sf_dir)
        _spent[key] = made
        return kept

    return run_stage


@_stage
def good_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality rules keep."""
    return quality.keep_good(docs)


@_stage
def one_of_each_class(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document of the least id of each class of near duplicates."""
    return ngram_join.first_of_each_class(docs)


@_stage
def without_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without strings that occur twice or more in what is left."""
    cut = suffix_dedup.dedup_substrings(docs)
    return cut.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else cut


@_stage
def without_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which no benchmark item is found."""
    return decontaminate.drop_leaking(docs, table(spark, sf_dir, "benchmark"))


@_stage
def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of token ids and their places in sequences."""
    return packing.pack_documents(docs, tokenizer_path("word_bpe_49k.json"), CAPACITY, END_ID)


STAGES: list[tuple[str, Stage]] = [
    ("quality rules", good_documents),
    ("n-gram Jaccard join", one_of_each_class),
    ("suffix-array dedup", without_repeats),
    ("benchmark decontamination", without_leaks),
    ("best-fit packing", packed),
]
#: The posterior of the vote model and the packing cannot be said in SQL; tests/llm holds the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``, each written and read again; what a stage read is deleted once its result is written."""
    docs, before = table(spark, sf_dir, "documents"), []
    for _, stage in STAGES:
        path = f"{shared_dir(spark)}/stage-{uuid.uuid4().hex[:12]}"
        kept = stage(spark, docs, sf_dir)
        kept.write.parquet(path)
        docs = spark.read.schema(kept.schema).parquet(path)
        delete(spark, before)
        before = [path]
    delete(spark, _spent.pop((spark.sparkContext.applicationId, sf_dir), []))
    return docs
