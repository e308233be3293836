"""The corpus pipeline: five stages over ``documents``, each written as Parquet before the next reads it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gausplit.llm.common import cut, drop, read, scope
from gausplit.llm.decontam import clean
from gausplit.llm.jaccard_join import one_of_each
from gausplit.llm.line_dedup import dedup_lines
from gausplit.llm.packing import pack
from gausplit.llm.quality_rules import keep_good

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the rules and their language's perplexity band keep."""
    return keep_good(docs, read(spark, sf_dir, "labels"))


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document, without later occurrences of three-line windows; n_chars follows the text."""
    return dedup_lines(docs).withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType)).select(*docs.columns)


def ngram_jaccard(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates: the one with the smallest id."""
    return one_of_each(docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no copy of a benchmark item."""
    return clean(docs, read(spark, sf_dir, "benchmark").select(F.col("item_id").cast("long"), "text"))


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token pieces of all documents and their places in sequences."""
    return pack(docs.select("doc_id", "text"))


STAGES: list[tuple[str, Stage]] = [
    ("quality_rules", quality_rules),
    ("line_dedup", line_dedup),
    ("ngram_jaccard", ngram_jaccard),
    ("decontamination", decontaminate),
    ("packing", packing),
]

#: SQL cannot express the perplexity model, the alignment or the tokenizer.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the ``documents`` table of ``sf_dir``."""
    docs, old = read(spark, sf_dir, "documents"), []
    for name, stage in STAGES[:-1]:
        with scope() as used:
            docs = cut(stage(spark, docs, sf_dir), f"pipeline-{name}")
        drop(spark, [*old, *used[:-1]])  # what this stage read and wrote on its way
        old = used[-1:]
    return STAGES[-1][1](spark, docs, sf_dir)
