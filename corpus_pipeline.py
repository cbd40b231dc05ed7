"""A training corpus from ``documents``: five stages, each written as Parquet before the next reads it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from spanforest.llm import contamination, langid, lines, packing, simhash
from spanforest.llm.queries import PACKING_TOKENIZER, tokenizer_path
from spanforest.session import stage

#: Most ids to drop that are broadcast (8 bytes each); beyond it the documents are shuffled by id.
BROADCAST_IDS = 1_000_000


def without(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """``docs`` less the rows whose doc_id is in ``ids(id)``; rows without an id stay."""
    gone = stage(ids.filter("id is not null").distinct(), "dropped")
    side = F.broadcast(gone) if gone.count() <= BROADCAST_IDS else gone
    return docs.join(side, docs.doc_id == side.id, "left_anti")


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents without a letter and those that no language model of the corpus explains."""
    found = langid.predict_languages(docs, docs.filter("lang is not null"))
    return without(docs, found.filter("rejected").select("id"))


def repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Cuts later copies of line runs out of the texts; a document of nothing else goes."""
    cut = lines.deduplicate_lines(docs).filter((F.col("n_deleted") == 0) | (F.col("n_deleted") < F.col("n_lines")))
    return cut.withColumn("n_chars", F.when(F.col("n_deleted") > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))).select(*docs.columns)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the document of the smallest id of each group of near copies: SimHash, and a similarity of five-word
    shingles of 0.8 or more."""
    found = simhash.near_documents(docs)
    return without(docs, found.filter("id <> component_id").select("id"))


def benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that contain a benchmark item."""
    items = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    return without(docs, contamination.contained_items(docs, items).select("id"))


def sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Packs what is left into training sequences."""
    return packing.pack(docs, tokenizer_path(PACKING_TOKENIZER), added_tokens=True)


STAGES = [
    ("language_id", language),
    ("line_dedup", repeated_lines),
    ("simhash_dedup", near_copies),
    ("decontaminate", benchmark_leaks),
    ("packing", sequences),
]

#: SQL has no model training, iteration or tokenizer; the stages are tested by brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of the last stage over the ``documents`` table in ``sf_dir``."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, step in STAGES[:-1]:
        docs = stage(step(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
