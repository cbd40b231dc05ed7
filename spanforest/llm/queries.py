"""The operators' queries over the given tables, one per operator."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, functions as F

from spanforest.llm import contamination, embeddings, langid, lines, packing, secrets, simhash, tokencount, toxicity, warc

#: Fixed value: the tokenizer that the packing contract names.
PACKING_TOKENIZER = "word_bpe_49k.json"
#: Pieces and scores for the token counts, read as a unigram vocabulary.
UNIGRAM_PIECES = "piece_bpe_32k.model"


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokenizer_path(name: str) -> str:
    from spanforest import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _fold(folds: int):
    """Fold of a document's id; a row without an id is in none."""
    return F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(folds)), F.lit(-1))


def _held_out_second(out: DataFrame, held_out) -> DataFrame:
    out = out.withColumnRenamed("id", "doc_id")
    return out.select("doc_id", held_out.alias("held_out"), *[c for c in out.columns if c != "doc_id"])


def op1_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    return _held_out_second(langid.predict_languages(docs, docs.filter(_fold(4) != 2)), _fold(4) == 2)


def op2_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    vocabulary = tokencount.unigram_vocabulary(tokenizer_path(UNIGRAM_PIECES))
    return tokencount.token_counts(_table(spark, sf_dir, "documents"), vocabulary).withColumnRenamed("id", "doc_id")


def op3_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.archived_pages(_table(spark, sf_dir, "pages"), min_bytes=0)


def op4_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_table(spark, sf_dir, "documents"), tokenizer_path(PACKING_TOKENIZER), added_tokens=True)


def op5_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.simhash_components(_table(spark, sf_dir, "documents")).withColumnRenamed("id", "doc_id")


def op6_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, items = _table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark")
    return contamination.contained_items(docs, items).withColumnRenamed("id", "doc_id")


def op7_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = lines.deduplicate_lines(_table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_lines", "n_deleted", F.length("text").cast("long").alias("kept_chars"), F.sha2("text", 256).alias("kept_sha256"))


def op8_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embeddings.near_vectors(_table(spark, sf_dir, "embeddings")).withColumnRenamed("id", "vec_id")


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = _table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels")
    model = toxicity.fit_toxicity(docs, labels.filter(_fold(5) != 0), "doc_id", "text", "toxic")
    return _held_out_second(toxicity.score_toxicity(docs, model), _fold(5) == 0)


def op10_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.secret_spans(_table(spark, sf_dir, "documents")).withColumnRenamed("id", "doc_id")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_language": op1_language,
    "op2_tokens": op2_tokens,
    "op3_warc": op3_warc,
    "op4_packing": op4_packing,
    "op5_simhash": op5_simhash,
    "op6_decontaminate": op6_decontaminate,
    "op7_lines": op7_lines,
    "op8_embeddings": op8_embeddings,
    "op9_toxicity": op9_toxicity,
    "op10_secrets": op10_secrets,
}

ORACLES: dict[str, str] = {
    "op3_warc": warc.ORACLE,
    "op6_decontaminate": contamination.ORACLE,
    "op8_embeddings": embeddings.ORACLE,
}
