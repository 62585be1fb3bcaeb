"""Registered queries of this folder; each hands whole tables to its operator and derives the digest columns."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twoscan.llm import backoff, gif, langid, mixing, pieces, preferences, simhash, smallworld, toxicity, urls


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op8_stupid_backoff(spark: SparkSession, sf_dir: str) -> DataFrame:
    return backoff.score(_table(spark, sf_dir, "documents"))


def op9_gray_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(_table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def tokenizer_path(name: str = "piece_bpe_32k.model") -> str:
    """Place of a public vocabulary file; any other path can be given to the operator."""
    from twoscan import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_small_world(spark: SparkSession, sf_dir: str) -> DataFrame:
    return smallworld.near_duplicates(_table(spark, sf_dir, "embeddings"))


def op3_gif_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return gif.round_trip(_table(spark, sf_dir, "documents"))


def op5_prefix_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    model = pieces.read_model(spark, tokenizer_path())
    return pieces.encode_documents(_table(spark, sf_dir, "documents"), model, with_ids=False)


def op2_reservoir_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(_table(spark, sf_dir, "documents"), mixing.quality_weights(_table(spark, sf_dir, "labels")))


def op4_preference_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return preferences.format_pairs(preferences.branch_pairs(_table(spark, sf_dir, "conversations")))


def op7_wildcard_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urls.judge(_table(spark, sf_dir, "pages"))


def op6_ftrl_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = _table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels")
    fold = langid.fold_of("doc_id", 3)
    model = toxicity.train(toxicity.labelled(docs, labels.where(fold != 1)))
    out = toxicity.score(docs.select("doc_id", "text"), model)
    return out.select("doc_id", F.coalesce(fold == 1, F.lit(False)).alias("held_out"), F.col("tox_score").alias("score"), (F.col("tox_score") >= 0.7).cast("int").alias("predicted"))


def op10_bloom_languages(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    fold = langid.fold_of("doc_id", 4)
    model = langid.train(docs.where(fold != 2))
    out = langid.predict(docs.select("doc_id", "text"), model)
    return out.select("doc_id", F.coalesce(fold == 2, F.lit(False)).alias("held_out"), "lang_pred", F.col("lang_score").alias("score"))


QUERIES = {
    "op1_small_world": op1_small_world,
    "op3_gif_media": op3_gif_media,
    "op5_prefix_table": op5_prefix_table,
    "op2_reservoir_mix": op2_reservoir_mix,
    "op4_preference_pairs": op4_preference_pairs,
    "op6_ftrl_toxicity": op6_ftrl_toxicity,
    "op7_wildcard_urls": op7_wildcard_urls,
    "op8_stupid_backoff": op8_stupid_backoff,
    "op9_gray_simhash": op9_gray_simhash,
    "op10_bloom_languages": op10_bloom_languages,
}

SQL: dict[str, str] = {"op1_small_world": smallworld.OP1_SQL, "op2_reservoir_mix": mixing.OP2_SQL, "op4_preference_pairs": preferences.OP4_SQL, "op7_wildcard_urls": urls.OP7_SQL, "op8_stupid_backoff": backoff.OP8_SQL}
