"""Basket workloads on the given tables: each as pairs in Spark and as SQL text that gives the same pairs."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twoscan.functions.basketize import merge_baskets, to_baskets
from twoscan.session import stage


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


@dataclass(frozen=True)
class Workload:
    key: str
    pairs: Callable[[SparkSession, str], DataFrame]
    sql: str  # selects tid, item; may repeat
    lists: Callable[[SparkSession, str], DataFrame] | None = None  # the same pairs as (tid, items), where rows hold lists

    def baskets(self, spark: SparkSession, sf_dir: str, staged: bool = True) -> DataFrame:
        """Wide baskets; staged, so that two scans read baskets and do not join twice."""
        out = merge_baskets(self.lists(spark, sf_dir)) if self.lists else to_baskets(self.pairs(spark, sf_dir))
        return stage(out, f"baskets-{self.key}") if staged else out


def _order_part(column: str) -> Callable[[SparkSession, str], DataFrame]:
    def pairs(spark: SparkSession, d: str) -> DataFrame:
        lines = table(spark, d, "lineitem").select("l_orderkey", "l_partkey")
        parts = table(spark, d, "part").select("p_partkey", column)
        return lines.join(parts, F.col("l_partkey") == F.col("p_partkey")).select(F.col("l_orderkey").alias("tid"), F.col(column).alias("item"))

    return pairs


def _order_key(column: str) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, d: table(spark, d, "lineitem").select(F.col("l_orderkey").alias("tid"), F.col(column).alias("item"))


def _cust_brands(spark: SparkSession, d: str) -> DataFrame:
    orders = table(spark, d, "orders").select("o_orderkey", "o_custkey")
    lines = table(spark, d, "lineitem").select("l_orderkey", "l_partkey")
    parts = table(spark, d, "part").select("p_partkey", "p_brand")
    joined = orders.join(lines, F.col("o_orderkey") == F.col("l_orderkey")).join(parts, F.col("l_partkey") == F.col("p_partkey"))
    return joined.select(F.col("o_custkey").alias("tid"), F.col("p_brand").alias("item"))


def _user_day(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events").select((F.col("user_id") * 1000 + F.dayofyear("ts")).alias("tid"), F.col("event_type").alias("item"))


WORD = "([\\p{L}]+)"


def _doc_lists(spark: SparkSession, d: str) -> DataFrame:
    words = F.regexp_extract_all(F.lower("text"), F.lit(WORD), F.lit(1))
    return table(spark, d, "documents").select(F.col("doc_id").alias("tid"), words.alias("items"))


def _docs(spark: SparkSession, d: str) -> DataFrame:
    return _doc_lists(spark, d).select("tid", F.explode("items").alias("item"))


def _conv_words(spark: SparkSession, d: str) -> DataFrame:
    words = F.regexp_extract_all(F.lower("text"), F.lit(WORD), F.lit(1))
    return table(spark, d, "conversations").select(F.col("conv_id").alias("tid"), F.explode(words).alias("item"))


def _emb(spark: SparkSession, d: str) -> DataFrame:
    at = table(spark, d, "embeddings").select("vec_id", F.posexplode("embedding").alias("pos", "v"))
    return at.where(F.col("v").cast("double") > F.lit(0.2)).select(F.col("vec_id").alias("tid"), F.col("pos").cast("bigint").alias("item"))


def _json_items(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events").select(F.col("user_id").alias("tid"), F.get_json_object("props", "$.k").alias("item")).where("item IS NOT NULL")


_PART_SQL = "SELECT l_orderkey AS tid, {0} AS item FROM lineitem JOIN part ON l_partkey = p_partkey"

WORKLOADS = {
    w.key: w
    for w in (
        Workload("order_types", _order_part("p_type"), _PART_SQL.format("p_type")),
        Workload("order_brands", _order_part("p_brand"), _PART_SQL.format("p_brand")),
        Workload("order_names", _order_part("p_name"), _PART_SQL.format("p_name")),
        Workload("order_suppliers", _order_key("l_suppkey"), "SELECT l_orderkey AS tid, l_suppkey AS item FROM lineitem"),
        Workload("order_parts", _order_key("l_partkey"), "SELECT l_orderkey AS tid, l_partkey AS item FROM lineitem"),
        Workload(
            "cust_brands",
            _cust_brands,
            "SELECT o_custkey AS tid, p_brand AS item FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN part ON l_partkey = p_partkey",
        ),
        Workload("user_day", _user_day, "SELECT user_id * 1000 + dayofyear(ts) AS tid, event_type AS item FROM events"),
        Workload("docs_full", _docs, "SELECT doc_id AS tid, unnest(regexp_extract_all(lower(text), '([\\p{L}]+)', 1)) AS item FROM documents", _doc_lists),
        Workload("conv_words", _conv_words, "SELECT conv_id AS tid, unnest(regexp_extract_all(lower(text), '([\\p{L}]+)', 1)) AS item FROM conversations"),
        Workload(
            "emb_features",
            _emb,
            "SELECT tid, item FROM (SELECT vec_id AS tid, unnest(range(len(embedding))) AS item, unnest(embedding)::DOUBLE AS v FROM embeddings) WHERE v > 0.2::DOUBLE",
        ),
        Workload("json_items", _json_items, "SELECT user_id AS tid, json_extract_string(props, '$.k') AS item FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL"),
    )
}

TINY = (("A", "B", "C"), ("A", "B", "D"), ("A", "D", "E"), ("A", "B", "D"))


def tiny_baskets(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(i + 1, list(t)) for i, t in enumerate(TINY)], "tid bigint, items array<string>").coalesce(1)
