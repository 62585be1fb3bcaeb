"""Invariants as tables: each is empty, or 0, if all is well."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twoscan.operators.postprocess import drop_one


def open_subsets(freq: DataFrame) -> DataFrame:
    """Subsets of one item less that are missing or rarer than the set: none, as subsets are at least as frequent."""
    have = freq.select("itemset", F.col("cnt").alias("own"))
    subs = drop_one(freq).groupBy("itemset").agg(F.max("cnt").alias("cnt"))
    return subs.join(have, "itemset", "left").where("own IS NULL OR own < cnt")


def differences(a: DataFrame, b: DataFrame) -> DataFrame:
    """Itemsets whose counts differ between two answers."""
    left, right = (d.select("itemset", F.col("cnt").cast("bigint").alias(n)) for d, n in ((a, "cnt_a"), (b, "cnt_b")))
    return left.join(right, "itemset", "full").where(~F.col("cnt_a").eqNullSafe(F.col("cnt_b")))


def pool_bound(local: DataFrame) -> DataFrame:
    """One row: pool size, chunks times the largest local set, and whether the pool keeps to it."""
    sets = local.where("itemset IS NOT NULL")
    sizes = sets.groupBy("chunk_id").count().agg(F.max("count").alias("largest"))
    chunks = local.where("itemset IS NULL").agg(F.count("*").alias("chunks"))
    pool = sets.select("itemset").distinct().agg(F.count("*").alias("pool"))
    return sizes.crossJoin(chunks).crossJoin(pool).select("pool", (F.col("largest") * F.col("chunks")).alias("most"), (F.col("pool") <= F.coalesce(F.col("largest") * F.col("chunks"), F.lit(0))).alias("holds"))
