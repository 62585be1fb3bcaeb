"""Views of a set of frequent itemsets: maximal, closed, top, filtered."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def drop_one(freq: DataFrame) -> DataFrame:
    """``(itemset, cnt)`` of all subsets of one item less, each with the count of the set it came from."""
    at = freq.where("k >= 2").select("itemset", "cnt", F.explode(F.sequence(F.lit(0), F.col("k").cast("int") - 1)).alias("i"))
    return at.select(F.expr("filter(itemset, (x, j) -> j <> i)").alias("itemset"), "cnt")


def maximal(freq: DataFrame) -> DataFrame:
    """Sets without a frequent superset; one item more is enough to look at, as frequent sets are closed downwards."""
    return freq.join(drop_one(freq).select("itemset").distinct(), "itemset", "left_anti")


def closed(freq: DataFrame) -> DataFrame:
    """Sets without a superset of the same count."""
    same = drop_one(freq).groupBy("itemset").agg(F.max("cnt").alias("most"))
    return freq.join(same, "itemset", "left").where(F.col("most").isNull() | (F.col("most") < F.col("cnt"))).drop("most")


def top_itemsets(freq: DataFrame, n: int, least_len: int = 1) -> DataFrame:
    return freq.where(F.col("k") >= least_len).orderBy(F.desc("cnt"), "k", "itemset").limit(n)


def holding(freq: DataFrame, *items) -> DataFrame:
    """Sets that hold all the given items."""
    return freq.where(F.size(F.array_except(F.array(*map(F.lit, items)), "itemset")) == 0)


def without(freq: DataFrame, *items) -> DataFrame:
    return freq.where(~F.arrays_overlap("itemset", F.array(*map(F.lit, items))))
