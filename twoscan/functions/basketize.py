"""Baskets from pairs and back; checks of the input forms."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def to_baskets(pairs: DataFrame, tid: str = "tid", item: str = "item") -> DataFrame:
    """``(tid, items)`` from ``(tid, item)`` rows: one shuffle on the basket, map-side combined; items sorted and distinct.

    Pairs with a null on either side are no pairs and are left out.
    """
    rows = pairs.select(F.col(tid).alias("tid"), F.col(item).alias("item")).where("tid IS NOT NULL AND item IS NOT NULL")
    return rows.groupBy("tid").agg(F.array_sort(F.collect_set("item")).alias("items"))


def merge_baskets(lists: DataFrame, tid: str = "tid", items: str = "items") -> DataFrame:
    """``(tid, items)`` as ``to_baskets`` gives it, from rows that hold lists: whole lists move, not a row per item.

    Lists of an identifier that repeats are united; identifiers should repeat seldom, as a group holds its lists.
    """
    own = F.sort_array(F.array_distinct(F.filter(items, lambda x: x.isNotNull())))
    rows = lists.select(F.col(tid).alias("tid"), own.alias("items")).where("tid IS NOT NULL AND size(items) > 0")
    merged = rows.groupBy("tid").agg(F.collect_set("items").alias("lists"))
    one = F.when(F.size("lists") == 1, F.col("lists")[0]).otherwise(F.sort_array(F.array_distinct(F.flatten("lists"))))
    return merged.select("tid", one.alias("items"))


def to_pairs(baskets: DataFrame) -> DataFrame:
    """Distinct ``(tid, item)`` rows of wide baskets."""
    return baskets.select("tid", F.explode(F.array_distinct("items")).alias("item")).where("item IS NOT NULL")


def clean_baskets(baskets: DataFrame) -> DataFrame:
    """Wide baskets in the form the miners take: null items dropped, items distinct and sorted, no null identifier."""
    items = F.array_sort(F.array_distinct(F.filter("items", lambda x: x.isNotNull())))
    return baskets.where("tid IS NOT NULL AND items IS NOT NULL").select("tid", items.alias("items"))


def filter_baskets(baskets: DataFrame, least: int = 1, most: int | None = None, only: list | None = None, without: list | None = None) -> DataFrame:
    """Baskets cut to an item list, or freed of one, and kept by their length afterwards."""
    out = baskets
    if only is not None:
        out = out.withColumn("items", F.array_intersect("items", F.array(*map(F.lit, only))))
    if without is not None:
        out = out.withColumn("items", F.array_except("items", F.array(*map(F.lit, without))))
    size = F.size("items")
    return out.where((size >= least) & (size <= most) if most is not None else size >= least)


def validate_pairs(pairs: DataFrame, tid: str = "tid", item: str = "item") -> DataFrame:
    """One row of counts: rows, null identifiers, null items, and rows that repeat a pair."""
    return pairs.groupBy(tid, item).agg(F.count("*").alias("n")).agg(
        F.coalesce(F.sum("n"), F.lit(0)).alias("rows"),
        F.coalesce(F.sum(F.when(F.col(tid).isNull(), F.col("n"))), F.lit(0)).alias("null_tids"),
        F.coalesce(F.sum(F.when(F.col(item).isNull(), F.col("n"))), F.lit(0)).alias("null_items"),
        F.coalesce(F.sum(F.col("n") - 1), F.lit(0)).alias("repeats"),
    )


def display(itemset: str = "itemset"):
    """Items joined by a bar."""
    return F.array_join(F.transform(itemset, lambda x: x.cast("string")), "|")
