"""Basket files in and results out."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twoscan.functions.basketize import display, to_baskets


def read_lines(spark: SparkSession, path: str, separator: str = " ") -> DataFrame:
    """One basket per line; a basket's identifier is its file and place, so equal lines are different baskets."""
    lines = spark.read.text(path).select(F.monotonically_increasing_id().alias("tid"), F.col("value"))
    words = F.filter(F.split("value", separator), lambda x: x != "")
    return lines.select("tid", F.array_sort(F.array_distinct(words)).alias("items")).where(F.size("items") > 0)


def read_pairs_csv(spark: SparkSession, path: str, header: bool = True, tid: str = "tid", item: str = "item") -> DataFrame:
    return to_baskets(spark.read.option("header", header).schema(f"{tid} bigint, {item} string").csv(path), tid, item)


def read_json(spark: SparkSession, path: str) -> DataFrame:
    """JSON lines ``{"tid": 1, "items": ["a", "b"]}``."""
    rows = spark.read.schema("tid bigint, items array<string>").json(path)
    return rows.select("tid", F.array_sort(F.array_distinct(F.filter("items", lambda x: x.isNotNull()))).alias("items"))


def read_table(spark: SparkSession, path: str, tid: str, item: str, where: str | None = None) -> DataFrame:
    """Baskets of a Parquet pair table; only the two columns are read, and ``where`` is pushed to the scan."""
    rows = spark.read.parquet(path)
    return to_baskets(rows.where(where) if where else rows, tid, item)


def write_extents(baskets: DataFrame, path: str, rows: int) -> None:
    """Baskets as Parquet files of at most ``rows`` each, in the order they have: a file is an extent."""
    baskets.write.option("maxRecordsPerFile", rows).parquet(path)


def extent_rows(spark: SparkSession, path: str) -> DataFrame:
    """``file, rows`` of each extent, from the scan's own metadata columns."""
    return spark.read.parquet(path).groupBy(F.col("_metadata.file_name").alias("file")).agg(F.count("*").alias("rows"))


def extent_chunks(spark: SparkSession, path: str, n: int, seed: int = 1) -> list[DataFrame]:
    """``n`` chunks of whole files dealt at random, without moving a row: each is a scan of its own file list.

    The deal depends on the seed and on the files' names in order; no file is in two chunks, and with fewer files than
    chunks there are fewer chunks.
    """
    names = sorted(spark.read.parquet(path).inputFiles())
    order = np.random.default_rng(seed).permutation(len(names))
    return [spark.read.parquet(*[names[i] for i in order[k::n]]) for k in range(min(n, len(names)))]


def write_itemsets(itemsets: DataFrame, path: str, mode: str = "errorifexists") -> None:
    """Parquet, a folder per length, so that one length is read alone."""
    itemsets.write.mode(mode).partitionBy("k").parquet(path)


def write_rules_csv(rules: DataFrame, path: str, mode: str = "errorifexists") -> None:
    flat = rules.select(display("antecedent").alias("antecedent"), display("consequent").alias("consequent"), "cnt", "support", "confidence")
    flat.write.mode(mode).option("header", True).csv(path)


def write_json(df: DataFrame, path: str, mode: str = "errorifexists") -> None:
    df.write.mode(mode).json(path)


def drain(df: DataFrame) -> None:
    """Run a plan to its end without keeping rows: for timing."""
    df.write.format("noop").mode("overwrite").save()
