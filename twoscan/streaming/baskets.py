"""Baskets out of event streams, and micro-batches as chunks of the first scan.

A watermark needs a TIMESTAMP column, so event times are cast; the session's time zone must be the tables' (UTC).
"""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from twoscan.functions.exact import least_count
from twoscan.operators import merge, phase1, recount


def _items() -> Column:
    return F.array_sort(F.collect_set("event_type")).alias("items")


def timed(events: DataFrame, late: str = "1 day") -> DataFrame:
    """Events with ``at`` as event time; rows later than ``late`` behind the newest one are dropped by the aggregates."""
    return events.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", late)


def tumbling(events: DataFrame, late: str = "1 day", length: str = "1 day", slide: str | None = None) -> DataFrame:
    """A basket of event types per user and window; windows overlap if ``slide`` is shorter than ``length``."""
    w = F.window("at", length, slide) if slide else F.window("at", length)
    return timed(events, late).groupBy("user_id", w.alias("w")).agg(_items()).select("user_id", F.col("w.start").alias("started"), "items")


def sessions(events: DataFrame, late: str = "1 day", gap: str = "6 hours") -> DataFrame:
    """A basket per user and run of events without a longer pause than ``gap``."""
    grouped = timed(events, late).groupBy("user_id", F.session_window("at", gap).alias("w"))
    return grouped.agg(_items(), F.count("*").alias("events")).select("user_id", F.col("w.start").alias("started"), "items", "events")


class ChunkStore:
    """Tables of baskets and of local sets that grow by one chunk per micro-batch; a batch written twice counts once."""

    def __init__(self, spark: SparkSession, folder: str, share: Fraction) -> None:
        self.spark, self.folder, self.share = spark, folder, share

    def add(self, batch: DataFrame, batch_id: int) -> None:
        """For ``foreachBatch``: keep the batch's baskets and mine them as one chunk. Overwrites the batch's own folder."""
        tid = F.monotonically_increasing_id()
        batch.select(tid.alias("tid"), "items").write.mode("overwrite").parquet(f"{self.folder}/baskets/batch={batch_id}")
        kept = self.spark.read.parquet(f"{self.folder}/baskets/batch={batch_id}").withColumn("chunk_id", F.lit(batch_id).cast("bigint"))
        phase1.mine_chunks(kept, self.share).write.mode("overwrite").parquet(f"{self.folder}/local/batch={batch_id}")

    def baskets(self) -> DataFrame:
        """All baskets so far; numbers start anew in each batch, so a basket is named by its batch and its number."""
        rows = self.spark.read.parquet(f"{self.folder}/baskets")
        return rows.withColumn("tid", F.concat_ws("-", "batch", "tid"))

    def pool(self) -> tuple[DataFrame, merge.ChunkTotals]:
        local = self.spark.read.parquet(f"{self.folder}/local")
        totals = merge.chunk_totals(local)
        return merge.with_bounds(merge.merge_local(local), totals, self.share), totals

    def frequent(self) -> DataFrame:
        """Exact frequent sets of all that came so far; only sets left open are counted again."""
        pool, totals = self.pool()
        counted = recount.count_candidates(self.baskets(), pool.where("status = 'open'")).select("itemset", "k", "cnt")
        done = pool.where("status = 'resolved'").select("itemset", "k", F.col("cum_count").alias("cnt")).unionByName(counted)
        return done.where(F.col("cnt") >= max(1, least_count(self.share, totals.baskets)))


def item_counts(events: DataFrame, late: str = "1 day") -> DataFrame:
    """Running count of events per type, for ``update`` mode."""
    return timed(events, late).groupBy("event_type").agg(F.count("*").alias("cnt"))
