"""Merge of the chunks' answers into one candidate pool, and what of it needs no second scan."""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twoscan.functions.exact import least_count


@dataclass(frozen=True)
class ChunkTotals:
    """What closing rows add up to; a few numbers, whatever the data."""

    chunks: int
    baskets: int
    sum_min: int


def chunk_totals(local: DataFrame) -> ChunkTotals:
    r = local.where("itemset IS NULL").agg(F.count("*"), F.coalesce(F.sum("chunk_size"), F.lit(0)), F.coalesce(F.sum("chunk_min"), F.lit(0))).first()
    return ChunkTotals(*map(int, r))


def merge_local(local: DataFrame) -> DataFrame:
    """``itemset, k, cum_count, n_chunks, cum_min, cum_size``: one hash aggregate for all lengths."""
    sets = local.where("itemset IS NOT NULL")
    return sets.groupBy("itemset", "k").agg(
        F.sum("local_count").alias("cum_count"), F.count("*").alias("n_chunks"), F.sum("chunk_min").alias("cum_min"), F.sum("chunk_size").alias("cum_size")
    )


def with_bounds(pool: DataFrame, t: ChunkTotals, share: Fraction, bound: str = "exact", prune: bool = True) -> DataFrame:
    """``pool`` with ``cnt_high`` and ``status``: resolved, dropped, or open.

    A set that every chunk reports has its final count. Where a chunk does not report a set, the set's count there is
    below the chunk's minimum; so a set is hopeless if even one less than each missing minimum leaves it short.
    ``bound="printed"`` is the rule as published, which asks for cum_count + n_chunks < share * cum_size + chunks and can
    lose a frequent set when a chunk's minimum is no whole number; it is for comparison only.
    """
    need = least_count(share, t.baskets)
    high = F.col("cum_count") + (F.lit(t.sum_min - t.chunks) - (F.col("cum_min") - F.col("n_chunks")))
    out = pool.withColumn("cnt_high", high)
    if bound == "exact":
        lost = F.col("cnt_high") < need
    elif bound == "printed":
        p, q = share.numerator, share.denominator
        lost = (F.col("cum_count") + F.col("n_chunks")) * q < F.col("cum_size") * p + F.lit(t.chunks * q)
    else:
        raise ValueError(bound)
    done = F.col("n_chunks") == t.chunks
    if not prune:
        return out.withColumn("status", F.lit("open"))
    return out.withColumn("status", F.when(done, "resolved").when(lost, "dropped").otherwise("open"))
