"""Cost and accuracy measures of runs."""

from __future__ import annotations

import math
from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

PAGE = 4096
READ_SECONDS = Fraction(12, 1000)


def plain_bytes(baskets: DataFrame, item_bytes: int = 4, tid_bytes: int = 8) -> int:
    """Size of a basket table in the plain model: an identifier and its items at fixed widths."""
    r = baskets.agg(F.count("*"), F.coalesce(F.sum(F.size("items")), F.lit(0))).first()
    return int(r[0]) * tid_bytes + int(r[1]) * item_bytes


def page_reads(table_bytes: int, scans: int, page: int = PAGE) -> int:
    return scans * -(-table_bytes // page)


def io_seconds(reads: int, each: Fraction = READ_SECONDS) -> float:
    return float(reads * each)


def improvement(ours: float, base: float) -> dict[str, float]:
    return {"gain": 1 - ours / base, "factor": base / ours}


def normalised(times: dict[int, float]) -> dict[int, float]:
    """Times relative to that of the smallest size."""
    first = times[min(times)]
    return {k: v / first for k, v in times.items()}


def subset_words(n_items: int, bits: int = 32) -> int:
    return -(-n_items // bits)


def estimate_level_wise(candidates: int, baskets: int, avoided: Fraction, n_items: int, bits: int = 32) -> int:
    """Word comparisons of subset tests, when a hash tree avoids a share of them."""
    return int(candidates * baskets * (1 - Fraction(avoided)) * subset_words(n_items, bits))


def estimate_two_scan(sets: int, mean_list: int, chunks: int = 1, pool: int = 0, joins: int = 0) -> int:
    """List elements advanced: one join per set and chunk, and ``joins`` per pool entry and chunk in the second scan."""
    return chunks * sets * mean_list + chunks * pool * joins * mean_list


def chunk_memory(rows: int, mean_length: int, n_items: int, tid_bytes: int = 4) -> dict[str, int]:
    total = rows * mean_length * tid_bytes
    return {"bytes": total, "mean_list": total // (tid_bytes * n_items)}


def local_set_sizes(local: DataFrame) -> DataFrame:
    """One row: chunks, largest, mean, smallest and sum of the local sets; chunks without a set count."""
    sets = local.groupBy("chunk_id").agg(F.count("itemset").alias("n"))
    return sets.agg(F.count("*").alias("chunks"), F.max("n").alias("largest"), F.avg("n").alias("mean"), F.min("n").alias("smallest"), F.sum("n").alias("total"))


def pool_size(local: DataFrame) -> DataFrame:
    return local.where("itemset IS NOT NULL").select("itemset").distinct().agg(F.count("*").alias("pool"))


def overlap(local: DataFrame) -> DataFrame:
    """Local sets in all, over distinct ones: in how many chunks a set stands on average."""
    return local.where("itemset IS NOT NULL").groupBy("itemset").count().agg(F.count("*").alias("pool"), (F.sum("count") / F.count("*")).alias("overlap"))


def pool_accuracy(pool: DataFrame, freq: DataFrame) -> DataFrame:
    """One row: pool and frequent sets, false positives, false negatives (none), precision and recall."""
    both = pool.select("itemset", F.lit(1).alias("p")).join(freq.select("itemset", F.lit(1).alias("f")), "itemset", "full")
    n = lambda c: F.count(F.when(c, 1))
    p, f = F.col("p").isNotNull(), F.col("f").isNotNull()
    got = both.agg(n(p).alias("pool"), n(f).alias("frequent"), n(p & ~f).alias("false_positives"), n(f & ~p).alias("false_negatives"), n(p & f).alias("hits"))
    ratio = lambda a, b: F.when(F.col(b) > 0, F.col(a) / F.col(b))
    return got.select("pool", "frequent", "false_positives", "false_negatives", ratio("hits", "pool").alias("precision"), ratio("hits", "frequent").alias("recall"))


def prune_report(pool: DataFrame) -> DataFrame:
    n = lambda s: F.count(F.when(F.col("status") == s, 1)).alias(s)
    return pool.agg(F.count("*").alias("pool"), n("resolved"), n("dropped"), n("open"))


def level_profile(local: DataFrame) -> DataFrame:
    """Candidates grown, pruned and kept, and list elements walked, by length over all chunks."""
    rows = local.where("itemset IS NULL").select(F.explode("profile").alias("p"))
    at = lambda i: F.sum(F.col("p")[i])
    return rows.groupBy(F.col("p")[0].alias("k")).agg(at(1).alias("grown"), at(2).alias("pruned"), at(3).alias("kept"), at(4).alias("compares"))


def first_scan_compares(local: DataFrame, least_k: int = 2) -> int:
    """List elements that merges of the first scan advance over, from a length on; of a run with ``count_steps``."""
    r = level_profile(local).where(F.col("k") >= least_k).agg(F.coalesce(F.sum("compares"), F.lit(0))).first()
    return int(r[0])


def second_scan_compares(counted: DataFrame | None) -> int:
    """List elements that merges of the second scan advance over; 0 if there was none."""
    return 0 if counted is None else int(counted.agg(F.coalesce(F.sum("steps"), F.lit(0))).first()[0])


def input_read(spark: SparkSession) -> tuple[int, int]:
    """Bytes and rows that all stages so far have read from files: real reads beside the page model.

    Rows are exact; readers that fetch ranges on other threads report only part of the bytes.
    """
    store = spark.sparkContext._jsc.sc().statusStore()
    jvm = spark.sparkContext._gateway.jvm
    none, empty = jvm.java.util.ArrayList(), spark.sparkContext._gateway.new_array(jvm.double, 0)
    stages = store.stageList(none, False, False, empty, none)
    each = [stages.apply(i) for i in range(stages.size())]
    return sum(s.inputBytes() for s in each), sum(s.inputRecords() for s in each)


def balance(local: DataFrame) -> DataFrame:
    """Largest over mean of baskets and of list elements walked per chunk."""
    per = local.where("itemset IS NULL").select("chunk_size", F.aggregate("profile", F.lit(0).cast("bigint"), lambda a, p: a + p[4]).alias("walked"))
    return per.agg((F.max("chunk_size") / F.avg("chunk_size")).alias("rows_balance"), (F.max("walked") / F.avg("walked")).alias("work_balance"))


def bitfield_error(estimated: DataFrame, true: DataFrame) -> DataFrame:
    """Sum of absolute count differences of hashed bit fields, over all sets that either side reports."""
    both = estimated.select("itemset", F.col("cnt").alias("e")).join(true.select("itemset", F.col("cnt").alias("t")), "itemset", "full")
    return both.agg(F.count("*").alias("sets"), F.sum(F.abs(F.coalesce("e", F.lit(0)) - F.coalesce("t", F.lit(0)))).alias("error"))


def itemset_bytes(items: int, count_bytes: int = 8, item_bytes: int = 4) -> int:
    return items * item_bytes + count_bytes


def log2_space(n_items: int) -> float:
    """Bits of the search space: there are two to the n_items itemsets."""
    return n_items * math.log2(2)
