"""Further miners with the same answer: encoded baskets, plain extension, full enumeration, and Spark's own FP-growth."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twoscan.functions.basketize import to_pairs
from twoscan.functions.exact import Ratio, least_count, ratio
from twoscan.operators import recount
from twoscan.operators.miner import MiningResult, ScanLedger, union_all
from twoscan.session import stage, unstage


def _finish(parts: list[DataFrame], total: int, need: int, ledger: ScanLedger) -> MiningResult:
    sets = union_all(parts).withColumn("support", F.col("cnt") / F.lit(max(1, total)))
    return MiningResult(sets, total, need, ledger)


def mine_encoded(baskets: DataFrame, min_support: Ratio) -> MiningResult:
    """After one scan, each basket is known by the candidates it holds; the next length is counted on that alone.

    A candidate is in a basket exactly if both itemsets that it was grown from are.
    """
    share, ledger = ratio(min_support), ScanLedger()
    total = baskets.count()
    need = max(1, least_count(share, total))
    ledger.read("level 1")
    singles = to_pairs(baskets)
    freq = stage(singles.groupBy("item").agg(F.count("*").alias("cnt")).where(F.col("cnt") >= need), "encoded-1")
    level = freq.select(F.array("item").alias("itemset"), F.lit(1).alias("k"), "cnt")
    held = stage(singles.join(freq.select("item"), "item", "left_semi").select("tid", F.array("item").alias("itemset")), "encoded-baskets")
    parts, k = [level], 1
    while True:
        cand = grown_pairs(level, k)
        if k > 1:
            cand = kept_by_subsets(cand, level)
        cand = stage(cand, "encoded-candidates")
        if not cand.limit(1).count():
            break
        a = held.withColumnRenamed("itemset", "a").join(cand, "a")
        both = a.join(held.withColumnRenamed("itemset", "b"), ["tid", "b"]).select("tid", "itemset")
        new = stage(both, "encoded-next")
        level = stage(new.groupBy("itemset").agg(F.count("*").alias("cnt")).where(F.col("cnt") >= need).select("itemset", F.lit(k + 1).alias("k"), "cnt"), "encoded-level")
        unstage(held)
        if not level.limit(1).count():
            break
        held = stage(new.join(level.select("itemset"), "itemset", "left_semi").select("tid", "itemset"), "encoded-baskets")
        unstage(new)
        parts.append(level)
        k += 1
    return _finish(parts, total, need, ledger)


def grown_pairs(level: DataFrame, k: int) -> DataFrame:
    """``a, b, itemset``: frequent sets of length k that share all but their last item, and what they grow to."""
    half = level.select("itemset", (F.slice("itemset", 1, k - 1) if k > 1 else F.slice("itemset", 1, 0)).alias("head"), F.element_at("itemset", k).alias("last"))
    a = half.select(F.col("itemset").alias("a"), "head", F.col("last").alias("la"))
    b = half.select(F.col("itemset").alias("b"), "head", F.col("last").alias("lb"))
    return a.join(b, "head").where("la < lb").select("a", "b", F.array_append("a", F.col("lb")).alias("itemset"))


def kept_by_subsets(cand: DataFrame, level: DataFrame) -> DataFrame:
    """Candidates whose subsets of one item less are all in the level."""
    at = cand.select("itemset", F.explode(F.sequence(F.lit(0), F.size("itemset") - 1)).alias("i"))
    subs = at.select("itemset", F.expr("filter(itemset, (x, j) -> j <> i)").alias("sub"))
    missing = subs.join(level.select(F.col("itemset").alias("sub")), "sub", "left_anti").select("itemset").distinct()
    return cand.join(missing, "itemset", "left_anti").select("a", "b", "itemset")


def mine_one_extension(baskets: DataFrame, min_support: Ratio, most_items: int = 10_000) -> MiningResult:
    """Each frequent set grows by every later frequent item, without looking at other subsets: more candidates, same answer."""
    share, ledger = ratio(min_support), ScanLedger()
    total = baskets.count()
    need = max(1, least_count(share, total))
    ledger.read("level 1")
    freq = stage(to_pairs(baskets).groupBy("item").agg(F.count("*").alias("cnt")).where(F.col("cnt") >= need), "one-1")
    if freq.count() > most_items:
        raise RuntimeError(f"more than {most_items} frequent items")
    items = F.broadcast(freq.select("item"))  # at most most_items rows
    level = freq.select(F.array("item").alias("itemset"), F.lit(1).alias("k"), "cnt")
    parts, k = [level], 1
    while True:
        cand = stage(level.join(items, F.element_at("itemset", k) < F.col("item")).select(F.array_append("itemset", F.col("item")).alias("itemset"), F.lit(k + 1).alias("k")), "one-candidates")
        if not cand.limit(1).count():
            break
        counted = recount.count_candidates(baskets, cand).where(F.col("cnt") >= need).select("itemset", "k", "cnt")
        level = stage(counted, "one-level")
        ledger.read(f"level {k + 1}")
        if not level.limit(1).count():
            break
        parts.append(level)
        k += 1
    return _finish(parts, total, need, ledger)


def mine_enumerated(baskets: DataFrame, min_support: Ratio | None = None, max_items: int = 20) -> MiningResult:
    """A counter for every itemset that occurs, in one scan: for very few items only, and the brute force of the tests."""
    ledger = ScanLedger()
    total = baskets.count()
    need = max(1, least_count(ratio(min_support), total)) if min_support is not None else 1
    if to_pairs(baskets).select("item").distinct().count() > max_items:
        raise ValueError(f"more than {max_items} items have more than two to the {max_items} itemsets")
    items = F.array_sort(F.array_distinct(F.filter("items", lambda x: x.isNotNull())))
    each = baskets.select(items.alias("x")).where(F.size("x") > 0).withColumn("m", F.explode(F.expr("sequence(1L, shiftleft(1L, size(x)) - 1L)")))
    sets = each.select(F.expr("filter(x, (v, i) -> (shiftright(m, i) & 1L) = 1L)").alias("itemset"))
    counted = sets.groupBy("itemset").agg(F.count("*").alias("cnt")).where(F.col("cnt") >= need)
    ledger.read("all")
    return _finish([counted.select("itemset", F.size("itemset").alias("k"), "cnt")], total, need, ledger)


def mine_mllib(baskets: DataFrame, min_support: Ratio) -> MiningResult:
    """Spark's FP-growth as an independent check; its threshold is a double, set half a basket below the exact count."""
    from pyspark.ml.fpm import FPGrowth

    total = baskets.count()
    need = max(1, least_count(ratio(min_support), total))
    model = FPGrowth(itemsCol="items", minSupport=(need - 0.5) / max(1, total), minConfidence=1.0).fit(baskets.select("items"))
    ledger = ScanLedger()
    ledger.read("items")
    ledger.read("trees")
    sets = model.freqItemsets.select(F.array_sort("items").alias("itemset"), F.size("items").alias("k"), F.col("freq").alias("cnt"))
    return _finish([sets.where(F.col("cnt") >= need)], total, need, ledger)
