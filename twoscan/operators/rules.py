"""Association rules from frequent itemsets with their counts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from twoscan.functions.basketize import display
from twoscan.functions.exact import Ratio, ratio
from twoscan.session import stage, unstage

LONGEST = 24  # items of a set whose subsets are all listed


def _frame(joined: DataFrame, n_baskets: int) -> DataFrame:
    return joined.select("antecedent", "consequent", "cnt", (F.col("cnt") / F.lit(n_baskets)).alias("support"), (F.col("cnt") / F.col("cnt_a")).alias("confidence"))


def rules_exhaustive(freq: DataFrame, min_confidence: Ratio, n_baskets: int, max_consequent: int | None = None) -> DataFrame:
    """All proper non-empty subsets of each frequent set as antecedents; counts are compared as whole numbers."""
    c = ratio(min_confidence)
    sets = freq.where("k >= 2").select("itemset", "k", "cnt")
    if sets.where(F.col("k") > LONGEST).limit(1).count():
        raise ValueError(f"a set has more than {LONGEST} items; use rules_growing")
    picked = sets.withColumn("mask", F.explode(F.expr("sequence(1L, shiftleft(1L, k) - 2L)")))
    inside = F.expr("filter(itemset, (x, i) -> (shiftright(mask, i) & 1L) = 1L)")
    outside = F.expr("filter(itemset, (x, i) -> (shiftright(mask, i) & 1L) = 0L)")
    cut = picked.select(inside.alias("antecedent"), outside.alias("consequent"), "cnt")
    if max_consequent is not None:
        cut = cut.where(F.size("consequent") <= max_consequent)
    whole = freq.select(F.col("itemset").alias("antecedent"), F.col("cnt").alias("cnt_a"))
    joined = cut.join(whole, "antecedent")
    return _frame(joined.where(F.col("cnt") * c.denominator >= F.col("cnt_a") * c.numerator), n_baskets)


def rules_growing(freq: DataFrame, min_confidence: Ratio, n_baskets: int, max_consequent: int | None = None) -> DataFrame:
    """Consequents grow one item at a time, and only from those that hold: a longer one has no higher confidence."""
    c = ratio(min_confidence)
    whole = stage(freq.select("itemset", F.col("k").cast("int").alias("k"), "cnt"), "rule-sets")
    base = whole.select(F.col("itemset").alias("antecedent"), F.col("cnt").alias("cnt_a"))
    spark = freq.sparkSession
    grown = whole.where("k >= 2").select("itemset", "cnt", F.explode("itemset").alias("x")).select("itemset", "cnt", F.array("x").alias("consequent"))
    size, found = 1, []
    while True:
        cut = grown.withColumn("antecedent", F.array_except("itemset", "consequent")).where(F.size("antecedent") > 0)
        held = cut.join(base, "antecedent").where(F.col("cnt") * c.denominator >= F.col("cnt_a") * c.numerator)
        held = stage(held.select("itemset", "cnt", "consequent", "antecedent", "cnt_a"), "rule-level")
        if not held.limit(1).count():
            unstage(held)
            break
        found.append(held)
        if max_consequent is not None and size >= max_consequent:
            break
        a = held.select("itemset", "cnt", "consequent")
        b = a.select("itemset", F.slice("consequent", 1, size - 1).alias("head") if size > 1 else F.slice("consequent", 1, 0).alias("head"), F.element_at("consequent", size).alias("last"))
        left = a.withColumn("head", F.slice("consequent", 1, size - 1) if size > 1 else F.slice("consequent", 1, 0)).withColumn("tail", F.element_at("consequent", size))
        grown = left.join(b, ["itemset", "head"]).where("last > tail").select("itemset", "cnt", F.array_append("consequent", F.col("last")).alias("consequent"))
        size += 1
    if not found:
        return _frame(whole.limit(0).select(F.col("itemset").alias("antecedent"), F.col("itemset").alias("consequent"), "cnt", F.col("cnt").alias("cnt_a")), max(1, n_baskets))
    out = found[0]
    for f in found[1:]:
        out = out.unionByName(f)
    return _frame(out, n_baskets)


def with_interest(rules: DataFrame, freq: DataFrame, n_baskets: int) -> DataFrame:
    """Lift, leverage and conviction of rules."""
    whole = freq.select(F.col("itemset").alias("consequent"), (F.col("cnt") / F.lit(n_baskets)).alias("support_c"))
    joined = rules.join(whole, "consequent")
    support_a = F.col("support") / F.col("confidence")
    return joined.select(
        *rules.columns,
        (F.col("confidence") / F.col("support_c")).alias("lift"),
        (F.col("support") - support_a * F.col("support_c")).alias("leverage"),
        F.when(F.col("confidence") < 1, (1 - F.col("support_c")) / (1 - F.col("confidence"))).alias("conviction"),
    )


def displayed(rules: DataFrame) -> DataFrame:
    more = [c for c in rules.columns if c not in ("antecedent", "consequent", "cnt", "support", "confidence")]
    return rules.select(display("antecedent").alias("antecedent"), display("consequent").alias("consequent"), F.col("cnt").cast("bigint").alias("cnt"), "support", "confidence", *more)


def top_rules(rules: DataFrame, n: int) -> DataFrame:
    """The n best by confidence, ties by antecedent and consequent."""
    return rules.orderBy(F.desc("confidence"), "antecedent", "consequent").limit(n)


def best_per_antecedent(rules: DataFrame, n: int = 1) -> DataFrame:
    w = Window.partitionBy("antecedent").orderBy(F.desc("confidence"), "consequent")
    return rules.withColumn("place", F.row_number().over(w)).where(F.col("place") <= n)
