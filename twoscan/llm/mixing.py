"""Mixing sources to target weights by weighted reservoir keys, with exact prefix sums over balanced key ranges.

Every document draws an exponential key, divided by its quality weight; within its source the smallest keys come first.
A source's target is met by whole epochs over all its documents first, then by documents in key order until the rest of
the budget is used; the document on the border is cut to the words that are left. All of it is DataFrame code.

Null texts have size 0 and take nothing; a null source is a source of its own, last in order; null ids draw from the
empty string; repeated rows count and are drawn as often as they stand there (ties in key, id and size are
interchangeable, so reruns agree); an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from twoscan.session import sent_if_small, stage

WORD = "[^\\x20\\x09-\\x0D]+"
CYCLE = (5, 2, 1)
CEILING = 3


def draw(id: str, weight: Column, seed: str = "mix") -> Column:
    """Exponential key of a document: -ln(u) / weight, with u from 52 bits of a digest of seed and id."""
    digest = F.md5(F.concat(F.lit(seed + ":"), F.coalesce(F.col(id).cast("string"), F.lit(""))).cast("binary"))
    u = (F.conv(F.substring(digest, 1, 13), 16, 10).cast("double") + F.lit(0.5)) / F.lit(float(1 << 52))
    return -F.log(u) / weight


def slot(source: str) -> Column:
    """Text that is never null and tells a null source from any other."""
    return F.when(F.col(source).isNull(), F.lit("")).otherwise(F.concat(F.lit("="), F.col(source)))


def source_targets(sizes: DataFrame) -> DataFrame:
    """``sizes(slot, source_size)`` with each source's ``target``: shares by weight under a ceiling of 3 source sizes.

    With sources in order of the level at which they reach their ceiling, the common level is the largest one that the
    remaining sources can share without any of them standing above it. One row per source, never per document.
    """
    by_name = Window.orderBy(F.when(F.col("slot") == "", 1).otherwise(0), "slot")
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in CYCLE]), ((F.row_number().over(by_name) - 1) % len(CYCLE) + 1).cast("int"))
    ranked = sizes.withColumn("w", weight).withColumn("full", F.lit(float(CEILING)) * F.col("source_size"))
    ranked = ranked.withColumn("level", F.col("full") / F.col("w"))
    before = Window.orderBy("level", "slot").rowsBetween(Window.unboundedPreceding, -1)
    all_ = Window.partitionBy()
    left = F.sum("source_size").over(all_) - F.coalesce(F.sum("full").over(before), F.lit(0.0))
    share = left / (F.sum("w").over(all_) - F.coalesce(F.sum("w").over(before), F.lit(0.0)))
    ranked = ranked.withColumn("share", share)
    level = F.max(F.when(F.col("share") <= F.col("level"), F.col("share"))).over(all_)
    return ranked.withColumn("target", F.least(level * F.col("w"), F.col("full"))).select("slot", "source_size", "target")


def _taken(docs: DataFrame, quality: DataFrame | None = None, id: str = "doc_id", text: str = "text", source: str = "source", seed: str = "mix") -> DataFrame:
    """What ``mix`` returns, with each document's source slot and key.

    Running sums inside a source need its whole order, and one source may hold a third of all rows. So rows are dealt
    by ranges of (source, key), which sampling balances whatever the source; each range sums on its own, and the sums
    of earlier ranges of the source, one row each, are added.
    """
    narrow = docs.select(F.col(id).alias("doc_id"), slot(source).alias("slot"), F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("bigint").alias("size"))
    if quality is None:
        narrow = narrow.withColumn("weight", F.lit(1.0))
    else:
        weights = quality.select(F.col(id).alias("doc_id"), "weight").groupBy("doc_id").agg(F.max("weight").alias("weight"))
        narrow = narrow.join(weights, "doc_id", "left").withColumn("weight", F.coalesce("weight", F.lit(0.5)))
    narrow = narrow.select("doc_id", "slot", "size", draw("doc_id", F.col("weight"), seed).alias("key"))
    order = ["key", "doc_id", "size"]
    ranges = stage(stage(narrow, "mix-sizes").repartitionByRange("slot", *order).withColumn("range", F.spark_partition_id()), "mix-ranges")
    sums = stage(ranges.groupBy("slot", "range").agg(F.sum("size").alias("sum")), "mix-sums")
    earlier = Window.partitionBy("slot").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.withColumn("offset", F.coalesce(F.sum("sum").over(earlier), F.lit(0))).drop("sum")
    targets = source_targets(sums.groupBy("slot").agg(F.sum("sum").alias("source_size")))
    plan = targets.withColumn("epochs", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("bigint"))
    plan = plan.withColumn("rest", F.floor(F.col("target") - F.col("epochs") * F.col("source_size")).cast("bigint"))
    inside = Window.partitionBy("slot", "range").orderBy(*order).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    ran = ranges.withColumn("ran", F.sum("size").over(inside)).join(offsets.join(plan, "slot"), ["slot", "range"])
    part = F.greatest(F.lit(0), F.least(F.col("size"), F.col("rest") - (F.col("offset") + F.col("ran") - F.col("size"))))
    return ran.select("doc_id", "size", "source_size", "target", (F.col("epochs") * F.col("size") + part).alias("taken"), "epochs", "slot", "key")


def mix(docs: DataFrame, quality: DataFrame | None = None, id: str = "doc_id", text: str = "text", source: str = "source", seed: str = "mix") -> DataFrame:
    """``doc_id, size, source_size, target, taken, epochs``; ``quality(doc_id, weight)`` scales the keys (0.5 if missing)."""
    return _taken(docs, quality, id, text, source, seed).drop("slot", "key")


def repeats(docs: DataFrame, quality: DataFrame, id: str = "doc_id", text: str = "text", source: str = "source", seed: str = "mix") -> DataFrame:
    """Whole documents only: ``docs`` with each row as often as its source's epochs say, once more if the rest takes half of it.

    As documents are taken in key order, one border per source says who is in the rest: so one row per source meets the
    documents, and these do not move. ``id`` names rows and must not repeat.
    """
    got = _taken(docs, quality, id, text, source, seed)
    more = ((F.col("taken") - F.col("epochs") * F.col("size")) * 2 >= F.col("size")) & (F.col("taken") > F.col("epochs") * F.col("size"))
    border = stage(got.groupBy("slot").agg(F.max("epochs").alias("epochs"), F.max(F.when(more, F.struct("key", "doc_id"))).alias("last")), "mix-borders")
    border = border.select(F.col("slot").alias("_mix_slot"), F.col("epochs").alias("_mix_epochs"), F.col("last").alias("_mix_last"))
    weights = sent_if_small(stage(quality.groupBy(F.col(id).alias("_mix_id")).agg(F.max("weight").alias("_mix_weight")), "mix-weights"))
    keyed = docs.join(weights, F.col(id) == F.col("_mix_id"), "left").join(border, slot(source) == F.col("_mix_slot"))
    own = F.struct(draw(id, F.coalesce("_mix_weight", F.lit(0.5)), seed).alias("key"), F.col(id).alias("doc_id"))
    drawn = F.coalesce(own <= F.col("_mix_last"), F.lit(False)) & F.coalesce(F.regexp_like(text, F.lit(WORD)), F.lit(False))
    times = F.when(F.regexp_like(text, F.lit(WORD)), F.col("_mix_epochs")).otherwise(0) + drawn.cast("int")
    rows = keyed.withColumn("_mix_times", times.cast("int")).where("_mix_times > 0")
    return rows.withColumn("_mix_times", F.explode(F.sequence(F.lit(1), "_mix_times"))).select(*docs.columns)


def quality_weights(labels: DataFrame) -> DataFrame:
    """Good documents draw twice as well as unknown ones, and those four times as well as bad ones."""
    return labels.select("doc_id", F.when(F.col("quality") == 1, 1.0).when(F.col("quality") == 0, 0.125).otherwise(0.5).alias("weight"))


OP2_SQL = """
WITH lab AS (
  SELECT doc_id, max(CASE WHEN quality = 1 THEN 1.0::DOUBLE WHEN quality = 0 THEN 0.125::DOUBLE ELSE 0.5::DOUBLE END) AS weight
  FROM labels GROUP BY doc_id),
d AS (
  SELECT documents.doc_id, source, coalesce(len(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+')), 0)::BIGINT AS size,
         -ln((('0x' || substr(md5('mix:' || coalesce(documents.doc_id::VARCHAR, '')), 1, 13))::BIGINT::DOUBLE + 0.5) / 4503599627370496.0::DOUBLE)
           / coalesce(weight, 0.5::DOUBLE) AS k
  FROM documents LEFT JOIN lab ON documents.doc_id = lab.doc_id),
s AS (
  SELECT source, sum(size)::BIGINT AS source_size,
         CASE (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 WHEN 0 THEN 5.0::DOUBLE WHEN 1 THEN 2.0::DOUBLE ELSE 1.0::DOUBLE END AS w
  FROM d GROUP BY source),
l AS (SELECT *, 3.0::DOUBLE * source_size AS cap, 3.0::DOUBLE * source_size / w AS level FROM s),
h AS (
  SELECT *, (sum(source_size) OVER () - coalesce(sum(cap) OVER b, 0.0::DOUBLE)) / (sum(w) OVER () - coalesce(sum(w) OVER b, 0.0::DOUBLE)) AS share
  FROM l WINDOW b AS (ORDER BY level, source NULLS FIRST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
t AS (
  SELECT source, source_size, least((max(CASE WHEN share <= level THEN share END) OVER ()) * w, cap) AS target FROM h),
p AS (
  SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size)::BIGINT ELSE 0 END AS epochs FROM t),
r AS (
  SELECT d.doc_id, d.size, p.source_size, p.target, p.epochs, floor(p.target - p.epochs * p.source_size)::BIGINT AS rest,
         sum(d.size) OVER (PARTITION BY d.source ORDER BY d.k, d.doc_id, d.size ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)::BIGINT AS ran
  FROM d JOIN p ON d.source IS NOT DISTINCT FROM p.source)
SELECT doc_id, size, source_size, target, (epochs * size + greatest(0, least(size, rest - (ran - size))))::BIGINT AS taken, epochs
FROM r
"""
