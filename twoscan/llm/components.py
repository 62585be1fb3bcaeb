"""Connected components of an edge table by alternating star contraction; nothing but counters reaches the driver."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twoscan.session import stage, unstage


def roots_of(a: np.ndarray, b: np.ndarray, n: int) -> np.ndarray:
    """Smallest position reachable from each of ``n`` positions over the links ``a[i] - b[i]``."""
    root = np.arange(n)
    while True:
        ra, rb = root[a], root[b]
        open_ = ra != rb
        if not open_.any():
            return root
        ra, rb = ra[open_], rb[open_]
        np.minimum.at(root, np.maximum(ra, rb), np.minimum(ra, rb))
        while True:
            up = root[root]
            if np.array_equal(up, root):
                break
            root = up


def _minimum_of(pairs: DataFrame) -> DataFrame:
    return stage(pairs.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m")), "minima")


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """``edges(u, v)``: links of any direction. Returns ``(node, component)`` with the smallest node of each component.

    Self links and links with a null end are ignored; an empty table gives an empty one. Each round tells the larger
    neighbours of a node about its smallest one, then the smaller ones; hub nodes go through partial minima and
    skew-splittable joins, and each round is staged as a table, so that no lineage builds up.
    """
    spark = edges.sparkSession
    now = stage(edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "edges")
    seen = None
    for _ in range(max_rounds):
        state = now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if state == seen or state[0] == 0:
            break
        seen = state
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = _minimum_of(both)
        large = stage(both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct(), "large")
        unstage(now, low)
        low = _minimum_of(large)
        linked = large.join(low, "u")
        hops = linked.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        now = stage(hops.unionByName(low.select("u", F.col("m").alias("v"))).where("u <> v").distinct(), "small")
        unstage(large, low)
    else:
        raise RuntimeError(f"no fixed point after {max_rounds} rounds")
    stars = now.select(F.col("u").alias("node"), F.col("v").alias("component"))
    return stars.unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
