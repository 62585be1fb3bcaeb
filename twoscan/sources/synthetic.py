"""Synthetic baskets: patterns of items that recur, damaged now and then, packed until a drawn length is reached.

The pattern pool is small and sequential, so it is made once on the driver and broadcast. A basket depends on (seed,
identifier) alone, so every partitioning makes the same table.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from twoscan.session import ship

SCHEMA = "tid bigint, items array<int>"


@dataclass(frozen=True)
class Shape:
    """Mean basket length ``t``, mean pattern length ``i``, baskets ``d``, items ``n``, patterns ``l``.

    ``drift_to``: mean length at the last basket, if it changes linearly along the table.
    """

    t: float = 10
    i: float = 4
    d: int = 10_000
    n: int = 1000
    l: int = 2000  # noqa: E741
    correlation: float = 0.5
    corruption: float = 0.5
    corruption_variance: float = 0.1
    drift_to: float | None = None


@dataclass(frozen=True)
class PatternPool:
    items: list[np.ndarray]
    ladder: np.ndarray  # cumulative weights
    corruption: np.ndarray


def patterns(shape: Shape, seed: int) -> PatternPool:
    """Each pattern takes a share of its items from the one before; weights are exponential, damage is normal."""
    r = np.random.default_rng([seed, 1])
    made: list[np.ndarray] = []
    for _ in range(shape.l):
        size = min(shape.n, max(1, r.poisson(shape.i)))
        common = 0
        if made:
            common = min(size, len(made[-1]), round(size * min(1.0, r.exponential(shape.correlation))))
        kept = r.choice(made[-1], common, replace=False) if common else np.empty(0, np.int64)
        rest = np.setdiff1d(np.arange(shape.n), kept, assume_unique=False)
        made.append(np.concatenate((kept, r.choice(rest, size - common, replace=False))).astype(np.int64))
    weights = r.exponential(1.0, shape.l)
    damage = np.clip(r.normal(shape.corruption, shape.corruption_variance**0.5, shape.l), 0, 1)
    return PatternPool(made, np.cumsum(weights / weights.sum()), damage)


def basket(shape: Shape, pool: PatternPool, seed: int, tid: int) -> list[int]:
    r = np.random.default_rng([seed, 2, tid])
    mean = shape.t if shape.drift_to is None else shape.t + (shape.drift_to - shape.t) * tid / max(1, shape.d - 1)
    wanted = max(1, r.poisson(mean))
    got: set[int] = set()
    for _ in range(20 * wanted):
        at = min(int(np.searchsorted(pool.ladder, r.random())), len(pool.items) - 1)
        chosen = r.permutation(pool.items[at])
        left = len(chosen)
        while left and r.random() < pool.corruption[at]:
            left -= 1
        new = got.union(chosen[:left].tolist())
        if len(new) > wanted:  # a pattern that does not fit is taken half of the time, and ends the basket
            if not got or r.random() < 0.5:
                got = new
            break
        got = new
        if len(got) >= wanted:
            break
    return sorted(got)


def generate(spark: SparkSession, shape: Shape, seed: int = 1, partitions: int | None = None) -> DataFrame:
    ship(spark)
    sent = spark.sparkContext.broadcast(patterns(shape, seed))

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for p in parts:
            yield pd.DataFrame({"tid": p["id"], "items": [basket(shape, sent.value, seed, t) for t in p["id"].tolist()]})

    ids = spark.range(0, shape.d, 1, partitions) if partitions else spark.range(shape.d)
    return ids.mapInPandas(run, SCHEMA)


class _Slice(InputPartition):
    def __init__(self, begin: int, end: int) -> None:
        self.begin, self.end = begin, end


class BasketSynthSource(DataSource):
    """``spark.read.format("basket_synth").option("t", 10).option("d", 1000).load()``."""

    @classmethod
    def name(cls) -> str:
        return "basket_synth"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return _SynthReader(self.options)


class _SynthReader(DataSourceReader):
    def __init__(self, options) -> None:
        number = lambda k, d: type(d)(options.get(k, d))
        self.shape = Shape(t=number("t", 10.0), i=number("i", 4.0), d=number("d", 10_000), n=number("n", 1000), l=number("l", 2000))
        self.seed, self.parts = number("seed", 1), number("partitions", 4)

    def partitions(self) -> list[InputPartition]:
        cuts = [self.shape.d * k // self.parts for k in range(self.parts + 1)]
        return [_Slice(a, b) for a, b in zip(cuts[:-1], cuts[1:])]

    def read(self, part: _Slice):
        pool = patterns(self.shape, self.seed)
        for tid in range(part.begin, part.end):
            yield tid, basket(self.shape, pool, self.seed, tid)
