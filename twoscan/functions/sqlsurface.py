"""Functions for SQL users: subsets of an itemset, and rules of one itemset as a table function."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import arrow_udf, udtf

MOST_ITEMS = 16
ITEMS = T.ArrayType(T.StringType())


@arrow_udf(T.ArrayType(ITEMS))
def itemset_subsets(sets: pa.Array) -> pa.Array:
    """All proper, non-empty subsets of each itemset of up to 16 items, in order of their bit masks; an error for longer ones.

    ``rule_splits`` has no such limit, as it makes rows and not one array.
    """
    out = []
    for s in sets.to_pylist():
        if s is None:
            out.append(None)
            continue
        if len(s) > MOST_ITEMS:
            raise ValueError(f"an itemset of {len(s)} items has too many subsets for one array; use rule_splits")
        out.append([[x for i, x in enumerate(s) if m >> i & 1] for m in range(1, (1 << len(s)) - 1)])
    return pa.array(out, pa.list_(pa.list_(pa.string())))


@udtf(returnType=T.StructType([T.StructField("antecedent", ITEMS), T.StructField("consequent", ITEMS)]))
class RuleSplits:
    """``SELECT * FROM rule_splits(array('a', 'b', 'c'))``: every way to cut an itemset into two sides of a rule, lazily."""

    def eval(self, itemset: list) -> Iterator[tuple]:
        if itemset:
            for m in range(1, (1 << len(itemset)) - 1):
                yield [x for i, x in enumerate(itemset) if m >> i & 1], [x for i, x in enumerate(itemset) if not m >> i & 1]


def tidlist(tid: str | Column) -> Column:
    """Aggregate: the ascending identifier list of a group."""
    return F.array_sort(F.collect_set(tid))


def bitmap(pos: str | Column) -> Column:
    """Aggregate: the bit field of dense positions (from 0) of one bucket; group by ``bitmap_bucket`` as well."""
    at = F.col(pos) if isinstance(pos, str) else pos
    return F.bitmap_construct_agg(F.bitmap_bit_position(at + 1))


def bitmap_bucket(pos: str | Column) -> Column:
    """The bucket whose bit field holds a position."""
    at = F.col(pos) if isinstance(pos, str) else pos
    return F.bitmap_bucket_number(at + 1)


def register(spark: SparkSession) -> None:
    """Make the functions and the synthetic source known to a session."""
    from twoscan.session import ship
    from twoscan.sources.synthetic import BasketSynthSource

    ship(spark)
    spark.udf.register("itemset_subsets", itemset_subsets)
    spark.udtf.register("rule_splits", RuleSplits)
    spark.dataSource.register(BasketSynthSource)


def support_of(tids: str, total: int):
    """Support of an identifier list column."""
    return F.size(tids) / F.lit(total)
