"""Second scan: exact counts of the candidates left, over any split of the baskets."""

from __future__ import annotations

from collections.abc import Iterator

from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from twoscan.functions.basketize import to_pairs
from twoscan.functions.tids import ArrayLists, BitLists
from twoscan.operators.phase1 import BLOCK as OCCURRENCES
from twoscan.operators.phase1 import cut
from twoscan.session import ship, tidy

BLOCK = 4096  # candidates whose counters travel as one array
ROWS = 1 << 16  # baskets that are transposed at once
MOST_POOL, MOST_ITEMS = 2_000_000, 16_000_000  # sets, and items of them, that are sent to every task at once
BATCH_BYTES = 64 << 20  # bit fields of one batch of baskets, over all items of the pool


class PoolTree:
    """Candidates in lexicographic order of item codes; neighbours share prefixes, whose intersections are made once."""

    def __init__(self, itemsets: list[list] | pa.ListArray) -> None:
        if not isinstance(itemsets, pa.ListArray):
            itemsets = pa.array(itemsets, pa.list_(pa.null()) if not itemsets else None)
        coded = itemsets.flatten().dictionary_encode()
        order = pc.sort_indices(coded.dictionary).to_numpy()
        self.vocabulary = coded.dictionary.take(pa.array(order))
        rank = np.empty(len(order), np.int32)
        rank[order] = np.arange(len(order), dtype=np.int32)
        lengths = pc.list_value_length(itemsets).to_numpy(zero_copy_only=False).astype(np.int32)
        self.longest = int(lengths.max(initial=0))
        sets = np.full((len(lengths), self.longest), -1, np.int32)
        sets[np.arange(self.longest) < lengths[:, None]] = rank[coded.indices.to_numpy(zero_copy_only=False)]
        at = np.lexsort(sets.T[::-1]) if self.longest else np.arange(len(sets))
        self.sets, self.lengths = sets[at], lengths[at]

    def blocks(self) -> int:
        return -(-len(self.sets) // BLOCK)

    def itemsets(self, at: slice) -> pa.ListArray:
        sets, lengths = self.sets[at], self.lengths[at]
        offsets = np.append(0, np.cumsum(lengths)).astype(np.int32)
        return pa.ListArray.from_arrays(pa.array(offsets), self.vocabulary.take(pa.array(sets[sets >= 0])))

    @property
    def names(self) -> list:
        return self.vocabulary.to_pylist()

    def itemset(self, i: int) -> list:
        return self.itemsets(slice(i, i + 1))[0].as_py()

    def count(self, lists: BitLists | ArrayLists, flat: bool, steps: list[int] | None = None) -> tuple[np.ndarray, int]:
        """Counts of all candidates in one batch, and the intersections made; ``steps`` gets the list elements walked."""
        out, made, walked = np.zeros(len(self.sets), np.int64), 0, 0
        for at in range(0, len(self.sets), BLOCK):
            sets, lengths = self.sets[at : at + BLOCK], self.lengths[at : at + BLOCK]
            own, held, node = np.arange(len(sets)), None, None
            for k in range(1, self.longest + 1):
                live = lengths >= k
                if not live.any():
                    break
                # nodes of this depth: runs of candidates with the same first k items, or each candidate alone
                new = live.copy()
                if not flat:
                    new[1:][live[1:] & live[:-1] & (sets[1:, :k] == sets[:-1, :k]).all(axis=1)] = False
                heads = np.flatnonzero(new)
                if k == 1:
                    held = lists.take(sets[heads, 0])
                    held.steps = 0
                else:
                    before = held.steps
                    held = held.meet_with(lists, node[heads], sets[heads, k - 1])
                    made += len(heads)
                    walked += held.steps - before
                node = np.where(live, np.cumsum(new) - 1, -1)
                ends = own[live & (lengths == k)]
                if len(ends):
                    out[at + ends] = held.counts()[node[ends]]
        if steps is not None:
            steps.append(walked)
        return out, made


def _batches(batches: Iterator[pa.RecordBatch], rows: int, most: int = OCCURRENCES) -> Iterator[pa.Array]:
    """Runs of at most ``rows`` baskets and ``most`` items in all (or of one basket)."""
    held, size, items = [], 0, 0
    for b in batches:
        for part in (x for at in range(0, b.num_rows, rows) for x in cut(b.column(0).slice(at, rows), most)):
            more = len(part.flatten())
            if size and (size + len(part) > rows or items + more > most):
                yield pa.chunked_array(held).combine_chunks()
                held, size, items = [], 0, 0
            held.append(part)
            size += len(part)
            items += more
    if size:
        yield pa.chunked_array(held).combine_chunks()


def by_kernel(baskets: DataFrame, pool: DataFrame, flat: bool = False, arrays: bool = False) -> DataFrame:
    """Broadcast tree, one pass over the baskets in the splits they have; tasks emit arrays of counters, not rows per set.

    ``arrays``: merge identifier arrays instead of bit fields, and count the elements that merges advance over.
    """
    spark = baskets.sparkSession
    ship(spark)
    found = pool.select("itemset").toArrow().column(0)  # at most MOST_POOL sets of MOST_ITEMS items, checked by the caller
    tree = PoolTree(found.combine_chunks() if found.num_chunks != 1 else found.chunk(0))
    sent = spark.sparkContext.broadcast(tree)
    rows_at_once = max(1024, min(ROWS, 8 * BATCH_BYTES // max(1, len(tree.vocabulary))))
    kind = T.StructType([T.StructField("block", T.IntegerType()), T.StructField("counts", T.ArrayType(T.LongType())), T.StructField("made", T.LongType()), T.StructField("steps", T.LongType())])

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tree = sent.value
        total, made, steps = np.zeros(len(tree.sets), np.int64), 0, []
        names = tree.vocabulary
        for part in _batches(batches, rows_at_once):
            flat_items = part.flatten()
            codes = pc.index_in(flat_items, names.cast(flat_items.type) if names.type != flat_items.type else names)
            lengths = pc.fill_null(pc.list_value_length(part), 0).to_numpy(zero_copy_only=False)
            rows = np.repeat(np.arange(len(part)), lengths)
            real = np.asarray(codes.is_valid())
            got, rows = codes.drop_null().to_numpy(zero_copy_only=False).astype(np.int64), rows[real]
            if arrays:
                both = np.unique(rows * len(names) + got)  # an item that stands twice in a basket counts once
                lists = ArrayLists.build(both // len(names), both % len(names), len(names), len(part))
            else:
                lists = BitLists.build(rows, got, len(names), len(part))
            c, m = tree.count(lists, flat, steps)
            total += c
            made += m
        if total.any() or made:
            cuts = range(0, len(total), BLOCK)
            first = lambda x: pa.array([x if not k else 0 for k in cuts], pa.int64())
            counts = pa.array([total[k : k + BLOCK] for k in cuts], pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([pa.array(range(len(cuts)), pa.int32()), counts, first(made), first(sum(steps))], ["block", "counts", "made", "steps"])
        tidy()

    def add(t: pa.Table) -> pa.Table:
        tree, block = sent.value, t.column("block")[0].as_py()
        at = slice(block * BLOCK, min(len(tree.sets), (block + 1) * BLOCK))
        m = at.stop - at.start
        total = t.column("counts").combine_chunks().flatten().to_numpy().reshape(-1, m).sum(axis=0)
        once = lambda c: np.append(pc.sum(t.column(c)).as_py(), np.zeros(m - 1, np.int64)).astype(np.int64)
        return pa.table({"itemset": tree.itemsets(at), "k": tree.lengths[at], "cnt": total, "made": once("made"), "steps": once("steps")})

    item = baskets.schema["items"].dataType.elementType
    shape = T.StructType([T.StructField("itemset", T.ArrayType(item)), T.StructField("k", T.IntegerType()), *[T.StructField(c, T.LongType()) for c in ("cnt", "made", "steps")]])
    return baskets.select("items").mapInArrow(scan, kind).groupBy("block").applyInArrow(add, shape)


def in_rounds(baskets: DataFrame, pool: DataFrame, rounds: int, flat: bool = False) -> DataFrame:
    """A pool too large for one broadcast goes in equal shares, each with a pass of its own over the baskets."""
    share = F.pmod(F.xxhash64("itemset"), F.lit(rounds))
    return reduce(DataFrame.unionByName, [by_kernel(baskets, pool.where(share == i), flat) for i in range(rounds)])


def by_join(baskets: DataFrame, pool: DataFrame) -> DataFrame:
    """Candidates met by joining their items to the baskets' items: a basket holds a set if it meets all its items.

    Baskets get a number of their own first, as identifiers may repeat.
    """
    baskets = baskets.select(F.monotonically_increasing_id().alias("tid"), "items")
    sets = pool.select(F.xxhash64("itemset").alias("h"), "itemset", "k")
    wanted = sets.select("h", "itemset", "k", F.explode("itemset").alias("item"))
    met = to_pairs(baskets).join(wanted, "item").groupBy("tid", "h", "itemset", "k").agg(F.count("*").alias("met"))
    return met.where("met = k").groupBy("itemset", "k").agg(F.count("*").alias("cnt")).withColumn("made", F.lit(0).cast("bigint")).withColumn("steps", F.lit(0).cast("bigint"))


def by_bitmap(baskets: DataFrame, pool: DataFrame, pos: str = "pos") -> DataFrame:
    """Catalyst only: bit fields of items by bucket of positions, ANDed per candidate and bucket, counted, and summed."""
    if pos not in baskets.columns:
        raise ValueError(f"bit fields need dense positions in a column {pos}")
    at = F.col(pos) + 1  # buckets count from 1
    occurs = baskets.select(at.alias("p"), F.explode(F.array_distinct("items")).alias("item"))
    fields = occurs.groupBy("item", F.bitmap_bucket_number("p").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("p")).alias("bits"))
    wanted = pool.select("itemset", "k", F.explode("itemset").alias("item"))
    met = wanted.join(fields, "item").groupBy("itemset", "k", "bucket").agg(F.bitmap_and_agg("bits").alias("bits"), F.count("*").alias("met"))
    return met.where("met = k").groupBy("itemset", "k").agg(F.sum(F.bitmap_count("bits")).alias("cnt")).withColumn("made", F.lit(0).cast("bigint")).withColumn("steps", F.lit(0).cast("bigint"))


STRATEGIES = ("kernel", "kernel_flat", "kernel_arrays", "bitmap_sql", "join_count")


def rounds_for(pool: DataFrame, most_pool: int = MOST_POOL, most_items: int = MOST_ITEMS) -> int:
    """Broadcasts that a pool needs, from the number of its sets and of their items."""
    n, items = pool.agg(F.count("*"), F.coalesce(F.sum(F.size("itemset")), F.lit(0))).first()
    return max(1, -(-n // most_pool), -(-items // most_items))


def count_candidates(baskets: DataFrame, pool: DataFrame, strategy: str = "kernel", most_pool: int = MOST_POOL) -> DataFrame:
    """``itemset, k, cnt, made, steps`` for every set of ``pool``; sets in no basket may be missing."""
    if strategy == "join_count":
        return by_join(baskets, pool)
    if strategy == "bitmap_sql":
        return by_bitmap(baskets, pool)
    if strategy == "kernel_arrays":
        return by_kernel(baskets, pool, arrays=True)
    if strategy not in STRATEGIES:
        raise ValueError(f"{strategy} is none of {STRATEGIES}")
    flat, rounds = strategy == "kernel_flat", rounds_for(pool, most_pool)
    return by_kernel(baskets, pool, flat) if rounds == 1 else in_rounds(baskets, pool, rounds, flat)
