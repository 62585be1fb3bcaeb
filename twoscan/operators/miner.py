"""The two-scan miner: scan 1 mines chunks, scan 2 counts what the merged pool leaves open."""

from __future__ import annotations

from dataclasses import dataclass, field
from fractions import Fraction
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twoscan.functions.exact import Ratio, least_count, ratio
from twoscan.operators import merge, phase1, recount
from twoscan.operators.chunking import ChunkPlan
from twoscan.plans import planner
from twoscan.session import stage


#: Bytes that the identifier lists of a task's chunk and its levels may take.
TASK_MEMORY = 1 << 30


@dataclass
class ScanLedger:
    """Full reads of the basket table, by purpose; building baskets from pairs is a preparation and kept apart."""

    passes: list[str] = field(default_factory=list)
    prep: int = 0

    def read(self, why: str) -> None:
        self.passes.append(why)

    @property
    def scans(self) -> int:
        return len(self.passes)


@dataclass
class MiningResult:
    """``itemsets(itemset, k, cnt, support)``; the rest says how they came about."""

    itemsets: DataFrame
    n_baskets: int
    min_count: int
    ledger: ScanLedger
    local: DataFrame | None = None
    pool: DataFrame | None = None
    recounted: DataFrame | None = None
    levels: list = field(default_factory=list)
    truncated: bool = False
    approximate: bool = False

    @property
    def scans(self) -> int:
        return self.ledger.scans

    def displayed(self) -> DataFrame:
        """Itemsets with items joined by a bar, counts as BIGINT."""
        return displayed(self.itemsets)


def displayed(sets: DataFrame) -> DataFrame:
    from twoscan.functions.basketize import display

    return sets.select(display().alias("itemset"), F.col("k").cast("bigint").alias("k"), F.col("cnt").cast("bigint").alias("cnt"), "support")


def resolve_share(baskets: DataFrame, min_support: Ratio | None, min_count: int | None, n_baskets: int | None) -> Fraction:
    """The threshold as an exact share; an absolute count needs the number of baskets."""
    if (min_support is None) == (min_count is None):
        raise ValueError("give either min_support or min_count")
    if min_support is not None:
        return ratio(min_support)
    n = n_baskets if n_baskets is not None else baskets.count()
    return Fraction(min(max(1, min_count), max(1, n)), max(1, n))


def _chunked(baskets: DataFrame, plan: ChunkPlan) -> DataFrame:
    return baskets if plan.mode == "by_split" or "chunk_id" in baskets.columns else plan.assign(baskets)


def first_scan_plan(baskets: DataFrame, share: Fraction, plan: ChunkPlan, most_occurrences: int | None = None, extents: list[DataFrame] | None = None, **options) -> DataFrame:
    if extents:
        # Tasks of a union have numbers of their own, so chunks have, too.
        return union_all([phase1.mine_chunks(x.coalesce(1), share, True, most_occurrences, **options) for x in extents])
    if plan.mode != "by_split" and plan.n == 1:
        # One chunk is one task whatever moves: it reads the rows as they are, without a shuffle or a sort of them all.
        return phase1.mine_chunks(baskets.coalesce(1), share, True, None, **options)
    return phase1.mine_chunks(baskets, share, plan.mode == "by_split" and "chunk_id" not in baskets.columns, most_occurrences, **options)


def first_scan(baskets: DataFrame, share: Fraction, plan: ChunkPlan, ledger: ScanLedger, most_occurrences: int | None = None, extents: list[DataFrame] | None = None, **options) -> tuple[DataFrame, merge.ChunkTotals]:
    """Local rows, staged so that phase I runs once, and their totals."""
    local = stage(first_scan_plan(baskets, share, plan, most_occurrences, extents, **options), "local")
    ledger.read("phase 1")
    return local, merge.chunk_totals(local)


def two_scan_mine(
    baskets: DataFrame,
    min_support: Ratio | None = None,
    chunks: ChunkPlan = ChunkPlan.by_split(),
    *,
    min_count: int | None = None,
    tids: str = "auto",
    prune: bool = True,
    bound: str = "exact",
    strategy: str = "kernel",
    max_len: int | None = None,
    max_pool: int | None = None,
    max_local_sets: int | None = 2_000_000,
    n_baskets: int | None = None,
    task_memory: int = TASK_MEMORY,
    count_steps: bool = False,
    width: int = 4096,
    extents: list[DataFrame] | None = None,
) -> MiningResult:
    """Frequent itemsets of ``baskets(tid, items)`` with exact counts, in two scans at most.

    ``n_baskets`` overrides the number of baskets (for tables that leave out empty ones). Limits fail loudly.
    ``task_memory``: bytes that a chunk's lists may take; a split that holds more is cut as it is read, and pools beyond
    a broadcast are counted in rounds, each with a scan of its own, which the ledger lists. ``count_steps`` merges
    identifier arrays throughout and counts what merges advance over.

    ``extents``: the chunks as tables of their own, which together are ``baskets``; one task reads each as it is, so that
    files dealt at random (``sources.files.extent_chunks``) are mined without a shuffle.

    ``tids="hashbits"`` mines chunks by hashed bit fields of ``width`` bits. Local counts are estimates then, so every
    pool set is counted again: counts are exact, but frequent sets may be missing, and the result says ``approximate``.
    """
    hashed = tids == "hashbits"
    if hashed:
        prune = False
    if count_steps:
        tids, strategy = "array", "kernel_arrays"
    share = resolve_share(baskets, min_support, min_count, n_baskets)
    ledger = ScanLedger()
    placed = baskets if extents is not None else _chunked(baskets, chunks)
    occurrences, level_bytes = planner.task_budget(task_memory)
    options = {"kind": tids, "max_len": max_len, "most_sets": max_local_sets, "level_bytes": level_bytes, "width": width, "count_pairs": False if count_steps else None}
    local, totals = first_scan(placed, share, chunks, ledger, most_occurrences=occurrences, extents=extents, **options)
    if n_baskets is not None and n_baskets != totals.baskets:
        if n_baskets < totals.baskets:
            raise ValueError(f"{totals.baskets} baskets are there, more than n_baskets")
        whole = merge.ChunkTotals(totals.chunks, n_baskets, totals.sum_min)
    else:
        whole = totals
    pool = merge.with_bounds(merge.merge_local(local), whole, share, bound, prune)
    pool = stage(pool, "pool")
    sizes = {r[0]: r[1] for r in pool.groupBy("status").count().collect()}
    if max_pool is not None and sum(sizes.values()) > max_pool:
        raise recount_limit(max_pool, sum(sizes.values()))
    need = max(1, least_count(share, whole.baskets))
    done = pool.where("status = 'resolved'").select("itemset", "k", F.col("cum_count").alias("cnt"))
    counted = None
    if sizes.get("open"):
        open_ = pool.where("status = 'open'")
        counted = stage(recount.count_candidates(placed, open_, strategy), "counted")
        for _ in range(recount.rounds_for(open_) if strategy.startswith("kernel") and sizes["open"] > recount.MOST_POOL // 16 else 1):
            ledger.read("phase 2")
        done = done.unionByName(counted.select("itemset", "k", "cnt"))
    final = done.where(F.col("cnt") >= need).withColumn("support", F.col("cnt") / F.lit(max(1, whole.baskets)))
    return MiningResult(final, whole.baskets, need, ledger, local, pool, counted, truncated=max_len is not None, approximate=hashed)


def recount_limit(limit: int, found: int) -> RuntimeError:
    return RuntimeError(f"the pool holds {found} sets, more than max_pool={limit}; use larger or better mixed chunks")


def approximate_mine(baskets: DataFrame, min_support: Ratio | None = None, chunks: ChunkPlan = ChunkPlan.by_split(), *, min_count: int | None = None, tids: str = "auto", max_len: int | None = None, width: int = 4096) -> MiningResult:
    """Stop after scan 1: a superset of the frequent sets, ``itemset, k, cnt_low, cnt_high, exact``; none is missing.

    With ``tids="hashbits"`` counts are estimates: no set is called exact, both bounds are the sum of the chunks'
    estimates, and sets may be missing.
    """
    share = resolve_share(baskets, min_support, min_count, None)
    ledger = ScanLedger()
    occurrences, level_bytes = planner.task_budget(TASK_MEMORY)
    options = {"kind": tids, "max_len": max_len, "width": width, "level_bytes": level_bytes}
    local, totals = first_scan(_chunked(baskets, chunks), share, chunks, ledger, most_occurrences=occurrences, **options)
    pool = merge.with_bounds(merge.merge_local(local), totals, share)
    if tids == "hashbits":
        kept = pool.select("itemset", "k", F.col("cum_count").alias("cnt_low"), F.col("cum_count").alias("cnt_high"), F.lit(False).alias("exact"))
        return MiningResult(kept, totals.baskets, least_count(share, totals.baskets), ledger, local, pool, truncated=max_len is not None, approximate=True)
    kept = pool.where("status <> 'dropped'").select("itemset", "k", F.col("cum_count").alias("cnt_low"), "cnt_high", (F.col("status") == "resolved").alias("exact"))
    return MiningResult(kept, totals.baskets, least_count(share, totals.baskets), ledger, local, pool, truncated=max_len is not None)


def union_all(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)
