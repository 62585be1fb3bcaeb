"""Experiments: how pools, scans, comparisons and times move with chunks, support, size and basket length."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twoscan.baselines import levelwise
from twoscan.functions.exact import percent
from twoscan.operators import measures, phase1
from twoscan.operators.chunking import ChunkPlan
from twoscan.operators.miner import MiningResult, two_scan_mine
from twoscan.session import stage, unstage
from twoscan.sources.synthetic import Shape, generate

SHAPES = {f"T{t}.I{i}": Shape(t=t, i=i) for t, i in ((5, 2), (10, 2), (10, 4), (20, 2), (20, 4), (20, 6))}
SUPPORTS = ("2", "1.5", "1", "0.75", "0.5", "0.33", "0.25")


def timed(run: Callable[[], MiningResult]) -> tuple[MiningResult, int, float]:
    began = time.time()
    got = run()
    sets = got.itemsets.count()
    return got, sets, time.time() - began


def synth(spark: SparkSession, shape: Shape, d: int, seed: int = 1) -> DataFrame:
    return stage(generate(spark, Shape(**{**shape.__dict__, "d": d}), seed), "synth")


def pool_by_chunks(baskets: DataFrame, pct: str, counts: tuple[int, ...], plan: ChunkPlan = ChunkPlan.sequential(1)) -> list[dict]:
    """Largest, mean and summed local sets and the pool, for each number of chunks; ``_2``: of sets of two items on."""
    placed = stage(plan.assign(baskets), "placed").drop("chunk_id")
    total, out = placed.count(), []
    for n in counts:
        local = stage(phase1.mine_chunks(placed.withColumn("chunk_id", plan.with_n(n).chunk_of(F.col("pos"), total)), percent(pct)), "local")
        row = {"n": n}
        for tail, part in (("", local), ("_2", local.where("itemset IS NULL OR k >= 2"))):
            got = measures.local_set_sizes(part).crossJoin(measures.pool_size(part)).first().asDict()
            row |= {f"{k}{tail}": v for k, v in got.items() if not tail or k != "chunks"}
        out.append(row)
        unstage(local)
    return out


def skew(spark: SparkSession, d: int, pct: str = "0.75", counts: tuple[int, ...] = (5, 10, 15, 20, 25, 30), extent_rows: int = 20) -> dict[str, list[dict]]:
    """Mean basket length drifting from 5 to 20 along the table: chunks in storage order against permuted extents."""
    baskets = synth(spark, Shape(t=5, i=4, drift_to=20), d)
    return {"sequential": pool_by_chunks(baskets, pct, counts), "random": pool_by_chunks(baskets, pct, counts, ChunkPlan.random_extents(1, extent_rows))}


def reads(baskets: DataFrame, name: str, supports: tuple[str, ...], chunks: int = 10) -> list[dict]:
    """Scans and page reads of both methods, and the scans that the two-scan miner saves."""
    pages, out = measures.page_reads(measures.plain_bytes(baskets), 1), []
    placed = ChunkPlan.sequential(chunks).assign(baskets)
    for s in supports:
        ours, base = two_scan_mine(placed, percent(s)), levelwise.mine(baskets, percent(s), "batched")
        out.append({"shape": name, "support": s, "scans": ours.scans, "level_scans": base.scans, "reads": ours.scans * pages, "level_reads": base.scans * pages, "gain": 1 - ours.scans / base.scans})
    return out


def support_sweep(baskets: DataFrame, supports: tuple[str, ...] = SUPPORTS, chunks: int = 10, subset: str = "batched") -> list[dict]:
    """Level-wise against one and several chunks, as support falls: times and scans; chunks are placed beforehand.

    One chunk is one task, so its time is that of one core; the others use what the session has.
    """
    out = []
    tables = {"one": baskets.coalesce(1), "many": ChunkPlan.sequential(chunks).assign(baskets)}
    for s in supports:
        row: dict = {"support": s}
        for name, table in tables.items():
            got, sets, sec = timed(lambda t=table: two_scan_mine(t, percent(s)))
            row |= {f"{name}_s": round(sec, 2), f"{name}_scans": got.scans, "sets": sets}
        base, sets, sec = timed(lambda: levelwise.mine(baskets, percent(s), subset))
        assert sets == row["sets"]
        out.append(row | {"level_s": round(sec, 2), "level_scans": base.scans})
    return out


def scale_up(spark: SparkSession, shape: Shape, sizes: tuple[int, ...], pct: str = "0.75", rows_per_chunk: int = 10_000) -> dict[str, dict[int, float]]:
    """Times of both methods as the table grows and chunks keep their size, relative to the two-scan one's smallest."""
    ours, base = {}, {}
    for d in sizes:
        baskets = synth(spark, shape, d)
        placed = ChunkPlan.sequential(max(1, d // rows_per_chunk)).assign(baskets)
        ours[d] = timed(lambda: two_scan_mine(placed, percent(pct)))[2]
        base[d] = timed(lambda: levelwise.mine(baskets, percent(pct), "batched"))[2]
    first = ours[min(ours)]
    return {"seconds": ours, "two_scan": measures.normalised(ours), "level_wise": {k: v / first for k, v in base.items()}}


def length_up(spark: SparkSession, volume: int, lengths: tuple[int, ...] = (5, 10, 20, 50), counts: tuple[int, ...] = (750, 250), chunks: int = 4) -> list[dict]:
    """Longer baskets at a constant number of items in all, with absolute thresholds."""
    out = []
    for t in lengths:
        baskets = synth(spark, Shape(t=t, i=4), max(1, volume // t))
        placed = ChunkPlan.sequential(chunks).assign(baskets)
        for c in counts:
            ours, sets, a = timed(lambda: two_scan_mine(placed, min_count=c))
            base, _, b = timed(lambda: levelwise.mine(baskets, min_count=c, subset="batched"))
            out.append({"length": t, "count": c, "sets": sets, "two_scan_s": round(a, 2), "level_s": round(b, 2), "scans": ours.scans, "level_scans": base.scans})
    return out
