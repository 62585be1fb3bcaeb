"""Choices made before a plan is built: list representation, chunk size, order of growth, way of recounting."""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twoscan.operators.chunking import ChunkPlan, size_chunks
from twoscan.operators.recount import MOST_POOL

BUCKET = 32_768  # positions of one bit field
TID_BYTES = 4


def dense_enough(list_length: int, n: int) -> bool:
    """Whether a bit per position takes no more space than an identifier per occurrence (1 of 32 positions)."""
    return list_length * 8 * TID_BYTES >= n


def choose_tids(occurrences: int, n_items: int, n: int) -> str:
    return "bits" if n_items == 0 or dense_enough(-(-occurrences // n_items), n) else "array"


@dataclass(frozen=True)
class MemoryPlan:
    chunk_rows: int
    chunks: int
    order: str  # breadth keeps a level's lists, depth rebuilds those of a group
    level_bytes: int


def task_budget(memory_bytes: int) -> tuple[int, int]:
    """Occurrences whose identifiers fill half of a task's memory, and the quarter that a level's lists may fill."""
    return max(1, memory_bytes // 2 // TID_BYTES), memory_bytes // 4


def memory_plan(memory_bytes: int, mean_length: Fraction | int, n_items: int, n_baskets: int, sets_per_level: int = 4096) -> MemoryPlan:
    """Half of a task's memory for single-item lists, a quarter for a level's lists, the rest for Arrow batches."""
    got = size_chunks(memory_bytes // 2, mean_length, n_items, n_baskets, TID_BYTES)
    level = sets_per_level * min(got["chunk_rows"], n_baskets) // 8
    return MemoryPlan(got["chunk_rows"], got["chunks"], "breadth" if level <= memory_bytes // 4 else "depth", memory_bytes // 4)


def recount_rounds(pool_sets: int, most_pool: int = MOST_POOL) -> int:
    """Broadcasts, and passes over the baskets, that a pool needs."""
    return max(1, -(-pool_sets // most_pool))


def fitting(plan: ChunkPlan, baskets: DataFrame, memory_bytes: int) -> ChunkPlan:
    """``plan`` with so many chunks that each fits a task of ``memory_bytes``; one aggregate over the baskets."""
    n, occurrences = baskets.agg(F.count("*"), F.coalesce(F.sum(F.size("items")), F.lit(0))).first()
    got = memory_plan(memory_bytes, Fraction(max(1, occurrences), max(1, n)), 1, n)
    return plan.with_n(got.chunks)
