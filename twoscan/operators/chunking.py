"""Disjoint chunks of a basket table, all by plain arithmetic on dense positions, and their size from memory."""

from __future__ import annotations

from dataclasses import dataclass, replace
from fractions import Fraction

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from twoscan.session import stage

MODES = ("single", "sequential", "random_extents", "random_rows", "round_robin", "by_split")


def dense_positions(df: DataFrame, *order: str, name: str = "pos") -> DataFrame:
    """Number rows from 0 in an order without one task seeing them all: balanced ranges, each counted on its own.

    The ranges are sorted, numbered and staged once, whole rows move once; offsets are one number per range.
    """
    ranged = stage(df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_at", F.monotonically_increasing_id()), "ranges")
    own = ranged.withColumn("_range", F.shiftright("_at", 33))  # the upper bits are the range, the lower ones the row in it
    before = Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    offsets = own.groupBy("_range").count().select("_range", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("_offset"))
    numbered = own.join(F.broadcast(offsets), "_range")
    out = numbered.withColumn(name, F.col("_offset") + F.col("_at").bitwiseAND(F.lit((1 << 33) - 1))).drop("_range", "_at", "_offset")
    out._staged_at = ranged._staged_at
    return out


PRIME = (1 << 31) - 1
GOLDEN = 1_327_217_885  # near PRIME times the golden section: multiples of it spread evenly modulo PRIME


@dataclass(frozen=True)
class ChunkPlan:
    """How baskets are dealt into chunks. ``order`` names the columns that give the storage order."""

    mode: str = "by_split"
    n: int = 1
    seed: int = 1
    extent_rows: int = 100
    order: tuple[str, ...] = ("tid",)

    def __post_init__(self) -> None:
        if self.mode not in MODES or self.n < 1 or self.extent_rows < 1:
            raise ValueError(f"no such plan: {self}")

    @classmethod
    def single(cls) -> ChunkPlan:
        return cls("single")

    @classmethod
    def sequential(cls, n: int, order: tuple[str, ...] = ("tid",)) -> ChunkPlan:
        return cls("sequential", n, order=order)

    @classmethod
    def random_extents(cls, n: int, extent_rows: int = 100, seed: int = 1, order: tuple[str, ...] = ("tid",)) -> ChunkPlan:
        return cls("random_extents", n, seed, extent_rows, order)

    @classmethod
    def random_rows(cls, n: int, seed: int = 1, order: tuple[str, ...] = ("tid",)) -> ChunkPlan:
        return cls("random_rows", n, seed, 1, order)

    @classmethod
    def round_robin(cls, n: int, order: tuple[str, ...] = ("tid",)) -> ChunkPlan:
        return cls("round_robin", n, order=order)

    @classmethod
    def by_split(cls) -> ChunkPlan:
        """Each task's input is a chunk: nothing moves. What a large table wants."""
        return cls("by_split")

    def multiplier(self) -> tuple[int, int]:
        """Factor and shift of the arithmetic permutation of extents; equal shares of it go to the chunks."""
        return GOLDEN + 2 * (self.seed % 997), self.seed * 2_654_435_761 % PRIME

    def chunk_of(self, pos: Column, total: int) -> Column:
        """Chunk number of a position among ``total``."""
        n = F.lit(self.n)
        if self.mode == "single" or total == 0:
            return F.lit(0).cast("int")
        if self.mode == "sequential":
            return F.floor(((pos + 1) * n - 1) / F.lit(total)).cast("int") if total * self.n < 1 << 52 else F.expr(f"int(((pos + 1) * {self.n} - 1) div {total})")
        if self.mode == "round_robin":
            return (pos % n).cast("int")
        rows = self.extent_rows if self.mode == "random_extents" else 1
        a, b = self.multiplier()
        extent = F.floor(pos / F.lit(rows)).cast("bigint")
        spread = (extent % PRIME * F.lit(a).cast("bigint") + F.lit(b).cast("bigint")) % F.lit(PRIME).cast("bigint")
        return F.shiftright(spread * n, 31).cast("int")

    def assign(self, baskets: DataFrame) -> DataFrame:
        """``baskets`` with ``pos`` (dense, in storage order) and ``chunk_id``; rows are staged, as two scans read them."""
        if self.mode == "by_split":
            raise ValueError("chunks by split have no column; the miner takes them as they come")
        if self.mode == "single":
            return baskets.withColumn("chunk_id", F.lit(0))
        placed = dense_positions(baskets, *self.order)
        total = placed.count()
        return placed.withColumn("chunk_id", self.chunk_of(F.col("pos"), total))

    def chunk_sql(self, total: str, pos: str = "pos", n: str | None = None) -> str:
        """The same arithmetic as SQL over positions; ``n`` may be an expression."""
        n = n or str(self.n)
        if self.mode == "single":
            return "0"
        if self.mode == "sequential":
            return f"((({pos} + 1) * {n} - 1) // {total})"
        if self.mode == "round_robin":
            return f"({pos} % {n})"
        rows = self.extent_rows if self.mode == "random_extents" else 1
        a, b = self.multiplier()
        return f"((((({pos} // {rows}) % {PRIME} * {a} + {b}) % {PRIME}) * {n}) >> 31)"

    def with_n(self, n: int) -> ChunkPlan:
        return replace(self, n=n)


def chunk_rows(memory_bytes: int, mean_length: Fraction | int, tid_bytes: int = 4) -> int:
    """Baskets whose single-item lists fill the memory."""
    return int(Fraction(memory_bytes) / (tid_bytes * Fraction(mean_length)))


def size_chunks(memory_bytes: int, mean_length: Fraction | int, n_items: int, n_baskets: int, tid_bytes: int = 4) -> dict[str, int]:
    """Baskets per chunk, mean list length, and number of chunks for a table of ``n_baskets``."""
    rows = max(1, chunk_rows(memory_bytes, mean_length, tid_bytes))
    return {"chunk_rows": rows, "mean_list": memory_bytes // (tid_bytes * max(1, n_items)), "chunks": max(1, -(-n_baskets // rows))}
