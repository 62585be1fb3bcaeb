"""Near duplicates by SimHash: fingerprints within a few bits, found by a hierarchical index in Gray order.

Rows with a null id keep their fingerprint and take the smallest non-null id of their component (null if it has none).
Null, empty and blank texts have fingerprint zero and link like any other. Repeated rows stay, one result row each.
Columns other than the id and the text are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twoscan.session import ship, slots, stage, tidied
from twoscan.llm.components import connected_components, roots_of

SEED = 42
FAN = 8
#: At most so many index blocks exist, whatever the input; beyond it blocks grow.
MOST_BLOCKS = 1 << 16


def shingles(text: bytes, width: int = 3) -> list[int]:
    """XXH64 values of all word shingles of a whole text, repeats included; a shorter text is one shingle."""
    words = text.lower().split()
    if len(words) <= width:
        return [xxhash.xxh64_intdigest(b" ".join(words), SEED)] if words else []
    line = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate(([0], ends[:-width] + 1)).tolist()
    digest = xxhash.xxh64_intdigest
    return [digest(line[s:e], SEED) for s, e in zip(starts, ends[width - 1 :].tolist())]


def majority(hashes: list[int]) -> int:
    """Majority bits over 64-bit values; 0 if there are none."""
    if not hashes:
        return 0
    counts = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 16):
        part = np.array(hashes[at : at + (1 << 16)], dtype=">u8")
        counts += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * counts > len(hashes)).tobytes(), "big")


def fingerprint(text: bytes, width: int = 3) -> int:
    """Majority bits over the XXH64 values of all word shingles of a whole text, repeats included."""
    return majority(shingles(text, width))


def fingerprints(docs: DataFrame, text: str = "text", id: str = "doc_id", width: int = 3) -> DataFrame:
    """``(doc_id, fp)`` of whole texts; ``fp`` is the unsigned fingerprint in a signed BIGINT."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            whole = b.column(1).cast(pa.binary()).to_pylist()
            bits = np.fromiter((fingerprint(t or b"", width) for t in whole), np.uint64, len(whole)).view(np.int64)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(bits)], ["doc_id", "fp"])

    kind = docs.schema[id].dataType.simpleString()
    return docs.select(F.col(id).alias("doc_id"), F.col(text).alias("text")).mapInArrow(tidied(run), f"doc_id {kind}, fp bigint")


def gray_rank(fp: str):
    """Position of a 64-bit word in Gray order, as a signed BIGINT that sorts like the unsigned rank."""
    x = F.col(fp)
    for s in (1, 2, 4, 8, 16, 32):
        x = x.bitwiseXOR(F.shiftrightunsigned(x, s))
    return x.bitwiseXOR(F.lit(-(1 << 63)))


class GrayTree:
    """Nodes over runs of neighbours in Gray order; each knows the bits that all below it share.

    A node holds only the shared bits that its parent does not, so that differences add up on the way down.
    """

    def __init__(self, codes: np.ndarray) -> None:
        self.codes = codes
        low, high, levels = codes.copy(), codes.copy(), []
        while True:
            shared = ~(low ^ high)
            levels.append((shared, low & shared))
            if len(low) == 1:
                break
            cut = np.arange(0, len(low), FAN)
            low, high = np.bitwise_and.reduceat(low, cut), np.bitwise_or.reduceat(high, cut)
        self.levels = []
        above = np.zeros(1, np.uint64)
        for shared, pattern in reversed(levels):
            parent = np.repeat(above, FAN)[: len(shared)] if self.levels else above
            self.levels.append((shared & ~parent, pattern))
            above = shared

    def within(self, queries: np.ndarray, limit: int, block: int = 1024) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Pairs (query position, code position) at ``limit`` or fewer differing bits, by query blocks."""
        for at in range(0, len(queries), block):
            q = np.arange(at, min(at + block, len(queries)))
            node, diff = np.zeros(len(q), np.int64), np.zeros(len(q), np.int64)
            for depth, (mask, pattern) in enumerate(self.levels):
                if depth:
                    q, diff = np.repeat(q, FAN), np.repeat(diff, FAN)
                    node = (node[:, None] * FAN + np.arange(FAN)).ravel()
                    real = node < len(mask)
                    q, node, diff = q[real], node[real], diff[real]
                diff = diff + np.bitwise_count((queries[q] ^ pattern[node]) & mask[node])
                near = diff <= limit
                q, node, diff = q[near], node[near], diff[near]
            yield q, node


def _blocks(reps: DataFrame, rows: int) -> DataFrame:
    """Contiguous runs of the Gray order as one row each, with the bits that a whole run shares."""

    def cut(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        first, serial, held = TaskContext.get().partitionId() << 24, 0, np.empty(0, np.int64)

        def row(codes: np.ndarray) -> dict:
            u = codes.view(np.uint64)
            low, high = np.bitwise_and.reduce(u), np.bitwise_or.reduce(u)
            shared = ~(low ^ high)
            return {"block": first + serial, "codes": codes.tobytes(), "mask": shared.view(np.int64), "pattern": (low & shared).view(np.int64)}

        for p in parts:
            held = np.concatenate((held, p["fp"].to_numpy()))
            while len(held) >= 2 * rows:
                yield pd.DataFrame([row(held[:rows])])
                held, serial = held[rows:], serial + 1
        if len(held):
            yield pd.DataFrame([row(held)])

    ranked = reps.select("fp", gray_rank("fp").alias("rank"))
    n = max(1, min(MOST_BLOCKS, 4 * slots(reps.sparkSession)))
    return ranked.repartitionByRange(n, "rank").sortWithinPartitions("rank").mapInPandas(tidied(cut), "block bigint, codes binary, mask bigint, pattern bigint")


def near_links(reps: DataFrame, limit: int = 2, rows: int = 4096) -> DataFrame:
    """``reps(fp)``: distinct fingerprints. Links ``(u, v)`` that join all fingerprints within ``limit`` bits.

    All close pairs are found; per block pair only a spanning set of them is returned, so a group of n close
    fingerprints costs n rows and not n * n.
    """
    spark = reps.sparkSession
    ship(spark)
    n = reps.count()
    rows = max(rows, -(-n // (MOST_BLOCKS // 2)))
    blocks = stage(_blocks(reps, rows), "gray-blocks")
    # One small row per block: at most MOST_BLOCKS by the choice of rows, whatever the size of the input.
    top = blocks.select("block", "mask", "pattern").orderBy("block").toPandas()
    if len(top) > 2 * MOST_BLOCKS:
        raise RuntimeError("more index blocks than planned")
    sent = spark.sparkContext.broadcast(tuple(top[c].to_numpy(np.int64) for c in ("block", "mask", "pattern")))

    def meet(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        ids, masks, patterns = sent.value
        for p in parts:
            for b, m, t in zip(p["block"], p["mask"], p["pattern"]):
                gap = np.bitwise_count(((patterns ^ np.int64(t)) & masks & np.int64(m)).view(np.uint64))
                j = ids[(gap <= limit) & (ids >= b)]
                yield pd.DataFrame({"i": np.full(len(j), b), "j": j})

    def search(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for p in parts:
            for i, j, a, b in zip(p["i"], p["j"], p["a"], p["b"]):
                left, right = np.frombuffer(a, np.uint64), np.frombuffer(b, np.uint64)
                if i == j:
                    all_, shift = left, 0
                else:
                    all_, shift = np.concatenate((left, right)), len(left)
                root = np.arange(len(all_))
                for q, leaf in GrayTree(right).within(left, limit):
                    if i == j:
                        q, leaf = q[q < leaf], leaf[q < leaf]
                    if len(q):
                        found = roots_of(np.concatenate((root, q)), np.concatenate((np.arange(len(all_)), leaf + shift)), len(all_))
                        root = found
                moved = np.flatnonzero(root != np.arange(len(root)))
                codes = all_.view(np.int64)
                yield pd.DataFrame({"u": codes[moved], "v": codes[root[moved]]})

    pairs = stage(blocks.select("block", "mask", "pattern").repartition(max(1, min(len(top), 4 * slots(spark)))).mapInPandas(tidied(meet), "i bigint, j bigint"), "gray-pairs")
    m = pairs.count()
    joined = pairs.join(blocks.select(F.col("block").alias("i"), F.col("codes").alias("a")), "i").join(blocks.select(F.col("block").alias("j"), F.col("codes").alias("b")), "j")
    return joined.repartition(max(1, min(m, 8 * slots(spark) + m // 64))).mapInPandas(tidied(search), "u bigint, v bigint")


def near_duplicates(docs: DataFrame, text: str = "text", id: str = "doc_id", width: int = 3, limit: int = 2, rows: int = 4096) -> DataFrame:
    """One row per document: ``doc_id, fp, component_id`` (smallest id reachable over links of ``limit`` bits or fewer)."""
    prints = stage(fingerprints(docs, text, id, width), "prints")
    reps = stage(prints.groupBy("fp").agg(F.min("doc_id").alias("rep")), "print-reps")
    found = connected_components(near_links(reps, limit, rows))
    named = found.withColumnRenamed("node", "fp").join(reps, "fp")
    least = stage(named.groupBy("component").agg(F.min("rep").alias("least")), "least")
    moved = stage(named.join(least, "component").select("fp", "least"), "moved")
    final = stage(reps.join(moved, "fp", "left").select("fp", F.coalesce("least", "rep").alias("component_id")), "final-reps")
    return prints.join(final, "fp").select("doc_id", "fp", "component_id")
