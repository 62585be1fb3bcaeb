"""Level-wise baseline: candidates of one length at a time, counted by testing them against every basket, a scan per length."""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from twoscan.functions.exact import Ratio, least_count
from twoscan.operators.local_kernel import Level, Profile, extend_by_one, prune_by_subsets
from twoscan.operators.miner import MiningResult, ScanLedger, resolve_share
from twoscan.operators.phase1 import BLOCK, cut, occurrences_of
from twoscan.session import ship, stage, tidy

MOST_CANDIDATES = 2_000_000
LEAF = 32


class HashTree:
    """Candidates of one length; inner nodes hash an item, leaves hold a few candidates to be tested by their masks."""

    def __init__(self, sets: np.ndarray) -> None:
        self.k = sets.shape[1]
        self.fan = max(16, math.ceil((len(sets) / LEAF) ** (1 / self.k)))
        self.rows = [tuple(s) for s in sets.tolist()]
        self.masks = [sum(1 << c for c in s) for s in self.rows]
        self.root = self._grow(list(range(len(self.rows))), 0)

    def _grow(self, ids: list[int], depth: int):
        if len(ids) <= LEAF or depth == self.k:
            return ids
        below: dict[int, list[int]] = {}
        for i in ids:
            below.setdefault(self.rows[i][depth] % self.fan, []).append(i)
        return {h: self._grow(v, depth + 1) for h, v in below.items()}

    def test(self, basket: list[int], counts: list[int]) -> int:
        """Count the candidates inside a basket of ascending codes; returns how many were tested."""
        mask = sum(1 << c for c in basket)
        leaves: dict[int, list[int]] = {}
        self._walk(self.root, basket, 0, 0, leaves)
        tests = 0
        for ids in leaves.values():
            tests += len(ids)
            for i in ids:
                if self.masks[i] & mask == self.masks[i]:
                    counts[i] += 1
        return tests

    def _walk(self, node, basket: list[int], at: int, depth: int, leaves: dict[int, list[int]]) -> None:
        if isinstance(node, list):
            leaves[id(node)] = node
            return
        for j in range(at, len(basket) - (self.k - depth) + 1):
            below = node.get(basket[j] % self.fan)
            if below is not None:
                self._walk(below, basket, j + 1, depth + 1, leaves)


@dataclass
class LevelWiseResult(MiningResult):
    subset_tests: int = 0
    word_compares: int = 0


def _test_all(rows: np.ndarray, codes: np.ndarray, n: int, n_items: int, sets: np.ndarray) -> np.ndarray:
    """Bit fields of every basket against those of every candidate."""
    words = -(-n_items // 64)

    def fields(r: np.ndarray, c: np.ndarray, m: int) -> np.ndarray:
        f = np.zeros((m, words), np.uint64)
        np.bitwise_or.at(f, (r, c // 64), np.uint64(1) << (c % 64).astype(np.uint64))
        return f

    baskets = fields(rows, codes, n)
    wanted = fields(np.repeat(np.arange(len(sets)), sets.shape[1]), sets.ravel().astype(np.int64), len(sets))
    out = np.zeros(len(sets), np.int64)
    step = max(1, (1 << 22) // max(1, len(sets) * words))
    for at in range(0, n, step):
        b = baskets[at : at + step, None, :]
        out += ((b & wanted) == wanted).all(axis=2).sum(axis=0)
    return out


def _test_batched(rows: np.ndarray, codes: np.ndarray, n: int, n_items: int, sets: np.ndarray) -> tuple[np.ndarray, int]:
    """Candidates are hashed by their first two items; pairs inside a basket find them, its bit field tests the rest.

    All baskets of a batch at once; ``rows`` and, within a row, ``codes`` are ascending. Returns counts and tests.
    """
    fields = np.zeros((n, -(-n_items // 64)), np.uint64)
    np.bitwise_or.at(fields, (rows, codes // 64), np.uint64(1) << (codes % 64).astype(np.uint64))
    wide = sets.astype(np.int64)
    keys, begins, sizes = np.unique(wide[:, 0] * n_items + wide[:, 1], return_index=True, return_counts=True)
    counts, tested, lag = np.zeros(len(sets), np.int64), 0, 1
    while lag < len(rows):
        same = np.flatnonzero(rows[lag:] == rows[:-lag])
        if not len(same):
            break
        wanted = codes[same] * n_items + codes[same + lag]
        at = np.searchsorted(keys, wanted)
        hit = at < len(keys)
        hit[hit] = keys[at[hit]] == wanted[hit]
        basket, at = rows[same[hit]], at[hit]
        lag += 1
        upto = np.cumsum(sizes[at])
        s = 0
        while s < len(at):
            e = max(s + 1, int(np.searchsorted(upto, (upto[s - 1] if s else 0) + (1 << 21), side="right")))
            size = sizes[at[s:e]]
            who = np.repeat(basket[s:e], size)
            cand = np.repeat(begins[at[s:e]] - (np.cumsum(size) - size), size) + np.arange(int(size.sum()))
            s = e
            tested += len(cand)
            for j in range(2, sets.shape[1]):
                item = wide[cand, j]
                ok = (fields[who, item // 64] >> (item % 64).astype(np.uint64)) & np.uint64(1) == 1
                who, cand = who[ok], cand[ok]
            counts += np.bincount(cand, minlength=len(sets))
    return counts, tested


def _answer(levels: list[Level], names: list, kind: pa.DataType) -> pa.Table:
    items = pa.array(names, kind)
    parts = [pa.ListArray.from_arrays(pa.array(np.arange(0, v.sets.size + 1, v.sets.shape[1], dtype=np.int32)), items.take(pa.array(v.sets.ravel()))) for v in levels]
    counts = np.concatenate([v.counts for v in levels] or [np.empty(0, np.int64)]).astype(np.int64)
    lengths = np.concatenate([np.full(len(v.sets), v.sets.shape[1], np.int32) for v in levels] or [np.empty(0, np.int32)])
    return pa.table({"itemset": pa.chunked_array(parts or [pa.array([], pa.list_(kind))]), "k": lengths, "cnt": counts})


def mine(baskets: DataFrame, min_support: Ratio | None = None, subset: str = "hashtree", *, min_count: int | None = None, max_len: int | None = None) -> LevelWiseResult:
    """``baskets(tid, items)``; one Spark job and one driver round trip per length.

    ``subset``: ``hashtree``, the published way, a basket at a time; ``bitfield``, every candidate against every basket;
    ``batched``, all baskets of a batch at once behind a hash of the first two items, the fastest. The driver holds the
    frequent items and one length's candidates, as the method has it; both are checked.
    """
    if subset not in ("hashtree", "bitfield", "batched"):
        raise ValueError(subset)
    spark = baskets.sparkSession
    ship(spark)
    share = resolve_share(baskets, min_support, min_count, None)
    ledger = ScanLedger()
    # One pass counts items and baskets: each basket adds a null item of its own.
    own = F.array_distinct(F.filter("items", lambda x: x.isNotNull()))
    singles = baskets.select(F.explode(F.concat(F.coalesce(own, F.array().cast(baskets.schema["items"].dataType)), F.array(F.lit(None)))).alias("item"))
    counted = stage(singles.groupBy("item").agg(F.count("*").alias("cnt")), "level")
    first = counted.where("item IS NOT NULL")
    total = int((counted.where("item IS NULL").first() or (None, 0))[1])
    ledger.read("level 1")
    need = max(1, least_count(share, total))
    often = first.where(F.col("cnt") >= need)
    if often.count() > MOST_CANDIDATES:
        raise RuntimeError(f"more than {MOST_CANDIDATES} frequent items")
    found = sorted((r for r in often.collect()), key=lambda r: r[0])
    names = [r[0] for r in found]
    n_items = max(1, len(names))
    levels, profile, tests = [], [Profile(1, first.count(), 0, len(names), 0)], 0
    if names:
        own = np.arange(len(names))
        levels.append(Level(own[:, None].astype(np.int32), np.array([r[1] for r in found], np.int64), own))
    words = -(-n_items // 32)
    sent_names = spark.sparkContext.broadcast(names)  # at most MOST_CANDIDATES
    kind = to_arrow_type(baskets.schema["items"].dataType.elementType)
    while levels and (max_len is None or len(levels) < max_len):
        a, b = extend_by_one(levels[-1])
        if not len(a):
            break
        cand = np.hstack((levels[-1].sets[a], levels[-1].sets[b, -1:]))
        good = prune_by_subsets(levels, n_items, cand)
        k, grown, pruned = cand.shape[1], len(cand), int((~good).sum())
        a, cand = a[good], cand[good]
        if not len(cand):
            profile.append(Profile(k, grown, pruned, 0, 0))
            break
        if len(cand) > MOST_CANDIDATES:
            raise RuntimeError(f"{len(cand)} candidates of length {k}")
        sent = spark.sparkContext.broadcast(cand)

        def scan(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            cand, names = sent.value, sent_names.value
            tree = HashTree(cand) if subset == "hashtree" else None
            known = pa.array(names, kind)
            counts, tested = np.zeros(len(cand), np.int64), 0
            for part in (x for batch in batches for x in cut(batch.column(0), BLOCK)):
                rows, codes = occurrences_of(part, known)
                n = len(part)
                if subset == "batched":
                    c, t = _test_batched(rows, codes, n, len(names), cand)
                    counts += c
                    tested += t
                    continue
                if tree is None:
                    counts += _test_all(rows, codes, n, len(names), cand)
                    tested += n * len(cand)
                    continue
                own_counts = [0] * len(cand)
                cuts = np.flatnonzero(np.diff(rows)) + 1
                for basket in np.split(codes, cuts) if len(rows) else []:
                    if len(basket) >= cand.shape[1]:
                        tested += tree.test(basket.tolist(), own_counts)
                counts += np.array(own_counts)
            at = np.flatnonzero(counts)
            yield pa.RecordBatch.from_arrays([pa.array(np.append(at, -1)), pa.array(np.append(counts[at], tested))], ["id", "cnt"])
            tidy()

        got = baskets.select("items").mapInArrow(scan, "id bigint, cnt bigint").groupBy("id").agg(F.sum("cnt").alias("cnt")).collect()  # one row per candidate
        ledger.read(f"level {k}")
        counts = np.zeros(len(cand), np.int64)
        level_tests = 0
        for i, c in got:
            if i < 0:
                level_tests = c
            else:
                counts[i] = c
        tests += level_tests
        keep = counts >= need
        profile.append(Profile(k, grown, pruned, int(keep.sum()), level_tests))
        if not keep.any():
            break
        levels.append(Level(cand[keep], counts[keep], a[keep] * n_items + cand[keep, -1]))
    final = spark.createDataFrame(_answer(levels, names, kind)).withColumn("support", F.col("cnt") / F.lit(max(1, total)))
    # The profile's comparisons are subset tests; each looks at a bit field of 32-bit words.
    out = LevelWiseResult(final, total, need, ledger, levels=profile, truncated=max_len is not None)
    out.subset_tests, out.word_compares = tests, tests * words
    return out
