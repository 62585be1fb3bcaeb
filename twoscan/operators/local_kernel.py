"""Mining of one chunk in memory: all locally frequent itemsets of all lengths, by vertical lists."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass, field

import numpy as np

from twoscan.functions import tids

#: Bytes of identifier lists that one level may hold; beyond it the lists of a group are rebuilt from single items.
LEVEL_BYTES = 256 << 20
PAIRS = 1 << 15
#: Bytes of lists that meet at once.
STEP_BYTES = 32 << 20


class TooManySets(RuntimeError):
    """A chunk holds more locally frequent itemsets than allowed."""


@dataclass
class Level:
    """Frequent itemsets of one length as rows of item codes in lexicographic order.

    ``keys``: position of the prefix in the level before, times the number of frequent items, plus the last one's rank
    among them; ascending.
    """

    sets: np.ndarray
    counts: np.ndarray
    keys: np.ndarray


@dataclass
class Profile:
    k: int
    grown: int
    pruned: int
    kept: int
    compares: int


@dataclass
class Occurrences:
    """Distinct occurrences of a chunk in blocks of whole baskets: ``(rows, codes)``, ascending. Blocks can be read again.

    ``counts`` by code. ``n_items`` and ``total`` are the items and occurrences of the chunk; blocks may lack infrequent ones.
    """

    blocks: Callable[[], Iterable[tuple[np.ndarray, np.ndarray]]]
    counts: np.ndarray
    n_items: int
    total: int

    @classmethod
    def of(cls, rows: np.ndarray, codes: np.ndarray, n_items: int) -> Occurrences:
        return cls(lambda: [(rows, codes)], np.bincount(codes, minlength=n_items), n_items, len(rows))


@dataclass
class ChunkAnswer:
    levels: list[Level] = field(default_factory=list)
    profile: list[Profile] = field(default_factory=list)


def find(levels: list[Level], n_items: int, rows: np.ndarray) -> np.ndarray:
    """Position of each row of codes in the level of its length, -1 if it is not there."""
    at = rows[:, 0].astype(np.int64)
    for k in range(1, rows.shape[1] + 1):
        keys = levels[k - 1].keys
        want = at if k == 1 else np.where(at >= 0, at * n_items + rows[:, k - 1], -1)
        pos = np.searchsorted(keys, want)
        hit = pos < len(keys)
        hit[hit] = keys[pos[hit]] == want[hit]
        at = np.where(hit, pos, -1)
    return at


def _partners(level: Level) -> np.ndarray:
    """For each itemset how many later ones differ from it in the last item only."""
    sets = level.sets
    m = len(sets)
    new = np.ones(m, bool)
    new[1:] = (sets[1:, :-1] != sets[:-1, :-1]).any(axis=1) if sets.shape[1] > 1 else False
    begins = np.flatnonzero(new)
    return np.repeat(np.append(begins[1:], m), np.diff(np.append(begins, m))) - np.arange(m) - 1


def pair_blocks(level: Level, size: int = PAIRS) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """All pairs (a, b), a before b, of itemsets that differ in the last item only, a block at a time."""
    if len(level.sets) < 2:
        return
    partners = _partners(level)
    upto = np.cumsum(partners)
    for at in range(0, int(upto[-1]), size):
        i = np.arange(at, min(at + size, int(upto[-1])))
        a = np.searchsorted(upto, i, side="right")
        yield a, a + 1 + i - (upto[a] - partners[a])


def extend_by_one(level: Level) -> tuple[np.ndarray, np.ndarray]:
    blocks = list(pair_blocks(level))
    if not blocks:
        return np.empty(0, np.int64), np.empty(0, np.int64)
    return np.concatenate([x for x, _ in blocks]), np.concatenate([y for _, y in blocks])


def counted_pairs(blocks: Iterable[tuple[np.ndarray, np.ndarray]], n_items: int, least: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Frequent pairs of codes with their counts, from the pairs inside baskets; rows are ascending, codes too within a row.

    What sparse chunks want: it costs the pairs that occur and not all pairs of items.
    """
    keys, counts, held, size = np.empty(0, np.int64), np.empty(0, np.int64), [], 0

    def fold() -> tuple[np.ndarray, np.ndarray]:
        u, c = np.unique(np.concatenate(held), return_counts=True)
        both = np.concatenate((keys, u))
        k, where = np.unique(both, return_inverse=True)
        return k, np.bincount(where, np.concatenate((counts, c)), len(k)).astype(np.int64)

    for rows, codes in blocks:
        lag = 1
        while lag < len(rows):
            same = np.flatnonzero(rows[lag:] == rows[:-lag])
            if not len(same):
                break
            held.append(codes[same] * n_items + codes[same + lag])
            size += len(same)
            if size > 1 << 23:
                keys, counts = fold()
                held, size = [], 0
            lag += 1
    if held:
        keys, counts = fold()
    ok = counts >= least
    return keys[ok] // n_items, keys[ok] % n_items, counts[ok]


def prune_by_subsets(levels: list[Level], n_items: int, rows: np.ndarray) -> np.ndarray:
    """Which candidates have all their subsets of one item less among the frequent ones."""
    k = rows.shape[1]
    good = np.ones(len(rows), bool)
    for drop in range(k - 2):  # the two last subsets are the parents
        left = np.flatnonzero(good)
        if not len(left):
            break
        good[left] = find(levels, n_items, np.delete(rows[left], drop, axis=1)) >= 0
    return good


def mine(rows: np.ndarray, codes: np.ndarray, n_items: int, n: int, least: int, **options) -> ChunkAnswer:
    """``(rows[i], codes[i])``: distinct occurrences of items in the ``n`` baskets of the chunk, in order."""
    return mine_blocks(Occurrences.of(rows, codes, n_items), n, least, **options)


def mine_blocks(found: Occurrences, n: int, least: int, kind: str = "auto", max_len: int | None = None, most_sets: int | None = None, prune: bool = True, width: int = 4096, level_bytes: int = LEVEL_BYTES, count_pairs: bool | None = None) -> ChunkAnswer:
    """All frequent itemsets of the ``n`` baskets of the chunk.

    ``count_pairs``: whether length 2 is counted inside baskets before lists meet; by cost if None. Only merges of array
    lists are comparisons that the profile counts: ANDs of bit fields and counting inside baskets advance over no list.
    """
    out = ChunkAnswer()
    if not n or not found.total:
        return out
    # Lists are made of frequent items only: their number is bounded by the support, that of all items is not.
    kept = np.flatnonzero(found.counts >= least)
    counts, rank, inside = found.counts[kept], np.full(len(found.counts), -1, np.int64), 0
    rank[kept] = np.arange(len(kept))

    def blocks() -> Iterator[tuple[np.ndarray, np.ndarray]]:
        for rows, codes in found.blocks():
            own = rank[codes]
            alive = own >= 0
            yield rows[alive], own[alive]

    def seen() -> Iterator[tuple[np.ndarray, np.ndarray]]:
        nonlocal inside
        for rows, codes in blocks():
            inside += _pairs_inside(rows)
            yield rows, codes

    if len(kept):
        singles = lists = tids.build_blocks(kind, seen(), counts, n, width)
        if kind == "hashbits":  # fields count less than their items' true counts
            counts = singles.counts()
            often = np.flatnonzero(counts >= least)
            kept, counts = kept[often], counts[often]
            singles = lists = singles.take(often)
    n_items = len(kept)
    out.profile.append(Profile(1, found.n_items, 0, n_items, found.total))
    if not n_items:
        return out
    own = np.arange(n_items)
    out.levels.append(Level(own[:, None].astype(np.int32), counts.astype(np.int64), own))
    k, total = 2, n_items
    while max_len is None or k <= max_len:
        before = out.levels[-1]
        grown = int(_partners(before).sum()) if len(before.sets) > 1 else 0
        if not grown:
            break
        known = None
        if k == 2 and kind != "hashbits" and count_pairs is not False and (count_pairs or _cheaper_inside(inside, grown, n)):
            first, second, known = counted_pairs(blocks(), n_items, least)
            blocks = iter([(first, second)] if len(first) else [])
        else:
            blocks = pair_blocks(before)
        keep_a, keep_b, keep_counts, parts, pruned, held, compares = [], [], [], [], 0, 0, 0
        for pa, pb in blocks:
            if prune and k > 2:
                good = prune_by_subsets(out.levels, n_items, np.hstack((before.sets[pa], before.sets[pb, -1:])))
                pruned += int((~good).sum())
                pa, pb = pa[good], pb[good]
            if not len(pa):
                continue
            cost = np.cumsum((singles if lists is None else lists).cost(*((before.sets[pa, 0], pb) if lists is None else (pa, pb))))
            s = 0
            while s < len(pa):
                e = max(s + 1, int(np.searchsorted(cost, (cost[s - 1] if s else 0) + STEP_BYTES, side="right")))
                qa, qb = pa[s:e], pb[s:e]
                s = e
                if lists is None:
                    base, same = singles.take(before.sets[qa, 0]), np.arange(len(qa))
                    for j in range(1, k - 1):
                        base = base.meet_with(singles, same, before.sets[qa, j])
                    met = base.meet_with(singles, same, before.sets[qb, -1])
                    compares += met.steps
                else:
                    met = lists.meet(qa, qb)
                    compares += met.steps - lists.steps
                c = met.counts()
                ok = np.flatnonzero(c >= least)
                keep_a.append(qa[ok])
                keep_b.append(qb[ok])
                keep_counts.append(c[ok])
                total += len(ok)
                if most_sets is not None and total > most_sets:
                    raise TooManySets(f"more than {most_sets} locally frequent itemsets; raise the support, the limit, or set max_len")
                if parts is not None and len(ok):
                    parts.append(met.take(ok))
                    held += parts[-1].nbytes
                    if held > level_bytes:
                        parts = None
        pa, pb = (np.concatenate(x) if x else np.empty(0, np.int64) for x in (keep_a, keep_b))
        out.profile.append(Profile(k, grown, pruned, len(pa), compares))
        if not len(pa):
            break
        last = before.sets[pb, -1:]
        out.levels.append(Level(np.hstack((before.sets[pa], last)), np.concatenate(keep_counts), pa * n_items + last[:, 0]))
        lists = type(singles).joined(parts) if parts else None
        k += 1
    for level in out.levels:
        level.sets = kept.astype(np.int32)[level.sets]
    return out


def _pairs_inside(rows: np.ndarray) -> int:
    """Pairs of occurrences in the same basket; rows are ascending."""
    lengths = np.diff(np.flatnonzero(np.concatenate(([True], rows[1:] != rows[:-1], [True])))) if len(rows) else np.zeros(1, np.int64)
    return int((lengths * (lengths - 1) // 2).sum())


def _cheaper_inside(inside: int, grown: int, n: int) -> bool:
    """Sorting the pairs that occur, at some 64 word operations each, against one AND per word of all pairs of items."""
    return inside * 64 < grown * -(-n // 64)
