"""Identifier lists of items and their intersection: sorted arrays, exact bit fields, hashed bit fields."""

from __future__ import annotations

from collections.abc import Iterable

import numpy as np


#: Bytes of bit fields that a chunk may hold whatever its density; beyond it sparse lists are arrays.
BIT_BYTES = 32 << 20
#: List elements that one step of many intersections looks up at once.
STEP = 1 << 21


class ArrayLists:
    """Sorted position arrays of all lists, one after another.

    ``steps``: elements that a merge of the two lists of each intersection so far advances over, until one list ends.
    """

    def __init__(self, values: np.ndarray, lengths: np.ndarray, n: int, steps: int = 0) -> None:
        self.values, self.lengths, self.n, self.steps = values, lengths, max(1, n), steps
        self.starts = np.cumsum(lengths) - lengths
        self._keys: np.ndarray | None = None

    @classmethod
    def build(cls, rows: np.ndarray, codes: np.ndarray, n_items: int, n: int) -> ArrayLists:
        order = np.lexsort((rows, codes))
        return cls(rows[order].astype(np.int32), np.bincount(codes, minlength=n_items), n)

    @classmethod
    def of_blocks(cls, blocks: Iterable[tuple[np.ndarray, np.ndarray]], lengths: np.ndarray, n: int) -> ArrayLists:
        """From blocks of ascending rows; ``lengths`` are the lists' in all."""
        values, ends = np.empty(int(lengths.sum()), np.int32), np.cumsum(lengths) - lengths
        for rows, codes in blocks:
            order = np.argsort(codes, kind="stable")
            count = np.bincount(codes, minlength=len(lengths))
            values[np.repeat(ends - (np.cumsum(count) - count), count) + np.arange(len(order))] = rows[order]
            ends = ends + count
        return cls(values, lengths, n)

    def keys(self) -> np.ndarray:
        """List number and position in one ascending number."""
        if self._keys is None:
            self._keys = np.repeat(np.arange(len(self.lengths), dtype=np.int64) * self.n, self.lengths) + self.values
        return self._keys

    def meet(self, a: np.ndarray, b: np.ndarray) -> ArrayLists:
        return self.meet_with(self, a, b)

    def meet_with(self, other: ArrayLists, a: np.ndarray, b: np.ndarray) -> ArrayLists:
        values, lengths, steps = [np.empty(0, np.int32)], np.zeros(len(a), np.int64), 0
        size = np.cumsum(self.lengths[a])
        at = 0
        while at < len(a):
            upto = max(at + 1, int(np.searchsorted(size, (size[at - 1] if at else 0) + STEP, side="right")))
            x, y = a[at:upto], b[at:upto]
            count = self.lengths[x]
            owner = np.repeat(np.arange(len(x)), count)
            mine = self.values[np.repeat(self.starts[x] - (np.cumsum(count) - count), count) + np.arange(len(owner))]
            keys = other.keys()
            place = np.searchsorted(keys, y[owner] * other.n + mine)
            hit = place < len(keys)
            hit[hit] = keys[place[hit]] == (y[owner] * other.n + mine)[hit]
            lengths[at:upto] = np.bincount(owner[hit], minlength=len(x))
            values.append(mine[hit])
            steps += self._advanced(other, x, y) - int(hit.sum())
            at = upto
        return ArrayLists(np.concatenate(values), lengths, self.n, self.steps + steps)

    def _advanced(self, other: ArrayLists, x: np.ndarray, y: np.ndarray) -> int:
        """Elements of both lists up to the smaller one of their last ones."""
        some = (self.lengths[x] > 0) & (other.lengths[y] > 0)
        x, y = x[some], y[some]
        if not len(x):
            return 0
        end = np.minimum(self.values[self.starts[x] + self.lengths[x] - 1], other.values[other.starts[y] + other.lengths[y] - 1]).astype(np.int64)
        upto = lambda lists, which: np.searchsorted(lists.keys(), which * lists.n + end, side="right") - lists.starts[which]
        return int((upto(self, x) + upto(other, y)).sum())

    def take(self, at: np.ndarray) -> ArrayLists:
        count = self.lengths[at]
        where = np.repeat(self.starts[at] - (np.cumsum(count) - count), count) + np.arange(int(count.sum()))
        return ArrayLists(self.values[where], count, self.n, self.steps)

    def counts(self) -> np.ndarray:
        return self.lengths

    def cost(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return 8 * self.lengths[a]

    @property
    def nbytes(self) -> int:
        return self.values.nbytes

    @staticmethod
    def joined(parts: list[ArrayLists]) -> ArrayLists:
        return ArrayLists(np.concatenate([p.values for p in parts]), np.concatenate([p.lengths for p in parts]), parts[0].n)


class BitLists:
    """One bit per position: exact, since positions inside a chunk are dense. An intersection is an AND of words."""

    steps = 0  # an AND advances over no list

    def __init__(self, words: np.ndarray) -> None:
        self.words = words

    @classmethod
    def build(cls, rows: np.ndarray, codes: np.ndarray, n_items: int, n: int, width: int | None = None) -> BitLists:
        """``width``: bits per field; positions are hashed into it by their remainder (then counts are approximate)."""
        return cls.of_blocks([(rows, codes)], n_items, n, width)

    @classmethod
    def of_blocks(cls, blocks: Iterable[tuple[np.ndarray, np.ndarray]], n_items: int, n: int, width: int | None = None) -> BitLists:
        width = width or max(1, n)
        words = np.zeros((n_items, -(-width // 64)), np.uint64)
        for rows, codes in blocks:
            at = rows % width
            np.bitwise_or.at(words, (codes, at // 64), np.uint64(1) << (at % 64).astype(np.uint64))
        return cls(words)

    def meet(self, a: np.ndarray, b: np.ndarray) -> BitLists:
        return BitLists(self.words[a] & self.words[b])

    def meet_with(self, other: BitLists, a: np.ndarray, b: np.ndarray) -> BitLists:
        return BitLists(self.words[a] & other.words[b])

    def take(self, at: np.ndarray) -> BitLists:
        return BitLists(self.words[at])

    def counts(self) -> np.ndarray:
        return np.bitwise_count(self.words).sum(axis=1, dtype=np.int64)

    def cost(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return np.full(len(a), 8 * self.words.shape[1])

    @property
    def nbytes(self) -> int:
        return self.words.nbytes

    @staticmethod
    def joined(parts: list[BitLists]) -> BitLists:
        return BitLists(np.concatenate([p.words for p in parts]))


def build(kind: str, rows: np.ndarray, codes: np.ndarray, n_items: int, n: int, width: int = 4096):
    return build_blocks(kind, [(rows, codes)], np.bincount(codes, minlength=n_items), n, width)


def build_blocks(kind: str, blocks: Iterable[tuple[np.ndarray, np.ndarray]], lengths: np.ndarray, n: int, width: int = 4096):
    """``array``, ``bits``, ``hashbits``, or ``auto``; ``lengths`` are the lists'.

    Bits are faster; ``auto`` takes arrays where they need less space and bits would need more than ``BIT_BYTES``.
    """
    n_items = len(lengths)
    if kind == "auto":
        kind = "array" if int(lengths.sum()) * 32 < n_items * n and n_items * n > 8 * BIT_BYTES else "bits"
    if kind == "array":
        return ArrayLists.of_blocks(blocks, lengths, n)
    return BitLists.of_blocks(blocks, n_items, n, width if kind == "hashbits" else None)
