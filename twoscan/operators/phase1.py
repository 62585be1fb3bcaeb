"""First scan: every chunk is mined on its own, in one Arrow-fed task per chunk."""

from __future__ import annotations

import tempfile
from collections.abc import Iterator
from fractions import Fraction

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from twoscan.functions.exact import least_count
from twoscan.operators import local_kernel
from twoscan.session import ship, tidy

#: Occurrences of a chunk that a task holds as they come; what is beyond goes to scratch files, a block at a time.
BLOCK = 1 << 20
#: Parts into which the items of a block fall by hash; counts of one part of all blocks are summed at once.
PARTS = 64


def occurrences(items: pa.ChunkedArray | pa.Array) -> tuple[np.ndarray, np.ndarray, pa.Array, int]:
    """Distinct (basket, item code) pairs of a list column, the items in ascending order of code, and the baskets."""
    if isinstance(items, pa.ChunkedArray):
        items = items.combine_chunks()
    lengths = pc.fill_null(pc.list_value_length(items), 0).to_numpy(zero_copy_only=False)
    flat = items.flatten()
    rows = np.repeat(np.arange(len(lengths), dtype=np.int64), lengths)
    coded = flat.dictionary_encode()
    codes = coded.indices.to_numpy(zero_copy_only=False)
    if coded.null_count:
        real = ~np.asarray(coded.is_null())
        rows, codes = rows[real], codes[real]
    codes = codes.astype(np.int64)
    names = coded.dictionary
    order = pc.sort_indices(names).to_numpy()
    rank = np.empty(len(order), np.int64)
    rank[order] = np.arange(len(order))
    codes = rank[codes]
    n_items = max(1, len(order))
    both = np.unique(rows * n_items + codes)
    return both // n_items, both % n_items, names.take(pa.array(order)), len(lengths)


def occurrences_of(items: pa.Array, known: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (basket, code) pairs of the ``known`` items in a list column, ascending; codes are positions in ``known``."""
    flat = items.flatten()
    codes = pc.index_in(flat, known.cast(flat.type) if known.type != flat.type else known)
    real = np.flatnonzero(np.asarray(codes.is_valid()))
    ends = np.cumsum(pc.fill_null(pc.list_value_length(items), 0).to_numpy(zero_copy_only=False))
    width = max(1, len(known))
    both = np.unique(np.searchsorted(ends, real, side="right") * width + codes.drop_null().to_numpy(zero_copy_only=False))
    return both // width, both % width


def schema_for(item: T.DataType) -> T.StructType:
    """Local rows. A chunk's closing row has a null itemset and carries its counters as (k, grown, pruned, kept, compares)."""
    return T.StructType(
        [
            T.StructField("chunk_id", T.LongType()),
            T.StructField("chunk_size", T.LongType()),
            T.StructField("chunk_min", T.LongType()),
            T.StructField("itemset", T.ArrayType(item)),
            T.StructField("k", T.IntegerType()),
            T.StructField("local_count", T.LongType()),
            T.StructField("profile", T.ArrayType(T.ArrayType(T.LongType()))),
        ]
    )


class Chunk:
    """The occurrences of a chunk, taken in as its baskets come and read once.

    A chunk of more than ``block`` occurrences is coded a block at a time, by the block's own items. The codes and the
    items with their counts rest in scratch files without a name, which end with the task; so what a task holds is one
    block and the lists of frequent items, whatever the number of baskets and of items.
    """

    def __init__(self, block: int = BLOCK) -> None:
        self.block, self.n, self.total = block, 0, 0
        self._held: list[pa.Array] = []
        self._waiting = 0
        self._sizes: list[tuple[int, int]] = []  # baskets and occurrences of each block that is written
        self._items = self._codes = self._writer = None

    def add(self, items: pa.Array) -> None:
        for part in cut(items, self.block):
            more = len(part.flatten())
            if self._held and self._waiting + more > self.block:
                self._write()
            self._held.append(part)
            self._waiting += more
            self.n += len(part)

    def _write(self) -> None:
        rows, codes, names, n = occurrences(pa.chunked_array(self._held))
        self._held, self._waiting = [], 0
        part = (pd.util.hash_array(names.to_numpy(zero_copy_only=False), categorize=False) % PARTS).astype(np.int64)
        order = np.argsort(part, kind="stable")
        place = np.empty(len(order), np.int32)
        place[order] = np.arange(len(order), dtype=np.int32)
        known = pa.record_batch({"item": names.take(pa.array(order)), "cnt": pa.array(np.bincount(codes, minlength=len(order))[order])})
        if self._writer is None:
            self._items, self._codes = tempfile.TemporaryFile(), tempfile.TemporaryFile()
            self._writer = pa.ipc.new_file(pa.PythonFile(self._items, "w"), known.schema)
        ends = np.cumsum(np.bincount(part, minlength=PARTS))
        for i, end in enumerate(ends):
            begin = ends[i - 1] if i else 0
            self._writer.write_batch(known.slice(begin, end - begin))
        self._codes.write(np.bincount(rows, minlength=n).astype(np.int32).data)
        self._codes.write(place[codes].data)
        self._sizes.append((n, len(codes)))
        self.total += len(codes)

    def finish(self, least: int) -> tuple[local_kernel.Occurrences, pa.Array]:
        """Occurrences and items in ascending order of code; of a written chunk those that at least ``least`` baskets hold."""
        if self._writer is None:
            rows, codes, names, _ = occurrences(pa.chunked_array(self._held))
            return local_kernel.Occurrences.of(rows, codes, len(names)), names
        if self._held:
            self._write()
        self._writer.close()
        items, n_items, often = pa.ipc.open_file(pa.PythonFile(self._items, "r")), 0, []
        for i in range(PARTS):
            part = pa.Table.from_batches([items.get_batch(b * PARTS + i) for b in range(len(self._sizes))]).group_by("item").aggregate([("cnt", "sum")])
            n_items += len(part)
            often.append(part.filter(pc.greater_equal(part.column("cnt_sum"), least)))
        found = pa.concat_tables(often).sort_by("item").combine_chunks()
        names = found.column("item").combine_chunks()
        return local_kernel.Occurrences(lambda: self._blocks(items, names), found.column("cnt_sum").to_numpy(), n_items, self.total), names

    def _blocks(self, items: pa.ipc.RecordBatchFileReader, often: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Occurrences of the items in ``often``, coded by their positions there."""
        self._codes.seek(0)
        before, width = 0, max(1, len(often))
        for b, (n, size) in enumerate(self._sizes):
            lengths, codes = (np.frombuffer(self._codes.read(4 * x), np.int32) for x in (n, size))
            own = pa.chunked_array([items.get_batch(b * PARTS + i).column("item") for i in range(PARTS)])
            rank = pc.fill_null(pc.index_in(own, often), -1).to_numpy().astype(np.int64)[codes]
            alive = rank >= 0
            both = np.repeat(np.arange(before, before + n), lengths)[alive] * width + rank[alive]
            both.sort()
            yield both // width, both % width
            before += n


def _answer_table(found: Chunk, chunk: int, share: Fraction, options: dict) -> pa.Table:
    n = found.n
    least = max(1, least_count(share, n))
    occurring, names = found.finish(least)
    got = local_kernel.mine_blocks(occurring, n, least, **options)
    sets = [pa.ListArray.from_arrays(pa.array(np.arange(0, len(v.sets) * v.sets.shape[1] + 1, v.sets.shape[1], dtype=np.int32)), names.take(pa.array(v.sets.ravel()))) for v in got.levels]
    sets.append(pa.array([None], pa.list_(names.type)))
    lengths = np.concatenate([np.full(len(v.sets), v.sets.shape[1], np.int32) for v in got.levels] + [np.zeros(1, np.int32)])
    counts = np.concatenate([v.counts for v in got.levels] + [np.zeros(1, np.int64)])
    total = len(counts)
    profile = [[p.k, p.grown, p.pruned, p.kept, p.compares] for p in got.profile]
    return pa.table(
        {
            "chunk_id": pa.array(np.full(total, chunk)),
            "chunk_size": pa.array(np.full(total, n)),
            "chunk_min": pa.array(np.full(total, least)),
            "itemset": pa.chunked_array(sets),
            "k": pa.array(lengths),
            "local_count": pa.array(counts.astype(np.int64)),
            "profile": pa.array([None] * (total - 1) + [profile], pa.list_(pa.list_(pa.int64()))),
        }
    )


#: Chunks of one split at most, as part of their numbers.
SPLIT_CHUNKS = 1 << 20


def mine_chunks(baskets: DataFrame, share: Fraction, by_split: bool = False, most_occurrences: int | None = None, **options) -> DataFrame:
    """Local rows of all chunks: ``baskets`` has ``items`` and, unless chunks are the input splits, ``chunk_id``.

    A split without baskets is no chunk; one with more than ``most_occurrences`` items in all is cut into several, as
    it is read. Only ``items`` and ``chunk_id`` are read.
    """
    ship(baskets.sparkSession)
    shape = schema_for(baskets.schema["items"].dataType.elementType)
    if not by_split:

        def one(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            found, number = Chunk(), 0
            for b in batches:
                if b.num_rows:
                    number = b.column(0)[0].as_py()
                    found.add(b.column(1))
            yield from _answer_table(found, number, share, options).to_batches()
            del found
            tidy()

        return baskets.select("chunk_id", "items").groupBy("chunk_id").applyInArrow(one, shape)

    def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        number, found, size = TaskContext.get().partitionId() * SPLIT_CHUNKS, Chunk(), 0
        for b in batches:
            for part in cut(b.column(0), most_occurrences):
                more = len(part.flatten())
                if found.n and most_occurrences is not None and size + more > most_occurrences:
                    yield from _answer_table(found, number, share, options).to_batches()
                    number, found, size = number + 1, Chunk(), 0
                found.add(part)
                size += more
        if found.n:
            yield from _answer_table(found, number, share, options).to_batches()
        del found
        tidy()

    return baskets.select("items").mapInArrow(split, shape)


def cut(items: pa.Array, most: int | None) -> Iterator[pa.Array]:
    """Runs of baskets of at most ``most`` items in all (or of one basket)."""
    if not len(items):
        return
    if most is None:
        yield items
        return
    ends = np.cumsum(pc.fill_null(pc.list_value_length(items), 0).to_numpy(zero_copy_only=False))
    at = 0
    while at < len(items):
        upto = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + most, side="right")))
        yield items.slice(at, upto - at)
        at = upto
