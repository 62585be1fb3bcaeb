"""Stupid-backoff scores of documents: n-gram counts partitioned by hash, joined to the documents' n-grams, summed.

A word scores the relative count of the longest n-gram that ends at it and stands at least ``min_count`` times in the
corpus, each step back to a shorter one costing a factor. Texts are lower-cased in A-Z and split at ASCII white space.

Words and n-grams are known by 64-bit hashes; two that collide count as one (of a billion different n-grams about one
in 40 runs holds such a pair). Documents work in blocks. A block sends each of its distinct n-grams once, whatever their number of uses, to the
partition of the n-gram's hash; that partition adds up the counts and returns them to the blocks that asked, in the
order asked. So no common n-gram is hot, and what moves is the packed hashes and their counts, not one row per use. A
row holds what one block asks of one partition: never more rows than distinct n-grams of the blocks, as empty ones are
not sent, and far fewer until a corpus has so many partitions that a block sends each of them only a few.
An n-gram of three words or more is only asked for if both n-grams of one word less inside it reach ``min_count``, as
else it cannot reach it either. Blocks are kept in a table bucketed by block, so answers come to them and they stay.

Null, empty and blank texts have no words and score 0; null ids and repeated rows are scored like any other and count
in the corpus; an empty table gives an empty result; very long texts are counted whole; other columns are ignored.
"""

from __future__ import annotations

import math
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twoscan.session import shared_folder, ship, slots, stage, tidied, track

ORDER = 3
FACTOR = 0.4
SCALE = 1_000_000  # scores are summed as whole millionths of a natural logarithm, so that sums do not depend on order
BLOCK_WORDS = 2_000_000
BUCKET_BYTES = 16 << 20
_A, _B = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(32))) * _A
    h = (h ^ (h >> np.uint64(29))) * _B
    return h ^ (h >> np.uint64(32))


def ngram_hashes(words: np.ndarray, begins: np.ndarray, order: int) -> list[np.ndarray]:
    """For each order the 64-bit hash of the n-gram that ends at each word, 0 where the document has no so long one."""
    place = np.arange(len(words)) - begins
    h = _mix(words)
    out = []
    for n in range(1, order + 1):
        if n > 1:
            longer = np.zeros(len(words), np.uint64)
            longer[1:] = _mix(h[:-1] * _B + words[1:] + np.uint64(n))
            h = longer
        out.append(np.where(place < n - 1, np.uint64(0), np.maximum(h, np.uint64(1))))
    return out


def _squeeze(keys: np.ndarray) -> bytes:
    """Sorted hashes as differences: five low byte planes as they are, the high ones, mostly zero, compressed."""
    planes = np.diff(keys, prepend=np.uint64(0)).view(np.uint8).reshape(-1, 8).T
    return planes[:5].tobytes() + zlib.compress(planes[5:].tobytes(), 1)


def _spread(blob: bytes, n: int) -> np.ndarray:
    low = np.frombuffer(blob, np.uint8, 5 * n).reshape(5, n)
    high = np.frombuffer(zlib.decompress(blob[5 * n :]), np.uint8).reshape(3, n)
    return np.cumsum(np.ascontiguousarray(np.vstack((low, high)).T).view(np.uint64).ravel(), dtype=np.uint64)


def _token_blocks(docs: DataFrame, block_words: int) -> DataFrame:
    """One row per block: ids, word counts, the words' hashes and the documents' words as positions in them."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first, serial = TaskContext.get().partitionId() << 32, 0
        known: dict[bytes, int] = {}
        ids, sizes, words, total = [], [], [], 0
        id_type = None

        def flush() -> pa.RecordBatch:
            hashes = np.fromiter((xxhash.xxh64_intdigest(w, 42) for w in known), np.uint64, len(known))
            flat = np.concatenate(words) if words else np.empty(0, np.uint32)
            names = ["block", "ids", "sizes", "hashes", "words"]
            cells = [pa.array([first + serial], pa.int64()), pa.array([ids], pa.list_(id_type)), pa.array([sizes], pa.list_(pa.int64()))]
            return pa.RecordBatch.from_arrays([*cells, pa.array([hashes.tobytes()], pa.binary()), pa.array([zlib.compress(flat.view(np.uint8).reshape(-1, 4).T.tobytes(), 1)], pa.binary())], names)

        for b in batches:
            id_type = b.column(0).type
            for id_, t in zip(b.column(0).to_pylist(), b.column(1).cast(pa.binary())):
                got = (t.as_py() or b"").lower().split()
                add = known.setdefault
                words.append(np.array([add(w, len(known)) for w in got], np.uint32))
                ids.append(id_)
                sizes.append(len(got))
                total += len(got)
                if total >= block_words:
                    yield flush()
                    serial += 1
                    known, ids, sizes, words, total = {}, [], [], [], 0
        if ids:
            yield flush()

    return docs.mapInArrow(tidied(run), f"block bigint, ids array<{kind}>, sizes array<bigint>, hashes binary, words binary")


def _open(hashes: bytes, words: bytes, sizes: np.ndarray, order: int) -> tuple[np.ndarray, list[np.ndarray]]:
    n = int(sizes.sum())
    at = np.ascontiguousarray(np.frombuffer(zlib.decompress(words), np.uint8).reshape(4, n).T).view(np.uint32).ravel()
    begins = np.repeat(np.cumsum(sizes) - sizes, sizes)
    return begins, ngram_hashes(np.frombuffer(hashes, np.uint64)[at], begins, order)


def _bucketed(blocks: DataFrame, buckets: int) -> DataFrame:
    """Blocks as a table in the shared folder, bucketed by block: later steps bring small rows to them without moving them."""
    spark = blocks.sparkSession
    name = f"twoscan_lm_{uuid.uuid4().hex}"
    path = f"{shared_folder(spark)}/{name}"
    blocks.write.bucketBy(buckets, "block").option("path", path).saveAsTable(name)
    track(spark, path, name)
    return spark.table(name)


class _Block:
    """A block's n-grams and, as answers come in, their corpus counts."""

    def __init__(self, row, min_count: int, order: int) -> None:
        self.sizes = np.asarray(row["sizes"], np.int64)
        self.begins, self.grams = _open(row["hashes"], row["words"], self.sizes, order)
        self.place = np.arange(len(self.begins)) - self.begins
        self.min_count = min_count
        self.counts: list[np.ndarray] = []

    def wanted(self) -> tuple[np.ndarray, np.ndarray]:
        """Where the next longer n-grams are asked for, and their hashes there."""
        n = len(self.counts) + 1
        use = self.place >= n - 1
        if n > 2:
            often = self.counts[-1] >= self.min_count
            use &= often
            use[1:] &= often[:-1]
        at = np.flatnonzero(use)
        return at, self.grams[n - 1][at]

    def learn(self, answers: pd.DataFrame) -> None:
        n = len(self.counts) + 1
        at, h = self.wanted()
        got = np.zeros(len(self.place), np.int64)
        blobs = answers.loc[answers["n"] == n].sort_values("part")["totals"]
        if len(blobs):
            totals = np.concatenate([np.frombuffer(zlib.decompress(t), np.int64) for t in blobs])
            got[at] = totals[np.unique(h, return_inverse=True)[1]]
        self.counts.append(got)


def score(docs: DataFrame, text: str = "text", id: str = "doc_id", order: int = ORDER, factor: float = FACTOR, min_count: int = 2, block_words: int = BLOCK_WORDS, parts: int | None = None) -> DataFrame:
    """``doc_id, n_words, score``: the sum over words in millionths; ``parts`` n-gram partitions (from the size if None)."""
    spark = docs.sparkSession
    ship(spark)
    rows = docs.select(F.col(id).alias("doc_id"), F.col(text).alias("text"))
    # Buckets follow the size of the texts, so that no task's share grows with the corpus.
    size = rows.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    buckets = max(int(spark.conf.get("spark.sql.shuffle.partitions")), math.ceil(size / BUCKET_BYTES))
    blocks = _bucketed(_token_blocks(rows, block_words), buckets)
    total = blocks.select(F.coalesce(F.sum(F.aggregate("sizes", F.lit(0).cast("bigint"), lambda a, x: a + x)), F.lit(0))).first()[0]
    # A partition holds at most about 4 million of the n-grams sent; there are never more than one per word and length.
    parts = parts or max(2 * slots(spark) if total > 1_000_000 else 2, math.ceil(total / 4_000_000))
    step = np.uint64((1 << 64) // parts + 1)

    def packed(b: _Block, block: int, n: int, h: np.ndarray) -> pd.DataFrame:
        u, c = np.unique(h, return_counts=True)
        part, heads = np.unique(u // step, return_index=True)  # ascending like u; parts that get nothing get no row
        cuts = zip(part.tolist(), heads.tolist(), np.append(heads[1:], len(u)).tolist())
        rows = [(n, k, block, e - s, _squeeze(u[s:e]), zlib.compress(c[s:e].astype(np.uint32).tobytes(), 1)) for k, s, e in cuts]
        return pd.DataFrame(rows, columns=["n", "part", "block", "size", "keys", "counts"])

    def ask_short(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for p in frames:
            for row in p.to_dict("records"):
                b = _Block(row, min_count, min(order, 2))
                for n, h in enumerate(b.grams, 1):
                    yield packed(b, row["block"], n, h[b.place >= n - 1])

    def ask_longer(key, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        b = _Block(left.iloc[0], min_count, int(left["upto"].iloc[0]))
        while len(b.counts) + 1 < len(b.grams):
            b.learn(right)
        return packed(b, key[0], len(b.grams), b.wanted()[1])

    def add(p: pd.DataFrame) -> pd.DataFrame:
        p = p.sort_values("block")
        sizes = p["size"].to_numpy()
        keys = np.concatenate([_spread(k, s) for k, s in zip(p["keys"], sizes)])
        counts = np.concatenate([np.frombuffer(zlib.decompress(c), np.uint32) for c in p["counts"]]).astype(np.int64)
        order_ = np.argsort(keys, kind="stable")
        sorted_ = keys[order_]
        heads = np.flatnonzero(np.concatenate(([True], sorted_[1:] != sorted_[:-1])))
        sums = np.add.reduceat(counts[order_], heads)
        back = np.empty(len(keys), np.int64)
        back[order_] = np.repeat(sums, np.diff(np.append(heads, len(keys))))
        ends = np.cumsum(sizes)
        return pd.DataFrame({"n": p["n"], "part": p["part"], "block": p["block"], "totals": [zlib.compress(back[e - s : e].tobytes(), 1) for s, e in zip(sizes, ends)]})

    def answer(key, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        row = left.iloc[0]
        b = _Block(row, min_count, order)
        while len(b.counts) < order:
            b.learn(right)
        value, done = np.zeros(len(b.place)), np.zeros(len(b.place), bool)
        for n in range(order, 0, -1):
            if n > 1:
                use = ~done & (b.counts[n - 1] >= min_count)
                before = np.flatnonzero(use) - 1
                value[use] = np.log(b.counts[n - 1][use] / b.counts[n - 2][before])
            else:
                use = ~done
                value[use] = np.log(b.counts[0][use] / float(total))
            steps = np.minimum(order, b.place + 1) - n  # an n-gram that would begin before the text is no step back
            value[use] += steps[use] * math.log(factor)
            done |= use
        sums = np.zeros(len(b.sizes), np.int64)
        np.add.at(sums, np.repeat(np.arange(len(b.sizes)), b.sizes), np.rint(value * SCALE).astype(np.int64))
        return pd.DataFrame({"doc_id": list(row["ids"]), "n_words": b.sizes, "score": sums})

    kind = docs.schema[id].dataType.simpleString()
    asked = "n int, part int, block bigint, size bigint, keys binary, counts binary"
    told_as = "n int, part int, block bigint, totals binary"
    tokens = blocks.select("block", "sizes", "hashes", "words")
    told = stage(tokens.mapInPandas(tidied(ask_short), asked).groupBy("n", "part").applyInPandas(add, told_as), "lm-counts")
    for n in range(3, order + 1):
        upto = tokens.withColumn("upto", F.lit(n))
        sent = upto.groupBy("block").cogroup(told.groupBy("block")).applyInPandas(ask_longer, asked)
        told = told.unionByName(stage(sent.groupBy("n", "part").applyInPandas(add, told_as), "lm-counts"))
    return blocks.groupBy("block").cogroup(told.groupBy("block")).applyInPandas(answer, f"doc_id {kind}, n_words bigint, score bigint")


OP8_SQL = r"""
WITH w AS (
  SELECT rid, doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS a
  FROM (SELECT doc_id, text, row_number() OVER () AS rid FROM documents)),
o AS (
  SELECT rid, generate_subscripts(a, 1) AS i, unnest(a) AS w3 FROM w),
p AS (
  SELECT rid, i, w3, lag(w3, 1) OVER d AS w2, lag(w3, 2) OVER d AS w1 FROM o WINDOW d AS (PARTITION BY rid ORDER BY i)),
c1 AS (SELECT w3, count(*) AS n FROM p GROUP BY w3),
c2 AS (SELECT w2, w3, count(*) AS n FROM p WHERE w2 IS NOT NULL GROUP BY w2, w3),
c3 AS (SELECT w1, w2, w3, count(*) AS n FROM p WHERE w1 IS NOT NULL GROUP BY w1, w2, w3),
s AS (
  SELECT p.rid, CASE
      WHEN c3.n >= 2 THEN ln(c3.n / b2.n::DOUBLE)
      WHEN c2.n >= 2 THEN ln(c2.n / b1.n::DOUBLE) + (CASE WHEN p.i >= 3 THEN 1 ELSE 0 END) * ln(0.4::DOUBLE)
      ELSE ln(c1.n / (SELECT count(*) FROM p)::DOUBLE) + (least(p.i, 3) - 1) * ln(0.4::DOUBLE) END AS v
  FROM p JOIN c1 ON p.w3 = c1.w3
    LEFT JOIN c1 b1 ON p.w2 = b1.w3
    LEFT JOIN c2 ON p.w2 = c2.w2 AND p.w3 = c2.w3
    LEFT JOIN c2 b2 ON p.w1 = b2.w2 AND p.w2 = b2.w3
    LEFT JOIN c3 ON p.w1 = c3.w1 AND p.w2 = c3.w2 AND p.w3 = c3.w3),
t AS (SELECT rid, sum(round(v * 1000000)::BIGINT)::BIGINT AS score FROM s GROUP BY rid)
SELECT w.doc_id, len(w.a)::BIGINT AS n_words, coalesce(t.score, 0)::BIGINT AS score
FROM w LEFT JOIN t ON w.rid = t.rid
"""
