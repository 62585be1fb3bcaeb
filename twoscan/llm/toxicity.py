"""Toxicity by logistic regression, trained with FTRL-proximal steps over hashed word n-grams and skip-grams.

Besides words, neighbouring pairs and pairs over one word, a word's first four letters are a feature. Each feature has
its own learning rate, and L1 keeps all but telling features at exactly zero, so the fitted weights are a short sparse
list that is broadcast. Features are presences, so a long text dilutes nothing. Null and empty texts
score the bias alone; repeated rows and null ids score like any other row; other columns are ignored. Without labels
of both kinds every text scores next to the share of label 1 (next to 0 without any label).
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twoscan.session import ship, tidied

BITS = 22
L1, SAMPLE = 12.0, 12_000
_WORD = re.compile(r"[^\W\d_]+")
_A, _B = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


#: Letters of a word's beginning, which counts as a word of its own: inflected and joined forms share it.
STEM = 4


def _hash(word: str) -> int:
    h = 1469598103934665603
    for c in word.encode():
        h = ((h ^ c) * 1099511628211) & 0xFFFFFFFFFFFFFFFF
    return h


class Words:
    """Hashes of words and of their beginnings (0 for short words), remembered up to a bound."""

    def __init__(self, most: int = 250_000) -> None:
        self.known: dict[str, int] = {}
        self.hashes = np.zeros((2, most + 1), np.uint64)
        self.most = most

    def __call__(self, text: str) -> np.ndarray:
        words = _WORD.findall(text.lower())
        known = self.known
        out = list(map(known.get, words))
        if None in out:
            if len(known) + out.count(None) > self.most:
                known.clear()
                if len(words) > self.most:  # more words than are remembered: no table for this text
                    return np.array([[_hash(w) for w in words], [_hash(w[:STEM] + "*") if len(w) > STEM else 0 for w in words]], np.uint64)
                out = [None] * len(words)
            for i, at in enumerate(out):
                if at is None:
                    w = words[i]
                    at = known.get(w)
                    if at is None:
                        at = known[w] = len(known)
                        self.hashes[:, at] = _hash(w), _hash(w[:STEM] + "*") if len(w) > STEM else 0
                    out[i] = at
        return self.hashes[:, np.array(out, np.int64)]


def features(both: np.ndarray) -> np.ndarray:
    """Buckets of words and their beginnings, neighbouring pairs and pairs over one word, repeats included."""
    h, stems = both
    s = np.uint64(64 - BITS)
    parts = [(h * _A) >> s, (stems[stems != 0] * _A) >> s]
    for gap in (1, 2):
        if len(h) > gap:
            parts.append(((h[:-gap] * _B + h[gap:] + np.uint64(gap)) * _A) >> s)
    return np.concatenate(parts).astype(np.int32)


@dataclass
class SparseWeights:
    """Non-zero weights by bucket, in ascending order of the bucket, and the bias."""

    buckets: np.ndarray
    values: np.ndarray
    bias: float

    def dense(self) -> np.ndarray:
        w = np.zeros(1 << BITS, np.float32)
        w[self.buckets] = self.values
        return w


def ftrl(rows: list[np.ndarray], y: np.ndarray, alpha: float = 4.0, beta: float = 1.0, l1: float | None = None, l2: float = 0.0, epochs: int = 4, seed: int = 7) -> SparseWeights:
    """One pass after another over the rows, each in a new order; weights follow from the two running sums of a feature.

    ``l1`` grows with the root of the rows if None, as the noise of those sums does: ``L1`` at ``SAMPLE`` rows.
    """
    if l1 is None:
        l1 = L1 * math.sqrt(len(rows) / SAMPLE)
    z, n = np.zeros(1 << BITS), np.zeros(1 << BITS)
    share = float(y.mean()) if len(y) else 0.0
    if share in (0.0, 1.0):
        return SparseWeights(np.empty(0, np.int64), np.empty(0), math.inf * (1 if share else -1))
    bias, bias_n = math.log(share / (1 - share)), 0.0
    order = np.random.default_rng(seed)

    def weights(at: np.ndarray | slice) -> np.ndarray:
        zz = z[at]
        return np.where(np.abs(zz) <= l1, 0.0, (np.sign(zz) * l1 - zz) / ((beta + np.sqrt(n[at])) / alpha + l2))

    for _ in range(epochs):
        for i in order.permutation(len(rows)):
            at = rows[i]
            w = weights(at)
            p = 1 / (1 + math.exp(-max(-35.0, min(35.0, float(w.sum()) + bias))))
            g = p - y[i]
            old = n[at]
            z[at] += g - (np.sqrt(old + g * g) - np.sqrt(old)) / alpha * w
            n[at] = old + g * g
            bias_n += g * g
            bias -= 0.1 * g / (1 + math.sqrt(bias_n))
    w = weights(slice(None))
    used = np.flatnonzero(w)
    return SparseWeights(used, w[used], bias)


def labelled(docs: DataFrame, labels: DataFrame, id: str = "doc_id", text: str = "text", label: str = "toxic", sample_rows: int = SAMPLE) -> DataFrame:
    """``(doc_id, text, toxic)`` of about ``sample_rows`` labelled documents, chosen by a hash of the id.

    A document with several labels counts as toxic if one of them says so; of several texts under one id one is taken,
    always the same. The sample of the label table is bounded by ``sample_rows``, so it is broadcast to the documents,
    which do not move.
    """
    kept = labels.where(F.col(label).isNotNull() & F.col(id).isNotNull())
    n = kept.count()
    draw = F.pmod(F.xxhash64(F.lit("toxicity sample"), F.col(id)), F.lit(1 << 30))
    sample = kept.where(draw < int(min(1.0, sample_rows / max(1, n)) * (1 << 30))).groupBy(id).agg(F.max(label).alias("toxic"))
    found = docs.select(F.col(id), F.col(text).alias("text")).join(F.broadcast(sample), id)
    return found.groupBy(id).agg(F.min_by("text", F.xxhash64("text")).alias("text"), F.max("toxic").alias("toxic"))


def train(labelled: DataFrame, id: str = "doc_id", text: str = "text", label: str = "toxic", min_docs: int = 3, **steps) -> SparseWeights:
    """Fit on a bounded sample of whole labelled documents, as ``labelled`` returns it.

    Features are cut to those of ``min_docs`` sample documents or more. The steps depend on their order, so they run in
    one task, whose input is the bounded sample.
    """
    spark = labelled.sparkSession
    ship(spark)
    sample = labelled.where(F.col(label).isNotNull()).select(F.xxhash64(F.col(id), F.col(text)).alias("rank"), F.col(label).cast("double").alias("y"), F.coalesce(text, F.lit("")).alias("text"))

    def featurise(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        words = Words()
        for p in parts:
            yield pd.DataFrame({"rank": p["rank"], "y": p["y"], "f": [np.unique(features(words(t))).tobytes() for t in p["text"]]})

    def fit(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        got = [p for p in parts if len(p)]
        if not got:
            return
        all_ = pd.concat(got, ignore_index=True).sort_values(["rank", "y"])
        lists = [np.frombuffer(f, np.int32) for f in all_["f"]]
        seen = np.zeros(1 << BITS, np.int32)
        for f in lists:
            seen[f] += 1
        got = ftrl([f[seen[f] >= min_docs] for f in lists], all_["y"].to_numpy(), **steps)
        yield pd.DataFrame({"bucket": [-1, *got.buckets.tolist()], "value": [got.bias, *got.values.tolist()]})

    fitted = sample.mapInPandas(tidied(featurise), "rank bigint, y double, f binary").repartition(1).mapInPandas(tidied(fit), "bucket bigint, value double")
    got = fitted.toPandas().sort_values("bucket")
    if not len(got):
        return SparseWeights(np.empty(0, np.int64), np.empty(0), -math.inf)
    return SparseWeights(got["bucket"].to_numpy()[1:], got["value"].to_numpy()[1:], float(got["value"].iloc[0]))


def score(docs: DataFrame, model: SparseWeights, text: str = "text", name: str = "tox_score") -> DataFrame:
    """All columns of ``docs`` and a score from 0 to 1, which replaces a column of the same name."""
    docs = docs.drop(name) if name != text else docs
    spark = docs.sparkSession
    ship(spark)
    sent = spark.sparkContext.broadcast(model)
    place = docs.columns.index(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w, bias, words = sent.value.dense(), sent.value.bias, Words()
        for b in batches:
            out = np.empty(b.num_rows)
            for i, t in enumerate(b.column(place)):
                f = features(words(t.as_py() or ""))
                v = w[f]
                hit = np.flatnonzero(v)
                total = bias + (float(w[np.unique(f[hit])].sum()) if len(hit) else 0.0)
                out[i] = 1 / (1 + math.exp(-max(-700.0, min(700.0, total))))
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(out)], [*b.schema.names, name])

    shape = docs.select("*", F.lit(0.0).alias(name)).schema
    return docs.mapInArrow(tidied(run), shape)
