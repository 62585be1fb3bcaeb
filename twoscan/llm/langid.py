"""Language identification with bit-sliced Bloom filters over character n-grams.

One slot array serves all languages: bit L of a slot says that some n-gram of language L hashed there, so the AND of an
n-gram's slots is the set of all languages that hold it. A document's hits are counted per language and corrected by the
rate at which that language's bit is set by chance. Texts that are null or have no letter are ``und`` with score 0;
rows with null ids, repeated rows and very long texts are scored like any other, whole; other columns are ignored.
Without any labelled document there is no language to predict: every text with letters is ``und`` as well.
"""

from __future__ import annotations

import sys
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from twoscan.session import ship, tidied

ORDERS = (3, 4)
SPACE = 32
#: Stands where a run without blanks was cut: no character has this number.
JOIN = sys.maxunicode + 1
MOST_LANGUAGES = 1000
_MIX = (np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB))
_folds: list[np.ndarray] = []


def fold_table() -> np.ndarray:
    """Code point to its lower-cased letter, or to a space if it is no letter."""
    if not _folds:
        t = np.full(sys.maxunicode + 1, SPACE, np.uint32)
        for c in range(sys.maxunicode + 1):
            ch = chr(c)
            if ch.isalpha():
                low = ch.lower()
                t[c] = ord(low) if len(low) == 1 else c
        _folds.append(t)
    return _folds[0]


class Pieces(list):
    """Runs of characters of texts; ``heads``: how many of a run's first ones repeat the run before; ``tails``: goes on."""

    def __init__(self) -> None:
        super().__init__()
        self.heads: list[int] = []
        self.tails: list[bool] = []


def pieces(texts: list[str | None], limit: int = 300_000) -> Iterator[tuple[np.ndarray, Pieces]]:
    """Whole texts in groups of about ``limit`` characters, so that no group needs much memory.

    Long texts are cut at blanks. Without a blank they are cut anywhere, and the next run repeats the last characters, as
    many as an n-gram may have before its last one.
    """
    at, held, size = [], Pieces(), 0
    lap = max(ORDERS) - 1
    for i, t in enumerate(texts):
        rest, head = t or "", 0
        while True:
            cut, tail = len(rest), False
            if cut > limit:
                blank = rest.rfind(" ", head + 1, limit)
                cut, tail = (blank, False) if blank > 0 else (max(limit, head + 1), True)
            if held and size + cut > limit:
                yield np.array(at), held
                at, held, size = [], Pieces(), 0
            at.append(i)
            held.append(rest[:cut])
            held.heads.append(head)
            held.tails.append(tail)
            size += cut
            head = min(lap, cut) if tail else 0
            rest = rest[cut - head :]
            if len(rest) <= head:
                break
    if held:
        yield np.array(at), held


def grams(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashed n-grams of all orders with the position of their text, and whether each text has a letter."""
    table = fold_table()
    lengths = np.fromiter((len(t) if t else 0 for t in texts), np.int64, len(texts))
    codes = np.frombuffer(" ".join(t or "" for t in texts).encode("utf-32-le", "surrogatepass"), np.uint32)
    owner = np.repeat(np.arange(len(texts)), lengths + 1)[: len(codes)]
    codes = np.concatenate((np.array([SPACE], np.uint32), table[codes], np.array([SPACE], np.uint32)))
    owner = np.concatenate((owner[:1], owner, owner[-1:])) if len(owner) else np.zeros(2, np.int64)
    blank = codes == SPACE
    lettered = np.bincount(owner[~blank], minlength=len(texts)) > 0
    repeated = np.zeros(len(codes), bool)
    if isinstance(texts, Pieces) and (any(texts.tails) or any(texts.heads)):
        begins = 1 + np.cumsum(lengths + 1) - (lengths + 1)
        for i, (head, tail) in enumerate(zip(texts.heads, texts.tails)):
            if head:
                codes[begins[i] - 1] = JOIN
                repeated[begins[i] : begins[i] + head] = True
            if tail:
                codes[begins[i] + lengths[i]] = JOIN
        blank = codes == SPACE
    keep = ~blank
    keep[1:] |= ~blank[:-1]  # the first blank of a run stays
    keep[0] = True
    codes, owner, repeated = codes[keep], owner[keep], repeated[keep]
    found, owners = [], []
    wide = codes.astype(np.uint64)
    joint = codes == JOIN
    for n in ORDERS:
        if len(wide) < n:
            continue
        m = len(wide) - n + 1
        h = np.full(m, n, np.uint64)
        out = repeated[n - 1 :].copy()  # counted with the run before
        for k in range(n):
            part = wide[k : k + m]
            h = (h ^ part) * _MIX[0]
            out |= joint[k : k + m]
            if 0 < k < n - 1:
                out |= part == SPACE  # no n-gram runs over two words
        ok = ~out
        found.append(h[ok] ^ (h[ok] >> np.uint64(29)))
        owners.append(owner[1 : 1 + m][ok])
    if not found:
        return np.empty(0, np.uint64), np.empty(0, np.int64), lettered
    return np.concatenate(found), np.concatenate(owners), lettered


@dataclass
class LanguageFilter:
    """``slots[s, w]`` holds the languages 64w to 64w+63 of slot s; ``chance`` is each language's false-positive rate."""

    languages: list[str]
    slots: np.ndarray
    bits: int
    chance: np.ndarray
    prior: int

    @classmethod
    def build(cls, members: dict[str, np.ndarray], prior: str | None, bits: int = 21) -> LanguageFilter:
        languages = sorted(members)
        words = max(1, -(-len(languages) // 64))
        small = np.uint8 if len(languages) <= 8 else np.uint64
        slots = np.zeros((1 << bits, words), small)
        for i, name in enumerate(languages):
            for at in cls._places(members[name], bits):
                slots[at, i // 64] |= small(1 << (i % 64))
        chance = np.array([np.mean((slots[:, i // 64] >> small(i % 64)) & small(1)) ** 2 for i in range(len(languages))])
        return cls(languages, slots, bits, chance, languages.index(prior) if prior in languages else 0)

    @staticmethod
    def _places(h: np.ndarray, bits: int) -> tuple[np.ndarray, np.ndarray]:
        s = np.uint64(64 - bits)
        return (h * _MIX[1]) >> s, (h * _MIX[2]) >> s

    def languages_of(self, h: np.ndarray) -> np.ndarray:
        """For each n-gram the bit mask of all languages whose filter holds it."""
        a, b = self._places(h, self.bits)
        return self.slots[a] & self.slots[b]

    def decide(self, texts: list[str | None]) -> tuple[list[str], np.ndarray, np.ndarray]:
        """Language, its share of all languages' corrected hits, and the share of the text's n-grams that it claims."""
        n, k = len(texts), len(self.languages)
        if not k:
            return ["und"] * n, np.zeros(n), np.zeros(n)
        total, hits, lettered = np.zeros(n), np.zeros((n, k)), np.zeros(n, bool)
        for at, part in pieces(texts):
            h, owner, some = grams(part)
            masks = self.languages_of(h)
            np.add.at(total, at, np.bincount(owner, minlength=len(at)))
            lettered[at[some]] = True
            one = masks.dtype.type(1)
            for i in range(k):
                set_ = ((masks[:, i // 64] >> masks.dtype.type(i % 64)) & one).astype(bool)
                np.add.at(hits[:, i], at, np.bincount(owner[set_], minlength=len(at)))
        share = np.maximum(0, hits - total[:, None] * self.chance) / (1 - self.chance)
        best = share.argmax(axis=1)
        all_ = share.sum(axis=1)
        best[all_ == 0] = self.prior
        score = np.divide(share[np.arange(n), best], all_, out=np.zeros(n), where=all_ > 0)
        claimed = np.divide(share[np.arange(n), best], total, out=np.zeros(n), where=total > 0)
        return [self.languages[b] if ok else "und" for b, ok in zip(best, lettered)], np.where(lettered, score, 0.0), np.where(lettered, claimed, 0.0)


def train(labelled: DataFrame, id: str = "doc_id", text: str = "text", lang: str = "lang", rows_per_language: int = 3000, min_count: int = 3, ratio: float = 0.5, most: int = 200_000) -> LanguageFilter:
    """Fit on a bounded sample: about ``rows_per_language`` whole documents of each language, chosen by id and text.

    An n-gram belongs to every language in which its relative frequency is at least ``ratio`` of its highest one;
    each language keeps its ``most`` frequent n-grams. So the model has a fixed size, whatever the corpus.
    """
    ship(labelled.sparkSession)
    rows = labelled.where(F.col(lang).isNotNull() & F.col(text).isNotNull())
    counted = rows.groupBy(lang).count()
    if counted.count() > MOST_LANGUAGES:
        raise ValueError(f"more than {MOST_LANGUAGES} languages")
    sizes = {r[0]: r[1] for r in counted.collect()}
    if not sizes:
        return LanguageFilter.build({}, None)
    draw = F.pmod(F.xxhash64(F.lit("language sample"), F.col(id), F.col(text)), F.lit(1 << 30))
    bound = F.create_map(*[x for name, n in sizes.items() for x in (F.lit(name), F.lit(int(min(1.0, rows_per_language / n) * (1 << 30))))])
    drawn = rows.where(draw < bound[F.col(lang)]).select(F.col(id).alias("id"), F.col(lang).alias("lang"), F.col(text).alias("text"))
    sample = drawn.dropDuplicates(["id", "lang", "text"]).select("lang", "text")  # rows that agree in all draw alike

    def count(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for p in parts:
            for name, group in p.groupby("lang"):
                for _, part in pieces(group["text"].tolist(), 1_000_000):
                    h, c = np.unique(grams(part)[0].view(np.int64), return_counts=True)
                    yield pd.DataFrame({"lang": name, "h": h, "c": c})

    counted = sample.mapInPandas(tidied(count), "lang string, h bigint, c bigint").groupBy("lang", "h").agg(F.sum("c").alias("c"))
    got = counted.where(F.col("c") >= min_count).toPandas()  # bounded by the sample
    members = {name: np.empty(0, np.uint64) for name in sizes}
    if len(got):
        got["share"] = got["c"] / got.groupby("lang")["c"].transform("sum")
        got = got[got["share"] >= ratio * got.groupby("h")["share"].transform("max")]
        got = got.sort_values(["c", "h"], ascending=[False, True])
        for name, group in got.groupby("lang"):
            members[name] = group["h"].head(most).to_numpy().view(np.uint64)
    return LanguageFilter.build(members, min(sizes, key=lambda x: (-sizes[x], x)))


def predict(docs: DataFrame, model: LanguageFilter, text: str = "text", block: int = 1024, names: tuple[str, ...] = ("lang_pred", "lang_score")) -> DataFrame:
    """All columns of ``docs`` and new ones, which replace columns of the same names; whole texts, in bounded blocks.

    A third name asks for the share of the text's n-grams that the language claims.
    """
    docs = docs.drop(*(set(names) - {text}))
    spark = docs.sparkSession
    ship(spark)
    sent = spark.sparkContext.broadcast(model)
    place = docs.columns.index(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at in range(0, b.num_rows, block):
                part = b.slice(at, block)
                said, *numbers = sent.value.decide(part.column(place).to_pylist())
                more = [pa.array(said, pa.string()), *map(pa.array, numbers)][: len(names)]
                yield pa.RecordBatch.from_arrays([*part.columns, *more], [*part.schema.names, *names])

    shape = docs.select("*", F.lit("").alias(names[0]), *[F.lit(0.0).alias(x) for x in names[1:]]).schema
    return docs.mapInArrow(tidied(run), shape)


def fold_of(id: str, k: int) -> Column:
    """``crc32(id as text) mod k``; null for a null id."""
    return F.crc32(F.col(id).cast("string").cast("binary")) % k
