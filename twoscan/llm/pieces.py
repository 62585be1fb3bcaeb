"""SentencePiece BPE by a prefix table: left to right, each prefix of a word keeps the one token its encoding ends with.

The unique encoding of a prefix ends with token t exactly if the encoding of the rest ends with a token that t may follow
(a pair may stand side by side if merging its joined text gives that pair again). An automaton over all tokens lists the
tokens that end at each character; the first compatible one is entered, and the ids are read off backwards. Words are
independent, because no token runs over a word start or over two neighbouring characters that no token holds; words seen
before are looked up. Null texts are empty; nothing is cut, whatever its length; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twoscan.session import ship, tidied

MARK = "▁"
_loaded: dict[tuple[str, int], PrefixEncoder] = {}


class PrefixEncoder:
    """Vocabulary of a serialized SentencePiece BPE model with byte fallback."""

    def __init__(self, model: bytes, most_words: int = 150_000, most_pairs: int = 600_000) -> None:
        import sentencepiece

        lib = sentencepiece.SentencePieceProcessor(model_proto=model)
        probe = "  ﬁ Ａ\t "
        if lib.normalize(probe) != MARK + probe.replace(" ", MARK):
            raise ValueError("only models without normalization, with a leading word mark, are supported")
        self.eos, self.unk = lib.eos_id(), lib.unk_id()
        self.bytes_of: list[bytes] = []  # what an id stands for when ids are decoded
        self.byte_id: dict[int, int] = {}
        self.rank: dict[str, tuple[float, int]] = {}
        for i in range(lib.get_piece_size()):
            piece = lib.id_to_piece(i)
            if lib.is_byte(i):
                self.byte_id[int(piece[3:5], 16)] = i
                self.bytes_of.append(bytes([int(piece[3:5], 16)]))
            elif lib.is_control(i):
                self.bytes_of.append(b"")
            elif lib.is_unknown(i):
                self.bytes_of.append(" ⁇ ".encode())
            else:
                self.bytes_of.append(piece.replace(MARK, " ").encode())
                if not lib.is_unused(i):
                    self.rank[piece] = (-lib.get_score(i), i)
        self.text_of = [str(i) for i in range(len(self.bytes_of))]
        self.joined = {p[k : k + 2] for p in self.rank for k in range(len(p) - 1)}
        self.split_words = not any(a != MARK and b == MARK for a, b in self.joined)
        used = {c for p in self.rank for c in p}
        alone = "".join(c for c in "\n\t\r" if c not in used)  # frequent characters that fall back to bytes
        self.cut = re.compile(f"{MARK}*[^{MARK}{alone}]+|{MARK}+" + f"|[{alone}]" * bool(alone)).findall
        # Tokens that merging their own text cannot reach never end an encoding.
        self.piece = {i: p for p, (_, i) in self.rank.items()}
        self.automaton = ahocorasick.Automaton()
        for p, (_, i) in self.rank.items():
            if len(p) == 1 or self._merge(p) == [p]:
                self.automaton.add_word(p, (len(p), i))
        self.automaton.make_automaton()
        self.follows: list[dict[int, bool]] = [{} for _ in self.bytes_of]  # by left token, so that keys are shared numbers
        self.pairs, self.most_pairs = 0, most_pairs
        self.words: dict[str, tuple[int, ...]] = {}
        self.most_words = most_words

    def _merge(self, text: str) -> list[str]:
        """Merge neighbours by best score, leftmost first; for texts of a few tokens only."""
        parts = list(text)
        rank = self.rank
        while len(parts) > 1:
            best, at = None, -1
            for k in range(len(parts) - 1):
                r = rank.get(parts[k] + parts[k + 1])
                if r is not None and (best is None or r[0] < best):
                    best, at = r[0], k
            if best is None:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return parts

    def _may_follow(self, a: int, b: int) -> bool:
        known = self.follows[a].get(b)
        if known is None:
            if self.pairs >= self.most_pairs:
                self.pairs = 0
                for f in self.follows:
                    f.clear()
            left, right = self.piece[a], self.piece[b]
            known = left[-1] + right[0] not in self.joined or self._merge(left + right) == [left, right]
            self.follows[a][b] = known
            self.pairs += 1
        return known

    def _table(self, part: str) -> list[int] | None:
        """Ids of a text, or None if some character in it is no token."""
        n = len(part)
        last, back = [0] * (n + 1), [0] * (n + 1)
        last[0] = -1
        follows = self.follows
        ready = 0  # prefixes up to here have their token, or none
        for end, (size, token) in self.automaton.iter(part):
            end += 1
            if end == ready:
                continue
            start = end - size
            before = last[start]
            if before > 0:
                ok = follows[before].get(token)
                if ok is None:
                    ok = self._may_follow(before, token)
                if not ok:
                    continue
            elif not before:
                continue
            last[end], back[end] = token, start
            ready = end
        if not last[n]:
            return None
        ids = []
        while n:
            ids.append(last[n])
            n = back[n]
        ids.reverse()
        return ids

    def _word(self, word: str) -> tuple[int, ...]:
        """One word. If it holds characters without a token: its runs between characters that no token joins."""
        whole = self._table(word)
        if whole is not None:
            return tuple(whole)
        out: list[int] = []
        begin, n, joined = 0, len(word), self.joined
        for k in range(1, n + 1):
            if k < n and word[k - 1 : k + 1] in joined:
                continue
            part = word[begin:k]
            begin = k
            got = self.words.get(part)
            if got is None:
                got = self._table(part)
            out.extend(got if got is not None else self._spelt(part))
        return tuple(out)

    def _spelt(self, part: str) -> Iterator[int]:
        """Merged symbols of a run, those without a token as their bytes."""
        for symbol in self._merge(part):
            found = self.rank.get(symbol)
            if found is not None:
                yield found[1]
            elif self.byte_id:
                yield from (self.byte_id[b] for b in symbol.encode())
            else:
                yield self.unk

    def encode(self, text: str, end: bool = True) -> list[int]:
        ids: list[int] = []
        if text:
            marked = MARK + text.replace(" ", MARK)
            words = self.cut(marked) if self.split_words else [marked]
            known = self.words
            found = list(map(known.get, words))
            if None in found:
                if len(known) > self.most_words:
                    known.clear()
                for k, w in enumerate(words):
                    if found[k] is None:
                        got = known.get(w)
                        if got is None:
                            got = self._word(w)
                            if len(w) < 40:
                                known[w] = got
                        found[k] = got
            for f in found:
                ids += f
        if end:
            ids.append(self.eos)
        return ids

    def decode(self, ids: list[int]) -> str:
        """Text of ids; the leading word mark of the first token is not part of it."""
        whole = b"".join(map(self.bytes_of.__getitem__, ids)).decode("utf-8", "replace")
        return whole[1:] if whole.startswith(" ") else whole


def encoder(model: bytes) -> PrefixEncoder:
    """One encoder per worker and model."""
    key = (hashlib.sha256(model).hexdigest(), len(model))
    if key not in _loaded:
        _loaded[key] = PrefixEncoder(model)
    return _loaded[key]


def read_model(spark: SparkSession, path: str) -> bytes:
    """A vocabulary file from a local path or any store that Spark reads."""
    if "://" in path:
        return bytes(spark.read.format("binaryFile").load(path).select("content").first()[0])
    with open(path, "rb") as f:
        return f.read()


def encode_documents(docs: DataFrame, model: bytes, text: str = "text", id: str = "doc_id", with_ids: bool = True) -> DataFrame:
    """``doc_id, n_tokens, ids, ids_sha256, decoded_sha256`` of whole texts, an end id at each end; ``ids`` on request."""
    spark = docs.sparkSession
    ship(spark)
    sent = spark.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = encoder(sent.value)
        for b in batches:
            for at in range(0, b.num_rows, 512):
                part = b.slice(at, 512)
                counts, lists, hashes, texts = [], [], [], []
                for t in part.column(1):
                    ids = coder.encode(t.as_py() or "")
                    counts.append(len(ids))
                    hashes.append(hashlib.sha256(" ".join(map(coder.text_of.__getitem__, ids)).encode()).hexdigest())
                    texts.append(hashlib.sha256(coder.decode(ids).encode()).hexdigest())
                    if with_ids:
                        lists.append(ids)
                more = [pa.array(lists, pa.list_(pa.int32()))] if with_ids else []
                yield pa.RecordBatch.from_arrays(
                    [part.column(0), pa.array(counts, pa.int64()), pa.array(hashes, pa.string()), pa.array(texts, pa.string()), *more],
                    ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", *["ids"] * with_ids],
                )

    kind = docs.schema[id].dataType.simpleString()
    shape = f"doc_id {kind}, n_tokens bigint, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * with_ids
    return docs.select(F.col(id).alias("doc_id"), F.col(text).alias("text")).mapInArrow(tidied(run), shape)
