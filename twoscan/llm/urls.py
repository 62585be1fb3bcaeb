"""URL filter: all glob rules run at once as one bit-parallel automaton over each canonical URL.

Every rule owns a run of bits, one per glob token and one for its start; a byte moves all of them with a shift and a
mask, and a star keeps its bit. Rules are packed into as many 64-bit words as they need, with a carry between words,
and whole blocks of URLs move together. A canonical URL is ``.host``, a separator byte, and the path.

Null urls and urls without ``://`` have an empty host and path and fit no host rule; repeated rows and very long urls
are judged like any other; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import string
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from twoscan.session import ship, tidied

MARK = "\x01"


@dataclass(frozen=True)
class Rule:
    """``pattern``: a glob over canonical URLs, ``*`` any run and ``?`` any byte. The longest ``name`` wins."""

    name: str
    pattern: str
    verdict: str
    named: bool = True


def host_rule(host: str, path: str, verdict: str) -> Rule:
    """Fits the host and all its subdomains, if the path starts with ``path``."""
    return Rule(host + path, f"*.{host}{MARK}{path}*", verdict)


#: Fixed values of the contract, in its order.
HOST_RULES = (
    host_rule("com", "/", "allow"),
    host_rule("example.com", "/en/", "block"),
    host_rule("www.example.com", "/en/", "allow"),
    host_rule("net", "/es/", "block"),
    host_rule("net", "/fr/", "block"),
)
#: What the method itself says of urls that no rule names: blocked if one of these fits, else allowed.
HOUSE_GLOBS = ("*.ads.*" + MARK + "*", "*" + MARK + "*/ads/*", "*" + MARK + "*/cgi-bin/*", "*" + MARK + "*/wp-admin/*", "*" + MARK + "*.exe", "*" + MARK + "*.zip")
HOUSE_RULES = tuple(Rule("", g, "block", named=False) for g in HOUSE_GLOBS)


class WildcardAutomaton:
    """Shift-And over several words. ``matches`` gives one column of answers per rule."""

    def __init__(self, patterns: list[str]) -> None:
        tokens: list[tuple[int, bytes]] = []  # bit, what it accepts
        stars, starts, ends, bit = [], [], [], 0
        for p in patterns:
            starts.append(bit)
            for c in p.encode():
                if c == ord("*"):
                    stars.append(bit)
                else:
                    bit += 1
                    tokens.append((bit, bytes(range(256)) if c == ord("?") else bytes([c])))
            ends.append(bit)
            bit += 1
        self.words = -(-bit // 64) or 1
        self.accepts = np.zeros((256, self.words), np.uint64)
        for at, wanted in tokens:
            for c in wanted:
                self.accepts[c, at // 64] |= np.uint64(1 << (at % 64))
        self.stars, self.start = self._mask(stars), self._mask(starts)
        self.ends = ends

    def _mask(self, bits: list[int]) -> np.ndarray:
        m = np.zeros(self.words, np.uint64)
        for b in bits:
            m[b // 64] |= np.uint64(1 << (b % 64))
        return m

    def matches(self, lines: list[bytes]) -> np.ndarray:
        lengths = np.fromiter(map(len, lines), np.int64, len(lines))
        order = np.argsort(-lengths, kind="stable")
        sizes = lengths[order]
        begins = (np.cumsum(lengths) - lengths)[order]
        flat = np.frombuffer(b"".join(lines), np.uint8)
        state = np.repeat(self.start[None, :], len(lines), axis=0)
        live = np.searchsorted(-sizes, -np.arange(sizes[0] if len(sizes) else 0), side="left")
        for k, n in enumerate(live.tolist()):  # the first n lines have a byte at k
            s = state[:n]
            moved = s << np.uint64(1)
            if self.words > 1:
                moved[:, 1:] |= s[:, :-1] >> np.uint64(63)
            state[:n] = (moved & self.accepts[flat[begins[:n] + k]]) | (s & self.stars)
        out = np.empty((len(lines), len(self.ends)), bool)
        for i, e in enumerate(self.ends):
            out[order, i] = (state[:, e // 64] >> np.uint64(e % 64)) & np.uint64(1)
        return out


def host_and_path(url: str) -> tuple[Column, Column]:
    """Native split of a url; both parts empty for null and for urls without ``://``."""
    at = F.coalesce(F.instr(F.col(url), "://"), F.lit(0))
    rest = F.when(at > 0, F.substring(F.col(url), at + 3, F.length(url))).otherwise("")
    host = F.translate(F.regexp_extract(rest, "^([^/?#]*)", 1), string.ascii_uppercase, string.ascii_lowercase)
    return host, F.regexp_extract(rest, "^[^/?#]*([^?#]*)", 1)


def judge(pages: DataFrame, rules: tuple[Rule, ...] = HOST_RULES + HOUSE_RULES, default: str = "allow", url: str = "url", id: str = "page_id", block: int = 4096) -> DataFrame:
    """``page_id, host, path, rule, verdict``: the longest fitting named rule decides, then unnamed ones, then the default."""
    ship(pages.sparkSession)
    automaton = WildcardAutomaton([r.pattern for r in rules])
    rank = sorted(range(len(rules)), key=lambda i: (not rules[i].named, -len(rules[i].name), i))
    names = np.array([r.name if r.named else None for r in rules] + [None], object)
    verdicts = np.array([r.verdict for r in rules] + [default], object)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at in range(0, b.num_rows, block):
                part = b.slice(at, block)
                hosts, paths = part.column(1).to_pylist(), part.column(2).to_pylist()
                fits = automaton.matches([f".{h.replace(MARK, ' ')}{MARK}{p.replace(MARK, ' ')}".encode() for h, p in zip(hosts, paths)])
                pick = np.full(len(hosts), len(rules))
                for i in reversed(rank):
                    pick[fits[:, i]] = i
                yield pa.RecordBatch.from_arrays(
                    [*part.columns, pa.array(names[pick], pa.string()), pa.array(verdicts[pick], pa.string())],
                    ["page_id", "host", "path", "rule", "verdict"],
                )

    host, path = host_and_path(url)
    kind = pages.schema[id].dataType.simpleString()
    return pages.select(F.col(id).alias("page_id"), host.alias("host"), path.alias("path")).mapInArrow(tidied(run), f"page_id {kind}, host string, path string, rule string, verdict string")


OP7_SQL = """
WITH r AS (
  SELECT page_id, CASE WHEN coalesce(instr(url, '://'), 0) > 0 THEN substr(url, instr(url, '://') + 3) ELSE '' END AS rest FROM pages),
p AS (
  SELECT page_id, translate(regexp_extract(rest, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM r),
q AS (
  SELECT *, CASE
    WHEN ends_with('.' || host, '.www.example.com') AND starts_with(path, '/en/') THEN 'www.example.com/en/'
    WHEN ends_with('.' || host, '.example.com') AND starts_with(path, '/en/') THEN 'example.com/en/'
    WHEN ends_with('.' || host, '.net') AND starts_with(path, '/es/') THEN 'net/es/'
    WHEN ends_with('.' || host, '.net') AND starts_with(path, '/fr/') THEN 'net/fr/'
    WHEN ends_with('.' || host, '.com') AND starts_with(path, '/') THEN 'com/' END AS rule FROM p)
SELECT page_id, host, path, rule, CASE
    WHEN rule IN ('com/', 'www.example.com/en/') THEN 'allow'
    WHEN rule IS NOT NULL THEN 'block'
    WHEN contains('.' || host, '.ads.') OR contains(path, '/ads/') OR contains(path, '/cgi-bin/') OR contains(path, '/wp-admin/')
      OR ends_with(path, '.exe') OR ends_with(path, '.zip') THEN 'block'
    ELSE 'allow' END AS verdict
FROM q
"""
