"""GIF media: LZW code streams, palettes, disposal and transparency; timed frames with colour histograms.

``read`` decodes whole files into composed frames; ``write`` makes files from index frames. ``store_payloads`` keeps any
bytes losslessly as 8-bit samples of grey frames, ``frames`` opens a binary column into one row per frame.
Null and empty files, and bytes that are no complete GIF, give one row with a null frame number and an ``error``; null
texts are empty payloads; repeated rows stay; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twoscan.session import ship, stage, tidied

WIDTH = 192
ROWS = 256
MOST = 4096  # codes of a full table
GREY = bytes(v for g in range(256) for v in (g, g, g))


class GifError(ValueError):
    """The bytes are no complete GIF."""


def _widths(first: int, n: int) -> np.ndarray:
    """Bits of the n codes after a clear: the table grows by one with each code but the first, up to 4096 entries."""
    size = first + np.maximum(0, np.arange(n) - 1)
    return np.clip(np.frexp(size)[1], first.bit_length(), 12)


_WIDTHS = {k: _widths((1 << k) + 2, MOST + 2) for k in range(2, 9)}
_OFFSETS = {k: np.concatenate(([0], np.cumsum(w))) for k, w in _WIDTHS.items()}


def pack_codes(samples: bytes, depth: int = 8) -> bytes:
    """LZW code stream of samples below ``2 ** depth``; the table is cleared whenever it is full."""
    clear, stop = 1 << depth, (1 << depth) + 1
    codes, widths, run = [], [], [clear]
    room = MOST - stop - 1  # codes that a table takes
    known: dict[int, int] = {}
    nxt = stop + 1
    find = known.get
    add = run.append
    it = iter(samples)
    code = next(it, None)
    if code is not None:
        for b in it:
            key = code << 8 | b
            got = find(key)
            if got is not None:
                code = got
                continue
            add(code)
            code = b
            known[key] = nxt
            nxt += 1
            if nxt == MOST:
                codes.append(run)
                run = [clear]
                add = run.append
                known.clear()
                nxt = stop + 1
        add(code)
    run.append(stop)
    codes.append(run)
    width = _WIDTHS[depth]
    start = depth + 1  # of the first clear
    for r in codes:
        widths.append(np.concatenate(([start], width[: len(r) - 1])))
        start = width[min(room, len(r) - 1)]
    flat, w = np.array([c for r in codes for c in r], np.uint16), np.concatenate(widths)
    bits = np.unpackbits(flat.view(np.uint8).reshape(-1, 2), axis=1, bitorder="little")
    return np.packbits(bits[np.arange(16) < w[:, None]], bitorder="little").tobytes()


def unpack_codes(stream: bytes, depth: int, wanted: int) -> bytes:
    """Samples of an LZW stream, at most ``wanted``; clears may come at any place, or never."""
    clear, stop = 1 << depth, (1 << depth) + 1
    raw = np.concatenate((np.frombuffer(stream, np.uint8), np.zeros(4, np.uint8)))
    total = 8 * len(stream)
    base = [bytes([i]) for i in range(clear)] + [b"", b""]
    table, before, parts, size = list(base), None, [], 0
    at, index = 0, 0  # bit position, codes since the last clear
    widths, offsets = _WIDTHS[depth], _OFFSETS[depth]
    while at < total and size < wanted:
        if index < MOST:
            w = widths[index : MOST]
            places = at + offsets[index : MOST] - offsets[index]
        else:
            w = np.full(2048, 12)
            places = at + 12 * np.arange(2048)
        fits = places + w <= total
        w, places = w[fits], places[fits]
        if not len(w):
            break
        p = places >> 3
        word = raw[p].astype(np.uint32) | raw[p + 1].astype(np.uint32) << 8 | raw[p + 2].astype(np.uint32) << 16
        codes = (word >> (places & 7).astype(np.uint32)) & ((1 << w) - 1).astype(np.uint32)
        marks = np.flatnonzero((codes == clear) | (codes == stop))
        n = int(marks[0]) if len(marks) else len(codes)
        for c in codes[:n].tolist():
            if before is None:
                if c >= clear:
                    raise GifError("code before its entry")
                before = table[c]
                parts.append(before)
                continue
            have = len(table)
            if c < have:
                now = table[c]
                if have < MOST:
                    table.append(before + now[:1])
            elif c == have and have < MOST:
                now = before + before[:1]
                table.append(now)
            else:
                raise GifError("code before its entry")
            parts.append(now)
            before = now
        if not len(marks):
            at, index = int(places[-1] + w[-1]), index + len(codes)
            if index % 65536 < 2048:
                size = sum(map(len, parts))
            continue
        at = int(places[n] + w[n])
        if codes[n] == stop:
            break
        table, before, index = list(base), None, 0
        parts = [b"".join(parts)]
        size = len(parts[0])
    return b"".join(parts)[:wanted]


@dataclass
class Picture:
    """One image block of a file. ``palette``: bytes of RGB triples, or None for the file's own."""

    index: np.ndarray
    delay: int = 0
    left: int = 0
    top: int = 0
    palette: bytes | None = None
    transparent: int | None = None
    disposal: int = 0
    interlaced: bool = False
    depth: int = 8


@dataclass
class Gif:
    width: int
    height: int
    palette: bytes | None
    pictures: list[Picture] = field(default_factory=list)
    loops: int | None = None


def _row_order(n: int) -> np.ndarray:
    return np.concatenate([np.arange(s, n, t) for s, t in ((0, 8), (4, 8), (2, 4), (1, 2))])


def _table_bits(palette: bytes) -> int:
    return max(1, (len(palette) // 3 - 1).bit_length())


def write(g: Gif) -> bytes:
    """A GIF89a file."""
    out = [b"GIF89a", g.width.to_bytes(2, "little"), g.height.to_bytes(2, "little")]
    if g.palette:
        bits = _table_bits(g.palette)
        out += [bytes([0x80 | 0x70 | (bits - 1), 0, 0]), g.palette.ljust(3 << bits, b"\0")]
    else:
        out.append(b"\x70\0\0")
    if g.loops is not None:
        out += [b"\x21\xff\x0bNETSCAPE2.0\x03\x01", g.loops.to_bytes(2, "little"), b"\0"]
    for p in g.pictures:
        out.append(b"\x21\xf9\x04" + bytes([p.disposal << 2 | (p.transparent is not None)]) + p.delay.to_bytes(2, "little") + bytes([p.transparent or 0, 0]))
        h, w = p.index.shape
        flags = 0x40 * p.interlaced
        if p.palette:
            flags |= 0x80 | (_table_bits(p.palette) - 1)
        out.append(b"\x2c" + b"".join(v.to_bytes(2, "little") for v in (p.left, p.top, w, h)) + bytes([flags]))
        if p.palette:
            out.append(p.palette.ljust(3 << _table_bits(p.palette), b"\0"))
        rows = p.index[_row_order(h)] if p.interlaced else p.index
        stream = pack_codes(rows.astype(np.uint8).tobytes(), p.depth)
        out.append(bytes([p.depth]))
        out += [bytes([len(stream[k : k + 255])]) + stream[k : k + 255] for k in range(0, len(stream), 255)]
        out.append(b"\0")
    out.append(b"\x3b")
    return b"".join(out)


def parse(raw: bytes) -> Gif:
    """All blocks of a file; index frames are decoded, not yet composed."""
    if raw[:6] not in (b"GIF87a", b"GIF89a") or len(raw) < 13:
        raise GifError("no GIF header")
    two = lambda k: int.from_bytes(raw[k : k + 2], "little")
    flags, at = raw[10], 13
    g = Gif(two(6), two(8), None)
    if flags & 0x80:
        g.palette, at = raw[at : at + (6 << (flags & 7))], at + (6 << (flags & 7))
    delay, transparent, disposal = 0, None, 0

    def blocks(k: int) -> tuple[list[bytes], int]:
        got = []
        while True:
            if k >= len(raw):
                raise GifError("the file ends inside a block")
            n = raw[k]
            if not n:
                return got, k + 1
            got.append(raw[k + 1 : k + 1 + n])
            k += n + 1

    while True:
        if at >= len(raw):
            raise GifError("no trailer")
        kind = raw[at]
        if kind == 0x3B:
            return g
        if kind == 0x21:
            label = raw[at + 1] if at + 1 < len(raw) else 0
            got, at = blocks(at + 2)
            if label == 0xF9 and got and len(got[0]) >= 4:
                c = got[0]
                delay, disposal = c[1] | c[2] << 8, c[0] >> 2 & 7
                transparent = c[3] if c[0] & 1 else None
            elif label == 0xFF and len(got) > 1 and got[0][:11] == b"NETSCAPE2.0" and len(got[1]) >= 3:
                g.loops = got[1][1] | got[1][2] << 8
        elif kind == 0x2C:
            if at + 10 >= len(raw):
                raise GifError("the file ends inside a block")
            left, top, w, h, flags = two(at + 1), two(at + 3), two(at + 5), two(at + 7), raw[at + 9]
            at += 10
            own = None
            if flags & 0x80:
                own, at = raw[at : at + (6 << (flags & 7))], at + (6 << (flags & 7))
            depth = raw[at] if at < len(raw) else 0
            if not 2 <= depth <= 8:
                raise GifError("code size out of range")
            got, at = blocks(at + 1)
            samples = unpack_codes(b"".join(got), depth, w * h)
            if len(samples) < w * h:
                raise GifError("too few samples")
            index = np.frombuffer(samples, np.uint8).reshape(h, w)
            if flags & 0x40:
                straight = np.empty_like(index)
                straight[_row_order(h)] = index
                index = straight
            g.pictures.append(Picture(index, delay, left, top, own, transparent, disposal, bool(flags & 0x40), depth))
            delay, transparent, disposal = 0, None, 0
        else:
            raise GifError("unknown block")


def compose(g: Gif) -> Iterator[tuple[np.ndarray, int]]:
    """RGBA canvases as shown one after another, each with its delay in milliseconds."""
    canvas = np.zeros((g.height, g.width, 4), np.uint8)
    for p in g.pictures:
        saved = canvas.copy() if p.disposal == 3 else None
        colours = np.zeros((256, 3), np.uint8)
        table = np.frombuffer(p.palette or g.palette or b"", np.uint8)
        colours[: len(table) // 3] = table[: len(table) // 3 * 3].reshape(-1, 3)
        area = canvas[p.top : p.top + p.index.shape[0], p.left : p.left + p.index.shape[1]]
        index = p.index[: area.shape[0], : area.shape[1]]
        shown = np.ones(index.shape, bool) if p.transparent is None else index != p.transparent
        area[shown, :3] = colours[index[shown]]
        area[shown, 3] = 255
        yield canvas.copy(), p.delay * 10
        if p.disposal == 2:
            area[:] = 0
        elif p.disposal == 3:
            canvas = saved


def histogram(rgba: np.ndarray) -> np.ndarray:
    """Visible pixels per colour cell: two bits of each channel, 64 cells."""
    seen = rgba[rgba[..., 3] > 0].astype(np.int64)
    return np.bincount((seen[:, 0] >> 6) * 16 + (seen[:, 1] >> 6) * 4 + (seen[:, 2] >> 6), minlength=64)


FRAME = "frame int, start_ms bigint, delay_ms int, width int, height int, rgba binary, colours array<bigint>, error string"


def frames(media: DataFrame, gif: str = "gif", id: str = "media_id") -> DataFrame:
    """One row per shown frame of each file: when and how long, its pixels, and its colour histogram."""
    ship(media.sparkSession)
    kind = media.schema[id].dataType.simpleString()
    names = [x.split()[0] for x in FRAME.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for k in range(b.num_rows):
                raw, rows, now = b.column(1)[k].as_py(), [], 0
                try:
                    parsed = parse(raw or b"")
                    for i, (rgba, delay) in enumerate(compose(parsed)):
                        rows.append((i, now, delay, parsed.width, parsed.height, rgba.tobytes(), histogram(rgba).tolist(), None))
                        now += delay
                except GifError as e:
                    rows = [(None, None, None, None, None, None, None, str(e))]
                cols = list(zip(*rows)) if rows else [[]] * len(names)
                kinds = (pa.int32(), pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.binary(), pa.list_(pa.int64()), pa.string())
                owner = pa.array([b.column(0)[k].as_py()] * len(rows), b.column(0).type)
                yield pa.RecordBatch.from_arrays([owner, *(pa.array(c, t) for c, t in zip(cols, kinds))], [id, *names])

    return media.select(F.col(id), F.col(gif)).mapInArrow(tidied(run), f"{id} {kind}, {FRAME}")


def payload_file(payload: bytes) -> bytes:
    """Any bytes, a positive multiple of 192, as samples of grey frames of at most 256 rows, a tenth of a second each."""
    rows = np.frombuffer(payload, np.uint8).reshape(-1, WIDTH)
    g = Gif(WIDTH, min(ROWS, len(rows)), GREY, [Picture(rows[k : k + ROWS], 10, disposal=1) for k in range(0, len(rows), ROWS)])
    return write(g)


def store_payloads(docs: DataFrame, text: str = "text", id: str = "doc_id") -> DataFrame:
    """``doc_id, n_bytes, gif``: UTF-8 bytes of whole texts, filled up with blanks to whole rows of samples."""
    ship(docs.sparkSession)
    kind = docs.schema[id].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                raw = [t or b"" for t in part.column(1).cast(pa.binary()).to_pylist()]
                made = [payload_file(t.ljust(max(1, -(-len(t) // WIDTH)) * WIDTH)) for t in raw]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([len(t) for t in raw], pa.int64()), pa.array(made, pa.binary())], ["doc_id", "n_bytes", "gif"])

    return docs.select(F.col(id).alias("doc_id"), F.col(text).alias("text")).mapInArrow(tidied(run), f"doc_id {kind}, n_bytes bigint, gif binary")


def payload_features(stored: DataFrame) -> DataFrame:
    """What a stored payload says when its file is read back: digests of payload and file, and its grey histogram."""
    ship(stored.sparkSession)
    kind = stored.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "frames", "feature"]
        kinds = (pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.int32(), pa.string())
        for b in batches:
            for at in range(0, b.num_rows, 256):
                part, rows = b.slice(at, 256), []
                for raw in part.column(2):
                    raw = raw.as_py()
                    g = parse(raw)
                    payload = b"".join(p.index.tobytes() for p in g.pictures)
                    cells = np.bincount(np.frombuffer(payload, np.uint8) >> 4, minlength=16)
                    rows.append((len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]), len(raw), hashlib.sha256(raw).hexdigest(), len(g.pictures), ",".join(map(str, cells))))
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), *(pa.array(c, t) for c, t in zip(zip(*rows), kinds))], names)

    shape = f"doc_id {kind}, n_bytes bigint, payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string, frames int, feature string"
    return stored.select("doc_id", "n_bytes", "gif").mapInArrow(tidied(run), shape)


def round_trip(docs: DataFrame, text: str = "text", id: str = "doc_id") -> DataFrame:
    """Store all payloads as a table of files, then read that table."""
    return payload_features(stage(store_payloads(docs, text, id), "gif-files"))
