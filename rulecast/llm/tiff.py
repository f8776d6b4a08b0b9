"""TIFF images: a reader that walks the image directories, and the writer that stores text payloads with it.

The reader takes both byte orders, grey and multi-sample images of 8-bit samples in one plane, strips and tiles, no compression, PackBits, LZW and
deflate, and undoes horizontal predictors. It yields one page for each directory.
"""

from __future__ import annotations

import hashlib
import re
import struct
import zlib
from collections.abc import Iterable, Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import column, pieces

#: Tags and codes of the format (fixed values).
WIDTH, HEIGHT, SAMPLE_BITS, COMPRESSION, PHOTOMETRIC, STRIP_AT, SAMPLES, STRIP_ROWS, STRIP_BYTES = 256, 257, 258, 259, 262, 273, 277, 278, 279
PREDICTOR, TILE_WIDTH, TILE_HEIGHT, TILE_AT, TILE_BYTES = 317, 322, 323, 324, 325
NONE, LZW, DEFLATE, PACKBITS, OLD_DEFLATE = 1, 5, 8, 32773, 32946
SIZES = {1: 1, 2: 1, 3: 2, 4: 4, 5: 8, 6: 1, 7: 1, 8: 2, 9: 4, 10: 8, 11: 4, 12: 8}
#: The most bytes that one page may have when it is unpacked.
MOST_BYTES = 1 << 30

ROW = 192
PAGE_ROWS = 512
STRIP = 128
#: Ways to store a text (compression, predictor, tile, byte order). With more than one, a checksum of the payload picks, so that equal texts give equal files.
PLAIN = ((DEFLATE, 1, None, "<"),)
MIXED = (
    (DEFLATE, 1, None, "<"),
    (DEFLATE, 2, (32, 96), ">"),
    (DEFLATE, 2, None, "<"),
    (PACKBITS, 1, (16, 80), "<"),
    (PACKBITS, 2, None, ">"),
    (LZW, 1, (16, 192), ">"),
    (LZW, 2, None, "<"),
    (NONE, 2, (16, 64), "<"),
)


def packbits(data: bytes) -> bytes:
    out, i = bytearray(), 0
    while i < len(data):
        n = data[i]
        if n < 128:
            out += data[i + 1 : i + 2 + n]
            i += n + 2
        elif n > 128:
            out += data[i + 1 : i + 2] * (257 - n)
            i += 2
        else:
            i += 1
    return bytes(out)


#: A run worth packing: three equal bytes or more, as many as one code holds.
RUN = re.compile(rb"(.)\1{2,127}", re.DOTALL)


def pack_packbits(data: bytes) -> bytes:
    """Runs of three equal bytes or more are packed, all else is literal."""
    out, at = bytearray(), 0

    def literal(stop: int) -> None:
        for i in range(at, stop, 128):
            part = data[i : min(i + 128, stop)]
            out.append(len(part) - 1)
            out.extend(part)

    for run in RUN.finditer(data):
        literal(run.start())
        at = run.end()
        out += bytes([257 - (at - run.start()), data[run.start()]])
    literal(len(data))
    return bytes(out)


#: LZW codes have 9 to 12 bits; 256 clears the table and 257 ends. The width of a code follows from how many came since the last clear, and grows one code early.
CLEAR, END, FIRST, LAST_CODE = 256, 257, 258, 4094
LZW_WIDTHS = np.minimum(12, np.floor(np.log2(FIRST + np.arange(4096))).astype(np.int64) + 1)


def lzw(data: bytes) -> bytes:
    raw, bits = np.frombuffer(data + b"\0\0\0", np.uint8).astype(np.int64), 8 * len(data)
    table: list[bytes] = []
    out: list[bytes] = []
    at, last, widths = 0, b"", LZW_WIDTHS
    while True:
        ends = at + np.cumsum(widths)
        n = int(np.searchsorted(ends, bits, "right"))
        begin, width = ends[:n] - widths[:n], widths[:n]
        byte = begin >> 3
        codes = (raw[byte] << 16 | raw[byte + 1] << 8 | raw[byte + 2]) >> (24 - (begin & 7) - width) & ((1 << width) - 1)
        signs = np.flatnonzero((codes == CLEAR) | (codes == END))
        stop = int(signs[0]) if len(signs) else n
        if stop and not table:
            raise ValueError("LZW data doesn't begin with a clear code")
        for code in codes[:stop].tolist():
            if code < len(table):
                now = table[code]
            elif code == len(table) and last:
                now = last + last[:1]
            else:
                raise ValueError("LZW code out of range")
            out.append(now)
            if last and len(table) < 4096:
                table.append(last + now[:1])
            last = now
        if len(signs) and codes[stop] == CLEAR:
            table, last, widths, at = [bytes([i]) for i in range(256)] + [b"", b""], b"", LZW_WIDTHS, int(ends[stop])
        elif len(signs) or n < len(widths):
            return b"".join(out)
        else:  # a writer that goes on with a full table
            widths, at = np.full(4096, 12), int(ends[-1])


def pack_lzw(data: bytes) -> bytes:
    codes, since = [CLEAR], [0]  # each code, and how many came since the last clear
    table: dict[int, int] = {}  # code before and byte: code
    find, size, now = table.get, FIRST, None
    for byte in data:
        if now is None:
            now = byte
            continue
        key = now << 8 | byte
        longer = find(key)
        if longer is not None:
            now = longer
            continue
        codes.append(now)
        since.append(size - FIRST)
        table[key] = size
        size += 1
        now = byte
        if size == LAST_CODE:
            codes.append(CLEAR)
            since.append(size - FIRST)
            table.clear()
            size = FIRST
    if now is not None:
        codes.append(now)
        since.append(size - FIRST)
        size += 1
    codes.append(END)
    since.append(size - FIRST)
    width = LZW_WIDTHS[since][:, None]
    place = np.arange(12)
    bit = np.array(codes)[:, None] >> np.maximum(width - 1 - place, 0) & 1
    return np.packbits(bit[place < width].astype(np.uint8)).tobytes()


def unpack(data: bytes, how: int, size: int) -> bytes:
    if how == NONE:
        return data
    if how == PACKBITS:
        return packbits(data)
    if how == LZW:
        return lzw(data)
    if how in (DEFLATE, OLD_DEFLATE):
        return zlib.decompressobj().decompress(data, size)
    raise ValueError(f"compression {how} isn't known")


def pack(data: bytes, how: int) -> bytes:
    return {NONE: lambda d: d, PACKBITS: pack_packbits, LZW: pack_lzw, DEFLATE: lambda d: zlib.compress(d, 1)}[how](data)


@dataclass
class Page:
    number: int
    width: int
    height: int
    samples: int
    compression: int
    predictor: int
    pieces: int
    pixels: np.ndarray  # height x width x samples, 8 bits


def directories(data: bytes) -> Iterator[dict[int, list[int]]]:
    order = {b"II": "<", b"MM": ">"}.get(data[:2])
    if order is None or len(data) < 8 or struct.unpack(order + "H", data[2:4])[0] != 42:
        raise ValueError("not a TIFF file")
    at, seen = struct.unpack(order + "I", data[4:8])[0], set()
    while at:
        if at in seen or at + 2 > len(data):
            raise ValueError("image directories form a loop or lie outside the file")
        seen.add(at)
        n = struct.unpack_from(order + "H", data, at)[0]
        tags: dict[int, list[int]] = {}
        for k in range(n):
            tag, kind, count = struct.unpack_from(order + "HHI", data, at + 2 + 12 * k)
            size = SIZES.get(kind, 1) * count
            place = at + 2 + 12 * k + 8
            if size > 4:
                place = struct.unpack_from(order + "I", data, place)[0]
            if place + size > len(data):
                raise ValueError(f"tag {tag} lies outside the file")
            if kind in (1, 3, 4):
                tags[tag] = list(struct.unpack_from(f"{order}{count}{ {1: 'B', 3: 'H', 4: 'I'}[kind]}", data, place))
        yield tags
        at = struct.unpack_from(order + "I", data, at + 2 + 12 * n)[0]


def pages(data: bytes) -> Iterator[Page]:
    """The pages of a file in the order of its directories. Damaged files and unknown codes raise ValueError."""
    for number, tags in enumerate(directories(data)):
        one = lambda tag, default=None: tags.get(tag, [default])[0]
        width, height, samples = one(WIDTH), one(HEIGHT), one(SAMPLES, 1)
        if not width or not height or any(b != 8 for b in tags.get(SAMPLE_BITS, [1])) or width * height * samples > MOST_BYTES:
            raise ValueError("a page needs a size and 8-bit samples")
        how, predictor = one(COMPRESSION, NONE), one(PREDICTOR, 1)
        out = np.zeros((height, width, samples), np.uint8)
        if TILE_AT in tags:
            w, h, at, sizes = one(TILE_WIDTH), one(TILE_HEIGHT), tags[TILE_AT], tags[TILE_BYTES]
            across = -(-width // w)
            places = [(i // across * h, i % across * w, h, w) for i in range(len(at))]
        else:
            rows = min(height, one(STRIP_ROWS, height))
            at, sizes = tags[STRIP_AT], tags[STRIP_BYTES]
            places = [(i * rows, 0, min(rows, height - i * rows), width) for i in range(len(at))]
        for (y, x, h, w), a, n in zip(places, at, sizes):
            raw = unpack(data[a : a + n], how, h * w * samples)
            if len(raw) < h * w * samples:
                raise ValueError("a strip or tile is too short")
            block = np.frombuffer(raw, np.uint8, h * w * samples).reshape(h, w, samples)
            if predictor == 2:
                block = np.cumsum(block, 1, dtype=np.uint8)
            elif predictor != 1:
                raise ValueError(f"predictor {predictor} isn't known")
            out[y : y + h, x : x + w] = block[: height - y, : width - x]
        yield Page(number, width, height, samples, how, predictor, len(at), out)


def build(images: list[np.ndarray], how: int = DEFLATE, predictor: int = 1, rows: int = STRIP, tile: tuple[int, int] | None = None, order: str = "<") -> bytes:
    """A file with one page for each image (height x width, or height x width x samples, 8 bits)."""
    out = bytearray(b"II" if order == "<" else b"MM") + struct.pack(order + "HI", 42, 0)
    link = 4
    for image in images:
        image = np.ascontiguousarray(image if image.ndim == 3 else image[:, :, None])
        height, width, samples = image.shape
        if tile:
            th, tw = tile
            full = np.zeros((-(-height // th) * th, -(-width // tw) * tw, samples), np.uint8)
            full[:height, :width] = image
            blocks = [full[y : y + th, x : x + tw] for y in range(0, full.shape[0], th) for x in range(0, full.shape[1], tw)]
        else:
            blocks = [image[y : y + rows] for y in range(0, height, rows)]
        at, sizes = [], []
        for b in blocks:
            if predictor == 2:
                b = np.diff(b, axis=1, prepend=np.uint8(0))
            raw = pack(b.tobytes(), how)
            at.append(len(out))
            sizes.append(len(raw))
            out += raw
        if len(out) % 2:
            out += b"\0"
        entries = [(WIDTH, 4, [width]), (HEIGHT, 4, [height]), (SAMPLE_BITS, 3, [8] * samples), (COMPRESSION, 3, [how]), (PHOTOMETRIC, 3, [1 if samples < 3 else 2]), (SAMPLES, 3, [samples]), (PREDICTOR, 3, [predictor])]
        entries += [(TILE_WIDTH, 4, [tile[1]]), (TILE_HEIGHT, 4, [tile[0]]), (TILE_AT, 4, at), (TILE_BYTES, 4, sizes)] if tile else [(STRIP_AT, 4, at), (STRIP_ROWS, 4, [rows]), (STRIP_BYTES, 4, sizes)]
        fields = []
        for tag, kind, values in sorted(entries):
            raw = struct.pack(f"{order}{len(values)}{'H' if kind == 3 else 'I'}", *values)
            if len(raw) > 4:
                place = struct.pack(order + "I", len(out))
                out += raw + b"\0" * (len(raw) % 2)
                raw = place
            fields.append(struct.pack(order + "HHI", tag, kind, len(values)) + raw.ljust(4, b"\0"))
        struct.pack_into(order + "I", out, link, len(out))
        out += struct.pack(order + "H", len(fields)) + b"".join(fields)
        link = len(out)
        out += struct.pack(order + "I", 0)
    return bytes(out)


def page_rows(files: DataFrame, key: str, data: str = "data") -> DataFrame:
    """(id, page, width, height, samples, compression, predictor, pieces, pixels, error): one row for each page of each file.

    A null or damaged file gives one row whose error says why, after the pages that could be read.
    """

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i, raw in enumerate(column(batch, "data").to_pylist()):
                rows, error = [], None
                try:
                    for p in pages(raw or b""):
                        rows.append((p.number, p.width, p.height, p.samples, p.compression, p.predictor, p.pieces, p.pixels.tobytes(), None))
                except (ValueError, struct.error, zlib.error, KeyError) as e:
                    error = str(e)
                if error is not None:
                    rows.append((len(rows), None, None, None, None, None, None, None, error))
                kinds = [pa.int32()] * 7 + [pa.binary(), pa.string()]
                cols = [pa.array(c, k) for c, k in zip(zip(*rows), kinds)]
                if rows:
                    yield pa.RecordBatch.from_arrays([column(batch, "id").take(pa.array([i] * len(rows))), *cols], names=["id", "page", "width", "height", "samples", "compression", "predictor", "pieces", "pixels", "error"])

    kind = files.schema[key].dataType.simpleString()
    return files.select(F.col(key).alias("id"), F.col(data).alias("data")).mapInArrow(run, f"id {kind}, page int, width int, height int, samples int, compression int, predictor int, pieces int, pixels binary, error string")


def store(text: bytes, forms: Sequence[tuple] = PLAIN) -> bytes:
    """A text as grey pages of ROW samples a line and up to PAGE_ROWS lines, padded with spaces to whole lines (one at least)."""
    lines = max(1, -(-len(text) // ROW))
    payload = text.ljust(lines * ROW, b" ")
    how, predictor, tile, order = forms[zlib.crc32(payload) % len(forms)]
    image = np.frombuffer(payload, np.uint8).reshape(lines, ROW)
    return build([image[y : y + PAGE_ROWS] for y in range(0, lines, PAGE_ROWS)], how, predictor, tile=tile, order=order)


def stored(docs: DataFrame, key: str = "doc_id", text: str = "text", forms: Sequence[tuple] = PLAIN) -> DataFrame:
    """(id, n_bytes, data): each text as a TIFF file. Null counts as empty."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, texts in pieces(batches):
            yield pa.RecordBatch.from_arrays([column(batch, "id"), pa.array([len(t) for t in texts], pa.int64()), pa.array([store(t, forms) for t in texts], pa.binary())], names=["id", "n_bytes", "data"])

    kind = docs.schema[key].dataType.simpleString()
    return docs.select(F.col(key).alias("id"), F.col(text).cast("string").alias("text")).mapInArrow(run, f"id {kind}, n_bytes long, data binary")


def features(found: list[Page]) -> str:
    """Whole numbers of the decoded samples: pages, lines, mean and variance in thousandths, mean step between neighbours, most frequent sample."""
    every = np.concatenate([p.pixels.reshape(-1) for p in found])
    count = np.bincount(every, minlength=256)
    n, level = len(every), np.arange(256)
    s1, s2 = int((count * level).sum()), int((count * level * level).sum())
    step = sum(int(np.abs(np.diff(p.pixels.reshape(p.height, -1).astype(np.int16), axis=1)).sum()) for p in found)
    return f"pages={len(found)};lines={sum(p.height for p in found)};mean={1000 * s1 // n};var={1000 * (n * s2 - s1 * s1) // (n * n)};step={1000 * step // n};mode={int(count.argmax())}"


def payloads(files: DataFrame) -> DataFrame:
    """(id, n_bytes, payload_bytes, payload_sha256, tail_crc32, media_bytes, media_sha256, feature) of stored texts, from the decoded pages."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for raw in column(batch, "data").to_pylist():
                found = list(pages(raw))
                body = b"".join(p.pixels.tobytes() for p in found)
                out.append((len(body), hashlib.sha256(body).hexdigest(), zlib.crc32(body[-16:]), len(raw), hashlib.sha256(raw).hexdigest(), features(found)))
            kinds = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
            cols = [pa.array(c, k) for c, k in zip(zip(*out), kinds)] if out else [pa.array([], k) for k in kinds]
            yield pa.RecordBatch.from_arrays([column(batch, "id"), column(batch, "n_bytes"), *cols], names=["id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"])

    kind = files.schema["id"].dataType.simpleString()
    return files.mapInArrow(run, f"id {kind}, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")
