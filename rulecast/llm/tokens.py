"""Token ids written as blocks of a static range asymmetric numeral system (rANS), and read back.

File format (one *segment* is one binary value of the table that `encode` writes; whole documents, in ascending id order):

    "RANS" | version u16 | lanes u16 | block size u32 | checkpoint step u32 | table id u32 | documents u32 | tokens u64 | blocks u32
    document lengths u32 x documents
    per block: tokens u32 | words u32 | checksum u32 (crc32 of the block's ids as u32)
    per block and checkpoint: word offset u32, then lane states u64 x lanes
    words u32
    crc32 u32 of all bytes before it

All integers are little-endian. The ids of a block are dealt to its lanes in turn; the lanes share one stream of 32-bit words.
A checkpoint holds the lane states and the place in the stream from which decoding can begin, so that the pieces of a segment are
decoded side by side. One frequency table, counted over all documents, serves all blocks; it is a table of one row per id beside them.
"""

from __future__ import annotations

import json
import re
import struct
import zlib
from collections import Counter
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import column, pieces, scratch, shared_path, written

END_ID = 1
BITS = 20  # the frequencies of a table sum to 1 << BITS
LOW = 1 << 31  # lane states lie in [LOW, LOW << 32)
LANES, BLOCK, STEP = 32, 16384, 256
HEADER = struct.Struct("<4sHHIIIIQI")
SEGMENT_TOKENS = 1 << 20
#: Input of one shard, by the size that the plan states; no fewer shards than shuffle partitions.
SHARD_BYTES = 1 << 28
SEGMENT_COLUMNS = ["shard", "first", "tokens", "keys", "data"]
SEGMENT_SCHEMA = "shard int, first long, tokens long, keys array<long>, data binary"

#: What the units below rely on, as tokenizer files state it; a file that states anything else has each text encoded whole. (Fixed values.)
NORMALIZERS = [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": "\\s+"}, "content": " "}, {"type": "Lowercase"}]
SPLITTER = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"

SPACE, LETTER, DIGIT, SIGN, QUOTE, OTHER = range(6)
#: Bytes of a text that are handled at once: bounds the arrays beside it.
WINDOW = 1 << 19
#: Units of more bytes are hashed one by one.
LONG = 64
_BREAK = re.compile(rb"[ \t-\r]")


def _classes() -> np.ndarray:
    out = np.full(256, OTHER, np.uint8)
    out[[32, *range(9, 14)]] = SPACE
    for c in range(33, 127):
        out[c] = LETTER if chr(c).isalpha() else DIGIT if chr(c).isdigit() else QUOTE if chr(c) == "'" else SIGN
    return out


def _edges() -> tuple[np.ndarray, np.ndarray]:
    """By 8 * class before + class after: whether a unit begins, or one ends, between two bytes.

    Units end at white space, between a letter and a digit or sign, after a digit, and after a sign before a letter or digit. Letters after an apostrophe may be
    its contraction, and bytes of class OTHER may join their neighbours in the normal form: those stay together.
    """
    begins, ends = np.zeros(64, bool), np.zeros(64, bool)
    apart = {(LETTER, DIGIT), (LETTER, SIGN), (LETTER, QUOTE), (DIGIT, LETTER), (DIGIT, DIGIT), (DIGIT, SIGN), (DIGIT, QUOTE), (SIGN, LETTER), (SIGN, DIGIT), (QUOTE, DIGIT)}
    for x in range(6):
        for y in range(6):
            begins[8 * x + y] = y != SPACE and (x == SPACE or (x, y) in apart)
            ends[8 * x + y] = x != SPACE and (y == SPACE or (x, y) in apart)
    return begins, ends


_CLASS, (_BEGINS, _ENDS) = _classes(), _edges()
#: Second bytes of the letters of Latin-1 (first byte 0xC3): all but the signs of multiplication and division.
_LATIN = np.isin(np.arange(256), [b for b in range(0x80, 0xC0) if b not in (0x97, 0xB7)])
_SEEDED = np.random.default_rng(11)
_BYTE_HASH = _SEEDED.integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BASE = 0x9E3779B97F4A7C15
_MIX_A, _MIX_B = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def _powers(base: int, n: int) -> np.ndarray:
    """base ** 0, 1, ... n - 1 modulo 2 ** 64."""
    out = np.ones(n, np.uint64)
    done, step = 1, base
    while done < n:
        more = min(done, n - done)
        out[done : done + more] = out[:more] * np.uint64(step)
        step = step * step % (1 << 64)
        done += more
    return out


def _near(texts: list[bytes]) -> Iterator[tuple[int, bytes]]:
    """(text number, piece) with pieces of about WINDOW bytes at most, cut at white space; only a longer run without any stays whole."""
    for i, t in enumerate(texts):
        at = 0
        while len(t) - at > 2 * WINDOW and (m := _BREAK.search(t, at + WINDOW)):
            yield i, t[at : m.start()]
            at = m.start()
        yield i, t[at:] if at else t


class UnitIds:
    """The tokenizers library behind a table of ids by unit.

    A unit is a stretch of a text whose ids don't depend on what stands beside it (see _edges), so a text's ids are its units' in turn. Units are found, hashed (64 bits)
    and looked up as arrays; only those that aren't in the table go to the library. When `limit` units are held, those not used since the last time go.
    """

    def __init__(self, path: str, limit: int = 690_000):
        from tokenizers import Tokenizer

        self.tokenizer, self.limit = Tokenizer.from_file(path), limit
        conf = json.loads(self.tokenizer.to_str())
        split = ((conf.get("pre_tokenizer") or {}).get("pretokenizers") or [{}])[0]
        suffix = conf["model"].get("end_of_word_suffix")
        self.by_unit = (conf.get("normalizer") or {}).get("normalizers") == NORMALIZERS and split.get("pattern") == {"Regex": SPLITTER} and bool(suffix)
        self.by_unit = self.by_unit and [t["content"][:2] for t in conf["added_tokens"]] in ([], ["<|"], ["<|", "<|"])
        self.closes = np.zeros(self.tokenizer.get_vocab_size(), bool)
        if self.by_unit:
            for name, i in self.tokenizer.get_vocab(with_added_tokens=False).items():
                self.closes[i] = name.endswith(suffix)
        self.power, self.inverse = np.ones(0, np.uint64), np.ones(0, np.uint64)
        self._empty()

    def _empty(self) -> None:
        size = 1 << max(8, (self.limit * 3 // 2).bit_length())
        self.shift, self.mask = np.uint64(64 - size.bit_length() + 1), size - 1
        self.keys, self.place, self.used = np.zeros(size, np.uint64), np.zeros(size, np.int64), np.zeros(size, bool)
        self.pool, self.filled, self.held = np.zeros(1 << 16, np.uint16), 0, 0

    # -- the library ------------------------------------------------------------------------------------------------

    def whole(self, texts: list[bytes]) -> list[np.ndarray]:
        found = self.tokenizer.encode_batch_fast([t.decode("utf-8", "replace") for t in texts], add_special_tokens=False)
        return [np.array(x.ids, np.uint16) for x in found]

    def single(self, units: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(ids, number of ids of each unit) of units that are one word each: encoded many at a time, cut after the ids that end a word."""
        blocks = [b" ".join(units[i : i + 256]) for i in range(0, len(units), 256)]
        ids = np.concatenate([np.zeros(0, np.uint16), *self.whole(blocks)])
        end = np.flatnonzero(self.closes[ids]) + 1
        if len(end) != len(units) or len(end) and end[-1] != len(ids):  # not one word each after all
            each = self.whole(units)
            return np.concatenate([np.zeros(0, np.uint16), *each]), np.array([len(x) for x in each], np.int64)
        return ids, np.diff(end, prepend=0)

    # -- the table --------------------------------------------------------------------------------------------------

    def slots(self, h: np.ndarray) -> np.ndarray:
        """Where each hash stands, or where it is missing: -1."""
        at = (h >> self.shift).astype(np.int64)
        key = self.keys[at]
        open_ = np.flatnonzero(key != h)
        while len(open_):
            empty = self.keys[at[open_]] == 0
            at[open_[empty]] = -1
            open_ = open_[~empty]
            at[open_] = (at[open_] + 1) & self.mask
            open_ = open_[self.keys[at[open_]] != h[open_]]
        return at

    def insert(self, h: np.ndarray, ids: np.ndarray, count: np.ndarray) -> None:
        """New, distinct hashes with their units' ids."""
        if self.filled + len(ids) > len(self.pool):
            self.pool = np.concatenate([self.pool, np.zeros(max(len(self.pool), len(ids)), np.uint16)])
        self.pool[self.filled : self.filled + len(ids)] = ids
        place = ((self.filled + np.cumsum(count) - count) << 24) | count
        self.filled += len(ids)
        self.held += len(h)
        at, rest = (h >> self.shift).astype(np.int64), np.arange(len(h))
        while len(rest):
            free = rest[self.keys[at[rest]] == 0]
            self.keys[at[free]] = h[free]  # of several, the last stays
            won = self.keys[at[rest]] == h[rest]
            self.place[at[rest[won]]] = place[rest[won]]
            self.used[at[rest[won]]] = True
            rest = rest[~won]
            at[rest] = (at[rest] + 1) & self.mask

    def sweep(self, need: int) -> None:
        """Make room for `need` units: what was used since the last time stays, if there is room for it."""
        self.limit = max(self.limit, 2 * need)
        live = np.flatnonzero(self.used & (self.keys != 0))
        h, place, pool = self.keys[live], self.place[live], self.pool
        self._empty()
        if len(live) <= (self.limit - need) // 2:
            count = place & 0xFFFFFF
            self.insert(h, pool[_runs(place >> 24, count)], count)
            self.used[:] = False

    # -- texts ------------------------------------------------------------------------------------------------------

    def ids(self, texts: list[bytes]) -> list[bytes]:
        """Each text's ids as u16."""
        # special tokens are found before letters are lower-cased
        whole = [i for i, t in enumerate(texts) if not self.by_unit or b"<|" in t]
        out: list[list[bytes]] = [[] for _ in texts]
        for i in whole:
            out[i] = [self.whole([texts[i]])[0].astype("<u2").tobytes()]
        skip, some, size = set(whole), [], 0
        for i, t in _near(texts):
            if i not in skip and t:
                some.append((i, t))
                size += len(t)
            if size >= WINDOW:
                self._window(some, out)
                some, size = [], 0
        self._window(some, out)
        return [x[0] if len(x) == 1 else b"".join(x) for x in out]

    def _window(self, some: list[tuple[int, bytes]], out: list[list[bytes]]) -> None:
        if not some:
            return
        raw = b"\n" + b"\n".join(t for _, t in some).lower() + b"\n"
        data = np.frombuffer(raw, np.uint8)
        kind = _CLASS[data]
        lead = np.flatnonzero(data == 0xC3)
        lead = lead[_LATIN[data[lead + 1]]]
        kind[lead] = kind[lead + 1] = LETTER
        edge = kind[:-1] << 3
        edge |= kind[1:]
        begin, end = np.flatnonzero(_BEGINS[edge]) + 1, np.flatnonzero(_ENDS[edge]) + 1
        h = self._hashes(raw, data, begin, end)
        at = self.slots(h)
        missing = np.flatnonzero(at < 0)
        if len(missing):
            new, first = np.unique(h[missing], return_index=True)
            first = missing[first]
            a, b = begin[first], end[first]
            hard = np.flatnonzero(kind >= QUOTE)
            easy = np.searchsorted(hard, a) == np.searchsorted(hard, b)
            units = [raw[x:y] for x, y in zip(a.tolist(), b.tolist())]
            ids, count = self.single([units[i] for i in np.flatnonzero(easy)])
            others = self.whole([units[i] for i in np.flatnonzero(~easy)])
            if self.held + len(new) > self.limit:
                self.sweep(len(np.unique(h)))
                return self._window(some, out)  # some of what this window found may have gone
            self.insert(new[easy], ids, count)
            self.insert(new[~easy], np.concatenate([np.zeros(0, np.uint16), *others]), np.array([len(x) for x in others], np.int64))
            at[missing] = self.slots(h[missing])
        self.used[at] = True
        place = self.place[at]
        count = place & 0xFFFFFF
        ids = self.pool[_runs(place >> 24, count)].astype("<u2").tobytes()
        bounds = np.append(0, np.cumsum(count))
        stops = np.cumsum([len(t) + 1 for _, t in some])
        bounds = (2 * bounds[np.searchsorted(begin, np.append(0, stops) + 1)]).tolist()
        for (i, _), x, y in zip(some, bounds, bounds[1:]):
            out[i].append(ids[x:y])

    def _hashes(self, raw: bytes, data: np.ndarray, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
        if len(self.power) < len(data):
            self.power, self.inverse = _powers(_BASE, len(data)), _powers(pow(_BASE, -1, 1 << 64), len(data))
        total = _BYTE_HASH[data]
        total *= self.power[: len(data)]
        np.cumsum(total, out=total)
        h = total[end - 1] - total[begin - 1]
        h *= self.inverse[begin]
        h ^= h >> np.uint64(32)
        h *= _MIX_A
        h ^= h >> np.uint64(29)
        h *= _MIX_B
        for i in np.flatnonzero(end - begin > LONG).tolist():
            h[i] = xxhash.xxh3_64_intdigest(raw[begin[i] : end[i]])
        h[h == 0] = 1
        return h


def _runs(first: np.ndarray, count: np.ndarray) -> np.ndarray:
    """first, first + 1, ... count numbers of each."""
    total = np.cumsum(count)
    return np.repeat(first - (total - count), count) + np.arange(total[-1] if len(total) else 0)


_held: dict[str, UnitIds] = {}


def _unit_ids(path: str) -> UnitIds:
    """One table for each worker process, kept from task to task."""
    if path not in _held:
        _held[path] = UnitIds(path)
    return _held[path]


def tokenized(docs: DataFrame, path: str, key: str = "doc_id", text: str = "text", bounds: list[tuple[int, int]] | None = None) -> DataFrame:
    """(id, ids binary): each text's ids as u16, the end id last. Null and empty texts have the end id only.

    `path`: a tokenizer file of the tokenizers library with at most 65,536 ids. With bounds, also the row's shard and a hash of its text that orders rows of one id.
    """
    end = np.array([END_ID], "<u2").tobytes()

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        units, seen = _unit_ids(path), 0
        for batch, texts in pieces(batches):
            ids = pa.array([x + end for x in units.ids(texts)], pa.binary())
            if bounds is None:
                yield pa.RecordBatch.from_arrays([column(batch, "id"), ids], names=["id", "ids"])
            else:
                shard = shard_of(column(batch, "id"), column(batch, "h").to_numpy(), bounds, seen)
                seen += batch.num_rows
                yield pa.RecordBatch.from_arrays([pa.array(shard), column(batch, "id"), column(batch, "h"), ids], names=["shard", "id", "h", "ids"])

    value = F.col(text).cast("string")
    if bounds is None:
        return docs.select(F.col(key).alias("id"), value.alias("text")).mapInArrow(run, f"id {docs.schema[key].dataType.simpleString()}, ids binary")
    return docs.select(F.col(key).cast("long").alias("id"), _text_hash(text).alias("h"), value.alias("text")).mapInArrow(run, "shard int, id long, h long, ids binary")


class Frequencies:
    """A static model: `count` by id scaled to sum to 1 << BITS, at least 1 each."""

    def __init__(self, count: np.ndarray):
        total, n = 1 << BITS, len(count)
        share = (count.astype(np.float64) / max(1, count.sum()) * (total - n)).astype(np.int64) + 1
        share[np.argmax(share)] += total - share.sum()
        self.f = share.astype(np.uint64)
        self.start = np.concatenate([[0], np.cumsum(share)[:-1]]).astype(np.uint64)
        self.symbol = np.repeat(np.arange(n, dtype=np.uint16 if n <= 1 << 16 else np.uint32), share)
        self.id = zlib.crc32(share.astype("<u4").tobytes())


def encode_segment(ids: np.ndarray, lengths: np.ndarray, model: Frequencies) -> bytes:
    """ids: all ids of whole documents; lengths: ids in each document."""
    n = len(ids)
    blocks = max(1, -(-n // BLOCK))
    steps = BLOCK // LANES if blocks > 1 else max(1, -(-n // LANES))
    if blocks == 1:
        steps = -(-steps // STEP) * STEP if steps > STEP else steps
    grid = np.zeros(blocks * steps * LANES, np.int64)
    grid[:n] = ids
    grid = np.ascontiguousarray(grid.reshape(blocks, steps, LANES).transpose(1, 0, 2))
    marks = -(-steps // STEP)
    state = np.full((blocks, LANES), LOW, np.uint64)
    words = np.zeros((steps, blocks, LANES), np.uint32)
    out = np.zeros((steps, blocks, LANES), bool)
    kept = np.zeros((blocks, marks, LANES), "<u8")
    f, start, shift, half = model.f, model.start, np.uint64(BITS), np.uint64(32)
    for s in range(steps - 1, -1, -1):
        fs = f[grid[s]]
        full = state >= fs << np.uint64(63 - BITS)
        out[s], words[s] = full, state.astype(np.uint32)
        state = np.where(full, state >> half, state)
        q = state // fs
        state = (q << shift) + (state - q * fs) + start[grid[s]]
        if s % STEP == 0:
            kept[:, s // STEP] = state
    out, words = out.transpose(1, 0, 2), words.transpose(1, 0, 2)
    per_mark = np.add.reduceat(out.sum(2), np.arange(0, steps, STEP), axis=1)
    offset = (np.cumsum(per_mark, 1) - per_mark).astype("<u4")
    size = out.sum((1, 2))
    own = [ids[b * BLOCK : (b + 1) * BLOCK] for b in range(blocks)]
    index = np.array([[len(x), size[b], zlib.crc32(x.astype("<u4").tobytes())] for b, x in enumerate(own)], "<u4")
    marked = b"".join(offset[b, m].tobytes() + kept[b, m].tobytes() for b in range(blocks) for m in range(marks))
    data = HEADER.pack(b"RANS", 1, LANES, BLOCK, STEP, model.id, len(lengths), n, blocks) + lengths.astype("<u4").tobytes() + index.tobytes() + marked + words[out].astype("<u4").tobytes()
    return data + struct.pack("<I", zlib.crc32(data))


def decode_segment(data: bytes, model: Frequencies) -> tuple[np.ndarray, np.ndarray]:
    """(ids, document lengths); all pieces between checkpoints are decoded side by side. Raises ValueError if a checksum differs."""
    magic, version, lanes, block, step, table, n_docs, n, blocks = HEADER.unpack_from(data)
    if magic != b"RANS" or version != 1 or struct.unpack("<I", data[-4:])[0] != zlib.crc32(data[:-4]):
        raise ValueError("damaged segment")
    if table != model.id:
        raise ValueError("segment of another frequency table")
    at = HEADER.size
    lengths = np.frombuffer(data, "<u4", n_docs, at).astype(np.int64)
    at += 4 * n_docs
    index = np.frombuffer(data, "<u4", 3 * blocks, at).reshape(blocks, 3).astype(np.int64)
    at += 12 * blocks
    steps = block // lanes if blocks > 1 else max(1, -(-n // lanes))
    if blocks == 1:
        steps = -(-steps // step) * step if steps > step else steps
    marks = -(-steps // step)
    marked = np.frombuffer(data, np.dtype([("at", "<u4"), ("state", "<u8", (lanes,))]), blocks * marks, at)
    at += marked.nbytes
    stream = np.frombuffer(data, "<u4", (len(data) - 4 - at) // 4, at).astype(np.uint64)
    stream = np.append(stream, np.zeros(1, np.uint64))
    first = np.cumsum(index[:, 1]) - index[:, 1]
    place = marked["at"].astype(np.int64) + np.repeat(first, marks)
    state = marked["state"].astype(np.uint64)
    take = min(step, steps)
    got = np.zeros((take, blocks * marks, lanes), model.symbol.dtype)
    mask, shift, half, low = np.uint64((1 << BITS) - 1), np.uint64(BITS), np.uint64(32), np.uint64(LOW)
    for s in range(take):
        slot = state & mask
        sym = model.symbol[slot]
        got[s] = sym
        state = model.f[sym] * (state >> shift) + slot - model.start[sym]
        need = state < low
        rank = np.cumsum(need, 1)
        word = stream[np.minimum(place[:, None] + rank - 1, len(stream) - 1)]
        state = np.where(need, (state << half) | word, state)
        place = place + rank[:, -1]
    ids = got.reshape(take, blocks, marks, lanes).transpose(1, 2, 0, 3).reshape(blocks, -1)
    ids = np.concatenate([ids[b, : index[b, 0]] for b in range(blocks)])
    for b in range(blocks):
        if zlib.crc32(ids[b * block : b * block + index[b, 0]].astype("<u4").tobytes()) != index[b, 2]:
            raise ValueError(f"block {b} has another checksum")
    return ids, lengths


def _text_hash(text: str):
    """52 bits, which quantile sketches keep whole (they count in doubles)."""
    return F.shiftrightunsigned(F.xxhash64(F.col(text).cast("string")), 12)


def shard_bounds(docs: DataFrame, key: str, text: str, shards: int) -> list[tuple[int, int]]:
    """Ascending (id, text hash) that cut the documents into about equal ranges, from quantile sketches. Only ids that fill several ranges are cut by the hash of their texts."""
    at = [i / shards for i in range(1, shards)]
    ids = docs.agg(F.percentile_approx(F.col(key).cast("long"), at, 10_000).alias("q")).first()["q"] if at else []
    times = Counter(ids or [])
    inside: dict[int, list[int]] = {}
    if heavy := {i: n for i, n in times.items() if n > 1}:
        rows = docs.where(F.col(key).cast("long").isin(list(heavy))).groupBy(F.col(key).cast("long").alias("id"))
        most = max(heavy.values())
        for r in rows.agg(F.percentile_approx(_text_hash(text), [i / (most + 1) for i in range(1, most + 1)], 10_000).alias("q")).collect():  # at most one row for each shard
            n = heavy[r["id"]]
            inside[r["id"]] = [r["q"][(k + 1) * most // (n + 1) - 1] if n < most else r["q"][k] for k in range(n)]
    return sorted((i, h) for i, n in times.items() for h in inside.get(i, [(1 << 63) - 1]))


def shard_of(ids: pa.Array, h: np.ndarray, bounds: list[tuple[int, int]], seen: int = 0) -> np.ndarray:
    """How many bounds lie below each (id, hash); null ids come first. Rows equal to several bounds are alike, and are dealt to the shards between them in turn."""
    at, within = (np.array(x, np.int64) for x in zip(*bounds)) if bounds else (np.zeros(0, np.int64),) * 2
    null = ids.is_null().to_numpy(zero_copy_only=False)
    i = ids.fill_null(0).to_numpy(zero_copy_only=False)
    first, last = np.searchsorted(at, i, "left"), np.searchsorted(at, i, "right")
    for k in np.flatnonzero(last - first > 1):
        own = within[first[k] : last[k]]
        a, b = np.searchsorted(own, h[k], "left"), np.searchsorted(own, h[k], "right")
        first[k] += a + (seen + k) % (b - a + 1)
    return np.where(null, 0, first).astype(np.int32)


class Encoded:
    """A written set: `segments` (shard, first, tokens, keys, data) and `table` (token, count)."""

    def __init__(self, spark: SparkSession, path: str, model: Frequencies):
        self.spark, self.path, self.model = spark, path, model

    def segments(self) -> DataFrame:
        return self.spark.read.schema(SEGMENT_SCHEMA).parquet(f"{self.path}/segments")


def encode(docs: DataFrame, path: str, vocabulary: int, key: str = "doc_id", text: str = "text", shards: int | None = None) -> Encoded:
    """Tokenize docs and write them below the shared folder in ascending order of `key` (null first; rows of one id by a hash of their texts).

    Frequencies are counted over all documents. Empty tables give an empty set. What is written on the way goes at the end.
    """
    with scratch(docs.sparkSession):
        return _encode(docs, path, vocabulary, key, text, shards)


def _encode(docs: DataFrame, path: str, vocabulary: int, key: str, text: str, shards: int | None) -> Encoded:
    spark = docs.sparkSession
    if shards is None:
        size = int(str(docs._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
        shards = max(int(spark.conf.get("spark.sql.shuffle.partitions")), min(-(-size // SHARD_BYTES), 1 << 17))
    bounds = shard_bounds(docs, key, text, shards)
    rows = tokenized(docs, path, key, text, bounds).repartitionById(shards, F.col("shard"))
    rows = rows.sortWithinPartitions(F.col("id").asc_nulls_first(), "h")

    def place(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        of, end = None, 0
        for batch in batches:
            inside = np.zeros(batch.num_rows, np.int64)
            for i, (s, x) in enumerate(zip(column(batch, "shard").to_pylist(), column(batch, "ids"))):
                if s != of:
                    of, end = s, 0
                inside[i] = end
                end += len(x.as_buffer()) // 2
            yield pa.RecordBatch.from_arrays([*(column(batch, c) for c in ("shard", "id", "ids")), pa.array(inside)], names=["shard", "id", "ids", "inside"])

    held = written(rows.select("shard", "id", "ids").mapInArrow(place, "shard int, id long, ids binary, inside long"), "token-ids", compression="zstd")

    def tally(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(vocabulary, np.int64)
        for batch in batches:
            values = column(batch, "ids").drop_null()
            total += np.bincount(np.frombuffer(b"".join(values.to_pylist()), "<u2"), minlength=vocabulary)[:vocabulary]
        seen = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(seen.astype(np.int32)), pa.array(total[seen])], names=["token", "n"])

    # at most one row for each id of the vocabulary
    counted = held.select("ids").mapInArrow(tally, "token int, n long").groupBy("token").agg(F.sum("n").alias("n")).collect()
    count = np.zeros(vocabulary, np.int64)
    for r in counted:
        count[r["token"]] = r["n"]
    model = Frequencies(count)
    count_b = spark.sparkContext.broadcast(count)

    def pack(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = Frequencies(count_b.value)
        keys: list = []
        ids: list[bytes] = []
        size, first, of = 0, 0, None

        def segment() -> pa.RecordBatch:
            lengths = np.fromiter((len(x) // 2 for x in ids), np.int64, len(ids))
            data = encode_segment(np.frombuffer(b"".join(ids), "<u2"), lengths, m)
            return pa.RecordBatch.from_arrays([pa.array([of], pa.int32()), pa.array([first]), pa.array([size]), pa.array([keys], pa.list_(pa.int64())), pa.array([data], pa.binary())], names=SEGMENT_COLUMNS)

        for batch in batches:
            for s, k, x, at in zip(*(column(batch, c).to_pylist() for c in ("shard", "id", "ids", "inside"))):
                # a reader may get any run of a shard's rows, so a segment ends wherever the run does
                if ids and (s != of or at != first + size or size >= SEGMENT_TOKENS):
                    yield segment()
                    keys, ids, size = [], [], 0
                if not ids:
                    of, first = s, at
                keys.append(k)
                ids.append(x)
                size += len(x) // 2
        if ids:
            yield segment()

    out = shared_path(spark, "tokens")
    held.mapInArrow(pack, SEGMENT_SCHEMA).write.option("compression", "none").parquet(f"{out}/segments")
    spark.createDataFrame([(i, int(c)) for i, c in enumerate(count) if c], "token int, n long").coalesce(1).write.parquet(f"{out}/table")
    return Encoded(spark, out, model)


def decode(files: Encoded) -> DataFrame:
    """(id, start, n_tokens, ids_crc32), read from the files: start counts the ids of all documents before, the checksum is over u32 ids."""
    spark = files.spark
    shards = files.segments().groupBy("shard").agg(F.sum("tokens").alias("tokens")).orderBy("shard").collect()  # one row for each shard
    bases, total = {}, 0
    for r in shards:
        bases[r["shard"]] = total
        total += r["tokens"]
    counts = spark.sparkContext.broadcast({r["token"]: r["n"] for r in spark.read.schema("token int, n long").parquet(f"{files.path}/table").collect()})  # bounded by the vocabulary
    size = len(files.model.f)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = np.zeros(size, np.int64)
        for k, v in counts.value.items():
            count[k] = v
        m = Frequencies(count)
        for batch in batches:
            for shard, first, keys, data in zip(*(column(batch, c).to_pylist() for c in ("shard", "first", "keys", "data"))):
                ids, lengths = decode_segment(data, m)
                raw = ids.astype("<u4")
                ends = np.cumsum(lengths)
                crc = [zlib.crc32(raw[a:b]) for a, b in zip((ends - lengths).tolist(), ends.tolist())]
                start = bases[shard] + first + ends - lengths
                yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array(start), pa.array(lengths), pa.array(crc, pa.int64())], names=["id", "start", "n_tokens", "ids_crc32"])

    return files.segments().select("shard", "first", "keys", "data").mapInArrow(run, "id long, start long, n_tokens long, ids_crc32 long")
