"""Benchmark decontamination by q-gram filtering.

An item of m characters that lies in a text with at most e edits shares at least m + 1 - q - q e of its q-grams with it, all on diagonals no more than e
apart. Shared q-grams are counted in overlapping bands of diagonals, so that such a region lies whole in one band; bands that reach the bound are
verified by an alignment restricted to the band. Texts and items are compared by code points, with case folded and white space runs as one space.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import CHUNK_BYTES, column, pieces

Q = 8
#: Benchmark text held by each task at once; a larger benchmark is matched in blocks of this size.
BLOCK_BYTES = 8 << 20
#: Postings (a shared q-gram of a text and an item) that are counted at once: repetitive texts and items have as many as the product of their lengths.
POSTINGS = 1 << 18
_MIX = np.uint64(0x9E3779B97F4A7C15)
_STEP = [pow(0xD6E8FEB86659FD93, k, 1 << 64) for k in (1, 2, 4)]


def normal(text: bytes) -> str:
    return " ".join(text.decode("utf-8", "replace").casefold().split())


def points(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), "<u4")


def qgrams(data: np.ndarray) -> np.ndarray:
    """A hash of the Q = 8 code points from each position. Two q-grams with one hash may make a candidate more, which the alignment turns down."""
    if len(data) < Q:
        return np.zeros(0, np.uint64)
    out = data.astype(np.uint64) + np.uint64(1)
    for k, step in zip((1, 2, 4), _STEP):
        out = out[:-k] + out[k:] * np.uint64(step)
    return out


def budget(length: int, rate: float) -> int:
    """Edits allowed: rate * length, and few enough for the q-gram bound to be 1 or more."""
    return max(0, min(int(rate * length), (length - Q) // Q))


def banded(item: str, text: str, first: int, last: int, most: int) -> tuple[int, int, int] | None:
    """Fewest edits of `item` against a part of `text` whose path stays on the diagonals first..last (text place - item place).

    Returns (edits, start, end) with edits <= most (ties: the smallest end), or None.
    """
    a, b = points(item), points(text)
    m, n, width = len(a), len(b), last - first + 1
    far = np.int32(1 << 20)
    diagonals = np.arange(first, last + 1)
    cost = np.where((diagonals >= 0) & (diagonals <= n), 0, far).astype(np.int32)
    origin = diagonals.astype(np.int64)
    step = np.arange(width, dtype=np.int32)
    for i in range(1, m + 1):
        at = diagonals + i  # end in text
        ok = (at >= 0) & (at <= n)
        inside = (at >= 1) & (at <= n)
        differs = np.ones(width, np.int32)
        differs[inside] = (b[at[inside] - 1] != a[i - 1]).astype(np.int32)
        best, source = np.where(inside, cost + differs, far), origin
        up = np.append(cost[1:] + 1, far)  # a character of the item left out
        take = up < best
        best, source = np.where(take, up, best), np.where(take, np.append(origin[1:], -1), source)
        best = np.where(ok, best, far)
        # characters of the text put in: a running minimum along the row
        run = np.minimum.accumulate((best - step).astype(np.int64) * (1 << 20) + step)
        through = (run & ((1 << 20) - 1)).astype(np.int64)
        moved = best[through] + (step - through)
        take = ok & (moved < best)
        cost, origin = np.where(take, moved, best).astype(np.int32), np.where(take, source[through], source)
    k = int(np.argmin(cost))
    if cost[k] > most:
        return None
    return int(cost[k]), int(origin[k]), int(diagonals[k] + m)


class Index:
    """The q-grams of a block of items."""

    def __init__(self, items: list[tuple[int, bytes]], rate: float):
        self.items = [(i, normal(t)) for i, t in items]
        self.items = [(i, t) for i, t in self.items if t]
        self.edits = np.array([budget(len(t), rate) for _, t in self.items], np.int64)
        size = np.array([len(t) for _, t in self.items], np.int64)
        self.need = np.maximum(1, size + 1 - Q - Q * self.edits)
        grams, owner, place = [], [], []
        for k, (_, t) in enumerate(self.items):
            g = qgrams(points(t))
            grams.append(g)
            owner.append(np.full(len(g), k, np.int64))
            place.append(np.arange(len(g)))
        none = np.zeros(0, np.int64)
        g = np.concatenate([none.astype(np.uint64), *grams])
        order = np.argsort(g, kind="stable")
        self.owner, self.place = np.concatenate([none, *owner])[order], np.concatenate([none, *place])[order]
        self.gram, self.at, self.n = np.unique(g[order], return_index=True, return_counts=True)
        self.bits = max(16, min(26, int(np.ceil(np.log2(len(self.gram) + 1))) + 5))
        self.seen = np.zeros(1 << self.bits, bool)
        self.seen[(self.gram * _MIX) >> np.uint64(64 - self.bits)] = True
        self.short = [k for k, (_, t) in enumerate(self.items) if len(t) < Q]

    @staticmethod
    def _slices(times: np.ndarray) -> Iterator[tuple[int, int]]:
        """Runs of positions with about POSTINGS postings."""
        total, x = np.cumsum(times), 0
        while x < len(times):
            y = max(x + 1, int(np.searchsorted(total, (total[x - 1] if x else 0) + POSTINGS, "right")))
            yield x, y
            x = y

    def search(self, texts: list[bytes]) -> list[tuple[int, int, int, int, int]]:
        """(text, item id, start, end, edits): for each text and item the place with the fewest edits, the first of equals."""
        out = []
        own = [normal(t) for t in texts]
        joined = points(("\0" * Q).join(own) + "\0" * Q)
        size = np.fromiter(map(len, own), np.int64, len(own))
        begin = np.cumsum(size + Q) - (size + Q)
        if len(self.gram):
            g = qgrams(joined)
            may = np.flatnonzero(self.seen[(g * _MIX) >> np.uint64(64 - self.bits)])
            k = np.minimum(np.searchsorted(self.gram, g[may]), len(self.gram) - 1)
            hit = self.gram[k] == g[may]
            may, k = may[hit], k[hit]
            reach = np.int64(1) << 32
            kept: list[tuple[np.ndarray, np.ndarray]] = []
            for x, y in self._slices(self.n[k]):
                own_k, times = k[x:y], self.n[k[x:y]]
                pos = np.repeat(may[x:y], times)
                post = np.repeat(self.at[own_k], times) + np.arange(len(pos)) - np.repeat(np.cumsum(times) - times, times)
                item, doc = self.owner[post], np.searchsorted(begin, pos, "right") - 1
                low = np.floor_divide(pos - begin[doc] - self.place[post], self.edits[item] + 1)
                pair = (doc * len(self.items) + item) * reach + low + (reach >> 1)
                kept.append(np.unique(np.concatenate([pair, pair - 1]), return_counts=True))
            keys = np.concatenate([np.zeros(0, np.int64), *(x for x, _ in kept)])
            key, at = np.unique(keys, return_inverse=True)
            count = np.bincount(at, np.concatenate([np.zeros(0, np.int64), *(n for _, n in kept)]), len(key)).astype(np.int64)
            pair, band = key // reach, key % reach - (reach >> 1)
            enough = count >= self.need[pair % len(self.items)]
            best: dict[int, tuple[int, int, int]] = {}
            for p, b in zip(pair[enough].tolist(), band[enough].tolist()):
                d, x = divmod(p, len(self.items))
                if p in best and best[p][0] == 0:
                    continue
                e, t, body = int(self.edits[x]), self.items[x][1], own[d]
                first, last = b * (e + 1) - e, (b + 2) * (e + 1) - 1 + e
                lo, hi = max(0, first), min(len(body), last + len(t))
                at = body.find(t, lo, hi)
                got = (0, at, at + len(t)) if at >= 0 else None
                if got is None and e:
                    if (y := banded(t, body[lo:hi], first - lo, last - lo, e)) is not None:
                        got = (y[0], y[1] + lo, y[2] + lo)
                if got is not None and (p not in best or got < best[p]):
                    best[p] = got
            out += [(p // len(self.items), self.items[p % len(self.items)][0], s, e, n) for p, (n, s, e) in best.items()]
        for x in self.short:
            i, t = self.items[x]
            out += [(d, i, at, at + len(t), 0) for d, body in enumerate(own) if (at := body.find(t)) >= 0]
        return out


def matches(docs: DataFrame, benchmark: DataFrame, rate: float = 0.06, key: str = "doc_id", text: str = "text", block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """(id, item_id, start, end, edits): documents that hold a benchmark item with at most rate * length edits; places in the normalized text, in characters.

    Null or empty texts and items match nothing. Items of under Q characters must occur as they are. Repeated rows each match. A benchmark larger than
    `block_bytes` is matched block by block, each block against all documents.
    """
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).where("text is not null and item_id is not null").dropDuplicates()
    total = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    blocks = max(1, -(-int(total) // block_bytes))
    kind = docs.schema[key].dataType.simpleString()
    slim = docs.select(F.col(key).alias("id"), F.col(text).cast("string").alias("text"))
    out = None
    for b in range(blocks):
        held = items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == b).orderBy("item_id", "text").collect()  # about block_bytes
        index = docs.sparkSession.sparkContext.broadcast([(r["item_id"], r["text"].encode()) for r in held])

        def run(batches: Iterable[pa.RecordBatch], index=index) -> Iterator[pa.RecordBatch]:
            mine = Index(index.value, rate)
            for batch, texts in pieces(batches, CHUNK_BYTES // 2):
                found = sorted(mine.search(texts))
                if found:
                    d, i, s, e, n = zip(*found)
                    yield pa.RecordBatch.from_arrays([column(batch, "id").take(pa.array(d)), pa.array(i, pa.int64()), pa.array(s, pa.int64()), pa.array(e, pa.int64()), pa.array(n, pa.int32())], names=["id", "item_id", "start", "end", "edits"])

        part = slim.mapInArrow(run, f"id {kind}, item_id long, start long, end long, edits int")
        out = part if out is None else out.unionByName(part)
    return out


def clean(docs: DataFrame, benchmark: DataFrame, rate: float = 0.06) -> DataFrame:
    """The rows of docs that hold no benchmark item, all columns as they are."""
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).where("text is not null and item_id is not null").dropDuplicates()
    total = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    blocks = max(1, -(-int(total) // BLOCK_BYTES))
    for b in range(blocks):
        held = items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == b).orderBy("item_id", "text").collect()
        index = docs.sparkSession.sparkContext.broadcast([(r["item_id"], r["text"].encode()) for r in held])

        def run(batches: Iterable[pa.RecordBatch], index=index) -> Iterator[pa.RecordBatch]:
            mine = Index(index.value, rate)
            for batch, texts in pieces(batches, CHUNK_BYTES // 2):
                leaks = {d for d, *_ in mine.search(texts)}
                yield batch.filter(pa.array([i not in leaks for i in range(batch.num_rows)]))

        docs = docs.mapInArrow(run, docs.schema)
    return docs
