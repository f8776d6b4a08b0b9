"""Substring deduplication by content-defined chunking.

A gear hash rolls over the UTF-8 bytes of a text; a chunk ends where some of its bits are zero, or before it exceeds the largest size. Which bits
are taken bounds how far back a cut looks, so the same passage is cut alike wherever it stands and insertions disturb no more than the chunk
around them. Chunks with one digest in several documents are repeats; neighbouring repeats form a run, and runs of enough words are passages.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import column, pieces

#: Bits of the rolling hash that must be zero: five of them (chunks of 32 bytes on average), none above bit 15, so a cut looks 16 bytes back.
MASK = 0b1111_1000_0000_0000
BACK = 16
LARGEST = 192
#: Chunks of fewer bytes are too common to tell which document came first.
TELLING = 24
#: A run of at least INSIDE words is reported too if it and the chunks beside it have over PASSAGE words: it may be the inside of a passage of that length.
INSIDE, PASSAGE = 8, 50


def gear_table(seed: int = 1) -> np.ndarray:
    return np.random.default_rng(seed).integers(0, 1 << 32, 256, dtype=np.uint32)


_GEAR = gear_table()


def rolling(data: np.ndarray) -> np.ndarray:
    """The gear hash after each byte, over the BACK bytes up to it: sum of gear[byte] << distance."""
    h = _GEAR[data]
    d = 1
    while d < BACK:
        nxt = h.copy()
        nxt[d:] += h[:-d] << np.uint32(d)
        h = nxt
        d *= 2
    return h


def cuts(data: np.ndarray, begin: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text, start, end) of the chunks of texts that stand at begin..end in data; characters aren't split."""
    if not len(data):
        return (np.zeros(0, np.int64),) * 3
    h = rolling(data)
    after = np.flatnonzero((h & np.uint32(MASK)) == 0) + 1
    # a cut belongs to one text, needs its BACK bytes to be that text's own, and stands before a character
    text = np.searchsorted(begin, after - 1, "right") - 1
    ok = (after - begin[text] >= BACK) & (after < end[text])
    after, text = after[ok], text[ok]
    whole = (data[after] & 0xC0) != 0x80
    after, text = after[whole], text[whole]
    full = np.flatnonzero(end > begin)
    at = np.concatenate([begin[full], after])
    own = np.concatenate([full, text])
    order = np.argsort(at, kind="stable")
    at, own = at[order], own[order]
    stop = np.append(at[1:], 0)
    last = np.append(own[1:] != own[:-1], True)
    stop[last] = end[own[last]]
    long = stop - at > LARGEST
    if long.any():
        extra_at, extra_own = [], []
        for a, b, o in zip(at[long].tolist(), stop[long].tolist(), own[long].tolist()):
            a += LARGEST
            while a < b:
                while a > 0 and data[a] & 0xC0 == 0x80:
                    a -= 1
                extra_at.append(a)
                extra_own.append(o)
                a += LARGEST
        at, own = np.concatenate([at, extra_at]).astype(np.int64), np.concatenate([own, extra_own]).astype(np.int64)
        order = np.argsort(at, kind="stable")
        at, own = at[order], own[order]
        stop = np.append(at[1:], 0)
        last = np.append(own[1:] != own[:-1], True)
        stop[last] = end[own[last]]
    return own, at, stop


_SPACE = np.zeros(256, bool)
_SPACE[[32, 9, 10, 11, 12, 13]] = True


def chunks(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(id, start, size, words, before, after, digest): the chunks of each text by place in bytes; words counts the words that begin in it, before and after
    those of the chunks beside it (255 at most). Null and empty texts have none."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        h = xxhash.xxh3_64_intdigest
        for batch, texts in pieces(batches):
            raw = b"".join(texts)
            data = np.frombuffer(raw, np.uint8)
            end = np.cumsum(np.fromiter(map(len, texts), np.int64, len(texts)))
            begin = np.append(0, end[:-1])
            own, a, b = cuts(data, begin, end)
            if not len(own):
                continue
            space = _SPACE[data]
            starts = ~space
            starts[1:] &= space[:-1]
            starts[begin[begin < len(data)]] = ~space[begin[begin < len(data)]]
            total = np.append(0, np.cumsum(starts))
            digest = np.fromiter([h(raw[x:y]) for x, y in zip(a.tolist(), b.tolist())], np.uint64, len(a)).view(np.int64)
            words = np.minimum(total[b] - total[a], 255).astype(np.int32)
            beside = np.append(0, np.where(own[1:] == own[:-1], words[:-1], 0)).astype(np.int32), np.append(np.where(own[1:] == own[:-1], words[1:], 0), 0).astype(np.int32)
            yield pa.RecordBatch.from_arrays([column(batch, "id").take(pa.array(own)), pa.array(a - begin[own]), pa.array((b - a).astype(np.int32)), *map(pa.array, (words, *beside)), pa.array(digest)], names=["id", "start", "size", "words", "before", "after", "digest"])

    kind = docs.schema[key].dataType.simpleString()
    return docs.select(F.col(key).alias("id"), F.col(text).cast("string").alias("text")).mapInArrow(run, f"id {kind}, start long, size int, words int, before int, after int, digest long")


def repeats(docs: DataFrame, least_words: int = 20, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(id, start, end, words, run_words, first_id, kept): the runs of chunks that other documents hold too, of `least_words` words or more, or of INSIDE
    words or more where the run and the chunks beside it, over which the ends of a shared passage lie, have over PASSAGE words.

    start and end are bytes of the text. A run is cut where the document that holds it first changes: kept says that it is this one, and
    first_id is the smallest id that holds the part's first long chunk. words counts the part's words and run_words the whole run's. Copies inside one document alone are no repeats. Rows that share an id count as one document; rows with a null id are
    left out, as their order isn't defined. A digest of 64 bits stands for a chunk: a run needs several in a row, so that chance agreement has no effect.
    """
    # place, size and words share one number, which keeps the two shuffles of all chunks narrow
    packed = F.expr("((((start * 256 + before) * 256 + after) * 256) + size) * 256 + words").alias("p")
    rows = chunks(docs, key, text).where("id is not null").select("id", packed, "digest")
    shared = rows.groupBy("digest").agg(F.min("id").alias("first_id"), F.max("id").alias("last_id")).where("first_id <> last_id").select("digest", "first_id")
    byte = lambda k: F.expr(f"shiftright(p, {8 * k}) & 255")
    found = rows.join(shared, "digest").select("id", "first_id", F.expr("shiftright(p, 32)").alias("start"), byte(3).alias("before"), byte(2).alias("after"), byte(1).alias("size"), byte(0).alias("words"))
    order = Window.partitionBy("id").orderBy("start")
    last_end = F.lag(F.col("start") + F.col("size")).over(order)
    found = found.withColumn("new", F.when(last_end == F.col("start"), 0).otherwise(1))
    found = found.withColumn("run", F.sum("new").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    inside = Window.partitionBy("id", "run").orderBy("start")
    # which document came first is read off the chunks that are long enough to say so; short ones go with those before them
    owns = F.when(F.col("size") >= TELLING, F.col("first_id") == F.col("id"))
    back, ahead = inside.rowsBetween(Window.unboundedPreceding, 0), inside.rowsBetween(0, Window.unboundedFollowing)
    found = found.withColumn("owns", owns).withColumn("kept", F.coalesce(F.last("owns", True).over(back), F.first("owns", True).over(ahead), F.col("first_id") == F.col("id")))
    whole = Window.partitionBy("id", "run")
    found = found.withColumn("all_words", F.sum("words").over(whole))
    # the words beside a run are those before its first chunk and after its last
    reach = F.col("all_words") + F.min_by("before", "start").over(whole) + F.max_by("after", "start").over(whole)
    found = found.withColumn("reach", reach).where((F.col("all_words") >= least_words) | (F.col("all_words") >= INSIDE) & (F.col("reach") > PASSAGE))
    found = found.withColumn("part", F.sum(F.when(F.col("kept") == F.lag("kept").over(inside), 0).otherwise(1)).over(back))
    return found.groupBy("id", "run", "part").agg(
        F.min("start").alias("start"), F.max(F.col("start") + F.col("size")).alias("end"), F.sum("words").alias("words"), F.first("all_words").alias("run_words"), F.coalesce(F.min_by("first_id", F.when(F.col("size") >= TELLING, F.col("start"))), F.min("first_id")).alias("first_id"), F.first("kept").alias("kept")
    ).drop("run", "part")


def removed(docs: DataFrame, found: DataFrame) -> DataFrame:
    """docs with every run that isn't kept cut out of `text`; columns as they are. Null texts stay null."""
    spans = found.where("not kept").groupBy("id").agg(F.sort_array(F.collect_list(F.struct("start", "end"))).alias("_spans"))
    joined = docs.join(spans.withColumnRenamed("id", "_id"), F.col("doc_id") == F.col("_id"), "left").drop("_id")
    names = docs.columns

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for t, spans in zip(column(batch, "text").to_pylist(), column(batch, "_spans").to_pylist()):
                if t is not None and spans:
                    raw, at, kept = t.encode(), 0, []
                    for s in spans:
                        kept.append(raw[at : s["start"]])
                        at = max(at, s["end"])
                    t = b"".join([*kept, raw[at:]]).decode("utf-8", "replace")
                out.append(t)
            kept = [pa.array(out, pa.string()) if n == "text" else column(batch, n) for n in names]
            yield pa.RecordBatch.from_arrays(kept, names=names)

    return joined.mapInArrow(run, docs.schema)
