"""SimHash near-duplicate detection with a binary-trie self-join.

Fingerprints: a 64-bit majority vote over the XXH64 of word shingles. Links: fingerprints that differ in at most
`max_bits` bits. The join walks a binary trie against itself: pairs of nodes go down together, differing bits add up,
and a pair is dropped once it exceeds the budget. Since `max_bits` errors can't touch all of `max_bits + 1` blocks of the
fingerprint, the trie is built once for each block with that block in front, where the budget is zero; so only
fingerprints that share the block meet, and the work is dealt out by (block, value). Crowded values are dealt out once more by
the blocks of the remaining bits. Each task returns a spanning forest of the links it finds, never all pairs.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import column, maybe_in, pieces, written

#: A block value with more fingerprints than this is split by the blocks of its remaining bits.
CROWDED = 100_000


def shingle_hashes(text: bytes, words: int) -> np.ndarray:
    """XXH64 (seed 42) of each run of `words` words, repeats included; shorter texts give their whole word sequence."""
    parts = text.lower().split()
    if not parts:
        return np.zeros(0, np.uint64)
    joined, h = b" ".join(parts), xxhash.xxh64_intdigest
    n = len(parts) - words + 1
    if n <= 1:
        return np.array([h(joined, 42)], np.uint64)
    size = np.fromiter(map(len, parts), np.int64, len(parts))
    end = np.cumsum(size + 1) - 1
    start = end - size
    return np.fromiter([h(joined[a:b], 42) for a, b in zip(start[:n].tolist(), end[words - 1 :].tolist())], np.uint64, n)


def majority(hashes: np.ndarray) -> int:
    """The bits set in over half the hashes; no hashes: zero."""
    n = len(hashes)
    if not n:
        return 0
    count = np.zeros(64, np.int64)
    for at in range(0, n, 16384):
        part = hashes[at : at + 16384]
        count += np.unpackbits(part.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * count > n, bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, words: int = 3, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, fp long) for each row; null and empty texts have fingerprint zero. Other columns are ignored."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, texts in pieces(batches):
            fp = np.array([majority(shingle_hashes(t, words)) for t in texts], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([column(batch, "id"), pa.array(fp)], names=["id", "fp"])

    kind = docs.schema[key].dataType.simpleString()
    return docs.select(F.col(key).alias("id"), F.col(text).cast("string").alias("text")).mapInArrow(run, f"id {kind}, fp long")


class Forest:
    """Union-find over 0..n-1 that takes links in bulk and keeps those that joined two trees."""

    def __init__(self, n: int):
        self.root, self.a, self.b = np.arange(n), [], []

    def find(self, x: np.ndarray) -> np.ndarray:
        r = self.root[x]
        while True:
            up = self.root[r]
            if np.array_equal(up, r):
                return r
            r = up

    def link(self, a: np.ndarray, b: np.ndarray) -> None:
        while len(a):
            ra, rb = self.find(a), self.find(b)
            apart = ra != rb
            a, b, ra, rb = a[apart], b[apart], ra[apart], rb[apart]
            if not len(a):
                return
            high, low = np.maximum(ra, rb), np.minimum(ra, rb)
            high, first = np.unique(high, return_index=True)
            self.root[high] = low[first]
            self.a.append(a[first])
            self.b.append(b[first])
            self.root = self.root[self.root]

    def links(self) -> tuple[np.ndarray, np.ndarray]:
        none = np.zeros(0, np.int64)
        return np.concatenate([none, *self.a]).astype(np.int64), np.concatenate([none, *self.b]).astype(np.int64)


def trie_links(values: np.ndarray, starts: np.ndarray, top: int, max_bits: int, leaf: int = 32, at_once: int = 1 << 18) -> tuple[np.ndarray, np.ndarray]:
    """Spanning forest (index pairs) of the links inside each group of sorted distinct uint64 values.

    starts: where each group begins; all values of a group agree on the `top` highest bits.
    """
    n = len(values)
    forest = Forest(n)
    ends = np.append(starts[1:], n)
    ones: dict[int, np.ndarray] = {}

    def split(lo: np.ndarray, hi: np.ndarray, depth: int) -> np.ndarray:
        if depth not in ones:
            bit = (values >> np.uint64(63 - depth)) & np.uint64(1)
            ones[depth] = np.concatenate([[0], np.cumsum(bit.astype(np.int64))])
        c = ones[depth]
        return hi - (c[hi] - c[lo])

    def compare(alo: np.ndarray, ahi: np.ndarray, blo: np.ndarray, bhi: np.ndarray) -> None:
        na, nb = ahi - alo, bhi - blo
        size = na * nb
        pair = np.repeat(np.arange(len(size)), size)
        k = np.arange(len(pair)) - np.repeat(np.cumsum(size) - size, size)
        i, j = alo[pair] + k // nb[pair], blo[pair] + k % nb[pair]
        near = (i < j) & (np.bitwise_count(values[i] ^ values[j]) <= max_bits)
        forest.link(i[near], j[near])

    many = ends - starts > 1
    stack = [(top, starts[many], ends[many], starts[many], ends[many], np.zeros(int(many.sum()), np.int8))]
    while stack:
        depth, alo, ahi, blo, bhi, diff = stack.pop()
        if len(alo) > at_once:
            half = len(alo) // 2
            stack += [(depth, *(x[:half] for x in (alo, ahi, blo, bhi, diff))), (depth, *(x[half:] for x in (alo, ahi, blo, bhi, diff)))]
            continue
        small = (ahi - alo) * (bhi - blo) <= leaf
        if depth == 64:
            small[:] = True
        if small.any():
            compare(alo[small], ahi[small], blo[small], bhi[small])
            alo, ahi, blo, bhi, diff = (x[~small] for x in (alo, ahi, blo, bhi, diff))
        if not len(alo):
            continue
        am, bm = split(alo, ahi, depth), split(blo, bhi, depth)
        same = alo == blo  # a node against itself: its two halves meet once
        apart = ~same & (diff < max_bits)
        cross = diff < max_bits
        parts = [
            (alo, am, blo, bm, diff),
            (am, ahi, bm, bhi, diff),
            tuple(x[cross] for x in (alo, am, bm, bhi, diff + 1)),
            tuple(x[apart] for x in (am, ahi, blo, bm, diff + 1)),
        ]
        alo, ahi, blo, bhi, diff = (np.concatenate(x) for x in zip(*parts))
        live = (ahi > alo) & (bhi > blo) & ~((alo == blo) & (ahi - alo == 1))
        stack.append((depth + 1, *(x[live] for x in (alo, ahi, blo, bhi, diff.astype(np.int8)))))
    return forest.links()


def _blocks(bits: int, n: int) -> list[tuple[int, int]]:
    """Cut `bits` bits into n blocks of nearly equal width: (first bit from the top, width)."""
    cut = [bits * i // n for i in range(n + 1)]
    return [(a, b - a) for a, b in zip(cut, cut[1:])]


def _rotate(col, by: int, fixed: int = 0):
    """Rotate the lowest 64 - fixed bits of a long to the left, keeping the `fixed` highest."""
    if not by:
        return col
    width = 64 - fixed
    mask = (1 << width) - 1
    low = col.bitwiseAND(F.lit(mask if mask < 1 << 63 else -1).cast("long"))
    turned = F.shiftleft(low, by).bitwiseOR(F.shiftrightunsigned(low, width - by)).bitwiseAND(F.lit(mask if mask < 1 << 63 else -1).cast("long"))
    if not fixed:
        return turned
    return turned.bitwiseOR(col.bitwiseAND(F.lit(-1 << width).cast("long")))


def links(fps: DataFrame, max_bits: int = 3, crowded: int = CROWDED) -> DataFrame:
    """(s, a, b): links between distinct fingerprints of one set, at least a spanning forest of every connected part.

    fps: distinct (s int, fp long); s tells sets of fingerprints apart, which are joined in one go. Every pair returned differs in `max_bits` bits or fewer.
    """
    views = _blocks(64, max_bits + 1)

    def viewed(df: DataFrame, level: str, fixed: int, blocks: list[tuple[int, int]]) -> DataFrame:
        each = [F.struct(F.lit(i).alias("v"), _rotate(F.col("r"), first, fixed).alias("r"), F.lit(fixed + w).alias("top")) for i, (first, w) in enumerate(blocks)]
        keep = [c for c in df.columns if c not in ("r", "top")]
        return df.select(*keep, F.explode(F.array(*each)).alias("e")).select(*keep, F.col("e.v").alias(level), F.col("e.r").alias("r"), F.col("e.top").alias("top"))

    first = viewed(fps.select("s", "fp", F.col("fp").alias("r")), "v1", 0, views)
    first = first.withColumn("k1", F.expr("shiftrightunsigned(r, 64 - top)"))
    sizes = first.groupBy("s", "v1", "k1").count().where(F.col("count") > crowded).select("s", "v1", "k1", F.lit(True).alias("hot"))
    marked = first.join(sizes, ["s", "v1", "k1"], "left")
    cols = ["s", "fp", "r", "top", "v1", "v2"]
    dealt = marked.where("hot is null").withColumn("v2", F.lit(-1)).select(*cols)
    for width in sorted({w for _, w in views}):
        hot = marked.where(F.col("hot") & (F.col("top") == width)).select("s", "fp", "r", "top", "v1")
        dealt = dealt.unionByName(viewed(hot, "v2", width, _blocks(64 - width, max_bits + 1)).select(*cols))
    dealt = dealt.withColumn("k", F.expr("shiftrightunsigned(r, 64 - top)"))

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, ...]] = []
        rows = 0

        def work(cols: tuple[np.ndarray, ...]) -> Iterator[pa.RecordBatch]:
            fp, r, top, s, v1, v2, k = cols
            new = np.ones(len(r), bool)
            new[1:] = np.logical_or.reduce([x[1:] != x[:-1] for x in (s, v1, v2, k)])
            for t in np.unique(top):
                # groups with the same number of fixed bits walk together
                mine = top == t
                a, b = trie_links(r[mine].view(np.uint64), np.flatnonzero(new[mine]), int(t), max_bits)
                own, sets = fp[mine], s[mine]
                if len(a):
                    yield pa.RecordBatch.from_arrays([pa.array(sets[a]), pa.array(own[a]), pa.array(own[b])], names=["s", "a", "b"])

        for batch in batches:
            if not batch.num_rows:
                continue
            held.append(tuple(column(batch, c).to_numpy(zero_copy_only=False) for c in ("fp", "r", "top", "s", "v1", "v2", "k")))
            rows += batch.num_rows
            if rows >= 200_000:
                cols = tuple(np.concatenate(x) for x in zip(*held))
                last = np.logical_and.reduce([x == x[-1] for x in cols[3:]])
                cut = int(np.flatnonzero(~last)[-1]) + 1 if (~last).any() else 0
                if cut:
                    yield from work(tuple(x[:cut] for x in cols))
                held = [tuple(x[cut:] for x in cols)]
                rows = len(held[0][0])
        if rows:
            yield from work(tuple(np.concatenate(x) for x in zip(*held)))

    # unsigned order inside a group: the sign bit is flipped for sorting
    order = ("s", "v1", "v2", "k")
    out = dealt.repartition(*order).sortWithinPartitions(*order, F.expr("r ^ shiftleft(1L, 63)")).select("fp", "r", *(F.col(c).cast("int") for c in ("top", "s", "v1", "v2")), "k")
    return out.mapInArrow(run, "s int, a long, b long")


def components(edges: DataFrame, name: str = "cc") -> DataFrame:
    """(node, label): each node of the edges (a, b) with the smallest node it can reach.

    Alternating large-star and small-star steps; each step writes its edges to the shared folder. The loop ends when a step changes nothing.
    """
    now = written(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), name)
    while True:
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        small_low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(small_low, "u").select("u", "v", "m")
        after = small.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(small_low.select("u", F.col("m").alias("v"))).where("u <> v").distinct()
        after = written(after, name)
        # compare by content: the same stars twice in a row
        sums = [d.agg(F.count("*"), F.expr("sum(cast(xxhash64(u, v) as decimal(20,0)))")).first() for d in (now, after)]
        if sums[0] == sums[1]:
            break
        now = after
    return after.select(F.col("u").alias("node"), F.col("v").alias("label")).unionByName(after.select(F.col("v").alias("node"), F.col("v").alias("label")).distinct())


def groups(docs: DataFrame, words: int = 3, max_bits: int = 3, key: str = "doc_id", text: str = "text", crowded: int = CROWDED) -> DataFrame:
    """(id, fp, component_id) for each row: component_id is the smallest id that links reach, own id included.

    Empty and null texts share fingerprint zero and link like any other. Rows that repeat an id keep their rows. Null ids stay,
    and are never a component's name unless all its ids are null.
    """
    own = written(fingerprints(docs, words, key, text), "simhash")
    least = written(own.groupBy("fp").agg(F.min("id").alias("least"), F.count("*").alias("n")), "prints")
    label = components(links(least.select(F.lit(0).alias("s"), "fp"), max_bits, crowded).select("a", "b"))
    # only fingerprints that are linked, or that several rows have, name anything else than the row's own id
    member = least.join(label.withColumnRenamed("node", "fp"), "fp").select("fp", "least", "label")
    first = member.groupBy("label").agg(F.min("least").alias("component_id"))
    alone = least.where("n > 1").join(label.select(F.col("node").alias("fp")), "fp", "left_anti").select("fp", F.col("least").alias("component_id"))
    linked = written(member.join(first, "label").select("fp", "component_id").unionByName(alone), "linked")
    marked = maybe_in(own, "fp", linked.select("fp"))
    sure, rest = marked.where("not _maybe").select("id", "fp", F.col("id").alias("component_id")), marked.where("_maybe").select("id", "fp")
    found = rest.join(linked.withColumnRenamed("fp", "_fp"), F.col("fp") == F.col("_fp"), "left")
    return sure.unionByName(found.select("id", "fp", F.when(F.col("_fp").isNull(), F.col("id")).otherwise(F.col("component_id")).alias("component_id")))
