"""Near-duplicate removal: SimHash trie join first, exact prefix join for the rest.

Two texts count as near copies if the sets of their five-word shingles have a Jaccard similarity of 0.8 or more. Candidates come from several SimHash
fingerprints of a text's distinct words, which near copies share within a few bits far more often than fingerprints of shingles. Equal word sequences are
joined first, by digest, and only one of them goes on.

What the fingerprints miss, or lose because only a spanning forest of their links is verified, an exact join finds: in any one order of all shingles,
similar sets share one of the first n - ceil(0.8 n) + 1 of their n shingles. Texts of one group needn't meet again, so only pairs of different groups
are candidates, and large groups cost no squares. Shingles that many texts hold stand last in the order, which doesn't change what is found.

Every candidate is verified on the shingles themselves, made again from the texts; but first its parity bitmaps are compared. Each shingle flips one bit, so
two bitmaps differ in no more bits than the sets have shingles apart, and most false candidates go without their texts being touched.
"""

from __future__ import annotations

import math
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import column, maybe_in, pieces, scratch, written
from .simhash import components, links, majority, shingle_hashes

SEEDS = 4
#: One text of SAMPLE tells which shingles are common: those that COMMON of its texts hold; at most MOST_COMMON are put last. This sets cost, not results.
SAMPLE, COMMON, MOST_COMMON = 64, 2, 200_000
#: Bits of a bitmap: the power of two at or above the number of shingles, within these.
LEAST_BITS, MOST_BITS = 64, 1 << 20
_MIX = np.random.default_rng(7).integers(1, 1 << 63, (SEEDS, 2), dtype=np.uint64) | np.uint64(1)


def word_prints(text: bytes) -> list[int]:
    """SEEDS fingerprints of the distinct words; no words: zero."""
    h = np.array([xxhash.xxh64_intdigest(w) for w in set(text.lower().split())], np.uint64)
    out = []
    for a, b in _MIX:
        x = (h ^ a) * b
        x ^= x >> np.uint64(29)
        out.append(majority(x * (a | np.uint64(1))))
    return out


def shingles(text: bytes, words: int) -> np.ndarray:
    """The distinct shingles, as 32-bit hashes in order."""
    return np.unique(shingle_hashes(text, words).astype(np.uint32))


def bitmap(s: np.ndarray) -> bytes:
    """Parity of the shingles by the low bits of their hash."""
    size = min(MOST_BITS, max(LEAST_BITS, 1 << max(0, len(s) - 1).bit_length()))
    return np.packbits(np.bincount(s & np.uint32(size - 1), minlength=size) & 1, bitorder="little").tobytes()


def apart(x: bytes, y: bytes) -> int:
    """A lower bound of the number of shingles that only one of two sets holds: the bits in which their bitmaps differ, the longer one folded."""
    a, b = sorted((np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)), key=len)
    return int(np.bitwise_count(np.bitwise_xor.reduce(b.reshape(-1, len(a))) ^ a).sum())


def _texts(docs: DataFrame) -> DataFrame:
    return docs.where("doc_id is not null").select(F.col("doc_id").cast("long").alias("id"), F.col("text").cast("string").alias("text"))


def shingle_sets(docs: DataFrame, words: int) -> DataFrame:
    """(id, s array<int>): the distinct shingles of each text."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, texts in pieces(batches):
            yield pa.RecordBatch.from_arrays([column(batch, "id"), lists([shingles(t, words) for t in texts])], names=["id", "s"])

    return _texts(docs).mapInArrow(run, "id long, s array<int>")


def common_shingles(docs: DataFrame, words: int) -> np.ndarray:
    """Shingles that several texts of a sample hold, in order; at most MOST_COMMON come to the driver."""
    some = _texts(docs).where(f"pmod(xxhash64(text), {SAMPLE}) = 0").dropDuplicates(["text"]).withColumnRenamed("id", "doc_id")
    held = shingle_sets(some, words).select(F.explode("s").alias("tok")).groupBy("tok").count().where(F.col("count") >= COMMON)
    return np.sort(np.array([r["tok"] for r in held.orderBy(F.desc("count"), "tok").limit(MOST_COMMON).collect()], np.int32).view(np.uint32))


def sketches(docs: DataFrame, words: int, least: float, common: np.ndarray) -> DataFrame:
    """(id, same, f0.. long, n, p array<int>, bits): of each text a digest of its word sequence, the fingerprints, the number of its shingles, the first of
    them in an order that puts `common` last, and the bitmap."""
    held = docs.sparkSession.sparkContext.broadcast(common)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last_ones = held.value
        for batch, texts in pieces(batches):
            prints = np.array([word_prints(t) for t in texts], np.uint64).reshape(-1, SEEDS).view(np.int64)
            same = [xxhash.xxh3_128_digest(b" ".join(t.lower().split())) for t in texts]
            sizes, first, bits = [], [], []
            for t in texts:
                s = shingles(t, words)
                n = len(s)
                at = np.minimum(np.searchsorted(last_ones, s), max(0, len(last_ones) - 1))
                last = last_ones[at] == s if len(last_ones) else np.zeros(n, bool)
                sizes.append(n)
                first.append(np.concatenate([s[~last], s[last]])[: n - math.ceil(least * n - 1e-9) + 1])
                bits.append(bitmap(s))
            yield pa.RecordBatch.from_arrays(
                [column(batch, "id"), pa.array(same, pa.binary()), *(pa.array(prints[:, r]) for r in range(SEEDS)), pa.array(sizes, pa.int32()), lists(first), pa.array(bits, pa.binary())],
                names=["id", "same", *(f"f{r}" for r in range(SEEDS)), "n", "p", "bits"],
            )

    return _texts(docs).mapInArrow(run, "id long, same binary, " + ", ".join(f"f{r} long" for r in range(SEEDS)) + ", n int, p array<int>, bits binary")


def lists(sets: list[np.ndarray]) -> pa.Array:
    sizes = np.append(0, np.cumsum([len(s) for s in sets])).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(sizes), pa.array(np.concatenate(sets).view(np.int32)))


def unsigned(value: pa.Scalar) -> np.ndarray:
    return value.values.to_numpy().view(np.uint32)


def hopeful(edges: DataFrame, own: DataFrame, least: float) -> DataFrame:
    """The edges (a, b) that sizes and bitmaps of their texts don't rule out."""
    of = lambda k: own.select(F.col("id").alias(k), F.col("n").alias(f"n{k}"), F.col("bits").alias(f"bits{k}"))
    ends = edges.select("a").union(edges.select("b")).distinct()
    few = written(maybe_in(own.select("id", "n", "bits"), "id", ends).where("_maybe").drop("_maybe"), "bitmaps")
    own = few
    both = edges.join(of("a"), "a").join(of("b"), "b").where(_sizes("na", "nb", least))

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            most = [(x + y) * (1 - least) / (1 + least) + 1e-6 for x, y in zip(column(batch, "na").to_pylist(), column(batch, "nb").to_pylist())]
            keep = [apart(x, y) <= m for x, y, m in zip(column(batch, "bitsa").to_pylist(), column(batch, "bitsb").to_pylist(), most)]
            yield pa.RecordBatch.from_arrays([column(batch, "a"), column(batch, "b")], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return written(both.mapInArrow(run, "a long, b long").distinct(), "hopeful")


def verified(edges: DataFrame, own: DataFrame, docs: DataFrame, words: int, least: float) -> DataFrame:
    """The edges (a, b) whose texts' shingle sets have a similarity of `least` or more; of an id with several texts, any of them."""
    edges = hopeful(edges, own, least)
    ends = edges.select(F.col("a").alias("_end")).union(edges.select("b")).distinct()
    few = maybe_in(docs.select("doc_id", "text"), "doc_id", ends).where("_maybe").drop("_maybe").join(ends, F.col("doc_id") == F.col("_end"), "left_semi")
    sets = written(shingle_sets(few, words), "shingles")
    both = edges.join(sets.select(F.col("id").alias("a"), F.col("s").alias("sa")), "a").join(sets.select(F.col("id").alias("b"), F.col("s").alias("sb")), "b")

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for x, y in zip(column(batch, "sa"), column(batch, "sb")):
                x, y = unsigned(x), unsigned(y)
                shared = len(np.intersect1d(x, y, assume_unique=True))
                keep.append(shared >= least * (len(x) + len(y) - shared))
            yield pa.RecordBatch.from_arrays([column(batch, "a"), column(batch, "b")], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return written(both.mapInArrow(run, "a long, b long").distinct(), "similar")


def _sizes(a: str, b: str, least: float):
    """Whether sets of these sizes can be similar."""
    return (F.col(a) >= least * F.col(b) - 1e-6) & (F.col(b) >= least * F.col(a) - 1e-6)


def named(rows: DataFrame, texts: DataFrame, label: DataFrame) -> DataFrame:
    """rows (id, same, ...) without copies, which `same` tells, and with the name `comp` of their group. Rows that are neither copies nor linked aren't shuffled."""
    member = texts.join(label, F.col("rep") == F.col("node"), "left").select(F.col("same").alias("_same"), F.col("rep").alias("_rep"), F.coalesce("label", "rep").alias("_comp"))
    moved = written(rows.select("id", F.col("same").alias("_same")).join(member, "_same").where("id <> _comp or id <> _rep").select(F.col("id").alias("_id"), "_same", "_rep", "_comp"), "moved")
    marked = maybe_in(rows, "id", moved.select("_id"))
    sure, rest = marked.where("not _maybe").drop("_maybe").withColumn("comp", F.col("id")), marked.where("_maybe").drop("_maybe")
    rest = rest.join(moved, (F.col("id") == F.col("_id")) & (F.col("same") == F.col("_same")), "left").where("_rep is null or _rep = id")
    return sure.unionByName(rest.withColumn("comp", F.coalesce("_comp", "id")).drop("_id", "_same", "_rep", "_comp"))


def shared(rows: DataFrame) -> DataFrame:
    """The rows (id, n, pos, tok, comp) whose shingle another group holds too, with `first`: the least (comp, id, n) of those that hold it."""
    multi = rows.groupBy("tok").agg(F.min(F.struct("comp", "id", "n")).alias("first"), F.max("comp").alias("_last")).where("first.comp <> _last").drop("_last")
    return rows.join(written(multi, "multi"), "tok")


def rest(own: DataFrame, texts: DataFrame, edges: DataFrame, docs: DataFrame, words: int, least: float) -> DataFrame:
    """All edges (a, b) between similar texts that the verified edges don't connect yet, or others that connect the same texts.

    First each text meets one holder of each of its first shingles, which makes most groups whole; then all pairs of different groups meet.
    """
    rows = named(own.select("id", "same", "n", "p"), texts, components(edges))
    rows = rows.select("id", "n", "comp", F.posexplode("p").alias("pos", "tok"))
    # most shingles stand in one text only: their number is all that is shuffled of them
    often = written(rows.groupBy("tok").count().where("count > 1").select("tok"), "often")
    rows = maybe_in(rows, "tok", often).where("_maybe").drop("_maybe").join(often, "tok", "left_semi")
    rows = written(shared(written(rows, "held")), "shared")
    met = rows.where(_sizes("n", "first.n", least)).where("comp <> first.comp").select(F.least("id", "first.id").alias("a"), F.greatest("id", "first.id").alias("b")).distinct()
    more = verified(written(met, "met"), own, docs, words, least)
    label = components(edges.unionByName(more)).withColumnsRenamed({"node": "_node", "label": "_label"})
    again = rows.select("id", "n", "pos", "tok").join(label, F.col("id") == F.col("_node"), "left").withColumn("comp", F.coalesce("_label", "id")).drop("_node", "_label")
    rows = written(shared(again).drop("first"), "shared")
    x, y = (rows.select("tok", *(F.col(c).alias(f"{c}_{k}") for c in ("id", "n", "pos", "comp"))) for k in "xy")
    # what two sets can have in common from this shingle on
    most = F.least(F.col("n_x") - F.col("pos_x"), F.col("n_y") - F.col("pos_y"))
    pairs = x.join(y, "tok").where("comp_x < comp_y").where(_sizes("n_x", "n_y", least)).where(most >= least / (1 + least) * (F.col("n_x") + F.col("n_y")) - 1e-6)
    pairs = pairs.select(F.least("id_x", "id_y").alias("a"), F.greatest("id_x", "id_y").alias("b")).distinct()
    return more.unionByName(verified(written(pairs, "pairs"), own, docs, words, least))


def copy_groups(docs: DataFrame, words: int = 5, least: float = 0.8, max_bits: int = 3) -> DataFrame:
    """(id, group): each distinct id with the smallest id of its group of near copies. Null ids are left out; an id of several rows goes by all its texts."""
    own = written(sketches(docs, words, least, common_shingles(docs, words)), "sketches", compression="zstd")
    texts = own.groupBy("same").agg(F.min("id").alias("rep"), *[F.min(f"f{r}").alias(f"f{r}") for r in range(SEEDS)])
    texts = written(texts, "texts")
    each = F.posexplode(F.array(*[f"f{r}" for r in range(SEEDS)])).alias("s", "fp")
    by = texts.select("rep", each)
    first = written(by.groupBy("s", "fp").agg(F.min("rep").alias("first")), "prints")
    star = by.join(first, ["s", "fp"]).where("rep <> first").select(F.col("first").alias("a"), F.col("rep").alias("b"))
    near = links(first.select("s", "fp"), max_bits)
    name = lambda c: first.select("s", F.col("fp").alias(c), F.col("first").alias(f"{c}_id"))
    near = near.join(name("a"), ["s", "a"]).join(name("b"), ["s", "b"]).select(F.least("a_id", "b_id").alias("a"), F.greatest("a_id", "b_id").alias("b"))
    edges = written(star.unionByName(near).where("a <> b").distinct(), "edges")
    good = verified(edges, own, docs, words, least)
    label = components(good.unionByName(rest(own, texts, good, docs, words, least)))
    group = own.join(texts.select("same", "rep"), "same").select("id", "rep").join(label, F.col("rep") == F.col("node"), "left")
    return group.groupBy("id").agg(F.min(F.coalesce("label", "rep")).alias("group"))


def deduplicated(docs: DataFrame, **options) -> DataFrame:
    """docs with one document of each group of near copies: the one with the smallest id; of rows that repeat it, one.

    Texts without words are copies of each other. Rows with a null id can't be named and stay. Columns are as they are.
    """
    with scratch(docs.sparkSession):
        found = written(copy_groups(docs, **options), "copies", keep=True)
    gone = found.where(F.col("id") != F.col("group")).select(F.col("id").alias("_id"))
    ids = docs.where("doc_id is not null").groupBy("doc_id").count().where("count > 1")
    repeated = ids.select(F.col("doc_id").alias("_id"))
    # most rows are neither copies nor repeated, which a small bitmap tells; only the others are shuffled
    marked = maybe_in(docs, "doc_id", gone.unionByName(repeated))
    sure, rest = marked.where("not _maybe or doc_id is null").drop("_maybe"), marked.where("_maybe and doc_id is not null").drop("_maybe")
    rest = rest.join(gone, F.col("doc_id") == F.col("_id"), "left_anti").dropDuplicates(["doc_id"])
    return sure.unionByName(rest)
