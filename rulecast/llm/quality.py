"""Quality by nearest-neighbour voting in a latent-semantic space.

Terms are what a text looks like rather than what it says: trigrams of character classes, and words or lines that repeat their predecessor. Term
shares are damped, weighted by inverse document frequency and projected on the leading singular directions of a labelled sample. Every document is compared with
every labelled vector (exact cosines, in blocks); its nearest labels vote, weighted by similarity and by how many rows each sampled row stands for.
"""

from __future__ import annotations

import operator
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import column, crc_mod, pieces

#: Character classes: lower, upper, digit, space, line end, bytes of other alphabets, signs in common use one by one, other signs, control.
_CLASS = np.full(256, 15, np.int64)
_CLASS[ord("a") : ord("z") + 1] = 1
_CLASS[ord("A") : ord("Z") + 1] = 2
_CLASS[ord("0") : ord("9") + 1] = 3
_CLASS[ord(" ")] = 4
_CLASS[[ord("\n"), ord("\r")]] = 5
_CLASS[128:] = 6
for _i, _c in enumerate(".,!|?-:"):
    _CLASS[ord(_c)] = 7 + _i
_CLASS[33:127][_CLASS[33:127] == 15] = 14
TERMS = 16**3 + 4


def terms(texts: list[bytes]) -> np.ndarray:
    """(texts x TERMS) damped term shares."""
    size = np.fromiter(map(len, texts), np.int64, len(texts))
    out = np.zeros((len(texts), TERMS), np.float32)
    c = _CLASS[np.frombuffer(b"".join(texts), np.uint8)]
    if len(c) > 2:
        own = np.repeat(np.arange(len(texts)), size)
        code = c[:-2] * 256 + c[1:-1] * 16 + c[2:]
        inside = own[:-2] == own[2:]
        code = code[inside] + own[:-2][inside] * 4096
        out[:, :4096] = np.bincount(code, minlength=4096 * len(texts)).reshape(len(texts), 4096)
        out[:, :4096] /= np.maximum(1, size - 2)[:, None]
    for i, t in enumerate(texts):
        words, lines = t.split(), t.split(b"\n")
        if len(words) > 1:
            out[i, 4096] = sum(map(operator.eq, words, words[1:])) / (len(words) - 1)
            out[i, 4097] = 1 - len(set(words)) / len(words) if len(words) >= 50 else 0
        if len(lines) > 1:
            out[i, 4098] = sum(map(operator.eq, lines, lines[1:])) / (len(lines) - 1)
        out[i, 4099] = not words
    return np.sqrt(out)


@dataclass
class Space:
    """The fitted projection and the labelled vectors."""

    used: np.ndarray
    weight: np.ndarray
    axes: np.ndarray
    vectors: np.ndarray
    label: np.ndarray
    stands: np.ndarray
    prior: float
    neighbours: int
    power: int

    def project(self, x: np.ndarray) -> np.ndarray:
        v = (x[:, self.used] * self.weight) @ self.axes
        return v / np.maximum(1e-12, np.linalg.norm(v, axis=1, keepdims=True))

    def score(self, texts: list[bytes]) -> np.ndarray:
        if not len(self.label):
            return np.full(len(texts), self.prior)
        out = np.zeros(len(texts))
        for a in range(0, len(texts), 256):
            v = self.project(terms(texts[a : a + 256]))
            sim = v @ self.vectors.T
            k = min(self.neighbours, sim.shape[1])
            near = np.argpartition(-sim, k - 1, axis=1)[:, :k] if k < sim.shape[1] else np.tile(np.arange(k), (len(v), 1))
            w = np.maximum(0, np.take_along_axis(sim, near, 1).astype(np.float64)) ** self.power * self.stands[near]
            total = w.sum(1)
            # a little of the prior keeps distant texts from certainty
            out[a : a + 256] = ((w * self.label[near]).sum(1) + 1e-3 * self.prior) / (total + 1e-3)
        return out


def train(docs: DataFrame, labels: DataFrame, *, per_class: int = 2048, axes: int = 48, most_terms: int = 1024, neighbours: int = 25, power: int = 16, fold: tuple[int, int] = (3, 1)) -> Space:
    """Fit on labelled rows outside the held-out fold: at most `per_class` for each label value, first by a hash of the id; `per_class` bounds what is broadcast.

    Null labels and ids are left out; of an id's labels that contradict each other the lower counts. Without labelled rows every score is one half.
    """
    mod, out = fold
    known = labels.where(crc_mod("doc_id", mod) != out).where("doc_id is not null and quality is not null").groupBy("doc_id").agg(F.min(F.col("quality").cast("int")).alias("label"))
    order = F.expr("md5(cast(concat('q:', cast(doc_id as string)) as binary))")
    picked = known.where("label = 1").orderBy(order, "doc_id").limit(per_class).unionByName(known.where("label = 0").orderBy(order, "doc_id").limit(per_class))
    rows = docs.select("doc_id", F.col("text").cast("string").alias("text")).join(F.broadcast(picked), "doc_id").select("doc_id", "label", "text")

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, texts in pieces(batches):
            own = []
            for a in range(0, len(texts), 64):
                for x in terms(texts[a : a + 64]):
                    k = np.flatnonzero(x).astype("<u2")
                    own.append((k.tobytes(), x[k].astype("<f4").tobytes()))
            k, v = zip(*own)
            yield pa.RecordBatch.from_arrays([column(batch, "doc_id"), column(batch, "label"), pa.array(k, pa.binary()), pa.array(v, pa.binary())], names=["doc_id", "label", "k", "v"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    seen = sorted(rows.mapInArrow(run, f"doc_id {kind}, label int, k binary, v binary").collect(), key=lambda r: (r["doc_id"], r["k"], r["v"]))  # at most 2 * per_class rows, but for repeated ids
    n = {r["label"]: r["count"] for r in known.groupBy("label").count().collect() if r["label"] in (0, 1)}
    none = np.zeros(0)
    prior = n.get(1, 0) / sum(n.values()) if n else 0.5
    if not seen:
        return Space(none.astype(int), none, none, none, none, none, prior, neighbours, power)
    x = np.zeros((len(seen), TERMS), np.float32)
    for row, r in zip(x, seen):
        row[np.frombuffer(r["k"], "<u2")] = np.frombuffer(r["v"], "<f4")
    label = np.array([r["label"] for r in seen], float)
    df = (x > 0).sum(0)
    used = np.sort(np.argsort(-df, kind="stable")[:most_terms])
    used = used[df[used] >= min(3, len(seen))]
    weight = (1 + np.log(len(seen) / np.maximum(1, df[used]))).astype(np.float32)
    y = x[:, used] * weight
    gram = y.T.astype(np.float64) @ y
    _, directions = np.linalg.eigh(gram)
    space = Space(used, weight, directions[:, ::-1][:, :axes].astype(np.float32), none, label, none, prior, neighbours, power)
    space.vectors = space.project(x)
    taken = {c: max(1, int((label == c).sum())) for c in (0, 1)}
    space.stands = np.array([n.get(int(c), 1) / taken[int(c)] for c in label])
    space.stands /= space.stands.mean()
    return space


def scored(docs: DataFrame, space: Space, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(id, score): how likely label 1 is, 0 to 1. Null and empty texts are compared like any other text without terms."""
    held = docs.sparkSession.sparkContext.broadcast(space)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = held.value
        for batch, texts in pieces(batches):
            yield pa.RecordBatch.from_arrays([column(batch, "id"), pa.array(np.clip(own.score(texts), 0, 1))], names=["id", "score"])

    kind = docs.schema[key].dataType.simpleString()
    return docs.select(F.col(key).alias("id"), F.col(text).cast("string").alias("text")).mapInArrow(run, f"id {kind}, score double")
