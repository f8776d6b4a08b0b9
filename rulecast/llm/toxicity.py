"""Toxic passages as maximal scoring segments over token log-odds.

Training: each token gets the log-odds of toxic against clean documents under informative Dirichlet priors: `prior` pseudo-counts, split as the
token's stem (its first bytes) splits, and a stem's as the whole sample does. Tokens whose log-odds aren't `least_z` standard errors from zero count as
neutral; tokens that training didn't see go by their stem, if that is significant.
Scoring: a neutral token costs `gap`, others add their log-odds, the k-th occurrence in one candidate passage a k-th of it. A candidate ends where its
sum is used up or lies below its peak by what a passage needs to be significant. One linear scan finds all maximal scoring segments. Their scores follow an
extreme-value law on clean text, so a segment of score S in n tokens is expected K n exp(-lambda S) times by chance; segments expected less
than once are significant, and the sum of their surprises, set to a probability by a logistic curve, is the document's score.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import column, crc_mod, pieces

#: Tokens are runs of bytes that are neither ASCII white space nor ASCII signs; A-Z are lower-cased.
_FOLD = bytes(c + 32 if 65 <= c <= 90 else c if c >= 128 or 48 <= c <= 57 or 97 <= c <= 122 else 32 for c in range(256))
#: Bytes of a stem.
STEM = 5


def tokens(text: bytes) -> list[bytes]:
    return text.translate(_FOLD).split()


def maximal_segments(hits: list[tuple[int, float]], gap: float) -> list[tuple[int, int, float]]:
    """All maximal scoring segments (first, last token, score) of a sequence that is -gap but at the hits (position, score), in linear time."""
    left: list[float] = []  # for each candidate: the sum before it and up to its end
    right: list[float] = []
    span: list[tuple[int, int]] = []
    back: list[int] = []  # the nearest earlier candidate with a smaller left sum
    total, at = 0.0, 0
    for pos, s in hits:
        total -= gap * (pos - at)
        at = pos + 1
        if s <= 0:
            total += s
            continue
        lo, first = total, pos
        total += s
        hi = total
        while True:
            j = len(left) - 1
            while j >= 0 and left[j] >= lo:
                j = back[j]
            if j < 0 or right[j] >= hi:
                break
            lo, first = left[j], span[j][0]
            del left[j:], right[j:], span[j:], back[j:]
        left.append(lo)
        right.append(hi)
        span.append((first, pos))
        back.append(j)
    return [(a, b, r - x) for (a, b), x, r in zip(span, left, right)]


@dataclass
class Model:
    odds: dict[bytes, float]
    gap: float
    scale: float  # lambda
    k: float
    bias: float = 0.0
    slope: float = 0.0
    stems: dict[bytes, float] = field(default_factory=dict)

    def segments(self, text: bytes) -> list[tuple[int, int, float, float]]:
        """Significant segments: first and last token, score, expected number by chance."""
        words = tokens(text)
        get, stem = self.odds.get, self.stems.get
        hits, times = [], Counter()
        total = peak = 0.0
        at, drop = 0, math.log(len(words) + 1) / self.scale
        for i, w in enumerate(words):
            if (s := get(w)) is not None or (s := stem(w[:STEM])) is not None:
                total -= self.gap * (i - at)
                at = i + 1
                if total <= 0 or total < peak - drop:
                    times.clear()  # another candidate: what stood before doesn't weaken it
                    total = peak = 0.0
                times[w] += 1  # training counts a token once in a document; here repeats say less and less
                hits.append((i, s / times[w]))
                total += s / times[w]
                peak = max(peak, total)
        if not hits:
            return []
        n = len(words)
        found = ((a, b, s, self.k * n * math.exp(-min(700.0, self.scale * s))) for a, b, s in maximal_segments(hits, self.gap))
        return [x for x in found if x[3] < 1]

    def surprise(self, segments: list[tuple[int, int, float, float]]) -> float:
        return sum(-math.log(max(e, 1e-300)) for *_, e in segments)

    def probability(self, surprise: float) -> float:
        return 1 / (1 + math.exp(-max(-30.0, min(30.0, self.bias + self.slope * math.log1p(surprise)))))


def _scale(scores: np.ndarray, share: np.ndarray, gap: float) -> float:
    """The positive root of E[exp(lambda s)] = 1 under the clean token shares."""
    if not len(scores) or scores.max() <= 0:
        return 1.0
    rest = max(1e-9, 1 - share.sum())
    f = lambda x: float((share * np.exp(np.minimum(700, x * scores))).sum() + rest * math.exp(-x * gap) - 1)
    lo, hi = 1e-6, 1.0
    while f(hi) < 0 and hi < 64:
        hi *= 2
    if f(lo) > 0:
        return 0.05
    for _ in range(60):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if f(mid) < 0 else (lo, mid)
    return lo


def _logistic(x: np.ndarray, y: np.ndarray, ridge: float = 0.5) -> tuple[float, float]:
    """Newton steps for y ~ bias + slope x with a light ridge on the slope."""
    w = np.zeros(2)
    a = np.stack([np.ones_like(x), x], 1)
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        grad = a.T @ (y - p) - np.array([0, ridge]) * w
        hess = (a * (p * (1 - p))[:, None]).T @ a + np.diag([1e-6, ridge])
        step = np.linalg.solve(hess, grad)
        w = w + step
        if abs(step).max() < 1e-9:
            break
    return float(w[0]), float(w[1])


def train(docs: DataFrame, labels: DataFrame, *, per_class: int = 8000, prior: float = 5.0, least_z: float = 3.5, least_docs: int = 3, most_tokens: int = 8192, gap: float = 0.2, fold: tuple[int, int] = (4, 2)) -> Model:
    """Fit on labelled rows outside the held-out fold: at most `per_class` for each label value, first by a hash of the id.

    Of these, two thirds give the token counts (each text once) and one third the calibration. Without rows of both classes the model knows no token
    and scores all texts alike. Null labels and ids are left out; of labels that contradict each other, for one id or one text, toxic counts.
    """
    mod, out = fold
    known = labels.where(crc_mod("doc_id", mod) != out).where("doc_id is not null and toxic is not null").groupBy("doc_id").agg(F.max(F.col("toxic").cast("int")).alias("label"))
    order = F.expr("md5(cast(concat('s:', cast(doc_id as string)) as binary))")
    picked = known.where("label = 1").orderBy(order, "doc_id").limit(per_class).unionByName(known.where("label = 0").orderBy(order, "doc_id").limit(per_class))
    # at most 2 * per_class ids: a bounded side
    rows = docs.select("doc_id", F.col("text").cast("string").alias("text")).join(F.broadcast(picked), "doc_id")
    rows = rows.withColumn("h", F.expr("md5(cast(coalesce(text, '') as binary))")).groupBy("h").agg(F.max("label").alias("label"), F.any_value("text").alias("text"))
    rows = rows.withColumn("calibrates", F.expr("conv(substr(h, 1, 4), 16, 10) % 3 = 0")).persist()

    def tally(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count: tuple[Counter, Counter] = (Counter(), Counter())
        size, n = [0, 0], [0, 0]
        for batch, texts in pieces(batches):
            for y, t in zip(column(batch, "label").to_pylist(), texts):
                words = tokens(t)
                count[y].update(set(words))
                size[y] += len(words)
                n[y] += 1
        words = list(count[0].keys() | count[1].keys())
        yield pa.RecordBatch.from_arrays([pa.array([b"", *words], pa.binary()), pa.array([n[0], *(count[0][w] for w in words)]), pa.array([n[1], *(count[1][w] for w in words)]), pa.array([size[0], *([0] * len(words))])], names=["w", "clean", "toxic", "size"])

    counted = rows.where("not calibrates").select("text", "label").mapInArrow(tally, "w binary, clean long, toxic long, size long").groupBy("w").agg(F.sum("clean").alias("clean"), F.sum("toxic").alias("toxic"), F.sum("size").alias("size")).persist()
    head = counted.where(F.length("w") == 0).first()
    n_clean, n_toxic, size = (head["clean"], head["toxic"], head["size"]) if head else (0, 0, 0)
    model = Model({}, gap, 1.0, 0.1)
    if n_clean and n_toxic:
        words = counted.where(F.length("w") > 0).select("w", F.substring("w", 1, STEM).alias("stem"), "clean", "toxic").persist()
        total = words.agg(F.sum("clean"), F.sum("toxic")).first()
        all_clean, all_toxic = (total[0] or 0), (total[1] or 0)
        share_all = all_toxic / max(1, all_clean + all_toxic)
        base = math.log(max(1e-9, share_all) / max(1e-9, 1 - share_all))

        def odds(t, c):
            return F.log(t / c) - base, (F.log(t / c) - base) / F.sqrt(1 / t + 1 / c)

        # a word's prior is centred on its stem's share, and a stem's on the share of all
        stems = words.groupBy("stem").agg(F.sum("toxic").alias("st"), F.sum("clean").alias("sc"))
        st, sc = F.col("st") + prior * share_all, F.col("sc") + prior * (1 - share_all)
        s, z = odds(st, sc)
        stems = stems.select("stem", "st", "sc", (st / (st + sc)).alias("pi"), s.alias("ss"), z.alias("sz"))
        known_words = words.join(stems, "stem")
        t, c = F.col("toxic") + prior * F.col("pi"), F.col("clean") + prior * (1 - F.col("pi"))
        s, z = odds(t, c)
        kept_stem = (F.col("sz") >= least_z) & (F.col("st") + F.col("sc") >= 2 * least_docs) & (F.length("stem") == STEM)
        ranked = known_words.where(F.col("clean") + F.col("toxic") >= least_docs).select("w", "clean", s.alias("s"), z.alias("z"), kept_stem.alias("under"))
        best = ranked.where((F.abs("z") >= least_z) | F.col("under")).orderBy(F.abs("z").desc(), "w").limit(most_tokens).collect()  # bounded by most_tokens
        model.stems = {bytes(r["stem"]): float(r["ss"]) for r in stems.where(kept_stem).orderBy(F.col("sz").desc(), "stem").limit(most_tokens).collect()}
        words.unpersist()
        model.odds = {bytes(r["w"]): float(r["s"]) for r in best}
        scores = np.array([r["s"] for r in best], float)
        share = (np.array([r["clean"] for r in best], float) + 0.5) / max(1, size)
        model.scale = _scale(scores, share, gap)
        raw = Model(model.odds, gap, model.scale, 1e-12, stems=model.stems)

        def measure(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch, texts in pieces(batches):
                best = [max([0.0, *(s for *_, s, _ in raw.segments(t))]) for t in texts]
                yield pa.RecordBatch.from_arrays([pa.array(best), pa.array([len(tokens(t)) for t in texts]), column(batch, "label")], names=["s", "n", "label"])

        # at most a third of the sample: bounded by per_class
        seen = rows.where("calibrates").select("text", "label").mapInArrow(measure, "s double, n long, label int").toPandas()
        chance = seen[(seen.label == 0) & (seen.s > 0)]
        if len(chance) >= 5:
            model.k = float(np.exp(np.clip((model.scale * chance.s - np.log(chance.n)).mean() - np.euler_gamma, -4, 0)))

        def surprises(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch, texts in pieces(batches):
                yield pa.RecordBatch.from_arrays([pa.array([model.surprise(model.segments(t)) for t in texts], pa.float64()), column(batch, "label")], names=["x", "label"])

        fit = rows.where("calibrates").select("text", "label").mapInArrow(surprises, "x double, label int").toPandas().sort_values(["x", "label"])
        model.bias, model.slope = _logistic(np.log1p(fit.x.to_numpy()), fit.label.to_numpy(float))
        # the sample holds the classes in other shares than the labels
        shares = known.groupBy("label").count().collect()
        n = {r["label"]: r["count"] for r in shares}
        y = fit.label.mean()
        if n.get(0) and n.get(1) and 0 < y < 1:
            model.bias += math.log(n[1] / n[0]) - math.log(y / (1 - y))
    counted.unpersist()
    rows.unpersist()
    return model


def scored(docs: DataFrame, model: Model, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(id, score, segments): the probability and the significant passages (first and last token, score, expected number by chance).

    Null and empty texts have no passage and the score of a text without one.
    """

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kind = pa.list_(pa.struct([("first", pa.int32()), ("last", pa.int32()), ("score", pa.float64()), ("expected", pa.float64())]))
        for batch, texts in pieces(batches):
            found = [model.segments(t) for t in texts]
            score = [model.probability(model.surprise(x)) for x in found]
            spans = pa.array([[dict(zip(("first", "last", "score", "expected"), s)) for s in x] for x in found], kind)
            yield pa.RecordBatch.from_arrays([column(batch, "id"), pa.array(score, pa.float64()), spans], names=["id", "score", "segments"])

    kind = docs.schema[key].dataType.simpleString()
    schema = f"id {kind}, score double, segments array<struct<first:int,last:int,score:double,expected:double>>"
    return docs.select(F.col(key).alias("id"), F.col(text).cast("string").alias("text")).mapInArrow(run, schema)


def clean(docs: DataFrame, model: Model, limit: float = 0.3, text: str = "text") -> DataFrame:
    """The rows of docs whose text scores below `limit`, all columns as they are."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, texts in pieces(batches):
            keep = [model.probability(model.surprise(model.segments(t))) < limit for t in texts]
            yield batch.filter(pa.array(keep))

    if text != "text":
        raise ValueError("the text column must be named text")
    return docs.mapInArrow(run, docs.schema)
