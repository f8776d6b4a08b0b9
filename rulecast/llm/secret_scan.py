"""Secret scans: fixed patterns, and a battery of randomness tests.

Besides the patterns, every token of 20 or more signs that keys are written in is tested. Its encoding is inferred from the signs it uses. Random
tokens pass a chi-squared test of uniform use of that alphabet, a runs test and a lag-one serial correlation. How unlike text they are is measured by
the log-likelihood of the uniform alphabet against the corpus' own sign frequencies; its chance under text shrinks with length, and a
false-discovery threshold over all tested tokens of the whole corpus (Benjamini-Hochberg) decides. Tokens end at an equals sign; those that fit no
alphabet, as they join signs of two, are tested in parts.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import column, pieces, written

#: Fixed patterns; letters of the first in either case.
ASSIGN = re.compile("([pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY])[\"']?\\x20*[:=]\\x20*[\"']?([A-Za-z0-9+/_.=-]+)")
ACCESS = re.compile("AKIA[A-Z0-9]+")
HEX = re.compile("(?<![0-9a-f])[0-9a-f]{24,}")
WORDS = ("password", "passwd", "secret", "token", "apikey", "api_key")
KINDS = ("assign", "access", "hex", "random")

TOKEN = re.compile("[A-Za-z0-9+/_-]{20,}=*")
#: Parts of tokens that fit no alphabet: what base64 or base64url could hold.
PARTS = (re.compile("[A-Za-z0-9+/]{20,}=*"), re.compile("[A-Za-z0-9_-]{20,}=*"))
#: Alphabets in the order they are tried, with their signs.
ALPHABETS = [(n, frozenset(s)) for n, s in (("decimal", "0123456789"), ("hex", "0123456789abcdef"), ("HEX", "0123456789ABCDEF"), ("lower", "abcdefghijklmnopqrstuvwxyz"), ("upper", "ABCDEFGHIJKLMNOPQRSTUVWXYZ"), ("base32", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"), ("lower36", "abcdefghijklmnopqrstuvwxyz0123456789"), ("upper36", "ABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789"), ("alnum", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"), ("base64", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"), ("base64url", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789_-"))]
#: -log10 of a token's chance under text, in steps of 1 / STEPS, up to TOP.
STEPS, TOP = 20, 300


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind, end) of the fixed patterns, by start and then kind."""
    out = []
    low = text.lower()
    if any(w in low for w in WORDS):
        out += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 6]
    if "AKIA" in text:
        out += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 20]
    out += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return sorted(out)


def _two_sided(z: float) -> float:
    return math.erfc(abs(z) / math.sqrt(2))


def infer(token: str) -> tuple[str, frozenset[str]] | None:
    used = set(token)
    return next(((n, a) for n, a in ALPHABETS if used <= a), None)


def battery(token: str, alphabet: frozenset[str]) -> float:
    """The smallest of the three tests' chances for a random token, times three (Bonferroni)."""
    n, size = len(token), len(alphabet)
    place = {c: i for i, c in enumerate(sorted(alphabet))}
    x = np.array([place[c] for c in token])
    count = np.bincount(x, minlength=size)
    chi = float(((count - n / size) ** 2).sum() * size / n)
    k = size - 1
    z = ((chi / k) ** (1 / 3) - (1 - 2 / (9 * k))) / math.sqrt(2 / (9 * k))  # Wilson-Hilferty
    p_chi = 0.5 * math.erfc(z / math.sqrt(2))
    high = x >= size / 2
    n1, n0 = int(high.sum()), int((~high).sum())
    if n1 and n0:
        runs = 1 + int((high[1:] != high[:-1]).sum())
        mean = 1 + 2 * n1 * n0 / n
        var = max(1e-9, (mean - 1) * (mean - 2) / (n - 1))
        p_runs = _two_sided((runs - mean) / math.sqrt(var))
    else:
        p_runs = 2.0 ** (1 - n)
    c = x - x.mean()
    s = float((c * c).sum())
    p_serial = _two_sided(float((c[1:] * c[:-1]).sum()) / s * math.sqrt(n)) if s else 0.0
    return min(1.0, 3 * min(p_chi, p_runs, p_serial))


class Language:
    """How often the corpus uses each sign."""

    def __init__(self, count: np.ndarray):
        self.count = count[:128].astype(np.float64) + 1
        self.cache: dict[str, tuple[dict[str, float], float, float]] = {}

    def of(self, name: str, alphabet: frozenset[str]) -> tuple[dict[str, float], float, float]:
        if name not in self.cache:
            signs = sorted(alphabet)
            w = np.array([self.count[ord(c)] + (self.count[ord(c.swapcase())] if name in ("lower", "upper") else 0) for c in signs])
            q = w / w.sum()
            gain = -np.log(q * len(signs))
            mean = float((q * gain).sum())
            self.cache[name] = dict(zip(signs, gain.tolist())), mean, float((q * (gain - mean) ** 2).sum())
        return self.cache[name]

    def surprise(self, token: str, name: str, alphabet: frozenset[str]) -> float:
        """-log10 of the chance that text of this length looks as random."""
        gain, mean, var = self.of(name, alphabet)
        n = len(token)
        z = (sum(gain[c] for c in token) - n * mean) / math.sqrt(max(1e-9, n * var))
        if z <= 0:
            return 0.0
        p = 0.5 * math.erfc(z / math.sqrt(2))
        return float(TOP) if p <= 10.0**-TOP else -math.log10(p)


def candidates(text: str, base: list[tuple[int, int, int]], language: Language, alpha: float) -> list[tuple[int, int, int]]:
    """(start, end, step of -log10 chance) of the tested tokens that touch no base span; step is -1 if the battery tells them from random ones.

    Of overlapping parts of one token, those that look most random count.
    """
    out = []
    for m in TOKEN.finditer(text):
        whole = infer(m[0].rstrip("=")) is not None
        tested = []
        for a, b in [m.span()] if whole else [x.span() for p in PARTS for x in p.finditer(text, *m.span())]:
            token = text[a:b].rstrip("=")
            kind = infer(token)
            if kind is None or any(s < b and a < e for s, _, e in base):
                continue
            random = len(set(token)) > 1 and battery(token, kind[1]) >= alpha
            tested.append((a, b, int(language.surprise(token, *kind) * STEPS) if random else -1))
        tested.sort(key=lambda x: (-x[2], x[0] - x[1], x))
        free = []
        for a, b, step in tested:
            if not any(s < b and a < e for s, e, _ in free):
                free.append((a, b, step))
        out += sorted(free)
    return out


def sign_counts(docs: DataFrame, text: str = "text") -> np.ndarray:
    """How often each ASCII sign stands in all texts."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(256, np.int64)
        for _, texts in pieces(batches):
            total += np.bincount(np.frombuffer(b"".join(texts), np.uint8), minlength=256)
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(256, dtype=np.int32)), pa.array(total)], names=["sign", "n"])

    count = np.zeros(256, np.int64)
    rows = docs.select(F.col(text).cast("string").alias("text")).mapInArrow(run, "sign int, n long").groupBy("sign").agg(F.sum("n").alias("n")).collect()  # 256 rows
    for r in rows:
        count[r["sign"]] = r["n"]
    return count


def threshold(tested: dict[int, int], total: int, rate: float) -> int:
    """Benjamini-Hochberg over binned chances: the smallest step whose chance is below rate * rank / total."""
    best, rank = TOP * STEPS + 1, 0
    for step in sorted(tested, reverse=True):
        rank += tested[step]
        if 10.0 ** (-step / STEPS) <= rate * rank / max(1, total):
            best = step
    return best


def scan(docs: DataFrame, rate: float = 0.001, alpha: float = 0.01, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(id, base, random): spans (start, kind, end) of the patterns and (start, end) of the tokens found random, in code points.

    Null and empty texts have none. All tested tokens of all documents, random or not, count in the false-discovery threshold; repeated rows count as often as they stand.
    """
    count = docs.sparkSession.sparkContext.broadcast(sign_counts(docs, text))

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        language = Language(count.value)
        b_kind = pa.list_(pa.struct([("start", pa.int32()), ("kind", pa.int32()), ("end", pa.int32())]))
        c_kind = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32()), ("step", pa.int32())]))
        for batch, texts in pieces(batches):
            base, more = [], []
            for t in texts:
                s = t.decode("utf-8", "replace")
                spans = base_spans(s)
                base.append([dict(zip(("start", "kind", "end"), x)) for x in spans])
                more.append([dict(zip(("start", "end", "step"), x)) for x in candidates(s, spans, language, alpha)])
            yield pa.RecordBatch.from_arrays([column(batch, "id"), pa.array(base, b_kind), pa.array(more, c_kind)], names=["id", "base", "tested"])

    kind = docs.schema[key].dataType.simpleString()
    schema = f"id {kind}, base array<struct<start:int,kind:int,end:int>>, tested array<struct<start:int,end:int,step:int>>"
    held = written(docs.select(F.col(key).alias("id"), F.col(text).cast("string").alias("text")).mapInArrow(run, schema), "secrets")
    # at most TOP * STEPS + 2 rows
    tested = {r["step"]: r["count"] for r in held.select(F.explode("tested.step").alias("step")).groupBy("step").count().collect()}
    least = threshold(tested, sum(tested.values()), rate)
    return held.select("id", "base", F.expr(f"transform(filter(tested, x -> x.step >= {least}), x -> struct(x.start as start, x.end as end))").alias("random"))


def digests(found: DataFrame) -> DataFrame:
    """The counts, the digest of the base spans and all spans as text."""
    names = F.array(*[F.lit(k) for k in KINDS])

    def written_out(spans):
        return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", F.element_at(names, x["kind"] + 1), x["start"], x["end"])), ",")

    def number(k: int):
        return F.size(F.filter("base", lambda x: x["kind"] == k)).cast("long")

    every = F.array_sort(F.concat("base", F.transform("random", lambda x: F.struct(x["start"].alias("start"), F.lit(3).alias("kind"), x["end"].alias("end")))))
    return found.select("id", number(0).alias("n_assign"), number(1).alias("n_access"), number(2).alias("n_hex"), F.sha2(written_out(F.col("base")).cast("binary"), 256).alias("base_sha256"), written_out(every).alias("spans"))


def digest(spans: list[tuple[int, int, int]]) -> str:
    return hashlib.sha256(",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in spans).encode()).hexdigest()
