"""Quality (op5), TIFF (op7), secrets (op8), toxicity (op10)."""

import hashlib
import random
import re

import numpy as np
import pytest

from rulecast.llm import quality, queries, secret_scan, tiff, toxicity

WORDS = [f"{a}{b}{c}" for a in "bcdfg" for b in "aeiou" for c in "lmnrst"]


def sentences(rnd, n):
    return " ".join(rnd.choice(WORDS) for _ in range(n)).capitalize() + "."


def docs(spark, rows):
    return spark.createDataFrame([(i, t, "z") for i, t in rows], "doc_id long, text string, score string").repartition(3)


def test_toxic_documents_are_told_apart(spark):
    rnd = random.Random(1)
    bad = ["grumpf", "snarlo", "vexwad", "blightor"]
    rows, labels = [], []
    for i in range(500):
        toxic = i % 8 == 0
        t = sentences(rnd, rnd.randint(20, 200)).split()
        for _ in range(rnd.randint(2, 6) if toxic else 0):
            t.insert(rnd.randrange(len(t)), rnd.choice(bad))
        rows.append((i, " ".join(t)))
        labels.append((i, 1, int(toxic)))
    rows += [(1000, None), (1001, ""), (1002, "grumpf! " * 4000), (1002, "grumpf! " * 4000)]
    labels += [(None, 1, 1), (5000, None, None)]
    d, lab = docs(spark, rows), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    model = toxicity.train(d, lab)
    got = {r.id: r for r in toxicity.scored(d, model).collect()}
    truth = {i: x for i, _, x in labels}
    wrong = [i for i in range(500) if (got[i].score >= 0.3) != bool(truth[i])]
    assert len(wrong) <= 10
    assert got[1000].score == got[1001].score < 0.3 <= got[1002].score
    kept = {r.doc_id for r in toxicity.clean(d, model).collect()}
    assert 1000 in kept and 1002 not in kept
    assert got[8].segments and not got[1].segments
    none = toxicity.train(d.limit(0), lab.limit(0))
    assert {r.score for r in toxicity.scored(d, none).collect()} == {0.5}
    assert toxicity.scored(d.limit(0), model).count() == 0


def test_toxic_passage_after_scattered_uses():
    bad = [b"grumpf", b"snarlo", b"vexwad", b"blightor"]
    model = toxicity.Model({w: 2.5 for w in bad}, 0.2, 1.0, 0.1)
    calm = [b"calm"] * 60
    scattered = b" ".join(w for k in range(16) for w in [*calm, bad[k % 4]])
    assert not model.segments(scattered)
    passage = b" ".join([*bad, *bad])
    far = b" ".join(calm * 3)
    n = len(toxicity.tokens(scattered)) + 60
    ((first, last, score, _),) = model.segments(b" ".join([scattered, *calm, passage]))
    assert (first, last) == (n, n + 7) and score == pytest.approx(4 * 2.5 * 1.5)
    # a second passage of the same words counts like the first
    assert [s for *_, s, _ in model.segments(b" ".join([passage, far, passage]))] == pytest.approx([15.0, 15.0])
    # inside one passage repeats say less and less, but the fourth isn't lost
    ((_, _, score, _),) = model.segments(b" ".join([bad[0]] * 6))
    assert score == pytest.approx(2.5 * sum(1 / k for k in range(1, 7)))


@pytest.mark.parametrize("seed", range(60))
def test_maximal_segments(seed):
    rnd = random.Random(seed)
    n = rnd.randint(1, 14)
    seq = [-0.25] * n
    hits = []
    for i in range(n):
        if rnd.random() < 0.4:
            seq[i] = rnd.choice([1.3, 2.1, -1.1, 0.7, 0.9])
            hits.append((i, seq[i]))

    def parts(lo, hi):
        best = None
        for i in range(lo, hi):
            t = 0
            for j in range(i, hi):
                t += seq[j]
                if t > 1e-9 and (best is None or t > best[2] + 1e-9):
                    best = (i, j, t)
        return [] if best is None else [*parts(lo, best[0]), best, *parts(best[1] + 1, hi)]

    assert [(a, b, pytest.approx(s)) for a, b, s in parts(0, n)] == sorted(toxicity.maximal_segments(hits, 0.25))


def test_quality(spark):
    rnd = random.Random(2)
    rows, labels = [], []
    for i in range(400):
        t = sentences(rnd, rnd.randint(30, 150))
        kind = i % 8
        if kind == 0:
            t = " ".join(w.upper() + "!!" for w in t.split())
        elif kind == 1:
            t = " | ".join(t.split())
        elif kind == 2:
            t = " ".join(w for w in t.split()[:10] for _ in range(12))
        rows.append((i, t))
        labels.append((i, int(kind > 2), 0))
    rows += [(1000, None), (1001, ""), (1002, "x " * 50000), (1002, "x " * 50000)]
    d, lab = docs(spark, rows), spark.createDataFrame([*labels, (None, 1, 0), (3000, None, None)], "doc_id long, quality int, toxic int")
    space = quality.train(d, lab)
    got = {r.id: r.score for r in quality.scored(d, space).collect()}
    assert all(0 <= s <= 1 for s in got.values())
    assert sum((got[i] >= 0.5) != bool(q) for i, q, _ in labels) <= 8
    assert got[1000] == got[1001]
    assert {r.score for r in quality.scored(d, quality.train(d, lab.limit(0))).collect()} == {0.5}
    assert quality.scored(d.limit(0), space).count() == 0


def test_neighbours_are_exact():
    rng = np.random.default_rng(3)
    texts = [bytes(rng.choice(list(b"abcAB .,!|\n"), 80).tolist()) for _ in range(60)]
    x = quality.terms(texts)
    used = np.flatnonzero((x > 0).sum(0) > 2)
    axes = np.linalg.qr(rng.normal(size=(len(used), 8)))[0].astype(np.float32)
    s = quality.Space(used, np.ones(len(used), np.float32), axes, np.zeros(0), rng.integers(0, 2, 60).astype(float), np.ones(60), 0.5, 5, 16)
    s.vectors = s.project(x)
    got = s.score(texts[:10])
    for i in range(10):
        sim = np.array([float(s.vectors[i] @ v) for v in s.vectors])
        near = np.argsort(-sim)[:5]
        w = np.maximum(0, sim[near]) ** 16
        assert got[i] == pytest.approx(((w * s.label[near]).sum() + 0.0005) / (w.sum() + 1e-3), rel=1e-3)


@pytest.mark.parametrize("how", [tiff.NONE, tiff.LZW, tiff.DEFLATE, tiff.PACKBITS])
@pytest.mark.parametrize("predictor", [1, 2])
@pytest.mark.parametrize("tile", [None, (16, 32)])
@pytest.mark.parametrize("order", ["<", ">"])
def test_tiff_round_trip(how, predictor, tile, order):
    rng = np.random.default_rng(0)
    images = [rng.integers(0, 9, (37, 50), dtype=np.uint8), rng.integers(0, 256, (20, 33, 3), dtype=np.uint8)]
    got = list(tiff.pages(tiff.build(images, how, predictor, 7, tile, order)))
    assert [p.number for p in got] == [0, 1]
    assert (got[0].pixels[:, :, 0] == images[0]).all() and (got[1].pixels == images[1]).all()


def test_long_lzw():
    d = bytes(np.random.default_rng(1).integers(0, 5, 60000, dtype=np.uint8))
    assert tiff.lzw(tiff.pack_lzw(d)) == d and tiff.packbits(tiff.pack_packbits(d)) == d


def test_page_rows(spark):
    good = tiff.build([np.zeros((4, 5), np.uint8), np.ones((2, 3), np.uint8)], tiff.LZW, 2)
    rows = [(1, good), (2, None), (3, b"II*"), (4, good[:-20]), (5, b"")]
    got = tiff.page_rows(spark.createDataFrame(rows, "k long, data binary"), "k").collect()
    assert [(r.page, r.width, r.height) for r in got if r.id == 1] == [(0, 5, 4), (1, 3, 2)]
    assert all(r.error for r in got if r.id in (2, 3, 5)) and any(r.error for r in got if r.id == 4)


def test_payloads(spark):
    import zlib

    texts = [(1, ""), (2, None), (3, "é" * 200), (4, "line\n" * 40000), (5, "a" * 192), (5, "a" * 192)]
    got = {r.id: r for r in tiff.payloads(tiff.stored(docs(spark, texts))).collect()}
    for i, t in texts:
        raw = (t or "").encode()
        body = raw.ljust(max(192, -(-len(raw) // 192) * 192), b" ")
        r = got[i]
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(raw), len(body), hashlib.sha256(body).hexdigest(), zlib.crc32(body[-16:]))
        assert r.media_sha256 == hashlib.sha256(tiff.store(raw)).hexdigest() and r.media_bytes == len(tiff.store(raw))
    assert got[1].feature == got[2].feature


def test_mixed_forms(spark):
    """Each form stores losslessly, all are used, page_rows reads them back and equal texts give equal files."""
    import zlib

    texts = [(i, f"text {i} " * (i * 7 % 400)) for i in range(60)] + [(60, "x" * 300_000), (61, "text 3 " * 21)]
    files = tiff.stored(docs(spark, texts), forms=tiff.MIXED).cache()
    data = {r.id: bytes(r.data) for r in files.collect()}
    assert data[3] == data[61]
    used = {(p.compression, p.predictor) for d in data.values() for p in tiff.pages(d)}
    assert used == {(how, predictor) for how, predictor, _, _ in tiff.MIXED}
    body: dict = {}
    for r in sorted(tiff.page_rows(files, "id").collect(), key=lambda r: (r.id, r.page)):
        assert r.error is None
        body[r.id] = body.get(r.id, b"") + bytes(r.pixels)
    got = {r.id: r for r in tiff.payloads(files).collect()}
    for i, t in texts:
        want = t.encode().ljust(max(192, -(-len(t) // 192) * 192), b" ")
        assert body[i] == want and got[i].payload_sha256 == hashlib.sha256(want).hexdigest() and got[i].tail_crc32 == zlib.crc32(want[-16:])
        assert got[i].media_bytes == len(data[i]) and got[i].media_sha256 == hashlib.sha256(data[i]).hexdigest()


def test_lzw_faults_and_clears():
    rng = np.random.default_rng(5)
    for n in (0, 1, 3836, 3837, 3838, 3839, 20_000):
        for k in (1, 2, 256):
            d = rng.integers(0, k, n).astype(np.uint8).tobytes()
            assert tiff.lzw(tiff.pack_lzw(d)) == d and tiff.packbits(tiff.pack_packbits(d)) == d
    for bad in (b"\x00\x00", b"\x80\x7f\xff\xff"):
        with pytest.raises(ValueError):
            tiff.lzw(bad)


def plain_base(text):
    out = []
    a = re.compile(r"""((?i:p)(?i:a)(?:[sS]){2}(?:[wW][oO][rR][dD]|[wW][dD])|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
    out += [(m.start(), 0, m.end()) for m in a.finditer(text) if len(m[2]) >= 6]
    out += [(m.start(), 1, m.end()) for m in re.finditer("AKIA[A-Z0-9]+", text) if len(m[0]) >= 20]
    out += [(m.start(), 2, m.end()) for m in re.finditer("[0-9a-f]+", text) if len(m[0]) >= 24]
    return sorted(out)


def test_secret_patterns_and_random_tokens(spark):
    rnd = random.Random(5)
    key = lambda n, s: "".join(rnd.choice(s) for _ in range(n))
    b64 = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"
    rows = [(i, " ".join(sentences(rnd, 12) for _ in range(10))) for i in range(60)]
    rows += [
        (100, f'é Password = "{key(12, b64)}" and API-key: x api_key=abc'), (101, f"AKIA{key(16, 'ABCDEFGHIJ0123456789')} AKIA12"), (102, f"sha {key(40, '0123456789abcdef')} and {key(23, '0123456789abcdef')} deadbeef"),
        (103, f"blob {key(44, b64)} here"), (104, None), (105, ""), (106, "token token==abcdef secret:'12345' secret : '123456"), (107, "x" * 50000 + " aaaaaaaaaaaaaaaaaaaaaaaaaaaaaaaaaaaa"), (107, "q"),
    ]
    got = secret_scan.digests(secret_scan.scan(docs(spark, rows))).collect()
    assert len(got) == len(rows)
    for r in got:
        if r.id == 107:
            continue
        base = plain_base(dict(rows)[r.id] or "")
        assert (r.n_assign, r.n_access, r.n_hex) == tuple(sum(k == j for _, k, _ in base) for j in range(3))
        assert r.base_sha256 == secret_scan.digest(base)
        names = [f"{secret_scan.KINDS[k]}:{s}:{e}" for s, k, e in base]
        assert [x for x in r.spans.split(",") if x and not x.startswith("random")] == names
    spans = {r.id: r.spans for r in got}
    assert "random:5:49" in spans[103]
    assert all(not spans[i] for i in range(60))
    assert secret_scan.scan(docs(spark, rows).limit(0)).count() == 0


def test_random_tokens_pass_the_battery():
    rnd = random.Random(8)
    passed = sum(secret_scan.battery("".join(rnd.choice("0123456789abcdef") for _ in range(40)), frozenset("0123456789abcdef")) >= 0.01 for _ in range(300))
    assert passed >= 285
    assert secret_scan.battery("a" * 20 + "b" * 20, frozenset("abcdef0123456789")) < 0.01
    assert secret_scan.threshold({100: 3, 0: 97}, 100, 0.01) == 100


def test_all_queries_are_registered():
    assert [q.split("_")[0] for q in queries.queries()] == [f"op{i}" for i in range(1, 11)]


def test_random_values_behind_names_and_in_paths():
    rnd = random.Random(8)
    alnum = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"
    language = secret_scan.Language(np.bincount(np.frombuffer(sentences(rnd, 5000).encode(), np.uint8), minlength=256))
    found = 0
    for _ in range(20):
        key = "".join(rnd.choice(alnum) for _ in range(40))
        for text in (f"see sig={key} there", f"http://h.org/a?x=1&sessionid={key}&y=2", f"my-dir/{key}/a+b"):
            # a value is cut out at its signs; beside a path, its neighbours may come along
            hit = [x for x in secret_scan.candidates(text, [], language, 0.01) if (key in text[x[0] : x[1]] if "dir" in text else key == text[x[0] : x[1]])]
            found += bool(hit and hit[0][2] > 0)
    assert found >= 54  # the battery drops one in a hundred
    # tokens that aren't random count as tested
    assert [x[2] for x in secret_scan.candidates("a" * 30 + " " + "ab" * 20, [], language, 0.01)] == [-1, -1]


def test_features_equal_plain_counts(spark):
    rows = [(1, "Some text, some more text. " * 40), (2, ""), (3, None), (4, "é" * 3000), (5, "ab\n" * 20_000)]
    d = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.id: r for r in tiff.payloads(tiff.stored(d)).collect()}
    for i, t in rows:
        raw = (t or "").encode()
        body = raw + b" " * (max(1, -(-len(raw) // 192)) * 192 - len(raw))
        n, mean = len(body), sum(body) * 1000 // len(body)
        lines = [body[k : k + 192] for k in range(0, n, 192)]
        step = sum(abs(a - b) for line in lines for a, b in zip(line, line[1:]))
        var = 1000 * (n * sum(b * b for b in body) - sum(body) ** 2) // (n * n)
        mode = min(set(body), key=lambda b: (-body.count(b), b))
        want = f"pages={-(-len(lines) // tiff.PAGE_ROWS)};lines={len(lines)};mean={mean};var={var};step={1000 * step // n};mode={mode}"
        assert got[i].feature == want and got[i].payload_bytes == n and got[i].n_bytes == len(raw)
