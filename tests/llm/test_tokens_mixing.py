"""Token files (op3), mixing (op4) and URL filters (op1)."""

import zlib

import duckdb
import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from rulecast.llm import mixing, queries, tokens, url_filter

DOCS = "doc_id long, text string, source string, doc_id2 string"


def docs(spark):
    rows = [(3, "It's a test, isn't it? <|endoftext|> Ünï…", "b", "x"), (1, "", "a", "x"), (2, None, None, "y"), (9, "word " * 5000, "a", "z"), (3, "It's a test, isn't it? <|endoftext|> Ünï…", "b", "x"), (4, " \t\n", "c", "q")]
    return spark.createDataFrame(rows, DOCS)


@settings(max_examples=30, deadline=None)
@given(st.lists(st.integers(0, 99), max_size=3000), st.integers(0, 5))
def test_segments_round_trip(ids, cut):
    ids = np.array([*ids, 1], np.int64)
    model = tokens.Frequencies(np.bincount(ids, minlength=100))
    lengths = np.array([min(cut, len(ids)), len(ids) - min(cut, len(ids))])
    data = tokens.encode_segment(ids, lengths, model)
    got, size = tokens.decode_segment(data, model)
    assert (got == ids).all() and (size == lengths).all()
    bad = bytearray(data)
    bad[len(bad) // 2] ^= 1
    with pytest.raises(ValueError):
        tokens.decode_segment(bytes(bad), model)


def test_long_segments_use_checkpoints():
    ids = np.random.default_rng(1).integers(0, 1000, 3 * tokens.BLOCK + 77) ** 2 % 1000
    model = tokens.Frequencies(np.bincount(ids, minlength=1000))
    data = tokens.encode_segment(ids, np.array([len(ids)]), model)
    assert (tokens.decode_segment(data, model)[0] == ids).all()
    assert len(data) < 1.25 * len(ids)  # ten bits an id, as its distribution has it
    with pytest.raises(ValueError, match="another frequency table"):
        tokens.decode_segment(data, tokens.Frequencies(np.ones(1000)))


@settings(max_examples=400, deadline=None)
@given(st.lists(st.text(alphabet="abtsrevmldZ09.,!'\"=<\u0338\u0301\u0327S é×÷ªµ…3٣²\n\x1c\x85\u00a0 ßΣéÉ|>-İKǄ", max_size=40), max_size=4))
def test_units_equal_the_library(texts):
    t = words().tokenizer
    want = [np.array(t.encode(x, add_special_tokens=False).ids, "<u2").tobytes() for x in texts]
    assert words().ids([x.encode() for x in texts]) == want


def test_long_texts_and_words_equal_the_library():
    t = words().tokenizer
    texts = ["ab c" * 300_000, "x" * 1000 + "'s" * 500, "", "12 <|endoftext|> Ab<|endoftext|>c", "é" * 200 + "n\u0303 " * 100, " ".join(f"w{i}" for i in range(3000))]
    want = [np.array(t.encode(x, add_special_tokens=False).ids, "<u2").tobytes() for x in texts]
    assert words().ids([x.encode() for x in texts]) == want


def words(held=[]):  # noqa: B006
    if not held:
        held.append(tokens.UnitIds(queries.tokenizer_path(), limit=50))
    return held[0]


def test_one_id_is_cut_into_shards(spark):
    rows = [(7, f"t {i}") for i in range(300)] + [(7, "same")] * 300 + [(i, "x") for i in range(1000, 1100)] + [(None, "n")]
    d = spark.createDataFrame(rows, "doc_id long, text string")
    bounds = tokens.shard_bounds(d, "doc_id", "text", 8)
    assert len(bounds) == 7 and bounds == sorted(bounds)
    files = tokens.encode(d, queries.tokenizer_path(), 49408, shards=8)
    sizes = files.segments().groupBy("shard").agg(F.sum(F.size("keys")).alias("n")).collect()
    assert len(sizes) == 8 and max(r["n"] for r in sizes) < 250 and sum(r["n"] for r in sizes) == len(rows)
    got = sorted((r.start, r.id if r.id is not None else -1, r.n_tokens) for r in tokens.decode(files).collect())
    assert [k for _, k, _ in got] == sorted(k for _, k, _ in got)
    assert [s for s, _, _ in got] == np.cumsum([0, *[n for *_, n in got[:-1]]]).tolist()


def test_written_and_read_back(spark):
    t = words().tokenizer
    for d in (docs(spark), docs(spark).limit(0)):
        got = sorted(tuple(r) for r in tokens.decode(tokens.encode(d, queries.tokenizer_path(), 49408, shards=3)).collect())
        start, want = 0, []
        for r in sorted(d.collect(), key=lambda r: r.doc_id):
            ids = [*t.encode(r.text or "", add_special_tokens=False).ids, 1]
            want.append((r.doc_id, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
            start += len(ids)
        assert got == want


def fill(sizes, weights, most=3):
    """Targets by repeated resharing."""
    total, target, capped = sum(sizes), [0.0] * len(sizes), set()
    while True:
        left = total - sum(most * sizes[i] for i in capped)
        w = sum(weights[i] for i in range(len(sizes)) if i not in capped)
        for i in range(len(sizes)):
            target[i] = float(most * sizes[i]) if i in capped else left * weights[i] / w if w else 0.0
        over = {i for i in range(len(sizes)) if i not in capped and target[i] > most * sizes[i]}
        if not over:
            return target
        capped |= over


@pytest.mark.parametrize("sizes", [[100, 100, 100], [10, 1000, 5, 7, 900, 1], [0, 5, 5], [1], [50, 1, 1, 1, 400, 3, 3, 3]])
def test_targets_fill_like_water(spark, sizes):
    df = spark.createDataFrame([(f"s{i:02d}", s) for i, s in enumerate(sizes)], "source string, source_size long")
    got = [r.target for r in mixing.targets(df).orderBy("source").collect()]
    assert got == pytest.approx(fill(sizes, [(5, 2, 1)[i % 3] for i in range(len(sizes))]))


def test_copies(spark):
    d = docs(spark)
    got = mixing.copies(d).collect()
    assert len(got) == 6 and {r._size for r in got if r.text is None or not r.text.strip()} == {0}
    assert all(r._copies <= 3 for r in got)
    assert sorted(map(str, got)) == sorted(map(str, mixing.copies(d).collect()))
    assert mixing.mixed(d).columns == d.columns
    assert mixing.mixed(d).count() == sum(r._copies for r in got)
    assert mixing.copies(d.limit(0)).count() == 0
    many = spark.range(4000).select(F.col("id").alias("doc_id"), F.lit("a b c").alias("text"), F.when(F.col("id") < 3000, "big").otherwise("small").alias("source"))
    for r in mixing.copies(many).groupBy("source", "_target").agg(F.sum(F.col("_copies") * F.col("_size")).alias("taken")).collect():
        assert r.taken == pytest.approx(r._target, rel=0.08)


@pytest.mark.parametrize("name", ["op1_url_filter", "op4_mixing"])
def test_sql_gives_the_same(spark, tables, name):
    df = queries.queries()[name](spark, tables)
    c = duckdb.connect()
    for t in ("documents", "pages", "labels"):
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{tables}/{t}.parquet'")
    o = c.execute(queries.oracle_sql()[name])
    at = [[d[0] for d in o.description].index(n) for n in df.columns]
    want = sorted((tuple(r[i] for i in at) for r in o.fetchall()), key=str)
    assert sorted((tuple(r) for r in df.collect()), key=str) == want


def test_urls(spark):
    pages = [
        (1, "https://WWW.Example.com/en/1?x#y", "x"), (2, "http://a.example.com/en/2", "x"), (3, "http://x.com", "x"), (4, None, "x"), (5, "no scheme/en/", "x"), (6, "http://b.net/es/9", "x"), (7, "http://notnet/es/9", "x"),
        (8, "ftp://q.org://z/p", "x"), (9, "", "x"), (9, "", "x"), (10, "http://exÄmple.NET/fr/", "x"),
    ]
    p = spark.createDataFrame(pages, "page_id long, url string, host string")  # a column that clashes
    labels = spark.createDataFrame([(1, 1, 0), (2, None, None)], "doc_id long, quality int, toxic int")
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in url_filter.judged(p, labels).collect()}
    assert got[1] == ("www.example.com", "/en/1", "www.example.com/en/", "allow")
    assert got[2] == ("a.example.com", "/en/2", "example.com/en/", "block")
    assert got[3] == ("x.com", "", None, "allow")
    assert got[4] == got[5] == got[9] == ("", "", None, "allow")
    assert got[6] == ("b.net", "/es/9", "net/es/", "block")
    assert got[7][2] is None and got[8][:2] == ("q.org:", "//z/p")
    assert got[10] == ("exÄmple.net", "/fr/", "net/fr/", "block")
    assert url_filter.judged(p, labels).count() == 11
    assert url_filter.judged(p.limit(0), labels.limit(0)).count() == 0


def test_mined_combinations(spark):
    schema = "tokens array<string>, bad boolean"
    rows = [(["a", "b"], True)] * 80 + [(["a", "c"], False)] * 80 + [(["b", "c"], True)] * 30 + [(["b"], False)] * 20
    rules = {tuple(r.antecedent): (round(r.confidence, 3), r.n) for r in url_filter.mine(spark.createDataFrame(rows, schema)).collect()}
    assert rules == {("b",): (round(11 / 13, 3), 110), ("a", "b"): (1.0, 80), ("b", "c"): (1.0, 30)}
    few = [(t, y) for t, y in rows[::20]]  # the same shares, but too few pages to tell
    assert url_filter.mine(spark.createDataFrame(few, schema), least_count=1).count() == 0


def test_labels_without_signal_give_no_rules_and_signal_holds_on_other_pages(spark):
    rnd = np.random.default_rng(3)
    schema = "tokens array<string>, bad boolean"
    pages = [sorted({f"h:{rnd.integers(12)}", f"p:{rnd.integers(8)}", f"q:{rnd.integers(5)}"}) for _ in range(2000)]
    chance = spark.createDataFrame([(t, bool(rnd.random() < 0.25)) for t in pages], schema)
    assert url_filter.mine(chance).count() == 0
    spam = [(t, bool(rnd.random() < (0.95 if {"h:3", "p:1"} <= set(t) else 0.1))) for t in pages]
    rules = url_filter.mine(spark.createDataFrame(spam[:1500], schema))
    assert ("h:3", "p:1") in {tuple(r.antecedent) for r in rules.collect()}
    held_out = spark.createDataFrame(spam[1500:], schema)
    found = held_out.join(url_filter.matched(held_out, rules), "tokens")
    assert found.count() >= 3 and found.where("bad").count() >= 0.8 * found.count()


