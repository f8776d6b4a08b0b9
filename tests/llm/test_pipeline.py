"""The stages, against their own definitions on a small fixture."""

import random
import zlib

import numpy as np
import pytest

import corpus_pipeline
from rulecast.llm import tokens

from .test_scores_and_media import sentences


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    rnd = random.Random(3)
    bad = ["grumpf", "snarlo", "vexwad", "blightor"]
    items = [(i, sentences(rnd, 30)) for i in range(6)]
    rows, labels, kind = [], [], {}
    for i in range(400):
        t = sentences(rnd, rnd.randint(40, 160)).split()
        kind[i] = "toxic" if i % 8 == 0 else "copy" if i % 8 == 1 and i > 20 else "leak" if i % 16 == 2 else "clean"
        if kind[i] == "toxic":
            for _ in range(5):
                t.insert(rnd.randrange(len(t)), rnd.choice(bad))
        if kind[i] == "copy":
            t = rows[i - 6][1].split()
        if kind[i] == "leak":
            t[5:5] = items[i % 6][1].split()
        rows.append((i, " ".join(t), "en", f"s{i % 4}", 0))
        labels.append((i, 1, int(kind[i] == "toxic")))
    rows += [(1000, None, None, None, None), (1001, "", "en", "s0", 0)]
    d = tmp_path_factory.mktemp("sf")
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    spark.createDataFrame(items, "item_id long, text string").write.parquet(f"{d}/benchmark.parquet")
    return str(d), rows, kind


def test_stages(spark, folder):
    d, rows, kind = folder
    docs = spark.read.parquet(f"{d}/documents.parquet")
    names = docs.columns
    left = {}
    for name, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, d)
        docs = corpus_pipeline.written(docs, "test")
        left[name] = docs
        if name != "token ids":
            assert docs.columns == names
    ids = lambda n: {r.doc_id for r in left[n].collect()}
    one = ids("toxicity")
    assert not {i for i in one if kind.get(i) == "toxic"} and len({i for i in kind if kind[i] != "toxic"} - one) <= 4
    two = ids("simhash near-dedup")
    copies = {i for i in one if kind.get(i) == "copy" and i - 6 in one}
    assert not copies & two and {i for i in one if kind.get(i) in ("clean", "leak")} <= two
    assert len(two & {1000, 1001}) == 1
    three = ids("benchmark decontamination")
    assert two - three == {i for i in two if kind.get(i) == "leak"}
    mixed = left["mixing"].collect()
    assert {r.doc_id for r in mixed} <= three
    t = tokens.UnitIds(__import__("rulecast._tokenizer_assets", fromlist=["path"]).path("word_bpe_49k.json")).tokenizer
    start = 0
    got = sorted(left["token ids"].collect(), key=lambda r: r.start)
    assert len(got) == len(mixed)
    for r, x in zip(got, sorted(mixed, key=lambda r: r.doc_id)):
        enc = [*t.encode(x.text or "", add_special_tokens=False).ids, 1]
        assert tuple(r) == (x.doc_id, start, len(enc), zlib.crc32(np.array(enc, "<u4").tobytes()))
        start += len(enc)


def test_run_on_empty_tables(spark, folder, tmp_path):
    d, _, _ = folder
    for t in ("documents", "labels", "benchmark"):
        spark.read.parquet(f"{d}/{t}.parquet").limit(0).write.parquet(f"{tmp_path}/{t}.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
