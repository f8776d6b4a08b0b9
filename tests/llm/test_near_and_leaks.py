"""SimHash (op6), near-duplicate stage, decontamination (op2) and chunks (op9)."""

import random

import numpy as np
import pytest
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st

from rulecast.llm import chunks, decontaminate, near_dedup, simhash

LONG = " ".join(f"word{i}" for i in range(3000))
TEXTS = [(1, ""), (2, None), (3, "One two"), (4, "one  TWO\n"), (5, "a b c d e"), (6, LONG), (7, LONG + " end"), (8, LONG), (8, LONG), (9, "ÄÖ äö ß"), (None, "a b c d e")]


def frame(spark, rows=TEXTS):
    return spark.createDataFrame([(i, t, "en", "s", 0, "x") for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long, fp string")


def plain_fingerprint(text, n=3):
    w = (text or "").encode().lower().split()
    s = [b" ".join(w[i : i + n]) for i in range(max(1, len(w) - n + 1))] if w else []
    h = [xxhash.xxh64(x, 42).intdigest() for x in s]
    return sum(1 << b for b in range(64) if h and 2 * sum(x >> b & 1 for x in h) > len(h))


def roots(n, linked):
    r = list(range(n))

    def find(i):
        while r[i] != i:
            i = r[i]
        return i

    for i in range(n):
        for j in range(i):
            if linked(i, j):
                a, b = find(i), find(j)
                r[max(a, b)] = min(a, b)
    return [find(i) for i in range(n)]


def test_fingerprints_and_components(spark):
    rnd = random.Random(2)
    rows = [(i, t) for i, t in TEXTS if i is not None]
    base = [f"{rnd.choice('abcdef')}{rnd.randrange(30)}" for _ in range(400)]
    for i in range(20, 50):
        t = list(base)
        for _ in range(rnd.randrange(4)):
            t[rnd.randrange(400)] = "zz"
        rows.append((i, " ".join(t)))
    rows.sort(key=lambda r: r[0])
    fps = [plain_fingerprint(t) for _, t in rows]
    r = roots(len(rows), lambda i, j: bin(fps[i] ^ fps[j]).count("1") <= 3)
    want = sorted((rows[i][0], fps[i], rows[r[i]][0]) for i in range(len(rows)))
    for crowded in (simhash.CROWDED, 3):
        got = simhash.groups(frame(spark, rows), crowded=crowded).collect()
        assert sorted((x.id, x.fp % (1 << 64), x.component_id) for x in got) == want
    assert simhash.groups(frame(spark).limit(0)).count() == 0


@settings(max_examples=40, deadline=None)
@given(st.integers(0, 2**32), st.integers(0, 5), st.sampled_from([0, 8, 16]))
def test_trie_finds_every_link(seed, bits, top):
    rng = np.random.default_rng(seed)
    v = [int(x) for x in rng.integers(0, 1 << 63, 40, dtype=np.uint64)]
    for x in list(v):
        for _ in range(3):
            y = x
            for b in rng.integers(0, 64, rng.integers(1, 8)):
                y ^= 1 << int(b)
            v.append(y)
    v = np.unique(np.array(v, np.uint64))
    starts = np.flatnonzero(np.append(True, (v[1:] >> np.uint64(64 - top)) != (v[:-1] >> np.uint64(64 - top)))) if top else np.array([0])
    a, b = simhash.trie_links(v, starts, top, bits)
    assert (np.bitwise_count(v[a] ^ v[b]) <= bits).all()
    got = simhash.Forest(len(v))
    got.link(a, b)
    same = (lambda i, j: v[i] >> np.uint64(64 - top) == v[j] >> np.uint64(64 - top)) if top else (lambda i, j: True)
    want = roots(len(v), lambda i, j: same(i, j) and int(np.bitwise_count(v[i] ^ v[j])) <= bits)
    assert got.find(np.arange(len(v))).tolist() == want


def test_near_copies_go_and_others_stay(spark):
    rnd = random.Random(4)
    words = [f"w{i}" for i in range(5000)]
    rows, groups = [], {}
    for g in range(25):
        t = [rnd.choice(words) for _ in range(rnd.choice([60, 200, 800]))]
        for k in range(4):
            u = list(t)
            for _ in range(k * len(t) // 120):
                u[rnd.randrange(len(u))] = rnd.choice(words)
            rows.append((len(rows), " ".join(u)))
            groups.setdefault(g, []).append(rows[-1])
    rows += [(1000 + i, " ".join(rnd.choice(words) for _ in range(100))) for i in range(40)]
    kept = {r.doc_id for r in near_dedup.deduplicated(frame(spark, rows)).collect()}

    def sim(a, b):
        s = [{tuple(x.split()[i : i + 5]) for i in range(len(x.split()) - 4)} for x in (a, b)]
        return len(s[0] & s[1]) / len(s[0] | s[1])

    linked = roots(len(rows), lambda i, j: rows[i][0] < 1000 and rows[j][0] < 1000 and i // 4 == j // 4 and sim(rows[i][1], rows[j][1]) >= 0.8)
    must_stay = {rows[i][0] for i, r in enumerate(linked) if r == i}
    must_go = {rows[i][0] for i, r in enumerate(linked) if r != i}
    assert must_stay <= kept
    assert len(must_go & kept) <= 0.1 * len(must_go)


def test_near_copies_with_new_blocks_go(spark):
    """Blocks of new words at the end, at the start or inside: similarity 0.80 to 0.87, which fingerprints of words seldom find."""
    rnd = random.Random(9)
    rows, gone = [], set()
    for g in range(30):
        t = [f"g{g}w{i}" for i in range(104)]  # 100 shingles
        u = [f"new{g}x{i}" for i in range(rnd.choice([15, 20, 25]) if g % 3 < 2 else 15)]
        cut = (104, 0, 50)[g % 3]
        rows += [(2 * g, " ".join(t)), (2 * g + 1, " ".join(t[:cut] + u + t[cut:]))]
        gone.add(2 * g + 1)
    rows += [(100, " ".join(rows[0][1].split() + [f"far{i}" for i in range(26)]))]  # 100 of 126: below 0.8, and so is its likeness to 1
    kept = {r.doc_id for r in near_dedup.deduplicated(frame(spark, rows)).collect()}
    assert kept == {i for i, _ in rows} - gone


def test_false_links_take_no_similar_pair_with_them(spark):
    """Three texts of the same words, so of equal fingerprints: the first in another order, the others near copies."""
    rnd = random.Random(12)
    rows, gone = [], set()
    for g in range(10):
        t = [f"g{g}w{i}" for i in range(120)]
        mixed = rnd.sample(t, len(t))
        swapped = [*t[:-2], t[-1], t[-2]]
        rows += [(3 * g, " ".join(mixed)), (3 * g + 1, " ".join(t)), (3 * g + 2, " ".join(swapped))]
        gone.add(3 * g + 2)
    kept = {r.doc_id for r in near_dedup.deduplicated(frame(spark, rows)).collect()}
    assert kept == {i for i, _ in rows} - gone


def test_stage_edge_cases(spark):
    got = near_dedup.deduplicated(frame(spark))
    assert got.columns == frame(spark).columns
    # texts without words are copies of each other; case and white space don't matter; null ids stay; repeated rows count once
    assert sorted((r.doc_id for r in got.collect()), key=str) == [1, 3, 5, 6, 9, None]
    assert near_dedup.deduplicated(frame(spark).limit(0)).count() == 0


def sellers(p, t):
    prev = [0] * (len(t) + 1)
    for i in range(1, len(p) + 1):
        cur = [i]
        for j in range(1, len(t) + 1):
            cur.append(min(prev[j - 1] + (p[i - 1] != t[j - 1]), prev[j] + 1, cur[-1] + 1))
        prev = cur
    return min(prev)


@pytest.mark.parametrize("seed", range(12))
def test_items_within_the_edit_budget_are_found(seed):
    rnd = random.Random(seed)
    letters = "abcdefghij klmno"
    items = [(i, "".join(rnd.choice(letters) for _ in range(rnd.choice([30, 90, 250]))).encode()) for i in range(8)]
    index = decontaminate.Index(items, 0.06)
    for i, item in items:
        p = decontaminate.normal(item)
        e = decontaminate.budget(len(p), 0.06)
        b = bytearray(p.encode())
        for _ in range(rnd.randint(0, e + 2)):
            k = rnd.randrange(len(b))
            kind = rnd.randrange(3)
            if kind == 0:
                b[k] = rnd.choice(b"xyz")
            elif kind == 1:
                b.insert(k, rnd.choice(b"xyz"))
            else:
                del b[k]
        text = "".join(rnd.choice(letters) for _ in range(100)).encode() + b" " + bytes(b) + b" tail of the text"
        want = sellers(p, decontaminate.normal(text))
        got = [x for x in index.search([b"other", text]) if x[1] == i]
        assert bool(got) == (want <= e)
        if got:
            assert got[0][4] == want and got[0][0] == 1


def test_leaks(spark):
    bench = spark.createDataFrame([(1, "The quick brown fox jumps over the lazy dog, twice a day"), (2, ""), (3, None), (4, "tiny"), (1, "The quick brown fox jumps over the lazy dog, twice a day")], "item_id long, text string")
    rows = [(1, "x The  QUICK brown fox jumps\nover the lazy dog, twice a day!"), (2, "the quick brown fox jumps over a dog"), (3, None), (4, ""), (5, "a tiny one"), (5, "a tiny one"), (6, LONG)]
    got = sorted((r.id, r.item_id, r.edits) for r in decontaminate.matches(frame(spark, rows), bench).collect())
    assert got == [(1, 1, 0), (5, 4, 0), (5, 4, 0)]
    assert got == sorted((r.id, r.item_id, r.edits) for r in decontaminate.matches(frame(spark, rows), bench, block_bytes=20).collect())
    assert sorted(r.doc_id for r in decontaminate.clean(frame(spark, rows), bench).collect()) == [2, 3, 4, 6]
    assert decontaminate.matches(frame(spark, rows).limit(0), bench).count() == 0
    assert decontaminate.matches(frame(spark, rows), bench.limit(0)).count() == 0


def prose(rnd, n):
    return " ".join("".join(rnd.choice("abcdefghijklmnop") for _ in range(rnd.randint(2, 9))) for _ in range(n))


def test_shared_passages(spark):
    rnd = random.Random(6)
    rows, holders = [], set()
    for g in range(15):
        p = prose(rnd, rnd.randint(70, 120))
        for _ in range(3):
            holders.add(len(rows))
            rows.append((len(rows), f"{prose(rnd, rnd.randint(5, 90))} {p} {prose(rnd, rnd.randint(5, 90))}"))
    clean = list(range(len(rows), len(rows) + 30))
    rows += [(i, prose(rnd, 150)) for i in clean]
    d = frame(spark, rows)
    found = chunks.repeats(d)
    got = found.collect()
    assert {r.id for r in got} == holders
    cut = {r.doc_id: r.text for r in chunks.removed(d, found).collect()}
    text = dict(rows)
    for i in clean:
        assert cut[i] == text[i]
    for i in range(0, 45, 3):  # the first holder keeps its passage, the others lose most of it
        assert len(cut[i]) >= 0.95 * len(text[i])
        assert len(cut[i + 1]) < 0.9 * len(text[i + 1])


@settings(max_examples=40, deadline=None)
@given(st.lists(st.text(max_size=300), max_size=6))
def test_chunks_cover_each_text_and_cut_no_character(texts):
    raw = [t.encode("utf-8", "ignore") for t in texts]
    data = np.frombuffer(b"".join(raw), np.uint8)
    end = np.cumsum([len(r) for r in raw]).astype(np.int64)
    begin = np.append(0, end[:-1]).astype(np.int64)[: len(raw)]
    own, a, b = chunks.cuts(data, begin, end)
    for i, r in enumerate(raw):
        got = [bytes(data[x:y]) for o, x, y in zip(own, a, b) if o == i]
        assert b"".join(got) == r
        assert all(g.decode() or True for g in got)


def test_chunk_edge_cases(spark):
    assert chunks.repeats(frame(spark).limit(0)).count() == 0
    got = chunks.repeats(frame(spark)).collect()
    assert {r.id for r in got} == {6, 7, 8}
    assert chunks.removed(frame(spark), chunks.repeats(frame(spark))).count() == len(TEXTS)


@settings(max_examples=200, deadline=None)
@given(st.sets(st.integers(0, 2**32 - 1), max_size=400), st.sets(st.integers(0, 300), max_size=300), st.integers(0, 400))
def test_bitmaps_differ_in_no_more_bits_than_sets(x, more, cut):
    x = sorted(x)
    y = sorted({*x[cut:], *more})
    a, b = (near_dedup.bitmap(np.array(s, np.uint32)) for s in (x, y))
    assert near_dedup.apart(a, b) == near_dedup.apart(b, a) <= len(set(x) ^ set(y))


def test_scratch_tables_go(spark, tmp_path):
    from rulecast.llm import common

    with common.scratch(spark):
        gone = common.written(spark.range(3).toDF("a"), "gone")
        kept = common.written(gone, "kept", keep=True)
    assert kept.count() == 3
    with pytest.raises(Exception, match="[Pp]ath|exist"):
        gone.count()


def plain_chunks(raw):
    """Chunks of a text, byte by byte."""
    gear, out, begin = chunks.gear_table(), [], 0
    for i in range(1, len(raw)):
        h = sum(int(gear[raw[j]]) << (i - 1 - j) for j in range(max(0, i - chunks.BACK), i)) & 0xFFFFFFFF
        if i >= chunks.BACK and h & chunks.MASK == 0 and raw[i] & 0xC0 != 0x80:
            out.append((begin, i))
            begin = i
    out.append((begin, len(raw)))
    small = []
    for a, b in out:
        while b - a > chunks.LARGEST:
            c = a + chunks.LARGEST
            while raw[c] & 0xC0 == 0x80:
                c -= 1
            small.append((a, c))
            a = c
        small.append((a, b))
    return small


def plain_repeats(docs, least_words=20):
    space = b" \t\n\r\x0b\x0c"
    parts, holders = {}, {}
    for i, t in docs:
        raw = t.encode()
        starts = {k for k in range(len(raw)) if raw[k] not in space and (k == 0 or raw[k - 1] in space)}
        parts[i] = [(a, b, sum(k in starts for k in range(a, b)), raw[a:b]) for a, b in plain_chunks(raw)] if raw else []
        for *_, c in parts[i]:
            holders.setdefault(c, set()).add(i)
    rows = []
    for i, own in parts.items():
        runs, last = [], None
        for k, (a, b, n, c) in enumerate(own):
            if len(holders[c]) > 1:
                runs = [*runs, []] if last != k - 1 or not runs else runs
                runs[-1].append(k)
                last = k
        for run in runs:
            total = sum(own[k][2] for k in run)
            beside = sum(own[k][2] for k in (run[0] - 1, run[-1] + 1) if 0 <= k < len(own))
            if not (total >= least_words or total >= chunks.INSIDE and total + beside > chunks.PASSAGE):
                continue
            first = [min(holders[own[k][3]]) for k in run]
            tells = [f == i if own[k][1] - own[k][0] >= chunks.TELLING else None for k, f in zip(run, first)]
            kept = []
            for j in range(len(run)):
                back, ahead = [t for t in tells[: j + 1] if t is not None], [t for t in tells[j:] if t is not None]
                kept.append(back[-1] if back else ahead[0] if ahead else first[j] == i)
            cut = [0, *[j for j in range(1, len(run)) if kept[j] != kept[j - 1]], len(run)]
            for x, y in zip(cut, cut[1:]):
                ks = run[x:y]
                long = [first[j] for j in range(x, y) if tells[j] is not None]
                rows.append((i, own[ks[0]][0], own[ks[-1]][1], sum(own[k][2] for k in ks), total, long[0] if long else min(first[x:y]), kept[x]))
    return sorted(rows)


def test_repeats_equal_brute_force_and_find_passages(spark):
    rnd = random.Random(5)
    word = lambda: "".join(rnd.choice("abcdefghijklmnoprstué") for _ in range(rnd.randint(1, 9)))
    text = lambda n: " ".join(word() for _ in range(n))
    passages = [text(n) for n in (15, 30, 51, 51, 55, 120)]
    docs = [(i, " ".join([text(rnd.randint(0, 60)), *rnd.sample(passages, rnd.randint(0, 2)), text(rnd.randint(1, 40))])) for i in range(60)]
    docs += [(100, docs[3][1]), (101, ""), (102, "é" * 700), (103, "é" * 700 + " x")]
    got = sorted((r.id, r.start, r.end, r.words, r.run_words, r.first_id, r.kept) for r in chunks.repeats(frame(spark, docs)).collect())
    assert got == plain_repeats(docs) and len(got) > 40
    pairs = [text(51) for _ in range(400)]
    docs = [(2 * i + k, f"{text(30)} {p} {text(30)}") for i, p in enumerate(pairs) for k in (0, 1)]
    found = {r.id for r in chunks.repeats(frame(spark, docs)).select("id").collect()}
    assert len(found) >= 0.985 * len(docs)
    clean = [(i, text(120)) for i in range(400)]
    assert chunks.repeats(frame(spark, clean)).count() == 0


def test_items_are_compared_by_folded_characters(monkeypatch):
    item = "Où est la bibliothèque municipale de Besançon, s'il vous plaît ?"
    index = decontaminate.Index([(7, item.encode())], 0.06)
    texts = [f"avant {item.upper()} après", item.replace("è", "x").replace("ç", "y"), item.replace(" ", " \n"), "ab" * 300]
    assert [(d, i, n) for d, i, _, _, n in sorted(index.search([t.encode() for t in texts]))] == [(0, 7, 0), (1, 7, 2), (2, 7, 0)]
    loop = decontaminate.Index([(1, b"ab" * 60), (2, b"ab" * 40 + b"c" + b"ab" * 20)], 0.06)
    raw = [b"ab" * 500, b"x" + b"ba" * 200, b"ab" * 45 + b"c" + b"ab" * 45]
    want = sorted(loop.search(raw))
    monkeypatch.setattr(decontaminate, "POSTINGS", 50)
    assert sorted(loop.search(raw)) == want and want
