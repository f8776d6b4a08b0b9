"""Updates, deletions, hubs and edges against recomputation."""

import random

import pytest

from pyspark.sql import functions as F

from rulecast.operators import baselines, cascade, change, publish
from rulecast.operators.edge import Edge, cache_ratio
from rulecast.operators.hub import Hub
from rulecast.operators.state import World
from rulecast.plans.graph import Catalog
from rulecast.schema import ClassSpec, Prop, Registry

from .test_filter import rows

REG = Registry(
    ClassSpec("A", {"n": Prop("num"), "s": Prop("str"), "bs": Prop("ref", "B", multi=True), "c": Prop("ref", "C", strong=True)}),
    ClassSpec("B", {"n": Prop("num"), "c": Prop("ref", "C")}),
    ClassSpec("C", {"n": Prop("num"), "s": Prop("str")}),
)
RULES = {
    "multi": "FROM A a WHERE a.bs?.n > 5 SEND a",
    "deep": "FROM A a WHERE a.bs?.c.n > 4 AND a.n < 8 SEND a",
    "back": "FROM C c, A a WHERE a.c = c AND a.n > 3 SEND c",
    "value": "FROM A a, C c WHERE a.n > c.n AND c.s = 'x' SEND a",
    "same": "FROM A a WHERE a.n > 2 AND a.s contains 'y' SEND a",
    "parallel": "FROM A a, C c WHERE a.c = c AND a.n > c.n SEND a",
    "equal": "FROM A a, B b WHERE a.c = b.c AND b.n < 4 SEND a",
}


def make(spark, rnd, n=8):
    a = [(f"a{i}", rnd.randrange(10), rnd.choice("xyz") + rnd.choice("xyz"), [f"b{rnd.randrange(n)}" for _ in range(rnd.randrange(4))], f"c{rnd.randrange(n)}") for i in range(n) if rnd.random() < 0.85]
    b = [(f"b{i}", rnd.randrange(10), f"c{rnd.randrange(n)}") for i in range(n) if rnd.random() < 0.85]
    c = [(f"c{i}", rnd.randrange(10), rnd.choice("xyz")) for i in range(n) if rnd.random() < 0.85]
    return {"A": a, "B": b, "C": c}


SCHEMAS = {"A": "uri string, n long, s string, bs array<string>, c string", "B": "uri string, n long, c string", "C": "uri string, n long, s string"}


def frames(spark, data):
    return {k: spark.createDataFrame(v, SCHEMAS[k]).coalesce(1) for k, v in data.items()}


def some_change(rnd, data, spark):
    other = make(spark, rnd)
    out = {}
    for k, old in data.items():
        new = {r[0]: r for r in other[k]}
        out[k] = []
        for r in old:
            x = rnd.random()
            if x < 0.15:
                continue  # deleted
            out[k].append(new[r[0]] if x < 0.45 and r[0] in new else r)
        out[k] += [r for u, r in new.items() if u not in {o[0] for o in old} and rnd.random() < 0.5]
    return out


def test_three_passes_equal_recomputation(spark):
    rnd = random.Random(5)
    c = Catalog(REG)
    for k, t in RULES.items():
        c.subscribe("S", k, t)
    for _ in range(2):
        data = make(spark, rnd)
        old = World(spark, REG, frames(spark, data))
        new = World(spark, REG, frames(spark, some_change(rnd, data, spark)))
        store = change.stored(cascade.run(old, c).matches)
        assert rows(publish.route(store, c).select("rule_name", "uri")) == rows(baselines.evaluate_all(old, RULES, REG))
        got = change.apply_batch(old, new, store, c)
        want = cascade.run(new, c).matches.distinct()
        assert rows(got.store) == rows(want)
        assert set(rows(store)) - set(rows(got.store)) <= set(rows(got.candidates))


def test_second_supporter_keeps_a_match(spark):
    c = Catalog(REG)
    c.subscribe("S", "r", RULES["multi"])
    a = [("a1", 1, "x", ["b1", "b2"], "c1")]
    old = World(spark, REG, frames(spark, {"A": a, "B": [("b1", 9, "c1"), ("b2", 9, "c1")], "C": [("c1", 1, "x")]}))
    new = World(spark, REG, frames(spark, {"A": a, "B": [("b1", 0, "c1"), ("b2", 9, "c1")], "C": [("c1", 1, "x")]}))
    store = change.stored(cascade.run(old, c).matches)
    got = change.apply_batch(old, new, store, c)
    ends = cascade.end_matches(got.store, c)
    assert rows(ends.select("uri")) == [("a1",)]
    assert got.rederived.count() == 1
    assert rows(change.diff(old, new)) == [("b1", "updated")]


def test_unchanged_registration_says_nothing(spark):
    rnd = random.Random(9)
    data = make(spark, rnd)
    hub = Hub(spark, REG)
    hub.subscribe("E1", RULES)
    first = hub.register(frames(spark, data), batch_id=0)
    assert set(r.kind for r in first.collect()) == {"ADD"}
    assert hub.register(frames(spark, data), batch_id=1).count() == 0
    assert hub.register(frames(spark, some_change(rnd, data, spark)), batch_id=1).count() == 0  # the id is known


def test_hub_notifies_and_edges_see_their_cache(spark):
    hub = Hub(spark, REG)
    hub.subscribe("E1", {"r": "FROM A a WHERE a.c.n > 4 SEND a", "s": "FROM A a WHERE a.s = 'zz' SEND a"})
    data = {"A": [("a1", 1, "x", [], "c1"), ("a2", 1, "zz", [], "c1"), ("a3", 1, "x", [], "c2")], "B": [("b1", 1, "c1")], "C": [("c1", 9, "x"), ("c2", 1, "x")]}
    assert rows(hub.register(frames(spark, data))) == [("E1", "ADD", "a1"), ("E1", "ADD", "a2")]
    assert rows(hub.cache()) == [("E1", "a1", "match"), ("E1", "a2", "match"), ("E1", "c1", "strong")]
    notes = hub.register({"C": spark.createDataFrame([("c1", 2, "x"), ("c2", 8, "x")], SCHEMAS["C"])})
    # a1 stops matching; a2 stays by its other rule and what it keeps has changed; a3 is new
    assert rows(notes) == [("E1", "ADD", "a3"), ("E1", "REFRESH", "a2"), ("E1", "REMOVE", "a1")]
    edge = Edge(hub, "E1")
    assert rows(edge.query("FROM A a SEND a")) == [("a2",), ("a3",)]
    assert rows(edge.query("FROM C c WHERE c.n > 0 SEND c")) == [("c1",), ("c2",)]
    edge.register_local({"A": spark.createDataFrame([("l1", 1, "x", [], "c2", "local:E1")], SCHEMAS["A"] + ", scope string")})
    assert rows(edge.query("FROM A a WHERE a.c.n = 8 SEND a")) == [("a3",), ("l1",)]
    assert "l1" not in {r.uri for r in hub.world.frames["A"].collect()}
    assert cache_ratio(hub, "E1").first().n_cached == 4
    assert rows(hub.remove(spark.createDataFrame([("a2",)], "uri string"))) == [("E1", "REMOVE", "a2")]
    assert rows(hub.subscribe("E2", {"all": "FROM B b SEND b"})) == [("E2", "ADD", "b1")]
    before = set(hub.catalog.atomic)
    hub.subscribe("E3", {"again": "FROM A z WHERE z.c.n > 4 SEND z"})
    assert set(hub.catalog.atomic) == before
    assert rows(hub.unsubscribe("E1", "r")) == [("E1", "REMOVE", "a3")]


def test_local_metadata_stays_off_the_hub(spark):
    hub = Hub(spark, REG)
    hub.subscribe("E1", {"r": "FROM C c SEND c"})
    df = spark.createDataFrame([("c1", 1, "x", "global"), ("c2", 1, "x", "local:E2"), ("c3", 1, "x", None)], SCHEMAS["C"] + ", scope string")
    assert rows(hub.register({"C": df})) == [("E1", "ADD", "c1"), ("E1", "ADD", "c3")]


def test_strong_closure_and_garbage(spark):
    links = spark.createDataFrame([("a", "p", "b"), ("b", "p", "c"), ("c", "p", "a"), ("d", "p", "c")], "src string, property string, dst string")
    roots = spark.createDataFrame([("S", "a")], "subscriber_id string, uri string")
    assert rows(publish.strong_closure(roots, links)) == [("S", "a", 0), ("S", "b", 1), ("S", "c", 2)]
    cache = spark.createDataFrame([("S", u) for u in "abcd"], "subscriber_id string, uri string")
    assert rows(publish.collect_garbage(cache, roots, links)) == [("S", "d")]


def test_strong_closure_has_no_depth_limit(spark):
    chain = [f"u{i:02}" for i in range(13)]
    links = spark.createDataFrame([(a, "p", b) for a, b in zip(chain, [*chain[1:], chain[0]])], "src string, property string, dst string")
    roots = spark.createDataFrame([("S", "u00")], "subscriber_id string, uri string")
    assert rows(publish.strong_closure(roots, links)) == [("S", u, i) for i, u in enumerate(chain)]
    cache = spark.createDataFrame([("S", u) for u in [*chain, "x"]], "subscriber_id string, uri string")
    assert rows(publish.collect_garbage(cache, roots, links)) == [("S", "x")]


def test_lists_and_lifetimes(spark):
    cache = spark.createDataFrame([("S", "a", 1), ("T", "a", 9), ("S", "b", 9)], "subscriber_id string, uri string, last_seen int")
    lists = baselines.cachers_list(cache)
    changes = spark.createDataFrame([("a", "updated"), ("b", "deleted"), ("z", "updated")], "uri string, kind string")
    assert rows(baselines.notify_cachers(lists, changes)) == [("S", "REFRESH", "a"), ("S", "REMOVE", "b"), ("T", "REFRESH", "a")]
    alive = baselines.ttl(cache, 10, 5)
    truth = spark.createDataFrame([("S", "a"), ("T", "a")], "subscriber_id string, uri string")
    assert rows(baselines.staleness(alive, truth)) == [("missing", 1), ("stale", 1)]


def test_one_pass_is_enough_for_inserts_only(spark):
    rnd = random.Random(3)
    data = make(spark, rnd)
    c = Catalog(REG)
    for k in ("deep", "value", "equal"):
        c.subscribe("S", k, RULES[k])
    part = {k: v[: len(v) // 2] for k, v in data.items()}
    old, new = World(spark, REG, frames(spark, part)), World(spark, REG, frames(spark, data))
    store = change.stored(cascade.run(old, c).matches)
    one, three = change.apply_batch(old, new, store, c, mode="insert_only"), change.apply_batch(old, new, store, c)
    assert rows(one.store) == rows(three.store) == rows(cascade.run(new, c).matches.distinct())
    assert three.candidates.where(F.lit(True)).count() == 0


def test_state_survives_on_disk(spark, tmp_path):
    hub = Hub(spark, REG)
    hub.subscribe("E1", {"r": "FROM C c WHERE c.n > 4 SEND c"})
    hub.register({"C": spark.createDataFrame([("c1", 9, "x"), ("c2", 1, "x")], SCHEMAS["C"])}, batch_id=7)
    path = str(tmp_path / "state")
    assert hub.save(path) == 0
    again = Hub.load(spark, REG, path)
    assert rows(again.cache()) == rows(hub.cache()) == [("E1", "c1", "match")]
    assert again.register({"C": spark.createDataFrame([("c2", 9, "x")], SCHEMAS["C"])}, batch_id=7).count() == 0
    assert rows(again.register({"C": spark.createDataFrame([("c2", 9, "x")], SCHEMAS["C"])}, batch_id=8)) == [("E1", "ADD", "c2")]
    assert again.save(path) == 1
    again.views()
    assert spark.sql("SELECT count(*) FROM cache WHERE subscriber_id = 'E1'").first()[0] == 2


@pytest.mark.parametrize("change_it", [False, True])
def test_what_a_batch_writes_does_not_grow_with_the_base(spark, monkeypatch, change_it):
    from rulecast.operators import hub as hub_module
    from rulecast.operators import state

    written = []

    def counting(df, name="cut"):
        out = state.cut(df, name)
        written.append(out.count())
        return out

    totals = []
    for n in (40, 4000):
        hub = Hub(spark, REG)
        hub.subscribe("E1", {"r": "FROM A a WHERE a.c.n > 4 SEND a"})
        hub.register({"A": spark.createDataFrame([(f"a{i}", 1, "x", [], f"c{i}") for i in range(n)], SCHEMAS["A"]), "C": spark.createDataFrame([(f"c{i}", 9, "x") for i in range(n)], SCHEMAS["C"])})
        for module in (hub_module, change, cascade):
            monkeypatch.setattr(module, "cut", counting)
        written.clear()
        first = 0 if change_it else n
        batch = {"C": spark.createDataFrame([(f"c{i}", 1, "x") for i in range(first, first + 10)], SCHEMAS["C"])}
        if not change_it:
            batch["A"] = spark.createDataFrame([(f"a{i}", 1, "x", [], f"c{i - n}") for i in range(n, n + 10)], SCHEMAS["A"])
        notes = rows(hub.register(batch))
        assert len(notes) == 10 and {k for _, k, _ in notes} == ({"REMOVE"} if change_it else {"ADD"})
        totals.append(sum(written))
        monkeypatch.undo()
    assert totals[0] == totals[1]


def test_differences_are_merged_after_some_batches(spark, monkeypatch):
    from rulecast.operators import hub as hub_module

    monkeypatch.setattr(hub_module, "MERGE_EVERY", 2)
    hub = Hub(spark, REG)
    hub.subscribe("E1", {"r": "FROM C c WHERE c.n > 4 SEND c"})
    want = set()
    for b in range(5):
        hub.register({"C": spark.createDataFrame([(f"c{b}", 9, "x"), (f"c{b - 1}", 1, "x")], SCHEMAS["C"])}, batch_id=b)
        want = (want | {f"c{b}"}) - {f"c{b - 1}"}
        assert {u for _, u, _ in rows(hub.cache())} == want


def test_edge_names_may_hold_quotes(spark):
    hub = Hub(spark, REG)
    hub.subscribe("o'b", {"r": "FROM C c SEND c"})
    hub.register({"C": spark.createDataFrame([("c1", 9, "x")], SCHEMAS["C"])})
    assert rows(Edge(hub, "o'b").query("FROM C c SEND c")) == [("c1",)]
    assert tuple(cache_ratio(hub, "o'b").first()) == (1, 1)
