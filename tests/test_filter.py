"""The worked example, operators, the cascade and its variants."""

import pytest
from pyspark.sql import functions as F

from rulecast import metrics
from rulecast.operators import baselines, cascade, publish
from rulecast.operators.atoms import decompose
from rulecast.operators.edge import evaluate
from rulecast.operators.match import affected_triggers
from rulecast.operators.state import World
from rulecast.plans import catalog as files
from rulecast.plans.graph import Catalog
from rulecast.sources.documents import flatten_nested, read_json, read_xml

from .test_language import HOSTS, RULE

SPEC = "uri string, ram long, clock long"
HOST = "uri string, name string, port long, spec string"


def hosts(spark, ram=96, spec_uri="d1#s"):
    return World(spark, HOSTS, {"Host": spark.createDataFrame([("d1#h", "n7.lab.example.org", 8080, spec_uri)], HOST), "HostSpec": spark.createDataFrame([(spec_uri, ram, 700)], SPEC)})


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def test_worked_example(spark):
    w = hosts(spark)
    assert decompose(w).count() == 7
    c = Catalog(HOSTS)
    c.subscribe("S", "r", RULE)
    r = cascade.run(w, c, count=True)
    assert [d.count() for d in r.levels] == [3, 1, 1]
    assert r.rounds <= c.height
    assert rows(publish.route(r.matches, c)) == [("S", "r", "d1#h")]
    assert [d.count() for d in cascade.run(hosts(spark, 32), c).levels] == [2, 0, 0]
    assert rows(evaluate(hosts(spark, 96, "other#s"), RULE)) == [("d1#h",)]


def test_nested_json_and_xml_documents(spark, tmp_path):
    (tmp_path / "j").mkdir()
    (tmp_path / "j/a.json").write_text('{"doc_uri": "d1", "id": "h", "name": "n7.lab.example.org", "port": 8080, "spec": {"id": "s", "ram": 96, "clock": 700}}\n')
    (tmp_path / "a.xml").write_text('<all><host><doc_uri>d1</doc_uri><id>h</id><name>n7.lab.example.org</name><port>8080</port><spec><id>s</id><ram>96</ram><clock>700</clock></spec></host></all>')
    schema = "doc_uri string, id string, name string, port long, spec struct<id:string,ram:long,clock:long>"
    want = rows(decompose(hosts(spark)).drop("value_num"))
    for df in (read_json(spark, str(tmp_path / "j"), schema), read_xml(spark, str(tmp_path / "a.xml"), "host", schema)):
        frames = flatten_nested(df, "Host", HOSTS)
        assert rows(decompose(World(spark, HOSTS, frames)).drop("value_num")) == want


def test_edge_values(spark):
    s = spark.createDataFrame([("a#1", "x'y", None, None), ("a#2", None, 5, "gone#s"), ("a#3", "ü%", -1, "a#9")], HOST)
    w = World(spark, HOSTS, {"Host": s, "HostSpec": spark.createDataFrame([("a#9", None, 3)], SPEC)})
    q = lambda cond: [u for (u,) in rows(evaluate(w, f"FROM Host h WHERE {cond} SEND h"))]
    assert q("h.name = 'x''y'") == ["a#1"]
    assert q("h.name contains ''") == ["a#1", "a#3"]
    assert q("h.name contains 'ü%'") == ["a#3"]
    assert q("h.port != 5") == ["a#3"]  # a missing property differs from nothing
    assert q("h.spec.clock > 0") == ["a#3"]  # a dangling reference leads nowhere
    assert q("h.spec.ram > 0") == []
    assert q("h.port = -1 OR h.port = 5") == ["a#2", "a#3"]
    assert q("NOT (h.port = 5 OR h.name contains 'zz')") == ["a#3"]


def test_sets_are_existential(spark):
    w = World(spark, HOSTS, {"Host": spark.createDataFrame([("a#1", ["x", "y"]), ("a#2", ["x"]), ("a#3", None), ("a#4", [])], "uri string, tags array<string>")})
    assert rows(evaluate(w, "FROM Host h WHERE h.tags? = 'x' AND h.tags? = 'y' SEND h")) == [("a#1",)]
    assert rows(evaluate(w, "FROM Host h WHERE h.tags? != 'x' SEND h")) == [("a#1",)]
    with pytest.raises(ValueError):
        HOSTS.bind("Host", spark.createDataFrame([("a", "x")], "uri string, tags string"))


def many_hosts(spark, n=60):
    h = spark.range(n).select(F.format_string("d%d#h", "id").alias("uri"), F.concat(F.lit("n"), F.col("id") % 7).alias("name"), (F.col("id") % 11).alias("port"), F.format_string("d%d#s", F.col("id") % 20).alias("spec"))
    s = spark.range(20).select(F.format_string("d%d#s", "id").alias("uri"), (F.col("id") * 10).alias("ram"), (F.col("id") % 3).alias("clock"))
    return World(spark, HOSTS, {"Host": h, "HostSpec": s})


SET = {
    "a": "FROM Host h WHERE h.spec.ram > 60 AND h.name contains '3' SEND h",
    "b": "FROM Host h WHERE h.port <= 4 AND h.spec.clock = 1 SEND h",
    "c": "FROM Host h, HostSpec s WHERE h.port > s.clock AND s.ram >= 180 SEND h",
    "d": "FROM HostSpec s, Host h WHERE h.spec = s AND h.port = 3 SEND s",
    "e": "FROM Host h, Host g WHERE h.spec = g.spec AND g.port > h.port SEND h",
    "f": "FROM Host h WHERE h.port < 2 OR h.name = 'n5' SEND h",
    "g": "FROM Host h, HostSpec s WHERE h.port != s.clock AND s.ram < 20 SEND h",
    "h": "FROM Host h, Host g WHERE g.name contains h.name AND g.port = 9 SEND h",
}


def test_engine_equals_direct_evaluation_in_every_variant(spark):
    w = many_hosts(spark)
    want = rows(baselines.evaluate_all(w, SET, HOSTS))
    for make in ({}, {"share": False}, {"order": "pairwise_shared"}, {"order": "by_selectivity"}, {"conjunction": "k_ary"}):
        c = Catalog(HOSTS, **make)
        for k, t in SET.items():
            c.subscribe("S", k, t)
        for how in ({}, {"groups": False}, {"delta": "full"}, {"matcher": "columnar"}, {"matcher": "sorted"}):
            if make and how or how.get("groups") is False and make:
                continue
            assert rows(publish.route(cascade.run(w, c, **how).matches, c).select("rule_name", "uri")) == want, (make, how)


def test_cyclic_rule(spark):
    w = many_hosts(spark)
    text = "FROM Host h, Host g, HostSpec s WHERE h.spec = s AND g.spec = s AND h.name = g.name AND g.port > h.port SEND h"
    h = [r for r in w.frames["Host"].collect()]
    want = sorted({(x.uri,) for x in h for y in h if x.spec == y.spec and x.name == y.name and y.port > x.port})
    assert rows(evaluate(w, text)) == want


def test_contains_strategies_agree(spark):
    w = World(spark, HOSTS, {"Host": spark.createDataFrame([(f"d#{i}", f"{'ab' * (i % 4)}x{i}yz") for i in range(80)], "uri string, name string")})
    c = Catalog(HOSTS)
    for i in range(70):
        c.subscribe("S", f"r{i}", ends=[c.trigger("Host", "name", "contains", "str", f"x{i}")])
    c.subscribe("S", "short", ends=[c.trigger("Host", "name", "contains", "str", "b")])
    assert rows(affected_triggers(w, c, text="grams")) == rows(affected_triggers(w, c, text="join"))


def test_subclasses(spark):
    from rulecast.schema import ClassSpec, Prop, Registry

    reg = Registry(ClassSpec("Thing", {"n": Prop("num")}), ClassSpec("Box", {"n": Prop("num")}, parent="Thing"))
    w = World(spark, reg, {"Thing": spark.createDataFrame([("t", 1)], "uri string, n long"), "Box": spark.createDataFrame([("b", 2)], "uri string, n long")})
    assert rows(evaluate(w, "FROM Thing t WHERE t.n > 0 SEND t")) == [("b",), ("t",)]
    assert rows(evaluate(w, "FROM Box t WHERE t.n > 0 SEND t")) == [("b",)]


def test_catalog_files(spark, tmp_path):
    c = Catalog(HOSTS)
    for k, t in SET.items():
        c.subscribe("S", k, t)
    files.save(spark, c, str(tmp_path / "cat"))
    got = files.load(spark, str(tmp_path / "cat"))
    assert got["atomic_rules"].count() == len(c.atomic) and got["trigger_index"].count() == len(c.triggers)
    assert got["rule_groups"].count() == len(c.groups) and got["rule_edges"].count() == len(c.edges())
    merged = files.merge_bulk(got["atomic_rules"], files.tables(spark, c)["atomic_rules"])
    assert merged.count() == len(c.atomic)


def test_no_cartesian_products_in_the_engine(spark):
    c = Catalog(HOSTS)
    for k in SET:
        c.subscribe("S", k, SET[k])
    c.subscribe("S", "not held", "FROM Host h, Host g WHERE NOT g.name contains h.name AND g.port = 9 SEND h")
    for i in range(3000):  # more constants than are broadcast for a join
        c.subscribe("S", f"gt{i}", ends=[c.trigger("Host", "port", ">", "num", i / 300)])
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        plan = cascade.run(many_hosts(spark), c, keep=False).matches._jdf.queryExecution().toString()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
    assert "SortMergeJoin [property" not in plan and "SortMergeJoin [cls#" not in plan.replace(", property#", "")


ORDERS = [(">", "<"), (">=", "<="), ("<", "<"), (">", ">="), ("!=", "<"), ("<=", "!="), ("!=", "!=")]


@pytest.mark.parametrize("ops", ORDERS)
def test_two_orders_between_variables(spark, ops):
    import operator
    import random

    test = {">": operator.gt, ">=": operator.ge, "<": operator.lt, "<=": operator.le, "!=": operator.ne}
    draw = random.Random(str(ops))
    for n, top, limit in ((0, 1, -1), (60, 4, 1), (300, 200, 20)):
        data = [(f"d{i}#s", draw.choice([None, *range(top)]), draw.choice([None, *range(top)])) for i in range(n)]
        w = World(spark, HOSTS, {"HostSpec": spark.createDataFrame(data, SPEC)})
        got = rows(evaluate(w, f"FROM HostSpec a, HostSpec b WHERE a.ram {ops[0]} b.ram AND a.clock {ops[1]} b.clock AND b.ram > {limit} SEND a"))
        full = [d for d in data if None not in d]
        want = [(u,) for u, x, y in full if any(r > limit and test[ops[0]](x, r) and test[ops[1]](y, c) for _, r, c in full)]
        assert got == sorted(want) and bool(want) == bool(n)


def test_two_orders_need_no_nested_loop(spark):
    data = [(f"d{i}#s", i * 7 % 50, i * 3 % 40) for i in range(100)]
    w = World(spark, HOSTS, {"HostSpec": spark.createDataFrame(data, SPEC)})
    c = Catalog(HOSTS)
    c.subscribe("S", "r", "FROM HostSpec a, HostSpec b WHERE a.ram > b.ram AND a.clock < b.clock SEND a")
    assert {a.kind for a in c.joins} == {"MULTI"}
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        plan = cascade.run(w, c, keep=False).matches._jdf.queryExecution().toString()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan


def test_registration_is_linear():
    import time

    from rulecast import workloads

    def seconds(n):
        began = time.process_time()
        c = workloads.join(range(n))
        assert workloads.shape(c) == (n + 2, 2 * n, 2, 2)
        for i in range(n):
            c.unsubscribe("S", f"join{i}")
        assert not c.atomic and not c.needed
        return time.process_time() - began

    seconds(1000)
    assert seconds(40_000) < 8 * seconds(10_000)


@pytest.mark.parametrize("op", [">", ">=", "<", "<=", "!="])
def test_many_constants_by_ranks(spark, monkeypatch, op):
    from rulecast.operators import match

    c = Catalog(HOSTS)
    limits = [i / 2 for i in range(40)] + [3.5]
    for i, v in enumerate(limits):
        c.subscribe("S", f"r{i}", ends=[c.trigger("Host", "port", op, "num", v)])
    w = many_hosts(spark)
    want = rows(affected_triggers(w, c))
    monkeypatch.setattr(match, "INDEX_BYTES", 1)
    monkeypatch.setattr(match, "SORTED_MOST", 7)
    c.memo.clear()
    assert rows(affected_triggers(w, c)) == want
    assert len(want) == len(set(want)) > 0


def test_large_indexes_pass_in_slices(spark, monkeypatch):
    from rulecast.operators import match

    c = Catalog(HOSTS)
    for i in range(12):
        for op in ("!=", "not contains", "in text", "not in text", "contains", "="):
            c.subscribe("S", f"{op}{i}", ends=[c.trigger("Host", "name", op, "str", f"n{i}")])
    w = many_hosts(spark)
    want = rows(affected_triggers(w, c, text="join"))
    monkeypatch.setattr(match, "INDEX_BYTES", 100)
    c.memo.clear()
    assert rows(affected_triggers(w, c, text="grams")) == want


def test_contains_between_values_of_all_lengths(spark):
    names = ["", "a", "b", "é", "aé", "ab", "abc", "xabcdefgh", "abcdefgh", "abcdefghijklmnop", "zzabcdefghijklmnopé", "é" * 9]
    w = World(spark, HOSTS, {"Host": spark.createDataFrame([(f"d#{i}", n, i % 3) for i, n in enumerate(names)], "uri string, name string, port long")})
    for text, test in (
        ("FROM Host h, Host g WHERE g.name contains h.name AND g.port = 1 SEND h", lambda x, y: x in y),
        ("FROM Host h, Host g WHERE h.name contains g.name AND g.port = 1 SEND h", lambda x, y: y in x),
        ("FROM Host h, Host g WHERE NOT g.name contains h.name AND g.port = 1 SEND h", lambda x, y: x not in y),
        ("FROM Host h, Host g WHERE NOT h.name contains g.name AND g.port = 1 SEND h", lambda x, y: y not in x),
    ):
        want = sorted({(f"d#{i}",) for i, x in enumerate(names) for j, y in enumerate(names) if j % 3 == 1 and test(x, y)})
        assert rows(evaluate(w, text)) == want, text


def test_metrics(spark):
    c = Catalog(HOSTS)
    c.subscribe("S", "a", SET["a"])
    r = metrics.registration("X", many_hosts(spark), c, 60)
    assert r.rounds == c.height and r.out_rows > 0 and r.avg_ms_per_doc * 60 == pytest.approx(r.total_ms)
    assert metrics.sharing(c, c)["ratio"] == 1


def test_empty_batch_and_unknown_class(spark):
    c = Catalog(HOSTS)
    c.subscribe("S", "a", SET["a"])
    w = many_hosts(spark)
    empty = World(spark, HOSTS, {k: d.limit(0) for k, d in w.frames.items()})
    assert cascade.run(empty, c).matches.count() == 0
    with pytest.raises(ValueError):
        World(spark, HOSTS, {"Nope": w.frames["Host"]})


def test_rules_in_bulk(spark):
    from rulecast.plans.lang import checked_in_bulk

    df = spark.createDataFrame([("a", SET["a"]), ("d", SET["d"]), ("x", "FROM Host h WHERE h.nope = 1 SEND h")], "name string, text string")
    got = {r.name: (r.cls, r.error) for r in checked_in_bulk(df, HOSTS).collect()}
    assert got["a"] == ("Host", None) and got["d"] == ("HostSpec", None) and "nope" in got["x"][1]
