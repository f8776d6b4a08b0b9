"""Parsing, checks, normal forms, atomic rules and the graph, without Spark."""

import itertools

import pytest

from rulecast import workloads as wl
from rulecast.plans import lang
from rulecast.plans.graph import Catalog
from rulecast.plans.normalize import normalize
from rulecast.schema import ClassSpec, Prop, Registry, star_registry

HOSTS = Registry(ClassSpec("Host", {"name": Prop("str"), "port": Prop("num"), "tags": Prop("str", multi=True), "spec": Prop("ref", "HostSpec")}), ClassSpec("HostSpec", {"ram": Prop("num"), "clock": Prop("num")}))
RULE = "FROM Host h WHERE h.name contains 'example.org' AND h.spec.ram > 64 AND h.spec.clock > 500 SEND h"


@pytest.mark.parametrize(
    ("text", "part"),
    [
        ("FROM Host h WHERE h.nme = 'x' SEND h", "no property nme"),
        ("FROM Nothing h SEND h", "unknown class"),
        ("FROM Host h SEND x", "unknown variable"),
        ("FROM Host h WHERE h.name > 'a' SEND h", "no order"),
        ("FROM Host h WHERE h.name = 5 SEND h", "compared"),
        ("FROM Host h WHERE h.tags = 'a' SEND h", "needs '?'"),
        ("FROM Host h WHERE h.name? = 'a' SEND h", "takes no '?'"),
        ("FROM Host h WHERE h.name.x = 'a' SEND h", "follows a literal"),
        ("FROM Host h WHERE h.port = SEND h", "expected"),
        ("FROM Host h WHERE h.port # 3 SEND h", "unexpected"),
        ("FROM Host h, HostSpec s SEND h", "aren't joined"),
        ("FROM Host h WHERE NOT h.tags? = 'a' SEND h", "NOT above"),
    ],
)
def test_errors(text, part):
    with pytest.raises(ValueError, match=part.replace("?", r"\?")):
        Catalog(HOSTS).define("r", text)


def test_error_has_a_place():
    with pytest.raises(lang.RuleError) as e:
        lang.parse("FROM Host h WHERE h.port ! 3 SEND h")
    assert e.value.at == 25


def test_quotes_and_numbers():
    r = lang.parse("FROM Host h WHERE h.name = 'it''s' AND -1.5e2 < h.port SEND h")
    assert r.cond.args[0].right.value == "it's" and r.cond.args[1].left.value == -150.0


def test_worked_rule_has_three_triggers_and_two_joins():
    c = Catalog(HOSTS)
    c.subscribe("S", "r", RULE)
    assert wl.shape(c) == (3, 2, 2, 2)
    assert sorted(a.kind for a in c.joins) == ["REF", "SAME"]
    assert len(c.edges()) == 4 and all(len(a.parents) == 2 for a in c.joins)


def test_similar_rules_share_a_group():
    c = Catalog(HOSTS)
    c.subscribe("S", "a", "FROM Host h WHERE h.spec.ram > 64 SEND h")
    c.subscribe("S", "b", "FROM Host x WHERE x.spec.clock > 500 SEND x")
    assert wl.shape(c) == (3, 2, 1, 1)


def test_order_and_names_do_not_matter():
    preds = ["h.name contains 'example.org'", "h.spec.ram > 64", "500 < h.spec.clock", "h.spec.ram > 6.4e1"]
    ends = set()
    for p in itertools.permutations(preds):
        c = Catalog(HOSTS)
        ends |= set(c.define("r", f"FROM Host h WHERE {' AND '.join(p)} SEND h"))
    c = Catalog(HOSTS)
    ends |= set(c.define("q", "FROM HostSpec zz, Host yy WHERE yy.spec = zz AND zz.ram > 64 AND zz.clock > 500 AND yy.name contains 'example.org' SEND yy"))
    assert len(ends) == 1


def test_registering_twice_adds_nothing_and_unsubscribing_undoes():
    c = Catalog(HOSTS)
    c.subscribe("E1", "r", RULE)
    n = set(c.atomic)
    assert c.subscribe("E4", "same", RULE.replace(" h", " g").replace("h.", "g.")) == []
    c.subscribe("E1", "other", "FROM Host h WHERE h.port > 80 SEND h")
    c.unsubscribe("E1", "other")
    c.unsubscribe("E4", "same")
    assert set(c.atomic) == n
    c.unsubscribe("E1", "r")
    assert not c.atomic


def test_sharing_switched_off():
    assert len(wl.join(range(10)).atomic) == 12 + 20
    assert len(wl.join(range(10), share=False).atomic) == 50


def test_graph_is_acyclic_and_levels_rise():
    c = Catalog(star_registry())
    for k, t in wl.NATURAL.items():
        c.subscribe("S", k, t)
    for a in c.joins:
        assert all(c.atomic[p].level < a.level for p in a.parents)
    assert c.height <= 6


def test_contradictions_and_tautologies():
    r = lang.parse("FROM Host h WHERE h.port > 7 AND h.port < 5 SEND h")
    assert normalize(r, HOSTS) == []
    r = lang.parse("FROM Host h WHERE h.tags? = 'a' AND h.tags? = 'b' SEND h")
    assert len(normalize(r, HOSTS)) == 1
    r = lang.parse("FROM Host h WHERE 1 > 2 OR h.port = 1 SEND h")
    assert len(normalize(r, HOSTS)) == 1


def test_shared_prefix_is_one_variable_and_any_is_not():
    n = normalize(lang.parse(RULE), HOSTS)[0]
    assert len(n.vars) == 2
    n = normalize(lang.parse(wl.NATURAL["user_and_long"]), star_registry())[0]
    assert len(n.vars) == 3


def test_rule_shapes_of_the_workloads():
    assert wl.shape(wl.oid(range(9))) == (9, 0, 0, 0)
    assert wl.shape(wl.comp(range(9))) == (9, 0, 0, 0)
    assert wl.shape(wl.path(range(9))) == (10, 9, 1, 1)
    assert wl.shape(wl.join(range(9))) == (11, 18, 2, 2)
