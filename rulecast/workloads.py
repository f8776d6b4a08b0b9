"""Rule bases of one type, built without parsing, and what they should look like."""

from __future__ import annotations

from collections.abc import Iterable

from .plans.graph import Catalog
from .schema import star_registry


def oid(keys: Iterable[int], **options: bool) -> Catalog:
    """Identity rules for order headers."""
    c = Catalog(star_registry(), **options)
    for i in keys:
        c.subscribe("S", f"oid{i}", ends=[c.trigger("OrderHeader", "@self", "=", "str", f"order/{i}#head")])
    return c


def comp(limits: Iterable[float], cls: str = "OrderFacts", prop: str = "o_totalprice", **options: bool) -> Catalog:
    """A numeric property above a constant, one rule per constant."""
    c = Catalog(star_registry(), **options)
    for i, v in enumerate(limits):
        c.subscribe("S", f"comp{i}", ends=[c.trigger(cls, prop, ">", "num", v)])
    return c


def path(keys: Iterable[int], **options: bool) -> Catalog:
    """Headers whose facts have a given key: a bare trigger shared by all, one trigger and one join rule each."""
    c = Catalog(star_registry(), **options)
    for i in keys:
        c._salt = "" if c.share else f"path{i}|"
        end = c.ref(c.trigger("OrderHeader"), "facts", "out", c.trigger("OrderFacts", "o_orderkey", "=", "num", i))
        c.subscribe("S", f"path{i}", ends=[end])
    c._salt = ""
    return c


def join(keys: Iterable[int], **options: bool) -> Catalog:
    """A text condition on the header and two conditions on its facts, one of them unique."""
    c = Catalog(star_registry(), **options)
    for i in keys:
        c._salt = "" if c.share else f"join{i}|"
        facts = c.same(c.trigger("OrderFacts", "one", "=", "num", 1), c.trigger("OrderFacts", "o_orderkey", "=", "num", i))
        end = c.ref(c.trigger("OrderHeader", "o_orderpriority", "contains", "str", "-"), "facts", "out", facts)
        c.subscribe("S", f"join{i}", ends=[end])
    c._salt = ""
    return c


#: Rules over all classes of the given tables.
NATURAL = {
    "rich": "FROM OrderHeader h WHERE h.customer.c_acctbal > 5000 SEND h",
    "rich_building": "FROM OrderHeader h WHERE h.customer.c_acctbal > 5000 AND h.customer.c_mktsegment = 'BUILDING' SEND h",
    "rich_building_urgent": "FROM OrderHeader h WHERE h.customer.c_acctbal > 5000 AND h.customer.c_mktsegment = 'BUILDING' AND h.o_orderpriority contains 'URGENT' SEND h",
    "asia_events": "FROM Event e WHERE e.user.nation.region.r_name = 'ASIA' SEND e",
    "system_turn": "FROM Conversation c WHERE c.turns?.role = 'system' SEND c",
    "user_and_long": "FROM Conversation c WHERE c.turns?.role = 'user' AND c.turns?.length > 400 SEND c",
    "net_pages": "FROM Page p WHERE p.url contains 'example.net' SEND p",
    "good_docs": "FROM Doc d WHERE d.lang = 'en' AND d.n_chars > 1000 AND d.label.quality = 1 AND d.label.toxic = 0 SEND d",
    "richer_supplier": "FROM Customer c, Supplier s WHERE c.nation = s.nation AND s.s_acctbal > c.c_acctbal SEND c",
    "holds_item": "FROM Doc d, BenchItem b WHERE d.text contains b.text SEND d",
    "big_purchase": "FROM Event e WHERE e.event_type = 'purchase' AND e.value > 100 SEND e",
    "flagship": "FROM LineItem l WHERE l.order.o_orderpriority = '1-URGENT' AND l.part.p_size < 10 AND l.supplier.s_acctbal > 0 AND l.l_quantity >= 40 SEND l",
}


def shape(c: Catalog) -> tuple[int, int, int, int]:
    """(triggers, join rules, groups, height)."""
    return len(c.triggers), len(c.joins), len(c.groups), c.height
