"""Driver queries of the filter engine, and the SQL that gives the same rows on the base tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import metrics
from . import workloads as wl
from .functions.uris import uri
from .operators import baselines, cascade, change, publish
from .operators.atoms import decompose
from .operators.edge import Edge, evaluate
from .operators.hub import Hub
from .operators.match import affected_triggers, rank_intervals, rank_ranges, sorted_constants
from .operators.state import World, cut, union
from .plans.graph import Catalog
from .schema import star_registry
from .sources.tables import Tables
from .streaming import stream

Query = Callable[[SparkSession, str], DataFrame]
REGISTRY = star_registry()


def world(spark: SparkSession, sf_dir: str, *classes: str, synth: int | None = None) -> World:
    return World(spark, REGISTRY, Tables(spark, sf_dir, synth).frames(*classes))


# -- one rule, its uris ------------------------------------------------------------------------------------------------

#: name: (classes, rule, SQL for the same uris)
RULES: dict[str, tuple[str, str, str]] = {
    "trig_any": ("Supplier", "FROM Supplier s SEND s", "SELECT 'supplier/' || s_suppkey || '#s' AS uri FROM supplier"),
    "trig_eq_str": ("Customer", "FROM Customer c WHERE c.c_mktsegment = 'BUILDING' SEND c", "SELECT 'customer/' || c_custkey || '#c' AS uri FROM customer WHERE c_mktsegment = 'BUILDING'"),
    "trig_eq_num": ("Part", "FROM Part p WHERE p.p_size = 10.0 SEND p", "SELECT 'part/' || p_partkey || '#p' AS uri FROM part WHERE p_size = 10"),
    "trig_uri": ("Customer", "FROM Customer c WHERE c = 'customer/7#c' SEND c", "SELECT 'customer/' || c_custkey || '#c' AS uri FROM customer WHERE c_custkey = 7"),
    "trig_ne": ("Event", "FROM Event e WHERE e.event_type != 'click' SEND e", "SELECT 'event/' || event_id || '#e' AS uri FROM events WHERE event_type <> 'click'"),
    "trig_lt": ("Supplier", "FROM Supplier s WHERE s.s_acctbal < 100 SEND s", "SELECT 'supplier/' || s_suppkey || '#s' AS uri FROM supplier WHERE s_acctbal < 100"),
    "trig_le": ("Part", "FROM Part p WHERE p.p_size <= 3 SEND p", "SELECT 'part/' || p_partkey || '#p' AS uri FROM part WHERE p_size <= 3"),
    "trig_gt": ("OrderFacts", "FROM OrderFacts f WHERE 400000 < f.o_totalprice SEND f", "SELECT 'order/' || o_orderkey || '#facts' AS uri FROM orders WHERE o_totalprice > 400000"),
    "trig_ge": ("Part", "FROM Part p WHERE p.p_size >= 48 SEND p", "SELECT 'part/' || p_partkey || '#p' AS uri FROM part WHERE p_size >= 48"),
    "trig_contains": ("Page", wl.NATURAL["net_pages"], "SELECT 'page/' || page_id || '#p' AS uri FROM pages WHERE contains(url, 'example.net')"),
    "trig_not_contains": ("Page", "FROM Page p WHERE NOT p.url contains 'example.net' SEND p", "SELECT 'page/' || page_id || '#p' AS uri FROM pages WHERE NOT contains(url, 'example.net')"),
    "trig_in_text": ("Customer", "FROM Customer c WHERE 'BUILDING and FURNITURE' contains c.c_mktsegment SEND c", "SELECT 'customer/' || c_custkey || '#c' AS uri FROM customer WHERE contains('BUILDING and FURNITURE', c_mktsegment)"),
    "trig_timestamp": ("Event", "FROM Event e WHERE e.ts < TIMESTAMP '2024-01-10T12:00:00' SEND e", "SELECT 'event/' || event_id || '#e' AS uri FROM events WHERE ts < TIMESTAMP '2024-01-10 12:00:00'"),
    "join_same": ("Part", "FROM Part p WHERE p.p_size < 10 AND p.p_retailprice > 905 AND p.p_brand contains '1' SEND p", "SELECT 'part/' || p_partkey || '#p' AS uri FROM part WHERE p_size < 10 AND p_retailprice > 905 AND contains(p_brand, '1')"),
    "join_ref": ("OrderHeader Customer", wl.NATURAL["rich"], "SELECT 'order/' || o_orderkey || '#head' AS uri FROM orders WHERE EXISTS (SELECT 1 FROM customer WHERE c_custkey = o_custkey AND c_acctbal > 5000)"),
    "join_value_eq": ("Customer Supplier", "FROM Customer c, Supplier s WHERE c.nation = s.nation AND s.s_acctbal > 9000 SEND c", "SELECT 'customer/' || c_custkey || '#c' AS uri FROM customer WHERE c_nationkey IN (SELECT s_nationkey FROM supplier WHERE s_acctbal > 9000)"),
    "join_value_gt": ("Customer Supplier", "FROM Customer c, Supplier s WHERE c.c_acctbal > s.s_acctbal AND s.s_acctbal > 8500 SEND c", "SELECT 'customer/' || c_custkey || '#c' AS uri FROM customer WHERE EXISTS (SELECT 1 FROM supplier WHERE s_acctbal > 8500 AND c_acctbal > s_acctbal)"),
    "join_value_contains": ("Doc BenchItem", wl.NATURAL["holds_item"], "SELECT 'doc/' || doc_id || '#d' AS uri FROM documents d WHERE EXISTS (SELECT 1 FROM benchmark b WHERE contains(d.text, b.text))"),
    "join_self": ("OrderFacts", "FROM OrderFacts f WHERE f.o_totalprice < f.o_orderkey SEND f", "SELECT 'order/' || o_orderkey || '#facts' AS uri FROM orders WHERE o_totalprice < o_orderkey"),
    "join_parallel": ("Customer Supplier", wl.NATURAL["richer_supplier"], "SELECT 'customer/' || c_custkey || '#c' AS uri FROM customer WHERE EXISTS (SELECT 1 FROM supplier WHERE s_nationkey = c_nationkey AND s_acctbal > c_acctbal)"),
    "join_cyclic": ("LineItem OrderHeader Customer Supplier", "FROM LineItem l, Customer c, Supplier s WHERE l.supplier = s AND l.order.customer = c AND c.nation = s.nation SEND l", "SELECT 'lineitem/' || l_orderkey || '-' || l_linenumber || '-' || dup || '#l' AS uri FROM (SELECT *, row_number() OVER (PARTITION BY l_orderkey, l_linenumber ORDER BY l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) AS dup FROM lineitem) l JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey JOIN supplier ON s_suppkey = l_suppkey WHERE s_nationkey = c_nationkey"),
    "path_one": ("OrderHeader OrderFacts", "FROM OrderHeader h WHERE h.facts.o_totalprice > 450000 SEND h", "SELECT 'order/' || o_orderkey || '#head' AS uri FROM orders WHERE o_totalprice > 450000"),
    "path_three": ("Event Customer Nation Region", wl.NATURAL["asia_events"], "SELECT 'event/' || event_id || '#e' AS uri FROM events JOIN customer ON c_custkey = user_id JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey WHERE r_name = 'ASIA'"),
    "path_two_branches": ("Doc Label", wl.NATURAL["good_docs"], "SELECT 'doc/' || doc_id || '#d' AS uri FROM documents d WHERE lang = 'en' AND n_chars > 1000 AND EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id AND quality = 1 AND toxic = 0)"),
    "any_turn_role": ("Conversation Turn", wl.NATURAL["system_turn"], "SELECT DISTINCT 'conv/' || conv_id || '#c' AS uri FROM conversations WHERE role = 'system'"),
    "any_two_independent": ("Conversation Turn", wl.NATURAL["user_and_long"], "SELECT 'conv/' || conv_id || '#c' AS uri FROM conversations GROUP BY conv_id HAVING bool_or(role = 'user') AND bool_or(length(text) > 400)"),
    "rule_or": ("Part", "FROM Part p WHERE p.p_size = 1 OR p.p_size > 45 AND p.p_retailprice > 1500 SEND p", "SELECT 'part/' || p_partkey || '#p' AS uri FROM part WHERE p_size = 1 OR p_size > 45 AND p_retailprice > 1500"),
    "rule_not": ("Part", "FROM Part p WHERE NOT (p.p_size < 48 OR p.p_brand contains '2') SEND p", "SELECT 'part/' || p_partkey || '#p' AS uri FROM part WHERE NOT (p_size < 48 OR contains(p_brand, '2'))"),
    "natural_urgent": ("OrderHeader Customer", wl.NATURAL["rich_building_urgent"], "SELECT 'order/' || o_orderkey || '#head' AS uri FROM orders JOIN customer ON c_custkey = o_custkey WHERE c_acctbal > 5000 AND c_mktsegment = 'BUILDING' AND contains(o_orderpriority, 'URGENT')"),
    "natural_purchase": ("Event", wl.NATURAL["big_purchase"], "SELECT 'event/' || event_id || '#e' AS uri FROM events WHERE event_type = 'purchase' AND value > 100"),
    "flagship": ("LineItem OrderHeader Part Supplier", wl.NATURAL["flagship"], "SELECT 'lineitem/' || l_orderkey || '-' || l_linenumber || '-' || dup || '#l' AS uri FROM (SELECT *, row_number() OVER (PARTITION BY l_orderkey, l_linenumber ORDER BY l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) AS dup FROM lineitem) l JOIN orders ON o_orderkey = l_orderkey JOIN part ON p_partkey = l_partkey JOIN supplier ON s_suppkey = l_suppkey WHERE o_orderpriority = '1-URGENT' AND p_size < 10 AND s_acctbal > 0 AND l_quantity >= 40"),
}


def rule_query(name: str) -> Query:
    classes, text, _ = RULES[name]
    return lambda spark, sf_dir: evaluate(world(spark, sf_dir, *classes.split()), text)


# -- atoms -------------------------------------------------------------------------------------------------------------


def atoms_order_document(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decompose(world(spark, sf_dir, "OrderHeader", "OrderFacts", synth=7)).select("uri", "cls", "property", "value")


SQL_ATOMS_ORDER = """
WITH o AS (SELECT *, 'order/' || o_orderkey || '#head' AS h, 'order/' || o_orderkey || '#facts' AS f FROM orders)
SELECT h AS uri, 'OrderHeader' AS cls, '@self' AS property, h AS value FROM o UNION ALL SELECT h, 'OrderHeader', 'o_orderpriority', o_orderpriority FROM o UNION ALL SELECT h, 'OrderHeader', 'o_orderstatus', o_orderstatus FROM o
UNION ALL SELECT h, 'OrderHeader', 'synth', '7' FROM o UNION ALL SELECT h, 'OrderHeader', 'facts', f FROM o UNION ALL SELECT h, 'OrderHeader', 'customer', 'customer/' || o_custkey || '#c' FROM o
UNION ALL SELECT f, 'OrderFacts', '@self', f FROM o UNION ALL SELECT f, 'OrderFacts', 'o_orderkey', CAST(o_orderkey AS VARCHAR) FROM o UNION ALL SELECT f, 'OrderFacts', 'o_totalprice', NULL FROM o
UNION ALL SELECT f, 'OrderFacts', 'o_orderdate', CAST(epoch_us(o_orderdate) AS VARCHAR) FROM o UNION ALL SELECT f, 'OrderFacts', 'one', '1' FROM o
"""


def atoms_set_valued(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decompose(world(spark, sf_dir, "Conversation")).select("uri", "cls", "property", "value")


SQL_ATOMS_SET = """
WITH c AS (SELECT 'conv/' || conv_id || '#c' AS uri, count(*) AS n FROM conversations GROUP BY conv_id)
SELECT uri, 'Conversation' AS cls, '@self' AS property, uri AS value FROM c UNION ALL SELECT uri, 'Conversation', 'n_turns', CAST(n AS VARCHAR) FROM c
UNION ALL SELECT 'conv/' || conv_id || '#c', 'Conversation', 'turns', 'conv/' || conv_id || '#t' || turn FROM conversations
"""

# -- workloads ---------------------------------------------------------------------------------------------------------


def run_catalog(w: World, c: Catalog, **options) -> DataFrame:
    """(rule_name, uri) of a catalog over a batch."""
    r = cascade.run(w, c, **options)
    return publish.route(r.matches, c).select("rule_name", "uri")


#: Size of a rule base: one rule for each order key and a tenth more for absent keys, at most the larger of the two sizes that the reference names.
MOST_RULES = 100_000


def rule_keys(spark: SparkSession, sf_dir: str) -> range:
    last = Tables(spark, sf_dir).read("orders").agg(F.max("o_orderkey")).first()[0]
    return range(min(MOST_RULES, 0 if last is None else (last + 1) * 11 // 10))


def wl_oid(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run_catalog(world(spark, sf_dir, "OrderHeader"), wl.oid(rule_keys(spark, sf_dir)))


#: Of these thresholds an order exceeds a tenth on average: prices lie evenly between 1,000 and 500,000.
COMP_LIMITS = [401_000.0 + 99 * i for i in range(1000)]


def wl_comp(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run_catalog(world(spark, sf_dir, "OrderFacts"), wl.comp(COMP_LIMITS), matcher="sorted")


SHARES = (1, 5, 10, 20, 50)


def wl_comp_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of order and rule as the share of matched rules grows, of 10,000 rules; matches stay ranges of rules."""
    n = 10_000
    constants, parts = sorted_constants(wl.comp(range(n), "OrderHeader", "synth")), []
    for p in SHARES:
        w = world(spark, sf_dir, "OrderHeader", synth=p * n // 100)
        parts.append(rank_ranges(w, constants).agg(F.lit(p).alias("share"), F.sum("n").alias("pairs")))
    return union(parts)


def wl_comp_ranks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Matches of 100,000 rules over all orders, kept as ranks: how many thresholds each order exceeds."""
    return rank_intervals(world(spark, sf_dir, "OrderFacts"), "OrderFacts", "o_totalprice", [5.0 * i for i in range(100_000)])


def wl_path(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run_catalog(world(spark, sf_dir, "OrderHeader", "OrderFacts"), wl.path(rule_keys(spark, sf_dir)))


def wl_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run_catalog(world(spark, sf_dir, "OrderHeader", "OrderFacts"), wl.join(rule_keys(spark, sf_dir)))


NATURAL_CLASSES = ("OrderHeader", "OrderFacts", "Customer", "Supplier", "Nation", "Region", "Event", "Conversation", "Turn", "Page", "Doc", "Label", "BenchItem", "LineItem", "Part")


def wl_natural(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All natural rules in one catalog and one run."""
    c = Catalog(REGISTRY)
    for k, text in wl.NATURAL.items():
        c.subscribe("S", k, text)
    return run_catalog(world(spark, sf_dir, *NATURAL_CLASSES), c)


_NATURAL_SQL = {
    "rich": "join_ref", "rich_building_urgent": "natural_urgent", "asia_events": "path_three", "system_turn": "any_turn_role", "user_and_long": "any_two_independent",
    "net_pages": "trig_contains", "good_docs": "path_two_branches", "richer_supplier": "join_parallel", "holds_item": "join_value_contains", "big_purchase": "natural_purchase", "flagship": "flagship",
}
_RICH_BUILDING = "SELECT 'order/' || o_orderkey || '#head' AS uri FROM orders JOIN customer ON c_custkey = o_custkey WHERE c_acctbal > 5000 AND c_mktsegment = 'BUILDING'"
SQL_NATURAL = " UNION ALL ".join([f"SELECT '{k}' AS rule_name, uri FROM ({RULES[q][2]}) q_{k}" for k, q in _NATURAL_SQL.items()] + [f"SELECT 'rich_building' AS rule_name, uri FROM ({_RICH_BUILDING}) q_rich_building"])

_KEYED = "SELECT '{}' || o_orderkey AS rule_name, 'order/' || o_orderkey || '#head' AS uri FROM orders WHERE o_orderkey < 100000{}"


def affected_shares(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Affected and all triggers and join rules when all orders are registered against rules of which one in eleven has an absent key."""
    w = world(spark, sf_dir, "OrderHeader", "OrderFacts")
    c = wl.join(rule_keys(spark, sf_dir))
    got = metrics.affected(cascade.run(w, c, count=True), c)
    return spark.createDataFrame([tuple(got.values())], ", ".join(f"{k} long" for k in got))


SQL_AFFECTED = """WITH k AS (SELECT least(100000, (max(o_orderkey) + 1) * 11 // 10) AS n FROM orders), o AS (SELECT count(*) AS m FROM orders WHERE o_orderkey < 100000)
SELECT CAST(m + 2 AS BIGINT) AS affected_triggers, CAST(n + 2 AS BIGINT) AS triggers, CAST(2 * m AS BIGINT) AS affected_joins, CAST(2 * n AS BIGINT) AS joins FROM k, o"""


def shape_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = 50
    rows = [(k, *map(int, wl.shape(c))) for k, c in (("oid", wl.oid(range(n))), ("comp", wl.comp(range(n))), ("path", wl.path(range(n))), ("join", wl.join(range(n))))]
    return spark.createDataFrame(rows, "workload string, triggers int, joins int, rule_groups int, height int")


def wl_stream_batches(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events that arrive in ten batches through the hub, in order of time, one of them sent again: the cache after the last."""
    t = Tables(spark, sf_dir)
    tenth = t.read("events").select(uri("event", "event_id", "e").alias("uri"), (F.ntile(10).over(Window.orderBy("ts", "event_id"))).alias("_b"))
    ev = cut(t.frame("Event").join(tenth, "uri"), "events")
    hub = Hub(spark, REGISTRY)
    hub.subscribe("E3", {"big": wl.NATURAL["big_purchase"]})
    for b in range(1, 11):
        hub.register({"Event": ev.where(F.col("_b") == b).drop("_b")}, batch_id=b)
    hub.register({"Event": ev.where("_b = 2").drop("_b")}, batch_id=2)  # refused
    return publish.cached(hub.routed()).select("uri")


def stream_equals_batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events through Structured Streaming in ten files, one per micro-batch: the cache after the last."""
    from .operators.state import shared_path

    path = shared_path(spark, "stream")
    ev = Tables(spark, sf_dir).read("events")
    ev.repartitionByRange(10, "ts", "event_id").write.parquet(f"{path}/in")
    hub = Hub(spark, REGISTRY)
    rule = wl.NATURAL["big_purchase"]
    hub.subscribe("E3", {"big": rule})

    def frames(df: DataFrame) -> dict[str, DataFrame]:
        d = stream.latest(df, "event_id", "ts")
        return {"Event": d.select(uri("event", "event_id", "e").alias("uri"), "event_type", "value")}

    q = stream.start(hub, stream.read_files(spark, f"{path}/in", ev.schema), frames, f"{path}/checkpoint")
    q.awaitTermination(300)
    return publish.cached(hub.routed()).select("uri")


# -- invariance --------------------------------------------------------------------------------------------------------

SOME = ("rich_building", "rich_building_urgent", "rich")


def _some_catalog(**options: bool) -> Catalog:
    c = Catalog(REGISTRY, **options)
    for k in SOME:
        c.subscribe("S", k, wl.NATURAL[k])
    return c


def _variant(**options) -> Query:
    make = {k: v for k, v in options.items() if k in ("share", "order", "conjunction")}
    how = {k: v for k, v in options.items() if k not in make}

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        return run_catalog(world(spark, sf_dir, "OrderHeader", "Customer"), _some_catalog(**make), **how)

    return query


SQL_SOME = " UNION ALL ".join([f"SELECT 'rich' AS rule_name, uri FROM ({RULES['join_ref'][2]}) a", f"SELECT 'rich_building', uri FROM ({_RICH_BUILDING}) b", f"SELECT 'rich_building_urgent', uri FROM ({RULES['natural_urgent'][2]}) c"])


def batch_split_invariance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Even orders and customers first, then the rest: the matches after both batches."""
    w = world(spark, sf_dir, "OrderHeader", "Customer")
    even = lambda df: F.regexp_extract("uri", "/([0-9]+)#", 1).cast("long") % 2 == 0
    c = _some_catalog()
    first = World(spark, REGISTRY, {k: df.where(even(df)) for k, df in w.frames.items()})
    store = change.stored(cascade.run(first, c).matches)
    second = change.apply_batch(first, w, store, c, mode="insert_only")
    return publish.route(second.store, c).select("rule_name", "uri")


def large_document_invariance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversations whose turns come after their heads: the matches after both batches."""
    w = world(spark, sf_dir, "Conversation", "Turn")
    c = Catalog(REGISTRY)
    c.subscribe("S", "system", wl.NATURAL["system_turn"])
    heads = World(spark, REGISTRY, {"Conversation": w.frames["Conversation"]})
    store = change.stored(cascade.run(heads, c, base=heads.plus(World(spark, REGISTRY, {"Turn": w.frames["Turn"].limit(0)}))).matches)
    heads = heads.plus(World(spark, REGISTRY, {"Turn": w.frames["Turn"].limit(0)}))
    return _ends(change.apply_batch(heads, w, store, c, mode="insert_only").store, c)


# -- updates -----------------------------------------------------------------------------------------------------------

W10_RULES = {"rich": wl.NATURAL["rich"], "urgent": "FROM OrderHeader h WHERE h.o_orderpriority = '1-URGENT' SEND h"}


def changed_world(w: World) -> World:
    """Every seventh customer's balance is mirrored, every eleventh order is deleted."""
    key = F.regexp_extract("uri", "/([0-9]+)#", 1).cast("long")
    f = dict(w.frames)
    f["Customer"] = f["Customer"].withColumn("c_acctbal", F.when(key % 7 == 0, 12000 - F.col("c_acctbal")).otherwise(F.col("c_acctbal")))
    f["OrderHeader"] = f["OrderHeader"].where(key % 11 != 0)
    return World(w.spark, w.registry, f)


def _w10(spark: SparkSession, sf_dir: str, rules: tuple[str, ...] = ("rich",), mode: str = "three_pass"):
    t = Tables(spark, sf_dir)
    old = World(spark, REGISTRY, {"OrderHeader": t.frame("OrderHeader").select("uri", "o_orderpriority", "customer"), "Customer": t.frame("Customer").select("uri", "c_acctbal")})
    new = changed_world(old)
    c = Catalog(REGISTRY)
    for r in rules:
        c.subscribe("E1", r, W10_RULES[r])
    store = change.stored(cascade.run(old, c).matches)
    return old, new, c, store, change.apply_batch(old, new, store, c, mode=mode)


def _ends(df: DataFrame, c: Catalog) -> DataFrame:
    return cascade.end_matches(df, c).select("uri").distinct()


def diff_kinds(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = Tables(spark, sf_dir)
    old = World(spark, REGISTRY, {"OrderHeader": t.frame("OrderHeader"), "Customer": t.frame("Customer")})
    return change.diff(old, changed_world(old))


def upd_candidates(spark: SparkSession, sf_dir: str) -> DataFrame:
    *_, c, _, ch = _w10(spark, sf_dir)
    return _ends(ch.candidates, c)


def upd_wrong_candidates(spark: SparkSession, sf_dir: str) -> DataFrame:
    *_, c, _, ch = _w10(spark, sf_dir)
    return _ends(ch.candidates, c).join(_ends(ch.store, c), "uri", "left_semi")


def upd_removed(spark: SparkSession, sf_dir: str) -> DataFrame:
    *_, c, store, ch = _w10(spark, sf_dir)
    return _ends(store, c).join(_ends(ch.store, c), "uri", "left_anti")


def upd_added(spark: SparkSession, sf_dir: str) -> DataFrame:
    *_, c, store, ch = _w10(spark, sf_dir)
    return _ends(ch.store, c).join(_ends(store, c), "uri", "left_anti")


def _notes(spark: SparkSession, sf_dir: str, *rules: str) -> DataFrame:
    old, new, c, store, ch = _w10(spark, sf_dir, rules)
    links = new.links(publish.strong_properties(new))
    updated = ch.changed.where("kind = 'updated'").select("uri")
    fresh = updated.unionByName(links.join(updated, F.col("dst") == F.col("uri")).select(F.col("src").alias("uri"))).distinct()
    return publish.plan_notifications(publish.cached(publish.route(store, c)), publish.cached(publish.route(ch.store, c)), fresh)


def upd_refreshed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _notes(spark, sf_dir, "rich").where("kind = 'REFRESH'").select("uri")


def upd_notifications(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _notes(spark, sf_dir, "rich", "urgent")


_W10 = """WITH o AS (SELECT o.*, c_custkey, c_acctbal AS b, CASE WHEN c_custkey % 7 = 0 THEN 12000 - c_acctbal ELSE c_acctbal END AS a, c_custkey % 7 = 0 AS moved, o_orderkey % 11 = 0 AS gone, 'order/' || o_orderkey || '#head' AS uri FROM orders o JOIN customer ON c_custkey = o_custkey) """
SQL_NOTES = _W10 + """SELECT 'E1' AS subscriber_id, kind, uri FROM (SELECT uri, CASE WHEN was AND NOT "is" THEN 'REMOVE' WHEN NOT was AND "is" THEN 'ADD' WHEN was AND "is" AND moved THEN 'REFRESH' END AS kind
FROM (SELECT uri, moved, b > 5000 OR o_orderpriority = '1-URGENT' AS was, NOT gone AND (a > 5000 OR o_orderpriority = '1-URGENT') AS "is" FROM o)) WHERE kind IS NOT NULL"""

# -- hub and edges -----------------------------------------------------------------------------------------------------


def _hub(spark: SparkSession, sf_dir: str, *classes: str) -> Hub:
    return Hub(spark, REGISTRY, Tables(spark, sf_dir).frames(*classes))


E2_RULES = {f"o{i}": f"FROM OrderHeader h WHERE h = 'order/{i}#head' SEND h" for i in range(0, 100, 5)}


def strong_closure(spark: SparkSession, sf_dir: str) -> DataFrame:
    hub = _hub(spark, sf_dir, "OrderHeader", "OrderFacts", "Customer")
    hub.subscribe("E2", E2_RULES)
    return hub.cache()


def strong_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Strong links from each customer key k to 2 k + 1, and from the last ones back to the first: chains as long as the keys have bits, with a cycle."""
    c = Tables(spark, sf_dir).read("customer").select("c_custkey")
    last = c.agg(F.max("c_custkey").alias("last"))
    step = c.join(F.broadcast(last)).select(F.col("c_custkey").cast("string").alias("src"), F.when(2 * F.col("c_custkey") + 1 > F.col("last"), 0).otherwise(2 * F.col("c_custkey") + 1).cast("string").alias("dst"))
    roots = spark.createDataFrame([("E1", "0"), ("E2", "2")], "subscriber_id string, uri string")
    return publish.strong_closure(roots, step).select("subscriber_id", "uri", "depth")


SQL_CHAIN = """WITH RECURSIVE l AS (SELECT c_custkey AS src, CASE WHEN 2 * c_custkey + 1 > (SELECT max(c_custkey) FROM customer) THEN 0 ELSE 2 * c_custkey + 1 END AS dst FROM customer),
r(subscriber_id, k, depth) AS (SELECT * FROM (VALUES ('E1', CAST(0 AS BIGINT), 0), ('E2', CAST(2 AS BIGINT), 0)) v UNION SELECT subscriber_id, dst, depth + 1 FROM r JOIN l ON src = k WHERE depth < 60)
SELECT subscriber_id, CAST(k AS VARCHAR) AS uri, CAST(min(depth) AS INTEGER) AS depth FROM r GROUP BY subscriber_id, k"""

SQL_CLOSURE = """WITH o AS (SELECT * FROM orders WHERE o_orderkey < 100 AND o_orderkey % 5 = 0)
SELECT 'E2' AS subscriber_id, 'order/' || o_orderkey || '#head' AS uri, 'match' AS reason FROM o UNION SELECT 'E2', 'order/' || o_orderkey || '#facts', 'strong' FROM o UNION SELECT 'E2', 'customer/' || o_custkey || '#c', 'strong' FROM o"""


def gc_dropped(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What an edge drops when ten of its twenty identity rules end: heads, their facts, and customers that no other head keeps."""
    hub = _hub(spark, sf_dir, "OrderHeader", "OrderFacts", "Customer")
    hub.subscribe("E2", E2_RULES)
    cache = cut(hub.cache(), "cache")
    for i in range(0, 50, 5):
        hub.catalog.unsubscribe("E2", f"o{i}")
    links = hub.world.links(publish.strong_properties(hub.world))
    return publish.collect_garbage(cache, publish.cached(hub.routed()), links)


SQL_GC = """WITH o AS (SELECT *, o_orderkey < 50 AS gone FROM orders WHERE o_orderkey < 100 AND o_orderkey % 5 = 0)
SELECT 'E2' AS subscriber_id, 'order/' || o_orderkey || '#head' AS uri FROM o WHERE gone UNION SELECT 'E2', 'order/' || o_orderkey || '#facts' FROM o WHERE gone
UNION SELECT 'E2', 'customer/' || o_custkey || '#c' FROM o GROUP BY o_custkey HAVING bool_and(gone)"""


def subscribe_backfill(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A second subscriber's rule shares atomic rules with the first's; it is filled from what is there."""
    hub = _hub(spark, sf_dir, "OrderHeader", "Customer")
    hub.subscribe("E1", {"rich": wl.NATURAL["rich"]})
    return hub.subscribe("E4", {"building": "FROM OrderHeader o WHERE o.customer.c_mktsegment = 'BUILDING' AND o.customer.c_acctbal > 5000 SEND o"})


def unsubscribe_removed(spark: SparkSession, sf_dir: str) -> DataFrame:
    hub = _hub(spark, sf_dir, "OrderHeader", "Customer")
    hub.subscribe("E1", W10_RULES)
    return hub.unsubscribe("E1", "rich")


def rule_on_rule(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = world(spark, sf_dir, "OrderHeader", "Customer")
    c = Catalog(REGISTRY)
    c.define("rich", wl.NATURAL["rich"])
    c.subscribe("E1", "urgent_rich", "FROM rich r WHERE r.o_orderpriority = '1-URGENT' SEND r")
    return cascade.end_matches(cascade.run(w, c).matches, c).select("uri").distinct()


def hub_update(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The customers of W10 registered again with new balances: the hub's notifications."""
    t = Tables(spark, sf_dir)
    hub = Hub(spark, REGISTRY, {"OrderHeader": t.frame("OrderHeader").select("uri", "o_orderpriority", "customer"), "Customer": t.frame("Customer").select("uri", "c_acctbal")})
    hub.subscribe("E1", {"rich": W10_RULES["rich"]})
    key = F.regexp_extract("uri", "/([0-9]+)#", 1).cast("long")
    again = t.frame("Customer").select("uri", "c_acctbal").where(key % 7 == 0).withColumn("c_acctbal", 12000 - F.col("c_acctbal"))
    return hub.register({"Customer": again}, batch_id=1)


SQL_HUB_UPDATE = _W10 + """SELECT 'E1' AS subscriber_id, CASE WHEN b > 5000 AND a > 5000 THEN 'REFRESH' WHEN b > 5000 THEN 'REMOVE' ELSE 'ADD' END AS kind, uri FROM o WHERE moved AND (b > 5000 OR a > 5000)"""


def edge_query_path(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A query at an edge sees what is cached there, heads and the customers they keep, and nothing else."""
    hub = _hub(spark, sf_dir, "OrderHeader", "OrderFacts", "Customer")
    hub.subscribe("E2", E2_RULES)
    return Edge(hub, "E2").query("FROM OrderHeader h WHERE h.customer.c_acctbal > 0 SEND h")


def edge_local_union(spark: SparkSession, sf_dir: str) -> DataFrame:
    hub = _hub(spark, sf_dir, "OrderHeader", "OrderFacts", "Customer")
    hub.subscribe("E2", E2_RULES)
    edge = Edge(hub, "E2")
    key = F.regexp_extract("uri", "/([0-9]+)#", 1).cast("long")
    edge.register_local({"OrderHeader": Tables(spark, sf_dir).frame("OrderHeader").where((key >= 1000) & (key < 1010)).withColumn("scope", F.lit("local:E2"))})
    return edge.query("FROM OrderHeader h SEND h")


# -- baselines ---------------------------------------------------------------------------------------------------------


def base_evaluate_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.evaluate_all(world(spark, sf_dir, *NATURAL_CLASSES), wl.NATURAL, REGISTRY)


def _tenth(df: DataFrame) -> DataFrame:
    """The documents that come as a batch: every tenth key."""
    return df.where(F.regexp_extract("uri", "/([0-9]+)#", 1).cast("long") % 10 == 3)


def base_scan_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rules tested on the orders of a new batch, a tenth of all, which stand among all others."""
    w = world(spark, sf_dir, "OrderHeader", "Customer")
    return baselines.scan_rules(w, World(spark, REGISTRY, {"OrderHeader": _tenth(w.frames["OrderHeader"])}), {k: wl.NATURAL[k] for k in SOME}, REGISTRY)


def base_one_by_one(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The nations as documents that are registered one after the other, a filter run for each."""
    w = world(spark, sf_dir, "Nation", "Region")
    c = Catalog(REGISTRY)
    c.subscribe("S", "a", "FROM Nation n WHERE n.region.r_name contains 'A' AND n.n_name contains '1' SEND n")
    documents = [World(spark, REGISTRY, {"Nation": w.frames["Nation"].where(F.col("uri") == r.uri)}) for r in w.frames["Nation"].select("uri").orderBy("uri").collect()]  # the 25 nations
    return baselines.one_by_one(w, documents, c).select("uri")


def base_cachers_list(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whom a list of cachers would tell of W10's changes, where E1 caches rich customers' orders and E2 rich customers: only of what is cached itself."""
    t = Tables(spark, sf_dir)
    old = World(spark, REGISTRY, {"OrderHeader": t.frame("OrderHeader").select("uri", "o_orderpriority", "customer"), "Customer": t.frame("Customer").select("uri", "c_acctbal")})
    c = Catalog(REGISTRY)
    c.subscribe("E1", "rich", wl.NATURAL["rich"])
    c.subscribe("E2", "customers", "FROM Customer c WHERE c.c_acctbal > 5000 SEND c")
    lists = baselines.cachers_list(publish.cached(publish.route(cascade.run(old, c).matches, c)))
    return baselines.notify_cachers(lists, change.diff(old, changed_world(old)))


SQL_CACHERS = _W10 + """SELECT 'E1' AS subscriber_id, 'REMOVE' AS kind, uri FROM o WHERE gone AND b > 5000
UNION ALL SELECT 'E2', 'REFRESH', 'customer/' || c_custkey || '#c' FROM customer WHERE c_custkey % 7 = 0 AND c_acctbal > 5000 AND 12000 - c_acctbal <> c_acctbal"""


def _ttl_cache(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """A cache whose entries were last inserted at time (order key modulo 10), and the matches it ought to hold after W10's changes."""
    old, new, c, store, ch = _w10(spark, sf_dir)
    key = F.regexp_extract("uri", "/([0-9]+)#", 1).cast("long")
    return publish.cached(publish.route(store, c)).withColumn("last_seen", key % 10), publish.cached(publish.route(ch.store, c))


def base_ttl(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stale and missing entries of a time-to-live cache (lifetime 5) at the moments 0 to 14."""
    cache, truth = _ttl_cache(spark, sf_dir)
    return baselines.stale_over_time(cut(cache, "cache"), cut(truth, "truth"), range(15), 5)


SQL_TTL = _W10 + """, h AS (SELECT n.range AS now, b > 5000 AND o_orderkey % 10 <= n.range AND o_orderkey % 10 + 5 >= n.range AS held, a > 5000 AND NOT gone AS ok FROM o, range(15) n)
SELECT CAST(now AS INTEGER) AS now, 'stale' AS kind, count(*) FILTER (held AND NOT ok) AS n FROM h GROUP BY now UNION ALL SELECT CAST(now AS INTEGER), 'missing', count(*) FILTER (ok AND NOT held) FROM h GROUP BY now"""


def upd_over_deletion(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Candidates of the first pass, the wrong ones among them, and the true removals."""
    *_, c, _, ch = _w10(spark, sf_dir)
    return metrics.over_deletion(_ends(ch.candidates, c), _ends(ch.store, c))


def base_single_pass_stale(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One pass over an update leaves entries that no longer match."""
    _, new, c, _, one = _w10(spark, sf_dir, mode="insert_only")
    return _ends(one.store, c).join(_ends(cascade.run(new, c).matches, c), "uri", "left_anti")


# -- reports -----------------------------------------------------------------------------------------------------------


def _report_base(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = world(spark, sf_dir, "OrderHeader", "Customer", "Event")
    c = Catalog(REGISTRY)
    for s, r in (("E1", "rich"), ("E1", "rich_building"), ("E3", "big_purchase")):
        c.subscribe(s, r, wl.NATURAL[r])
    return publish.route(cascade.run(w, c).matches, c)


SQL_REPORT = f"WITH m AS (SELECT 'E1' AS subscriber_id, 'rich' AS rule_name, uri FROM ({RULES['join_ref'][2]}) a UNION ALL SELECT 'E1', 'rich_building', uri FROM ({_RICH_BUILDING}) b UNION ALL SELECT 'E3', 'big_purchase', uri FROM ({RULES['natural_purchase'][2]}) c) "


def report_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _report_base(spark, sf_dir).rollup("subscriber_id", "rule_name").agg(F.count("*").alias("n"))


def report_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _report_base(spark, sf_dir).cube("subscriber_id", "rule_name").agg(F.count("*").alias("n"))


def top_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return publish.busiest(_report_base(spark, sf_dir), 2)


def latest_version(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each user's last event, ties by the larger id."""
    e = Tables(spark, sf_dir).read("events").withColumn("v", F.struct("ts", "event_id"))
    return stream.latest(e, "user_id", "v").select("user_id", "event_id")


def window_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = Tables(spark, sf_dir).read("events").where("event_type = 'purchase' and value > 100").select(F.col("ts").cast("timestamp").alias("t"), F.lit("ADD").alias("kind"))
    return stream.notification_counts(e, "t", "1 day").select(F.unix_micros("start").alias("start"), "kind", "n")


def session_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions of each user with gaps under a day."""
    e = Tables(spark, sf_dir).read("events").select("user_id", F.col("ts").cast("timestamp").alias("t"))
    s = e.groupBy("user_id", F.session_window("t", "1 day").alias("s")).agg(F.count("*").alias("n"))
    return s.select("user_id", F.unix_micros("s.start").alias("start"), "n")


SQL_SESSIONS = """WITH e AS (SELECT user_id, epoch_us(ts) AS t FROM events), g AS (SELECT *, CASE WHEN t - lag(t) OVER (PARTITION BY user_id ORDER BY t) < 86400000000 THEN 0 ELSE 1 END AS new FROM e),
s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY t ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, CAST(min(t) AS BIGINT) AS start, count(*) AS n FROM s GROUP BY user_id, k"""


def trig_by_grams(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Contains rules by shared trigrams: pages against 90 short constants."""
    c = Catalog(REGISTRY)
    for i in range(10, 100):
        c.subscribe("S", f"n{i}", ends=[c.trigger("Page", "url", "contains", "str", f"/{i}")])
    w = world(spark, sf_dir, "Page")
    return publish.route(affected_triggers(w, c, text="grams"), c).select("rule_name", "uri")


def queries() -> dict[str, Query]:
    out = {name: rule_query(name) for name in RULES}
    for f in (
        atoms_order_document, atoms_set_valued, trig_by_grams, wl_oid, wl_comp, wl_comp_sweep, wl_comp_ranks, wl_path, wl_join, wl_natural, shape_counts, wl_stream_batches, stream_equals_batch,
        batch_split_invariance, large_document_invariance, diff_kinds, upd_candidates, upd_wrong_candidates, upd_removed, upd_added, upd_refreshed, upd_notifications,
        affected_shares, upd_over_deletion, strong_chain, base_one_by_one, strong_closure, gc_dropped, subscribe_backfill, unsubscribe_removed, rule_on_rule, hub_update, edge_query_path, edge_local_union,
        base_evaluate_all, base_scan_rules, base_cachers_list, base_ttl, base_single_pass_stale, report_rollup, report_cube, top_rules, latest_version, window_counts, session_counts,
    ):
        out[f.__name__] = f
    out |= {"nogroups_equal": _variant(groups=False), "noshare_equal": _variant(share=False), "full_delta_equal": _variant(delta="full"), "columnar_equal": _variant(matcher="columnar"), "sorted_equal": _variant(matcher="sorted"), "pairwise_equal": _variant(order="pairwise_shared"), "selectivity_equal": _variant(order="by_selectivity"), "k_ary_equal": _variant(conjunction="k_ary")}
    return out


def oracle_sql() -> dict[str, str]:
    out = {name: sql for name, (_, _, sql) in RULES.items()}
    rich = _W10 + "SELECT uri FROM o WHERE "
    out |= {
        "atoms_order_document": SQL_ATOMS_ORDER,
        "atoms_set_valued": SQL_ATOMS_SET,
        "trig_by_grams": "SELECT 'n' || k.range AS rule_name, 'page/' || page_id || '#p' AS uri FROM pages JOIN range(10, 100) k ON contains(url, '/' || k.range)",
        "wl_oid": _KEYED.format("oid", ""),
        "wl_comp": "SELECT 'comp' || k.range AS rule_name, 'order/' || o_orderkey || '#facts' AS uri FROM orders JOIN range(1000) k ON o_totalprice > 401000 + 99 * k.range",
        "wl_comp_sweep": "SELECT CAST(p AS INTEGER) AS share, (SELECT count(*) FROM orders) * p * 100 AS pairs FROM (VALUES (1), (5), (10), (20), (50)) t(p)",
        "wl_comp_ranks": "SELECT 'order/' || o_orderkey || '#facts' AS uri, CAST(least(100000, greatest(0, ceil(o_totalprice / 5))) AS BIGINT) AS n FROM orders",
        "wl_path": _KEYED.format("path", ""),
        "wl_join": _KEYED.format("join", " AND contains(o_orderpriority, '-')"),
        "wl_natural": SQL_NATURAL,
        "shape_counts": "SELECT workload, CAST(triggers AS INTEGER) AS triggers, CAST(joins AS INTEGER) AS joins, CAST(rule_groups AS INTEGER) AS rule_groups, CAST(height AS INTEGER) AS height FROM (VALUES ('oid', 50, 0, 0, 0), ('comp', 50, 0, 0, 0), ('path', 51, 50, 1, 1), ('join', 52, 100, 2, 2)) t(workload, triggers, joins, rule_groups, height)",
        "wl_stream_batches": RULES["natural_purchase"][2], "stream_equals_batch": RULES["natural_purchase"][2], "batch_split_invariance": SQL_SOME, "large_document_invariance": RULES["any_turn_role"][2],
        "diff_kinds": "SELECT 'customer/' || c_custkey || '#c' AS uri, 'updated' AS kind FROM customer WHERE c_custkey % 7 = 0 AND 12000 - c_acctbal <> c_acctbal UNION ALL SELECT 'order/' || o_orderkey || '#head', 'deleted' FROM orders WHERE o_orderkey % 11 = 0",
        "upd_candidates": rich + "b > 5000 AND (moved OR gone)",
        "upd_wrong_candidates": rich + "b > 5000 AND (moved OR gone) AND a > 5000 AND NOT gone",
        "upd_removed": rich + "b > 5000 AND (a <= 5000 OR gone)",
        "upd_added": rich + "b <= 5000 AND a > 5000 AND NOT gone",
        "upd_refreshed": rich + "b > 5000 AND a > 5000 AND moved AND NOT gone",
        "upd_notifications": SQL_NOTES,
        "strong_closure": SQL_CLOSURE, "gc_dropped": SQL_GC,
        "subscribe_backfill": f"SELECT 'E4' AS subscriber_id, 'ADD' AS kind, uri FROM ({_RICH_BUILDING}) q",
        "unsubscribe_removed": f"SELECT 'E1' AS subscriber_id, 'REMOVE' AS kind, uri FROM ({RULES['join_ref'][2]} AND o_orderpriority <> '1-URGENT') q",
        "rule_on_rule": RULES["join_ref"][2] + " AND o_orderpriority = '1-URGENT'",
        "hub_update": SQL_HUB_UPDATE,
        "edge_query_path": "SELECT 'order/' || o_orderkey || '#head' AS uri FROM orders JOIN customer ON c_custkey = o_custkey WHERE c_acctbal > 0 AND o_orderkey < 100 AND o_orderkey % 5 = 0",
        "edge_local_union": "SELECT 'order/' || o_orderkey || '#head' AS uri FROM orders WHERE o_orderkey < 100 AND o_orderkey % 5 = 0 OR o_orderkey >= 1000 AND o_orderkey < 1010",
        "base_evaluate_all": SQL_NATURAL,
        "base_scan_rules": f"SELECT * FROM ({SQL_SOME}) WHERE CAST(regexp_extract(uri, '/([0-9]+)#', 1) AS BIGINT) % 10 = 3",
        "base_one_by_one": "SELECT 'nation/' || n_nationkey || '#n' AS uri FROM nation JOIN region ON r_regionkey = n_regionkey WHERE contains(r_name, 'A') AND contains(n_name, '1')",
        "upd_over_deletion": _W10 + "SELECT count(*) AS candidates, count(*) FILTER (a > 5000 AND NOT gone) AS wrong, count(*) FILTER (a <= 5000 OR gone) AS removed FROM o WHERE b > 5000 AND (moved OR gone)",
        "affected_shares": SQL_AFFECTED,
        "strong_chain": SQL_CHAIN,
        "base_cachers_list": SQL_CACHERS, "base_ttl": SQL_TTL,
        "base_single_pass_stale": rich + "b > 5000 AND (a <= 5000 OR gone)",
        "report_rollup": SQL_REPORT + "SELECT subscriber_id, rule_name, count(*) AS n FROM m GROUP BY ROLLUP (subscriber_id, rule_name)",
        "report_cube": SQL_REPORT + "SELECT subscriber_id, rule_name, count(*) AS n FROM m GROUP BY CUBE (subscriber_id, rule_name)",
        "top_rules": SQL_REPORT + "SELECT subscriber_id, rule_name, count(DISTINCT uri) AS n FROM m GROUP BY ALL ORDER BY n DESC, subscriber_id, rule_name LIMIT 2",
        "latest_version": "SELECT user_id, event_id FROM (SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY ts DESC, event_id DESC) AS r FROM events) WHERE r = 1",
        "window_counts": "SELECT CAST(epoch_us(date_trunc('day', ts)) AS BIGINT) AS start, 'ADD' AS kind, count(*) AS n FROM events WHERE event_type = 'purchase' AND value > 100 GROUP BY 1",
        "session_counts": SQL_SESSIONS,
    }
    out |= dict.fromkeys(("nogroups_equal", "noshare_equal", "full_delta_equal", "columnar_equal", "sorted_equal", "pairwise_equal", "selectivity_equal", "k_ary_equal"), SQL_SOME)
    return out
