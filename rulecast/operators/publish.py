"""From matches to subscribers: routing, cache content, strong references, notifications."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.catalog import subscriptions
from ..plans.graph import Catalog
from .state import World, cut


def route(matches: DataFrame, catalog: Catalog) -> DataFrame:
    """(subscriber_id, rule_name, uri): each subscriber's rules and what they match."""
    subs = subscriptions(matches.sparkSession, catalog)
    return matches.join(subs, F.col("atomic_id") == F.col("end_atomic_id")).select("subscriber_id", "rule_name", "uri").distinct()


def cached(routed: DataFrame) -> DataFrame:
    """(subscriber_id, uri): a resource stays while any rule of the subscriber matches it."""
    return routed.select("subscriber_id", "uri").distinct()


def strong_properties(world: World) -> set[tuple[str, str]]:
    return {(c, n) for c in world.frames for n, p in world.registry.cls(c).props.items() if p.strong and n in world.frames[c].columns}


#: Rounds of the strong closure after which its lineage is cut.
CUT_EVERY = 4


def strong_closure(roots: DataFrame, links: DataFrame) -> DataFrame:
    """(subscriber_id, uri, depth): roots (depth 0) and all that strong links reach from them, each at its least depth.

    The walk stops when a round finds nothing new; what was reached before isn't new, so that cycles end.
    """
    out = roots.select("subscriber_id", "uri", F.lit(0).alias("depth")).distinct()
    front, d = out, 0
    while True:
        d += 1
        front = front.join(links, F.col("uri") == F.col("src")).select("subscriber_id", F.col("dst").alias("uri"), F.lit(d).alias("depth")).distinct()
        front = front.join(out.select("subscriber_id", "uri"), ["subscriber_id", "uri"], "left_anti")
        if d % CUT_EVERY == 0:
            front, out = cut(front, "front"), cut(out, "closure")
        if front.isEmpty():
            return out
        out = out.unionByName(front)


def collect_garbage(cache: DataFrame, roots: DataFrame, links: DataFrame) -> DataFrame:
    """(subscriber_id, uri) of a cache that neither match nor are strongly reachable from a match any more."""
    return cache.select("subscriber_id", "uri").join(strong_closure(roots, links), ["subscriber_id", "uri"], "left_anti")


def plan_notifications(before: DataFrame, after: DataFrame, changed: DataFrame) -> DataFrame:
    """(subscriber_id, kind, uri): ADD what is new in a cache, REMOVE what left it, REFRESH what stays and changed.

    before, after: (subscriber_id, uri); changed: uri of resources with a new version.
    """
    b = before.select("subscriber_id", "uri").distinct().withColumn("b", F.lit(True))
    a = after.select("subscriber_id", "uri").distinct().withColumn("a", F.lit(True))
    both = a.join(b, ["subscriber_id", "uri"], "full_outer").join(changed.select("uri").distinct().withColumn("c", F.lit(True)), "uri", "left")
    kind = F.when(F.col("b").isNull(), "ADD").when(F.col("a").isNull(), "REMOVE").when(F.col("c"), "REFRESH")
    return both.select("subscriber_id", kind.alias("kind"), "uri").where("kind is not null")


def busiest(routed: DataFrame, n: int = 10) -> DataFrame:
    """The n rules with the most matches; ties by name."""
    return routed.groupBy("subscriber_id", "rule_name").agg(F.countDistinct("uri").alias("n")).orderBy(F.desc("n"), "subscriber_id", "rule_name").limit(n)
