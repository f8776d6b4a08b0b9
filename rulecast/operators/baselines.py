"""What the filter is compared with: direct evaluation of every rule, list- and time-based maintenance."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans import lang
from ..plans.normalize import FLIPPED, Norm, normalize
from ..plans.graph import Catalog
from ..schema import Registry
from . import cascade
from .cascade import _compare
from .state import World, union


def compile_rule(world: World, n: Norm, among: DataFrame | None = None) -> DataFrame:
    """(uri) of a normal form as one plain query: filters on each variable, semi-joins from the leaves to the variable that is sent. among: uris it may take."""
    same = {v: v for v in n.vars}
    for j in n.joins:
        if j[0] == "same":
            a, b = same[j[1]], same[j[2]]
            same = {v: a if t == b else t for v, t in same.items()}
    joins = [j for j in n.joins if j[0] != "same"]

    def test(left: DataFrame, p: str, op: str, right) -> DataFrame:
        return left.where(_compare(op, F.col(p), right)).select("uri").distinct()

    def holders(v: str, used: frozenset) -> DataFrame:
        own = [x for x, t in same.items() if t == v]
        cls = n.vars[own[0]][2]
        df = world.members({cls}).select("uri").distinct()
        if among is not None and v == same[n.out]:
            df = df.join(among.select("uri"), "uri", "left_semi")
        for x in own[1:]:
            df = df.join(world.members({n.vars[x][2]}).select("uri"), "uri", "left_semi")
        for var, prop, op, kind, value in n.consts:
            if var in own:
                df = df.join(test(world.columns(n.vars[var][2], [prop]), prop, op, F.lit(value)), "uri", "left_semi")
        near: dict[str, list] = {}
        for i, j in enumerate(joins):
            if i in used:
                continue
            a, b = same[j[1]], same[j[3] if j[0] == "ref" else j[5] if j[0] == "value" else j[1]]
            if a == b == v:
                p, op, q = (j[2], "=", "@self") if j[0] == "ref" else (j[2], j[3], j[5] if j[0] == "self" else j[6])
                df = df.join(test(world.columns(cls, [p, q]), p, op, F.col(q)), "uri", "left_semi")
            elif v in (a, b):
                near.setdefault(b if a == v else a, []).append(i)
        for w, at in near.items():
            on, lp, rp = [], [], []
            for i in at:
                j = joins[i]
                p, op, q = (j[2], "=", "@self") if j[0] == "ref" else (j[2], j[3], j[6])
                if same[j[1]] != v:
                    p, op, q = q, FLIPPED[op], p
                on.append((op, len(lp)))
                lp.append(p)
                rp.append(q)
            other = next(x for x, t in same.items() if t == w)
            left = world.columns(cls, lp).select("uri", *[F.col(p).alias(f"_l{i}") for i, p in enumerate(lp)])
            right = world.columns(n.vars[other][2], rp).join(holders(w, used | set(at)), "uri", "left_semi").select(*[F.col(p).alias(f"_r{i}") for i, p in enumerate(rp)])
            df = df.join(left.join(right, [_compare(op, F.col(f"_l{i}"), F.col(f"_r{i}")) for op, i in on], "left_semi").select("uri").distinct(), "uri", "left_semi")
        return df

    return holders(same[n.out], frozenset())


def evaluate_all(world: World, rules: dict[str, str], registry: Registry, among: DataFrame | None = None) -> DataFrame:
    """(rule_name, uri): every rule over the whole base, one query each. among: only these uris are looked at. Cyclic rules aren't for this baseline."""
    parts = []
    for name, text in rules.items():
        for n in normalize(lang.parse(text), registry):
            parts.append(compile_rule(world, n, among).select(F.lit(name).alias("rule_name"), "uri"))
    return union(parts).distinct() if parts else world.spark.createDataFrame([], "rule_name string, uri string")


def scan_rules(world: World, batch: World, rules: dict[str, str], registry: Registry) -> DataFrame:
    """Every rule tested on each new document of `batch`, without index or shared parts; only what the documents refer to is read from the base."""
    return evaluate_all(world, rules, registry, batch.members(set(batch.frames)).select("uri"))


def one_by_one(world: World, documents: list[World], catalog: Catalog) -> DataFrame:
    """(uri, atomic_id): one filter run for each document, as it comes; each pays the fixed costs of a run.

    `world` holds all resources; what isn't in `documents` is registered before them, and its matches are the store of the first run.
    """
    rest = world.without(union([d.members(set(d.frames)).select("uri") for d in documents]))
    store, found = cascade.run(rest, catalog).matches, []
    for d in documents:
        found.append(cascade.run(d, catalog, base=world, store=store).matches)
        store = store.unionByName(found[-1])
    return cascade.end_matches(union(found), catalog).distinct()


def cachers_list(cache: DataFrame) -> DataFrame:
    """(uri, subscribers): who caches each resource."""
    return cache.groupBy("uri").agg(F.array_sort(F.collect_set("subscriber_id")).alias("subscribers"))


def notify_cachers(cachers: DataFrame, changes: DataFrame) -> DataFrame:
    """(subscriber_id, kind, uri): whoever caches a changed resource hears of it. It can't tell that a rule stopped matching, or that a referrer has moved."""
    kind = F.when(F.col("kind") == "deleted", "REMOVE").otherwise("REFRESH").alias("kind")
    return changes.join(cachers, "uri").select(F.explode("subscribers").alias("subscriber_id"), kind, "uri")


def ttl(cache: DataFrame, now: int, lifetime: int) -> DataFrame:
    """Entries (subscriber_id, uri, last_seen) that haven't outlived their time."""
    return cache.where(F.col("last_seen") + lifetime >= now)


def stale_over_time(cache: DataFrame, truth: DataFrame, times: range, lifetime: int) -> DataFrame:
    """(now, kind, n): `staleness` of what is left of the cache (subscriber_id, uri, last_seen) at each moment."""
    return union([staleness(ttl(cache.where(F.col("last_seen") <= t), t, lifetime), truth).select(F.lit(t).alias("now"), "kind", "n") for t in times])


def staleness(cache: DataFrame, truth: DataFrame) -> DataFrame:
    """(kind, n): entries that no rule matches ('stale') and matches that aren't cached ('missing')."""
    a, b = cache.select("subscriber_id", "uri").distinct(), truth.select("subscriber_id", "uri").distinct()
    stale = a.join(b, ["subscriber_id", "uri"], "left_anti").agg(F.lit("stale").alias("kind"), F.count("*").alias("n"))
    return stale.unionByName(b.join(a, ["subscriber_id", "uri"], "left_anti").agg(F.lit("missing").alias("kind"), F.count("*").alias("n")))
