"""Cost and accuracy measures."""

from __future__ import annotations

import time
from dataclasses import asdict, dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .operators import cascade
from .operators.edge import Edge, evaluate
from .operators.hub import Hub
from .operators.state import World, cut
from .plans.graph import Catalog


@dataclass
class Registration:
    type: str
    rules: int
    docs: int
    total_ms: float
    avg_ms_per_doc: float
    rounds: int
    affected_triggers: int
    affected_joins: int
    out_rows: int
    variant: str = ""

    def row(self) -> dict:
        return asdict(self)


def registration(kind: str, world: World, catalog: Catalog, docs: int, variant: str = "", **options) -> Registration:
    """Run the filter on a batch of `docs` documents: the whole run over the batch size is the average registration time."""
    began = time.perf_counter()
    r = cascade.run(world, catalog, count=True, **options)
    n = cascade.end_matches(r.matches, catalog).count()
    ms = 1000 * (time.perf_counter() - began)
    return Registration(kind, len(catalog.subscriptions), docs, ms, ms / max(1, docs), r.rounds, r.counters["affected_triggers"], r.counters["affected_joins"], n, variant)


def affected(run: cascade.Result, catalog: Catalog) -> dict[str, int]:
    """How many triggers and join rules a counted run touched, of how many."""
    return {"affected_triggers": run.counters["affected_triggers"], "triggers": len(catalog.triggers), "affected_joins": run.counters["affected_joins"], "joins": len(catalog.joins)}


def over_deletion(candidates: DataFrame, after: DataFrame) -> DataFrame:
    """(candidates, wrong, removed) from the uris that the first pass found and those that match after the change."""
    x = candidates.select("uri").distinct().join(after.select("uri").distinct().withColumn("_still", F.lit(1)), "uri", "left")
    return x.agg(F.count("*").alias("candidates"), F.count("_still").alias("wrong"), F.count_if(F.col("_still").isNull()).alias("removed"))


def query_times(hub: Hub, subscriber: str, text: str) -> dict[str, float]:
    """Seconds of a query at an edge, over its cache alone, and of the same query at the hub; the edge's resources are at hand, as an edge keeps them."""
    held = World(hub.spark, hub.registry, {c: cut(df, "edge") for c, df in Edge(hub, subscriber).world().frames.items()})
    out = {}
    for name, world in (("edge", held), ("hub", hub.world)):
        began = time.perf_counter()
        evaluate(world, text).count()
        out[name] = time.perf_counter() - began
    return out


def difference(a: DataFrame, b: DataFrame) -> int:
    """Rows in which two results differ, as sets."""
    return a.distinct().exceptAll(b.distinct()).count() + b.distinct().exceptAll(a.distinct()).count()


def sharing(shared: Catalog, unshared: Catalog) -> dict[str, float]:
    """Atomic rules with and without sharing, and join rules per group."""
    return {"atomic_shared": len(shared.atomic), "atomic_unshared": len(unshared.atomic), "ratio": len(unshared.atomic) / max(1, len(shared.atomic)), "joins_per_group": len(shared.joins) / max(1, len(shared.groups))}


def notification_counts(notes: DataFrame) -> DataFrame:
    return notes.groupBy("kind").agg(F.count("*").alias("n"))
