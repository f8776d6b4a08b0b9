"""An edge store: a subscriber's cached part of the hub and its own local resources, queried with the rule language."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.graph import Catalog
from . import cascade
from .hub import Hub
from .state import World, union


def evaluate(world: World, text: str, keep: bool = False) -> DataFrame:
    """(uri): the resources of `world` that a rule sends."""
    catalog = Catalog(world.registry)
    ends = catalog.subscribe("query", "query", text) and catalog.subscriptions["query", "query"]
    if not ends:
        return world.spark.createDataFrame([], "uri string")
    found = cascade.run(world, catalog, keep=keep)
    return cascade.end_matches(found.matches, catalog).select("uri").distinct()


class Edge:
    def __init__(self, hub: Hub, subscriber: str):
        self.hub, self.subscriber = hub, subscriber
        self.local: World | None = None

    def register_local(self, frames: dict[str, DataFrame]) -> None:
        """Private resources: seen by this edge's queries, never sent to the hub."""
        more = World(self.hub.spark, self.hub.registry, {c: df.drop("scope") for c, df in frames.items()})
        self.local = more if self.local is None else self.local.plus(more)

    def world(self) -> World:
        """What the edge holds: the cache with its strong closure, and the local resources."""
        cached = self.hub.cache().where(F.col("subscriber_id") == F.lit(self.subscriber))
        own = self.hub.world.only(cached.select("uri").distinct())
        return own if self.local is None else own.plus(self.local)

    def query(self, text: str) -> DataFrame:
        return evaluate(self.world(), text)


def cache_ratio(hub: Hub, subscriber: str) -> DataFrame:
    """(n_cached, n_all): resources in a subscriber's cache and at the hub."""
    n = hub.cache().where(F.col("subscriber_id") == F.lit(subscriber)).select(F.col("uri").alias("cached"), F.lit(None).cast("string").alias("uri"))
    parts = [df.select(F.lit(None).cast("string").alias("cached"), "uri") for df in hub.world.frames.values()]
    return union([n, *parts]).agg(F.countDistinct("cached").alias("n_cached"), F.count("uri").alias("n_all"))
