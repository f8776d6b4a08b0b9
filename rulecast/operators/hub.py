"""The hub: all public resources, all rules, and what every subscriber caches."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.graph import Catalog
from ..schema import Registry
from . import cascade, publish
from .change import apply_batch, diff
from .state import World, cut, empty_matches, union


MANIFEST = "gen int, batch_id long, seen array<long>, classes array<string>, rules array<struct<subscriber:string,name:string,text:string>>"


#: Batches after which the differences are merged into new tables of all resources and matches.
MERGE_EVERY = 8


@dataclass
class Snapshot:
    """A hub's state after a batch: its tables and their differences. Each batch writes new ones and then names them, so a failed batch leaves the old ones valid."""

    batch_id: int
    world: World
    store: DataFrame


class Hub:
    """register() and remove() bring batches of documents, subscribe() and unsubscribe() rules; each returns notifications (subscriber_id, kind, uri)."""

    def __init__(self, spark: SparkSession, registry: Registry, frames: dict[str, DataFrame] | None = None, **options: bool):
        self.spark, self.registry, self.options = spark, registry, options
        self.catalog = Catalog(registry, **{k: v for k, v in options.items() if k in ("share", "order", "conjunction")})
        self.state = Snapshot(-1, World(spark, registry, frames or {}).public(), empty_matches(spark))
        self.seen: set[int] = set()
        self.batches = 0
        self.texts: dict[tuple[str, str], str] = {}

    @property
    def world(self) -> World:
        return self.state.world

    def routed(self, store: DataFrame | None = None) -> DataFrame:
        return publish.route(self.state.store if store is None else store, self.catalog)

    def cache(self, strong: bool = True) -> DataFrame:
        """(subscriber_id, uri, reason): matches, and what they keep by strong references."""
        roots = publish.cached(self.routed())
        if not strong:
            return roots.withColumn("reason", F.lit("match"))
        reach = publish.strong_closure(roots, self.world.links(publish.strong_properties(self.world)))
        return reach.select("subscriber_id", "uri", F.when(F.col("depth") == 0, "match").otherwise("strong").alias("reason"))

    def subscribe(self, subscriber: str, rules: dict[str, str]) -> DataFrame:
        """Register named rules; the resources that are there already are filtered for the atomic rules that are new, reused ones are in the store."""
        had = publish.cached(self.routed().where(F.col("subscriber_id") == subscriber))
        had = cut(had, "had")
        new: set[int] = set()
        for name, text in rules.items():
            new |= set(self.catalog.subscribe(subscriber, name, text))
            self.texts[subscriber, name] = text
        if new and self.world.frames:
            filled = self.fill(new)
            self.state = Snapshot(self.state.batch_id, self.world, cut(self.state.store.unionByName(filled).distinct(), "store"))
        after = publish.cached(self.routed().where(F.col("subscriber_id") == subscriber))
        return publish.plan_notifications(had, after, had.where("false").select("uri"))

    def fill(self, new: set[int]) -> DataFrame:
        """Matches of new atomic rules over all resources; their parents that aren't new are read from the store."""
        from .match import affected_triggers

        found = cut(affected_triggers(self.world, self.catalog, only={t.id for t in self.catalog.triggers if t.id in new}), "fill")
        known = self.state.store.unionByName(found)
        out = [found]
        for level, rules in sorted(cascade.by_level(self.catalog, new).items()):
            d = cut(cascade.level_matches(self.world, rules, known, known), "fill")
            out.append(d)
            known = known.unionByName(d)
        return union(out)

    def unsubscribe(self, subscriber: str, name: str) -> DataFrame:
        """Drop a rule; what only it kept in the cache is removed, and the matches of atomic rules that nobody needs go."""
        had = cut(publish.cached(self.routed().where(F.col("subscriber_id") == subscriber)), "had")
        self.catalog.unsubscribe(subscriber, name)
        self.texts.pop((subscriber, name), None)
        ids = cascade._frame(self.spark, [(i,) for i in self.catalog.atomic], "atomic_id long")
        self.state = Snapshot(self.state.batch_id, self.world, cut(self.state.store.join(ids, "atomic_id", "left_semi"), "store"))
        after = publish.cached(self.routed().where(F.col("subscriber_id") == subscriber))
        return publish.plan_notifications(had, after, had.where("false").select("uri"))

    def register(self, frames: dict[str, DataFrame], removed: DataFrame | None = None, batch_id: int | None = None, mode: str | None = None) -> DataFrame:
        """New and changed resources by class, and uris that go. A batch id that was seen before changes nothing.

        Only the batch and what it changes are written: resources and matches are tables with differences, which are merged every MERGE_EVERY batches.
        """
        if batch_id is not None and batch_id in self.seen:
            return self.spark.createDataFrame([], "subscriber_id string, kind string, uri string")
        batch = World(self.spark, self.registry, frames).public()
        held = World(self.spark, self.registry, {c: cut(df, "batch") for c, df in batch.frames.items()})
        uris = held.members(set(held.frames)).select("uri") if held.frames else self.spark.createDataFrame([], "uri string")
        out = cut(uris if removed is None else uris.unionByName(removed.select("uri")), "out")
        changes = cut(diff(self.world.only(out), held), "changes")
        new = self.world.without(out).plus(held)
        if mode is None:
            mode = "insert_only" if changes.where("kind <> 'inserted'").isEmpty() else "three_pass"
        c = apply_batch(self.world, new, self.state.store, self.catalog, changes, mode)
        fresh = self._with_referrers(new, changes.where("kind = 'updated'").select("uri"))
        moved = cut(c.lost.select("uri").unionByName(c.won.select("uri")).unionByName(fresh).distinct(), "moved")
        cached = lambda store: publish.cached(self.routed(store.join(moved, "uri", "left_semi")))
        notes = cut(publish.plan_notifications(cached(self.state.store), cached(c.store), fresh), "notes")
        self.batches += 1
        store = c.store
        if self.batches % MERGE_EVERY == 0:
            new, store = World(self.spark, self.registry, {k: cut(df, "base") for k, df in new.frames.items()}), cut(store, "store")
        self.state = Snapshot(self.state.batch_id + 1 if batch_id is None else batch_id, new, store)
        if batch_id is not None:
            self.seen.add(batch_id)
        return notes

    def _with_referrers(self, world: World, changed: DataFrame) -> DataFrame:
        """Changed resources, and those that keep them by strong references."""
        links = world.links(publish.strong_properties(world))
        return changed.unionByName(links.join(changed, F.col("dst") == F.col("uri")).select(F.col("src").alias("uri"))).distinct()

    def remove(self, uris: DataFrame) -> DataFrame:
        return self.register({}, uris)

    # -- state on disk ------------------------------------------------------------------------------------------------

    def save(self, path: str) -> int:
        """Write the state as a new generation, then name it in the manifest; a run that fails before that leaves the last generation valid."""
        known = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{path}/manifest")
        exists = known.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).exists(known)
        gen = 1 + (self.spark.read.parquet(f"{path}/manifest").agg(F.max("gen")).first()[0] if exists else -1)
        for c, df in self.world.frames.items():
            df.write.mode("overwrite").parquet(f"{path}/gen{gen}/base/{c}")
        self.state.store.write.mode("overwrite").parquet(f"{path}/gen{gen}/matches")
        rules = [(s, n, t) for (s, n), t in self.texts.items()]
        row = (gen, self.state.batch_id, sorted(self.seen), sorted(self.world.frames), rules)
        self.spark.createDataFrame([row], MANIFEST).coalesce(1).write.mode("append").parquet(f"{path}/manifest")
        return gen

    @classmethod
    def load(cls, spark: SparkSession, registry: Registry, path: str, **options: bool) -> Hub:
        """The state that the manifest names last."""
        m = spark.read.schema(MANIFEST).parquet(f"{path}/manifest").orderBy(F.desc("gen")).first()
        hub = cls(spark, registry, {c: spark.read.parquet(f"{path}/gen{m.gen}/base/{c}") for c in m.classes}, **options)
        for r in m.rules:
            hub.catalog.subscribe(r.subscriber, r.name, r.text)
            hub.texts[r.subscriber, r.name] = r.text
        hub.state = Snapshot(m.batch_id, hub.world, spark.read.parquet(f"{path}/gen{m.gen}/matches"))
        hub.seen = set(m.seen)
        return hub

    def views(self, prefix: str = "") -> None:
        """Register atoms, matches, routed rules and the cache as views for SQL."""
        from .atoms import decompose

        decompose(self.world).createOrReplaceTempView(f"{prefix}atoms")
        self.state.store.createOrReplaceTempView(f"{prefix}matches")
        self.routed().createOrReplaceTempView(f"{prefix}routed")
        self.cache().createOrReplaceTempView(f"{prefix}cache")
