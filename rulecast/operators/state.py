"""The resources a filter run sees, and what is kept between runs."""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schema import Registry
from ..session import ship


def shared_path(spark: SparkSession, name: str) -> str:
    """A new path below the folder that all executors share (spark.checkpoint.dir)."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        import tempfile

        base = "file://" + tempfile.mkdtemp(prefix="rulecast-")
    return f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def cut(df: DataFrame, name: str = "cut") -> DataFrame:
    """Write df to the shared folder and read it again: short plans, and lost executors cost no recomputation."""
    path = shared_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def union(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def empty_matches(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([], "uri string, atomic_id long")


class World:
    """Class frames at one moment, seen as links and property values."""

    def __init__(self, spark: SparkSession, registry: Registry, frames: dict[str, DataFrame]):
        self.spark, self.registry = ship(spark), registry
        self.frames = {c: registry.bind(c, df) for c, df in frames.items()}

    def columns(self, cls: str, props: list[str], below: bool = True) -> DataFrame:
        """uri and properties of a class (and those below it), one row for each combination of set members; missing properties are null."""
        parts = []
        for c in self.registry.family(cls) if below else [cls]:
            if c not in self.frames:
                continue
            df = self.frames[c]
            df = df.select("uri", *[(F.col("uri") if p == "@self" else F.col(p) if p in df.columns else F.lit(None)).alias(p) for p in dict.fromkeys(props)])
            for p in dict.fromkeys(props):
                if p != "@self" and self.registry.prop(c, p).multi:
                    df = df.withColumn(p, F.explode(p))
                kind = "string" if p == "@self" or self.registry.prop(cls, p).kind in ("str", "ref") else "double"
                df = df.withColumn(p, F.col(p).cast(kind))
            parts.append(df)
        if not parts:
            kinds = ", ".join(f"`{p}` {'string' if p == '@self' or self.registry.prop(cls, p).kind in ('str', 'ref') else 'double'}" for p in dict.fromkeys(props))
            return self.spark.createDataFrame([], f"uri string, {kinds}")
        return union(parts)

    def has(self, cls: str) -> bool:
        return any(c in self.frames for c in self.registry.family(cls))

    def values(self, wanted: set[tuple[str, str]]) -> DataFrame:
        """(uri, property, value, value_num) of (class, property) pairs."""
        parts = []
        for cls, prop in sorted(wanted):
            if not self.has(cls):
                continue
            text = prop == "@self" or self.registry.prop(cls, prop).kind in ("str", "ref")
            v = self.columns(cls, [prop]).where(F.col(prop).isNotNull())
            parts.append(v.select("uri", F.lit(prop).alias("property"), (F.col(prop) if text else F.lit(None).cast("string")).alias("value"), (F.lit(None).cast("double") if text else F.col(prop)).alias("value_num")))
        return union(parts) if parts else self.spark.createDataFrame([], "uri string, property string, value string, value_num double")

    def links(self, wanted: set[tuple[str, str]]) -> DataFrame:
        """(src, property, dst)."""
        v = self.values(wanted)
        return v.select(F.col("uri").alias("src"), "property", F.col("value").alias("dst"))

    def members(self, classes: set[str]) -> DataFrame:
        """(uri, cls) of all resources of the classes and those below them, each under the class asked for."""
        parts = [self.frames[c].select("uri", F.lit(cls).alias("cls")) for cls in sorted(classes) for c in self.registry.family(cls) if c in self.frames]
        return union(parts) if parts else self.spark.createDataFrame([], "uri string, cls string")

    def only(self, uris: DataFrame) -> World:
        """The resources among `uris`."""
        return World(self.spark, self.registry, {c: df.join(uris.select("uri"), "uri", "left_semi") for c, df in self.frames.items()})

    def without(self, uris: DataFrame) -> World:
        return World(self.spark, self.registry, {c: df.join(uris.select("uri"), "uri", "left_anti") for c, df in self.frames.items()})

    def plus(self, other: World) -> World:
        out = dict(self.frames)
        for c, df in other.frames.items():
            out[c] = out[c].unionByName(df, allowMissingColumns=True) if c in out else df
        return World(self.spark, self.registry, out)

    def public(self) -> World:
        """Without resources that are marked as local to a subscriber."""
        return World(self.spark, self.registry, {c: df.where("scope is null or scope = 'global'").drop("scope") if "scope" in df.columns else df for c, df in self.frames.items()})
