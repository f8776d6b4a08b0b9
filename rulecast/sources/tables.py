"""The given tables as class frames: one row per resource, `uri` and one column per property.

A frame reads only the columns of the properties that are used, since everything else is pruned from the scan.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.uris import uri


def micros(col: str) -> Column:
    return F.unix_micros(F.col(col).cast("timestamp"))


class Tables:
    """Class frames of a folder of Parquet tables, made on demand."""

    def __init__(self, spark: SparkSession, sf_dir: str, synth: int | None = None):
        self.spark, self.dir, self.synth = spark, sf_dir, synth

    def read(self, name: str) -> DataFrame:
        return self.spark.read.parquet(f"{self.dir}/{name}.parquet")

    def frame(self, cls: str) -> DataFrame:
        return getattr(self, f"_{cls.lower()}")()

    def frames(self, *classes: str) -> dict[str, DataFrame]:
        return {c: self.frame(c) for c in classes}

    def _region(self):
        return self.read("region").select(uri("region", "r_regionkey", "r").alias("uri"), "r_name")

    def _nation(self):
        return self.read("nation").select(uri("nation", "n_nationkey", "n").alias("uri"), "n_name", uri("region", "n_regionkey", "r").alias("region"))

    def _customer(self):
        return self.read("customer").select(uri("customer", "c_custkey", "c").alias("uri"), "c_name", "c_acctbal", "c_mktsegment", uri("nation", "c_nationkey", "n").alias("nation"))

    def _supplier(self):
        return self.read("supplier").select(uri("supplier", "s_suppkey", "s").alias("uri"), "s_name", "s_acctbal", uri("nation", "s_nationkey", "n").alias("nation"))

    def _part(self):
        return self.read("part").select(uri("part", "p_partkey", "p").alias("uri"), "p_name", "p_brand", "p_type", "p_size", "p_retailprice")

    def _orderheader(self):
        o = self.read("orders")
        more = [F.lit(self.synth).cast("long").alias("synth")] if self.synth is not None else []
        return o.select(uri("order", "o_orderkey", "head").alias("uri"), "o_orderpriority", "o_orderstatus", *more, uri("order", "o_orderkey", "facts").alias("facts"), uri("customer", "o_custkey", "c").alias("customer"))

    def _orderfacts(self):
        return self.read("orders").select(uri("order", "o_orderkey", "facts").alias("uri"), "o_orderkey", "o_totalprice", micros("o_orderdate").alias("o_orderdate"), F.lit(1).alias("one"))

    def _lineitem(self):
        li = self.read("lineitem")
        dup = F.row_number().over(Window.partitionBy("l_orderkey", "l_linenumber").orderBy(*[c for c in li.columns if c not in ("l_orderkey", "l_linenumber")]))
        key = F.concat_ws("-", F.col("l_orderkey"), F.col("l_linenumber"), dup)
        return li.select(
            uri("lineitem", key, "l").alias("uri"), "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", micros("l_shipdate").alias("l_shipdate"),
            uri("order", "l_orderkey", "head").alias("order"), uri("part", "l_partkey", "p").alias("part"), uri("supplier", "l_suppkey", "s").alias("supplier"),
        )

    def _event(self):
        return self.read("events").select(uri("event", "event_id", "e").alias("uri"), "event_type", "value", micros("ts").alias("ts"), F.get_json_object("props", "$.k").cast("long").alias("k"), uri("customer", "user_id", "c").alias("user"))

    def _doc(self):
        return self.read("documents").select(uri("doc", "doc_id", "d").alias("uri"), "text", "lang", "source", "n_chars", uri("doc", "doc_id", "label").alias("label"))

    def _label(self):
        return self.read("labels").select(uri("doc", "doc_id", "label").alias("uri"), "quality", "toxic")

    def _page(self):
        return self.read("pages").select(uri("page", "page_id", "p").alias("uri"), "url", "html")

    def _turn(self):
        local = F.concat(F.lit("t"), F.col("turn").cast("string"))
        return self.read("conversations").select(uri("conv", "conv_id", local).alias("uri"), "role", "text", "turn", F.length("text").alias("length"))

    def _conversation(self):
        local = F.concat(F.lit("t"), F.col("turn").cast("string"))
        turns = self.read("conversations").select("conv_id", uri("conv", "conv_id", local).alias("t"))
        return turns.groupBy("conv_id").agg(F.count("*").alias("n_turns"), F.collect_list("t").alias("turns")).select(uri("conv", "conv_id", "c").alias("uri"), "n_turns", "turns")

    def _benchitem(self):
        return self.read("benchmark").select(uri("bench", "item_id", "b").alias("uri"), "text")

    def _vector(self):
        return self.read("embeddings").select(uri("vec", "vec_id", "v").alias("uri"), "label")


def union_frames(*many: dict[str, DataFrame]) -> dict[str, DataFrame]:
    out: dict[str, DataFrame] = {}
    for frames in many:
        for c, df in frames.items():
            out[c] = out[c].unionByName(df, allowMissingColumns=True) if c in out else df
    return out


def mapped(frames: dict[str, DataFrame], change: Callable[[str, DataFrame], DataFrame]) -> dict[str, DataFrame]:
    return {c: change(c, df) for c, df in frames.items()}
