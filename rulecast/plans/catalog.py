"""The rule tables as DataFrames, and their files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .graph import Catalog, stable_id

TRIGGER_INDEX = "op string, cls string, property string, value string, value_num double, atomic_id long"
RULES = "atomic_id long, kind string, cls string, text string, group_id long, level int, needed int"
EDGES = "parent_id long, child_id long, slot int, group_id long"
GROUPS = "group_id long, text string, kind string"
SUBSCRIPTIONS = "subscriber_id string, rule_name string, end_atomic_id long"

OP_NAMES = {"ANY": "ANY", "=": "EQ", "!=": "NE", "<": "LT", "<=": "LE", ">": "GT", ">=": "GE", "contains": "CON", "not contains": "NCON", "in text": "IN_TEXT", "not in text": "NIN_TEXT"}


def _frame(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    """Rows of the driver as a DataFrame; Arrow batches, so that 10^5 rules take no time to ship."""
    import pandas as pd

    if not rows:
        return spark.createDataFrame([], schema)
    names = [c.strip().split(" ")[0] for c in schema.split(",")]
    return spark.createDataFrame(pd.DataFrame(rows, columns=names, dtype=object), schema)


#: Tables with more rows than this are written once for each state of the catalog and then read, not shipped with every plan.
WRITTEN_FROM = 2000


def _table(spark: SparkSession, memo: dict | None, key: object, rows: list[tuple] | None, schema: str) -> DataFrame:
    """A rule table, kept in memo while the rules stay as they are."""
    from ..operators.state import cut

    if memo is not None and (key, spark.sparkContext.applicationId) in memo:
        return memo[key, spark.sparkContext.applicationId]
    df = _frame(spark, rows or [], schema)
    if rows and len(rows) > WRITTEN_FROM:
        df = cut(df.coalesce(1), "rules")
    if memo is not None:
        memo[key, spark.sparkContext.applicationId] = df
    return df


def trigger_index(spark: SparkSession, catalog: Catalog, only: set[int] | None = None) -> DataFrame:
    if only is None and ("index", spark.sparkContext.applicationId) in catalog.memo:
        return _table(spark, catalog.memo, "index", None, TRIGGER_INDEX)
    rows = []
    for t in catalog.triggers:
        if only is not None and t.id not in only:
            continue
        prop, op, kind, const = t.params
        for cls in catalog.registry.family(t.cls):
            rows.append((OP_NAMES[op], cls, prop or "@self", const if kind == "str" else None, float(const) if kind == "num" else None, t.id))
    return _table(spark, catalog.memo if only is None else None, "index", rows, TRIGGER_INDEX)


def subscriptions(spark: SparkSession, catalog: Catalog) -> DataFrame:
    if ("subscriptions", spark.sparkContext.applicationId) in catalog.memo:
        return _table(spark, catalog.memo, "subscriptions", None, SUBSCRIPTIONS)
    return _table(spark, catalog.memo, "subscriptions", [(s, r, e) for (s, r), ends in catalog.subscriptions.items() for e in ends], SUBSCRIPTIONS)


def tables(spark: SparkSession, catalog: Catalog) -> dict[str, DataFrame]:
    rules = [(a.id, a.kind, a.cls, a.text, stable_id(a.group) if a.parents else None, a.level, catalog.needed[a.id]) for a in catalog.atomic.values()]
    edges = [(p, c, s, stable_id(catalog.atomic[c].group)) for p, c, s in catalog.edges()]
    groups = [(stable_id(g), g, rs[0].kind) for g, rs in catalog.groups.items()]
    return {"atomic_rules": _frame(spark, rules, RULES), "rule_edges": _frame(spark, edges, EDGES), "rule_groups": _frame(spark, groups, GROUPS), "trigger_index": trigger_index(spark, catalog), "subscriptions": subscriptions(spark, catalog)}


def save(spark: SparkSession, catalog: Catalog, path: str) -> None:
    """Write the tables; the trigger index is partitioned by operator and sorted, so that a reader prunes to the operators and classes it needs."""
    for name, df in tables(spark, catalog).items():
        if name == "trigger_index":
            df.repartition("op").sortWithinPartitions("cls", "property", "value", "value_num").write.mode("overwrite").partitionBy("op").parquet(f"{path}/{name}")
        else:
            df.coalesce(1).write.mode("overwrite").parquet(f"{path}/{name}")


def load(spark: SparkSession, path: str) -> dict[str, DataFrame]:
    return {n: spark.read.parquet(f"{path}/{n}") for n in ("atomic_rules", "rule_edges", "rule_groups", "trigger_index", "subscriptions")}


def merge_bulk(rules: DataFrame, more: DataFrame) -> DataFrame:
    """Merge atomic rules that don't fit the driver: those whose id isn't there yet are added (the same text always has the same id)."""
    return rules.unionByName(more.dropDuplicates(["atomic_id"]).join(rules.select("atomic_id"), "atomic_id", "left_anti"))
