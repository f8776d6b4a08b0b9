"""Affected triggers: atoms against the trigger index, one join per operator that is present.

One atom that meets a trigger's predicate is enough, so results are sets. Strategies for the same result:

- 'triples': atoms join the index on (class, property), and on the value where the operator allows it;
- 'columnar': each used column joins its own triggers, without the long form of atoms;
- 'sorted': order operators always go by ranks, all else as 'triples'.

Order operators and inequality have no value to join on, and a property alone would send all its atoms to one task. So where their constants are too
many for a broadcast join, an atom is given the range of constants it meets among the sorted ones (`rank_ranges`): no shuffle, and one row for
each atom until the range is written out (`expanded`).
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.catalog import OP_NAMES, trigger_index
from ..plans.graph import Catalog
from .atoms import decompose
from .state import World, empty_matches, union

ORDER = {"LT": lambda a, c: a < c, "LE": lambda a, c: a <= c, "GT": lambda a, c: a > c, "GE": lambda a, c: a >= c}
#: Sorted constants that one pass over a property holds (16 bytes each); more are met in several passes.
SORTED_MOST = 1_000_000
#: Part of the trigger index that is broadcast, in bytes of its constants and ids (their number is known before the join).
INDEX_BYTES = 1 << 20
#: Above this many constants per operator, contains goes through shared trigrams.
TRIGRAMS_FROM = 64
GRAM = 3
RANGES = "uri string, op string, cls string, property string, part int, first int, n int"


def _join(atoms: DataFrame, index: DataFrame, op: str, strings: bool, small: bool = False) -> DataFrame:
    t = index.select(F.col("cls").alias("t_cls"), F.col("property").alias("t_property"), F.col("value").alias("t_value"), F.col("value_num").alias("t_num"), "atomic_id")
    t = F.broadcast(t) if small else t
    on = (F.col("cls") == F.col("t_cls")) & (F.col("property") == F.col("t_property"))
    if op == "EQ":
        on &= F.col("value") == F.col("t_value") if strings else F.col("value_num") == F.col("t_num")
    elif op == "NE":
        on &= F.col("value") != F.col("t_value") if strings else F.col("value_num") != F.col("t_num")
    elif op in ORDER:
        on &= ORDER[op](F.col("value_num"), F.col("t_num"))
    elif op == "CON":
        on &= F.col("value").contains(F.col("t_value"))
    elif op == "NCON":
        on &= ~F.col("value").contains(F.col("t_value"))
    elif op == "IN_TEXT":
        on &= F.col("t_value").contains(F.col("value"))
    elif op == "NIN_TEXT":
        on &= ~F.col("t_value").contains(F.col("value"))
    return atoms.join(t, on).select("uri", "atomic_id")


def gram(col: Column, n: Column) -> Column:
    """Hash of the first n bytes."""
    return F.xxhash64(F.substr(col.cast("binary"), F.lit(1), n))


def grams(col: Column, n: Column | int = GRAM) -> Column:
    """Hashes of the distinct runs of n bytes of a text that has so many. Bytes are reached directly, characters only by a walk from the text's beginning."""
    n = n if isinstance(n, Column) else F.lit(n)
    raw = col.cast("binary")
    return F.array_distinct(F.transform(F.sequence(F.lit(1), F.octet_length(col) - n + 1), lambda i: F.xxhash64(F.substr(raw, i, n))))


def contains_by_grams(atoms: DataFrame, index: DataFrame, widths: Iterable[int] = (1, 2, GRAM)) -> DataFrame:
    """`contains` for many constants: each constant stands under its rarest trigram, values meet those they hold, and are verified.

    widths: lengths of grams, in bytes, that are needed; a constant shorter than a trigram is its own gram.
    """
    size = F.octet_length("value")
    each = index.where(size > 0).select("cls", "property", F.col("value").alias("t_value"), "atomic_id", F.explode(grams(F.col("value"), F.least(size, F.lit(GRAM)))).alias("gram"))
    wanted = each.select("cls", "property", "gram").distinct()
    of_value = F.array_distinct(F.flatten(F.array(*[F.when(size >= w, grams(F.col("value"), w)).otherwise(F.array().cast("array<bigint>")) for w in sorted(set(widths) - {0})])))
    held = atoms.where(size > 0).select("uri", "cls", "property", "value", F.explode(of_value).alias("gram"))
    held = held.join(wanted, ["cls", "property", "gram"], "left_semi")
    often = held.groupBy("cls", "property", "gram").count()
    rare = each.join(often, ["cls", "property", "gram"], "left").groupBy("cls", "property", "t_value", "atomic_id")
    rare = rare.agg(F.min_by("gram", F.struct(F.coalesce("count", F.lit(0)), "gram")).alias("gram"))
    out = held.join(rare, ["cls", "property", "gram"]).where(F.col("value").contains(F.col("t_value"))).select("uri", "atomic_id")
    # the empty constant, one trigger for each class and property, is in every value
    return out.unionByName(_join(atoms, index.where("value = ''"), "CON", True, True)) if 0 in widths else out


def _widths(catalog: Catalog, only: set[int] | None) -> set[int]:
    return {min(len(t.params[3].encode()), GRAM) for t in catalog.triggers if OP_NAMES[t.params[1]] == "CON" and (only is None or t.id in only)}


@dataclass
class Sorted:
    """The constants of one (operator, class, property) in order, each with its trigger."""

    op: str
    cls: str
    prop: str
    limits: np.ndarray
    ids: np.ndarray

    def parts(self) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        for k in range(0, len(self.ids), SORTED_MOST):
            yield k // SORTED_MOST, self.limits[k : k + SORTED_MOST], self.ids[k : k + SORTED_MOST]


def sorted_constants(catalog: Catalog, ops: Iterable[str] = tuple(ORDER), only: set[int] | None = None) -> list[Sorted]:
    """Numeric constants of the operators, by class and property."""
    key = ("sorted", *sorted(ops))
    if only is None and key in catalog.memo:
        return catalog.memo[key]
    held: dict[tuple[str, str, str], tuple[list[float], list[int]]] = {}
    for t in catalog.triggers:
        prop, op, kind, const = t.params
        if kind != "num" or OP_NAMES[op] not in ops or only is not None and t.id not in only:
            continue
        for cls in catalog.registry.family(t.cls):
            limits, ids = held.setdefault((OP_NAMES[op], cls, prop), ([], []))
            limits.append(float(const))
            ids.append(t.id)
    out = []
    for (op, cls, prop), (limits, ids) in sorted(held.items()):
        v, i = np.array(limits), np.array(ids, np.int64)
        order = np.argsort(v, kind="stable")
        out.append(Sorted(op, cls, prop, v[order], i[order]))
    if only is None:
        catalog.memo[key] = out
    return out


def rank_ranges(world: World, constants: list[Sorted]) -> DataFrame:
    """(uri, op, cls, property, part, first, n): the run of sorted constants (first from 1) that each value meets, where there is one.

    Narrow: each task looks its values up in the sorted constants, at most SORTED_MOST of them at a time. Inequality has up to two runs.
    """
    parts = []
    for s in constants:
        if s.cls not in world.frames:
            continue
        v = world.columns(s.cls, [s.prop], below=False).where(F.col(s.prop).isNotNull()).select("uri", F.col(s.prop).alias("v"))
        for k, limits, _ in s.parts():
            held = world.spark.sparkContext.broadcast(limits)

            def run(batches: Iterable[pa.RecordBatch], held=held, op=s.op) -> Iterator[pa.RecordBatch]:
                for batch in batches:
                    x, total = batch.column(1).to_numpy(zero_copy_only=False), len(held.value)
                    left, right = np.searchsorted(held.value, x, "left"), np.searchsorted(held.value, x, "right")
                    zero = np.zeros_like(left)
                    runs = {"GT": [(zero, left)], "GE": [(zero, right)], "LT": [(right, total - right)], "LE": [(left, total - left)], "NE": [(zero, left), (right, total - right)]}[op]
                    for first, n in runs:
                        some = pa.array(n > 0)
                        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array((first + 1).astype(np.int32)), pa.array(n.astype(np.int32))], names=["uri", "first", "n"]).filter(some)

            got = v.mapInArrow(run, "uri string, first int, n int")
            parts.append(got.select("uri", F.lit(s.op).alias("op"), F.lit(s.cls).alias("cls"), F.lit(s.prop).alias("property"), F.lit(k).alias("part"), "first", "n"))
    return union(parts) if parts else world.spark.createDataFrame([], RANGES)


def expanded(ranges: DataFrame, constants: list[Sorted]) -> DataFrame:
    """(uri, atomic_id): ranges written out. The ids of a range stand together in a broadcast array of at most SORTED_MOST, so nothing is shuffled."""
    spark = ranges.sparkSession
    parts = []
    for s in constants:
        for k, _, ids in s.parts():
            own = ranges.where((F.col("op") == s.op) & (F.col("cls") == s.cls) & (F.col("property") == s.prop) & (F.col("part") == k))
            table = pa.table({"part": pa.array([k], pa.int32()), "ids": pa.array([ids], pa.list_(pa.int64()))})
            parts.append(own.join(F.broadcast(spark.createDataFrame(table)), "part").select("uri", F.explode(F.slice("ids", F.col("first"), F.col("n"))).alias("atomic_id")))
    return union(parts) if parts else empty_matches(spark)


def rank_intervals(world: World, cls: str, prop: str, limits: list[float]) -> DataFrame:
    """(uri, n): how many of the limits each value exceeds. The matches of `>` rules are the n first, and needn't be written out before they are routed."""
    c = Sorted("GT", cls, prop, np.sort(np.array(limits, float)), np.arange(len(limits)))
    n = rank_ranges(world, [c]).groupBy("uri").agg(F.sum("n").alias("n"))
    return world.columns(cls, [prop]).where(F.col(prop).isNotNull()).select("uri").join(n, "uri", "left").select("uri", F.coalesce("n", F.lit(0)).cast("long").alias("n"))


def _columnar(world: World, catalog: Catalog, index: DataFrame, wanted: dict[tuple[str, str], set[tuple[str, bool]]]) -> DataFrame:
    parts = []
    for (cls, prop), ops in sorted(wanted.items()):
        if cls not in world.frames:
            continue
        for op, strings in sorted(ops):
            own = index.where((F.col("op") == op) & (F.col("cls") == cls) & (F.col("property") == prop))
            if op == "ANY":
                parts.append(world.frames[cls].select("uri", F.lit(cls).alias("cls")).join(own.select("cls", "atomic_id"), "cls").select("uri", "atomic_id"))
                continue
            v = world.columns(cls, [prop]).where(F.col(prop).isNotNull())
            a = v.select("uri", F.lit(cls).alias("cls"), F.lit(prop).alias("property"), (F.col(prop) if strings else F.lit(None).cast("string")).alias("value"), (F.lit(None).cast("double") if strings else F.col(prop)).alias("value_num"))
            parts.append(_join(a, own, op, strings))
    return union(parts).distinct() if parts else empty_matches(world.spark)


def _wanted(catalog: Catalog, only: set[int] | None) -> tuple[dict[tuple[str, str], set[tuple[str, bool]]], dict[tuple[str, bool], tuple[int, int]]]:
    """Which operators are used on each (class, property), and how many triggers each has, of how many bytes."""
    if only is None and "wanted" in catalog.memo:
        return catalog.memo["wanted"]
    wanted: dict[tuple[str, str], set[tuple[str, bool]]] = {}
    sizes: dict[tuple[str, bool], tuple[int, int]] = {}
    for t in catalog.triggers:
        if only is not None and t.id not in only:
            continue
        prop, op, kind, const = t.params
        key = (OP_NAMES[op], kind != "num")
        family = catalog.registry.family(t.cls)
        n, size = sizes.get(key, (0, 0))
        sizes[key] = n + 1, size + len(family) * (24 + len(const) + len(t.cls) + len(prop))
        for c in family:
            wanted.setdefault((c, prop or "@self"), set()).add(key)
    if only is None:
        catalog.memo["wanted"] = wanted, sizes
    return wanted, sizes


def affected_triggers(world: World, catalog: Catalog, strategy: str = "triples", only: set[int] | None = None, text: str = "auto") -> DataFrame:
    """(uri, atomic_id): all triggers that a resource of `world` meets, each once.

    only: the triggers to look at. text: 'auto', 'join' or 'grams' for contains.
    """
    wanted, sizes = _wanted(catalog, only)
    index = trigger_index(world.spark, catalog, only)
    if strategy == "columnar":
        return _columnar(world, catalog, index, wanted)
    if strategy not in ("triples", "sorted"):
        raise ValueError(f"unknown strategy {strategy}")
    ranked = {op for (op, strings), (_, size) in sizes.items() if not strings and (op in ORDER or op == "NE") and (size > INDEX_BYTES or strategy == "sorted" and op in ORDER)}
    once, parts = [], []
    if ranked:
        for s in sorted_constants(catalog, ranked, only):
            # a resource has one row, so one value of a single-valued property meets a trigger once
            (parts if catalog.registry.prop(s.cls, s.prop).multi else once).append(expanded(rank_ranges(world, [s]), [s]))
    rest = {k: v for k, v in sizes.items() if k[0] not in ranked or k[1]}
    if rest:
        interest = {p for p, ops in wanted.items() if ops & set(rest)}
        atoms = decompose(world, interest)
        for (op, strings), (n, size) in sorted(rest.items()):
            own = index.where((F.col("op") == op) & (F.col("value").isNotNull() if strings and op != "ANY" else F.col("value").isNull()))
            pairs = {p for p, ops in wanted.items() if (op, strings) in ops}
            few = atoms.where(F.col("property").isin(sorted({p for _, p in pairs})))
            if op == "CON" and (text == "grams" or text == "auto" and n > TRIGRAMS_FROM):
                parts.append(contains_by_grams(few, own, _widths(catalog, only)))
            elif size <= INDEX_BYTES or op in ("EQ", "ANY"):
                parts.append(_join(few, own, op, strings, size <= INDEX_BYTES))
            else:  # no value to spread atoms by: the atoms pass slices of the index that can be broadcast
                k = -(-size // INDEX_BYTES)
                parts += [_join(few, own.where(F.pmod(F.xxhash64("atomic_id"), F.lit(k)) == i), op, strings, True) for i in range(k)]
    if parts:
        once.append(union(parts).distinct())
    return union(once) if once else empty_matches(world.spark)
