"""Join rules, evaluated level by level over sets of matches.

All rule groups of one kind are evaluated in one join: matches of parents are linked first, and the pair of parents then names the child. So a parent that
many rules share costs one row per link, not one per rule. The number of levels is known from the dependency graph before the run begins.
"""

from __future__ import annotations

from collections import defaultdict
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.catalog import _frame, _table
from ..plans.graph import Atomic, Catalog
from .match import affected_triggers, gram, grams
from .state import World, cut, empty_matches, union

LOWER, UPPER = {">", ">="}, {"<", "<="}


def _compare(op: str, a, b):
    return {
        "=": lambda: a == b, "!=": lambda: a != b, "<": lambda: a < b, "<=": lambda: a <= b, ">": lambda: a > b, ">=": lambda: a >= b,
        "contains": lambda: a.contains(b), "not contains": lambda: ~a.contains(b), "in text": lambda: b.contains(a), "not in text": lambda: ~b.contains(a),
    }[op]()


class Rules(list):
    """Atomic rules that are evaluated together, and the tables made for them."""

    def __init__(self, rules=()):
        super().__init__(rules)
        self.memo: dict = {}

    def split(self, key) -> dict[object, Rules]:
        if ("split", key) not in self.memo:
            out: dict[object, Rules] = {}
            for a in self:
                out.setdefault(key(a), Rules()).append(a)
            self.memo["split", key] = out
        return self.memo["split", key]


def _kind(a: Atomic) -> str:
    return a.kind


def _way(a: Atomic) -> str:
    return a.params[1]


def _pairs(world: World, rules: Rules, *extra: str) -> DataFrame:
    """(l, r, child and what else names the group) for rules with two parents."""
    if ("pairs", world.spark.sparkContext.applicationId) in rules.memo:
        return rules.memo["pairs", world.spark.sparkContext.applicationId]
    rows = [(a.parents[0], a.parents[1], a.id, *(str(p) for p in a.params[: len(extra)])) for a in rules]
    return _table(world.spark, rules.memo, "pairs", rows, ", ".join(["l long", "r long", "child long", *(f"{e} string" for e in extra)]))


def _side(matches: DataFrame, pairs: DataFrame, side: str, name: str) -> DataFrame:
    """Matches of the parents that stand on one side of the pairs."""
    ids = pairs.select(F.col(side).alias("atomic_id")).distinct()
    return matches.join(ids, "atomic_id", "left_semi").select(F.col("uri").alias(name), F.col("atomic_id").alias(side))


def _same(world: World, rules: list[Atomic], left: DataFrame, right: DataFrame) -> DataFrame:
    p = _pairs(world, rules)
    both = _side(left, p, "l", "uri").join(_side(right, p, "r", "uri"), "uri")
    return both.join(p, ["l", "r"]).select("uri", F.col("child").alias("atomic_id"))


def _all(world: World, rules: Rules, touched: DataFrame, whole: DataFrame) -> DataFrame:
    """Resources that match all parents, by counting how many they match; only resources that match one in `touched` are counted."""
    rows = [(p, a.id, len(a.parents)) for a in rules for p in a.parents]
    edges = _table(world.spark, rules.memo, "all", rows, "atomic_id long, child long, k int")
    some = touched.join(edges, "atomic_id").select("uri", "child").distinct()
    got = whole.join(edges, "atomic_id").join(some, ["uri", "child"], "left_semi").groupBy("uri", "child", "k").agg(F.countDistinct("atomic_id").alias("n"))
    return got.where("n = k").select("uri", F.col("child").alias("atomic_id"))


def _ref(world: World, rules: list[Atomic], left: DataFrame, right: DataFrame) -> DataFrame:
    parts = []
    for way, near, far in (("out", "src", "dst"), ("in", "dst", "src")):
        own = rules.split(_way).get(way)
        if not own:
            continue
        p = _pairs(world, own, "property")
        if "wanted" not in own.memo:
            own.memo["wanted"] = {((a.classes[0] if way == "out" else a.classes[1]), a.params[0]) for a in own}
        wanted = own.memo["wanted"]
        links = world.links(wanted).select(F.col(near).alias("uri"), "property", F.col(far).alias("other"))
        found = _side(left, p, "l", "uri").join(links, "uri").join(_side(right, p, "r", "other"), "other")
        parts.append(found.join(p, ["l", "r", "property"]).select("uri", F.col("child").alias("atomic_id")))
    return union(parts)


def _value(world: World, rules: list[Atomic], left: DataFrame, right: DataFrame) -> DataFrame:
    """For each operator: equality joins on values; order and inequality need the smallest and largest value of the right side only; contains shares substrings."""
    parts = []
    by_op = defaultdict(list)
    for a in rules:
        by_op[a.params[1], a.params[2]].append(a)
    for (op, kind), own in sorted(by_op.items()):
        rows = [(a.parents[0], a.parents[1], a.id, a.params[0], a.params[3]) for a in own]
        p = _frame(world.spark, rows, "l long, r long, child long, lp string, rp string")
        col = "value_num" if kind == "num" else "value"
        lv = world.values({(a.classes[0], a.params[0]) for a in own}).select("uri", F.col("property").alias("lp"), F.col(col).alias("lv"))
        rv = world.values({(a.classes[1], a.params[3]) for a in own}).select(F.col("uri").alias("other"), F.col("property").alias("rp"), F.col(col).alias("rv"))
        lhs = _side(left, p, "l", "uri").join(lv, "uri")
        rhs = _side(right, p, "r", "other").join(rv, "other").select("r", "rp", "rv")
        child = F.col("child").alias("atomic_id")
        if op == "=":
            found = lhs.join(rhs.distinct(), F.col("lv") == F.col("rv")).join(p, ["l", "r", "lp", "rp"])
        elif op in LOWER | UPPER | {"!="}:
            ends = rhs.groupBy("r", "rp").agg(F.min("rv").alias("least"), F.max("rv").alias("most"))
            limits = ends.join(p, ["r", "rp"])
            holds = _compare(op, F.col("lv"), F.col("least")) if op in LOWER else _compare(op, F.col("lv"), F.col("most")) if op in UPPER else ~((F.col("lv") == F.col("least")) & (F.col("lv") == F.col("most")))
            found = lhs.join(limits, ["l", "lp"]).where(holds)
        elif op in ("contains", "in text"):
            found = _contains(lhs, rhs.distinct(), op).join(p, ["l", "r", "lp", "rp"])
        else:  # negated contains: some value isn't held, so fewer values are held than there are
            plain = "contains" if op == "not contains" else "in text"
            values = rhs.distinct()
            held = _contains(lhs, values, plain, "lv", "rv").groupBy("uri", "l", "lp", "lv", "r", "rp").agg(F.countDistinct("rv").alias("held"))
            total = values.groupBy("r", "rp").agg(F.count("*").alias("total"))
            every = lhs.join(p, ["l", "lp"]).join(total, ["r", "rp"]).join(held, ["uri", "l", "lp", "lv", "r", "rp"], "left")
            found = every.where(F.coalesce("held", F.lit(0)) < F.col("total"))
        parts.append(found.select("uri", child))
    return union(parts)


#: Lengths in bytes of the substrings by which texts and the values they hold meet; a value stands under its first n bytes, n the largest of these it has.
WIDTHS = (12, 6, 3, 2, 1)


def _contains(lhs: DataFrame, rhs: DataFrame, op: str, *keep: str) -> DataFrame:
    """Text holds value: texts meet the values that begin with one of their substrings, and the values are then verified.

    Only substrings of lengths that some value needs are made. The empty value is in every text, and joins by its group.
    """
    text, value = ("lv", "rv") if op == "contains" else ("rv", "lv")
    texts, values = (lhs, rhs) if op == "contains" else (rhs, lhs)
    wide = F.coalesce(*[F.when(F.octet_length(value) >= n, n) for n in WIDTHS], F.lit(0))
    values = values.withColumn("n", wide).withColumn("gram", gram(F.col(value), F.col("n")))
    needed = F.broadcast(values.select("n").distinct())  # one row for each of WIDTHS at most
    held = texts.where(F.col(text).isNotNull()).withColumn("n", F.explode(F.array(*map(F.lit, (*WIDTHS, 0))))).where(F.col("n") <= F.octet_length(text)).join(needed, "n", "left_semi")
    held = held.withColumn("gram", F.explode(F.when(F.col("n") == 0, F.array(gram(F.col(text), F.col("n")))).otherwise(grams(F.col(text), F.greatest("n", F.lit(1))))))
    held = held.join(values.select("n", "gram").distinct(), ["n", "gram"], "left_semi")
    return held.join(values, ["n", "gram"]).where(F.col(text).contains(F.col(value))).select("uri", "l", "lp", "r", "rp", *keep)


def _self(world: World, rules: list[Atomic], left: DataFrame) -> DataFrame:
    parts = []
    by = defaultdict(list)
    for a in rules:
        by[a.params, a.classes[0]].append(a)
    for ((p, op, kind, q), cls), own in by.items():
        v = world.columns(cls, [p, q])
        v = v.where(_compare(op, F.col(p), F.col(q)))
        ids = _frame(world.spark, [(a.parents[0], a.id) for a in own], "atomic_id long, child long")
        parts.append(left.join(ids, "atomic_id").join(v.select("uri").distinct(), "uri", "left_semi").select("uri", F.col("child").alias("atomic_id")))
    return union(parts)


def _extremes(points: DataFrame, queries: DataFrame, op: str) -> DataFrame:
    """(r, v, least, most): for each query (r, v) the extremes of the points of r whose value x satisfies `v op x`.

    Points and queries are sorted together and cut into ranges. Inside a range the extremes run along the order; what the ranges before it hold, one row each, is added.
    """
    counts = op in (">=", "<=")  # points of the same value come before the query
    own = points.select("r", "v", F.lit(0 if counts else 1).alias("turn"), F.lit(False).alias("asks"), "least", "most")
    asked = queries.select("r", "v", F.lit(1 if counts else 0).alias("turn"), F.lit(True).alias("asks"))
    rows = own.unionByName(asked, allowMissingColumns=True).repartitionByRange("r", "v").withColumn("part", F.spark_partition_id())
    rows = cut(rows, "ranges")  # a row's range must not change when a lost task is run again
    along = F.asc if op in LOWER else F.desc
    inside = Window.partitionBy("r", "part").orderBy(along("v"), "turn").rowsBetween(Window.unboundedPreceding, 0)
    earlier = Window.partitionBy("r").orderBy(along("part")).rowsBetween(Window.unboundedPreceding, -1)
    held = rows.groupBy("r", "part").agg(F.min("least").alias("a"), F.max("most").alias("b"))
    held = held.select("r", "part", F.min("a").over(earlier).alias("a"), F.max("b").over(earlier).alias("b"))
    run = rows.withColumn("least", F.min("least").over(inside)).withColumn("most", F.max("most").over(inside)).where("asks")
    return run.join(held, ["r", "part"]).select("r", "v", F.least("least", "a").alias("least"), F.greatest("most", "b").alias("most"))


def _two_orders(lhs: DataFrame, rhs: DataFrame, ids: DataFrame, ops: list[str]) -> DataFrame:
    """Two predicates of order or inequality between the same variables: of the right rows that satisfy the first, only the extremes of the second value matter."""
    lhs = lhs.where("_l0 is not null and _l1 is not null").join(ids, "l")
    points = rhs.where("_r0 is not null and _r1 is not null").groupBy("r", F.col("_r0").alias("v")).agg(F.min("_r1").alias("least"), F.max("_r1").alias("most"))
    queries = lhs.select("r", F.col("_l0").alias("v")).distinct()
    value = F.col("_l1")
    least, most = F.col("least"), F.col("most")
    holds = _compare(ops[1], value, least) if ops[1] in LOWER else _compare(ops[1], value, most) if ops[1] in UPPER else ~((value == least) & (value == most))
    parts = [_extremes(points, queries, op) for op in ((">", "<") if ops[0] == "!=" else ops[:1])]
    return lhs.join(union(parts).withColumnRenamed("v", "_l0"), ["r", "_l0"]).where(holds)


def _multi(world: World, rules: list[Atomic], left: DataFrame, right: DataFrame) -> DataFrame:
    """Several predicates between two variables: the equalities join, the others filter the joined rows."""
    parts = []
    by = defaultdict(list)
    for a in rules:
        by[a.params, a.classes].append(a)
    for (preds, classes), own in by.items():
        ids = _pairs(world, Rules(own))
        lp = [p[1] if p[0] == "VALUE" or p[2] == "out" else "@self" for p in preds]
        rp = [p[4] if p[0] == "VALUE" else "@self" if p[2] == "out" else p[1] for p in preds]
        ops = [p[2] if p[0] == "VALUE" else "=" for p in preds]
        lc = world.columns(classes[0], lp).select("uri", *[F.col(c).alias(f"_l{i}") for i, c in enumerate(lp)])
        rc = world.columns(classes[1], rp).select(F.col("uri").alias("other"), *[F.col(c).alias(f"_r{i}") for i, c in enumerate(rp)])
        lhs, rhs = _side(left, ids, "l", "uri").join(lc, "uri"), _side(right, ids, "r", "other").join(rc, "other")
        on = [_compare(op, F.col(f"_l{i}"), F.col(f"_r{i}")) for i, op in enumerate(ops)]
        if len(ops) == 2 and set(ops) <= LOWER | UPPER | {"!="}:
            found = _two_orders(lhs, rhs, ids, ops)
        else:
            if "=" not in ops:
                rhs = rhs.distinct()
            found = lhs.join(rhs, on).join(ids, ["l", "r"])
        parts.append(found.select("uri", F.col("child").alias("atomic_id")))
    return union(parts)


def _cyclic(world: World, rules: list[Atomic], sides: list[DataFrame]) -> DataFrame:
    """A cycle of predicates: the variables are joined one after the other, each by all predicates that reach it, and only the first is kept.

    sides: the matches that each variable may take.
    """
    parts = []
    for a in rules:
        n = len(a.parents)
        need: dict[int, set[str]] = {i: set() for i in range(n)}
        tests = []
        for p in a.params:
            if p[0] == "ref":
                _, x, prop, y = p
                need[x].add(prop)
                need[y].add("@self")
                tests.append((x, prop, "=", y, "@self"))
            else:
                _, x, prop, op, _, y, other = p
                need[x].add(prop)
                need[y].add(other)
                tests.append((x, prop, op, y, other))
        tables = []
        for i in range(n):
            props = sorted(need[i])
            c = world.columns(a.classes[i], props).select("uri", *[F.col(q).alias(f"v{i}_{q}") for q in props])
            m = sides[i].where(F.col("atomic_id") == a.parents[i]).select("uri")
            tables.append(c.join(m, "uri", "left_semi").withColumnRenamed("uri", f"u{i}"))
        out, seen, rest = tables[0], {0}, list(tests)
        while len(seen) < n:
            i = next(i for t in rest for i in (t[0], t[3]) if i not in seen and (t[0] in seen or t[3] in seen))
            now = [t for t in rest if {t[0], t[3]} <= seen | {i}]
            rest = [t for t in rest if t not in now]
            out = out.join(tables[i], [_compare(op, F.col(f"`v{x}_{p}`"), F.col(f"`v{y}_{q}`")) for x, p, op, y, q in now])
            seen.add(i)
        for x, p, op, y, q in rest:
            out = out.where(_compare(op, F.col(f"`v{x}_{p}`"), F.col(f"`v{y}_{q}`")))
        parts.append(out.select(F.col("u0").alias("uri"), F.lit(a.id).cast("long").alias("atomic_id")).distinct())
    return union(parts)


def level_matches(world: World, rules: list[Atomic], left: DataFrame, right: DataFrame, groups: bool = True, changed: str | None = None, whole: DataFrame | None = None) -> DataFrame:
    """(uri, atomic_id) of one level's rules, first parents from `left` and second ones from `right`.

    groups=False evaluates one rule at a time. changed, whole: 'left' or 'right' names the side that holds changes only; rules over more than two
    variables then take each variable after the first in turn from the changes, and all others from `whole`.
    """
    if not groups:
        return union([level_matches(world, Rules([a]), left, right, True, changed, whole) for a in rules])
    parts = []
    rules = rules if isinstance(rules, Rules) else Rules(rules)
    for kind, own in sorted(rules.split(_kind).items()):
        if kind == "SAME":
            parts.append(_same(world, own, left, right))
        elif kind == "ALL":
            if changed != "right":
                parts.append(_all(world, own, left, left if changed is None else whole))
        elif kind == "REF":
            parts.append(_ref(world, own, left, right))
        elif kind == "VALUE":
            parts.append(_value(world, own, left, right))
        elif kind == "MULTI":
            parts.append(_multi(world, own, left, right))
        elif kind == "SELF":
            if changed != "right":
                parts.append(_self(world, own, left))
        else:
            for a in own:
                n = len(a.parents)
                if changed is None:
                    parts.append(_cyclic(world, [a], [left] + [right] * (n - 1)))
                elif changed == "left":
                    parts.append(_cyclic(world, [a], [left] + [whole] * (n - 1)))
                else:
                    parts += [_cyclic(world, [a], [right if i == k else whole for i in range(n)]) for k in range(1, n)]
    return union(parts).distinct() if parts else empty_matches(world.spark)


@dataclass
class Result:
    """All matches by level, and the counters of a run."""

    matches: DataFrame
    levels: list[DataFrame]
    rounds: int
    counters: dict[str, int] = field(default_factory=dict)


def delta_level(world: World, rules: list[Atomic], delta: DataFrame, whole: DataFrame, groups: bool = True) -> DataFrame:
    """Matches with at least one parent among `delta`; `whole` holds all matches, those of delta too."""
    a = level_matches(world, rules, delta, whole, groups, "left", whole)
    b = level_matches(world, rules, whole, delta, groups, "right", whole)
    return a.unionByName(b).distinct()


def by_level(catalog: Catalog, only: set[int] | None = None) -> dict[int, Rules]:
    if only is None and "levels" in catalog.memo:
        return catalog.memo["levels"]
    out: dict[int, Rules] = {}
    for a in catalog.joins:
        if only is None or a.id in only:
            out.setdefault(a.level, Rules()).append(a)
    if only is None:
        catalog.memo["levels"] = out
    return out


def run(world: World, catalog: Catalog, *, store: DataFrame | None = None, base: World | None = None, groups: bool = True, delta: str = "semi_naive", matcher: str = "triples", only: set[int] | None = None, keep: bool = True, count: bool = False) -> Result:
    """The filter on a batch of new resources.

    world: the batch; base: all resources, the batch among them (the batch alone if there is none); store: matches that hold already.
    delta='full' re-evaluates every level over all matches instead of the changed ones. keep: write each level to the shared folder.
    only: restrict the run to these atomic rules (a new subscription's). Returns the matches that the batch takes part in, whether or not they held before.
    """
    hold = (lambda d: cut(d, "level")) if keep else (lambda d: d)
    around = base or world
    first = hold(affected_triggers(world, catalog, matcher, None if only is None else {t.id for t in catalog.triggers if t.id in only}))
    levels, found, counters = [first], first, {}
    known = first if store is None else store.unionByName(first).distinct()
    todo = by_level(catalog, only)
    for level in range(1, catalog.height + 1):
        if level not in todo:
            continue
        if delta == "full" or store is None:
            new = level_matches(around, todo[level], known, known, groups)
        else:
            new = delta_level(around, todo[level], found, known, groups)
        new = hold(new)
        levels.append(new)
        found = found.unionByName(new)
        known = known.unionByName(new) if store is None else known.unionByName(new).distinct()
    if count:
        ids = first.select("atomic_id").distinct().count()
        counters = {"affected_triggers": ids, "affected_joins": sum(d.select("atomic_id").distinct().count() for d in levels[1:])}
    return Result(found, levels, len(levels) - 1, counters)


def end_matches(matches: DataFrame, catalog: Catalog) -> DataFrame:
    spark = matches.sparkSession
    ends = None if ("ends", spark.sparkContext.applicationId) in catalog.memo else [(e,) for e in sorted({e for ends in catalog.subscriptions.values() for e in ends})]
    return matches.join(_table(spark, catalog.memo, "ends", ends, "atomic_id long"), "atomic_id", "left_semi")
