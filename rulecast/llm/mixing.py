"""Mixing sources to target weights by repetition rates.

A source's rate is its target over its size. Each document is taken floor(rate) times, and once more with a probability equal to the
fraction; the draw is a hash of the seed and the document's id, so reruns agree.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import written

#: A word is a run of characters other than ASCII white space.
WORD = "[^\\\\x20\\\\x09-\\\\x0D]+"


def size_of(text: str) -> Column:
    return F.expr(f"coalesce(regexp_count({text}, '{WORD}'), 0)").cast("long")


def targets(sizes: DataFrame, weights: tuple[int, ...] = (5, 2, 1), most: int = 3) -> DataFrame:
    """(source, source_size, weight, target) from (source, source_size): weights go to the sources by code point, null last, in turn.

    Targets share the total by weight and stop at `most` times a source's size; the excess goes to the others by weight until none is
    above. That fixed point is a water level L with target = min(most * size, weight * L): sources in order of size / weight are capped
    first, so L follows from running sums and no loop is needed. One row for each source meets here, not the documents.
    """
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    pick = F.element_at(F.array(*[F.lit(w) for w in weights]), (F.pmod(F.row_number().over(by_name) - 1, F.lit(len(weights))) + 1).cast("int"))
    s = sizes.withColumn("weight", pick.cast("long")).withColumn("cap", F.col("source_size") * most)
    order = Window.orderBy((F.col("cap") / F.col("weight")), F.col("source").asc_nulls_last())
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.partitionBy()
    s = s.withColumn("total", F.sum("source_size").over(everything)).withColumn("all_weight", F.sum("weight").over(everything))
    s = s.withColumn("done_cap", F.coalesce(F.sum("cap").over(before), F.lit(0))).withColumn("done_weight", F.coalesce(F.sum("weight").over(before), F.lit(0)))
    s = s.withColumn("level", (F.col("total") - F.col("done_cap")).cast("double") / (F.col("all_weight") - F.col("done_weight")).cast("double"))
    # the first source, in that order, that stays under its cap at the level reached so far sets the level of all after it
    s = s.withColumn("free", F.col("cap").cast("double") >= F.col("weight").cast("double") * F.col("level"))
    level = F.min(F.when(F.col("free"), F.struct((F.col("cap") / F.col("weight")).alias("o"), F.col("done_weight"), F.col("level")))).over(everything)["level"]
    s = s.withColumn("final", level)
    target = F.when(F.col("cap").cast("double") <= F.col("weight").cast("double") * F.col("final"), F.col("cap").cast("double")).otherwise(F.col("weight").cast("double") * F.col("final"))
    return s.select("source", "source_size", "weight", F.coalesce(target, F.lit(0.0)).alias("target"))


def draw(key: str, seed: str, text: str = "text") -> Column:
    """A number in [0, 1) from the MD5 of seed and id; a null id gives way to the MD5 of the text, so that such rows draw apart."""
    name = f"coalesce(cast({key} as string), md5(cast(coalesce({text}, '') as binary)))"
    return F.expr(f"cast(conv(substr(md5(cast(concat('{seed}:', {name}) as binary)), 1, 12), 16, 10) as double) / 281474976710656D")


def copies(docs: DataFrame, seed: str = "mix", weights: tuple[int, ...] = (5, 2, 1), most: int = 3, key: str = "doc_id", text: str = "text", source: str = "source") -> DataFrame:
    """docs with _size, _source_size, _target and _copies, how often each row is taken.

    Null and empty texts have size 0; a source of size 0 takes none of its rows. Rows that repeat an id share its draw. An empty table
    gives an empty one. The sources' sizes are summed before they are shuffled, so a hot source costs no more than any other.
    """
    kept = docs.withColumn("_size", size_of(text)).withColumn("_source", F.col(source)).withColumn("_draw", draw(key, seed, text))
    per = targets(kept.groupBy(F.col("_source").alias("source")).agg(F.sum("_size").alias("source_size")), weights, most)
    # written, so that its size is known: few sources are broadcast, and documents are shuffled only where there are very many
    per = written(per.select(F.col("source").alias("_s"), F.col("source_size").alias("_source_size"), F.col("target").alias("_target")), "targets", keep=True)
    out = kept.join(per, F.col("_source").eqNullSafe(F.col("_s")), "left")
    rate = F.when(F.col("_source_size") > 0, F.col("_target") / F.col("_source_size").cast("double")).otherwise(F.lit(0.0))
    out = out.withColumn("_rate", rate)
    more = F.when(F.col("_draw") < F.col("_rate") - F.floor("_rate"), F.lit(1)).otherwise(F.lit(0))
    return out.withColumn("_copies", (F.floor("_rate") + more).cast("long")).drop("_s", "_source", "_rate", "_draw")


def mixed(docs: DataFrame, **options) -> DataFrame:
    """The mix itself: each row of docs as often as it is taken, with the columns of docs."""
    taken = copies(docs, **options).where("_copies > 0")
    each = taken.withColumn("_turn", F.explode(F.sequence(F.lit(1).cast("long"), F.col("_copies"))))
    return each.select(*[F.col(f"`{c}`") for c in docs.columns])


#: DuckDB SQL for op4 with the settings above.
SQL = r"""
WITH d AS (SELECT doc_id, source, CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size, coalesce(CAST(doc_id AS VARCHAR), md5(coalesce(text, ''))) AS name FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
w AS (SELECT *, CAST([5, 2, 1][CAST((row_number() OVER (ORDER BY source ASC NULLS LAST) - 1) % 3 AS INTEGER) + 1] AS BIGINT) AS weight, source_size * 3 AS cap FROM s),
r AS (SELECT *, cap / CAST(weight AS DOUBLE) AS o,
        CAST(sum(source_size) OVER () AS BIGINT) AS total, CAST(sum(weight) OVER () AS BIGINT) AS all_weight,
        CAST(coalesce(sum(cap) OVER win, 0) AS BIGINT) AS done_cap, CAST(coalesce(sum(weight) OVER win, 0) AS BIGINT) AS done_weight
      FROM w WINDOW win AS (ORDER BY cap / CAST(weight AS DOUBLE), source ASC NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
l AS (SELECT *, CAST(total - done_cap AS DOUBLE) / CAST(all_weight - done_weight AS DOUBLE) AS level FROM r),
f AS (SELECT arg_min(level, o * 1e6 + done_weight) AS final FROM l WHERE CAST(cap AS DOUBLE) >= CAST(weight AS DOUBLE) * level),
t AS (SELECT source, source_size, CASE WHEN CAST(cap AS DOUBLE) <= CAST(weight AS DOUBLE) * final THEN CAST(cap AS DOUBLE) ELSE CAST(weight AS DOUBLE) * final END AS target FROM l, f),
j AS (SELECT d.doc_id, d.size, t.source_size, t.target,
        CASE WHEN t.source_size > 0 THEN t.target / CAST(t.source_size AS DOUBLE) ELSE 0.0 END AS rate,
        CAST(CAST('0x' || substr(md5('mix:' || d.name), 1, 12) AS UBIGINT) AS DOUBLE) / 281474976710656.0 AS u
      FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, source_size, target, size * (CAST(floor(rate) AS BIGINT) + CASE WHEN u < rate - floor(rate) THEN 1 ELSE 0 END) AS taken FROM j
"""
