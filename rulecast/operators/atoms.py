"""Documents as atoms: one row per property value of a resource, and one identity row per resource."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .state import World, union

ATOMS = "uri string, cls string, property string, value string, value_num double"


def _each(col: Column, atom: Callable[[Column], Column]) -> Column:
    return F.transform(col, lambda x: atom(x))


def decompose(world: World, interest: set[tuple[str, str]] | None = None, doubles_as_text: bool = False) -> DataFrame:
    """Atoms of all resources. `interest` keeps the (class, property) pairs that some rule mentions, and with them the columns that are read.

    A null property has no atom; a set-valued one has an atom for each member. Numbers are in value_num, and as text in value where their text
    is the same everywhere: whole numbers, or any with doubles_as_text.
    """
    parts = []
    for cls, df in sorted(world.frames.items()):
        structs = []
        nothing = F.lit(None).cast("double")
        if interest is None or (cls, "@self") in interest:
            structs.append(F.struct(F.lit("@self").alias("property"), F.col("uri").alias("value"), nothing.alias("value_num")))
        many = []
        kinds = dict(df.dtypes)
        for prop in df.columns:
            if prop in ("uri", "doc_uri", "version", "scope") or interest is not None and (cls, prop) not in interest:
                continue
            spec = world.registry.prop(cls, prop)
            text = spec.kind in ("str", "ref")

            def atom(col, prop=prop, text=text, whole=not kinds[prop].startswith(("double", "float", "decimal"))):
                value = col.cast("string") if text or whole or doubles_as_text else F.lit(None).cast("string")
                number = nothing if text else col.try_cast("double")
                return F.struct(F.lit(prop).alias("property"), value.alias("value"), number.alias("value_num"))

            if spec.multi:
                many.append(_each(F.col(prop), atom))
            else:
                structs.append(F.when(F.col(prop).isNotNull(), atom(F.col(prop))))
        if not structs and not many:
            continue
        every = F.array(*structs) if structs else F.array()
        for m in many:
            every = F.concat(every, F.coalesce(m, F.array().cast("array<struct<property:string,value:string,value_num:double>>"))) if structs else m
        rows = df.select("uri", F.lit(cls).alias("cls"), F.explode(F.filter(every, lambda x: x.isNotNull())).alias("a"))
        parts.append(rows.select("uri", "cls", "a.property", "a.value", "a.value_num"))
    return union(parts) if parts else world.spark.createDataFrame([], ATOMS)
