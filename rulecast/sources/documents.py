"""Documents with nested resources: XML and JSON files to class frames.

A nested resource means the same as a referenced one: it becomes a row of its own class, and the property that held it a reference.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..schema import Registry


def read_json(spark: SparkSession, path: str, schema: str) -> DataFrame:
    """One document per line; `schema` names the fields."""
    return spark.read.schema(schema).json(path)


def read_xml(spark: SparkSession, path: str, row_tag: str, schema: str) -> DataFrame:
    """One document per element `row_tag`; attributes are fields that begin with an underscore."""
    return spark.read.format("xml").option("rowTag", row_tag).schema(schema).load(path)


def flatten_nested(df: DataFrame, cls: str, registry: Registry, doc: str = "doc_uri", local: str = "id") -> dict[str, DataFrame]:
    """Class frames of documents whose reference properties hold resources (structs or arrays of them) or references (strings).

    Every resource has a field `local`; its URI is the document's URI, '#', and that id. Null nested resources give no row and no reference.
    """
    out: dict[str, DataFrame] = {}
    cols = [F.concat(F.col(doc), F.lit("#"), F.col(local)).alias("uri")]
    for f in df.schema.fields:
        if f.name in (doc, local):
            continue
        p = registry.prop(cls, f.name)
        kind = f.dataType
        if p.kind == "ref" and isinstance(kind, T.StructType):
            held = df.where(F.col(f.name).isNotNull()).select(doc, f"{f.name}.*")
            cols.append(F.when(F.col(f.name).isNotNull(), F.concat(F.col(doc), F.lit("#"), F.col(f"{f.name}.{local}"))).alias(f.name))
        elif p.kind == "ref" and isinstance(kind, T.ArrayType) and isinstance(kind.elementType, T.StructType):
            held = df.select(doc, F.explode(f.name).alias("_x")).select(doc, "_x.*")
            cols.append(F.transform(F.col(f.name), lambda x: F.concat(F.col(doc), F.lit("#"), x[local])).alias(f.name))
        else:
            cols.append(F.col(f.name))
            continue
        for c, part in flatten_nested(held, p.target, registry, doc, local).items():
            out[c] = out[c].unionByName(part, allowMissingColumns=True) if c in out else part
    own = df.select(*cols)
    out[cls] = out[cls].unionByName(own, allowMissingColumns=True) if cls in out else own
    return out
