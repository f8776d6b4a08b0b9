"""Resource identifiers: document URI, '#', local id."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def uri(kind: str, key: Column | str, local: str | Column) -> Column:
    key = F.col(key) if isinstance(key, str) else key
    return F.concat(F.lit(f"{kind}/"), key.cast("string"), F.lit("#"), F.lit(local) if isinstance(local, str) else local)


def document_of(col: Column | str) -> Column:
    return F.substring_index(col, "#", 1)


def local_of(col: Column | str) -> Column:
    return F.substring_index(col, "#", -1)
