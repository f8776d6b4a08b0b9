"""Helpers shared by the operators of this subpackage."""

from __future__ import annotations

import ctypes
from collections.abc import Iterable, Iterator
from contextlib import contextmanager
from contextvars import ContextVar

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.state import shared_path
from ..session import ship

#: Text handled at once inside a Python worker, in bytes; bounds the NumPy temporaries.
CHUNK_BYTES = 1 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table of a folder. The package goes to the executors first, as they run its functions."""
    return ship(spark).read.parquet(f"{sf_dir}/{name}.parquet")


_scratch: ContextVar[list[str] | None] = ContextVar("scratch", default=None)


@contextmanager
def scratch(spark: SparkSession) -> Iterator[None]:
    """Tables written inside go when it ends, so nothing lazy that reads them may outlive it: write what stays with keep=True."""
    paths: list[str] = []
    held = _scratch.set(paths)
    try:
        yield
    finally:
        _scratch.reset(held)
        for p in paths:
            path = spark._jvm.org.apache.hadoop.fs.Path(p)
            path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def written(df: DataFrame, name: str, keep: bool = False, **options: str) -> DataFrame:
    """Cut the lineage: write df to the shared folder and read it again."""
    spark = df.sparkSession
    path = shared_path(spark, name)
    if not keep and (paths := _scratch.get()) is not None:
        paths.append(path)
    df.write.options(**options).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def crc_mod(col: str, n: int):
    return F.expr(f"crc32(cast(cast({col} as string) as binary)) % {n}")


def text_bytes(column: pa.ChunkedArray | pa.Array) -> list[bytes]:
    """UTF-8 of each value; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if pa.types.is_string(column.type):
        column = column.cast(pa.binary())
    elif pa.types.is_large_string(column.type):
        column = column.cast(pa.large_binary())
    return [x or b"" for x in column.to_pylist()]


def pieces(batches: Iterable[pa.RecordBatch], limit: int = CHUNK_BYTES) -> Iterator[tuple[pa.RecordBatch, list[bytes]]]:
    """Cut Arrow batches so that each piece holds about `limit` bytes of column `text` (one row at least). Only a piece's texts are made Python objects at a time."""
    for batch in batches:
        if not batch.num_rows:
            continue
        end = np.cumsum(pc.fill_null(pc.binary_length(column(batch, "text")), 0).to_numpy(zero_copy_only=False).astype(np.int64))
        start, done = 0, 0
        while start < batch.num_rows:
            stop = min(batch.num_rows, int(np.searchsorted(end, done + limit)) + 1)
            piece = batch.slice(start, stop - start)
            yield piece, text_bytes(column(piece, "text"))
            start, done = stop, int(end[stop - 1])
    give_back()


def give_back() -> None:
    """Return freed memory to the system at the end of a task: worker processes live on and share an executor's limit."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):
        pass  # another C library


def column(batch: pa.RecordBatch, name: str) -> pa.Array:
    return batch.column(batch.schema.get_field_index(name))


def bounded_sample(df: DataFrame, by: str, limit: int, *, key: str = "doc_id") -> DataFrame:
    """For each value of `by` (few values), the `limit` rows that come first by a hash of the key.

    A top-k per value: each task keeps `limit` rows, so a value with most rows doesn't meet in one task.
    """
    order = F.expr(f"md5(cast(concat('s:', cast({key} as string)) as binary))")
    out = None
    for value in (0, 1):
        part = df.where(F.col(by) == value).orderBy(order, key).limit(limit)
        out = part if out is None else out.unionByName(part)
    return out


#: Bits of the filter below: at most 2^18 rows of 64 bits are broadcast, however many ids there are.
FILTER_BITS = 24


def maybe_in(df: DataFrame, key: str, ids: DataFrame) -> DataFrame:
    """df with a column _maybe: false only if the key isn't among the one column of ids. Without it few rows need to be shuffled for an exact join.

    A bitmap of hashed ids, built by a partial aggregation and broadcast; its size is bounded, and where many ids fill it, it merely tells less.
    """
    (name,) = ids.columns
    place = lambda c: f"(xxhash64(cast({c} as long)) & {(1 << FILTER_BITS) - 1})"
    bits = ids.where(F.col(name).isNotNull()).select(F.expr(f"shiftright({place(name)}, 6)").alias("_word"), F.expr(f"shiftleft(1L, cast({place(name)} & 63 as int))").alias("_bit"))
    bits = bits.groupBy("_word").agg(F.bit_or("_bit").alias("_bits"))
    at = df.withColumn("_at", F.expr(place(key))).withColumn("_word", F.expr("shiftright(_at, 6)"))
    return at.join(F.broadcast(bits), "_word", "left").withColumn("_maybe", F.expr("coalesce(shiftrightunsigned(_bits, cast(_at & 63 as int)) & 1, 0) = 1")).drop("_at", "_word", "_bits")
