"""Documents as streams: each micro-batch is a registration batch of the filter."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.hub import Hub


def latest(df: DataFrame, key: str, version: str) -> DataFrame:
    """Of several versions of a document in a batch, the last."""
    w = Window.partitionBy(key).orderBy(F.col(version).desc())
    return df.withColumn("_n", F.row_number().over(w)).where("_n = 1").drop("_n")


def start(hub: Hub, source: DataFrame, to_frames: Callable[[DataFrame], dict[str, DataFrame]], checkpoint: str, on_notes: Callable[[DataFrame, int], None] | None = None, trigger: dict | None = None) -> StreamingQuery:
    """Register each micro-batch with the hub. A batch that is replayed after a failure is refused by its id."""

    def each(df: DataFrame, batch_id: int) -> None:
        notes = hub.register(to_frames(df), batch_id=batch_id)
        if on_notes is not None:
            on_notes(notes, batch_id)

    return source.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()


def read_files(spark: SparkSession, path: str, schema, per_batch: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_batch).parquet(path)


def deduplicated(source: DataFrame, key: str, event_time: str, delay: str) -> DataFrame:
    """Documents that are sent again within the watermark count once."""
    return source.withWatermark(event_time, delay).dropDuplicatesWithinWatermark([key])


def notification_counts(notes: DataFrame, event_time: str, size: str, slide: str | None = None) -> DataFrame:
    """Notifications per window and kind."""
    window = F.window(event_time, size, slide) if slide else F.window(event_time, size)
    return notes.groupBy(window.alias("w"), "kind").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "kind", "n")


def ttl_cache(inserts: DataFrame, lifetime_ms: int) -> DataFrame:
    """(uri, kind) as resources enter a cache (ADD) and drop out of it (REMOVE) when they aren't inserted again for a time, by state with timeouts."""

    def step(key: tuple, rows: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            yield pd.DataFrame({"uri": [key[0]], "kind": ["REMOVE"]})
            return
        new = not state.exists
        for _ in rows:
            pass
        state.update((1,))
        state.setTimeoutDuration(lifetime_ms)
        if new:
            yield pd.DataFrame({"uri": [key[0]], "kind": ["ADD"]})

    return inserts.groupBy("uri").applyInPandasWithState(step, "uri string, kind string", "n int", "append", GroupStateTimeout.ProcessingTimeTimeout)
