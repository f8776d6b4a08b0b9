"""Streams of documents."""

from pyspark.sql import functions as F

from rulecast.operators.hub import Hub
from rulecast.streaming import stream

from .test_changes import REG, SCHEMAS
from .test_filter import rows


def test_micro_batches_and_late_versions(spark, tmp_path):
    schema = "uri string, n long, s string, v int"
    for i, data in enumerate([[("c1", 9, "x", 1), ("c1", 1, "x", 2)], [("c2", 9, "x", 1)], [("c1", 8, "x", 3)]]):
        spark.createDataFrame(data, schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    hub = Hub(spark, REG)
    hub.subscribe("E1", {"r": "FROM C c WHERE c.n > 4 SEND c"})
    seen = []
    q = stream.start(hub, stream.read_files(spark, str(tmp_path / "in"), spark.createDataFrame([], schema).schema), lambda d: {"C": stream.latest(d, "uri", "v").drop("v")}, str(tmp_path / "cp"), lambda notes, b: seen.extend(rows(notes)))
    q.awaitTermination(120)
    assert sorted(seen) == [("E1", "ADD", "c1"), ("E1", "ADD", "c2")]


def test_time_to_live_state_and_windows(spark, tmp_path):
    spark.createDataFrame([("a",), ("a",), ("b",)], "uri string").coalesce(1).write.parquet(str(tmp_path / "in"))
    src = stream.read_files(spark, str(tmp_path / "in"), "uri string")
    q = stream.ttl_cache(src, 36_000_000).writeStream.format("memory").queryName("ttl").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert rows(spark.table("ttl")) == [("a", "ADD"), ("b", "ADD")]
    t = spark.createDataFrame([("ADD", "2024-01-01 00:01:00"), ("ADD", "2024-01-01 00:04:00"), ("REMOVE", "2024-01-01 00:07:00")], "kind string, t string").withColumn("t", F.to_timestamp("t"))
    assert [(r.kind, r.n) for r in stream.notification_counts(t, "t", "5 minutes").orderBy("start").collect()] == [("ADD", 2), ("REMOVE", 1)]


def test_resent_documents_count_once(spark, tmp_path):
    df = spark.createDataFrame([("a", "2024-01-01 00:00:00"), ("a", "2024-01-01 00:00:30")], "uri string, t string").withColumn("t", F.to_timestamp("t"))
    df.coalesce(1).write.parquet(str(tmp_path / "in"))
    src = stream.deduplicated(stream.read_files(spark, str(tmp_path / "in"), df.schema), "uri", "t", "10 minutes")
    q = src.writeStream.format("memory").queryName("once").trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert spark.table("once").count() == 1
    assert SCHEMAS
