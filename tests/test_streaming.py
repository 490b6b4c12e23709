"""Streams run to the end against batches; late rows; state."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from skewjoin.sources.tables import load
from skewjoin.streaming import probes


def events(spark, sf):
    return probes.source(spark, f"{sf}/events.parquet")


def test_late_rows_are_dropped(spark, sf, tmp_path):
    """Two files, the second with rows far behind the watermark that the first has set."""
    e = load(spark, sf, "events")
    folder = str(tmp_path / "in")
    newest = e.agg(F.max("ts")).first()[0]
    e.where(F.col("ts") >= F.lit(newest) - F.expr("interval 5 days")).coalesce(1).write.parquet(folder)
    q = probes.tumbling(probes.source(spark, f"{folder}/*.parquet")).writeStream.format("memory").queryName("late").outputMode("append").option("checkpointLocation", str(tmp_path / "c"))
    q = q.trigger(processingTime="0 seconds").start()
    try:
        q.processAllAvailable()
        e.where(F.col("ts") < F.lit(newest) - F.expr("interval 20 days")).limit(5).coalesce(1).write.mode("append").parquet(folder)
        q.processAllAvailable()
        dropped = sum(s["numRowsDroppedByWatermark"] for p in q.recentProgress for s in p["stateOperators"])
    finally:
        q.stop()
    assert 1 <= dropped <= 5  # counted after partial aggregation


def test_growing_store_keeps_a_bounded_vector(spark, sf, tmp_path):
    out = probes.to_table(probes.growing_store(events(spark, sf), "user_id", "value", most=3), "growing", str(tmp_path / "c"), "update")
    want = {r.user_id: r.n for r in load(spark, sf, "events").groupBy("user_id").agg(F.count(F.lit(1)).alias("n")).collect()}
    assert {r.key: r.n for r in out.groupBy("key").agg(F.max("n").alias("n")).collect()} == want


def test_running_profile(spark, sf, tmp_path):
    seen: list[dict] = []
    probes.running_profile(events(spark, sf), "user_id", seen, str(tmp_path / "c"))
    assert sum(s["n"] for s in seen) == load(spark, sf, "events").count() and seen[0]["max_f"] >= 1


@pytest.mark.parametrize("mode", ["append"])
def test_deduplicated(spark, sf, tmp_path, mode):
    out = probes.to_table(probes.deduplicated(events(spark, sf), ["event_id"]), "once", str(tmp_path / "c"), mode)
    assert out.count() == load(spark, sf, "events").select("event_id").distinct().count()


def test_results_of_streams_lie_in_files(spark, sf, tmp_path):
    """A memory sink holds all rows in the driver."""
    for mode, stream in (("append", probes.deduplicated(events(spark, sf), ["event_id"])), ("complete", events(spark, sf).groupBy("user_id").count())):
        out = probes.to_table(stream, f"rows_{mode}", str(tmp_path / mode), mode)
        assert out.inputFiles() and out.count() == spark.table(f"rows_{mode}").count() > 0
