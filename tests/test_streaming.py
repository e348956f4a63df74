"""Streams against their batch twins."""

from __future__ import annotations

import numpy as np
import pytest
from pyspark.errors import AnalysisException
from pyspark.sql import functions as F

from uncertain_agg.operators import closed_form
from uncertain_agg.sources.tables import with_p
from uncertain_agg.streaming import incremental


@pytest.fixture()
def folder(spark, tiny, tmp_path):
    events = spark.read.parquet(f"{tiny}/events.parquet")
    for i, part in enumerate(np.array_split(np.arange(events.count()), 3)):
        events.where(F.col("event_id").between(int(part[0]), int(part[-1]))).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    return str(tmp_path / "in")


def test_existence(spark, tiny, folder, tmp_path):
    stream = incremental.exists_by_window(incremental.event_stream(spark, folder))
    q = stream.writeStream.outputMode("complete").format("memory").queryName("exists").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "c")).start()
    q.awaitTermination(120)
    batch = incremental.exists_by_window(with_p(spark, tiny, "events").withColumn("ts", F.col("ts").cast("timestamp")))
    got = {(r.day, r.event_type): round(r.prob, 9) for r in spark.table("exists").collect()}
    assert got == {(r.day, r.event_type): round(r.prob, 9) for r in batch.collect()}


def test_count_vectors(spark, tiny, folder, tmp_path):
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    out = []
    q = incremental.count_vectors(incremental.event_stream(spark, folder, 1)).writeStream.outputMode("update").foreachBatch(lambda df, _: out.extend(df.collect())).trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "c2")).start()
    q.awaitTermination(180)
    last = {r.event_type: r.masses for r in out}
    batch = {r.event_type: r.masses for r in closed_form.sum_vectors(with_p(spark, tiny, "events"), ["event_type"], None).collect()}
    assert last.keys() == batch.keys()
    assert all(np.abs(np.array(last[k]) - np.array(batch[k])).max() < 1e-12 for k in batch)


def test_watermark_refuses_timestamps_without_zone(spark, folder):
    schema = spark.read.parquet(folder).schema
    assert schema["ts"].dataType.simpleString() == "timestamp_ntz"
    with pytest.raises(AnalysisException):
        spark.readStream.schema(schema).parquet(folder).withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day")).count()


def test_late_and_repeated_events(spark, tiny, tmp_path):
    """Rows behind the watermark and repeats of an event change nothing."""
    events = spark.read.parquet(f"{tiny}/events.parquet").orderBy("ts")
    first = events.limit(300)
    folder, last = str(tmp_path / "late"), first.agg(F.max("ts")).first()[0]
    first.coalesce(1).write.parquet(folder)
    q = incremental.deduplicated(incremental.event_stream(spark, folder, 1), "1 hour").select("event_id", "ts")
    run = lambda: q.writeStream.outputMode("append").format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "c3")).trigger(availableNow=True).start().awaitTermination(120)
    run()
    first.limit(50).withColumn("event_id", F.col("event_id") + 1_000_000).withColumn("ts", F.lit("1990-01-01").cast("timestamp_ntz")).coalesce(1).write.mode("append").parquet(folder)
    first.where(F.col("ts") == F.lit(last)).coalesce(1).write.mode("append").parquet(folder)
    run()
    got = spark.read.parquet(str(tmp_path / "out"))
    assert got.count() == 300 and got.select("event_id").distinct().count() == 300
