"""Incremental distributions over event streams.

Existence is a native windowed aggregate.  COUNT distributions keep one vector of masses per key in state and convolve
each batch's vector into it.  Events are deduplicated by id within the watermark, so one tuple stays one variable.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..functions.pmf import grid_convolve, grid_of_terms
from ..operators.closed_form import absence
from ..operators.distributed import scratch_path
from ..sources.tables import probability


def event_stream(spark: SparkSession, folder: str, max_files: int = 4) -> DataFrame:
    """Stream of an events folder with probability p; ts is cast, since watermarks refuse timestamps without zone."""
    schema = spark.read.parquet(folder).schema
    raw = spark.readStream.schema(schema).option("maxFilesPerTrigger", max_files).parquet(folder)
    return raw.withColumn("ts", F.col("ts").cast("timestamp")).withColumn("p", probability("events"))


def deduplicated(events: DataFrame, delay: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def exists_by_window(events: DataFrame, width: str = "1 day", delay: str = "1 day") -> DataFrame:
    """window start, event_type, prob that some event of the type is there.  Works on batches and streams alike."""
    timed = events.withWatermark("ts", delay) if events.isStreaming else events
    out = timed.groupBy(F.window("ts", width), "event_type").agg((1 - absence(F.col("p"))).alias("prob"))
    return out.select(F.col("window.start").alias("day"), "event_type", "prob")


class CountVector(StatefulProcessor):
    """State per key: masses of COUNT so far."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.masses = handle.getValueState("masses", "masses array<double>")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        have = np.asarray(self.masses.get()[0]) if self.masses.exists() else np.ones(1)
        for part in rows:
            new = grid_of_terms(np.ones(len(part), np.int64), part["p"].to_numpy())[1]
            have = grid_convolve(have, new)
        self.masses.update((have.tolist(),))
        yield pd.DataFrame({"event_type": [key[0]], "masses": [have.tolist()]})

    def close(self) -> None:
        pass


def count_vectors(events: DataFrame) -> DataFrame:
    """event_type, masses after each batch (update mode); the session needs the RocksDB state store."""
    return events.select("event_type", "p").groupBy("event_type").transformWithStateInPandas(CountVector(), "event_type string, masses array<double>", "Update", "None")


def drained(stream: DataFrame, mode: str, name: str) -> DataFrame:
    """Runs a stream over what is there and returns what its batches wrote, with batch_id; sink and checkpoint are in the
    shared folder, and a batch that is repeated after a failure overwrites itself."""
    spark = stream.sparkSession
    root = scratch_path(spark, name)

    def write(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch_id", F.lit(number)).write.mode("overwrite").parquet(f"{root}/rows/batch={number}")

    q = stream.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", f"{root}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.parquet(f"{root}/rows/*")


def latest(rows: DataFrame, keys: list[str]) -> DataFrame:
    """Of updates, the last of each key."""
    return rows.groupBy(*keys).agg(F.max_by(F.struct(*(c for c in rows.columns if c not in (*keys, "batch_id"))), "batch_id").alias("x")).select(*keys, "x.*")


def with_rocksdb(spark: SparkSession) -> SparkSession:
    """A session of its own beside the given one, with the state store that vectors need."""
    own = spark.newSession()
    own.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    own.conf.set("spark.sql.shuffle.partitions", min(8, int(spark.conf.get("spark.sql.shuffle.partitions"))))
    return own
