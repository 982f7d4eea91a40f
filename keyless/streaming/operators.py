"""Streams: assignment of new records to blocks that exist, duplicates within a watermark, windows, and kept state."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keyless import itembag
from keyless.blocks import holders
from keyless.records import RecordSpec
from keyless.workspace import shared_folder


def assign(records: DataFrame, blocks: DataFrame, spec: RecordSpec) -> DataFrame:
    """``rid, block_id``: blocks whose whole anchor a record holds.  Plain DataFrame code, so it also serves ``foreachBatch``."""
    return holders(blocks.select("block_id", "anchor"), itembag.explode_items(records, spec)).select("rid", "block_id")


def assign_stream(stream: DataFrame, blocks: DataFrame, spec: RecordSpec, path: str, checkpoint: str):
    """Write the assignments of each micro-batch; batches that are done again replace their own folder."""

    def one(batch: DataFrame, number: int) -> None:
        assign(batch, blocks, spec).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return stream.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def deduplicated(stream: DataFrame, keys: list[str], ts: str = "ts", delay: str = "1 hour") -> DataFrame:
    return stream.withWatermark(ts, delay).dropDuplicatesWithinWatermark(keys)


def tumbling(stream: DataFrame, ts: str = "ts", size: str = "1 hour", delay: str = "2 hours") -> DataFrame:
    return stream.withWatermark(ts, delay).groupBy(F.window(ts, size), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("value"))


def sliding(stream: DataFrame, ts: str = "ts", size: str = "2 hours", step: str = "1 hour", delay: str = "2 hours") -> DataFrame:
    return stream.withWatermark(ts, delay).groupBy(F.window(ts, size, step)).agg(F.count(F.lit(1)).alias("n"))


def sessions(stream: DataFrame, ts: str = "ts", gap: str = "30 minutes", delay: str = "2 hours") -> DataFrame:
    return stream.withWatermark(ts, delay).groupBy(F.session_window(ts, gap), "user_id").agg(F.count(F.lit(1)).alias("n"))


def growing_blocks(assigned: DataFrame, idle_ms: int | None = 86_400_000) -> DataFrame:
    """``block_id, size, repeats``: members seen so far of each block, kept as state, and repeated ones of the batch.

    A block without new rows for ``idle_ms`` is forgotten, which bounds the state by the blocks that are still alive.  Such
    a stream looks for idle blocks without end; one that shall stop when all is read (``availableNow``) takes None.
    """

    def update(key, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        seen = set(state.get[0]) if state.exists else set()
        repeats = 0
        for frame in frames:
            for rid in frame["rid"].tolist():
                repeats += rid in seen
                seen.add(rid)
        state.update((sorted(seen),))
        if idle_ms is not None:
            state.setTimeoutDuration(idle_ms)
        yield pd.DataFrame({"block_id": [key[0]], "size": [len(seen)], "repeats": [repeats]})

    return assigned.groupBy("block_id").applyInPandasWithState(update, "block_id bigint, size bigint, repeats bigint", "seen array<bigint>", "update", "NoTimeout" if idle_ms is None else "ProcessingTimeTimeout")


def run_to_end(stream: DataFrame, mode: str) -> DataFrame:
    """Run a stream over all that is there and return what its memory table holds at the end."""
    spark: SparkSession = stream.sparkSession
    name = f"stream_{uuid.uuid4().hex}"
    query = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", f"{shared_folder(spark)}/{name}").trigger(availableNow=True).start()
    try:
        query.awaitTermination()
        if query.exception():
            raise query.exception()
    finally:
        query.stop()
    return spark.table(name)


def run_to_state(stream: DataFrame) -> DataFrame:
    """Run an aggregating stream over all that is there and return the rows of its state at the end, as ``value``.

    In complete mode the state holds every group.  Tasks read it from the checkpoint, so no result goes to the driver.
    """
    spark: SparkSession = stream.sparkSession
    path = f"{shared_folder(spark)}/stream_{uuid.uuid4().hex}"
    query = stream.writeStream.format("noop").outputMode("complete").option("checkpointLocation", path).trigger(availableNow=True).start()
    try:
        query.awaitTermination()
        if query.exception():
            raise query.exception()
    finally:
        query.stop()
    return spark.read.format("statestore").load(path).select("value")
