"""Streaming operation: admission, reservation counters kept by deltas, idempotent decision sinks."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

COUNTERS = ["cpu", "mem", "n_tasks"]


def apply_delta(base: DataFrame | None, delta: DataFrame, key: str = "node_id") -> DataFrame:
    """Counters after a delta: what changed is summed, not what was there."""
    change = delta.groupBy(key).agg(*(F.sum(c).alias(c) for c in COUNTERS))
    if base is None:
        return change
    return base.unionByName(change).groupBy(key).agg(*(F.sum(c).alias(c) for c in COUNTERS))


def arrivals(spark, path: str, schema: str, watermark: str = "1 hour", per_trigger: int = 1) -> DataFrame:
    """A file stream of events, each id once within the watermark."""
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).parquet(path)
    return rows.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"])


def tumbling(rows: DataFrame, width: str = "1 hour") -> DataFrame:
    return rows.groupBy(F.window("ts", width)).agg(F.count(F.lit(1)).alias("n"), F.sum("demand").alias("demand"))


def reservations(rows: DataFrame) -> DataFrame:
    """Running totals for each node of a stream of (node_id, cpu, mem, n_tasks), kept in the state store."""

    def step(key: tuple, parts, state: GroupState):
        total = list(state.get) if state.exists else [0, 0, 0]
        for part in parts:
            total = [t + int(part[c].sum()) for t, c in zip(total, COUNTERS, strict=True)]
        state.update(tuple(total))
        yield pd.DataFrame([(*key, *total)], columns=["node_id", *COUNTERS])

    kind = "node_id long, cpu long, mem long, n_tasks long"
    return rows.groupBy("node_id").applyInPandasWithState(step, kind, "cpu long, mem long, n_tasks long", "update", GroupStateTimeout.NoTimeout)


def decide(rows: DataFrame, place: Callable[[DataFrame], DataFrame], path: str, checkpoint: str):
    """Places each micro-batch and writes it under its batch id; a batch that is run again is overwritten."""

    def write(batch: DataFrame, number: int) -> None:
        place(batch).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return rows.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
