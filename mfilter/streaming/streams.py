"""Filters over streams: micro-batch building, per-window filters, late rows, signed deltas."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.params import FilterParams
from ..operators import apps, filters

SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def events_stream(spark: SparkSession, path: str, files: int = 2) -> DataFrame:
    """events as a file stream; ts becomes an instant, as watermarks need one."""
    df = spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", files).parquet(path)
    return df.withColumn("ts", F.col("ts").cast("timestamp"))


def counter_stream(events: DataFrame, params: FilterParams, key: str = "user_id", weight: str | None = None) -> DataFrame:
    """The filter's counters as a streaming aggregate over positions: the state is the filter, whatever the number of
    events. Counting is free of order, so late rows are counted like others; deletions come as negative weights."""
    w = F.col(weight) if weight else F.lit(1)
    cells = events.where(F.col(key).isNotNull()).select(F.explode(params.positions(F.col(key))).alias("pos"), w.cast("long").alias("w"))
    return cells.groupBy("pos").agg(F.sum("w").alias("cnt"))


def window_counters(events: DataFrame, params: FilterParams, width: str = "1 day", late: str = "2 hours", key: str = "user_id", slide: str | None = None) -> DataFrame:
    """One filter per tumbling window or, with a slide, per sliding one; rows behind the watermark are dropped. Filters of
    windows that do not overlap add up to that of a longer span."""
    cells = events.withWatermark("ts", late).where(F.col(key).isNotNull()).select(
        "ts", F.explode(params.positions(F.col(key))).alias("pos")
    )
    return cells.groupBy(F.window("ts", width, slide).alias("w"), "pos").agg(F.count(F.lit(1)).alias("cnt")).select(
        F.col("w.start").alias("start"), "pos", "cnt"
    )


def increase_stream(events: DataFrame, params: FilterParams, key: str = "user_id") -> DataFrame:
    """Minimal increase over a stream: the state of a block is its counters, and every micro-batch is walked in the order of
    ts, so that batches in order give what one walk over all events gives. Updates: block_id, cells."""
    rows = events.where(F.col(key).isNotNull()).select(params.block(F.col(key)).alias("block_id"), "ts", F.array_distinct(F.array(*[s.cast("int") for s in params.slots(F.col(key))])).alias("p"))
    m = params.m

    def walk(block: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        cells = np.array(state.get[0] if state.exists else [0] * m, np.int64)
        for slots in pd.concat(batches).sort_values("ts", kind="stable").p:
            cells[slots] = np.maximum(cells[slots], cells[slots].min() + 1)
        state.update((cells.tolist(),))
        yield pd.DataFrame({"block_id": [block[0]], "cells": [cells.tolist()]})

    return rows.groupBy("block_id").applyInPandasWithState(walk, "block_id long, cells array<long>", "cells array<long>", "update", GroupStateTimeout.NoTimeout)


def run_to_memory(df: DataFrame, mode: str, checkpoint: str | None = None) -> DataFrame:
    """Runs the stream over all that is there and returns its result table."""
    name = f"s{uuid.uuid4().hex}"
    writer = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True)
    if checkpoint:
        writer = writer.option("checkpointLocation", checkpoint)
    query = writer.start()
    query.awaitTermination()
    if query.exception() is not None:
        raise query.exception()
    return df.sparkSession.table(name)


def _run(events: DataFrame, step, checkpoint: str | None, mode: str = "append") -> None:
    writer = events.writeStream.foreachBatch(step).outputMode(mode).trigger(availableNow=True)
    if checkpoint:
        writer = writer.option("checkpointLocation", checkpoint)
    query = writer.start()
    query.awaitTermination()
    if query.exception() is not None:
        raise query.exception()


def merge_batches(events: DataFrame, params: FilterParams, store: str, key: str = "user_id", checkpoint: str | None = None) -> None:
    """foreachBatch form for stores: every micro-batch appends its counters under its number, and writing a number again
    replaces it, so that a repeated batch counts once; reading sums them. With a checkpoint a later run goes on with what
    is new, and rows count however late they come."""

    def add(batch: DataFrame, number: int) -> None:
        filters.build(batch, params, key).write.mode("overwrite").parquet(f"{store}/batch={number}")

    _run(events, add, checkpoint)


def read_batches(spark: SparkSession, store: str) -> DataFrame:
    return spark.read.parquet(store).groupBy("pos").agg(F.sum("cnt").alias("cnt")).where("cnt <> 0")


def store_updates(df: DataFrame, store: str, checkpoint: str) -> None:
    """A streaming aggregate's updated rows, batch by batch; rows behind the watermark change nothing."""
    _run(df, lambda batch, number: batch.write.mode("overwrite").parquet(f"{store}/batch={number}"), checkpoint, "update")


def alert_batches(events: DataFrame, rules: DataFrame, params: FilterParams, store: str, checkpoint: str, key: str = "user_id") -> None:
    """Alerts of a stream, under thresholds that change with time: each micro-batch goes on from the counters that the batches
    before it have left, and leaves its own. store/alerts and store/cells hold them under the batch's number, so that a batch
    that is run again replaces what it wrote."""
    spark = events.sparkSession
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{store}/cells")

    def step(batch: DataFrame, number: int) -> None:
        base = None
        if path.getFileSystem(spark._jsc.hadoopConfiguration()).exists(path):
            base = spark.read.parquet(f"{store}/cells").where(F.col("batch") < number).groupBy("pos").agg(F.sum("cnt").alias("cnt"))
        apps.alerts(batch, rules, params, key, base=base).write.mode("overwrite").parquet(f"{store}/alerts/batch={number}")
        filters.build(batch, params, key).write.mode("overwrite").parquet(f"{store}/cells/batch={number}")

    _run(events, step, checkpoint)
