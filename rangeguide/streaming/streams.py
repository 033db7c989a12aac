"""Summaries and handles kept current on streams."""

from __future__ import annotations

from collections.abc import Sequence
from contextlib import contextmanager

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators import grid, pointer
from ..operators.domain import Bounds


def live_grid(rows: DataFrame, dims: Sequence[str], bounds: Bounds, n: grid.Bins) -> DataFrame:
    """Cells of a stream of rows: the state is the summary itself, bounded by the number of cells."""
    return grid.build(rows, dims, bounds, n)


def activity(events: DataFrame, length: str = "1 day", late: str = "1 hour") -> DataFrame:
    """(start, slider, moves) in tumbling windows."""
    w = events.withWatermark("ts", late).groupBy(F.window("ts", length), "event_type").agg(F.count(F.lit(1)).alias("moves"))
    return w.select(F.col("window.start").alias("start"), F.col("event_type").alias("slider"), "moves")


def frequent_edges(events: DataFrame, length: str = "1 day", slide: str = "6 hours", late: str = "1 hour", width: float = 25.0) -> DataFrame:
    """(start, slider, edge, freq) in sliding windows; the top of each is a batch step (`top_edges`)."""
    edge = (F.floor(F.col("value") / width) * width).alias("edge")
    w = events.withWatermark("ts", late).groupBy(F.window("ts", length, slide), "event_type", edge).agg(F.count(F.lit(1)).alias("freq"))
    return w.select(F.col("window.start").alias("start"), F.col("event_type").alias("slider"), "edge", "freq")


def top_edges(frequent: DataFrame, k: int) -> DataFrame:
    from pyspark.sql import Window

    w = Window.partitionBy("start", "slider").orderBy(F.desc("freq"), "edge")
    return frequent.withColumn("rank", F.row_number().over(w).cast("long")).where(F.col("rank") <= k)


def explorations(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """(user_id, start, end, moves): sessions parted by inactivity."""
    w = events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("moves"))
    return w.select("user_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "moves")


def unique_moves(events: DataFrame, keys: Sequence[str], late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(list(keys))


def with_stops(moves: DataFrame, stops: DataFrame) -> DataFrame:
    """Moves joined with the (few) stops of their slider: the largest one not above the value."""
    arrays = stops.groupBy("slider").agg(F.sort_array(F.collect_list("pos")).alias("_stops"))
    met = moves.join(F.broadcast(arrays), "slider", "left")  # a row for each slider
    return met.withColumn("candidate", F.array_max(F.filter("_stops", lambda s: s <= F.col("value")))).drop("_stops")


STATE = "x double, handle double, grip double, phase string, stop double, hold double, way int"
OUT = "trace_id long, t double, x double, handle double, phase string, stop double, grip double"


def follow(trace: DataFrame, stops: Sequence[tuple[float, float]], profile: pointer.Profile, idle_ms: int | None = None) -> DataFrame:
    """Pointer traces as they arrive: the batch fold's step function over state kept for each trace.

    Positions of one trace must arrive in order over micro-batches; inside one they are sorted.
    A trace that rests for idle_ms loses its state (None: states are kept, as a run to the end needs).
    """
    places = sorted((float(p), float(d)) for p, d in stops)

    def run(key, frames, state: GroupState):
        if state.hasTimedOut:
            state.remove()
            return
        known = pointer.State(*state.get) if state.exists else None
        # traces are short and many: arrays and one frame for each, for a frame costs more than its fold
        t, x = (np.concatenate(c) for c in zip(*((f["t"].to_numpy(), f["x"].to_numpy()) for f in frames), strict=True))
        order = np.lexsort((x, t))
        t, x = t[order], x[order]
        rows, after = pointer.follow_rows(x.tolist(), places, profile, known)
        handle, phase, stop, grip = zip(*rows, strict=True)
        state.update((after.x, after.handle, after.grip, after.phase, after.stop, after.hold, after.way))
        if idle_ms is not None:
            state.setTimeoutDuration(idle_ms)
        yield pd.DataFrame({"trace_id": key[0], "t": t, "x": x, "handle": np.array(handle), "phase": phase, "stop": np.array(stop, dtype=float), "grip": np.array(grip)})

    timeout = GroupStateTimeout.NoTimeout if idle_ms is None else GroupStateTimeout.ProcessingTimeTimeout
    return trace.select("trace_id", "t", "x").groupBy("trace_id").applyInPandasWithState(run, OUT, STATE, "append", timeout)


def finish(stream: DataFrame, name: str, mode: str = "complete", checkpoint: str | None = None) -> DataFrame:
    """Run a stream over what is there now, into a table in memory (for tests and reports)."""
    spark: SparkSession = stream.sparkSession
    writer = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True)
    if checkpoint:
        writer = writer.option("checkpointLocation", checkpoint)
    q = writer.start()
    q.awaitTermination()
    return spark.table(name)


def to_parquet(stream: DataFrame, path: str, checkpoint: str) -> None:
    """Run a stream over what is new since the last run with the same checkpoint, into Parquet files."""
    writer = stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True)
    writer.start().awaitTermination()


STORE = {
    "spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider",
    "spark.sql.streaming.stateStore.rocksdb.boundedMemoryUsage": "true",
    "spark.sql.streaming.stateStore.rocksdb.maxMemoryUsageMB": "256",
}


@contextmanager
def state_on_disk(spark: SparkSession):
    """Streams that start inside keep their state in files of the executors, with a bounded part of it in memory."""
    before = {k: spark.conf.get(k, None) for k in STORE}
    for k, v in STORE.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def to_table(stream: DataFrame, path: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Run a stream over what is there now into Parquet files, and read these: no row and no state stays with the driver.

    complete: each micro-batch has the whole result, which takes the place of the last one.
    """
    spark: SparkSession = stream.sparkSession
    with state_on_disk(spark):
        if mode == "append":
            to_parquet(stream, path, checkpoint)
        else:
            put = lambda batch, number: batch.write.mode("overwrite").parquet(path)
            stream.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(path)


def merge_into(stream: DataFrame, path: str, dims: Sequence[str], bounds: Bounds, n: grid.Bins, checkpoint: str):
    """Each micro-batch's grid becomes one Parquet part; `grid.merge` of the parts is the current grid.

    A batch that is run again overwrites its own part, so cells are counted once.
    """

    def put(batch: DataFrame, number: int) -> None:
        grid.build(batch, dims, bounds, n).write.mode("overwrite").parquet(f"{path}/part={number}")

    return stream.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
