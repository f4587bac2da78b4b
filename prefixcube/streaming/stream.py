"""Cubes over event streams.

A watermark needs TIMESTAMP; event times without a zone are cast to it under a
UTC session, and window bounds are cast back for comparison with batch results.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..cube import iceberg_cube
from ..sources import scratch
from ..spec import CubeSpec

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, folder: str, files_per_trigger: int | None = None, glob: str = "*.parquet") -> DataFrame:
    """A stream of the parquet files of a folder, with event time as TIMESTAMP."""
    reader = spark.readStream.schema(EVENTS).option("pathGlobFilter", glob)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling(length: str = "1 day") -> Column:
    return F.window("ts", length)


def sliding(length: str = "1 day", step: str = "12 hours") -> Column:
    return F.window("ts", length, step)


def session(gap: str = "30 minutes") -> Column:
    return F.session_window("ts", gap)


def windowed_base(events: DataFrame, window: Column, dims: tuple[str, ...], delay: str = "1 hour") -> DataFrame:
    """The base relation of every window; rows later than the watermark are dropped."""
    return events.withWatermark("ts", delay).groupBy(window.alias("window"), *dims).agg(F.count("*").alias("n"))


def run_to_end(df: DataFrame, mode: str, each=None, table: str | None = None) -> None:
    """Work through what is there now, with the checkpoint in the shared folder, and stop."""
    spark = df.sparkSession
    writer = df.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", scratch.scratch_dir(spark))
    writer = writer.foreachBatch(each) if each else writer.format("memory").queryName(table)
    writer.start().awaitTermination()


def landed(df: DataFrame, mode: str) -> DataFrame:
    """The result of a stream that is run to its end, in parquet files of the shared folder; nothing of it is held by the driver.

    ``append``: the rows of all batches.  ``complete``: those of the last batch,
    which is the whole result.  A batch that is repeated replaces its own folder.
    State is kept by RocksDB, outside of the executors' heaps.
    """
    spark, sink, done = df.sparkSession, scratch.scratch_dir(df.sparkSession), []

    def each(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{sink}/batch={number}")
        if mode == "complete" and done and done[-1] != number:
            scratch.remove(spark, f"{sink}/batch={done[-1]}")
        done.append(number)

    provider = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(provider, None)
    spark.conf.set(provider, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        run_to_end(df, mode, each)
    finally:
        spark.conf.unset(provider) if before is None else spark.conf.set(provider, before)
    return spark.read.schema(df.schema).parquet(*[f"{sink}/batch={n}" for n in (done[-1:] if mode == "complete" else sorted(set(done)))])


def cube_of_windows(events: DataFrame, window: Column, dims: tuple[str, ...], min_support: int, sink: str, delay: str = "1 hour") -> DataFrame:
    """Iceberg cells of every closed window, appended to the parquet folder ``sink``.

    Windows close when the watermark passes them, so the base arrives in append
    mode; each batch is swept with the window's start as one more dim that all
    cells keep.  A batch that is repeated after a failure replaces its own
    folder.
    """
    spec = CubeSpec(("window_start", *dims), min_support, order="given", weight="n")
    keep = 1 << len(dims)

    def each(batch: DataFrame, number: int) -> None:
        base = batch.select(F.col("window.start").cast("timestamp_ntz").alias("window_start"), *dims, "n")
        cells = iceberg_cube(base, spec).where(F.col("cuboid").bitwiseAND(F.lit(keep)) == 0)
        cells.where(F.col("cuboid") < keep - 1).write.mode("overwrite").parquet(f"{sink}/batch={number}")

    run_to_end(windowed_base(events, window, dims, delay), "append", each)
    return events.sparkSession.read.parquet(sink).drop("batch")


def distinct_events(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Each event id once within the watermark."""
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


class FirstFrequent(StatefulProcessor):
    """Emits a cell when its running support first reaches ``support``; supports only grow, so it is emitted once."""

    def __init__(self, support: int):
        self.support = support

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.count = handle.getValueState("count", "n long")

    def handleInputRows(self, key: tuple, rows: Iterator[pd.DataFrame], timerValues: object) -> Iterator[pd.DataFrame]:  # noqa: N802, N803  names of the interface
        before = self.count.get()[0] if self.count.exists() else 0
        now = before + sum(int(pdf["n"].sum()) for pdf in rows)
        self.count.update((now,))
        if before < self.support <= now:
            yield pd.DataFrame({"cell": [key[0]], "support": [now]})

    def close(self) -> None:
        pass


def frequent_cells(events: DataFrame, dims: tuple[str, ...], min_support: int) -> DataFrame:
    """cell, support for every cell (``dim=value`` joined by |) at the time that it becomes frequent."""
    from itertools import combinations

    names = [F.concat(F.lit(f"{c}="), F.coalesce(F.col(c).cast("string"), F.lit("null"))) for c in dims]
    groups = [F.concat_ws("|", *[names[i] for i in kept]) for k in range(1, len(dims) + 1) for kept in combinations(range(len(dims)), k)]
    cells = events.select(F.explode(F.array(*groups)).alias("cell"), F.lit(1).cast("long").alias("n"))
    return cells.groupBy("cell").transformWithStateInPandas(FirstFrequent(min_support), "cell string, support long", "Append", "none")
