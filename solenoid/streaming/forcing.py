"""Streams of events as forcing: a time step is a window, late rows are dropped by watermark and counted, state is kept
in generations that a repeated batch overwrites, so a restart repeats nothing and loses nothing."""

from __future__ import annotations

import re
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from solenoid.operators.grid import Grid
from solenoid.operators.solver import solve_arrays, to_array, to_rows
from solenoid.sources.field_io import resume, save_state
from solenoid.sources.scratch import scratch_path
from solenoid.workloads import event_cells


def drain(stream: DataFrame, mode: str = "append", write: Callable | None = None, name: str = "stream") -> tuple[DataFrame, list[dict]]:
    """Runs a stream over all that is there, in batches, and returns what it wrote and its progress reports.

    ``complete`` results replace each other; appended batches are folders of their own, so a repeated batch replaces
    itself.
    """
    spark, path = stream.sparkSession, scratch_path(stream.sparkSession, name)

    def sink(batch: DataFrame, number: int) -> None:
        to = path if mode == "complete" else f"{path}/batch={number}"
        batch.write.mode("overwrite").parquet(to)

    query = stream.writeStream.outputMode(mode).option("checkpointLocation", scratch_path(spark, f"{name}-log")).trigger(availableNow=True).foreachBatch(write or sink).start()
    query.awaitTermination()
    progress = [p if isinstance(p, dict) else p.__dict__ for p in query.recentProgress]
    out = None if write else spark.read.schema(stream.schema).parquet(path) if mode == "complete" else spark.read.parquet(path).select(*stream.columns)
    return out, progress


def stream_forcing(events: DataFrame, width: str = "1 day", late: str = "2 hours", n: int = 4) -> DataFrame:
    """Count of events by window and cell index; one window is one time step."""
    cells = events.withColumn("i", F.floor(F.hour("ts") * n / 24).cast("int"))
    return cells.withWatermark("ts", late).groupBy(F.window("ts", width).alias("w"), "i").agg(F.count("*").alias("force")).select(F.col("w.start").alias("step"), "i", "force")


def smoothed_forcing(events: DataFrame, width: str = "2 days", slide: str = "1 day", late: str = "2 hours") -> DataFrame:
    """Overlapping windows: each event acts on several steps."""
    return events.withWatermark("ts", late).groupBy(F.window("ts", width, slide).alias("w")).agg(F.count("*").alias("force")).select(F.col("w.start").alias("step"), "force")


def burst_forcing(events: DataFrame, gap: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    """One impulse for each run of a user's events without a gap."""
    return events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("s")).agg(F.count("*").alias("force")).select("user_id", F.col("s.start").alias("begin"), "force")


def late_report(progress: list[dict]) -> tuple[int, int]:
    """(rows read, rows dropped as late) over all batches of a stream."""
    rows = dropped = 0
    for p in progress:
        rows += int(p.get("numInputRows", p.get("_numInputRows", 0)) or 0)
        for s in p.get("stateOperators", p.get("_stateOperators", [])) or []:
            dropped += int((s if isinstance(s, dict) else s.__dict__).get("numRowsDroppedByWatermark", getattr(s, "numRowsDroppedByWatermark", 0)) or 0)
    return rows, dropped


def dedup_events(events: DataFrame, late: str = "2 hours") -> DataFrame:
    """Events of an at-least-once source, once each."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def to_cells(events: DataFrame, cells: DataFrame) -> DataFrame:
    """Stream against a static map of users to cells."""
    return events.join(F.broadcast(cells), "user_id")


def click_to_purchase(events: DataFrame, within: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """Pairs of a click and a purchase of the same user that follows within the interval."""
    c = events.filter("event_type = 'click'").select(F.col("event_id").alias("click"), F.col("user_id").alias("cu"), F.col("ts").alias("ct")).withWatermark("ct", late)
    p = events.filter("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), F.col("user_id").alias("pu"), F.col("ts").alias("pt")).withWatermark("pt", late)
    return c.join(p, F.expr(f"cu = pu AND pt >= ct AND pt <= ct + INTERVAL {within}")).select("click", "purchase")


def stream_stokes(events: DataFrame, grid: Grid, sigma: float, folder: str) -> tuple[DataFrame, int]:
    """A batch is a time step: its events are the force, the last generation's velocity the history.

    Generation b + 1 is made from generation b alone, so a batch that runs again gives the same one.
    """
    spark = events.sparkSession

    def step(batch: DataFrame, number: int) -> None:
        cells = event_cells(batch, grid.shape[0]).groupBy("i", "j", "k").agg(F.count("*").cast("double").alias("val"))
        force = to_array(cells.filter(F.col("i") < grid.shape[0] - 1).withColumn("comp", F.lit(0)).toPandas(), grid)  # at most a grid's cells
        u = np.zeros((3, *grid.shape))
        if number:
            u = to_array(spark.read.parquet(f"{folder}/generation={number}").toPandas(), grid)
        new = solve_arrays(sigma * u + force, grid, sigma, 1e-8, precond="exact", pressure=None)["u"]
        save_state(spark.createDataFrame(to_rows(new, grid, "face")), folder, number + 1)

    drain(events, "append", step, "stokes")
    got = resume(spark, folder)
    return (got[1], got[0]) if got else (None, 0)


def stream_mesh_state(turns: DataFrame) -> DataFrame:
    """(conv_id, turn, phi): each conversation is a path; the running sum of fluxes is kept as state by key."""

    def grow(key: tuple, frames, state: GroupState):
        (total,) = state.get if state.exists else (0,)
        out = []
        for row in pd.concat(list(frames)).sort_values("turn").itertuples():
            out.append((key[0], row.turn, total))
            total += row.flux
        state.update((int(total),))
        yield pd.DataFrame(out, columns=["conv_id", "turn", "phi"])

    return turns.groupBy("conv_id").applyInPandasWithState(grow, "conv_id long, turn long, phi long", "total long", "append", GroupStateTimeout.NoTimeout)


def as_stream(spark: SparkSession, table: str, files: int = 1) -> DataFrame:
    """A Parquet table as a stream; its event time, if any, as a timestamp that watermarks accept."""
    schema = spark.read.parquet(table).schema
    source = re.sub("t$", "[t]", table)  # a pattern: the stream source refuses the name of a single file
    out = spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(source)
    return out.withColumn("ts", F.col("ts").cast("timestamp")) if "ts" in out.columns else out
