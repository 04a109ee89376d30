"""Cubes of growing fact tables: each micro-batch is cubed by itself, and states add up.

The store is a folder with a delta for each finished batch, `delta=<batch>`, and after every COMPACT batches a whole cube of all so far, `base=<batch>`. A batch that is run again
overwrites its own delta and base only, so replays after a failure count once. Rows that come late go the same way: a finished view is never rewritten in place.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..operators.cubes import cube_native, total_cube
from ..spec import CubeSpec


#: Batches between two whole cubes of the store.
COMPACT = 8


def merge_delta(spec: CubeSpec, path: str, prepare: Callable[[DataFrame], DataFrame] | None = None, compact: int = COMPACT) -> Callable[[DataFrame, int], None]:
    """For foreachBatch: writes the cube of the batch as a delta, and now and then the cube of all batches."""

    def step(batch: DataFrame, number: int) -> None:
        cube_native(prepare(batch) if prepare else batch, spec).write.mode("overwrite").parquet(f"{path}/delta={number}")
        if (number + 1) % compact == 0:
            current_cube(batch.sparkSession, path, number, compact, number - compact).write.mode("overwrite").parquet(f"{path}/base={number}")

    return step


def current_cube(spark: SparkSession, path: str, number: int, compact: int = COMPACT, base: int | None = None) -> DataFrame:
    """The cube after a batch: the last whole one and the deltas behind it."""
    base = (number + 1) // compact * compact - 1 if base is None else base
    parts = [f"{path}/base={base}"] * (base >= 0) + [f"{path}/delta={k}" for k in range(base + 1, number + 1)]
    cubes = [spark.read.parquet(p) for p in parts]
    names = [c for c in cubes[0].columns if c not in ("gid", "sum_m", "n", "min_m", "max_m")]
    merged = cubes[0]
    for more in cubes[1:]:
        merged = merged.unionByName(more)
    return total_cube(merged, names) if len(cubes) > 1 else merged


def run_incremental(stream: DataFrame, spec: CubeSpec, path: str, prepare: Callable[[DataFrame], DataFrame] | None = None) -> tuple[StreamingQuery, int]:
    """Takes all that is there, one micro-batch after the other, and returns the last version."""
    query = stream.writeStream.foreachBatch(merge_delta(spec, path, prepare)).option("checkpointLocation", f"{path}/progress").trigger(availableNow=True).start()
    query.awaitTermination()
    return query, query.lastProgress["batchId"] if query.lastProgress else -1


def windowed(stream: DataFrame, keys: list[str], measure: str, time: str = "ts", size: str = "1 day", slide: str | None = None, late: str = "1 day") -> DataFrame:
    """Sums and counts in tumbling or sliding windows; rows later than the watermark are dropped."""
    w = F.window(time, size, slide) if slide else F.window(time, size)
    return stream.withWatermark(time, late).groupBy(w.alias("w"), *keys).agg(F.sum(measure).alias("sum_m"), F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), *keys, "sum_m", "n")


def sessions(stream: DataFrame, keys: list[str], measure: str, time: str = "ts", gap: str = "30 minutes", late: str = "1 day") -> DataFrame:
    """Sums and counts in sessions that end after a gap."""
    w = F.session_window(time, gap)
    return stream.withWatermark(time, late).groupBy(w.alias("w"), *keys).agg(F.sum(measure).alias("sum_m"), F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *keys, "sum_m", "n")


def maintained_view(stream: DataFrame, keys: list[str], measure: str) -> DataFrame:
    """A view kept in state by key: every batch puts out the new totals of the cells that it changed."""
    types = dict(stream.dtypes)
    schema = ", ".join(f"{k} {types[k]}" for k in keys) + ", sum_m long, n long"

    def update(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        total, count = state.get if state.exists else (0, 0)
        for frame in frames:
            total += int(frame[measure].sum())
            count += len(frame)
        state.update((total, count))
        yield pd.DataFrame([(*key, total, count)], columns=[*keys, "sum_m", "n"])

    return stream.groupBy(*keys).applyInPandasWithState(update, schema, "sum_m long, n long", "update", "NoTimeout")
