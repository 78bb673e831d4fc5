"""Preparation of raw trajectories: thinning, regions, trips."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def thin(points: DataFrame, min_gap: float = 30.0, min_move: float = 1.0) -> DataFrame:
    """Keep the first sample, then each that is at least ``min_gap`` seconds and
    ``min_move`` metres from the last one kept. seq is numbered anew.

    Trajectories stream through their task in order; all that is carried from one sample,
    and from one batch, to the next is the last one kept, so time is linear and memory a
    batch, however long a trajectory is.
    """
    near = min_move * min_move

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        of, lx, ly, lt, n = None, 0.0, 0.0, 0.0, 0
        for batch in batches:
            cols = [batch.column(k).to_numpy(zero_copy_only=False).tolist() for k in (0, 2, 3, 4)]
            keep, seq = [], []
            for k, (who, x, y, t) in enumerate(zip(*cols, strict=True)):
                if who != of:
                    of, n = who, 0
                elif t - lt < min_gap or (x - lx) * (x - lx) + (y - ly) * (y - ly) < near:
                    continue
                lx, ly, lt = x, y, t
                keep.append(k)
                seq.append(n)
                n += 1
            kept = batch.take(pa.array(keep, pa.int64()))
            yield pa.RecordBatch.from_arrays([kept.column(0), pa.array(seq, pa.int32()), kept.column(2), kept.column(3), kept.column(4), kept.column(1)], ["traj_id", "seq", "x", "y", "t", "old_seq"])

    rows = points.select(F.col("traj_id").cast("bigint").alias("traj_id"), F.col("seq").cast("int").alias("seq"), *[F.col(c).cast("double").alias(c) for c in ("x", "y", "t")])
    return rows.repartition("traj_id").sortWithinPartitions("traj_id", "seq").mapInArrow(run, "traj_id long, seq int, x double, y double, t double, old_seq int")


def inside_only(points: DataFrame, x0: float, y0: float, x1: float, y1: float) -> DataFrame:
    """Trajectories that lie in the rectangle entirely."""
    inside = points.groupBy("traj_id").agg(F.bool_and(F.col("x").between(x0, x1) & F.col("y").between(y0, y1)).alias("ok")).where("ok")
    return points.join(inside, "traj_id", "left_semi")


def _renumber(points: DataFrame, trip) -> DataFrame:  # noqa: ANN001
    """Trips as trajectories: the trip number is kept, seq starts anew."""
    out = points.withColumn("trip", trip)
    return out.withColumn("trip_seq", F.row_number().over(Window.partitionBy("traj_id", "trip").orderBy("seq")) - 1)


def split_by_day(points: DataFrame, day: float = 86_400.0) -> DataFrame:
    """Columns trip (number of the day of t) and trip_seq."""
    return _renumber(points, F.floor(F.col("t") / float(day)).cast("bigint"))


def split_by_gap(points: DataFrame, gap: float) -> DataFrame:
    """Columns trip (from 0, a new one after more than ``gap`` seconds) and trip_seq."""
    w = Window.partitionBy("traj_id").orderBy("seq")
    new = F.when(F.col("t") - F.lag("t").over(w) > float(gap), 1).otherwise(0)
    return _renumber(points.withColumn("_new", new), F.sum("_new").over(w.rowsBetween(Window.unboundedPreceding, Window.currentRow))).drop("_new")
