"""Query sets drawn from the data, reproducible in any SQL engine."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from wayrank.operators.importance import top_fraction

#: A prime, its multiplier, and two odd factors that mix the inputs.
PRIME, FACTOR, MIX = 2_147_483_647, 48_271, (1_000_003, 7_919)


def lehmer(a: Column, b: Column | int, seed: int) -> Column:
    """A whole number in [0, PRIME), from two whole numbers."""
    b = F.lit(b) if isinstance(b, int) else b
    return ((a.cast("bigint") * MIX[0] + b.cast("bigint") * MIX[1] + seed) % PRIME * FACTOR) % PRIME


def unit_hash(a: Column, b: Column | int, seed: int) -> Column:
    """A number in [0, 1)."""
    return lehmer(a, b, seed).cast("double") / float(PRIME)


def _picked(wpoints: DataFrame, count: int, seed: int) -> tuple[DataFrame, tuple[Column, Column]]:
    order = (lehmer(F.col("traj_id"), 17, seed), F.col("traj_id"))
    return wpoints.select("traj_id").distinct().orderBy(*order).limit(count), order


def drawn(wpoints: DataFrame, count: int, seed: int = 42) -> DataFrame:
    """All samples of the trajectories that ``stop_queries`` takes, of which it makes the same queries."""
    return wpoints.join(F.broadcast(_picked(wpoints, count, seed)[0]), "traj_id", "left_semi")


def stop_queries(wpoints: DataFrame, count: int, m: int, seed: int = 42, shift: float = 200.0, fraction: float = 0.10) -> DataFrame:
    """(query_id, i, x, y): each query takes a trajectory, m of its most important samples
    (the top ``fraction`` or m), and moves each by at most ``shift`` metres.

    Trajectories come in hash order, over again if there are fewer than ``count``.
    Trajectories with fewer than m samples give shorter queries.
    """
    few, order = _picked(wpoints, count, seed)
    picked = few.withColumn("r", F.row_number().over(Window.orderBy(*order)) - 1)  # at most ``count`` rows
    n = F.count(F.lit(1)).over(Window.partitionBy())
    picked = picked.withColumn("n", n).select("traj_id", F.explode(F.sequence(F.col("r").cast("int"), F.lit(count - 1), F.col("n").cast("int"))).alias("query_id"))
    pool = top_fraction(wpoints.join(F.broadcast(few), "traj_id", "left_semi"), fraction, m).join(F.broadcast(picked), "traj_id")
    draw = Window.partitionBy("query_id").orderBy(lehmer(F.col("query_id"), F.col("seq") + 1000, seed), "seq")
    chosen = pool.withColumn("i", F.row_number().over(draw) - 1).where(F.col("i") < m)
    far = unit_hash(F.col("query_id"), F.col("i") * 2 + 100, seed) * float(shift)
    turn = unit_hash(F.col("query_id"), F.col("i") * 2 + 101, seed) * (2 * math.pi)
    return chosen.select("query_id", "i", F.round(F.col("x") + far * F.cos(turn), 2).alias("x"), F.round(F.col("y") + far * F.sin(turn), 2).alias("y"))
