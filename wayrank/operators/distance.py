"""Distances between places and trajectories."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from wayrank.functions.geo import dist

#: Places that may be broadcast to all samples; beyond it a query set is split in blocks.
MOST_PLACES = 100_000


def weighted(qx: Column, qy: Column, x: Column, y: Column, w: Column) -> Column:
    """Distance divided by importance; infinite for importance 0."""
    return F.when(w > 0, dist(qx, qy, x, y) / w).otherwise(F.lit(float("inf")))


def _meetings(wpoints: DataFrame, queries: DataFrame) -> tuple[DataFrame, Column]:
    """Every sample beside every place (qx, qy) of the stated query set, and their distance."""
    n = queries.count()
    if n > MOST_PLACES:
        raise ValueError(f"{n} places; split the query set in blocks of {MOST_PLACES}")
    q = F.broadcast(queries.select("query_id", "i", F.col("x").alias("qx"), F.col("y").alias("qy")))
    return wpoints.crossJoin(q), weighted(F.col("qx"), F.col("qy"), F.col("x"), F.col("y"), F.col("w"))


def to_places(wpoints: DataFrame, queries: DataFrame) -> DataFrame:
    """(query_id, i, traj_id, d, match_seq, match_dwell) for every place and trajectory.

    The exhaustive form: every sample meets every place of the stated query set. The
    match is the sample with the least distance, ties to the lower seq.
    """
    both, d = _meetings(wpoints, queries)
    pairs = both.select("query_id", "i", "traj_id", F.struct(d.alias("d"), F.col("seq").alias("seq"), F.col("dwell").alias("dwell")).alias("m"))
    near = pairs.groupBy("query_id", "i", "traj_id").agg(F.min("m").alias("m"))
    return near.select("query_id", "i", "traj_id", F.col("m.d").alias("d"), F.col("m.seq").alias("match_seq"), F.col("m.dwell").alias("match_dwell"))


def nearest(wpoints: DataFrame, queries: DataFrame) -> DataFrame:
    """(query_id, i, traj_id, d) only: a number's minimum is kept in a hash table, a struct's would sort all pairs."""
    both, d = _meetings(wpoints, queries)
    return both.groupBy("query_id", "i", "traj_id").agg(F.min(d).alias("d"))


def summed(values: Column, order: Column) -> Column:
    """An aggregate: the sum in a fixed order, so that it does not depend on partitions."""
    return F.aggregate(F.array_sort(F.collect_list(F.struct(order.alias("o"), values.alias("v")))), F.lit(0.0), lambda a, p: a + p["v"])


def to_query(place_dist: DataFrame) -> DataFrame:
    """(query_id, traj_id, dist): the sum over a query's places."""
    return place_dist.groupBy("query_id", "traj_id").agg(summed(F.col("d"), F.col("i")).alias("dist"))


def visit_log_prob(distance: Column, rate: float = 1.0) -> Column:
    """Logarithm of the joint chance that all places were visited, up to a constant."""
    return -distance * F.lit(float(rate))


def exp_similarity(place_dist: DataFrame, scale: float = 1.0) -> DataFrame:
    """(query_id, traj_id, similarity): the sum of ``exp(-d / scale)``; larger is better."""
    return place_dist.groupBy("query_id", "traj_id").agg(summed(F.exp(-F.col("d") / float(scale)), F.col("i")).alias("similarity"))
