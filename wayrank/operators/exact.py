"""Exhaustive answers: what all other methods must equal."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from wayrank.operators.distance import exp_similarity, nearest, to_query
from wayrank.operators.importance import unit


def ranked(scores: DataFrame, k: int, value: str = "dist", ascending: bool = True) -> DataFrame:
    """The k best of every query, ties to the smaller id; Spark keeps k rows per query and partition."""
    order = F.col(value).asc() if ascending else F.col(value).desc()
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(order, "traj_id"))
    return scores.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "traj_id", value)


def topk(wpoints: DataFrame, queries: DataFrame, k: int, measure: str = "weighted", scale: float = 1000.0) -> DataFrame:
    """Answers (query_id, rank, traj_id, dist) by ``weighted`` or ``plain`` distance, or
    (query_id, rank, traj_id, similarity) by ``expsim``. Fewer than k trajectories are all returned."""
    if measure == "plain":
        wpoints = unit(wpoints)
    places = nearest(wpoints, queries)
    if measure == "expsim":
        return ranked(exp_similarity(places, scale), k, "similarity", ascending=False)
    return ranked(to_query(places), k)


def is_valid_answer(answers: DataFrame, scores: DataFrame, k: int) -> DataFrame:
    """(query_id, valid): k different trajectories, none outside nearer than one inside."""
    worst = answers.groupBy("query_id").agg(F.max("dist").alias("worst"), F.countDistinct("traj_id").alias("n"))
    outside = scores.join(answers.select("query_id", "traj_id"), ["query_id", "traj_id"], "left_anti").groupBy("query_id").agg(F.min("dist").alias("best_outside"))
    every = scores.groupBy("query_id").agg(F.countDistinct("traj_id").alias("all"))
    ok = (F.col("n") == F.least(F.lit(k), F.col("all"))) & F.coalesce(F.col("worst") <= F.col("best_outside"), F.lit(True))
    return every.join(worst, "query_id", "left").join(outside, "query_id", "left").select("query_id", F.coalesce(ok, F.lit(False)).alias("valid"))
