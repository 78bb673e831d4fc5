"""Top-k trajectories over the bound tree: the same two schemes on streams of samples.

A trajectory may come up many times in a stream; only its first sample counts. Missing
distances come from the grid's lookup index (``fetch``) or, without one, from the
trajectories themselves.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wayrank.operators.boundtree import BoundTree, Guess, nn_stream, within
from wayrank.operators.distance import weighted
from wayrank.operators.gridindex import GridIndex, at_hand, lookup_distance
from wayrank.operators.topk_grid import Found, advance_all


def scan_distance(wpoints: DataFrame, pairs: DataFrame) -> DataFrame:
    """Random access without an index: pairs (query_id, i, x, y, cell, traj_id) with d, from all samples of the trajectories asked for."""
    asked = pairs.select("query_id", "i", F.col("x").alias("qx"), F.col("y").alias("qy"), "traj_id")
    d = weighted(F.col("qx"), F.col("qy"), F.col("x"), F.col("y"), F.col("w"))
    return asked.join(wpoints.select("traj_id", "x", "y", "w"), "traj_id").groupBy("query_id", "i", "traj_id").agg(F.min(d).alias("d"))


def search(tree: BoundTree, wpoints: DataFrame, queries: DataFrame, k: int, method: str = "ta", **options) -> Found:
    """tree-TA or tree-FA. Pages grow until every query stops; at the tree's end all samples have been read."""
    return search_all(tree, wpoints, queries, k, (method,), **options)[method]


def search_all(tree: BoundTree, wpoints: DataFrame, queries: DataFrame, k: int, methods: Sequence[str] = ("ta", "fa"), *, index: GridIndex | None = None, first: int | None = None, **options) -> dict[str, Found]:
    """Several methods on the same pages."""
    n = tree.points.count()
    places = at_hand(index.located(queries) if index else queries.withColumn("cell", F.lit(0).cast("bigint")))
    fetch = (lambda pairs: lookup_distance(index.lookup, pairs)) if index else (lambda pairs: scan_distance(wpoints, pairs))
    some = Guess(tree, n)

    def page(todo: DataFrame, upto: int | None) -> DataFrame:
        if upto is None:
            return nn_stream(tree, todo, n).select("query_id", "i", "rank", "id", "val")
        return within(tree, some.limits(todo, upto)).select("query_id", "i", "id", "val", "seq").withColumn("whole", F.lit(upto >= n))

    return advance_all(places, k, methods, page, fetch, first=first or 64 * k, **options)


def ta(tree: BoundTree, wpoints: DataFrame, queries: DataFrame, k: int, **options) -> DataFrame:
    return search(tree, wpoints, queries, k, "ta", **options).answers


def fa(tree: BoundTree, wpoints: DataFrame, queries: DataFrame, k: int, **options) -> DataFrame:
    return search(tree, wpoints, queries, k, "fa", **options).answers
