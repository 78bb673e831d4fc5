"""The user's entry: find the trajectories whose important samples are nearest to all places."""

from __future__ import annotations

from pyspark.sql import DataFrame

from wayrank.operators import boundtree, exact, grid, gridindex, topk_grid, topk_tree
from wayrank.operators.gridindex import GridIndex
from wayrank.plans.planner import plan_search
from wayrank.session import checkpointed


def stop_search(wpoints: DataFrame, places: DataFrame, k: int, method: str = "auto", *, index: GridIndex | None = None, h: int = 6, margin: float = 500.0) -> DataFrame:
    """Answers (query_id, rank, traj_id, dist) for places (query_id, i, x, y).

    ``wpoints``: traj_id, seq, x, y, t, dwell, w. ``method``: exhaustive, grid_ta,
    grid_fa, bulk, tree_ta, tree_fa, or auto. Without an index, grid methods build one
    for the cells of the places. Places with nulls are an error, as is k < 1.
    """
    if k < 1:
        raise ValueError("k must be at least 1")
    bad = places.where("query_id is null or i is null or x is null or y is null or isnan(x) or isnan(y)")
    if not bad.isEmpty():
        raise ValueError("places must not have nulls")
    if method == "auto":
        method = plan_search(wpoints, places, k, index)
    if method == "exhaustive":
        return exact.topk(wpoints, places, k)
    if method.startswith("tree"):
        return topk_tree.search(boundtree.build(wpoints), wpoints, places, k, method.split("_")[1], index=index).answers
    if index is None:
        space = grid.space_of(wpoints.select("x", "y").unionByName(places.select("x", "y")), margin)
        built = gridindex.build(wpoints, space, h, grid.located(places, space, h).select("cell"))
        index = GridIndex(space, h, built.lookup, checkpointed(built.ordered))
    return topk_grid.bulk(index, places, k) if method == "bulk" else topk_grid.search(index, places, k, method.split("_")[1]).answers
