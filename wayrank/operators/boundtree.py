"""A point tree whose entries carry the largest importance below them.

The tree is packed bottom-up: nodes of a level are cut into vertical slices by x and in
each slice into runs by y. Slices come from percentiles, so no task sorts everything.
An entry's bound is the distance to its rectangle over its largest importance.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from wayrank.functions.geo import rect_mindist
from wayrank.operators.distance import weighted
from wayrank.session import checkpointed


@dataclass(frozen=True)
class BoundTree:
    """nodes (node_id, level, parent_id, xmin, ymin, xmax, ymax, wmax, n_children; leaves
    are level 0, the root has no parent), points (leaf_id, traj_id, seq, x, y, w, dwell)."""

    nodes: DataFrame
    points: DataFrame
    height: int
    leaf: int


#: Bounds and distances this much apart, as a share, count as equal.
ROUNDING = 1e-12
#: Vertical slices at most: beyond it slices hold more, and are sorted in runs all the same.
MOST_SLICES = 4096
#: Samples by which the reach of a page is guessed.
SOME = 20_000


def slice_of(value: Column, cuts: list[float]) -> Column:
    """How many of the ascending cuts are below the value: looked up in two steps of about the root of their number."""
    step = max(1, math.isqrt(len(cuts)))
    groups = [cuts[i : i + step] for i in range(0, len(cuts), step)]
    coarse = F.array(*[F.lit(g[-1]) for g in groups])
    k = F.size(F.filter(coarse, lambda c: c < value))
    fine = F.element_at(F.array(*[F.array(*[F.lit(c) for c in g]) for g in groups]), F.least(k + 1, F.lit(len(groups))))
    return F.when(k == len(groups), F.lit(len(cuts))).otherwise(k * step + F.size(F.filter(fine, lambda c: c < value)))


def _tiles(df: DataFrame, n: int, size: int, x: str, y: str, tie: list[str]) -> DataFrame:
    """``df`` with the columns slice and run: tiles of at most ``size`` rows."""
    slices = min(MOST_SLICES, max(1, math.ceil(math.sqrt(math.ceil(n / size)))))
    if slices > 1:
        cuts = df.agg(F.percentile_approx(x, [i / slices for i in range(1, slices)], 10_000)).first()[0]
        at = slice_of(F.col(x), sorted(set(map(float, cuts))))
    else:
        at = F.lit(0)
    rank = F.row_number().over(Window.partitionBy("slice").orderBy(y, *tie)) - 1
    return df.withColumn("slice", at).withColumn("run", F.floor(rank / size).cast("bigint"))


def build(wpoints: DataFrame, leaf: int = 16, fan: int = 10) -> BoundTree:
    """The tree over samples with w > 0; others are infinitely far from every place."""
    live = wpoints.where("w > 0").select("traj_id", "seq", "x", "y", "w", "dwell")
    n = live.count()
    if not n:
        raise ValueError("no sample has an importance")
    name = (F.shiftleft(F.col("slice").cast("bigint"), 32) + F.col("run")).alias("tile")
    points = checkpointed(_tiles(live, n, leaf, "x", "y", ["traj_id", "seq"]).select("*", name))
    box = [F.min("xmin").alias("xmin"), F.min("ymin").alias("ymin"), F.max("xmax").alias("xmax"), F.max("ymax").alias("ymax"), F.max("wmax").alias("wmax")]
    level = points.groupBy("tile").agg(F.min("x").alias("xmin"), F.min("y").alias("ymin"), F.max("x").alias("xmax"), F.max("y").alias("ymax"), F.max("w").alias("wmax"), F.count(F.lit(1)).cast("int").alias("n_children"))
    levels, k = [], 0
    level = checkpointed(level)
    while True:
        count = level.count()
        if count == 1:
            levels.append(level.select("tile", F.lit(k).alias("level"), F.lit(None).cast("bigint").alias("up"), "xmin", "ymin", "xmax", "ymax", "wmax", "n_children"))
            break
        mid = level.withColumn("cx", (F.col("xmin") + F.col("xmax")) / 2).withColumn("cy", (F.col("ymin") + F.col("ymax")) / 2)
        tiled = _tiles(mid, count, fan, "cx", "cy", ["tile"]) if count > fan else mid.withColumn("slice", F.lit(0)).withColumn("run", F.lit(0).cast("bigint"))
        tiled = checkpointed(tiled.withColumn("up", F.shiftleft(F.col("slice").cast("bigint"), 32) + F.col("run")))
        levels.append(tiled.select("tile", F.lit(k).alias("level"), "up", "xmin", "ymin", "xmax", "ymax", "wmax", "n_children"))
        level = checkpointed(tiled.groupBy(F.col("up").alias("tile")).agg(*box, F.count(F.lit(1)).cast("int").alias("n_children")))
        k += 1
    nodes = levels[0]
    for one in levels[1:]:
        nodes = nodes.unionByName(one)

    def ident(tile: Column, at: Column) -> Column:
        return F.shiftleft(at.cast("bigint"), 56) + tile

    nodes = nodes.select(
        ident(F.col("tile"), F.col("level")).alias("node_id"), "level", ident(F.col("up"), F.col("level") + 1).alias("parent_id"), "xmin", "ymin", "xmax", "ymax", "wmax", "n_children"
    )
    return BoundTree(checkpointed(nodes), points.select(F.col("tile").alias("leaf_id"), "traj_id", "seq", "x", "y", "w", "dwell"), k, leaf)


def lower_bound(x: Column, y: Column) -> Column:
    """Bound of a place to an entry of ``nodes``."""
    return rect_mindist(x, y, *(F.col(c) for c in ("xmin", "ymin", "xmax", "ymax"))) / F.col("wmax")


def _expand(tree: BoundTree, places: DataFrame, keep) -> DataFrame:  # noqa: ANN001
    """Leaves (query_id, i, qx, qy, leaf_id) reached from the root: one join per level, ``keep`` decides which entries stay."""
    root = tree.nodes.where("parent_id is null").select("node_id")
    front = places.crossJoin(F.broadcast(root))  # one root
    bound = lower_bound(F.col("qx"), F.col("qy"))
    for level in range(tree.height - 1, -1, -1):
        below = tree.nodes.where(F.col("level") == level)
        front = keep(front.withColumnRenamed("node_id", "open").join(below.withColumnRenamed("parent_id", "open"), "open").withColumn("lb", bound)).select(*places.columns, "node_id")
    return front.withColumn("leaf_id", F.col("node_id")).drop("node_id")


def nn_stream(tree: BoundTree, queries: DataFrame, upto: int) -> DataFrame:
    """(query_id, i, rank, id, val, seq, dwell): the ``upto`` weighted nearest samples of each place, in order.

    First a beam of the most promising entries per level leads to enough samples for an
    upper limit; then all entries whose bound is within it are opened.
    """
    places = checkpointed(queries.select("query_id", "i", F.col("x").alias("qx"), F.col("y").alias("qy")))
    wide = 2 * math.ceil(upto / tree.leaf) + 4
    list_ = Window.partitionBy("query_id", "i")

    def beam(df: DataFrame) -> DataFrame:
        return df.withColumn("_n", F.row_number().over(list_.orderBy("lb", "node_id"))).where(F.col("_n") <= wide)

    def samples(leaves: DataFrame) -> DataFrame:
        d = weighted(F.col("qx"), F.col("qy"), F.col("x"), F.col("y"), F.col("w"))
        return leaves.join(tree.points, "leaf_id").select("query_id", "i", F.col("traj_id").alias("id"), "seq", "dwell", d.alias("val"))

    def first(df: DataFrame) -> DataFrame:
        return df.withColumn("rank", F.row_number().over(list_.orderBy("val", "id", "seq"))).where(F.col("rank") <= upto)

    limit = first(samples(_expand(tree, places, beam))).groupBy("query_id", "i").agg(F.max("rank").alias("n"), F.max("val").alias("v"))
    limit = limit.select("query_id", "i", F.when(F.col("n") < upto, F.lit(float("inf"))).otherwise(F.col("v")).alias("limit"))
    bounded = checkpointed(places.join(limit, ["query_id", "i"], "left").withColumn("limit", F.coalesce("limit", F.lit(float("inf")))))
    near = samples(_expand(tree, bounded, lambda df: df.where(F.col("lb") <= F.col("limit") * (1 + 1e-12))))
    return first(near).select("query_id", "i", "rank", "id", "val", "seq", "dwell")


class Guess:
    """How far the nearest samples of a place may reach, told by some samples of the tree.

    A page may hold more or fewer samples than asked for: it is whole up to its limit
    whatever the limit is, so a guess costs time at most.
    """

    def __init__(self, tree: BoundTree, n: int, some: int = SOME) -> None:
        """``n`` samples in all; about ``some`` of them, picked by a hash, come to the driver."""
        every = max(1, n // some)
        picked = tree.points.where(F.pmod(F.xxhash64("traj_id", "seq"), F.lit(every)) == 0) if every > 1 else tree.points
        got = picked.select("x", "y", "w").limit(4 * some).toArrow()
        self.x, self.y, self.w = (got.column(c).to_numpy() for c in ("x", "y", "w"))
        self.n = n

    def limits(self, queries: DataFrame, upto: int) -> DataFrame:
        """(query_id, i, qx, qy, limit), with about ``upto`` samples or more within the limit; infinite if all are asked for."""
        places = queries.select("query_id", "i", F.col("x").alias("qx"), F.col("y").alias("qy"))
        share, few = len(self.x) / self.n, len(self.x)
        # All of a small tree is at hand; of a part, a few more, for what chance may do.
        at = upto if few >= self.n else int(upto * share + 2 * (upto * share) ** 0.5 + 2)
        if upto >= self.n or at >= few:
            return places.withColumn("limit", F.lit(float("inf")))
        x, y, w = self.x, self.y, self.w

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                qx, qy = (batch.column(c).to_numpy() for c in ("qx", "qy"))
                limit = [np.partition(np.sqrt((a - x) ** 2 + (b - y) ** 2) / w, at - 1)[at - 1] for a, b in zip(qx, qy, strict=True)]
                yield batch.append_column("limit", pa.array(limit, pa.float64()))

        fields = ", ".join(f"{n} {t}" for n, t in places.dtypes)
        return places.mapInArrow(run, f"{fields}, limit double")


def within(tree: BoundTree, places: DataFrame) -> DataFrame:
    """(query_id, i, id, seq, val): all samples within the limit of each place (query_id, i, qx, qy, limit),
    from the nodes whose bounds are within it."""
    leaves = _expand(tree, checkpointed(places), lambda df: df.where(F.col("lb") <= F.col("limit") * (1 + ROUNDING)))
    d = weighted(F.col("qx"), F.col("qy"), F.col("x"), F.col("y"), F.col("w"))
    return leaves.join(tree.points, "leaf_id").withColumn("val", d).where("val <= limit").select("query_id", "i", F.col("traj_id").alias("id"), "seq", "val")


def opened(tree: BoundTree, places_at: DataFrame) -> DataFrame:
    """(query_id, i, lb, n_children) of the nodes that each place (query_id, i, x, y, d) has opened when it
    was given a sample at distance d: the root and all whose bound is at most d (a sample at the corner of
    its node is as far as the bound, but for rounding), found level by level."""
    places = places_at.select("query_id", "i", F.col("x").alias("qx"), F.col("y").alias("qy"), "d")
    bound, out = lower_bound(F.col("qx"), F.col("qy")), None
    front = places.crossJoin(F.broadcast(tree.nodes.where("parent_id is null").select("node_id", "n_children"))).withColumn("lb", F.lit(-1.0))  # one root
    for level in range(tree.height, -1, -1):
        front = checkpointed(front)
        one = front.select("query_id", "i", "lb", "n_children")
        out = one if out is None else out.unionByName(one)
        if level:
            below = tree.nodes.where(F.col("level") == level - 1).withColumnRenamed("parent_id", "open")
            front = front.select(*places.columns, F.col("node_id").alias("open")).join(below, "open").withColumn("lb", bound / (1 + ROUNDING)).where("lb <= d").select(*places.columns, "node_id", "n_children", "lb")
    return out
