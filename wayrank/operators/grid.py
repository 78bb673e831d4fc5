"""The data space, its grid and its linear quadtree.

A cell is a Morton code: at level l the plane is 2**l by 2**l, and a code's two lowest
bits say which quadrant of its parent it is, so a parent's code is a prefix.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Deepest level: codes then have 40 bits.
DEEPEST = 20


@dataclass(frozen=True)
class Space:
    x0: float
    y0: float
    x1: float
    y1: float

    def contains(self, x: Column, y: Column) -> Column:
        return x.between(self.x0, self.x1) & y.between(self.y0, self.y1)


def space_of(points: DataFrame, margin: float = 200.0) -> Space:
    """The box of all samples with a margin: four numbers to the driver."""
    r = points.agg(F.min("x"), F.min("y"), F.max("x"), F.max("y")).first()
    if r[0] is None:
        raise ValueError("no samples")
    return Space(r[0] - margin, r[1] - margin, r[2] + margin, r[3] + margin)


def cell_of(x: Column, y: Column, space: Space, h: int) -> tuple[Column, Column]:
    """Column and row of a location's cell; the far borders belong to the last cells."""
    n = 1 << h

    def one(v: Column, low: float, high: float) -> Column:
        return F.least(F.greatest(F.floor((v - F.lit(low)) / F.lit((high - low) / n)), F.lit(0)), F.lit(n - 1)).cast("bigint")

    return one(x, space.x0, space.x1), one(y, space.y0, space.y1)


def _spread(v: Column) -> Column:
    """Bits of a number below 2**DEEPEST, set apart by one zero each."""
    for shift, mask in ((16, 0x0000FFFF0000FFFF), (8, 0x00FF00FF00FF00FF), (4, 0x0F0F0F0F0F0F0F0F), (2, 0x3333333333333333), (1, 0x5555555555555555)):
        v = v.bitwiseOR(F.shiftleft(v, shift)).bitwiseAND(F.lit(mask))
    return v


def morton(ci: Column, cj: Column) -> Column:
    return _spread(ci).bitwiseOR(F.shiftleft(_spread(cj), 1))


def _gather(v: Column) -> Column:
    v = v.bitwiseAND(F.lit(0x5555555555555555))
    for shift, mask in ((1, 0x3333333333333333), (2, 0x0F0F0F0F0F0F0F0F), (4, 0x00FF00FF00FF00FF), (8, 0x0000FFFF0000FFFF), (16, 0x00000000FFFFFFFF)):
        v = v.bitwiseOR(F.shiftright(v, shift)).bitwiseAND(F.lit(mask))
    return v


def rect_of(code: Column, level: Column | int, space: Space) -> tuple[Column, Column, Column, Column]:
    """x0, y0, x1, y1 of a cell."""
    level = F.lit(level) if isinstance(level, int) else level
    n = F.pow(F.lit(2.0), level)
    dx, dy = F.lit(space.x1 - space.x0) / n, F.lit(space.y1 - space.y0) / n
    ci, cj = _gather(code), _gather(F.shiftright(code, 1))
    return F.lit(space.x0) + ci * dx, F.lit(space.y0) + cj * dy, F.lit(space.x0) + (ci + 1) * dx, F.lit(space.y0) + (cj + 1) * dy


def code_of(x: Column, y: Column, space: Space, h: int) -> Column:
    return morton(*cell_of(x, y, space, h))


def rects_of(codes: np.ndarray, level: int, space: Space) -> np.ndarray:
    """The same on arrays."""
    ci, cj = np.zeros(len(codes), np.int64), np.zeros(len(codes), np.int64)
    for b in range(level):
        ci |= ((codes >> (2 * b)) & 1) << b
        cj |= ((codes >> (2 * b + 1)) & 1) << b
    dx, dy = (space.x1 - space.x0) / (1 << level), (space.y1 - space.y0) / (1 << level)
    return np.stack((space.x0 + ci * dx, space.y0 + cj * dy, space.x0 + (ci + 1) * dx, space.y0 + (cj + 1) * dy), 1)


def located(queries: DataFrame, space: Space, h: int) -> DataFrame:
    """Queries with the cell of each place and whether it is inside the space."""
    x, y = F.col("x"), F.col("y")
    return queries.withColumn("cell", code_of(x, y, space, h)).withColumn("inside", space.contains(x, y))


def linear_quadtree(points: DataFrame, space: Space, capacity: int = 64, max_level: int = 12) -> DataFrame:
    """Leaves (level, code, n_points) that tile the space: a node is split while it has more than ``capacity`` points.

    Counts come bottom-up from one aggregation by deepest cell; a node is a leaf if its
    parent has too many points and it has not (or is at the deepest level).
    """
    deep = points.groupBy(code_of(F.col("x"), F.col("y"), space, max_level).alias("cell")).agg(F.count(F.lit(1)).alias("n"))
    up = deep.select(F.explode(F.sequence(F.lit(0), F.lit(max_level))).alias("level"), "cell", "n")
    nodes = up.groupBy("level", F.expr(f"shiftright(cell, 2 * ({max_level} - level))").alias("code")).agg(F.sum("n").alias("n_points"))
    split = nodes.where((F.col("n_points") > capacity) & (F.col("level") < max_level)).select("level", "code")
    children = split.select((F.col("level") + 1).alias("level"), F.explode(F.transform(F.sequence(F.lit(0), F.lit(3)), lambda q: F.col("code") * 4 + q)).alias("code"))
    root = nodes.sparkSession.range(1).select(F.lit(0).alias("level"), F.lit(0).cast("bigint").alias("code"))
    known = root.unionByName(children).join(nodes, ["level", "code"], "left").withColumn("n_points", F.coalesce("n_points", F.lit(0)))
    return known.join(split, ["level", "code"], "left_anti").select("level", "code", "n_points")
