"""Dominance of weighted samples over one another, and pruning by rectangles.

A sample p beats p' where its weighted distance is smaller: inside a disc if p is the
less important one, outside a disc if it is the more important one, on its side of the
bisector if both are alike.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from wayrank.functions.geo import rect_maxdist, rect_mindist
from wayrank.operators.grid import Space, rect_of
from wayrank.session import sized

#: Discs are shrunk or grown by this share before they prune, so rounding never drops a sample that is needed.
SLACK = 1e-9
#: The best rivals of a node, which alone beat most of what is beaten there.
FEW = 6


def circle(ax: Column, ay: Column, aw: Column, bx: Column, by: Column, bw: Column) -> tuple[Column, Column, Column]:
    """Centre and radius of the circle on which both weighted distances are equal (weights differ)."""
    a2, b2 = aw * aw, bw * bw
    gap = b2 - a2
    d = F.sqrt((ax - bx) * (ax - bx) + (ay - by) * (ay - by))
    return (b2 * ax - a2 * bx) / gap, (b2 * ay - a2 * by) / gap, aw * bw * d / F.abs(gap)


def region(ax: Column, ay: Column, aw: Column, bx: Column, by: Column, bw: Column) -> Column:
    """Where a beats b: struct of kind (disc, outside, half), cx, cy, rad, and the line ``a x + b y <= c`` of the half-plane."""
    cx, cy, rad = circle(ax, ay, aw, bx, by, bw)
    kind = F.when(aw < bw, "disc").when(aw > bw, "outside").otherwise("half")
    differ = aw != bw
    la, lb = 2.0 * (bx - ax), 2.0 * (by - ay)
    lc = bx * bx + by * by - ax * ax - ay * ay
    pick = lambda v: F.when(differ, v)
    line = lambda v: F.when(~differ, v)
    return F.struct(kind.alias("kind"), pick(cx).alias("cx"), pick(cy).alias("cy"), pick(rad).alias("rad"), line(la).alias("a"), line(lb).alias("b"), line(lc).alias("c"))


def rect_relation(reg: Column, x0: Column, y0: Column, x1: Column, y1: Column) -> Column:
    """inside, outside or crossing: a rectangle against the region."""
    near, far = rect_mindist(reg["cx"], reg["cy"], x0, y0, x1, y1), rect_maxdist(reg["cx"], reg["cy"], x0, y0, x1, y1)
    grow, shrink = reg["rad"] * (1 + SLACK), reg["rad"] * (1 - SLACK)
    ends = [reg["a"] * x + reg["b"] * y for x in (x0, x1) for y in (y0, y1)]
    half = F.when(F.greatest(*ends) < reg["c"], "inside").when(F.least(*ends) > reg["c"], "outside").otherwise("crossing")
    disc = F.when(far < shrink, "inside").when(near > grow, "outside").otherwise("crossing")
    co = F.when(near > grow, "inside").when(far < shrink, "outside").otherwise("crossing")
    return F.when(reg["kind"] == "disc", disc).when(reg["kind"] == "outside", co).otherwise(half)


def prune_cell(relation: Column) -> Column:
    """The sample can't be nearest anywhere in the rectangle."""
    return relation == "outside"


def prune_pairs(relation: Column) -> Column:
    """The rival need not be looked at in the rectangle: the sample beats it everywhere there."""
    return relation == "inside"


def cell_pairs(wpoints: DataFrame) -> DataFrame:
    """(traj_id, seq, other, region): what bounds each sample's cell, for trajectories of moderate length."""
    p = wpoints.where("w > 0").select("traj_id", "seq", "x", "y", "w")
    q = p.select(F.col("traj_id"), F.col("seq").alias("other"), F.col("x").alias("ox"), F.col("y").alias("oy"), F.col("w").alias("ow"))
    both = p.join(q, "traj_id").where("seq <> other")
    return both.select("traj_id", "seq", "other", region(*(F.col(c) for c in ("x", "y", "w", "ox", "oy", "ow"))).alias("region"))


def _in_cells(wpoints: DataFrame, space: Space, h: int) -> DataFrame:
    """Samples once for each cell of a (low) level, with its box x0, y0, x1, y1."""
    every = wpoints.withColumn("cell", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit((1 << (2 * h)) - 1).cast("bigint"))))
    return every.withColumns(dict(zip(("x0", "y0", "x1", "y1"), rect_of(F.col("cell"), h, space), strict=True)))


def box_kept(wpoints: DataFrame, space: Space, h: int) -> DataFrame:
    """(cell, traj_id, seq): samples that the box bound keeps in each cell of level h: no other one of
    their trajectory is nearer even at the box's farthest point than they are at its nearest."""
    at = _in_cells(wpoints.where("w > 0").select("traj_id", "seq", "x", "y", "w"), space, h)
    box = [F.col(c) for c in ("x0", "y0", "x1", "y1")]
    near, far = (f(F.col("x"), F.col("y"), *box) / F.col("w") for f in (rect_mindist, rect_maxdist))
    at = at.withColumn("near", near).withColumn("least", F.min(far).over(Window.partitionBy("cell", "traj_id")))
    return at.where(F.col("near") <= F.col("least") * (1 + SLACK)).select("cell", "traj_id", "seq")


def neighbour_relations(wpoints: DataFrame, space: Space, h: int) -> DataFrame:
    """(cell, traj_id, seq, w, ow, relation): each cell of level h against where a sample beats the next one of its trajectory."""
    by = Window.partitionBy("traj_id").orderBy("seq")
    both = wpoints.select("traj_id", "seq", "x", "y", "w", *[F.lead(c).over(by).alias(f"o{c}") for c in ("x", "y", "w")]).where("w > 0 and ow > 0")
    reg = both.withColumn("region", region(*(F.col(c) for c in ("x", "y", "w", "ox", "oy", "ow"))))
    at = _in_cells(reg, space, h)
    return at.select("cell", "traj_id", "seq", "w", "ow", rect_relation(F.col("region"), *(F.col(c) for c in ("x0", "y0", "x1", "y1"))).alias("relation"))


def owner(wpoints: DataFrame, places: DataFrame) -> DataFrame:
    """(place_id, traj_id, seq): the sample of each trajectory that owns each place (place_id, x, y)."""
    q = sized(places.select("place_id", F.col("x").alias("qx"), F.col("y").alias("qy")))
    d = F.sqrt((F.col("x") - F.col("qx")) ** 2 + (F.col("y") - F.col("qy")) ** 2) / F.col("w")
    return wpoints.where("w > 0").crossJoin(q).groupBy("place_id", "traj_id").agg(F.min(F.struct(d.alias("d"), F.col("seq").alias("seq"))).alias("m")).select("place_id", "traj_id", F.col("m.seq").alias("seq"))


def _min_max(cx: np.ndarray, cy: np.ndarray, r: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    x0, y0, x1, y1 = r.T
    near = np.hypot(np.maximum(np.maximum(x0 - cx, cx - x1), 0), np.maximum(np.maximum(y0 - cy, cy - y1), 0))
    far = np.hypot(np.maximum(np.abs(cx - x0), np.abs(cx - x1)), np.maximum(np.abs(cy - y0), np.abs(cy - y1)))
    return near, far


def box_prune(node: np.ndarray, x: np.ndarray, y: np.ndarray, w: np.ndarray, rects: np.ndarray) -> np.ndarray:
    """Keep what may be nearest by boxes alone. One row per (node, sample), sorted by node; rects per row."""
    near, far = _min_max(x, y, rects)
    first = np.flatnonzero(np.r_[True, node[1:] != node[:-1]])
    least = np.minimum.reduceat(far / w, first)
    return near / w <= np.repeat(least, np.diff(np.r_[first, len(node)])) * (1 + SLACK)


def rival_prune(node: np.ndarray, seq: np.ndarray, x: np.ndarray, y: np.ndarray, w: np.ndarray, rects: np.ndarray) -> np.ndarray:
    """Keep what may be nearest by boxes and by one rival, the best one of the node. Rows are sorted by node.

    What it leaves to deeper nodes costs them less than all pairs would cost in a large one.
    """
    near, far = _min_max(x, y, rects)
    far = far / w
    first = np.flatnonzero(np.r_[True, node[1:] != node[:-1]])
    count = np.diff(np.r_[first, len(node)])
    least = np.repeat(np.minimum.reduceat(far, first), count)
    rows = np.flatnonzero(far == least)
    rival = np.repeat(rows[np.searchsorted(rows, first)], count)
    keep = near / w <= least * (1 + SLACK)
    a = np.flatnonzero(keep & (rival != np.arange(len(node))))
    keep[a[_beaten(a, rival[a], seq, x, y, w, rects[a])]] = False
    return keep


def disc_prune(node: np.ndarray, seq: np.ndarray, x: np.ndarray, y: np.ndarray, w: np.ndarray, rects: np.ndarray, most: int = 256, complete: bool = True, pairs: int = 300_000) -> np.ndarray:
    """Keep what no rival in the same node beats all over its rectangle. Rows are sorted by node.

    Rivals are tried best first, by their largest weighted distance within the rectangle,
    ``most`` of a node at a time and at most about ``pairs`` together, after a first look at
    the ``FEW`` best; what is beaten is compared no more. A pair that one of both wins everywhere thus ends with the loser, and
    only crossing pairs live on in smaller rectangles. If not ``complete``, each row meets
    its ``most`` best rivals only.
    """
    if most > FEW and len(node):
        left = np.flatnonzero(disc_prune(node, seq, x, y, w, rects, FEW, False, pairs))
        keep = np.zeros(len(node), bool)
        keep[left[_all_pairs(node[left], seq[left], x[left], y[left], w[left], rects[left], most, complete, pairs)]] = True
        return keep
    return _all_pairs(node, seq, x, y, w, rects, most, complete, pairs)


def _all_pairs(node: np.ndarray, seq: np.ndarray, x: np.ndarray, y: np.ndarray, w: np.ndarray, rects: np.ndarray, most: int, complete: bool, pairs: int) -> np.ndarray:
    n = len(node)
    _, far = _min_max(x, y, rects)
    order = np.lexsort((seq, far / w, node))
    node, seq, x, y, w, rects = node[order], seq[order], x[order], y[order], w[order], rects[order]
    first = np.flatnonzero(np.r_[True, node[1:] != node[:-1]])
    count = np.diff(np.r_[first, n])
    start, size, alive, offset = np.repeat(first, count), np.repeat(count, count), np.ones(n, bool), 0
    while True:
        who = np.flatnonzero(alive & (size > max(1, offset)))
        if not len(who):
            break
        block = np.minimum(size[who] - offset, most)
        parts = np.cumsum(block) // pairs
        for k in range(int(parts[-1]) + 1):
            rows, many = who[parts == k], block[parts == k]
            a = np.repeat(rows, many)
            b = start[a] + offset + np.arange(len(a)) - np.repeat(np.cumsum(many) - many, many)
            # What beats a row everywhere is nearer at the farthest point too, so it comes before it.
            a, b = a[b < a], b[b < a]
            alive[a[_beaten(a, b, seq, x, y, w, rects[a])]] = False
        offset += most
        if not complete:
            break
    keep = np.empty(n, bool)
    keep[order] = alive
    return keep


def _beaten(a: np.ndarray, b: np.ndarray, seq: np.ndarray, x: np.ndarray, y: np.ndarray, w: np.ndarray, r: np.ndarray) -> np.ndarray:
    """Whether b beats a all over a's rectangle; of samples alike in place and importance the first one wins."""
    wa, wb = w[a], w[b]
    gap = wb * wb - wa * wa
    same = gap == 0
    safe = np.where(same, 1.0, gap)
    xa, ya, xb, yb, (x0, y0, x1, y1) = x[a], y[a], x[b], y[b], r.T
    cx, cy = (wb * wb * xa - wa * wa * xb) / safe, (wb * wb * ya - wa * wa * yb) / safe
    rad = wa * wb / safe
    rad = rad * rad * ((xa - xb) ** 2 + (ya - yb) ** 2)
    # Squares are compared: the nearest point with an outer disc, the farthest one with an inner.
    left, right, below, above = x0 - cx, cx - x1, y0 - cy, cy - y1
    near = np.maximum(np.maximum(left, right), 0) ** 2 + np.maximum(np.maximum(below, above), 0) ** 2
    far = np.minimum(left, right) ** 2 + np.minimum(below, above) ** 2
    beaten = np.where(gap > 0, near > rad * (1 + SLACK) ** 2, far < rad * (1 - SLACK) ** 2)
    together = (xa == xb) & (ya == yb)
    if same.any():
        lx, ly = 2 * (xb - xa), 2 * (yb - ya)
        c = xb**2 + yb**2 - xa**2 - ya**2
        least = np.minimum(lx * x0, lx * x1) + np.minimum(ly * y0, ly * y1)
        beaten = np.where(same, least > c + SLACK * np.abs(c), beaten)
    return np.where(together, (gap > 0) | (same & (seq[b] < seq[a])), beaten)
