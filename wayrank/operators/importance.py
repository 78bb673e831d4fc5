"""Importance of samples: stays within a circle, and scores made of them.

``stay`` walks many trajectories at once as arrays: for growing offsets all samples are
compared at once with the sample so far ahead, until each has left its circle. A
trajectory longer than ``chunk`` is dealt out in chunks with a halo, and the few samples
that do not leave their circle within it are resolved by a join.
"""

from __future__ import annotations

import math
from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from wayrank.functions.geo import dist2, exit_fraction
from wayrank.session import checkpointed


#: Samples of whole trajectories that a task walks together, at least.
TOGETHER = 32_768


def walk_many(new: np.ndarray, x: np.ndarray, y: np.ndarray, t: np.ndarray, r: float) -> tuple[np.ndarray, np.ndarray]:
    """Forward stays, and whether the walk ended before the circle was left; ``new`` marks each trajectory's first sample.

    A sample at distance r or more is outside. The time on the crossing segment counts
    in proportion to its inner part.
    """
    n = len(x)
    first = np.flatnonzero(new)
    end = np.repeat(np.r_[first[1:], n] - 1, np.diff(np.r_[first, n])) if n else np.zeros(0, np.int64)
    stay, open_ = np.zeros(n), np.ones(n, bool)
    who, ahead = np.arange(n), 0
    while True:
        ahead += 1
        who = who[who + ahead <= end[who]]
        if not len(who):
            break
        j = who + ahead
        out = (x[j] - x[who]) ** 2 + (y[j] - y[who]) ** 2 >= r * r
        i, o = who[out], j[out]
        if len(i):
            p = o - 1
            ux, uy, vx, vy = x[o] - x[p], y[o] - y[p], x[p] - x[i], y[p] - y[i]
            a, b, c = ux * ux + uy * uy, ux * vx + uy * vy, vx * vx + vy * vy - r * r
            share = (np.sqrt(b * b - a * c) - b) / a
            stay[i] = (t[p] - t[i]) + share * (t[o] - t[p])
            open_[i] = False
        who = who[~out]
    stay[open_] = t[end[open_]] - t[open_]
    return stay, open_


def walk(x: np.ndarray, y: np.ndarray, t: np.ndarray, r: float) -> tuple[np.ndarray, np.ndarray]:
    """The same of one trajectory."""
    return walk_many(np.arange(len(x)) == 0, x, y, t, r)


def _both(frame: pd.DataFrame, r: float) -> tuple[np.ndarray, ...]:
    x, y, t = (frame[c].to_numpy(float) for c in "xyt")
    fwd, f_open = walk(x, y, t, r)
    bwd, b_open = (a[::-1] for a in walk(x[::-1], y[::-1], -t[::-1], r))
    return fwd, f_open, bwd, b_open


def _walks(batches: Iterator[pa.RecordBatch], r: float) -> Iterator[pa.RecordBatch]:
    """Rows (traj_id, seq, x, y, t, n) of whole trajectories of n samples, one behind the other, with their stays."""

    def stays(rows: pa.Table) -> pa.RecordBatch:
        ids = rows["traj_id"].fill_null(0).to_numpy(), rows["traj_id"].is_null().to_numpy()
        new = np.r_[True, (ids[0][1:] != ids[0][:-1]) | (ids[1][1:] != ids[1][:-1])]
        rows = rows.take(np.lexsort((rows["seq"].to_numpy(), np.cumsum(new))))  # places of groups stay
        x, y, t = (rows[c].to_numpy().astype(float) for c in "xyt")
        fwd, _ = walk_many(new, x, y, t, r)
        bwd, _ = walk_many(np.r_[new[1:], True][::-1], x[::-1], y[::-1], -t[::-1], r)
        return rows.drop_columns("n").append_column("fwd", pa.array(fwd)).append_column("bwd", pa.array(bwd[::-1])).combine_chunks()

    held, count = [], 0
    for batch in batches:
        held.append(batch)
        count += batch.num_rows
        if count < TOGETHER:
            continue
        rows = pa.Table.from_batches(held)
        last = rows["traj_id"][count - 1]
        same = pc.equal(rows["traj_id"], last) if last.is_valid else rows["traj_id"].is_null()
        cut = count - pc.sum(same).as_py()  # the last trajectory may go on
        if cut:
            yield from stays(rows.slice(0, cut)).to_batches()
            held, count = rows.slice(cut).to_batches(), count - cut
    if count:
        yield from stays(pa.Table.from_batches(held)).to_batches()


def stay(points: DataFrame, r: float, chunk: int = 100_000, halo: int = 10_000) -> DataFrame:
    """``points`` (traj_id, seq without gaps, x, y, t) with the columns fwd and bwd."""
    slim = points.select("traj_id", "seq", "x", "y", "t")
    # Counted, for what gives seq need not be run for that.
    most = slim.groupBy("traj_id").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0]
    longest = None if most is None else most - 1
    schema = "traj_id long, seq int, x double, y double, t double, fwd double, bwd double"
    if longest is None or longest < chunk:
        # The window brings a trajectory's rows together, without a shuffle if they are so already.
        n = F.count(F.lit(1)).over(Window.partitionBy("traj_id")).cast("int").alias("n")
        typed = slim.select(F.col("traj_id").cast("long"), F.col("seq").cast("int"), *[F.col(c).cast("double") for c in "xyt"])
        return typed.select("*", n).mapInArrow(lambda batches: _walks(batches, r), schema)
    ends = slim.groupBy("traj_id").agg(F.max("seq").alias("stop"))
    own, at = F.floor(F.col("seq") / chunk).cast("int"), F.col("seq") % chunk
    to = F.array(own, F.when((at < halo) & (own > 0), own - 1).otherwise(own), F.when(at >= chunk - halo, own + 1).otherwise(own))
    dealt = slim.join(ends, "traj_id").withColumn("home", own).withColumn("part", F.explode(F.array_distinct(to)))

    def part(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values("seq").reset_index(drop=True)
        fwd, f_open, bwd, b_open = _both(frame, r)
        frame = frame.assign(fwd=fwd, bwd=bwd, f_open=f_open & (frame["seq"].iloc[-1] < frame["stop"]), b_open=b_open & (frame["seq"].iloc[0] > 0))
        return frame[frame["home"] == frame["part"]][["traj_id", "seq", "x", "y", "t", "fwd", "bwd", "f_open", "b_open"]]

    got = checkpointed(dealt.groupBy("traj_id", "part").applyInPandas(part, schema + ", f_open boolean, b_open boolean"))
    rest = stay_by_join(slim, r, got.where("f_open or b_open").select("traj_id", "seq")).select("traj_id", "seq", F.col("fwd").alias("f2"), F.col("bwd").alias("b2"))
    done = got.join(rest, ["traj_id", "seq"], "left")
    return done.select("traj_id", "seq", "x", "y", "t", F.coalesce("f2", "fwd").alias("fwd"), F.coalesce("b2", "bwd").alias("bwd"))


def stay_by_join(points: DataFrame, r: float, only: DataFrame | None = None) -> DataFrame:
    """The same by a self join on the trajectory: the first later (earlier) sample outside.

    The plain relational form; pairs of a trajectory's samples meet, so it is meant for
    short trajectories or for few samples (``only``: traj_id, seq).
    """
    p = points.select("traj_id", "seq", "x", "y", "t")
    mine = p if only is None else p.join(only, ["traj_id", "seq"], "left_semi")
    w = Window.partitionBy("traj_id").orderBy("seq")
    q = p.select(
        F.col("traj_id").alias("tid"), F.col("seq").alias("s"), F.col("x").alias("ox"), F.col("y").alias("oy"), F.col("t").alias("ot"),
        *[f(c).over(w).alias(f"{n}{c}") for f, n in ((F.lag, "p"), (F.lead, "n")) for c in "xyt"],
    )
    far = dist2(F.col("x"), F.col("y"), F.col("ox"), F.col("oy")) >= float(r) * r
    pairs = mine.join(q, (F.col("traj_id") == F.col("tid")) & (F.col("s") != F.col("seq")) & far)
    cross = F.struct("s", "ox", "oy", "ot", "px", "py", "pt", "nx", "ny", "nt")
    first = pairs.groupBy("traj_id", "seq").agg(F.min_by(cross, F.when(F.col("s") > F.col("seq"), F.col("s"))).alias("f"), F.max_by(cross, F.when(F.col("s") < F.col("seq"), F.col("s"))).alias("b"))
    ends = p.groupBy("traj_id").agg(F.max_by("t", "seq").alias("t_last"), F.min_by("t", "seq").alias("t_first"))
    all_ = mine.join(first, ["traj_id", "seq"], "left").join(ends, "traj_id")
    x, y, t = F.col("x"), F.col("y"), F.col("t")
    f = exit_fraction(x, y, F.col("f.px"), F.col("f.py"), F.col("f.ox"), F.col("f.oy"), r)
    b = exit_fraction(x, y, F.col("b.nx"), F.col("b.ny"), F.col("b.ox"), F.col("b.oy"), r)
    fwd = F.when(F.col("f").isNull(), F.col("t_last") - t).otherwise((F.col("f.pt") - t) + f * (F.col("f.ot") - F.col("f.pt")))
    bwd = F.when(F.col("b").isNull(), t - F.col("t_first")).otherwise((t - F.col("b.nt")) + b * (F.col("b.nt") - F.col("b.ot")))
    return all_.select("traj_id", "seq", "x", "y", "t", fwd.alias("fwd"), bwd.alias("bwd"))


def dwell(points: DataFrame, r: float) -> DataFrame:
    """``points`` with the column dwell: the longer of the forward and the backward stay."""
    return stay(points, r).select("traj_id", "seq", "x", "y", "t", F.greatest("fwd", "bwd").alias("dwell"))


def score(dwell_: Column, alpha: Column | float) -> Column:
    """``1 - exp(-alpha * dwell)``."""
    return -F.expm1(-(F.lit(alpha) if isinstance(alpha, float | int) else alpha) * dwell_)


@dataclass(frozen=True)
class Fixed:
    """One radius and one rate."""

    r: float = 50.0
    alpha: float = 0.002

    def apply(self, dwelt: DataFrame) -> DataFrame:
        return dwelt.withColumn("w", score(F.col("dwell"), self.alpha))


@dataclass(frozen=True)
class PerTrajectory:
    """A rate for each trajectory: its longest dwell scores ``top``."""

    r: float = 50.0
    top: float = 0.99

    def apply(self, dwelt: DataFrame) -> DataFrame:
        # A window and no join with an aggregate, for which all stays would be walked twice.
        longest = F.max("dwell").over(Window.partitionBy("traj_id"))
        alpha = F.when(F.col("_longest") > 0, F.lit(-math.log1p(-self.top)) / F.col("_longest")).otherwise(0.0)
        return dwelt.where("traj_id is not null").withColumn("_longest", longest).withColumn("w", score(F.col("dwell"), alpha)).drop("_longest")


@dataclass(frozen=True)
class Anchor:
    """The rate at which a dwell of ``at`` scores ``top``."""

    r: float = 500.0
    at: float = 500.0
    top: float = 0.99

    @property
    def alpha(self) -> float:
        return -math.log1p(-self.top) / self.at

    def apply(self, dwelt: DataFrame) -> DataFrame:
        return dwelt.withColumn("w", score(F.col("dwell"), self.alpha))


def weigh(points: DataFrame, policy: Fixed | PerTrajectory | Anchor) -> DataFrame:
    """Weighted samples (traj_id, seq, x, y, t, dwell, w) by a policy."""
    return policy.apply(dwell(points, policy.r)).select("traj_id", "seq", "x", "y", "t", "dwell", "w")


def given(points: DataFrame, column: str, scale: float | None = None) -> DataFrame:
    """Importance from a column, divided by ``scale`` if given; negative values are errors, null counts as 0."""
    w = F.coalesce(F.col(column).cast("double"), F.lit(0.0)) / F.lit(float(scale or 1.0))
    checked = F.when(w >= 0, w).otherwise(F.raise_error(F.lit("importance must not be negative")).cast("double"))
    base = points if "dwell" in points.columns else points.withColumn("dwell", F.lit(0.0))
    return base.withColumn("w", checked)


def unit(points: DataFrame) -> DataFrame:
    """Importance 1 everywhere: plain distance."""
    return given(points.withColumn("_one", F.lit(1.0)), "_one").drop("_one")


def top_fraction(wpoints: DataFrame, fraction: float = 0.10, at_least: int = 1) -> DataFrame:
    """Each trajectory's most important samples: a fraction of them, or ``at_least``; ties to the lower seq."""
    best = Window.partitionBy("traj_id").orderBy(F.col("w").desc(), "seq")
    n = F.count(F.lit(1)).over(Window.partitionBy("traj_id"))
    few = F.greatest(F.lit(at_least), F.ceil(n * fraction))
    return wpoints.withColumn("_n", F.row_number().over(best)).withColumn("_few", few).where(F.col("_n") <= F.col("_few")).drop("_n", "_few")


def fit(points: DataFrame, marks: DataFrame, radii: Sequence[float], alphas: Sequence[float]) -> DataFrame:
    """(r, alpha, error, n) for each pair of parameters, best first: the mean squared
    difference between the score and human marks (traj_id, seq, mark)."""
    rates = F.array(*[F.lit(float(a)) for a in alphas])
    out = None
    for r in radii:
        one = dwell(points, r).join(marks, ["traj_id", "seq"]).select(F.lit(float(r)).alias("r"), F.explode(rates).alias("alpha"), "dwell", "mark")
        out = one if out is None else out.unionByName(one)
    return out.groupBy("r", "alpha").agg(F.avg((score(F.col("dwell"), F.col("alpha")) - F.col("mark")) ** 2).alias("error"), F.count(F.lit(1)).alias("n")).orderBy("error", "r", "alpha")
