import math

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from wayrank.operators import importance, resample
from wayrank.operators.importance import walk
from wayrank.plans import planner
from wayrank.sources import carriers

TRIP = [(0, 0, 0.0, 0.0), (1, 30, 0.0, 10.0), (2, 60, 0.0, 40.0), (3, 100, 0.0, 50.0)]
TURN = [(0, 0.0, 0.0, 0.0), (1, 40.0, 0.0, 20.0), (2, 40.0, 40.0, 100.0), (3, 0.0, 60.0, 140.0)]
SCHEMA = "traj_id long, seq int, x double, y double, t double"


def frame(spark, *trips):
    return spark.createDataFrame([(k, s, float(x), float(y), float(t)) for k, trip in enumerate(trips) for s, x, y, t in trip], SCHEMA)


@pytest.mark.parametrize(
    ("trip", "fwd", "bwd"), [(TRIP, [30, 35, 10, 0], [0, 10, 36.6667, 20]), (TURN, [80, 95.240999, 40, 0], [0, 20, 95, 60])]
)
def test_stays_of_hand_made_trips(spark, trip, fwd, bwd):
    for f in (importance.stay, importance.stay_by_join):
        got = f(frame(spark, trip), 50.0).orderBy("seq").toPandas()
        np.testing.assert_allclose(got["fwd"], fwd, atol=1e-4)
        np.testing.assert_allclose(got["bwd"], bwd, atol=1e-4)


def test_scores_of_hand_made_trip(spark):
    got = importance.weigh(frame(spark, TRIP), importance.Fixed(50, 0.002)).orderBy("seq").toPandas()
    np.testing.assert_allclose(got["dwell"], [30, 35, 36.6667, 20], atol=1e-4)
    np.testing.assert_allclose(got["w"], [0.058235, 0.067606, 0.070709, 0.039211], atol=1e-6)


def test_rates(spark):
    df = spark.createDataFrame([(60.0,), (500.0,), (600.0,), (3600.0,)], "d double")
    w = [r[0] for r in df.select(importance.score(F.col("d"), 0.002)).collect()]
    np.testing.assert_allclose(w, [0.1131, 0.6321, 0.6988, 0.99925], atol=1e-4)
    assert math.isclose(importance.Anchor().alpha, 0.0092103, rel_tol=1e-4)


def test_sample_on_the_circle_is_outside():
    fwd, open_ = walk(np.array([0.0, 50.0, 0.0]), np.zeros(3), np.array([0.0, 10.0, 20.0]), 50.0)
    assert fwd[0] == 10.0 and not open_[0]


def test_single_sample_trip(spark):
    got = importance.weigh(frame(spark, [(0, 1, 1, 1)]), importance.Fixed()).first()
    assert got["dwell"] == 0 and got["w"] == 0


def test_per_trajectory_top_score(spark):
    got = importance.weigh(frame(spark, TRIP, TURN), importance.PerTrajectory()).groupBy("traj_id").agg(F.max("w")).collect()
    assert all(math.isclose(r[1], 0.99, rel_tol=1e-9) for r in got)


def test_long_trips_in_chunks_equal_whole(spark):
    rng = np.random.default_rng(3)
    xy = np.cumsum(rng.normal(0, 20, (400, 2)), 0)
    trip = [(i, *xy[i], i * 7.0) for i in range(400)]
    still = [(i, 0.0, 0.0, float(i)) for i in range(300)]
    whole = importance.stay(frame(spark, trip, still), 60.0).orderBy("traj_id", "seq").toPandas()
    parts = importance.stay(frame(spark, trip, still), 60.0, chunk=50, halo=5).orderBy("traj_id", "seq").toPandas()
    np.testing.assert_allclose(whole[["fwd", "bwd"]], parts[["fwd", "bwd"]], rtol=1e-12, atol=1e-9)


@settings(max_examples=60, deadline=None)
@given(st.lists(st.tuples(st.floats(-100, 100), st.floats(-100, 100), st.floats(0.1, 50)), min_size=1, max_size=25), st.floats(1, 120))
def test_walk_equals_a_step_by_step_walk(points, r):
    x, y = np.array([p[0] for p in points]), np.array([p[1] for p in points])
    t = np.cumsum([p[2] for p in points])
    got, _ = walk(x, y, t, r)
    for i in range(len(x)):
        spent = 0.0
        for j in range(i, len(x) - 1):
            if math.hypot(x[j + 1] - x[i], y[j + 1] - y[i]) < r:
                spent += t[j + 1] - t[j]
                continue
            a, b = 0.0, 1.0  # bisection along the segment
            for _ in range(80):
                m = (a + b) / 2
                inside = math.hypot(x[j] + m * (x[j + 1] - x[j]) - x[i], y[j] + m * (y[j + 1] - y[j]) - y[i]) < r
                a, b = (m, b) if inside else (a, m)
            spent += a * (t[j + 1] - t[j])
            break
        assert math.isclose(got[i], spent, rel_tol=1e-5, abs_tol=1e-4)


def test_fit_recovers_the_rate(spark):
    rng = np.random.default_rng(1)
    xy = np.cumsum(rng.normal(0, 25, (200, 2)), 0)
    p = frame(spark, [(i, *xy[i], i * 20.0) for i in range(200)])
    marks = importance.weigh(p, importance.Fixed(50, 0.003)).select("traj_id", "seq", F.col("w").alias("mark"))
    best = importance.fit(p, marks, [25.0, 50.0], [0.001, 0.002, 0.003, 0.004]).first()
    assert (best["r"], best["alpha"]) == (50.0, 0.003) and best["error"] < 1e-12


def test_thinning(spark):
    rows = [(0, 0, 0, 0), (1, 10, 0, 10), (2, 20.5, 0, 31), (3, 21, 0, 65), (4, 40, 0, 70), (5, 60, 0, 101)]
    got = resample.thin(frame(spark, rows)).orderBy("seq").toPandas()
    assert got["old_seq"].tolist() == [0, 2, 4, 5] and got["seq"].tolist() == [0, 1, 2, 3]


def test_given_importance_refuses_negative_values(spark):
    p = frame(spark, TRIP).withColumn("v", F.lit(-1.0))
    with pytest.raises(Exception, match="negative"):
        importance.given(p, "v").collect()


def test_many_trajectories_are_walked_at_once(spark, monkeypatch):
    """Also those without an id, out of order, and longer than what a task walks together."""
    rng = np.random.default_rng(11)
    rows = [(k, i, float(x), float(y), float(7 * i)) for k, n in ((1, 1), (2, 60), (None, 40), (3, 300), (4, 2)) for i, (x, y) in enumerate(np.cumsum(rng.uniform(-30, 30, (n, 2)), axis=0))]
    df = spark.createDataFrame([rows[i] for i in rng.permutation(len(rows))], "traj_id long, seq int, x double, y double, t double")
    want = {}
    for k in {r[0] for r in rows}:
        x, y, t = (np.array([r[c] for r in rows if r[0] == k]) for c in (2, 3, 4))
        fwd, bwd = walk(x, y, t, 50.0)[0], walk(x[::-1], y[::-1], -t[::-1], 50.0)[0][::-1]
        want |= {(k, i): (f, b) for i, (f, b) in enumerate(zip(fwd, bwd, strict=True))}
    assert {(r["traj_id"], r["seq"]): (r["fwd"], r["bwd"]) for r in importance.stay(df, 50.0).collect()} == want
    # Batches of few rows, as they come from large tables.
    ordered = sorted(rows, key=lambda r: (r[0] is None, r[0] or 0))
    cols = [pa.array([r[c] for r in ordered], t) for c, t in enumerate((pa.int64(), pa.int32(), *[pa.float64()] * 3))] + [pa.array([0] * len(ordered), pa.int32())]
    table = pa.Table.from_arrays(cols, ["traj_id", "seq", "x", "y", "t", "n"])
    monkeypatch.setattr(importance, "TOGETHER", 50)
    got = [r for b in importance._walks(iter(table.to_batches(max_chunksize=17)), 50.0) for r in b.to_pylist()]
    assert len(got) == len(rows) and {(r["traj_id"], r["seq"]): (r["fwd"], r["bwd"]) for r in got} == want


def test_weighing_starts_no_task_group_per_trajectory(spark, sf):
    plan = planner.executed(importance.stay(carriers.walk_user(spark, sf), 50.0))
    assert "FlatMapGroups" not in plan and "MapInArrow" in plan and planner.exchanges(importance.stay(carriers.walk_user(spark, sf), 50.0)) == 1


def test_rates_of_trajectories_walk_stays_once(spark, sf):
    points = carriers.walk_user(spark, sf)
    got = importance.weigh(points, importance.PerTrajectory())
    assert got._jdf.queryExecution().optimizedPlan().toString().count("MapInArrow") == 1
    longest = got.groupBy("traj_id").agg(F.max("dwell").alias("d"), F.max("w").alias("w")).where("d > 0").collect()
    assert longest and all(abs(r["w"] - 0.99) < 1e-12 for r in longest)
