"""The ways that only large data take, on small data: parts of trajectories, ranges of lists, pages, stored indexes."""

import heapq
import math

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import Window
from pyspark.sql import functions as F

from wayrank import workloads
from wayrank.operators import boundtree, distance, dominance, exact, grid, gridindex, measures, merge, ranks, resample, topk_grid, topk_tree
from wayrank.plans import planner
from wayrank.session import checkpointed
from wayrank.sources import carriers
from wayrank.streaming import stream

SPACE = grid.Space(0.0, 0.0, 64.0, 64.0)


def cloud(rng, n, weights=(0.1, 0.25, 0.5, 0.9, 1.0)):
    return rng.uniform(0, 64, n), rng.uniform(0, 64, n), rng.choice(weights, n)


def by_sight(x, y, w, rect):
    """Samples that no other one beats all over the rectangle, pair by pair."""
    out = []
    for a in range(len(x)):
        keep = True
        for b in range(len(x)):
            if a != b and dominance._beaten(np.array([a]), np.array([b]), np.arange(len(x)), x, y, w, rect[None])[0]:
                keep = False
        if keep:
            out.append(a)
    return out


@pytest.mark.parametrize("most", [3, 16, 256])
def test_pruning_does_not_depend_on_blocks(most):
    rng = np.random.default_rng(most)
    x, y, w = cloud(rng, 60)
    rects = np.array([[0, 0, 64, 64], [10, 10, 20, 20], [50, 2, 51, 3], [60, 60, 64, 64]], float)
    node = np.repeat(np.arange(4), 60)
    args = (node, np.tile(np.arange(60), 4), np.tile(x, 4), np.tile(y, 4), np.tile(w, 4), rects[node])
    keep = dominance.disc_prune(*args, most=most, pairs=500)
    for k in range(4):
        assert np.flatnonzero(keep[node == k]).tolist() == by_sight(x, y, w, rects[k])
    few = dominance.disc_prune(*args, most=most, complete=False)
    assert (few | ~keep).all()  # what is left out of the comparison is only kept longer


def test_descent_of_many_equals_descent_of_each():
    rng = np.random.default_rng(2)
    sizes = [1, 40, 0, 7, 100]
    parts = [cloud(rng, n) for n in sizes]
    parts[3][2][:] = 0.0  # nothing of it has an importance
    x, y, w = (np.concatenate([p[i] for p in parts]) for i in range(3))
    group = np.repeat(np.arange(5), sizes)
    seq = np.concatenate([np.arange(n) for n in sizes])
    got = gridindex.descend_many(group, seq, x, y, w, SPACE, 4)
    ends = np.cumsum(got.count)
    every = {(int(g), int(lev), int(c)): set(got.who[e - n : e].tolist()) for g, lev, c, n, e in zip(got.group, got.level, got.code, got.count, ends, strict=True)}
    for g in (0, 1, 3, 4):
        at = np.flatnonzero(group == g)
        for lev, code, who in gridindex.descend_one(seq[at], x[at], y[at], w[at], SPACE, 4):
            assert every[g, lev, code] == set(at[who].tolist())
    cells = np.array([0, 5, 200])
    some = gridindex.descend_many(group, seq, x, y, w, SPACE, 4, cells)
    named = {(int(g), int(lev), int(c)) for g, lev, c in zip(some.group, some.level, some.code, strict=True)}
    assert named == {k for k in every if any(c >> (2 * (4 - k[1])) == k[2] for c in cells)}


def test_long_trajectories_descend_in_parts(spark, walks):
    wp, q = walks
    space = grid.space_of(wp, 500.0)
    cells = checkpointed(grid.located(q, space, 5).select("cell"))
    whole = gridindex.build(wp, space, 5, cells).lookup
    for only in (cells, None):
        leaves = gridindex.descend(wp, space, 5, only, longest=20)
        parts = gridindex.candidates(leaves, space, 5, cells)
        key = lambda df: sorted((r["traj_id"], r["cell"], tuple(sorted(c["seq"] for c in r["cand"])), round(r["lb"], 9)) for r in df.collect())
        assert key(parts) == key(whole)


def test_ranks_by_range(spark):
    df = spark.range(500).select((F.col("id") % 3).alias("g"), F.when(F.col("id") % 7 > 0, F.col("id") % 11).alias("v"), "id").repartition(5)
    want = df.withColumn("r", F.row_number().over(Window.partitionBy("g").orderBy("v", "id")))
    key = lambda d: sorted((r["g"], r["id"], r["r"]) for r in d.collect())
    assert key(ranks.rank_by_range(df, ["g"], ["v", "id"], "r")) == key(want)
    all_ = {r["id"]: r["r"] for r in ranks.rank_by_range(df, [], ["id"], "r").collect()}
    assert all(r == i + 1 for i, r in all_.items())
    nulls = df.withColumn("g", F.when(F.col("g") > 0, F.col("g")))
    assert ranks.rank_by_range(nulls, ["g"], ["v", "id"], "r").count() == 500
    assert ranks.rank_by_range(df.limit(0), ["g"], ["v", "id"], "r").count() == 0


@pytest.fixture(scope="module")
def index(walks):
    wp, q = walks
    space = grid.space_of(wp, 500.0)
    ix = gridindex.build(wp, space, 5, grid.located(q, space, 5).select("cell"))
    return gridindex.GridIndex(space, 5, checkpointed(ix.lookup), checkpointed(ix.ordered))


def listed(df):
    return [(r["query_id"], r["rank"], r["traj_id"], round(r["dist"], 6)) for r in df.orderBy("query_id", "rank").collect()]


def costed(df):
    return sorted(tuple(r) for r in df.select("query_id", "depth", "seq_access", "rand_access", "seen").collect())


@pytest.mark.parametrize("check", ["round", "access"])
@pytest.mark.parametrize("method", ["ta", "fa"])
def test_costs_do_not_depend_on_pages(walks, index, method, check):
    """Small pages, whole pages and the set forms count the same accesses."""
    q = walks[1]
    runs = [topk_grid.search(index, q, 4, method, stop_check=check, **o) for o in ({"first": 3}, {"first": 1000}, {"first": 2, "most_page": 1})]
    want = listed(exact.topk(*walks, 4))
    assert all(listed(r.answers) == want for r in runs)
    assert costed(runs[0].costs) == costed(runs[1].costs) == costed(runs[2].costs)


def test_strict_ties_go_on(walks, index):
    any_, strict = (topk_grid.search(index, walks[1], 4, "ta", ties=t) for t in ("any", "strict"))
    assert listed(any_.answers) == listed(strict.answers)
    assert all(a[1] <= b[1] for a, b in zip(costed(any_.costs), costed(strict.costs), strict=True))


def test_stored_index_reads_pages(spark, walks, tmp_path):
    wp, q = walks
    space = grid.space_of(wp, 500.0)
    gridindex.store(wp, space, 5, str(tmp_path / "ix"))
    ix = gridindex.stored(spark, str(tmp_path / "ix"), space, 5)
    want = listed(exact.topk(wp, q, 5))
    assert listed(topk_grid.ta(ix, q, 5)) == want == listed(topk_grid.fa(ix, q, 5)) == listed(topk_grid.bulk(ix, q, 5))
    at = ix.located(q)
    page = gridindex.page_of(gridindex.in_cells(ix.ordered, at), at, 10)
    pushed = " ".join(planner.pushed_filters(page))
    assert "rank" in pushed and "cell" in pushed
    assert ix.ordered.groupBy("cell").count().where("count <> 40").isEmpty() or ix.ordered.select("cell").distinct().count() == 1024


def grid_queue(lists, depth):
    """Largest queue over rounds of lists of (bound, distance), by releasing one after the other."""
    best = 0
    for r in range(1, depth + 1):
        held = 0
        for one in lists:
            d = sorted(v for _, v in one)[r - 1]
            read = min(len(one), sum(lb <= d for lb, _ in one) + 1)
            held += read - r
        best = max(best, held)
    return best


def test_grid_queues_equal_a_replay(walks, index):
    q = walks[1]
    costs = checkpointed(topk_grid.search(index, q, 5, "ta").costs)
    got = {r["query_id"]: r["peak_queue"] for r in measures.grid_reads(index, q, costs).collect()}
    entries = gridindex.page_of(index.ordered, index.located(q)).toPandas()
    for r in costs.collect():
        lists = [list(zip(g["lb"], g["val"], strict=True)) for _, g in entries[entries["query_id"] == r["query_id"]].groupby("i")]
        assert got[r["query_id"]] == grid_queue(lists, r["depth"])


def tree_queue(nodes, points, place, depth):
    """Queue lengths after each of the first ``depth`` samples of a place, by a heap; and nodes opened."""
    def bound(n):
        dx, dy = max(n.xmin - place[0], 0, place[0] - n.xmax), max(n.ymin - place[1], 0, place[1] - n.ymax)
        return math.hypot(dx, dy) / n.wmax / (1 + boundtree.ROUNDING)

    below = {k: list(g.itertuples()) for k, g in nodes[nodes["parent_id"].notna()].groupby("parent_id")}
    leaves = {k: list(g.itertuples()) for k, g in points.groupby("leaf_id")}
    root = next(nodes[nodes["parent_id"].isna()].itertuples())
    heap, out, opened, n = [(0.0, 0, 0, root)], [], 0, 1
    while len(out) < depth:
        _, is_sample, _, x = heapq.heappop(heap)
        if is_sample:
            out.append(len(heap))
            continue
        opened += 1
        for c in below.get(x.node_id, ()):
            heapq.heappush(heap, (bound(c), 0, n := n + 1, c))
        for p in leaves.get(x.node_id, ()):
            heapq.heappush(heap, (math.hypot(place[0] - p.x, place[1] - p.y) / p.w, 1, n := n + 1, p))
    return out, opened


def test_tree_queues_equal_a_replay(walks):
    wp, q = walks
    tree = boundtree.build(wp, 8, 4)
    costs = checkpointed(topk_tree.search(tree, wp, q, 3, "ta").costs)
    got = {r["query_id"]: (r["seq_blocks"], r["peak_queue"]) for r in measures.tree_reads(tree, q, costs).collect()}
    text = lambda df, *ids: df.withColumns({c: F.col(c).cast("string") for c in ids}).toPandas()  # noqa: E731  numbers with nulls would become doubles
    nodes, points, at = text(tree.nodes, "node_id", "parent_id"), text(tree.points, "leaf_id"), q.toPandas()
    for r in costs.collect():
        runs = [tree_queue(nodes, points, (p.x, p.y), r["depth"]) for p in at[at["query_id"] == r["query_id"]].itertuples()]
        peak = max(sum(k) for k in zip(*(queue for queue, _ in runs), strict=True))
        assert got[r["query_id"]] == (sum(opened for _, opened in runs), peak)


def test_thinning_carries_over_batches(spark):
    rng = np.random.default_rng(3)
    rows = [(k, i, float(x), 0.0, float(t)) for k in range(3) for i, (x, t) in enumerate(zip(rng.integers(0, 4, 2500), np.cumsum(rng.integers(0, 9, 2500)), strict=True))]
    df = spark.createDataFrame(rows, "traj_id long, seq int, x double, y double, t double")
    want = []
    for k, i, x, y, t in rows:
        if i == 0 or (t - last[1] >= 30 and abs(x - last[0]) >= 1):
            last = (x, t)
            want.append((k, i))
    old = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    try:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "700")
        assert sorted((r["traj_id"], r["old_seq"]) for r in resample.thin(df).collect()) == want
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", old)
    assert resample.thin(df.limit(0)).count() == 0


def test_silent_trips_are_closed(spark, tmp_path):
    """Samples of a trip that ends without a word come once the watermark has passed it."""
    def put(n, rows):
        frame = pd.DataFrame(rows, columns=["traj_id", "seq", "x", "y", "t"])
        frame["ts"] = pd.Timestamp("2024-01-01", tz="UTC") + pd.to_timedelta(frame["t"], unit="s")
        spark.createDataFrame(frame, "traj_id long, seq int, x double, y double, t double, ts timestamp").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))

    def run():
        raw = spark.readStream.schema("traj_id long, seq int, x double, y double, t double, ts timestamp").parquet(str(tmp_path / "in"))
        stream.run_to_files(stream.dwell(raw, 50.0, silent=600.0), str(tmp_path / "out"), str(tmp_path / "c"))

    first = [(1, 0, 0.0, 0.0, 0.0), (1, 1, 10.0, 0.0, 100.0), (1, 2, 20.0, 0.0, 200.0)]
    for n, rows in enumerate([first, [(2, 0, 0.0, 0.0, 5000.0)], [(2, 1, 900.0, 0.0, 9000.0)]]):
        put(n, rows)
        run()
    got = {(r["traj_id"], r["seq"]): r["dwell"] for r in spark.read.parquet(str(tmp_path / "out")).collect()}
    assert {k: v for k, v in got.items() if k[0] == 1} == {(1, 0): 200.0, (1, 1): 100.0, (1, 2): 200.0}


def test_picked_trajectories(spark, walks):
    many = carriers.picked(walks[0], 90)
    assert sorted(r["traj_id"] for r in many.select("traj_id").distinct().collect()) == list(range(90))
    assert merge.sizes_of(many.select(F.lit(0).alias("query_id"), F.col("traj_id").alias("i"))).first()["m"] == 90
    near = distance.to_places(many, walks[1])
    assert near.count() == 90 * walks[1].count()


def test_leaves_of_the_places_only(walks):
    """The index over linear-quadtree leaves that places lie in is that part of the whole one, whose size is counted without it."""
    wp, q = walks
    space = grid.space_of(wp, 500.0)
    cells = checkpointed(grid.linear_quadtree(wp, space, 40, 5))
    at = checkpointed(gridindex.leaf_of(q, cells, space, 5))
    whole = checkpointed(gridindex.over_leaves(wp, space, cells, 5))

    def rows(df):
        return sorted((r["traj_id"], r["cell"], round(r["lb"], 9), sorted(c["seq"] for c in r["cand"])) for r in df.collect())

    want = rows(whole.join(at.select("cell").distinct(), "cell", "left_semi"))
    nodes = checkpointed(gridindex.descend(wp, space, 5))
    assert rows(gridindex.over_leaves(wp, space, cells, 5, at)) == want == rows(gridindex.over_leaves(wp, space, cells, 5, at, nodes))
    assert len(want) < whole.count() == whole.select("traj_id", "cell").distinct().count()
    assert tuple(gridindex.sizes_over(nodes, cells).first()) == (whole.count(), whole.select("cell").distinct().count())


def test_skew_search_leaves_only_rows_for_the_end(spark, walks):
    """Bounds are reckoned with rectangles made per cell, and the searches' figures are taken one after the other, not in one last plan."""
    space = grid.space_of(walks[0], 500.0)
    cells = checkpointed(grid.linear_quadtree(walks[0], space, 40, 5))
    plan = gridindex.over_leaves(walks[0], space, cells, 5)._jdf.queryExecution().optimizedPlan().toString()
    assert "POWER" not in plan.upper()
    out = workloads.skew_search(spark, "/root/testdata/sf0.001")
    plan = out._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan and "Window" not in plan and "Aggregate" not in plan
    assert sorted((r["carrier"], r["grid"]) for r in out.collect()) == [(c, g) for c in ("spot_user", "walk_user") for g in ("quadtree", "uniform")]


def test_descent_to_asked_cells_compares_few_pairs(monkeypatch):
    rng = np.random.default_rng(8)
    x, y = np.cumsum(rng.uniform(-3, 3, 600)), np.cumsum(rng.uniform(-3, 3, 600))
    w, space, cells = rng.uniform(0.1, 1, 600), grid.Space(x.min() - 1, y.min() - 1, x.max() + 1, y.max() + 1), np.array([3, 40, 41, 700])
    beaten, pairs = dominance._beaten, []

    def counted(a, *more):
        pairs.append(len(a))
        return beaten(a, *more)

    def by_cell(got):
        ends = np.cumsum(got.count)
        at = [(int(lev), int(c), frozenset(got.who[e - n : e].tolist())) for lev, c, n, e in zip(got.level, got.code, got.count, ends, strict=True)]
        return {c: who for c in cells.tolist() for lev, code, who in at if c >> (2 * (5 - lev)) == code}

    args = (np.zeros(600, int), np.arange(600), x, y, w, space, 5)
    whole = by_cell(gridindex.descend_many(*args))
    monkeypatch.setattr(dominance, "_beaten", counted)
    assert by_cell(gridindex.descend_many(*args, cells)) == whole
    assert sum(pairs) < 20_000


def test_lookups_of_tasks_equal_leaves_joined_with_cells(spark, walks):
    wp, q = walks
    space = grid.space_of(wp, 500.0)
    dead = wp.where("traj_id = 3").withColumn("traj_id", F.lit(999).cast("long")).withColumn("w", F.lit(0.0))
    wp, cells = wp.unionByName(dead), checkpointed(grid.located(q, space, 5).select("cell"))

    def rows(df):
        return {(r["traj_id"], r["cell"]): (round(r["lb"], 9), frozenset(p["seq"] for p in r["cand"])) for r in df.collect()}

    want = rows(gridindex.candidates(gridindex.descend(wp, space, 5), space, 5, cells))
    assert rows(gridindex.lookups(wp, space, 5, cells)) == want
    assert rows(gridindex.lookups(wp, space, 5, cells, longest=20)) == want
    assert want[999, cells.first()["cell"]][0] == math.inf


def test_both_schemes_read_the_same_pages(spark, walks, monkeypatch):
    wp, q = walks
    space = grid.space_of(wp, 500.0)
    index, tree = gridindex.build(wp, space, 5, grid.located(q, space, 5).select("cell")), boundtree.build(wp)
    one = lambda found: sorted(found.answers.collect()) + sorted(found.costs.collect())
    want = {m: (one(topk_grid.search(index, q, 4, m)), one(topk_tree.search(tree, wp, q, 4, m, index=index))) for m in ("ta", "fa")}
    pages, page_of = [], topk_grid.page_of
    monkeypatch.setattr(topk_grid, "page_of", lambda *a: pages.append(1) or page_of(*a))
    lists = topk_grid.search_all(index, q, 4, first=100_000)
    assert len(pages) == 1
    samples = topk_tree.search_all(tree, wp, q, 4, index=index, first=3)
    assert {m: (one(lists[m]), one(samples[m])) for m in lists} == want


def test_pages_of_the_tree_may_be_guessed_too_short(spark, walks):
    wp, q = walks
    tree = boundtree.build(wp)
    n = tree.points.count()
    for some in (25, 20_000):
        limits = checkpointed(boundtree.Guess(tree, n, some).limits(q, 40))
        got = boundtree.within(tree, limits).groupBy("query_id", "i").agg(F.count(F.lit(1)).alias("n"))
        d = distance.weighted(F.col("qx"), F.col("qy"), F.col("x"), F.col("y"), F.col("w"))
        want = tree.points.crossJoin(F.broadcast(limits)).where(d <= F.col("limit")).groupBy("query_id", "i").agg(F.count(F.lit(1)).alias("n"))
        assert sorted(got.collect()) == sorted(want.collect())
    assert {r["n"] for r in got.collect()} == {40}  # all samples are at hand


def test_length_of_trajectories_is_told_without_their_order(spark, sf, monkeypatch):
    from wayrank.operators import importance

    plans, first = [], type(spark.range(1)).first
    monkeypatch.setattr(type(spark.range(1)), "first", lambda df: plans.append(df._jdf.queryExecution().optimizedPlan().toString()) or first(df))
    importance.stay(carriers.walk_user(spark, sf), 50.0)
    assert len(plans) == 1 and "Window" not in plans[0]
