import itertools
import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from wayrank import api
from wayrank.operators import boundtree, distance, dominance, exact, grid, gridindex, importance, measures, merge, topk_grid, topk_tree
from wayrank.plans import planner
from wayrank.session import checkpointed

SAMPLES = "traj_id long, seq int, x double, y double, t double, dwell double, w double"


def stops(spark, trips, alpha=0.002):
    rows = [(k, i, float(x), 0.0, float(i), float(d), -math.expm1(-alpha * d)) for k, trip in trips.items() for i, (x, d) in enumerate(trip)]
    return spark.createDataFrame(rows, SAMPLES)


def asked(spark, *places):
    return spark.createDataFrame([(0, i, float(x), float(y)) for i, (x, y) in enumerate(places)], "query_id int, i int, x double, y double")


SHOP = {1: [(0, 900), (4000, 3600), (5010, 8), (9000, 1800)], 2: [(0, 900), (4020, 3600), (4980, 8), (9000, 1800)], 3: [(0, 900), (4850, 3600), (9000, 1800)], 4: [(0, 900), (5160, 3600), (9000, 1800)]}


def test_who_stopped_wins_over_who_passed(spark):
    wp, q = stops(spark, SHOP), asked(spark, (0, 0), (5000, 0), (9000, 0))
    got = {r["traj_id"]: r["dist"] for r in distance.to_query(distance.to_places(wp, q)).collect()}
    for k, v in {1: 630.0133, 2: 980.7322, 3: 150.1121, 4: 160.1195}.items():
        assert math.isclose(got[k], v, abs_tol=1e-3)
    assert [r["traj_id"] for r in exact.topk(wp, q, 2).orderBy("rank").collect()] == [3, 4]
    assert [r["traj_id"] for r in exact.topk(wp, q, 2, "plain").orderBy("rank").collect()] == [1, 2]


def test_the_longer_stay_is_the_match(spark):
    near = distance.to_places(stops(spark, {1: [(80, 3600), (40, 10)]}), asked(spark, (0, 0))).first()
    assert near["match_seq"] == 0 and math.isclose(near["d"], 80.0598, abs_tol=1e-3)


def test_no_importance_is_infinitely_far(spark):
    wp = stops(spark, {1: [(0, 0)], 2: [(500, 100)], 3: [(0, 0)]})
    got = exact.topk(wp, asked(spark, (0, 0)), 3).orderBy("rank").collect()
    assert [r["traj_id"] for r in got] == [2, 1, 3] and math.isinf(got[1]["dist"])


def test_similarity_can_be_masked_by_one_near_place(spark):
    wp = importance.unit(stops(spark, {1: [(0, 1), (9000, 1)], 2: [(600, 1), (4000, 1)]}))
    q = asked(spark, (0, 0), (5000, 0))
    assert exact.topk(wp, q, 1, "expsim", 100.0).first()["traj_id"] == 1
    assert exact.topk(wp, q, 1).first()["traj_id"] == 2


def test_printed_answer_lists_are_the_cuts_of_their_union(spark):
    rows = [(231, 1155.21, 107.90), (24, 1737.65, 208.38), (214, 2612.54, 270.07), (89, 3031.17, 202.23), (274, 3189.64, 2086.82), (83, 3355.39, 236.52), (269, 3680.68, 242.84)]
    df = spark.createDataFrame([(0, *r) for r in rows], "query_id int, traj_id int, weighted double, plain double")
    cut = lambda c: [r["traj_id"] for r in exact.ranked(df, 5, c).orderBy("rank").collect()]
    assert cut("weighted") == [231, 24, 214, 89, 274] and cut("plain") == [231, 89, 24, 83, 269]


# Rank merging

LISTS = [[("a", 1), ("b", 2), ("c", 3), ("d", 6), ("e", 7), ("f", 9)], [("c", 1), ("d", 2), ("b", 4), ("a", 5), ("e", 6), ("f", 8)]]


def streams(spark, lists):
    rows = [(0, i, r, ord(n), float(v)) for i, one in enumerate(lists) for r, (n, v) in enumerate(one, 1)]
    s = spark.createDataFrame(rows, "query_id int, i int, rank int, id long, val double")
    return s, s.groupBy("query_id", "id").agg(F.sum("val").alias("score"))


def test_merging_hand_made_lists(spark):
    s, scores = streams(spark, LISTS)
    for check, seq in (("round", 6), ("access", 6)):
        answers, costs = merge.fa(s, scores, 2, check)
        assert [chr(r["id"]) for r in answers.orderBy("rank").collect()] == ["c", "a"]
        c = costs.first()
        assert (c["depth"], c["seq_access"], c["rand_access"], c["seen"]) == (3, seq, 2, 4)
    answers, costs = merge.ta(s, scores, 2)
    assert [chr(r["id"]) for r in answers.orderBy("rank").collect()] == ["c", "a"] and costs.first()["depth"] == 3


def replay_fa(lists, k):
    seen = {}
    for depth in itertools.count(1):
        for i, one in enumerate(lists):
            seen.setdefault(one[depth - 1][0], {}).setdefault(i, one[depth - 1][1])
        if sum(len(v) == len(lists) for v in seen.values()) >= k:
            return depth, sum(len(lists) - len(v) for v in seen.values())


def replay_ta(lists, k):
    score = {}
    for i, one in enumerate(lists):
        for n, v in one:
            score[n] = score.get(n, 0.0) + v
    seen = set()
    for depth in range(1, len(lists[0]) + 1):
        seen |= {one[depth - 1][0] for one in lists}
        best = sorted(score[n] for n in seen)
        if len(best) >= k and best[k - 1] <= sum(one[depth - 1][1] for one in lists):
            return depth, len(seen)
    return len(lists[0]), len(seen)


@pytest.mark.parametrize("seed", range(6))
def test_set_forms_equal_step_by_step_replays(spark, seed):
    rng = np.random.default_rng(seed)
    n, m, k = 40, 3, 4
    lists = [sorted(((chr(200 + j), float(v)) for j, v in enumerate(rng.integers(0, 60, n))), key=lambda p: (p[1], p[0])) for _ in range(m)]
    s, scores = streams(spark, lists)
    fa, ta = merge.fa(s, scores, k)[1].first(), merge.ta(s, scores, k)[1].first()
    assert (fa["depth"], fa["rand_access"]) == replay_fa(lists, k)
    assert (ta["depth"], ta["seen"]) == replay_ta(lists, k)
    assert ta["depth"] <= fa["depth"]


# Diagrams and indexes


def test_disc_of_two_samples(spark):
    df = spark.range(1).select(dominance.region(*(F.lit(float(v)) for v in (0, 0, 1, 3, 0, 2))).alias("r")).first()["r"]
    assert (df["kind"], round(df["cx"], 9), round(df["rad"], 9)) == ("disc", -1.0, 2.0)


CELLS = {  # cell column, row: candidates, bound
    (0, 0): ({1}, 0.0), (1, 0): ({1}, 1.0), (2, 0): ({1, 3}, 0.0), (3, 0): ({1, 3}, 0.0), (0, 1): ({1}, 1.0), (1, 1): ({1}, 1.4142), (2, 1): ({1, 3}, 0.0), (3, 1): ({1, 2, 3}, 0.0),
    (0, 2): ({1}, 3.0), (1, 2): ({1}, 3.1623), (2, 2): ({1, 2}, 2.8284), (3, 2): ({1, 2}, 2.0), (0, 3): ({1}, 5.0), (1, 3): ({1, 2}, 5.099), (2, 3): ({1, 2}, 2.0), (3, 3): ({2}, 0.0),
}


def test_hand_made_grid(spark):
    wp = spark.createDataFrame([(0, 1, 1.0, 1.0, 0.0, 0.0, 1.0), (0, 2, 7.0, 7.0, 0.0, 0.0, 0.5), (0, 3, 6.0, 2.0, 0.0, 0.0, 0.25)], SAMPLES)
    ix = gridindex.build(wp, grid.Space(0, 0, 8, 8), 2)
    got = {r["cell"]: ({c["seq"] for c in r["cand"]}, r["lb"]) for r in ix.lookup.collect()}
    for (ci, cj), (cand, bound) in CELLS.items():
        cell = sum(((ci >> b) & 1) << (2 * b) | ((cj >> b) & 1) << (2 * b + 1) for b in range(2))
        assert got[cell][0] == cand and math.isclose(got[cell][1], bound, abs_tol=1e-3), (ci, cj)


def test_coincident_samples(spark):
    rows = [(0, 0, 1.0, 1.0, 0.0, 0.0, 1.0), (0, 1, 1.0, 1.0, 0.0, 0.0, 0.5), (1, 0, 2.0, 2.0, 0.0, 0.0, 0.5), (1, 1, 2.0, 2.0, 0.0, 0.0, 0.5), (2, 0, 3.0, 3.0, 0.0, 0.0, 0.0)]
    leaves = gridindex.descend(spark.createDataFrame(rows, SAMPLES), grid.Space(0, 0, 8, 8), 3).collect()
    assert {(r["traj_id"], tuple(c["seq"] for c in r["cand"])) for r in leaves} == {(0, (0,)), (1, (0,)), (2, ())}


def test_column_and_array_rules_agree(spark):
    rng = np.random.default_rng(5)
    n = 300
    a, b = rng.uniform(0, 8, (n, 2)), rng.uniform(0, 8, (n, 2))
    wa, wb = rng.choice([0.25, 0.5, 1.0], n), rng.choice([0.25, 0.5, 1.0], n)
    low = rng.uniform(0, 7, (n, 2))
    rows = [tuple(map(float, (*a[i], wa[i], *b[i], wb[i], *low[i], *(low[i] + 1)))) for i in range(n)]
    df = spark.createDataFrame(rows, "ax double, ay double, aw double, bx double, by double, bw double, x0 double, y0 double, x1 double, y1 double")
    reg = dominance.region(*(F.col(c) for c in ("ax", "ay", "aw", "bx", "by", "bw")))
    rel = [r[0] for r in df.select(dominance.rect_relation(reg, *(F.col(c) for c in ("x0", "y0", "x1", "y1")))).collect()]
    for i in range(n):
        g = np.stack(np.meshgrid(np.linspace(low[i][0], low[i][0] + 1, 15), np.linspace(low[i][1], low[i][1] + 1, 15)), -1).reshape(-1, 2)
        wins = np.hypot(*(g - a[i]).T) / wa[i] <= np.hypot(*(g - b[i]).T) / wb[i]
        assert not (rel[i] == "inside" and not wins.all()) and not (rel[i] == "outside" and wins.any())


@pytest.fixture(scope="module")
def index(walks):
    wp, q = walks
    space = grid.space_of(wp, 500.0)
    ix = gridindex.build(wp, space, 5, grid.located(q, space, 5).select("cell"))
    return gridindex.GridIndex(space, 5, checkpointed(ix.lookup), checkpointed(ix.ordered))


def listed(df):
    return [(r["query_id"], r["rank"], r["traj_id"], round(r["dist"], 6)) for r in df.orderBy("query_id", "rank").collect()]


@pytest.fixture(scope="module")
def expected(walks):
    return listed(exact.topk(*walks, 5))


@pytest.mark.parametrize("method", ["ta", "fa"])
@pytest.mark.parametrize("first", [2, 40, 1000])
def test_grid_answers_do_not_depend_on_pages(walks, index, expected, method, first):
    assert listed(topk_grid.search(index, walks[1], 5, method, first=first).answers) == expected


def test_bulk_answers(walks, index, expected):
    assert listed(topk_grid.bulk(index, walks[1], 5)) == expected


@pytest.mark.parametrize(("leaf", "fan"), [(4, 3), (16, 10)])
def test_tree_answers_do_not_depend_on_fanout(walks, expected, leaf, fan):
    wp, q = walks
    tree = boundtree.build(wp, leaf, fan)
    assert listed(topk_tree.ta(tree, wp, q, 5)) == expected
    assert listed(topk_tree.fa(tree, wp, q, 5)) == expected
    t = tree.nodes.toPandas()
    assert (t["parent_id"].isna().sum(), t["level"].max()) == (1, tree.height)
    assert t[t["level"] == 0]["n_children"].sum() == wp.where("w > 0").count()


def test_answers_are_valid_and_checker_finds_wrong_ones(walks, index):
    wp, q = walks
    sums = distance.to_query(distance.to_places(wp, q))
    good = topk_grid.ta(index, q, 5)
    assert all(r["valid"] for r in exact.is_valid_answer(good, sums, 5).collect())
    worst = exact.ranked(sums, 5, ascending=False)
    assert not any(r["valid"] for r in exact.is_valid_answer(worst, sums, 5).collect())


def test_more_answers_than_trajectories(walks):
    wp, q = walks
    few = wp.where("traj_id <= 3")
    n = few.select("traj_id").distinct().count()
    want = listed(exact.topk(few, q, 10))
    assert len(want) == n * 6
    assert listed(api.stop_search(few, q, n, "grid_ta")) == listed(exact.topk(few, q, n))


def test_scaling_importance_divides_distances(walks):
    wp, q = walks
    a, b = listed(exact.topk(wp, q, 5)), listed(exact.topk(wp.withColumn("w", F.col("w") * 4), q, 5))
    assert [x[:3] for x in a] == [x[:3] for x in b] and all(math.isclose(x[3], 4 * y[3], rel_tol=1e-6) for x, y in zip(a, b, strict=True))


def test_bounds_hold_and_candidates_suffice(walks, index):
    wp, q = walks
    near = distance.to_places(wp, q).select("query_id", "i", F.col("traj_id").alias("id"), "d")
    both = gridindex.traj_stream(index.ordered, index.located(q)).join(near, ["query_id", "i", "id"]).toPandas()
    assert len(both) == near.count()
    np.testing.assert_allclose(both["val"], both["d"], rtol=1e-12)
    assert (both["lb"] <= both["d"] * (1 + 1e-12)).all()


def test_places_outside_the_space(walks, index, spark):
    with pytest.raises(Exception, match="outside"):
        topk_grid.ta(index, asked(spark, (1e7, 0)), 3).collect()
    far = asked(spark, (1e5, 0), (0, 0))
    assert listed(api.stop_search(walks[0], far, 3, "grid_ta")) == listed(exact.topk(walks[0], far, 3))


def test_bad_arguments(walks, spark):
    with pytest.raises(ValueError, match="k must"):
        api.stop_search(*walks, 0)
    bad = spark.createDataFrame([(0, 0, None, 1.0)], "query_id int, i int, x double, y double")
    with pytest.raises(ValueError, match="nulls"):
        api.stop_search(walks[0], bad, 3)


def test_linear_quadtree_tiles_the_space(walks):
    wp, _ = walks
    leaves = grid.linear_quadtree(wp, grid.space_of(wp), 16, 8).collect()
    assert math.isclose(sum(4.0 ** -r["level"] for r in leaves), 1.0)
    assert sum(r["n_points"] for r in leaves) == wp.count()
    assert all(r["n_points"] <= 16 or r["level"] == 8 for r in leaves)


def test_weighted_answers_have_the_longer_stays(walks):
    q = measures.mean_quality(measures.quality_both(*walks, 5)).toPandas().groupby("measure")["mean_quality"].mean()
    assert q["weighted"] > q["plain"]


def test_costs_follow_the_reported_directions(walks, index):
    wp, q = walks
    grid_ta, grid_fa = (topk_grid.search(index, q, 5, m) for m in ("ta", "fa"))
    tree = boundtree.build(wp)
    tree_ta = topk_tree.search(tree, wp, q, 5, "ta", index=index)
    depth = lambda f: {r["query_id"]: r["depth"] for r in f.costs.collect()}
    ta, fa = depth(grid_ta), depth(grid_fa)
    assert ta.keys() == fa.keys() and all(ta[q] <= fa[q] for q in ta)
    mean = lambda df, c: df.agg(F.avg(c)).first()[0]
    assert mean(measures.grid_reads(index, q, grid_ta.costs), "peak_queue") < mean(measures.tree_reads(tree, q, tree_ta.costs), "peak_queue")
    assert mean(grid_ta.costs, "depth") < mean(tree_ta.costs, "depth")


def test_exhaustive_answers_sort_no_pairs(spark, walks):
    """Samples beside places are aggregated by hash: at 36 million samples, sorting all pairs fills the disk."""
    plan = planner.executed(exact.topk(*walks, 5))
    assert "SortAggregate" not in plan and "HashAggregate" in plan
