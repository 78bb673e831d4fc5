"""Registered experiment workloads: cost sweeps, index contents, blocks and queues, growth and skew, each beside its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from wayrank import api
from wayrank import oracles as O
from wayrank.catalog import grid_index, places, prepared, query, tree, weighted
from wayrank.operators import boundtree, dominance, exact, grid, gridindex, importance, measures, resample, topk_grid, topk_tree, workload
from wayrank.session import checkpointed
from wayrank.sources import carriers

#: Samples of the logger set lie in this box (x0, y0, x1, y1): about 85 % of the trajectories do so entirely.
REGION = (-2300.0, -4700.0, 2300.0, 4700.0)


def loggers(spark: SparkSession, d: str) -> DataFrame:
    """Few long, dense trajectories: thinned, within a region, and the longest stay of each weighs 0.99."""

    def make() -> DataFrame:
        points = resample.inside_only(checkpointed(resample.thin(carriers.walk_supplier(spark, d)).drop("old_seq")), *REGION)
        return checkpointed(importance.weigh(points, importance.PerTrajectory()))

    return prepared(spark, d, "weighted/loggers", make)


def sparse(spark: SparkSession, d: str) -> DataFrame:
    """Many sparse trajectories; wide circles, in which a stay of 500 s weighs 0.99."""
    return prepared(spark, d, "weighted/sparse", lambda: checkpointed(importance.weigh(carriers.walk_user(spark, d), importance.Anchor())))


def query_sets(wp: DataFrame, ms: tuple[int, ...], count: int = 20) -> DataFrame:
    """Query sets of several sizes m together; ``query_id % 100`` is m."""
    # All sets take the same trajectories, which are read once.
    picked, q = checkpointed(workload.drawn(wp, count)), None
    for m in ms:
        one = workload.stop_queries(picked, count, m).withColumn("query_id", F.col("query_id") * 100 + m)
        q = one if q is None else q.unionByName(one)
    return checkpointed(q)


ALGORITHMS = ("grid_ta", "grid_fa", "tree_ta", "tree_fa")


def costs_of(ix: gridindex.GridIndex, t: boundtree.BoundTree, wp: DataFrame, q: DataFrame, k: int) -> dict[str, DataFrame]:
    """Costs of the four algorithms; those on the same lists read the same pages."""
    found = {"grid": topk_grid.search_all(ix, q, k), "tree": topk_tree.search_all(t, wp, q, k, index=ix)}
    return {name: found[name.split("_")[0]][name.split("_")[1]].costs for name in ALGORITHMS}


def built(wp: DataFrame, q: DataFrame, h: int) -> tuple[gridindex.GridIndex, boundtree.BoundTree]:
    """Both indexes; the lists are written once, and lookups find their entries in them."""
    space = grid.space_of(wp, 500.0)
    cells = grid.located(q, space, h).select("cell")
    lists = checkpointed(gridindex.ordered(gridindex.lookups(wp, space, h, cells)))
    return gridindex.GridIndex(space, h, lists.drop("rank"), lists), boundtree.build(wp)


def effect(wp: DataFrame, sets: tuple[tuple[int, ...], tuple[int, ...]], h: int = 5, count: int = 20) -> DataFrame:
    """Mean costs (algorithm, m, k, depth, seq_access, rand_access) of the four algorithms over (ms, ks)."""
    (ms, ks), out = sets, None
    q = query_sets(wp, ms, count)
    ix, t = built(wp, q, h)
    for k in ks:
        for name, costs in costs_of(ix, t, wp, q, k).items():
            one = costs.groupBy((F.col("query_id") % 100).cast("int").alias("m"))
            one = one.agg(*[F.round(F.avg(c), 3).alias(c) for c in ("depth", "seq_access", "rand_access")]).select(F.lit(name).alias("algorithm"), "m", F.lit(k).alias("k"), "depth", "seq_access", "rand_access")
            out = one if out is None else out.unionByName(one)
    return out


def _both(*sets: tuple[tuple[int, ...], tuple[int, ...]]) -> list[tuple[int, int]]:
    return [(m, k) for ms, ks in sets for m in ms for k in ks]


ALL_M, FEW_K, MOST = (tuple(range(1, 11)), (5,)), ((3,), (1, 10)), ((1, 3, 10), (5,))
SOME = ((1, 3, 5), (5,))


@query(O.sweep([O.WALK_USER, *O.weigh("walk_user")], _both(ALL_M)))
def effect_of_m(spark: SparkSession, d: str) -> DataFrame:
    return effect(weighted(spark, d), ALL_M)


@query(O.sweep([O.WALK_USER, *O.weigh("walk_user")], _both(FEW_K)))
def effect_of_k(spark: SparkSession, d: str) -> DataFrame:
    return effect(weighted(spark, d), FEW_K)


@query(O.sweep([O.WALK_SUPPLIER, *O.weigh("walk_supplier")], _both(SOME)))
def effect_supplier(spark: SparkSession, d: str) -> DataFrame:
    """The second small set: few long trajectories."""
    return effect(weighted(spark, d, "walk_supplier"), SOME)


LOGGERS = [
    O.WALK_SUPPLIER, *O.thinned("walk_supplier"),
    ("within", f"select * from thinned where traj_id in (select traj_id from thinned group by 1 having bool_and(x between {REGION[0]} and {REGION[2]} and y between {REGION[1]} and {REGION[3]}))"),
    *O.stay("within", 50), ("dwelt", "select *, greatest(fwd, bwd) as dwell from stay"), ("top_", "select traj_id, max(dwell) as top from dwelt group by 1"),
    ("wp", f"select d.traj_id, seq, x, y, t, dwell, case when top > 0 then 1 - exp(-{O.LN100!r}::double / top * dwell) else 0 end as w from dwelt d join top_ using (traj_id)"),
]


@query()
def effect_loggers(spark: SparkSession, d: str) -> DataFrame:
    """The large dense set: thinned, within a region, a rate for each trajectory, 128 x 128 cells.

    Its samples are compared with SQL (``loggers_weighted``); the sweep's SQL takes minutes on them.
    """
    return effect(loggers(spark, d), SOME, h=7)


@query(O.sweep([O.WALK_USER, *O.weigh("walk_user", 500, O.LN100 / 500)], _both(MOST)))
def effect_sparse(spark: SparkSession, d: str) -> DataFrame:
    """The large sparse set: one anchor for all, circles of 500 m, 128 x 128 cells."""
    return effect(sparse(spark, d), MOST, h=7)


@query(O.ctes(*LOGGERS) + "select traj_id, seq, round(x, 6) as x, round(y, 6) as y, round(w, 6) as w from wp")
def loggers_weighted(spark: SparkSession, d: str) -> DataFrame:
    return loggers(spark, d).select("traj_id", "seq", *[F.round(c, 6).alias(c) for c in ("x", "y", "w")])


# Growth

SIZES = (300, 1000)


def _grown(n: int) -> list[tuple[str, str]]:
    return [O.WALK_USER, *O.weigh("walk_user", name="origin"), O.picked("origin", n), *O.queries("origin")]


@query(" union all ".join(f"select {n} as n, * from ({O.sweep(_grown(n), [(3, 5)], made=True)})" for n in SIZES))
def scalability(spark: SparkSession, d: str) -> DataFrame:
    """All four algorithms on sets of n trajectories, each a random one of the given ones, moved by at most 200 m; 64 x 64 cells."""
    wp, out = weighted(spark, d), None
    q = checkpointed(places(spark, d).withColumn("query_id", F.col("query_id") * 100 + 3))
    for n in SIZES:
        many = checkpointed(carriers.picked(wp, n))
        ix, t = built(many, q, 6)
        for name, costs in costs_of(ix, t, many, q, 5).items():
            one = costs.groupBy(F.lit(3).alias("m")).agg(*[F.round(F.avg(c), 3).alias(c) for c in ("depth", "seq_access", "rand_access")])
            one = one.select(F.lit(n).alias("n"), F.lit(name).alias("algorithm"), "m", F.lit(5).alias("k"), "depth", "seq_access", "rand_access")
            out = one if out is None else out.unionByName(one)
    return out


@query(O.ctes(*_grown(700)) + "select traj_id, seq, round(x, 6) as x, round(y, 6) as y, round(w, 6) as w from wp")
def carrier_picked(spark: SparkSession, d: str) -> DataFrame:
    return carriers.picked(weighted(spark, d), 700).select("traj_id", "seq", *[F.round(c, 6).alias(c) for c in ("x", "y", "w")])


# What the indexes hold


def full_index(spark: SparkSession, d: str, h: int = 5) -> gridindex.GridIndex:
    """Both indexes of all cells."""

    def make() -> gridindex.GridIndex:
        wp = weighted(spark, d)
        space = grid.space_of(wp, 500.0)
        lookup = gridindex.build(wp, space, h, leaves=full_leaves(spark, d, h)).lookup
        return gridindex.GridIndex(space, h, lookup, checkpointed(gridindex.ordered(lookup, wide=True)))

    return prepared(spark, d, f"full/{h}", make)


def full_leaves(spark: SparkSession, d: str, h: int = 5) -> DataFrame:
    wp = weighted(spark, d)
    return prepared(spark, d, f"all leaves/{h}", lambda: checkpointed(gridindex.descend(wp, grid.space_of(wp, 500.0), h)))


USER_ONLY = [O.WALK_USER, *O.weigh("walk_user")]


@query(
    O.ctes(*USER_ONLY, *O.candidates(0, 5), ("up", "select level + 1 as level, code * 4 + k as code, traj_id, n_cand as above from held, range(4) g(k)"))
    + """select cast(h.level as integer) as level, count(*) as leaves, round(avg(n_cand), 4) as mean_candidates from held h left join up using (level, code, traj_id)
         where (n_cand = 1 or level = 5) and (level = 0 or above > 1) group by 1"""
)
def index_leaves(spark: SparkSession, d: str) -> DataFrame:
    """Descents' leaves per level, with candidates per leaf."""
    return full_leaves(spark, d).groupBy("level").agg(F.count(F.lit(1)).alias("leaves"), F.round(F.avg(F.size("cand")), 4).alias("mean_candidates"))


@query(
    O.ctes(*USER_ONLY, *O.candidates(5, 5))
    + "select count(*) as entries, count(distinct code) as cells, round(avg(n_cand), 6) as mean_candidates, cast(sum(20 + 24 * n_cand) as bigint) as bytes from held"
)
def index_size(spark: SparkSession, d: str) -> DataFrame:
    return measures.index_size(full_index(spark, d))


@query(
    O.ctes(*USER_ONLY, *O.boxes(5, 5), ("ent", f"select code as cell, traj_id, min({O.mindist()} / w) as lb from boxes, wp where w > 0 group by all"))
    + "select cell, cast(row_number() over (partition by cell order by lb, traj_id) as integer) as rank, round(lb, 4) as lb, traj_id from ent"
)
def ordered_lists(spark: SparkSession, d: str) -> DataFrame:
    """The ordered lists of all cells: (cell, rank, lb, traj_id)."""
    return full_index(spark, d).ordered.select("cell", "rank", F.round("lb", 4).alias("lb"), "traj_id")


@query(O.EXACT)
def full_index_topk(spark: SparkSession, d: str) -> DataFrame:
    """grid-TA over the index of all cells."""
    return topk_grid.ta(full_index(spark, d), places(spark, d), 5).select("query_id", "rank", "traj_id", F.round("dist", 4).alias("dist"))


@query(O.ctes(*USER_ONLY, *O.boxes(2, 2), ("near_", f"select code as cell, traj_id, seq, {O.mindist()} / w as near, {O.maxdist()} / w as far from boxes, wp where w > 0")) + "select cell, traj_id, count(*) as kept from (select *, min(far) over (partition by cell, traj_id) as least from near_) where near <= least * (1 + 1e-9) group by all")
def box_pruned_samples(spark: SparkSession, d: str) -> DataFrame:
    """How many samples of a trajectory the box bound leaves in each of 16 cells."""
    wp = weighted(spark, d)
    return dominance.box_kept(wp, grid.space_of(wp, 500.0), 2).groupBy("cell", "traj_id").agg(F.count(F.lit(1)).alias("kept"))


@query(
    O.ctes(*USER_ONLY, *O.boxes(2, 2), ("pair_", "select a.traj_id, a.seq, a.x as ax, a.y as ay, a.w as aw, b.x as bx, b.y as by_, b.w as bw from wp a join wp b on b.traj_id = a.traj_id and b.seq = a.seq + 1 where a.w > 0 and b.w > 0 and abs(a.w - b.w) > 0.0001"),
           ("circ", "select *, (bw * bw * ax - aw * aw * bx) / (bw * bw - aw * aw) as cx, (bw * bw * ay - aw * aw * by_) / (bw * bw - aw * aw) as cy, aw * bw * sqrt((ax - bx) * (ax - bx) + (ay - by_) * (ay - by_)) / abs(bw * bw - aw * aw) as rad from pair_"),
           ("both_", f"select c.*, code as cell, {O.mindist('cx', 'cy')} as near, {O.maxdist('cx', 'cy')} as far from circ c, boxes"))
    + """select cell, traj_id, count(*) filter (where rel = 'outside') as sample_gone, count(*) filter (where rel = 'inside') as pair_gone, count(*) as pairs from (
           select *, case when aw < bw then case when far < rad * (1 - 1e-9) then 'inside' when near > rad * (1 + 1e-9) then 'outside' else 'crossing' end
                     else case when near > rad * (1 + 1e-9) then 'inside' when far < rad * (1 - 1e-9) then 'outside' else 'crossing' end end as rel from both_) group by all"""
)
def pruned_pairs(spark: SparkSession, d: str) -> DataFrame:
    """Rectangle tests of neighbouring samples in 16 cells: pairs in which the first drops out, in which it wins, and all."""
    wp = weighted(spark, d)
    rel = dominance.neighbour_relations(wp, grid.space_of(wp, 500.0), 2).where("abs(w - ow) > 0.0001")
    gone, won = dominance.prune_cell(F.col("relation")), dominance.prune_pairs(F.col("relation"))
    return rel.groupBy("cell", "traj_id").agg(F.count(F.when(gone, 1)).alias("sample_gone"), F.count(F.when(won, 1)).alias("pair_gone"), F.count(F.lit(1)).alias("pairs"))


OUTSIDE = ("out_", "select query_id, i, x + 50000 as x, y from q")


@query(O.ctes(*O.USER, OUTSIDE, O.near(q="out_"), O.sums()) + O.topk())
def places_outside(spark: SparkSession, d: str) -> DataFrame:
    """Places 50 km away from all samples: the search makes a space that holds them."""
    far = places(spark, d).withColumn("x", F.col("x") + 50_000)
    return api.stop_search(weighted(spark, d), far, 5, "grid_ta", h=4).select("query_id", "rank", "traj_id", F.round("dist", 4).alias("dist"))


# Blocks, queues, shares


def _stopped(method: str) -> list[tuple[str, str]]:
    if method == "fa":
        return [*O.USER, O.near(), O.GRID_STREAM, *O.fa_costs(5)]
    return [*O.USER, O.near(), O.sums(), O.GRID_STREAM, O.SCORES, *O.ta_costs(5, 3)]


def _reads_sql(method: str) -> str:
    return (
        O.ctes(*_stopped(method), *O.reads(5))
        + "select query_id, cast(seq_blocks as bigint) as seq_blocks, cast(peak_queue as bigint) as peak_queue, rand_access as rand_blocks from reads join costs using (query_id)"
    )


def _reads(spark: SparkSession, d: str, method: str) -> DataFrame:
    ix, q = grid_index(spark, d), places(spark, d)
    costs = checkpointed(topk_grid.search(ix, q, 5, method).costs)
    return measures.grid_reads(ix, q, costs).join(measures.random_blocks(costs), "query_id").select("query_id", "seq_blocks", "peak_queue", "rand_blocks")


@query(_reads_sql("ta"))
def reads_grid_ta(spark: SparkSession, d: str) -> DataFrame:
    """Blocks and the largest queue over all rounds, grid-TA."""
    return _reads(spark, d, "ta")


@query(_reads_sql("fa"))
def reads_grid_fa(spark: SparkSession, d: str) -> DataFrame:
    return _reads(spark, d, "fa")


@query()
def reads_tree(spark: SparkSession, d: str) -> DataFrame:
    """The same of tree-TA and tree-FA; what a node holds depends on the packing, so there is no SQL."""
    out = None
    for method in ("ta", "fa"):
        found = topk_tree.search(tree(spark, d), weighted(spark, d), places(spark, d), 5, method, index=grid_index(spark, d))
        costs = checkpointed(found.costs)
        one = measures.tree_reads(tree(spark, d), places(spark, d), costs).join(measures.random_blocks(costs), "query_id").select(F.lit(f"tree_{method}").alias("algorithm"), "query_id", "seq_blocks", "peak_queue", "rand_blocks")
        out = one if out is None else out.unionByName(one)
    return out


@query(O.ctes(*_stopped("ta")) + "select query_id, round(seen / (select count(distinct traj_id) from wp), 6) as share from costs")
def share_touched(spark: SparkSession, d: str) -> DataFrame:
    """The share of all trajectories that grid-TA sees."""
    n = weighted(spark, d).select("traj_id").distinct().count()
    return measures.touched(topk_grid.search(grid_index(spark, d), places(spark, d), 5, "ta").costs, n).withColumn("share", F.round("share", 6))


@query()
def seconds_by_method(spark: SparkSession, d: str) -> DataFrame:
    """Wall and executor CPU seconds of one evaluation of each method, and how many times grid-TA's."""
    wp, q, ix, t = weighted(spark, d), places(spark, d), grid_index(spark, d), tree(spark, d)
    runs = {
        "exhaustive": lambda: exact.topk(wp, q, 5), "bulk": lambda: topk_grid.bulk(ix, q, 5), "grid_ta": lambda: topk_grid.ta(ix, q, 5), "grid_fa": lambda: topk_grid.fa(ix, q, 5),
        "tree_ta": lambda: topk_tree.ta(t, wp, q, 5, index=ix), "tree_fa": lambda: topk_tree.fa(t, wp, q, 5, index=ix),
    }
    got = {n: measures.timed_cpu(spark, f) for n, f in runs.items()}
    times = measures.ratios({n: s for n, (s, _) in got.items()}, "grid_ta")
    return spark.createDataFrame([(n, s, c, times[n]) for n, (s, c) in got.items()], "method string, seconds double, cpu_seconds double, times_grid_ta double")


# Skew


def _skew_sql(carrier: tuple[str, str], source: str) -> list[tuple[str, str]]:
    return [carrier, *O.weigh(source), *O.queries()]


def _cells_searched(spark: SparkSession, d: str, carrier: str, h: int = 6, capacity: int = 256) -> DataFrame:
    """grid-TA over uniform cells and over linear-quadtree leaves: index entries, and entries read until the stop."""
    wp, q = weighted(spark, d, carrier), places(spark, d, carrier)
    space = grid.space_of(wp, 500.0)
    leaves = checkpointed(grid.linear_quadtree(wp, space, capacity, h))
    # One descent of all trajectories through all cells: both indexes are counted on it, lists are made of what is searched.
    nodes = checkpointed(gridindex.descend(wp, space, h))
    even = leaves.sparkSession.range(1 << (2 * h)).select(F.lit(h).alias("level"), F.col("id").alias("code"))
    out = None
    for name, cells in (("quadtree", leaves), ("uniform", even)):
        at = checkpointed(gridindex.leaf_of(q, cells, space, h))
        lookup = checkpointed(gridindex.over_leaves(wp, space, cells, h, at, nodes))
        lists = checkpointed(gridindex.ordered(lookup))
        costs = checkpointed(topk_grid.search_lists(lists, lookup, at, 5).costs)
        # Each figure is taken where its tables are at hand: what is left for the end is rows, not one plan of all searches.
        read = checkpointed(measures.list_reads(lists, at, costs).agg(F.round(F.avg("entries"), 3).alias("entries_read")))
        size = checkpointed(gridindex.sizes_over(nodes, cells))
        one = size.crossJoin(read).crossJoin(costs.agg(F.round(F.avg("depth"), 3).alias("depth")))  # one row each
        one = checkpointed(one.select(F.lit(carrier).alias("carrier"), F.lit(name).alias("grid"), "*"))
        out = one if out is None else out.unionByName(one)
    return out


@query()
def skew_search(spark: SparkSession, d: str) -> DataFrame:
    """Skewed and even data, searched over cells of both kinds."""
    return _cells_searched(spark, d, "spot_user").unionByName(_cells_searched(spark, d, "walk_user"))


@query(
    " union all ".join(
        "select * from (" + O.ctes(carrier, *O.weigh(name), *O.quadtree("wp", 64, 8))
        + f"""select '{name}' as carrier, (select count(*) from leaves_) as leaves, (select max(n_points) from leaves_) as leaf_max, 1024 as cells,
             (select max(n) from (select count(*) as n from (select {O.cell_at(5)} from wp, space_) group by ci, cj)) as cell_max)"""
        for name, carrier in (("spot_user", O.SPOT_USER), ("walk_user", O.WALK_USER))
    )
)
def skew_index_entries(spark: SparkSession, d: str) -> DataFrame:
    """Leaves and points per cell: uniform grid against linear quadtree, on skewed and on even data."""
    out = None
    for carrier in ("spot_user", "walk_user"):
        wp = weighted(spark, d, carrier)
        space = grid.space_of(wp, 500.0)
        cells = grid.linear_quadtree(wp, space, 64, 8)
        even = wp.groupBy(grid.code_of(F.col("x"), F.col("y"), space, 5).alias("c")).count()
        one = cells.agg(F.count(F.lit(1)).alias("leaves"), F.max("n_points").alias("leaf_max")).crossJoin(even.agg(F.lit(1024).alias("cells"), F.max("count").alias("cell_max")))
        one = one.select(F.lit(carrier).alias("carrier"), "*")
        out = one if out is None else out.unionByName(one)
    return out
