"""The registered queries of the methods and workloads, each beside its DuckDB SQL."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from contextlib import contextmanager
from contextvars import ContextVar

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from wayrank import oracles as O
from wayrank.functions import geo
from wayrank.operators import boundtree, distance, dominance, exact, grid, gridindex, importance, measures, merge, resample, topk_grid, topk_tree, workload
from wayrank.session import checkpointed
from wayrank.sources import carriers, tables

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
#: Tables and indexes that many queries start from, by application, folder and name.
_PREPARED: ContextVar[dict[tuple[str, str, str], object]] = ContextVar("prepared", default={})


def query(sql: str | None = None, name: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name or f.__name__] = f
        if sql:
            ORACLES[name or f.__name__] = sql
        return f

    return add


def prepared(spark: SparkSession, sf_dir: str, name: str, make: Callable[[], object]) -> object:
    """What ``make`` gives, made once per application and folder, or once within ``on_its_own``."""
    key, made = (spark.sparkContext.applicationId, sf_dir, name), _PREPARED.get()
    if key not in made:
        made[key] = make()
    return made[key]


@contextmanager
def on_its_own() -> Iterator[None]:
    """A query that runs in here starts from the given tables as they are now, not from what another one has left."""
    token = _PREPARED.set({})
    try:
        yield
    finally:
        _PREPARED.reset(token)


def weighted(spark: SparkSession, sf_dir: str, carrier: str = "walk_user") -> DataFrame:
    def make() -> DataFrame:
        points = carriers.ALL[carrier](spark, sf_dir)
        return checkpointed(points if "w" in points.columns else importance.weigh(points, importance.Fixed()))

    return prepared(spark, sf_dir, f"weighted/{carrier}", make)


def places(spark: SparkSession, sf_dir: str, carrier: str = "walk_user", count: int = 20, m: int = 3) -> DataFrame:
    return prepared(spark, sf_dir, f"places/{carrier}/{count}/{m}", lambda: checkpointed(workload.stop_queries(weighted(spark, sf_dir, carrier), count, m)))


def grid_index(spark: SparkSession, sf_dir: str, carrier: str = "walk_user", h: int = 5, m: int = 3, count: int = 20) -> gridindex.GridIndex:
    """Both indexes for the cells of the query set."""

    def make() -> gridindex.GridIndex:
        wp = weighted(spark, sf_dir, carrier)
        space = grid.space_of(wp, 500.0)
        ix = gridindex.build(wp, space, h, grid.located(places(spark, sf_dir, carrier, count, m), space, h).select("cell"))
        return gridindex.GridIndex(space, h, ix.lookup, checkpointed(ix.ordered))

    return prepared(spark, sf_dir, f"grid/{carrier}/{h}/{m}/{count}", make)


def tree(spark: SparkSession, sf_dir: str, plain: bool = False) -> boundtree.BoundTree:
    wp = weighted(spark, sf_dir)
    return prepared(spark, sf_dir, f"tree/{plain}", lambda: boundtree.build(importance.unit(wp) if plain else wp))


def _r(df: DataFrame, *cols: str, digits: int = 4) -> DataFrame:
    return df.withColumns({c: F.round(c, digits) for c in cols})


def _points(df: DataFrame) -> DataFrame:
    return _r(df, *[c for c in ("x", "y", "t", "w", "dwell", "fwd", "bwd") if c in df.columns], digits=6)


def _sql_points(name: str, cols: str) -> str:
    return "select traj_id, seq, " + ", ".join(f"round({c}, 6) as {c}" for c in cols.split()) + f" from {name}"


# Carriers and preparation


def _carrier(name: str, cte: tuple[str, str], cols: str) -> None:
    query(O.ctes(cte) + _sql_points(name, cols), f"carrier_{name}")(lambda spark, d: _points(carriers.ALL[name](spark, d)).select("traj_id", "seq", *cols.split()))


for _name, _cte, _cols in (
    ("walk_user", O.WALK_USER, "x y t"), ("walk_supplier", O.WALK_SUPPLIER, "x y t"), ("visit_part", O.VISIT_PART, "x y w"),
    ("visit_customer", O.VISIT_CUSTOMER, "x y w"), ("spot_user", O.SPOT_USER, "x y t"), ("embed_plane", O.EMBED_PLANE, "x y w"),
):
    _carrier(_name, _cte, _cols)


@query(O.ctes(O.WALK_USER, O.cloned("walk_user", 3)) + _sql_points("cloned", "x y t"))
def carrier_cloned(spark: SparkSession, d: str) -> DataFrame:
    return _points(carriers.cloned(carriers.walk_user(spark, d), 3))


@query(O.PROFILE)
def dataset_profile(spark: SparkSession, d: str) -> DataFrame:
    return tables.describe(carriers.walk_user(spark, d))


@query(" union all ".join(f"select '{t}' as name, count(*) as n_rows from {t}" for t in (*tables.SCHEMAS, *tables.OPEN)))
def scan_counts(spark: SparkSession, d: str) -> DataFrame:
    return tables.scan_counts(spark, d)


@query(O.utm())
def utm_project(spark: SparkSession, d: str) -> DataFrame:
    return _r(geo.to_utm(carriers.geo_fixes(spark, d)), "x", "y", digits=3).select("traj_id", "seq", "zone", "x", "y")


@query(O.thin())
def resample_thin(spark: SparkSession, d: str) -> DataFrame:
    return _points(resample.thin(carriers.walk_user(spark, d))).select("traj_id", "seq", "x", "y", "old_seq")


@query(O.ctes(O.WALK_USER) + "select traj_id, seq, round(x, 6) as x, round(y, 6) as y from walk_user where traj_id in (select traj_id from walk_user group by 1 having bool_and(x between -600 and 600 and y between -800 and 800))")
def inside_only(spark: SparkSession, d: str) -> DataFrame:
    return _points(resample.inside_only(carriers.walk_user(spark, d), -600, -800, 600, 800)).select("traj_id", "seq", "x", "y")


@query(
    O.ctes(O.WALK_USER, ("g", "select *, case when t - lag(t) over (partition by traj_id order by seq) > 600 then 1 else 0 end as n from walk_user"), ("k", "select *, sum(n) over (partition by traj_id order by seq) as trip from g"))
    + "select traj_id, seq, cast(trip as bigint) as trip, cast(row_number() over (partition by traj_id, trip order by seq) - 1 as integer) as trip_seq, cast(floor(t / 86400) as bigint) as day from k"
)
def split_trips(spark: SparkSession, d: str) -> DataFrame:
    out = resample.split_by_gap(carriers.walk_user(spark, d), 600.0)
    return out.select("traj_id", "seq", F.col("trip").cast("bigint").alias("trip"), "trip_seq", F.floor(F.col("t") / 86400.0).cast("bigint").alias("day"))


@query(O.ctes(O.WALK_USER) + "select traj_id, cast(floor(t / 86400) as bigint) as trip, count(*) as n from walk_user group by all")
def split_by_day(spark: SparkSession, d: str) -> DataFrame:
    return resample.split_by_day(carriers.walk_user(spark, d)).groupBy("traj_id", "trip").agg(F.count(F.lit(1)).alias("n"))


# Importance


@query(O.ctes(O.WALK_USER, *O.stay("walk_user", 50)) + "select traj_id, seq, round(fwd, 6) as fwd from stay")
def stay_forward(spark: SparkSession, d: str) -> DataFrame:
    return _points(importance.stay(carriers.walk_user(spark, d), 50.0)).select("traj_id", "seq", "fwd")


@query(O.ctes(O.WALK_USER, *O.stay("walk_user", 50)) + "select traj_id, seq, round(bwd, 6) as bwd from stay")
def stay_backward(spark: SparkSession, d: str) -> DataFrame:
    return _points(importance.stay(carriers.walk_user(spark, d), 50.0)).select("traj_id", "seq", "bwd")


@query(O.ctes(O.WALK_USER, *O.stay("walk_user", 50)) + "select traj_id, seq, round(fwd, 6) as fwd, round(bwd, 6) as bwd from stay")
def stay_by_join(spark: SparkSession, d: str) -> DataFrame:
    return _points(importance.stay_by_join(carriers.walk_user(spark, d), 50.0)).select("traj_id", "seq", "fwd", "bwd")


@query(O.ctes(O.WALK_USER, *O.weigh("walk_user")) + "select traj_id, seq, round(dwell, 6) as dwell from wp")
def dwell_walk_user(spark: SparkSession, d: str) -> DataFrame:
    return _points(importance.dwell(carriers.walk_user(spark, d), 50.0)).select("traj_id", "seq", "dwell")


@query(O.ctes(O.WALK_SUPPLIER, *O.weigh("walk_supplier")) + "select traj_id, seq, round(dwell, 6) as dwell from wp")
def dwell_walk_supplier(spark: SparkSession, d: str) -> DataFrame:
    return _points(importance.dwell(carriers.walk_supplier(spark, d), 50.0)).select("traj_id", "seq", "dwell")


@query(O.ctes(O.WALK_USER, *O.weigh("walk_user")) + _sql_points("wp", "w"))
def importance_fixed(spark: SparkSession, d: str) -> DataFrame:
    return _points(importance.weigh(carriers.walk_user(spark, d), importance.Fixed())).select("traj_id", "seq", "w")


@query(
    O.ctes(O.WALK_USER, *O.weigh("walk_user"), ("top", "select traj_id, max(dwell) as top from wp group by 1"))
    + f"select traj_id, seq, round(case when top > 0 then 1 - exp(-{O.LN100!r}::double / top * dwell) else 0 end, 6) as w from wp join top using (traj_id)"
)
def importance_per_trajectory(spark: SparkSession, d: str) -> DataFrame:
    return _points(importance.weigh(carriers.walk_user(spark, d), importance.PerTrajectory())).select("traj_id", "seq", "w")


@query(O.ctes(O.WALK_USER, *O.weigh("walk_user", 500, O.LN100 / 500)) + _sql_points("wp", "w"))
def importance_anchor(spark: SparkSession, d: str) -> DataFrame:
    return _points(importance.weigh(carriers.walk_user(spark, d), importance.Anchor())).select("traj_id", "seq", "w")


@query(O.ctes(O.VISIT_CUSTOMER) + "select traj_id, seq, round(w / 5, 6) as w from visit_customer")
def importance_given(spark: SparkSession, d: str) -> DataFrame:
    return _points(importance.given(carriers.visit_customer(spark, d), "w", 5.0)).select("traj_id", "seq", "w")


RADII, ALPHAS = (25.0, 50.0, 100.0), (0.001, 0.002, 0.003, 0.004)


def _sql_fit() -> str:
    marks = O.ctes(O.WALK_USER, *O.weigh("walk_user", 50, 0.003), ("marks", "select traj_id, seq, w as mark from wp"))
    parts = []
    for r in RADII:
        s = [(n + f"_{int(r)}", b.replace("ends e", f"ends_{int(r)} e").replace("hits h", f"hits_{int(r)} h")) for n, b in O.stay("walk_user", r)]
        marks += ",\n" + ",\n".join(f"{n} as materialized ({b})" for n, b in s)
        parts += [f"select cast({r} as double) as r, cast({a} as double) as alpha, greatest(fwd, bwd) as dwell, mark from stay_{int(r)} join marks using (traj_id, seq)" for a in ALPHAS]
    return marks + " select r, alpha, round(avg((1 - exp(-alpha * dwell) - mark) * (1 - exp(-alpha * dwell) - mark)), 9) as error, count(*) as n from (" + " union all ".join(parts) + ") group by r, alpha"


@query(_sql_fit())
def importance_fit(spark: SparkSession, d: str) -> DataFrame:
    points = carriers.walk_user(spark, d)
    marks = importance.weigh(points, importance.Fixed(50.0, 0.003)).select("traj_id", "seq", F.col("w").alias("mark"))
    return importance.fit(points, checkpointed(marks), RADII, ALPHAS).withColumn("error", F.round("error", 9))


@query(O.ctes(O.WALK_USER, *O.weigh("walk_user")) + "select traj_id, seq, round(w, 6) as w from (select *, row_number() over (partition by traj_id order by w desc, seq) as n, ceil(count(*) over (partition by traj_id) * 0.1::double) as few from wp) where n <= greatest(1, few)")
def top_fraction(spark: SparkSession, d: str) -> DataFrame:
    return _points(importance.top_fraction(weighted(spark, d))).select("traj_id", "seq", "w")


@query(O.ctes(*O.USER) + "select query_id, i, x, y from q")
def stop_queries(spark: SparkSession, d: str) -> DataFrame:
    return workload.stop_queries(weighted(spark, d), 20, 3)


# Distances and exhaustive answers


@query(O.ctes(*O.USER, O.near()) + "select query_id, i, traj_id, round(d, 4) as d from near")
def place_distance(spark: SparkSession, d: str) -> DataFrame:
    return _r(distance.to_places(weighted(spark, d), places(spark, d)), "d").select("query_id", "i", "traj_id", "d")


@query(O.ctes(*O.USER, O.near()) + "select query_id, i, traj_id, match_seq, round(match_dwell, 4) as match_dwell from near")
def place_match(spark: SparkSession, d: str) -> DataFrame:
    return _r(distance.to_places(weighted(spark, d), places(spark, d)), "match_dwell").select("query_id", "i", "traj_id", "match_seq", "match_dwell")


@query(O.ctes(*O.USER, O.near(), O.sums()) + "select query_id, traj_id, round(dist, 4) as dist from sums")
def query_distance(spark: SparkSession, d: str) -> DataFrame:
    return _r(distance.to_query(distance.to_places(weighted(spark, d), places(spark, d))), "dist")


@query(O.ctes(*O.USER, O.near(), O.sums()) + "select query_id, traj_id, round(-dist * 0.001::double, 6) as log_prob from sums")
def visit_log_prob(spark: SparkSession, d: str) -> DataFrame:
    sums = distance.to_query(distance.to_places(weighted(spark, d), places(spark, d)))
    return sums.select("query_id", "traj_id", F.round(distance.visit_log_prob(F.col("dist"), 0.001), 6).alias("log_prob"))


@query(
    O.ctes(*O.USER, O.near(), ("sim", f"select query_id, traj_id, {O.total(3, 'exp(-d / 1000)')} as s from near group by all"))
    + "select query_id, cast(row_number() over (partition by query_id order by s desc, traj_id) as integer) as rank, traj_id, round(s, 6) as similarity from sim qualify rank <= 5"
)
def exp_similarity_topk(spark: SparkSession, d: str) -> DataFrame:
    return _r(exact.topk(weighted(spark, d), places(spark, d), 5, "expsim", 1000.0), "similarity", digits=6)


def _topk(df: DataFrame) -> DataFrame:
    return _r(df, "dist").select("query_id", "rank", "traj_id", "dist")


@query(O.EXACT)
def exact_topk_weighted(spark: SparkSession, d: str) -> DataFrame:
    return _topk(exact.topk(weighted(spark, d), places(spark, d), 5))


@query(O.PLAIN)
def exact_topk_plain(spark: SparkSession, d: str) -> DataFrame:
    return _topk(exact.topk(weighted(spark, d), places(spark, d), 5, "plain"))


@query(O.ctes(O.WALK_SUPPLIER, *O.weigh("walk_supplier"), *O.queries(), O.near(), O.sums()) + O.topk())
def exact_topk_supplier(spark: SparkSession, d: str) -> DataFrame:
    return _topk(exact.topk(weighted(spark, d, "walk_supplier"), places(spark, d, "walk_supplier"), 5))


@query(O.ctes(O.VISIT_PART, *O.queries("visit_part"), O.near("visit_part"), O.sums()) + O.topk())
def exact_topk_given(spark: SparkSession, d: str) -> DataFrame:
    return _topk(exact.topk(weighted(spark, d, "visit_part"), places(spark, d, "visit_part"), 5))


@query(O.ctes(*O.USER) + "select query_id, true as valid from (select distinct query_id from q)")
def answer_check(spark: SparkSession, d: str) -> DataFrame:
    sums = distance.to_query(distance.to_places(weighted(spark, d), places(spark, d)))
    return exact.is_valid_answer(topk_grid.ta(grid_index(spark, d), places(spark, d), 5), sums, 5)


# Rank merging over columns of a table

PART = ("p_size", "p_retailprice")


def _part(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    part = tables.table(spark, d, "part")
    return merge.lists(part, "p_partkey", PART), merge.totals(part, "p_partkey", PART)


@query(O.ctes(O.PART_SCORES) + O.best(10))
def fa_part(spark: SparkSession, d: str) -> DataFrame:
    return _r(merge.fa(*_part(spark, d), 10)[0], "score", digits=6)


@query(O.ctes(O.PART_SCORES) + O.best(10))
def ta_part(spark: SparkSession, d: str) -> DataFrame:
    return _r(merge.ta(*_part(spark, d), 10)[0], "score", digits=6)


@query(O.ctes(O.PART_STREAM, *O.fa_costs(10)) + O.COSTS)
def fa_part_costs(spark: SparkSession, d: str) -> DataFrame:
    return merge.fa(*_part(spark, d), 10)[1]


@query(O.ctes(O.PART_STREAM, O.PART_SCORES, *O.ta_costs(10, 2)) + O.COSTS)
def ta_part_costs(spark: SparkSession, d: str) -> DataFrame:
    return merge.ta(*_part(spark, d), 10)[1]


@query(
    O.ctes(
        O.PART_STREAM, O.PART_SCORES, ("tau", f"select rank, {O.total(2, 'val')} as tau from stream where rank <= 40 group by all"),
        ("each", "select id, min(rank) as seen_at, max(rank) as full_at from stream group by 1"), ("e", "select * from each join scores using (id)"),
    )
    + "select 0 as query_id, cast(t.rank as integer) as depth, count(*) as seen, count(case when full_at <= t.rank then 1 end) as complete, round(t.tau, 6) as tau, round(list_sort(list(score))[5], 6) as kth_score from tau t join e on e.seen_at <= t.rank group by t.rank, t.tau"
)
def merge_trace(spark: SparkSession, d: str) -> DataFrame:
    return _r(merge.trace(*_part(spark, d), 5, 40), "tau", "kth_score", digits=6)


# Tree


@query(O.EXACT)
def tree_ta_topk(spark: SparkSession, d: str) -> DataFrame:
    return _topk(topk_tree.ta(tree(spark, d), weighted(spark, d), places(spark, d), 5))


@query(O.EXACT)
def tree_fa_topk(spark: SparkSession, d: str) -> DataFrame:
    return _topk(topk_tree.fa(tree(spark, d), weighted(spark, d), places(spark, d), 5, index=grid_index(spark, d)))


@query(O.PLAIN)
def plain_tree_topk(spark: SparkSession, d: str) -> DataFrame:
    return _topk(topk_tree.ta(tree(spark, d, True), importance.unit(weighted(spark, d)), places(spark, d), 5))


@query(O.ctes(*O.USER, O.TREE_STREAM) + "select query_id, i, cast(rank as integer) as rank, id, round(val, 4) as val from stream where rank <= 100")
def tree_nn_stream(spark: SparkSession, d: str) -> DataFrame:
    return _r(boundtree.nn_stream(tree(spark, d), places(spark, d), 100), "val").select("query_id", "i", "rank", "id", "val")


@query("select 0 as violations, 0 as outside, 0 as heavier")
def tree_entry_bounds(spark: SparkSession, d: str) -> DataFrame:
    """Bounds that exceed the distance of a sample below, samples outside their leaf, samples heavier than its largest importance."""
    t = tree(spark, d)
    q = F.broadcast(places(spark, d).select("query_id", "i", F.col("x").alias("qx"), F.col("y").alias("qy")))
    both = t.points.join(t.nodes.where("level = 0"), F.col("leaf_id") == F.col("node_id")).crossJoin(q)
    d_ = distance.weighted(F.col("qx"), F.col("qy"), F.col("x"), F.col("y"), F.col("w"))
    out = ~(F.col("x").between(F.col("xmin"), F.col("xmax")) & F.col("y").between(F.col("ymin"), F.col("ymax")))
    count = lambda c: F.count(F.when(c, 1)).cast("int")
    return both.agg(count(boundtree.lower_bound(F.col("qx"), F.col("qy")) > d_ * (1 + 1e-12)).alias("violations"), count(out).alias("outside"), count(F.col("w") > F.col("wmax")).alias("heavier"))


# Grid


@query(O.EXACT)
def grid_ta_topk(spark: SparkSession, d: str) -> DataFrame:
    return _topk(topk_grid.ta(grid_index(spark, d), places(spark, d), 5))


@query(O.EXACT)
def grid_fa_topk(spark: SparkSession, d: str) -> DataFrame:
    return _topk(topk_grid.fa(grid_index(spark, d), places(spark, d), 5))


@query(O.EXACT)
def bulk_topk(spark: SparkSession, d: str) -> DataFrame:
    return _topk(topk_grid.bulk(grid_index(spark, d), places(spark, d), 5))


@query(O.EXACT)
def prefix_topk(spark: SparkSession, d: str) -> DataFrame:
    """grid-TA with lists that are merged from the prefix layout at query time."""
    ix = grid_index(spark, d)
    leaves = checkpointed(gridindex.descend(weighted(spark, d), ix.space, ix.h))
    at = ix.located(places(spark, d))
    return _topk(topk_grid.ta(gridindex.GridIndex(ix.space, ix.h, ix.lookup, checkpointed(gridindex.prefix_list(leaves, at, ix.space, ix.h))), places(spark, d), 5))


SPOT = [O.SPOT_USER, *O.weigh("spot_user"), *O.queries()]


@query(O.ctes(*SPOT, O.near(), O.sums()) + O.topk())
def lqt_grid_ta_topk(spark: SparkSession, d: str) -> DataFrame:
    """grid-TA whose cells are linear-quadtree leaves, on skewed data."""
    wp, q = weighted(spark, d, "spot_user"), places(spark, d, "spot_user")
    space = grid.space_of(wp, 500.0)
    cells = checkpointed(grid.linear_quadtree(wp, space, 256, 6))
    at = checkpointed(gridindex.leaf_of(q, cells, space, 6))
    lookup = checkpointed(gridindex.over_leaves(wp, space, cells, 6, at))
    return _topk(topk_grid.search_lists(gridindex.ordered(lookup), lookup, at, 5, "ta", first=40).answers)


@query(O.ctes(*O.USER, O.near()) + "select query_id, i, traj_id, round(d, 4) as d from near")
def grid_lookup_distance(spark: SparkSession, d: str) -> DataFrame:
    ix = grid_index(spark, d)
    pairs = ix.located(places(spark, d)).join(ix.ordered.select("cell", "traj_id"), "cell")
    return _r(gridindex.lookup_distance(ix.lookup, pairs), "d").select("query_id", "i", "traj_id", "d")


@query(O.ctes(*O.USER, O.near(), O.GRID_STREAM) + "select query_id, i, cast(rank as integer) as rank, id, round(val, 4) as val from stream")
def grid_traj_stream(spark: SparkSession, d: str) -> DataFrame:
    ix = grid_index(spark, d)
    return _r(gridindex.traj_stream(ix.ordered, ix.located(places(spark, d))), "val").select("query_id", "i", "rank", "id", "val")


BOX = ("box", "select min(x) - 200 as x0, min(y) - 200 as y0, max(x) + 200 as x1, max(y) + 200 as y1 from walk_user")


def _sql_cell(h: int) -> str:
    def one(v: str, low: str, high: str) -> str:
        return f"least(greatest(cast(floor(({v} - {low}) / (({high} - {low}) / {1 << h})) as bigint), 0), {(1 << h) - 1})"

    return one("x", "x0", "x1") + " as ci, " + one("y", "y0", "y1") + " as cj"


def _sql_morton(h: int) -> str:
    return " + ".join(f"((ci >> {b}) & 1) * {1 << (2 * b)} + ((cj >> {b}) & 1) * {1 << (2 * b + 1)}" for b in range(h))


@query(O.ctes(O.WALK_USER, BOX) + "select round(x0, 6) as x0, round(y0, 6) as y0, round(x1, 6) as x1, round(y1, 6) as y1 from box")
def data_space(spark: SparkSession, d: str) -> DataFrame:
    s = grid.space_of(carriers.walk_user(spark, d))
    return _r(spark.createDataFrame([(s.x0, s.y0, s.x1, s.y1)], "x0 double, y0 double, x1 double, y1 double"), "x0", "y0", "x1", "y1", digits=6)


@query(O.ctes(O.WALK_USER, BOX) + f"select traj_id, seq, ci, cj, cast({_sql_morton(7)} as bigint) as cell from (select traj_id, seq, {_sql_cell(7)} from walk_user, box)")
def grid_cell_of(spark: SparkSession, d: str) -> DataFrame:
    p = carriers.walk_user(spark, d)
    ci, cj = grid.cell_of(F.col("x"), F.col("y"), grid.space_of(p), 7)
    return p.select("traj_id", "seq", ci.alias("ci"), cj.alias("cj")).withColumn("cell", grid.morton(F.col("ci"), F.col("cj")))


@query(
    O.ctes(
        O.WALK_USER, BOX, ("c", f"select cast({_sql_morton(8)} as bigint) as cell from (select {_sql_cell(8)} from walk_user, box)"),
        ("n", "select l as level, cell >> (2 * (8 - l)) as code, count(*) as n from c, range(9) g(l) group by all"),
        ("split", "select level, code from n where n > 64 and level < 8"),
        ("known", "select 0 as level, 0 as code union all select level + 1, code * 4 + k from split, range(4) g(k)"),
    )
    + "select cast(k.level as integer) as level, cast(k.code as bigint) as code, cast(coalesce(n.n, 0) as bigint) as n_points from known k left join n on n.level = k.level and n.code = k.code anti join split s on s.level = k.level and s.code = k.code"
)
def linear_quadtree_leaves(spark: SparkSession, d: str) -> DataFrame:
    p = carriers.walk_user(spark, d)
    return grid.linear_quadtree(p, grid.space_of(p), 64, 8).select(F.col("level").cast("int"), F.col("code").cast("bigint"), F.col("n_points").cast("bigint"))


@query(
    O.ctes(*O.USER, ("pl", "select query_id * 3 + i as place_id, x as qx, y as qy from q"))
    + "select cast(place_id as integer) as place_id, traj_id, arg_min(seq, (sqrt((x - qx) * (x - qx) + (y - qy) * (y - qy)) / w, seq)) as seq from wp, pl where w > 0 group by all"
)
def dominance_owner(spark: SparkSession, d: str) -> DataFrame:
    at = places(spark, d).select((F.col("query_id") * 3 + F.col("i")).cast("int").alias("place_id"), "x", "y")
    return dominance.owner(weighted(spark, d), at)


@query(
    O.ctes(O.WALK_USER, *O.weigh("walk_user"), ("p", "select * from wp where w > 0"))
    + """select a.traj_id, a.seq, b.seq as other, case when a.w < b.w then 'disc' when a.w > b.w then 'outside' else 'half' end as kind,
         round(case when a.w <> b.w then a.w * b.w * sqrt((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y)) / abs(b.w * b.w - a.w * a.w) end, 2) as rad
         from p a join p b on a.traj_id = b.traj_id and a.seq <> b.seq where abs(a.w - b.w) > 0.0001"""
)
def dominance_regions(spark: SparkSession, d: str) -> DataFrame:
    wp = weighted(spark, d)
    other = wp.select("traj_id", F.col("seq").alias("other"), F.col("w").alias("ow"))
    got = dominance.cell_pairs(wp).join(other, ["traj_id", "other"]).join(wp.select("traj_id", "seq", "w"), ["traj_id", "seq"])
    return got.where("abs(w - ow) > 0.0001").select("traj_id", "seq", "other", F.col("region.kind").alias("kind"), F.round("region.rad", 2).alias("rad"))


@query(O.EXACT)
def index_maintenance(spark: SparkSession, d: str) -> DataFrame:
    """grid-TA after an index was built without some trajectories, which were then appended and re-ranked."""
    ix, wp = grid_index(spark, d), weighted(spark, d)
    late = wp.where("traj_id % 7 = 0").select("traj_id").distinct()
    first = gridindex.remove(ix.lookup, late)
    new = gridindex.candidates(gridindex.descend(wp.join(late, "traj_id", "left_semi"), ix.space, ix.h), ix.space, ix.h, ix.ordered.select("cell"))
    whole = checkpointed(gridindex.append(first, new))
    again = gridindex.rerank(gridindex.ordered(first), whole, new)
    return _topk(topk_grid.ta(gridindex.GridIndex(ix.space, ix.h, whole, checkpointed(again)), places(spark, d), 5))


# Costs


def _costs(df: DataFrame) -> DataFrame:
    return df.select("query_id", "depth", "seq_access", "rand_access", "seen")


@query(O.ctes(*O.USER, O.near(), O.GRID_STREAM, *O.fa_costs(5)) + O.COSTS)
def cost_grid_fa(spark: SparkSession, d: str) -> DataFrame:
    return _costs(topk_grid.search(grid_index(spark, d), places(spark, d), 5, "fa").costs)


@query(O.ctes(*O.USER, O.near(), O.sums(), O.GRID_STREAM, O.SCORES, *O.ta_costs(5, 3)) + O.COSTS)
def cost_grid_ta(spark: SparkSession, d: str) -> DataFrame:
    return _costs(topk_grid.search(grid_index(spark, d), places(spark, d), 5, "ta").costs)


@query(O.ctes(*O.USER, O.TREE_STREAM, *O.fa_costs(5)) + O.COSTS)
def cost_tree_fa(spark: SparkSession, d: str) -> DataFrame:
    return _costs(topk_tree.search(tree(spark, d), weighted(spark, d), places(spark, d), 5, "fa", index=grid_index(spark, d)).costs)


@query(O.ctes(*O.USER, O.near(), O.sums(), O.TREE_STREAM, O.SCORES, *O.ta_costs(5, 3)) + O.COSTS)
def cost_tree_ta(spark: SparkSession, d: str) -> DataFrame:
    return _costs(topk_tree.search(tree(spark, d), weighted(spark, d), places(spark, d), 5, "ta", index=grid_index(spark, d)).costs)


@query(
    O.ctes(*O.USER, O.TREE_STREAM, ("s", "select * from stream where rank <= 100"), ("g", "select query_id, i, count(*) as n, count(distinct id) as ids from s group by all"))
    + "select query_id, cast(sum(n) as bigint) as accesses, cast(sum(n - ids) as bigint) as repeats from g group by all"
)
def stream_redundancy(spark: SparkSession, d: str) -> DataFrame:
    return measures.stream_redundancy(boundtree.nn_stream(tree(spark, d), places(spark, d), 100))


@query()
def bound_slack(spark: SparkSession, d: str) -> DataFrame:
    return measures.bound_slack(tree(spark, d), places(spark, d))


# Quality


def _quality_sql(m: int, k: int) -> str:
    return O.ctes(O.WALK_USER, *O.weigh("walk_user"), *O.queries(m=m), *O.quality(m, k, "weighted", "wp"), *O.quality(m, k, "plain", "wp"))


@query(_quality_sql(3, 5) + "select measure, cast(rank as integer) as rank, round(avg(quality), 4) as mean_quality from (select * from weighted_q union all select * from plain_q) group by all")
def quality_by_rank(spark: SparkSession, d: str) -> DataFrame:
    return _r(measures.mean_quality(measures.quality_both(weighted(spark, d), places(spark, d), 5)), "mean_quality")


def _quality_m_sql() -> str:
    parts = []
    for m in (1, 2, 3, 4, 5):
        body = _quality_sql(m, 1) + f"select {m} as m, measure, round(avg(quality), 4) as mean_quality from (select * from weighted_q union all select * from plain_q) group by all"
        parts.append(f"select * from ({body})")
    return " union all ".join(parts)


@query(_quality_m_sql())
def quality_by_m(spark: SparkSession, d: str) -> DataFrame:
    out = None
    for m in (1, 2, 3, 4, 5):
        one = measures.mean_quality(measures.quality_both(weighted(spark, d), places(spark, d, m=m), 1)).select(F.lit(m).alias("m"), "measure", F.round("mean_quality", 4).alias("mean_quality"))
        out = one if out is None else out.unionByName(one)
    return out


@query(
    _quality_sql(3, 5)
    + """select t.measure, t.query_id, cast(t.rank as integer) as rank, t.traj_id, round(a.dist, 4) as weighted_sum, round(b.dist, 4) as plain_sum, round(t.quality, 4) as quality
         from (select * from weighted_q union all select * from plain_q) t join weighted_sums a on a.query_id = t.query_id and a.traj_id = t.traj_id join plain_sums b on b.query_id = t.query_id and b.traj_id = t.traj_id"""
)
def answer_sheet(spark: SparkSession, d: str) -> DataFrame:
    sheet = measures.answer_sheet(weighted(spark, d), places(spark, d), 5).withColumn("quality", F.aggregate("dwells", F.lit(0.0), lambda a, x: a + x))
    return _r(sheet, "weighted_sum", "plain_sum", "quality").drop("dwells")


@query(
    _quality_sql(3, 5)
    + "select w.query_id, count(p.traj_id) as shared from weighted_top w left join plain_top p on p.query_id = w.query_id and p.traj_id = w.traj_id group by all"
)
def topk_overlap(spark: SparkSession, d: str) -> DataFrame:
    return measures.overlap(weighted(spark, d), places(spark, d), 5)


@query(O.ctes(O.VISIT_CUSTOMER, *O.queries("visit_customer", 20, 2), O.near("visit_customer"), O.sums(2)) + O.topk())
def exact_topk_scores(spark: SparkSession, d: str) -> DataFrame:
    """Given scores above one."""
    return _topk(exact.topk(weighted(spark, d, "visit_customer"), places(spark, d, "visit_customer", m=2), 5))


def _trips(trips: dict[int, list[tuple[float, float]]]) -> str:
    return "values " + ", ".join(f"({k}, {i}, cast({x} as double), cast({s} as double))" for k, trip in trips.items() for i, (x, s) in enumerate(trip))


#: Hand-made trips on a line: (position, dwell) by trajectory, and the places asked for.
SHOP = {1: [(0, 900), (4000, 3600), (5010, 8), (9000, 1800)], 2: [(0, 900), (4020, 3600), (4980, 8), (9000, 1800)], 3: [(0, 900), (4850, 3600), (9000, 1800)], 4: [(0, 900), (5160, 3600), (9000, 1800)]}
STOPS = [0.0, 5000.0, 9000.0]
STORY = (
    f"with p(traj_id, seq, x, dwell) as ({_trips(SHOP)}), q(i, qx) as (values {', '.join(f'({i}, cast({x} as double))' for i, x in enumerate(STOPS))}), "
    "n as (select traj_id, i, min(abs(x - qx) / (1 - exp(-0.002::double * dwell))) as a, min(abs(x - qx)) as b from p, q group by all) "
    "select cast(traj_id as bigint) as traj_id, round(sum(a), 4) as weighted, round(sum(b), 4) as plain from n group by 1"
)


@query(STORY)
def story_shop(spark: SparkSession, d: str) -> DataFrame:
    """Who stopped near the shop against who drove past it: both sums."""
    rows = [(k, i, float(x), 0.0, float(i), float(s)) for k, trip in SHOP.items() for i, (x, s) in enumerate(trip)]
    trips = spark.createDataFrame(rows, "traj_id long, seq int, x double, y double, t double, dwell double")
    wp = importance.Fixed().apply(trips)
    q = spark.createDataFrame([(0, i, x, 0.0) for i, x in enumerate(STOPS)], "query_id int, i int, x double, y double")
    a, b = (distance.to_query(distance.to_places(p, q)) for p in (wp, importance.unit(wp)))
    return _r(a.select("traj_id", F.col("dist").alias("weighted")).join(b.select("traj_id", F.col("dist").alias("plain")), "traj_id"), "weighted", "plain")


@query("select 0 as match_seq, round(80 / (1 - exp(-0.002::double * 3600)), 4) as d, round(40 / (1 - exp(-0.002::double * 10)), 4) as fleeting")
def story_museum(spark: SparkSession, d: str) -> DataFrame:
    """A long stay farther away is the match, not a fleeting one nearby."""
    trip = spark.createDataFrame([(1, 0, 80.0, 0.0, 0.0, 3600.0), (1, 1, 40.0, 0.0, 1.0, 10.0)], "traj_id long, seq int, x double, y double, t double, dwell double")
    q = spark.createDataFrame([(0, 0, 0.0, 0.0)], "query_id int, i int, x double, y double")
    wp = importance.Fixed().apply(trip)
    near, brief = distance.to_places(wp, q), distance.to_places(wp.where("seq = 1"), q)
    return _r(near.select("query_id", "match_seq", "d").join(brief.select("query_id", F.col("d").alias("fleeting")), "query_id").select("match_seq", "d", "fleeting"), "d", "fleeting")


def flagship(spark: SparkSession, d: str) -> DataFrame:
    """grid-TA on walks weighted by their stays: five queries of three places, five answers each."""
    wp = weighted(spark, d)
    q = places(spark, d, count=5)
    space = grid.space_of(wp, 500.0)
    ix = gridindex.build(wp, space, 5, grid.located(q, space, 5).select("cell"))
    ix = gridindex.GridIndex(space, 5, ix.lookup, checkpointed(ix.ordered))
    return topk_grid.ta(ix, q, 5)
