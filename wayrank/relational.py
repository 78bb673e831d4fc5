"""Relational operators around the methods: filters, joins, aggregations, windows, sets, functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from wayrank import oracles as O
from wayrank.catalog import places, query, weighted
from wayrank.functions import geo
from wayrank.operators import exact
from wayrank.sources import carriers
from wayrank.sources.tables import table

WP = O.ctes(O.WALK_USER, *O.weigh("walk_user"))
P = O.ctes(O.WALK_USER)
Q = O.ctes(*O.USER)


def by():  # noqa: ANN201
    """The window of a trajectory's samples in order."""
    return Window.partitionBy("traj_id").orderBy("seq")


def _walk(spark: SparkSession, d: str) -> DataFrame:
    return carriers.walk_user(spark, d)


def _r(df: DataFrame, *cols: str, digits: int = 4) -> DataFrame:
    return df.withColumns({c: F.round(c, digits) for c in cols})


# Filters and projections


@query("select l_orderkey, l_linenumber, l_partkey, l_extendedprice from lineitem where l_extendedprice between 20000 and 30000 and l_quantity >= 25")
def range_filter(spark: SparkSession, d: str) -> DataFrame:
    """Range search: a conjunction that reaches the Parquet scan."""
    return table(spark, d, "lineitem").where(F.col("l_extendedprice").between(20000, 30000) & (F.col("l_quantity") >= 25)).select("l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice")


@query(P + "select traj_id, seq from walk_user where x between -300 and 300 and y between -300 and 300 and sqrt(x * x + y * y) < 300")
def disc_filter(spark: SparkSession, d: str) -> DataFrame:
    """Samples in a disc: its box first, then the exact distance."""
    p = _walk(spark, d).where(F.col("x").between(-300, 300) & F.col("y").between(-300, 300))
    return p.where(geo.dist(F.col("x"), F.col("y"), F.lit(0.0), F.lit(0.0)) < 300).select("traj_id", "seq")


@query(P + "select count(*) - count(case when seq % 50 = 0 then 1 end) as clean, count(case when seq % 50 = 0 then 1 end) as dropped from walk_user")
def null_nan_clean(spark: SparkSession, d: str) -> DataFrame:
    """Drops null, NaN and infinite coordinates (planted here at every fiftieth sample)."""
    bad = F.when(F.col("seq") % 150 == 0, F.lit(None).cast("double")).when(F.col("seq") % 150 == 50, F.lit(float("nan"))).otherwise(F.lit(float("inf")))
    p = _walk(spark, d).withColumn("x", F.when(F.col("seq") % 50 == 0, bad).otherwise(F.col("x")))
    ok = F.col("x").isNotNull() & ~F.isnan("x") & (F.abs("x") != float("inf"))
    return p.agg(F.count(F.when(ok, 1)).alias("clean"), F.count(F.when(~F.coalesce(ok, F.lit(False)), 1)).alias("dropped"))


@query(WP + "select traj_id, seq, case when w > 0 then 'found' else 'never' end as reach from wp")
def weight_case(spark: SparkSession, d: str) -> DataFrame:
    return weighted(spark, d).select("traj_id", "seq", F.when(F.col("w") > 0, "found").otherwise("never").alias("reach"))


@query("select event_id, event_type from events where event_type in ('click', 'purchase') or event_type like 'sig%' or regexp_matches(event_type, '^v.*w$')")
def type_filter(spark: SparkSession, d: str) -> DataFrame:
    t = F.col("event_type")
    return table(spark, d, "events").where(t.isin("click", "purchase") | t.like("sig%") | t.rlike("^v.*w$")).select("event_id", "event_type")


# Joins


@query(Q + "select query_id, q.i, traj_id, round(min(sqrt((q.x - p.x) * (q.x - p.x) + (q.y - p.y) * (q.y - p.y))), 4) as d from q, wp p group by all")
def join_places_broadcast(spark: SparkSession, d: str) -> DataFrame:
    """Every place of a small stated query set with every sample."""
    q = F.broadcast(places(spark, d).select("query_id", "i", F.col("x").alias("qx"), F.col("y").alias("qy")))
    pairs = weighted(spark, d).crossJoin(q)
    return _r(pairs.groupBy("query_id", "i", "traj_id").agg(F.min(geo.dist(F.col("qx"), F.col("qy"), F.col("x"), F.col("y"))).alias("d")), "d")


@query("select o_orderkey, o_custkey, count(*) as n, round(sum(l_extendedprice), 2) as spent from orders join lineitem on l_orderkey = o_orderkey group by all")
def join_lookup_hash(spark: SparkSession, d: str) -> DataFrame:
    """Equi-join of two large sides; the lines are summed before they move."""
    lines = table(spark, d, "lineitem").groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("n"), F.sum("l_extendedprice").alias("spent"))
    joined = table(spark, d, "orders").join(lines.hint("shuffle_hash"), F.col("o_orderkey") == F.col("l_orderkey"))
    return joined.groupBy("o_orderkey", "o_custkey").agg(F.sum("n").alias("n"), F.round(F.sum("spent"), 2).alias("spent"))


@query(P + "select a.traj_id, a.seq, min(b.seq) as leaves from walk_user a join walk_user b on a.traj_id = b.traj_id and b.seq > a.seq and (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) >= 10000 group by all")
def join_stay_self(spark: SparkSession, d: str) -> DataFrame:
    """Self join with an inequality: the first later sample a hundred metres away."""
    p = _walk(spark, d)
    b = p.select(F.col("traj_id").alias("t2"), F.col("seq").alias("s2"), F.col("x").alias("x2"), F.col("y").alias("y2"))
    far = geo.dist2(F.col("x"), F.col("y"), F.col("x2"), F.col("y2")) >= 10000
    return p.join(b, (F.col("traj_id") == F.col("t2")) & (F.col("s2") > F.col("seq")) & far).groupBy("traj_id", "seq").agg(F.min("s2").alias("leaves"))


@query("select s_suppkey, b.lo as band, s_acctbal from supplier join (select unnest(range(-1000, 10000, 500)) as lo) b on s_acctbal >= b.lo and s_acctbal < b.lo + 500")
def join_range_cell(spark: SparkSession, d: str) -> DataFrame:
    """Interval join turned into an equi-join: both sides get the number of the band."""
    bands = spark.range(-1000, 10000, 500).select(F.col("id").alias("band"), F.floor(F.col("id") / 500).alias("k"))
    return table(spark, d, "supplier").withColumn("k", F.floor(F.col("s_acctbal") / 500)).join(bands, "k").select("s_suppkey", "band", "s_acctbal")


def asof(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, value: str) -> DataFrame:
    """Each left row with the last right value at or before its time: union, sort by time, carry forward."""
    both = left.select("*", F.col(left_time).alias("_t"), F.lit(1).alias("_k")).unionByName(right.select(key, F.col(right_time).alias("_t"), F.lit(0).alias("_k"), F.struct(value).alias("_v")), allowMissingColumns=True)
    w = Window.partitionBy(key).orderBy("_t", "_k").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn("_last", F.last("_v", ignorenulls=True).over(w)).where("_k = 1").select(*left.columns, F.col(f"_last.{value}").alias(value))


@query("select a.event_id, a.user_id, b.value as seen from (select * from events where event_type = 'purchase') a asof left join (select user_id, ts, max(value) as value from events where event_type = 'view' group by all) b on a.user_id = b.user_id and a.ts >= b.ts")
def join_asof_fix(spark: SparkSession, d: str) -> DataFrame:
    """Each purchase with the value of its user's last view before it."""
    ev = table(spark, d, "events")
    views = ev.where("event_type = 'view'").groupBy("user_id", "ts").agg(F.max("value").alias("seen")).withColumnRenamed("ts", "at")
    return asof(ev.where("event_type = 'purchase'").select("event_id", "user_id", "ts"), views, "user_id", "ts", "at", "seen").select("event_id", "user_id", "seen")


@query(WP + "select distinct traj_id from walk_user semi join (select traj_id from wp where w > 0.9) s using (traj_id)")
def join_semi_inside(spark: SparkSession, d: str) -> DataFrame:
    return _walk(spark, d).join(weighted(spark, d).where("w > 0.9"), "traj_id", "left_semi").select("traj_id").distinct()


@query(WP + "select distinct traj_id from walk_user anti join (select traj_id from wp where w > 0.9) s using (traj_id)")
def join_anti_inside(spark: SparkSession, d: str) -> DataFrame:
    return _walk(spark, d).join(weighted(spark, d).where("w > 0.9"), "traj_id", "left_anti").select("traj_id").distinct()


@query("with a as (select user_id, count(*) as clicks from events where event_type = 'click' and value > 95 group by 1), b as (select user_id, count(*) as buys from events where event_type = 'purchase' and value < 5 group by 1) select coalesce(a.user_id, b.user_id) as user_id, clicks, buys from a full join b using (user_id)")
def join_outer_missing(spark: SparkSession, d: str) -> DataFrame:
    ev = table(spark, d, "events")
    a = ev.where("event_type = 'click' and value > 95").groupBy("user_id").agg(F.count(F.lit(1)).alias("clicks"))
    b = ev.where("event_type = 'purchase' and value < 5").groupBy("user_id").agg(F.count(F.lit(1)).alias("buys"))
    return a.join(b, "user_id", "full")


@query(WP + "select a.traj_id, a.seq, count(*) as stronger from wp a join wp b on a.traj_id = b.traj_id and b.w > a.w + 0.0001 group by all")
def join_theta_dominate(spark: SparkSession, d: str) -> DataFrame:
    """Theta join within trajectories: how many samples are more important."""
    a = weighted(spark, d)
    b = a.select(F.col("traj_id").alias("t2"), F.col("w").alias("w2"))
    return a.join(b, (F.col("traj_id") == F.col("t2")) & (F.col("w2") > F.col("w") + 0.0001)).groupBy("traj_id", "seq").agg(F.count(F.lit(1)).alias("stronger"))


@query("select c_custkey, o_orderkey, o_totalprice from customer, lateral (select o_orderkey, o_totalprice from orders where o_custkey = c_custkey order by o_totalprice desc, o_orderkey limit 2)")
def join_lateral_topk(spark: SparkSession, d: str) -> DataFrame:
    """A correlated subquery per row, which Spark turns into a join and a window."""
    c, o = table(spark, d, "customer"), table(spark, d, "orders")
    best = o.where(F.col("o_custkey") == F.col("c_custkey").outer()).orderBy(F.col("o_totalprice").desc(), "o_orderkey").limit(2).select("o_orderkey", "o_totalprice")
    return c.lateralJoin(best).select("c_custkey", "o_orderkey", "o_totalprice")


@query("select r_name, n_name, count(*) as customers, round(sum(c_acctbal), 2) as balance from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by all")
def join_star_dim(spark: SparkSession, d: str) -> DataFrame:
    """A fact side with dimensions of a fixed, small size."""
    nation, region = F.broadcast(table(spark, d, "nation")), F.broadcast(table(spark, d, "region"))
    c = table(spark, d, "customer").groupBy("c_nationkey").agg(F.count(F.lit(1)).alias("n"), F.sum("c_acctbal").alias("b"))
    named = c.join(nation, F.col("c_nationkey") == F.col("n_nationkey")).join(region, F.col("n_regionkey") == F.col("r_regionkey"))
    return named.groupBy("r_name", "n_name").agg(F.sum("n").alias("customers"), F.round(F.sum("b"), 2).alias("balance"))


# Aggregations

STEP = "sqrt((x - lag(x) over w) * (x - lag(x) over w) + (y - lag(y) over w) * (y - lag(y) over w))"


@query(WP + f"select traj_id, count(*) as n, round(sum(step), 3) as length, round(max(t) - min(t), 3) as duration, round(min(x), 3) as x0, round(max(y), 3) as y1, round(max(w), 6) as w_max from (select *, {STEP} as step from wp window w as (partition by traj_id order by seq)) group by 1")
def agg_traj_profile(spark: SparkSession, d: str) -> DataFrame:
    step = geo.dist(F.col("x"), F.col("y"), F.lag("x").over(by()), F.lag("y").over(by()))
    g = weighted(spark, d).withColumn("step", step).groupBy("traj_id")
    return g.agg(
        F.count(F.lit(1)).alias("n"), F.round(F.sum("step"), 3).alias("length"), F.round(F.max("t") - F.min("t"), 3).alias("duration"),
        F.round(F.min("x"), 3).alias("x0"), F.round(F.max("y"), 3).alias("y1"), F.round(F.max("w"), 6).alias("w_max"),
    )


@query(P + "select traj_id, arg_min(seq, (x * x + y * y, seq)) as nearest, round(min(sqrt(x * x + y * y)), 4) as d from walk_user group by 1")
def agg_min_match(spark: SparkSession, d: str) -> DataFrame:
    d2 = F.col("x") * F.col("x") + F.col("y") * F.col("y")
    return _walk(spark, d).groupBy("traj_id").agg(F.min_by("seq", F.struct(d2, "seq")).alias("nearest"), F.round(F.min(F.sqrt(d2)), 4).alias("d"))


@query(P + "select traj_id, count(distinct (cast(floor(x / 100) as bigint), cast(floor(y / 100) as bigint))) as cells from walk_user group by 1")
def agg_distinct_cells(spark: SparkSession, d: str) -> DataFrame:
    return _walk(spark, d).groupBy("traj_id").agg(F.countDistinct(F.struct(F.floor(F.col("x") / 100), F.floor(F.col("y") / 100))).alias("cells"))


@query()
def agg_distinct_approx(spark: SparkSession, d: str) -> DataFrame:
    return _walk(spark, d).groupBy("traj_id").agg(F.approx_count_distinct(F.struct(F.floor(F.col("x") / 100), F.floor(F.col("y") / 100)), 0.02).alias("cells"))


@query("select l_returnflag, l_linestatus, cast(grouping(l_returnflag, l_linestatus) as bigint) as level, count(*) as n, round(sum(l_quantity), 2) as qty from lineitem group by cube (l_returnflag, l_linestatus)")
def agg_cube_cost(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.grouping_id().alias("level"), F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("qty"))


@query("select r_name, n_name, count(*) as n from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by rollup (r_name, n_name)")
def agg_rollup_region(spark: SparkSession, d: str) -> DataFrame:
    nation, region = F.broadcast(table(spark, d, "nation")), F.broadcast(table(spark, d, "region"))
    c = table(spark, d, "customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey")).join(region, F.col("n_regionkey") == F.col("r_regionkey"))
    return c.rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("n"))


@query("select event_type, user_id % 4 as part, count(*) as n from events group by grouping sets ((event_type), (part), (event_type, part))")
def agg_grouping_sets(spark: SparkSession, d: str) -> DataFrame:
    ev = table(spark, d, "events").select("event_type", (F.col("user_id") % 4).alias("part"))
    et, pt = F.col("event_type"), F.col("part")
    return ev.groupingSets([[et], [pt], [et, pt]], et, pt).agg(F.count(F.lit(1)).alias("n"))


@query(WP + "select round(quantile_cont(dwell, 0.1), 4) as d10, round(quantile_cont(dwell, 0.5), 4) as d50, round(quantile_cont(dwell, 0.9), 4) as d90 from wp")
def agg_percentiles(spark: SparkSession, d: str) -> DataFrame:
    return weighted(spark, d).agg(*[F.round(F.percentile("dwell", p / 100), 4).alias(f"d{p}") for p in (10, 50, 90)])


@query()
def agg_percentiles_approx(spark: SparkSession, d: str) -> DataFrame:
    return weighted(spark, d).agg(F.percentile_approx("dwell", [0.1, 0.5, 0.9], 1000).alias("deciles"))


@query("select l_returnflag, round(sum(case when l_linestatus = 'F' then l_quantity end), 2) as F, round(sum(case when l_linestatus = 'O' then l_quantity end), 2) as O from lineitem group by 1")
def agg_pivot_quality(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.round(F.sum("l_quantity"), 2))


@query(P + "select cast(floor(x / 200) as bigint) as cx, cast(floor(y / 200) as bigint) as cy, count(*) as n from walk_user group by all")
def agg_histogram_cells(spark: SparkSession, d: str) -> DataFrame:
    return _walk(spark, d).groupBy(F.floor(F.col("x") / 200).alias("cx"), F.floor(F.col("y") / 200).alias("cy")).agg(F.count(F.lit(1)).alias("n"))


@query("select user_id, count(*) filter (where event_type = 'click') as clicks, count(*) filter (where value > 50) as big from events group by 1")
def agg_filter_clause(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events").groupBy("user_id").agg(F.count_if(F.col("event_type") == "click").alias("clicks"), F.count_if(F.col("value") > 50).alias("big"))


@query(P + "select traj_id, bool_and(abs(x) < 800) as near, bool_or(y > 500) as far from walk_user group by 1")
def agg_bool(spark: SparkSession, d: str) -> DataFrame:
    return _walk(spark, d).groupBy("traj_id").agg(F.bool_and(F.abs("x") < 800).alias("near"), F.bool_or(F.col("y") > 500).alias("far"))


@query(P + "select traj_id, string_agg(cast(seq as varchar), ',' order by x, seq) as by_x from walk_user group by 1")
def agg_collect_sorted(spark: SparkSession, d: str) -> DataFrame:
    packed = F.array_sort(F.collect_list(F.struct("x", "seq")))
    return _walk(spark, d).groupBy("traj_id").agg(F.array_join(F.transform(packed, lambda s: s["seq"].cast("string")), ",").alias("by_x"))


@query("select l_returnflag, round(corr(l_quantity, l_extendedprice), 6) as c, round(stddev_samp(l_quantity), 6) as s, round(var_pop(l_discount), 8) as v from lineitem group by 1")
def agg_stats(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("c"), F.round(F.stddev_samp("l_quantity"), 6).alias("s"), F.round(F.var_pop("l_discount"), 8).alias("v"))


# Windows


@query(P + f"select traj_id, seq, round({STEP}, 4) as step, round({STEP} / nullif(t - lag(t) over w, 0), 6) as speed, round(atan2(lead(y) over w - y, lead(x) over w - x), 6) as heading from walk_user window w as (partition by traj_id order by seq)")
def win_lag_step(spark: SparkSession, d: str) -> DataFrame:
    step = geo.dist(F.col("x"), F.col("y"), F.lag("x").over(by()), F.lag("y").over(by()))
    gap = F.col("t") - F.lag("t").over(by())
    heading = F.atan2(F.lead("y").over(by()) - F.col("y"), F.lead("x").over(by()) - F.col("x"))
    return _walk(spark, d).select("traj_id", "seq", F.round(step, 4).alias("step"), F.round(step / F.nullif(gap, F.lit(0.0)), 6).alias("speed"), F.round(heading, 6).alias("heading"))


@query(P + f"select traj_id, seq, round(coalesce(sum(step) over (partition by traj_id order by seq), 0), 3) as path from (select *, {STEP} as step from walk_user window w as (partition by traj_id order by seq))")
def win_running_path(spark: SparkSession, d: str) -> DataFrame:
    step = geo.dist(F.col("x"), F.col("y"), F.lag("x").over(by()), F.lag("y").over(by()))
    path = F.sum("step").over(by().rowsBetween(Window.unboundedPreceding, Window.currentRow))
    return _walk(spark, d).withColumn("step", step).select("traj_id", "seq", F.round(F.coalesce(path, F.lit(0.0)), 3).alias("path"))


@query(P + "select traj_id, seq, count(*) over (partition by traj_id order by cast(floor(t) as bigint) range between 600 preceding and current row) as within from walk_user")
def win_range_dwell(spark: SparkSession, d: str) -> DataFrame:
    p = _walk(spark, d).withColumn("s", F.floor("t"))
    return p.select("traj_id", "seq", F.count(F.lit(1)).over(Window.partitionBy("traj_id").orderBy("s").rangeBetween(-600, 0)).alias("within"))


@query(
    "select l_orderkey, l_linenumber, l_partkey, cast(row_number() over w as integer) as a, cast(rank() over v as integer) as b, cast(dense_rank() over v as integer) as c, round(percent_rank() over v, 6) as p, cast(ntile(4) over w as integer) as n, round(cume_dist() over v, 6) as u from lineitem window w as (partition by l_suppkey order by l_quantity, l_orderkey, l_linenumber, l_partkey, l_extendedprice), v as (partition by l_suppkey order by l_quantity)"
)
def win_rank_kinds(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("l_suppkey").orderBy("l_quantity", "l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice")
    v = Window.partitionBy("l_suppkey").orderBy("l_quantity")
    return table(spark, d, "lineitem").select(
        "l_orderkey", "l_linenumber", "l_partkey", F.row_number().over(w).alias("a"), F.rank().over(v).alias("b"), F.dense_rank().over(v).alias("c"),
        F.round(F.percent_rank().over(v), 6).alias("p"), F.ntile(4).over(w).alias("n"), F.round(F.cume_dist().over(v), 6).alias("u"),
    )


@query(P + "select traj_id, seq, round(first_value(x) over w, 4) as f, round(last_value(x) over w, 4) as l, round(nth_value(x, 3) over w, 4) as third from walk_user window w as (partition by traj_id order by seq rows between unbounded preceding and unbounded following)")
def win_first_last(spark: SparkSession, d: str) -> DataFrame:
    w = by().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return _walk(spark, d).select("traj_id", "seq", F.round(F.first("x").over(w), 4).alias("f"), F.round(F.last("x").over(w), 4).alias("l"), F.round(F.nth_value("x", 3).over(w), 4).alias("third"))


@query("with g as (select *, case when ts - lag(ts) over (partition by user_id order by ts, event_id) > interval 12 hour then 1 else 0 end as n from events), s as (select *, sum(n) over (partition by user_id order by ts, event_id) as k from g) select user_id, cast(k as bigint) as session, count(*) as n from s group by all")
def win_sessions(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    ev = table(spark, d, "events").withColumn("us", carriers.micros("ts"))
    new = F.when(F.col("us") - F.lag("us").over(w) > 12 * 3600 * 1_000_000, 1).otherwise(0)
    s = ev.withColumn("new", new).withColumn("session", F.sum("new").over(w.rowsBetween(Window.unboundedPreceding, Window.currentRow)))
    return s.groupBy("user_id", "session").agg(F.count(F.lit(1)).alias("n"))


# Sorting, limits, sets


@query("select l_orderkey, l_linenumber, l_partkey, l_extendedprice from lineitem order by l_extendedprice desc, l_orderkey, l_linenumber, l_partkey limit 20")
def topk_global(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice").orderBy(F.col("l_extendedprice").desc(), "l_orderkey", "l_linenumber", "l_partkey").limit(20)


@query("select o_custkey, o_orderkey, o_totalprice from orders qualify row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey) <= 3")
def topk_per_query(spark: SparkSession, d: str) -> DataFrame:
    """Spark keeps at most three rows per key and partition before the shuffle."""
    n = F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.col("o_totalprice").desc(), "o_orderkey"))
    return table(spark, d, "orders").withColumn("n", n).where("n <= 3").select("o_custkey", "o_orderkey", "o_totalprice")


@query("select o_orderkey, o_totalprice from orders order by o_totalprice, o_orderkey limit 10 offset 30")
def topk_offset(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy("o_totalprice", "o_orderkey").offset(30).limit(10)


@query("select l_suppkey, l_orderkey, l_linenumber, l_partkey, l_quantity from lineitem qualify rank() over (partition by l_suppkey order by l_quantity desc) <= 1")
def topk_ties(spark: SparkSession, d: str) -> DataFrame:
    r = F.rank().over(Window.partitionBy("l_suppkey").orderBy(F.col("l_quantity").desc()))
    return table(spark, d, "lineitem").withColumn("r", r).where("r <= 1").select("l_suppkey", "l_orderkey", "l_linenumber", "l_partkey", "l_quantity")


def _lists(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    wp, q = weighted(spark, d), places(spark, d)
    return tuple(exact.topk(wp, q, 5, m).select("query_id", "traj_id") for m in ("weighted", "plain"))


TWO = O.ctes(*O.USER, *O.quality(3, 5, "weighted", "wp"), *O.quality(3, 5, "plain", "wp"))
A, B = "select query_id, traj_id from weighted_top", "select query_id, traj_id from plain_top"


@query(TWO + f"{A} union {B}")
def set_union_answers(spark: SparkSession, d: str) -> DataFrame:
    a, b = _lists(spark, d)
    return a.union(b).distinct()


@query(TWO + f"{A} intersect {B}")
def set_intersect_answers(spark: SparkSession, d: str) -> DataFrame:
    a, b = _lists(spark, d)
    return a.intersect(b)


@query(TWO + f"{A} except {B}")
def set_except_answers(spark: SparkSession, d: str) -> DataFrame:
    a, b = _lists(spark, d)
    return a.subtract(b)


@query("select event_type, user_id % 5 as part from events where value > 60 except all select event_type, user_id % 5 as part from events where value > 120")
def set_except_all(spark: SparkSession, d: str) -> DataFrame:
    ev = table(spark, d, "events").select("event_type", (F.col("user_id") % 5).alias("part"), "value")
    return ev.where("value > 60").drop("value").exceptAll(ev.where("value > 120").drop("value"))


@query("select c_custkey as id, c_name as name, cast(null as double) as balance from customer union all select s_suppkey, s_name, s_acctbal from supplier")
def set_union_all_by_name(spark: SparkSession, d: str) -> DataFrame:
    s = table(spark, d, "supplier").select(F.col("s_acctbal").alias("balance"), F.col("s_name").alias("name"), F.col("s_suppkey").alias("id"))
    return table(spark, d, "customer").select(F.col("c_custkey").alias("id"), F.col("c_name").alias("name")).unionByName(s, allowMissingColumns=True)


# Scalar functions


@query("select event_id, round(sqrt(value), 6) as a, round(exp(-value / 100), 6) as b, round(ln(value + 1), 6) as c, cast(floor(value) as bigint) as f, round(greatest(value, 50), 4) as g, round(radians(value), 6) as r, ((event_id % 7) + 7) % 7 as m, xor(event_id & 255, 90) as x from events")
def fn_math(spark: SparkSession, d: str) -> DataFrame:
    v, e = F.col("value"), F.col("event_id")
    return table(spark, d, "events").select(
        "event_id", F.round(F.sqrt(v), 6).alias("a"), F.round(F.exp(-v / 100), 6).alias("b"), F.round(F.log1p(v), 6).alias("c"), F.floor(v).alias("f"), F.round(F.greatest(v, F.lit(50.0)), 4).alias("g"),
        F.round(F.radians(v), 6).alias("r"), F.pmod(e, F.lit(7)).alias("m"), e.bitwiseAND(F.lit(255)).bitwiseXOR(F.lit(90)).alias("x"),
    )


@query("select o_orderkey, cast(year(o_orderdate) as integer) as y, cast(month(o_orderdate) as integer) as m, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') as first, cast(date_diff('day', date '1995-01-01', cast(o_orderdate as date)) as integer) as days, strftime(cast(o_orderdate as date) + interval 45 day, '%Y-%m-%d') as due from orders")
def fn_date(spark: SparkSession, d: str) -> DataFrame:
    day = F.to_date("o_orderdate")
    return table(spark, d, "orders").select(
        "o_orderkey", F.year(day).alias("y"), F.month(day).alias("m"), F.trunc(day, "month").cast("string").alias("first"), F.datediff(day, F.lit("1995-01-01").cast("date")).alias("days"), F.date_add(day, 45).cast("string").alias("due")
    )


@query("select page_id, regexp_extract(url, '^([a-z]+)://', 1) as scheme, regexp_extract(url, '://([^/?#]+)', 1) as host, cast(len(string_split(url, '/')) as integer) as parts, upper(substr(url, 1, 5)) as head, cast(length(url) as integer) as n from pages")
def fn_string(spark: SparkSession, d: str) -> DataFrame:
    u = F.col("url")
    return table(spark, d, "pages").select(
        "page_id", F.regexp_extract(u, "^([a-z]+)://", 1).alias("scheme"), F.regexp_extract(u, "://([^/?#]+)", 1).alias("host"), F.size(F.split(u, "/")).alias("parts"), F.upper(F.substring(u, 1, 5)).alias("head"), F.char_length(u).alias("n")
    )


@query(P + "select traj_id, cast(len(a) as integer) as n, round(list_sum(list_transform(a, lambda v: v * 2)), 4) as twice, cast(len(list_filter(a, lambda v: v > 0)) as integer) as positive, round(a[1], 4) as head, round(list_max(a), 4) as top from (select traj_id, list(x order by seq) as a from walk_user group by 1)")
def fn_array(spark: SparkSession, d: str) -> DataFrame:
    packed = _walk(spark, d).groupBy("traj_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("seq", "x"))), lambda s: s["x"]).alias("a"))
    return packed.select(
        "traj_id", F.size("a").alias("n"), F.round(F.aggregate(F.transform("a", lambda v: v * 2), F.lit(0.0), lambda s, v: s + v), 4).alias("twice"),
        F.size(F.filter("a", lambda v: v > 0)).alias("positive"), F.round(F.element_at("a", 1), 4).alias("head"), F.round(F.array_max("a"), 4).alias("top"),
    )


@query(Q + ", n as (select query_id, traj_id, i, min(sqrt((q.x - p.x) * (q.x - p.x) + (q.y - p.y) * (q.y - p.y))) as d from q, wp p group by all) select query_id, traj_id, count(*) as near from n where d < 100 group by all")
def fn_map(spark: SparkSession, d: str) -> DataFrame:
    """A map from place to distance, filtered."""
    q = F.broadcast(places(spark, d).select("query_id", "i", F.col("x").alias("qx"), F.col("y").alias("qy")))
    near = weighted(spark, d).crossJoin(q).groupBy("query_id", "traj_id", "i").agg(F.min(geo.dist(F.col("qx"), F.col("qy"), F.col("x"), F.col("y"))).alias("d"))
    maps = near.groupBy("query_id", "traj_id").agg(F.map_filter(F.map_from_entries(F.collect_list(F.struct("i", "d"))), lambda k, v: v < 100).alias("m"))
    return maps.where(F.size("m") > 0).select("query_id", "traj_id", F.size("m").cast("bigint").alias("near"))


@query(P + "select traj_id, min(seq) as first_seq, round(arg_min(x, seq), 4) as x, round(arg_min(y, seq), 4) as y from walk_user group by 1")
def fn_struct(spark: SparkSession, d: str) -> DataFrame:
    s = _walk(spark, d).groupBy("traj_id").agg(F.min(F.struct("seq", "x", "y")).alias("s"))
    return s.select("traj_id", F.col("s.seq").alias("first_seq"), F.round("s.x", 4).alias("x"), F.round("s.y", 4).alias("y"))


@query("select event_id, cast(json_extract(props, '$.k') as bigint) as k, '{\"id\":' || event_id || ',\"kind\":\"' || event_type || '\"}' as doc from events")
def fn_json(spark: SparkSession, d: str) -> DataFrame:
    ev = table(spark, d, "events")
    return ev.select("event_id", F.from_json("props", "k bigint")["k"].alias("k"), F.to_json(F.struct(F.col("event_id").alias("id"), F.col("event_type").alias("kind"))).alias("doc"))


@query("select o_orderkey, try_cast(substr(o_orderpriority, 1, 1) as integer) as p, try_cast(o_orderpriority as integer) as bad, cast(cast(o_totalprice as decimal(18, 2)) as varchar) as price from orders")
def fn_cast(spark: SparkSession, d: str) -> DataFrame:
    o = table(spark, d, "orders")
    return o.select("o_orderkey", F.expr("try_cast(substr(o_orderpriority, 1, 1) as int)").alias("p"), F.expr("try_cast(o_orderpriority as int)").alias("bad"), F.col("o_totalprice").cast("decimal(18,2)").cast("string").alias("price"))


@query(P + "select traj_id, seq, 'POINT (' || printf('%.3f', x) || ' ' || printf('%.3f', y) || ')' as wkt from walk_user")
def fn_wkt(spark: SparkSession, d: str) -> DataFrame:
    return _walk(spark, d).select("traj_id", "seq", geo.wkt_point(F.col("x"), F.col("y")).alias("wkt"))


@query("select conv_id, count(*) as turns, string_agg(role, '>' order by turn) as roles, cast(sum(length(text)) as bigint) as chars from conversations group by 1")
def fn_sequence_turns(spark: SparkSession, d: str) -> DataFrame:
    ordered = F.transform(F.array_sort(F.collect_list(F.struct("turn", "role"))), lambda s: s["role"])
    return table(spark, d, "conversations").groupBy("conv_id").agg(F.count(F.lit(1)).alias("turns"), F.array_join(ordered, ">").alias("roles"), F.sum(F.char_length("text")).alias("chars"))


@query("select time_bucket(interval '6 hours', ts) as start, event_type, count(*) as n from events group by all")
def stream_tumbling_batch(spark: SparkSession, d: str) -> DataFrame:
    """The batch twin of the streaming tumbling window."""
    w = F.window(F.col("ts"), "6 hours")
    return table(spark, d, "events").groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")
