"""Registered queries of streams, text sources, sinks and the SQL surface's table functions, each beside its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from wayrank import oracles as O
from wayrank.catalog import grid_index, places, query, weighted
from wayrank.functions import udfs
from wayrank.operators import distance, exact, merge
from wayrank.session import checkpointed, scratch
from wayrank.sources import carriers, datasource, tables
from wayrank.streaming import stream


def _events(spark: SparkSession, d: str) -> DataFrame:
    return stream.events(spark, f"{d}/events*.parquet")  # a pattern: a stream of files reads no single one


def _plain(df: DataFrame, *names: str) -> DataFrame:
    """Times as they stand in the table, without a zone."""
    return df.withColumns({n: F.col(n).cast("timestamp_ntz") for n in names})


@query("select time_bucket(interval '1 hour', ts) - k * interval 1 hour as start, count(*) as n, round(sum(value), 4) as total from events, range(6) g(k) group by all")
def stream_sliding(spark: SparkSession, d: str) -> DataFrame:
    """Sliding windows of six hours, each hour, by a stream that reads all there is."""
    return _plain(stream.run_to_end(stream.sliding(_events(spark, d))), "start").withColumn("total", F.round("total", 4))


@query(
    """with g as (select *, case when ts - lag(ts) over w >= interval 12 hour then 1 else 0 end as new_ from events window w as (partition by user_id order by ts, event_id)),
       s as (select *, sum(new_) over (partition by user_id order by ts, event_id) as k from g)
       select user_id, min(ts) as start, max(ts) + interval 12 hour as "end", count(*) as n from s group by user_id, k"""
)
def stream_sessions(spark: SparkSession, d: str) -> DataFrame:
    """Session windows of a stream, by user."""
    return _plain(stream.run_to_end(stream.sessions(_events(spark, d))), "start", "end")


@query("select distinct event_id, user_id from events")
def stream_dedup(spark: SparkSession, d: str) -> DataFrame:
    """Events, each once: the stream reads the table twice over."""
    twice = _events(spark, d)
    return stream.run_appended(stream.deduplicate(twice.unionByName(_events(spark, d)), "4000 days").select("event_id", "user_id"))


@query("select a.user_id, a.event_id as from_id, b.event_id as to_id from events a join events b on a.user_id = b.user_id and b.ts >= a.ts and b.ts <= a.ts + interval 3 hour where a.event_type = 'view' and b.event_type = 'purchase'")
def stream_interval_join(spark: SparkSession, d: str) -> DataFrame:
    """Views with the purchases of the three hours after them, stream against stream."""
    a, b = (_events(spark, d).where(F.col("event_type") == kind) for kind in ("view", "purchase"))
    return stream.run_appended(stream.interval_join(a, b, "3 hours"))


@query(O.EXACT)
def stream_standing_topk(spark: SparkSession, d: str) -> DataFrame:
    """A standing query over samples that come in batches: its last answer."""
    path = scratch(spark, "samples")
    weighted(spark, d).repartition(3).write.parquet(path)
    samples = spark.readStream.schema(weighted(spark, d).schema).option("maxFilesPerTrigger", 1).parquet(path)
    last = stream.run_to_end(stream.standing_query(samples, places(spark, d)))
    return exact.ranked(distance.to_query(last), 5).select("query_id", "rank", "traj_id", F.round("dist", 4).alias("dist"))


FIXES = O.ctes(O.WALK_USER, O.geo(), ("f", "select g.*, w.t from geo g join walk_user w using (traj_id, seq)")) + "select traj_id, round(lat, 6) as lat, round(lon, 6) as lon, count(*) as n from f group by all"


def _text(spark: SparkSession, d: str, fmt: str) -> DataFrame:
    path = scratch(spark, "fixes")
    rows = carriers.geo_fixes(spark, d).select("traj_id", F.round("lat", 6).alias("lat"), F.round("lon", 6).alias("lon"), F.timestamp_seconds(F.floor("t").cast("bigint")).cast("timestamp_ntz").alias("ts"))
    writer = rows.write.option("timestampNTZFormat", "yyyy-MM-dd'T'HH:mm:ss")
    (writer.option("header", True).csv(path) if fmt == "csv" else writer.json(path))
    good, _ = tables.read_fixes(spark, path, fmt)
    return good.groupBy("traj_id", "lat", "lon").agg(F.count(F.lit(1)).alias("n"))


@query(FIXES)
def text_fixes_csv(spark: SparkSession, d: str) -> DataFrame:
    """Fixes written as CSV and read again."""
    return _text(spark, d, "csv")


@query(FIXES)
def text_fixes_json(spark: SparkSession, d: str) -> DataFrame:
    return _text(spark, d, "json")


@query(O.ctes(O.WALK_USER, *O.weigh("walk_user")) + "select traj_id, seq, round(w, 6) as w from wp")
def sink_orc(spark: SparkSession, d: str) -> DataFrame:
    """Samples written as ORC, by bucket and in order, and read again."""
    path = scratch(spark, "orc")
    tables.write_index(weighted(spark, d), path, bucket="traj_id", buckets=4, sort=("traj_id", "seq"), fmt="orc")
    return tables.read_index(spark, path, "orc").select("traj_id", "seq", F.round("w", 6).alias("w"))


@query(
    O.ctes(*O.USER, O.SPACE, ("c", f"select distinct ci, cj from (select {O.cell_at(5)} from q, space_)"),
           ("r", "select ci, cj, low_x + ci * ((high_x - low_x) / 32) as x0, low_y + cj * ((high_y - low_y) / 32) as y0, low_x + (ci + 1) * ((high_x - low_x) / 32) as x1, low_y + (cj + 1) * ((high_y - low_y) / 32) as y1 from c, space_"),
           ("e", f"select ci, cj, traj_id, min({O.mindist()} / w) as lb from r, wp where w > 0 group by all"))
    + """select cast(n as integer) as rank, round(lb, 4) as lb, traj_id, count(*) as cells from (select *, row_number() over (partition by ci, cj order by lb, traj_id) as n from e) where n <= 20 group by all"""
)
def index_pages(spark: SparkSession, d: str) -> DataFrame:
    """First pages of the lists of the queries' cells, through the index data source; filters on rank reach its files."""
    path = scratch(spark, "ordered")
    tables.write_index(grid_index(spark, d).ordered.select("cell", "rank", "lb", "traj_id"), path, bucket="cell", buckets=4, sort=("cell", "rank"))
    datasource.register(spark)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")  # a setting of the running session; the source asks for it
    page = spark.read.format("ordered_ix").load(path=path.removeprefix("file://").removeprefix("file:")).where("rank <= 20")
    return page.groupBy("rank", F.round("lb", 4).alias("lb"), "traj_id").agg(F.count(F.lit(1)).alias("cells"))


@query(O.ctes(O.WALK_USER, O.WALK_SUPPLIER) + "select 'walk_user' as name, count(*) as n, count(distinct traj_id) as trajectories from walk_user union all select 'walk_supplier', count(*), count(distinct traj_id) from walk_supplier")
def carrier_views(spark: SparkSession, d: str) -> DataFrame:
    """Carriers as views, asked in SQL."""
    carriers.register(spark, d)
    return spark.sql(" UNION ALL ".join(f"SELECT '{n}' AS name, count(*) AS n, count(DISTINCT traj_id) AS trajectories FROM {n}" for n in ("walk_user", "walk_supplier")))


@query(O.ctes(O.PART_STREAM) + f"select cast(rank as integer) as depth, round({O.total(2, 'val')}, 6) as tau from stream group by rank")
def win_threshold(spark: SparkSession, d: str) -> DataFrame:
    """The threshold of each round over two sorted lists."""
    lists = merge.lists(tables.table(spark, d, "part"), "p_partkey", ("p_size", "p_retailprice"))
    return merge.thresholds(lists, merge.sizes_of(lists)).select(F.col("rank").alias("depth"), F.round("tau", 6).alias("tau"))


@query(O.ctes(*O.USER, O.near()) + "select query_id, i, string_agg(cast(traj_id as varchar), ',' order by d, traj_id) as by_distance from near group by all")
def sort_within_lists(spark: SparkSession, d: str) -> DataFrame:
    """Each place's trajectories, nearest first."""
    near = distance.to_places(weighted(spark, d), places(spark, d)).groupBy("query_id", "i").agg(F.array_sort(F.collect_list(F.struct("d", "traj_id"))).alias("p"))
    return near.select("query_id", "i", F.array_join(F.transform("p", lambda s: s["traj_id"].cast("string")), ",").alias("by_distance"))


def _views(spark: SparkSession, d: str) -> None:
    weighted(spark, d).createOrReplaceTempView("wayrank_samples")
    places(spark, d).createOrReplaceTempView("wayrank_places")


@query(O.EXACT)
def sql_stop_search_function(spark: SparkSession, d: str) -> DataFrame:
    """``stop_search(k)``, a table function over the views of samples and places."""
    _views(spark, d)
    udfs.register_stop_search(spark, "wayrank_samples", "wayrank_places")
    return spark.sql("SELECT query_id, rank, traj_id, round(dist, 4) AS dist FROM stop_search(5)")


@query(O.EXACT)
def udtf_first_k(spark: SparkSession, d: str) -> DataFrame:
    """``first_k(TABLE(...) PARTITION BY ... ORDER BY ...)``: a Python table function that takes a table."""
    checkpointed(distance.to_query(distance.to_places(weighted(spark, d), places(spark, d)))).createOrReplaceTempView("wayrank_sums")
    spark.udtf.register("first_k", udfs.FirstK)
    return spark.sql("SELECT query_id, rank, traj_id, round(dist, 4) AS dist FROM first_k(TABLE(SELECT query_id, traj_id, dist FROM wayrank_sums) PARTITION BY query_id ORDER BY (dist, traj_id), 5)")
