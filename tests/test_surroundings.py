import math

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from wayrank.functions import geo
from wayrank.operators import distance, exact, gridindex, importance, resample
from wayrank.plans import planner
from wayrank.sources import carriers, datasource, tables
from wayrank.streaming import stream


def test_registry_is_consistent():
    q, o = entry.queries(), entry.oracle_sql()
    assert set(o) <= set(q) and len(q) > 100


@pytest.mark.parametrize(
    "name",
    ["agg_percentiles_approx", "agg_traj_profile", "answer_sheet", "api_auto", "api_bulk", "bound_slack", "box_pruned_samples", "bulk_topk", "carrier_picked", "cost_grid_ta", "cost_tree_ta", "dominance_regions"],
)
def test_each_query_reads_its_table(spark, sf, name, monkeypatch):
    read, table = [], carriers.table
    monkeypatch.setattr(carriers, "table", lambda spark, d, t: read.append(t) or table(spark, d, t))
    query = entry.queries()[name]
    query(spark, sf)
    before = len(read)
    query(spark, sf)
    assert "events" in read[before:]


def test_a_query_sees_the_table_as_it_is_now(spark, sf, tmp_path):
    events = spark.read.parquet(f"{sf}/events.parquet")
    for most in (5, 9):
        events.where(f"user_id <= {most}").write.mode("overwrite").parquet(str(tmp_path / "events.parquet"))
        got = entry.queries()["agg_traj_profile"](spark, str(tmp_path)).select("traj_id").collect()
        assert sorted(r["traj_id"] for r in got) == sorted(r["user_id"] for r in events.where(f"user_id <= {most}").select("user_id").distinct().collect())


def test_entry_runs(spark):
    df = entry.entry(spark)
    assert df.columns == ["query_id", "rank", "traj_id", "dist"] and df.count() == 25


def test_projection_is_a_local_isometry(spark):
    lat, lon = np.meshgrid(np.linspace(39.7, 40.1, 5), np.linspace(116.0, 117.9, 5))
    df = spark.createDataFrame([(float(a), float(b)) for a, b in zip(lat.ravel(), lon.ravel(), strict=True)], "lat double, lon double")
    east, north = geo.utm_xy(F.col("lat"), F.col("lon"), 50)
    step_e, step_n = geo.utm_xy(F.col("lat") + 1e-5, F.col("lon"), 50)
    for r in df.select((step_e - east).alias("e"), (step_n - north).alias("n")).collect():
        assert math.isclose(math.hypot(r["e"], r["n"]), 1.1103, rel_tol=2e-3)
    mid = spark.createDataFrame([(0.0, 117.0), (45.0, 117.0)], "lat double, lon double").select(*geo.utm_xy(F.col("lat"), F.col("lon"), 50)).collect()
    assert all(abs(r[0] - 500_000) < 1e-6 for r in mid) and abs(mid[0][1]) < 1e-6
    assert abs(mid[1][1] - 4_982_950.400) < 0.01  # 0.9996 of the meridian's length to 45 degrees


def test_text_sources_keep_bad_lines_apart(spark, tmp_path):
    (tmp_path / "a.csv").write_text("traj_id,lat,lon,ts\n1,39.9,116.4,2024-01-01 00:00:00\n1,95.0,116.4,2024-01-01 00:00:10\nx,1,2,3\n")
    good, bad = tables.read_fixes(spark, str(tmp_path / "a.csv"))
    assert good.count() == 1 and bad.count() == 2
    (tmp_path / "a.json").write_text('{"traj_id":1,"lat":39.9,"lon":116.4,"ts":"2024-01-01T00:00:00"}\n{broken\n')
    good, bad = tables.read_fixes(spark, str(tmp_path / "a.json"), "json")
    assert good.count() == 1 and bad.count() == 1


def test_index_files_and_pushed_filters(spark, walks, tmp_path):
    from wayrank.operators import grid

    wp, q = walks
    space = grid.space_of(wp, 500.0)
    ix = gridindex.build(wp, space, 4)
    path = str(tmp_path / "ordered")
    tables.write_index(ix.ordered.select("cell", "rank", "lb", "traj_id"), path, bucket="cell", buckets=4, sort=("cell", "rank"))
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    datasource.register(spark)
    cell = ix.ordered.first()["cell"]
    page = spark.read.format("ordered_ix").load(path=path).where((F.col("cell") == cell) & (F.col("rank") <= 5))
    want = tables.read_index(spark, path).where((F.col("cell") == cell) & (F.col("rank") <= 5))
    key = lambda df: sorted((r["cell"], r["rank"], r["traj_id"]) for r in df.collect())
    assert key(page) == key(want) and len(key(page)) == 5


def test_filters_reach_the_scan(spark, sf):
    df = entry.queries()["range_filter"](spark, sf)
    assert any("l_extendedprice" in f for f in planner.pushed_filters(df))
    assert set(planner.read_columns(df)) == {"l_orderkey", "l_linenumber", "l_partkey", "l_quantity", "l_extendedprice"}
    assert not planner.has_python(df)


def test_topk_needs_no_full_sort(spark, sf):
    df = entry.queries()["topk_per_query"](spark, sf)
    assert "WindowGroupLimit" in planner.executed(df)
    assert "TakeOrderedAndProject" in planner.executed(entry.queries()["topk_global"](spark, sf))


def test_lookup_is_an_equi_join(walks):
    from wayrank.operators import grid

    wp, q = walks
    space = grid.space_of(wp, 500.0)
    ix = gridindex.build(wp, space, 4)
    pairs = ix.located(q).join(ix.ordered.select("cell", "traj_id"), "cell")
    assert "CartesianProduct" not in planner.executed(gridindex.lookup_distance(ix.lookup, pairs))


def parts(spark, df, path, by):
    """The rows as one file per value of ``by``, in order."""
    for n, (_, g) in enumerate(df.toPandas().groupby(by)):
        spark.createDataFrame(g.drop(columns=[by]) if by == "_n" else g).coalesce(1).write.mode("append").parquet(path + f"/{n:03d}")
    return path + "/*"


def test_streaming_thinning_equals_batch(spark, tmp_path):
    p = carriers.walk_user(spark, "/root/testdata/sf0.001").where("traj_id <= 5").select(F.col("traj_id").cast("long"), F.col("seq").cast("int"), "x", "y", "t")
    path = parts(spark, p.withColumn("_n", F.floor(F.col("seq") / 20)), str(tmp_path / "in"), "_n")
    stream.run_to_memory(stream.thin(stream.fixes(spark, path)), "thinned", checkpoint=str(tmp_path / "c"))
    key = lambda df: sorted((r["traj_id"], r["t"]) for r in df.collect())
    assert key(spark.table("thinned")) == key(resample.thin(p))


def test_streaming_dwell_equals_batch(spark, tmp_path):
    p = carriers.walk_user(spark, "/root/testdata/sf0.001").where("traj_id <= 5").select(F.col("traj_id").cast("long"), F.col("seq").cast("int"), "x", "y", "t")
    ends = p.select("traj_id").distinct().select("traj_id", F.lit(-1).alias("seq"), F.lit(0.0).alias("x"), F.lit(0.0).alias("y"), F.lit(0.0).alias("t"), F.lit(999).alias("_n"))
    path = parts(spark, p.withColumn("_n", F.floor(F.col("seq") / 9).cast("int")).unionByName(ends), str(tmp_path / "in"), "_n")
    stream.run_to_memory(stream.dwell(stream.fixes(spark, path), 50.0), "dwelt", checkpoint=str(tmp_path / "c"))
    got = spark.table("dwelt").toPandas().sort_values(["traj_id", "seq"])
    want = importance.dwell(p, 50.0).toPandas().sort_values(["traj_id", "seq"])
    assert len(got) == len(want)
    np.testing.assert_allclose(got["dwell"], want["dwell"], atol=1e-9)


def test_streaming_windows_equal_batch_and_restart(spark, sf, tmp_path):
    ev = tables.table(spark, sf, "events").withColumn("_n", F.to_date("ts"))
    path = parts(spark, ev, str(tmp_path / "in"), "_n").replace("/*", "/*")
    s = stream.events(spark, path)
    stream.run_to_memory(stream.tumbling(s), "tumbled", "complete", str(tmp_path / "c1"))
    want = ev.groupBy(F.window(F.col("ts").cast("timestamp"), "6 hours").alias("w"), "event_type").count()
    key = lambda df, n: sorted((str(r[0]), r[1], r[n]) for r in df.collect())
    assert key(spark.table("tumbled"), 2) == key(want.select("w.start", "event_type", "count"), 2)
    for _ in range(2):  # the second run finds nothing new
        stream.run_to_files(stream.deduplicate(s, "400 days").select("event_id", "user_id"), str(tmp_path / "out"), str(tmp_path / "c2"))
    assert spark.read.parquet(str(tmp_path / "out")).count() == ev.select("event_id").distinct().count()
    assert stream.sliding(s).isStreaming and stream.sessions(s).isStreaming


def test_stream_joins(spark, tmp_path):
    rows = pd.DataFrame({"event_id": [1, 2, 3, 4], "ts": pd.to_datetime(["2024-01-01 00:00", "2024-01-01 00:05", "2024-01-01 02:00", "2024-01-01 00:08"]), "user_id": [1, 1, 1, 2], "event_type": ["fix", "buy", "buy", "buy"], "value": 1.0, "props": "{}"})
    spark.createDataFrame(rows).withColumn("ts", F.col("ts").cast("timestamp_ntz")).coalesce(1).write.parquet(str(tmp_path / "in"))
    s = stream.events(spark, str(tmp_path / "in"))
    stream.run_to_memory(stream.interval_join(s.where("event_type = 'fix'"), s.where("event_type = 'buy'")), "joined", checkpoint=str(tmp_path / "c"))
    assert [(r["from_id"], r["to_id"]) for r in spark.table("joined").collect()] == [(1, 2)]


def test_standing_query_ends_with_the_exhaustive_answer(spark, walks, tmp_path):
    wp, q = walks
    path = parts(spark, wp.withColumn("_n", F.floor(F.col("seq") / 30)), str(tmp_path / "in"), "_n")
    s = spark.readStream.schema(wp.schema).option("maxFilesPerTrigger", 1).parquet(path)
    last = {}
    run = stream.keep_topk(5, lambda df, n: last.update(rows=[(r["query_id"], r["rank"], r["traj_id"]) for r in df.collect()]))
    query = stream.standing_query(s, q).writeStream.outputMode("complete").foreachBatch(run).option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    query.awaitTermination()
    want = [(r["query_id"], r["rank"], r["traj_id"]) for r in exact.topk(wp, q, 5).collect()]
    assert sorted(last["rows"]) == sorted(want)


def test_similarity_and_probability_keep_the_order(walks):
    sums = distance.to_query(distance.to_places(*walks))
    for rate in (0.001, 3.0):
        p = sums.withColumn("p", distance.visit_log_prob(F.col("dist"), rate))
        by_p = exact.ranked(p, 5, "p", ascending=False).select("query_id", "rank", "traj_id")
        assert sorted(map(tuple, by_p.collect())) == sorted(map(tuple, exact.ranked(sums, 5).select("query_id", "rank", "traj_id").collect()))


def test_late_rows_are_dropped(spark, tmp_path):
    def put(n, *hours):
        rows = pd.DataFrame({"event_id": range(n * 10, n * 10 + len(hours)), "ts": [pd.Timestamp("2024-01-01") + pd.Timedelta(hours=h) for h in hours], "user_id": 1, "event_type": "fix", "value": 1.0, "props": "{}"})
        spark.createDataFrame(rows).withColumn("ts", F.col("ts").cast("timestamp_ntz")).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))

    def run():
        s = stream.tumbling(stream.events(spark, str(tmp_path / "in")), "1 hour", "2 hours")
        stream.run_to_files(s, str(tmp_path / "out"), str(tmp_path / "c"))

    for n, hours in enumerate([(0.5, 0.6), (9.5,), (0.7, 9.6), (20.5,), (40.5,)]):  # 0.7 comes after the watermark has passed it
        put(n, *hours)
        run()
    got = {r["start"].hour + 24 * (r["start"].day - 1): r["n"] for r in spark.read.parquet(str(tmp_path / "out")).collect()}
    assert got[0] == 2 and got[9] == 2


def test_carriers_as_views(spark, sf):
    names = carriers.register(spark, sf)
    assert set(names) == set(carriers.ALL)
    assert spark.sql("SELECT count(DISTINCT traj_id) FROM walk_user").first()[0] > 1


def test_slices_by_two_step_lookup(spark):
    from wayrank.operators.boundtree import slice_of

    for n in (1, 2, 5, 30):
        cuts = [float(i * 3) for i in range(n)]
        got = spark.range(-3, 100).select("id", slice_of(F.col("id").cast("double"), cuts).alias("s")).collect()
        assert all(r["s"] == sum(c < r["id"] for c in cuts) for r in got)


def test_cells_of_every_trajectory(spark, sf):
    from wayrank import surface
    from wayrank.catalog import weighted

    want = {r["traj_id"] for r in weighted(spark, sf).where("w > 0").select("traj_id").distinct().collect()}
    assert {r["traj_id"] for r in surface.udtf_dominance_cells(spark, sf).select("traj_id").distinct().collect()} == want and max(want) >= 10
