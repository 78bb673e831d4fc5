"""Registered queries of the SQL surface and of the search entry."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from wayrank import api
from wayrank import oracles as O
from wayrank.catalog import grid_index, places, query, weighted
from wayrank.functions import udfs
from wayrank.operators.importance import unit
from wayrank.sources import carriers


def _topk(df: DataFrame) -> DataFrame:
    return df.select("query_id", "rank", "traj_id", F.round("dist", 4).alias("dist"))


@query(O.EXACT)
def sql_stop_search(spark: SparkSession, d: str) -> DataFrame:
    weighted(spark, d).createOrReplaceTempView("wayrank_samples")
    places(spark, d).createOrReplaceTempView("wayrank_places")
    return _topk(udfs.stop_search(spark, "wayrank_samples", "wayrank_places", 5))


@query(O.EXACT)
def api_auto(spark: SparkSession, d: str) -> DataFrame:
    return _topk(api.stop_search(weighted(spark, d), places(spark, d), 5))


@query(O.EXACT)
def api_bulk(spark: SparkSession, d: str) -> DataFrame:
    return _topk(api.stop_search(weighted(spark, d), places(spark, d), 5, "bulk", index=grid_index(spark, d)))


@query(O.ctes(O.WALK_USER, *O.weigh("walk_user")) + "select traj_id, seq, round(w, 6) as w, round(least(greatest(floor((x + 2000) / 125.0), 0), 31), 0) as cell, round(sqrt(power(greatest(-100 - x, 0, x - 100), 2) + power(greatest(-100 - y, 0, y - 100), 2)), 4) as away from wp")
def sql_functions(spark: SparkSession, d: str) -> DataFrame:
    udfs.register(spark)
    weighted(spark, d).createOrReplaceTempView("wayrank_samples")
    return spark.sql(
        "SELECT traj_id, seq, round(importance_score(dwell, 0.002D), 6) AS w, double(cell_number(x, -2000D, 2000D, 32)) AS cell, round(rect_mindist(x, y, -100D, -100D, 100D, 100D), 4) AS away FROM wayrank_samples"
    )


@query(O.ctes(O.WALK_USER, *O.weigh("walk_user"), ("d", "select traj_id, seq, case when w > 0 then sqrt((10 - x) * (10 - x) + (20 - y) * (20 - y)) / w else cast('inf' as double) end as d from wp")) + "select traj_id, seq, round(d, 4) as d from d order by d, traj_id, seq limit 10")
def sql_nearest_samples(spark: SparkSession, d: str) -> DataFrame:
    weighted(spark, d).createOrReplaceTempView("wayrank_samples")
    udfs.register_search(spark, "wayrank_samples")
    return spark.sql("SELECT traj_id, seq, round(d, 4) AS d FROM nearest_samples(10D, 20D, 10)")


@query(O.ctes(O.WALK_USER, *O.weigh("walk_user")) + "select traj_id, round(min(x), 4) as x0, round(max(y), 4) as y1, round(max(w), 6) as w from wp group by 1")
def udaf_box(spark: SparkSession, d: str) -> DataFrame:
    got = weighted(spark, d).groupBy("traj_id").agg(udfs.box_of().alias("b"), F.max("w").alias("w"))
    return got.select("traj_id", F.round("b.x0", 4).alias("x0"), F.round("b.y1", 4).alias("y1"), F.round("w", 6).alias("w"))


@query(O.ctes(O.WALK_USER, *O.weigh("walk_user")) + "select traj_id, round(max(w), 6) as w from wp group by 1")
def udaf_max_weight(spark: SparkSession, d: str) -> DataFrame:
    return weighted(spark, d).groupBy("traj_id").agg(F.round(udfs.max_weight("w"), 6).alias("w"))


BOX = ("space_", "select -3000::double as low_x, -4000::double as low_y, 3000::double as high_x, 5000::double as high_y")


@query(
    O.ctes(O.WALK_USER, *O.weigh("walk_user"), *O.candidates(0, 4, BOX), ("up", "select level + 1 as level, code * 4 + k as code, traj_id, n_cand as above from held, range(4) g(k)"))
    + "select traj_id, cast(h.level as integer) as level, cast(sum(n_cand) as bigint) as n from held h left join up using (level, code, traj_id) where (n_cand = 1 or level = 4) and (level = 0 or above > 1) group by all"
)
def udtf_dominance_cells(spark: SparkSession, d: str) -> DataFrame:
    """Cells of each trajectory's diagram by a table function over packed trajectories."""
    packed = weighted(spark, d).groupBy("traj_id").agg(F.array_sort(F.collect_list(F.struct("seq", "x", "y", "w"))).alias("p"))
    packed.selectExpr("traj_id", "p.seq as seq", "p.x as x", "p.y as y", "p.w as w").createOrReplaceTempView("wayrank_packed")
    spark.udtf.register("dominance_cells", udfs.DominanceCells)
    return spark.sql("SELECT traj_id, level, count(*) AS n FROM wayrank_packed p, LATERAL dominance_cells(p.seq, p.x, p.y, p.w, -3000D, -4000D, 3000D, 5000D, 4) GROUP BY traj_id, level")


@query(O.ctes(O.EMBED_PLANE, *O.queries("embed_plane", 10, 2), O.near("embed_plane", weighted=False), O.sums(2)) + O.topk(3))
def plane_of_vectors(spark: SparkSession, d: str) -> DataFrame:
    wp = unit(carriers.embed_plane(spark, d))
    from wayrank.operators import workload

    return _topk(api.stop_search(wp, workload.stop_queries(wp, 10, 2), 3, "exhaustive"))
