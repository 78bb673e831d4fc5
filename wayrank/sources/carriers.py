"""The given tables as trajectories.

Every carrier has traj_id, seq (from 0), x, y (metres), t (seconds); those with a given
importance also w. Coordinates are sums of whole numbers, divided once, so that they do
not depend on the order of summation.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from wayrank.sources.tables import table

#: Where geographic fixes lie (degrees), and metres per degree of latitude.
CENTRE, PER_DEGREE = (39.9, 116.4), 111_320.0


def micros(ts: str) -> Column:
    """Microseconds since 1970 of a timestamp without zone, whatever the session's zone."""
    return (F.expr(f"cast(cast(({ts} - timestamp_ntz'1970-01-01 00:00:00') as interval second) as decimal(24,6))") * 1_000_000).cast("bigint")


def _walk(df: DataFrame, traj: str, order: list[str], dx: Column, dy: Column, x_scale: float, y_scale: float, t: Column) -> DataFrame:
    # Named and dealt out as given, so that nothing derived is shuffled and what follows by traj_id needs no other shuffle.
    df, w = df.withColumnRenamed(traj, "traj_id").repartition("traj_id"), Window.partitionBy("traj_id").orderBy(*order)
    so_far = w.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return df.select(
        "traj_id",
        (F.row_number().over(w) - 1).alias("seq"),
        (F.sum(dx).over(so_far).cast("double") / F.lit(x_scale)).alias("x"),
        (F.sum(dy).over(so_far).cast("double") / F.lit(y_scale)).alias("y"),
        t.alias("t"),
    )


def _key() -> Column:
    return F.get_json_object("props", "$.k").cast("bigint")


def walk_user(spark: SparkSession, sf_dir: str) -> DataFrame:
    dy = (F.round(F.col("value") * 100.0) - 5000).cast("bigint")
    return _walk(table(spark, sf_dir, "events"), "user_id", ["ts", "event_id"], _key() * 100 - 4950, dy, 50.0, 50.0, micros("ts") / F.lit(1e6) / F.lit(120.0))


def walk_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    dx = F.col("l_quantity").cast("bigint") * 400 - 10200
    dy = (F.round(F.col("l_extendedprice")) - 52950).cast("bigint")
    order = ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice"]
    return _walk(table(spark, sf_dir, "lineitem"), "l_suppkey", order, dx, dy, 100.0, 300.0, micros("l_shipdate") / F.lit(1e6) / F.lit(1000.0))


def _visit(df: DataFrame, traj: str, order: list[str], x: Column, day: str, w: Column) -> DataFrame:
    over = Window.partitionBy(traj).orderBy(*order)
    days = F.datediff(F.to_date(day), F.lit("1995-01-01").cast("date")).cast("double")
    return df.select(F.col(traj).alias("traj_id"), (F.row_number().over(over) - 1).alias("seq"), x.alias("x"), (days * 2.0).alias("y"), (days * 86400.0).alias("t"), F.lit(0.0).alias("dwell"), w.alias("w"))


def visit_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    order = ["l_shipdate", "l_orderkey", "l_linenumber", "l_suppkey", "l_extendedprice"]
    return _visit(table(spark, sf_dir, "lineitem"), "l_partkey", order, F.col("l_extendedprice") / 20.0, "l_shipdate", F.col("l_quantity") / 50.0)


def visit_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = (F.lit(6) - F.substring("o_orderpriority", 1, 1).cast("int")).cast("double")
    return _visit(table(spark, sf_dir, "orders"), "o_custkey", ["o_orderdate", "o_orderkey"], F.col("o_totalprice") / 100.0, "o_orderdate", w)


def spot_user(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Skewed: y is spread like an exponential."""
    w = Window.partitionBy("traj_id").orderBy("ts", "event_id")
    ev = table(spark, sf_dir, "events").withColumnRenamed("user_id", "traj_id")
    return ev.select("traj_id", (F.row_number().over(w) - 1).alias("seq"), (_key() * 50).cast("double").alias("x"), (F.col("value") * 10.0).alias("y"), (micros("ts") / F.lit(1e6) / F.lit(120.0)).alias("t"))


def geo_fixes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``walk_user`` as latitude and longitude around a centre."""
    lat0, lon0 = CENTRE
    per_lon = PER_DEGREE * math.cos(math.radians(lat0))
    return walk_user(spark, sf_dir).select("traj_id", "seq", (F.lit(lat0) + F.col("y") / PER_DEGREE).alias("lat"), (F.lit(lon0) + F.col("x") / per_lon).alias("lon"), "t")


def cloned(points: DataFrame, copies: int, shift: float = 200.0, seed: int = 42) -> DataFrame:
    """``copies`` of every trajectory, the first as it is, the others moved by at most ``shift``.

    The number of copies is a parameter; ids are ``traj_id * copies + copy``.
    """
    from wayrank.operators.workload import unit_hash

    many = points.withColumn("copy", F.explode(F.sequence(F.lit(0), F.lit(copies - 1))))
    far = F.when(F.col("copy") > 0, unit_hash(F.col("traj_id"), F.col("copy") * 2, seed) * shift).otherwise(0.0)
    turn = unit_hash(F.col("traj_id"), F.col("copy") * 2 + 1, seed) * (2 * math.pi)
    moved = many.withColumn("x", F.col("x") + far * F.cos(turn)).withColumn("y", F.col("y") + far * F.sin(turn))
    return moved.withColumn("traj_id", F.col("traj_id") * copies + F.col("copy")).drop("copy")


def picked(points: DataFrame, n: int, shift: float = 200.0, seed: int = 42) -> DataFrame:
    """``n`` trajectories, each a random one of those given, moved by at most ``shift`` metres; ids are 0 to n - 1."""
    from wayrank.operators.ranks import rank_by_range
    from wayrank.operators.workload import lehmer, unit_hash

    ids = rank_by_range(points.select("traj_id").distinct(), [], ["traj_id"], "at").withColumn("at", (F.col("at") - 1).cast("bigint"))
    c = F.col("id")
    far, turn = unit_hash(c, 4, seed) * shift, unit_hash(c, 5, seed) * (2 * math.pi)
    picks = points.sparkSession.range(n).select(c.alias("picked"), (lehmer(c, 3, seed) % F.lit(ids.count())).alias("at"), (far * F.cos(turn)).alias("dx"), (far * F.sin(turn)).alias("dy"))
    many = points.join(picks.join(ids, "at"), "traj_id")
    return many.withColumns({"x": F.col("x") + F.col("dx"), "y": F.col("y") + F.col("dy"), "traj_id": F.col("picked")}).drop("picked", "at", "dx", "dy")


def embed_plane(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two components of the vectors as a plane; a trajectory per label."""
    e = table(spark, sf_dir, "embeddings")
    w = Window.partitionBy("label").orderBy("vec_id")
    x, y = (F.element_at("embedding", i).cast("double") * 1000.0 for i in (1, 2))
    return e.select(F.col("label").cast("bigint").alias("traj_id"), (F.row_number().over(w) - 1).alias("seq"), x.alias("x"), y.alias("y"), F.col("vec_id").cast("double").alias("t"), F.lit(0.0).alias("dwell"), F.lit(1.0).alias("w"))


ALL = {f.__name__: f for f in (walk_user, walk_supplier, visit_part, visit_customer, spot_user, geo_fixes, embed_plane)}


def register(spark: SparkSession, sf_dir: str) -> list[str]:
    """All carriers as temporary views of their names."""
    for name, make in ALL.items():
        make(spark, sf_dir).createOrReplaceTempView(name)
    return list(ALL)
