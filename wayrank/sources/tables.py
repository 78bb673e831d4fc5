"""Sources and sinks: the given tables, text files of fixes, index files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Names and schemas of the given tables.
SCHEMAS = {
    "region": "r_regionkey INT, r_name STRING",
    "nation": "n_nationkey INT, n_name STRING, n_regionkey INT",
    "customer": "c_custkey LONG, c_name STRING, c_nationkey INT, c_acctbal DOUBLE, c_mktsegment STRING",
    "supplier": "s_suppkey LONG, s_name STRING, s_nationkey INT, s_acctbal DOUBLE",
    "part": "p_partkey LONG, p_name STRING, p_brand STRING, p_type STRING, p_size INT, p_retailprice DOUBLE",
    "orders": "o_orderkey LONG, o_custkey LONG, o_orderstatus STRING, o_totalprice DOUBLE, o_orderdate TIMESTAMP_NTZ, o_orderpriority STRING",
    "lineitem": "l_orderkey LONG, l_partkey LONG, l_suppkey LONG, l_linenumber INT, l_quantity DOUBLE, l_extendedprice DOUBLE, l_discount DOUBLE, l_tax DOUBLE, l_returnflag STRING, l_linestatus STRING, l_shipdate TIMESTAMP_NTZ",
    "events": "event_id LONG, ts TIMESTAMP_NTZ, user_id LONG, event_type STRING, value DOUBLE, props STRING",
}
OPEN = ("documents", "embeddings", "pages", "benchmark", "labels", "conversations")
FIXES = "traj_id LONG, lat DOUBLE, lon DOUBLE, ts TIMESTAMP_NTZ, _bad STRING"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; relational ones with a pinned schema, so planning reads no footers."""
    path = f"{sf_dir}/{name}.parquet"
    return spark.read.schema(SCHEMAS[name]).parquet(path) if name in SCHEMAS else spark.read.parquet(path)


def scan_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of every given table."""
    out = None
    for name in (*SCHEMAS, *OPEN):
        one = table(spark, sf_dir, name).agg(F.count(F.lit(1)).alias("n_rows")).select(F.lit(name).alias("name"), "n_rows")
        out = one if out is None else out.unionByName(one)
    return out


def read_fixes(spark: SparkSession, path: str, fmt: str = "csv", header: bool = True) -> tuple[DataFrame, DataFrame]:
    """Fixes (traj_id, lat, lon, ts) from CSV or JSON lines, and the lines that can't be read.

    Rows with null or out-of-range coordinates count as unreadable too.
    """
    reader = spark.read.schema(FIXES).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_bad")
    raw = (reader.option("header", header).csv(path) if fmt == "csv" else reader.json(path)).withColumn("_bad", F.col("_bad"))
    good = F.col("_bad").isNull() & F.col("traj_id").isNotNull() & F.col("ts").isNotNull() & F.col("lat").between(-90, 90) & F.col("lon").between(-180, 180)
    good = F.coalesce(good, F.lit(False))
    return raw.where(good).drop("_bad"), raw.where(~good)


def write_index(df: DataFrame, path: str, *, bucket: str, buckets: int, sort: tuple[str, ...], fmt: str = "parquet", mode: str = "errorifexists") -> None:
    """Write rows by bucket of a key, sorted within files, so that row groups have narrow ranges of the sort columns."""
    dealt = df.withColumn("bucket", F.pmod(F.xxhash64(bucket), F.lit(buckets)).cast("int"))
    dealt.repartition(buckets, "bucket").sortWithinPartitions("bucket", *sort).write.mode(mode).format(fmt).partitionBy("bucket").save(path)


def read_index(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    return spark.read.format(fmt).load(path)


def describe(points: DataFrame) -> DataFrame:
    """One row of trajectory statistics: trajectories, points, lengths, mean gap and step."""
    from pyspark.sql import Window

    w = Window.partitionBy("traj_id").orderBy("seq")
    steps = points.select("traj_id", (F.col("t") - F.lag("t").over(w)).alias("gap"), F.sqrt((F.col("x") - F.lag("x").over(w)) ** 2 + (F.col("y") - F.lag("y").over(w)) ** 2).alias("step"))
    each = steps.groupBy("traj_id").agg(F.count(F.lit(1)).alias("n"), F.sum("gap").alias("gaps"), F.sum("step").alias("steps"), F.count("step").alias("n_steps"))
    return each.agg(
        F.count(F.lit(1)).alias("n_traj"), F.sum("n").alias("n_points"), F.min("n").alias("len_min"), F.percentile("n", 0.5).alias("len_median"), F.max("n").alias("len_max"),
        F.round(F.sum("gaps") / F.sum("n_steps"), 3).alias("mean_gap"), F.round(F.sum("steps") / F.sum("n_steps"), 3).alias("mean_step"),
    )
