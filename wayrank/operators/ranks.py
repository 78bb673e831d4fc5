"""Ranks within groups of any size."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from wayrank.session import checkpointed


def rank_by_range(df: DataFrame, group: list[str], order: list[str], out: str = "rank") -> DataFrame:
    """``df`` with the position (from 1) of each row in its group, by ``order`` (columns that leave no ties).

    Rows are dealt out by ranges of group and order; each range numbers its own rows, and
    counts per range and group say where it begins. A group of all rows costs no more than
    many small ones.
    """
    dealt = checkpointed(df.repartitionByRange(*group, *order).withColumn("_range", F.spark_partition_id()))
    counts = dealt.groupBy("_range", *group).agg(F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy(*group).orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.select("_range", *[F.col(c).alias(f"_{c}") for c in group], F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_start"))
    own = F.row_number().over(Window.partitionBy("_range", *group).orderBy(*order))
    same = F.col("_range") == F.col("_range2")
    for c in group:
        same = same & F.col(c).eqNullSafe(F.col(f"_{c}"))
    joined = dealt.withColumn("_own", own).join(starts.withColumnRenamed("_range", "_range2"), same)
    return joined.select(*df.columns, (F.col("_start") + F.col("_own")).cast("int").alias(out))


def running_by_range(df: DataFrame, order: list[str], sums: dict[str, str]) -> DataFrame:
    """``df`` with running sums (name: column) over all its rows by ``order``, each row's own value included.

    As with ranks, each range adds up its own rows, and the ranges' totals, one row each,
    say with what it begins.
    """
    dealt = checkpointed(df.repartitionByRange(*order).withColumn("_range", F.spark_partition_id()))
    totals = dealt.groupBy(F.col("_range").alias("_range2")).agg(*[F.sum(c).alias(f"_{n}") for n, c in sums.items()])
    before = Window.orderBy("_range2").rowsBetween(Window.unboundedPreceding, -1)  # a row for each range
    starts = totals.select("_range2", *[F.coalesce(F.sum(f"_{n}").over(before), F.lit(0)).alias(f"_{n}") for n in sums])
    own = Window.partitionBy("_range").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    joined = dealt.withColumns({f"_own_{n}": F.sum(c).over(own) for n, c in sums.items()}).join(starts, F.col("_range") == F.col("_range2"))
    return joined.select(*df.columns, *[(F.col(f"_{n}") + F.col(f"_own_{n}")).alias(n) for n in sums])
