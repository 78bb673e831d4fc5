"""The SQL surface: SQL functions that Spark inlines, table functions, aggregates."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import udtf

from wayrank.operators.grid import Space
from wayrank.operators.gridindex import descend_one

#: SQL functions: name, parameters, result, expression.
SQL_FUNCTIONS = {
    "weighted_distance": ("qx DOUBLE, qy DOUBLE, x DOUBLE, y DOUBLE, w DOUBLE", "DOUBLE", "CASE WHEN w > 0 THEN sqrt((qx - x) * (qx - x) + (qy - y) * (qy - y)) / w ELSE double('Infinity') END"),
    "importance_score": ("dwell DOUBLE, alpha DOUBLE", "DOUBLE", "-expm1(-alpha * dwell)"),
    "rect_mindist": (
        "x DOUBLE, y DOUBLE, x0 DOUBLE, y0 DOUBLE, x1 DOUBLE, y1 DOUBLE", "DOUBLE",
        "sqrt(pow(greatest(x0 - x, 0D, x - x1), 2) + pow(greatest(y0 - y, 0D, y - y1), 2))",
    ),
    "cell_number": ("v DOUBLE, low DOUBLE, high DOUBLE, n INT", "BIGINT", "least(greatest(floor((v - low) / ((high - low) / n)), 0), n - 1)"),
}


def register(spark: SparkSession) -> list[str]:
    """Temporary SQL functions; their bodies become part of the plan, without Python. Also the table function ``nearest_samples``."""
    for name, (params, kind, body) in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({params}) RETURNS {kind} RETURN {body}")
    return list(SQL_FUNCTIONS)


def register_search(spark: SparkSession, view: str) -> None:
    """``nearest_samples(qx, qy, k)``: a table function over a view of weighted samples."""
    spark.sql(
        f"""CREATE OR REPLACE TEMPORARY FUNCTION nearest_samples(qx DOUBLE, qy DOUBLE, k INT) RETURNS TABLE (traj_id BIGINT, seq INT, d DOUBLE)
        RETURN SELECT traj_id, seq, d FROM (SELECT traj_id, seq, d, row_number() OVER (ORDER BY d, traj_id, seq) AS n FROM
        (SELECT traj_id, seq, CASE WHEN w > 0 THEN sqrt((nearest_samples.qx - x) * (nearest_samples.qx - x) + (nearest_samples.qy - y) * (nearest_samples.qy - y)) / w ELSE double('Infinity') END AS d FROM {view})) WHERE n <= nearest_samples.k"""
    )


def register_stop_search(spark: SparkSession, samples: str, places: str) -> None:
    """``stop_search(k)``: a table function over a view of weighted samples and one of places."""
    register(spark)
    spark.sql(
        f"""CREATE OR REPLACE TEMPORARY FUNCTION stop_search(k INT) RETURNS TABLE (query_id INT, rank INT, traj_id BIGINT, dist DOUBLE) RETURN
        SELECT query_id, rank, traj_id, dist FROM (SELECT query_id, traj_id, dist, row_number() OVER (PARTITION BY query_id ORDER BY dist, traj_id) AS rank FROM
        (SELECT query_id, traj_id, sum(d) AS dist FROM (SELECT q.query_id, q.i, p.traj_id, min(weighted_distance(q.x, q.y, p.x, p.y, p.w)) AS d
        FROM {samples} p CROSS JOIN {places} q GROUP BY q.query_id, q.i, p.traj_id) GROUP BY query_id, traj_id)) WHERE rank <= stop_search.k"""
    )


@udtf(returnType="query_id int, rank int, traj_id long, dist double")
class FirstK:
    """Table function over a table argument (query_id, traj_id, dist), partitioned and ordered by the caller: the first k rows of each partition."""

    def __init__(self) -> None:
        self.n = 0

    def eval(self, row, k: int) -> Iterator[tuple]:  # noqa: ANN001
        self.n += 1
        if self.n <= k:
            yield row["query_id"], self.n, row["traj_id"], row["dist"]


def box_of(x: str = "x", y: str = "y") -> Column:
    """An aggregate: the box of a group's samples."""
    return F.struct(F.min(x).alias("x0"), F.min(y).alias("y0"), F.max(x).alias("x1"), F.max(y).alias("y1"))


@F.pandas_udf(T.DoubleType())
def max_weight(w: pd.Series) -> float:
    """A grouped aggregate in pandas, for the interface's sake; ``max`` is the fast form."""
    return float(w.max()) if len(w) else float("nan")


@udtf(returnType=T.StructType([T.StructField("level", T.IntegerType()), T.StructField("code", T.LongType()), T.StructField("seq", T.IntegerType())]))
class DominanceCells:
    """Table function: the cells of one packed trajectory's diagram, (level, code) with each candidate's seq."""

    def eval(self, seq: list, x: list, y: list, w: list, x0: float, y0: float, x1: float, y1: float, h: int) -> Iterator[tuple]:
        if not seq:
            return
        got = descend_one(np.array(seq), np.array(x, float), np.array(y, float), np.array(w, float), Space(x0, y0, x1, y1), h)
        for level, code, who in got:
            for j in who:
                yield level, code, int(seq[j])


def stop_search(spark: SparkSession, samples: str, places: str, k: int) -> DataFrame:
    """k trajectories for the places of one view by the samples of another, in SQL with the functions above."""
    register(spark)
    return spark.sql(
        f"""WITH near AS (SELECT q.query_id, q.i, p.traj_id, min(weighted_distance(q.x, q.y, p.x, p.y, p.w)) AS d FROM {samples} p CROSS JOIN (SELECT /*+ BROADCAST */ * FROM {places}) q GROUP BY ALL),
        sums AS (SELECT query_id, traj_id, sum(d) AS dist FROM near GROUP BY ALL)
        SELECT query_id, rank, traj_id, dist FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dist, traj_id) AS rank FROM sums) WHERE rank <= {int(k)}"""
    )
