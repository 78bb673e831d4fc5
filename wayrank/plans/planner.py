"""Choice of a method, and what plans are expected to look like."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame

#: Sample-place pairs up to which the exhaustive form is the cheapest.
FEW_PAIRS = 20_000_000
#: Queries from which two passes over lists beat rounds of pages.
MANY_QUERIES = 64


def plan_search(wpoints: DataFrame, places: DataFrame, k: int, index: object | None = None) -> str:
    """exhaustive without an index and with few pairs; bulk for many queries; else grid_ta."""
    n = places.count()
    if index is None and n * wpoints.count() <= FEW_PAIRS:
        return "exhaustive"
    return "bulk" if places.select("query_id").distinct().count() >= MANY_QUERIES else "grid_ta"


def executed(df: DataFrame) -> str:
    """The physical plan in the formatted layout, with every node's details."""
    return df.sparkSession._jvm.PythonSQLUtils.explainString(df._jdf.queryExecution(), "formatted")


def exchanges(df: DataFrame) -> int:
    """Shuffles of the physical plan."""
    return len(re.findall(r"^\(\d+\) Exchange", executed(df), re.M))


def pushed_filters(df: DataFrame) -> list[str]:
    return [f for block in re.findall(r"PushedFilters: \[([^\]]*)\]", executed(df)) for f in block.split(", ") if f]


def read_columns(df: DataFrame) -> list[str]:
    return [re.sub(r":.*", "", c) for block in re.findall(r"ReadSchema: struct<([^>]*)>", executed(df)) for c in block.split(",")]


def has_python(df: DataFrame) -> bool:
    return bool(re.search(r"Python|Pandas|ArrowEval", executed(df)))
