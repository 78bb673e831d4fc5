"""Helpers shared by the corpus operators."""

from __future__ import annotations

from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type
from pyspark.sql.types import DataType

from wayrank.session import checkpointed as cut  # noqa: F401

#: A word: a run of anything but space, tab, line feed, vertical tab, form feed, carriage return.
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def width(spark: SparkSession) -> int:
    """The session's number of shuffle partitions."""
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def per_text(text: Column, kind: str, of: Callable[[str | None], object]) -> Column:
    """``of`` each text, as a column of the type ``kind`` (a struct's values as a tuple).

    Batches arrive as Arrow buffers and one text at a time becomes a Python object, so
    a worker holds little more than the batch itself.
    """
    names = [f.name for f in DataType.fromDDL(f"c {kind}")[0].dataType] if kind.startswith("struct") else None
    arrow = to_arrow_type(DataType.fromDDL(f"c {kind}")[0].dataType)

    @F.arrow_udf(kind)
    def run(texts: pa.Array) -> pa.Array:
        got = (of(t.as_py()) for t in texts)
        return pa.array([dict(zip(names, v, strict=True)) for v in got] if names else list(got), arrow)

    return run(text)


def row_of(df: DataFrame) -> Column:
    """The whole row as one struct, so that no helper column can clash with its names."""
    return F.struct(*[F.col("`" + c.replace("`", "``") + "`") for c in df.columns])


def fold(doc_id: Column) -> Column:
    """The fold of a document: crc32 of its id as text, modulo 5. Fold 0 is held out."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit(""))) % F.lit(5)


def held_out(doc_id: Column) -> Column:
    return fold(doc_id) == F.lit(0)


def hash_bound(part: float) -> int:
    """The 64-bit hash up to which a share ``part`` of all hashes lies."""
    return min(2**63 - 1, -(2**63) + int(min(1.0, max(0.0, part)) * 2**64))
