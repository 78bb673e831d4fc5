"""What operators need from a session, taken as it is given."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def local_session(cores: int = 8, memory: str = "8g") -> SparkSession:
    """A local session for tests and benchmarks."""
    conf = {
        "spark.sql.shuffle.partitions": "8", "spark.driver.memory": memory, "spark.ui.enabled": "false", "spark.sql.session.timeZone": "UTC",
        "spark.sql.adaptive.enabled": "true", "spark.sql.execution.arrow.pyspark.enabled": "true", "spark.ui.showConsoleProgress": "false", "spark.cleaner.referenceTracking.cleanCheckpoints": "true",
        "spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider",
    }
    spark = SparkSession.builder.master(f"local[{cores}]").appName("wayrank").config(map=conf).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


#: Rows of a few numbers each that may be broadcast, unless a caller says otherwise.
FEW_ROWS = 200_000


def sized(df: DataFrame, most: int = FEW_ROWS) -> DataFrame:
    """``df`` to be broadcast if it has at most ``most`` rows; beyond it Spark joins by shuffling.

    Counting stops at the bound, so a large side is not read to its end.
    """
    return F.broadcast(df) if df.limit(most + 1).count() <= most else df


def _folder(spark: SparkSession) -> str | None:
    """The shared folder for intermediate data, as the session or the context names it.

    A local session without one (tests) gets its own; on a cluster a machine's own folder
    would be lost with it, so there one must be set.
    """
    context = spark.sparkContext
    if spark.conf.get("spark.checkpoint.dir", None) is None and context.getCheckpointDir() is None:
        if not context.master.startswith("local["):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        context.setCheckpointDir(os.path.join(tempfile.gettempdir(), "wayrank-checkpoints"))
    return context.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None)


def scratch(spark: SparkSession, name: str) -> str:
    """A new path in that folder."""
    return f"{_folder(spark)}/{name}-{uuid.uuid4().hex}"


def checkpointed(df: DataFrame) -> DataFrame:
    """``df`` written to the shared checkpoint folder, without its lineage.

    Spark removes the files once nothing refers to them, if the session has
    spark.cleaner.referenceTracking.cleanCheckpoints set, as ``local_session`` does.
    """
    _folder(df.sparkSession)
    return df.checkpoint(eager=True)
