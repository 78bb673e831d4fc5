"""Streams of fixes: windows, thinning, stays, standing queries, joins.

Stateful operators keep what they need of a trajectory only: the last kept fix for
thinning, the samples that have not left their circle for stays. Their results equal
those of the batch operators on the same rows.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle, StreamingQuery

from wayrank.operators.distance import MOST_PLACES, weighted
from wayrank.operators.importance import walk
from wayrank.session import scratch, sized
from wayrank.sources.tables import SCHEMAS

POINT = "traj_id long, seq int, x double, y double, t double"


def events(spark: SparkSession, path: str, files_per_batch: int = 1) -> DataFrame:
    """A stream of the event table's files, with ts as a timestamp."""
    raw = spark.readStream.schema(SCHEMAS["events"]).option("maxFilesPerTrigger", files_per_batch).parquet(path)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def fixes(spark: SparkSession, path: str, files_per_batch: int = 1) -> DataFrame:
    """A stream of samples (traj_id, seq, x, y, t), in files."""
    return spark.readStream.schema(POINT).option("maxFilesPerTrigger", files_per_batch).parquet(path)


def tumbling(stream: DataFrame, width: str = "6 hours", late: str = "2 hours") -> DataFrame:
    """Counts per window and type; rows later than ``late`` are dropped."""
    return stream.withWatermark("ts", late).groupBy(F.window("ts", width), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def sliding(stream: DataFrame, width: str = "6 hours", slide: str = "1 hour", late: str = "2 hours") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.window("ts", width, slide)).agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total")).select(F.col("window.start").alias("start"), "n", "total")


def sessions(stream: DataFrame, gap: str = "12 hours", late: str = "2 hours") -> DataFrame:
    """Trips by idle gap: a session per user."""
    s = stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return s.select("user_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "n")


def deduplicate(stream: DataFrame, late: str = "2 hours") -> DataFrame:
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def interval_join(left: DataFrame, right: DataFrame, within: str = "10 minutes", late: str = "1 hour") -> DataFrame:
    """Rows of two streams (user_id, ts, event_id) of one user, the right one at most ``within`` later."""
    a = left.withWatermark("ts", late).select(F.col("user_id"), F.col("ts").alias("from_ts"), F.col("event_id").alias("from_id"))
    b = right.withWatermark("ts", late).select(F.col("user_id").alias("u2"), F.col("ts").alias("to_ts"), F.col("event_id").alias("to_id"))
    near = (F.col("to_ts") >= F.col("from_ts")) & (F.col("to_ts") <= F.col("from_ts") + F.expr(f"interval {within}"))
    return a.join(b, (F.col("user_id") == F.col("u2")) & near).select("user_id", "from_id", "to_id")


class _Thin(StatefulProcessor):
    """State: the last kept fix."""

    def __init__(self, min_gap: float, min_move: float) -> None:
        self.gap, self.move = min_gap, min_move

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.last = handle.getValueState("last", "x double, y double, t double")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer) -> Iterator[pd.DataFrame]:  # noqa: ANN001, N802
        frame = pd.concat(list(rows)).sort_values("seq", kind="stable")
        last = self.last.get() if self.last.exists() else None
        keep = []
        for x, y, t in zip(frame["x"], frame["y"], frame["t"], strict=True):
            ok = last is None or (t - last[2] >= self.gap and (x - last[0]) ** 2 + (y - last[1]) ** 2 >= self.move**2)
            keep.append(ok)
            if ok:
                last = (float(x), float(y), float(t))
        self.last.update(last)
        yield frame.loc[np.array(keep), ["traj_id", "seq", "x", "y", "t"]]

    def close(self) -> None:
        pass


def thin(stream: DataFrame, min_gap: float = 30.0, min_move: float = 1.0) -> DataFrame:
    """The batch thinning on a stream whose batches come in the order of seq within each trajectory."""
    return stream.groupBy("traj_id").transformWithStateInPandas(_Thin(min_gap, min_move), outputStructType=POINT, outputMode="Append", timeMode="None")


class _Dwell(StatefulProcessor):
    """State: the samples from the first that may still matter, as arrays.

    A sample is emitted when its forward circle was left; its backward stay needs the
    samples before it back to its circle's border, so those before the first open sample
    that are outside of all open circles are let go.
    """

    def __init__(self, r: float, silent_ms: int | None = None) -> None:
        self.r, self.silent = r, silent_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.kept = handle.getValueState("kept", "seq array<int>, x array<double>, y array<double>, t array<double>, done int")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer) -> Iterator[pd.DataFrame]:  # noqa: ANN001, N802
        new = pd.concat(list(rows)).sort_values("seq", kind="stable")
        seq, x, y, t = (new[c].to_numpy() for c in ("seq", "x", "y", "t"))
        last = bool((seq < 0).any())  # a row with seq -1 closes the trip
        if self.silent is not None:
            for timer_ms in self.handle.listTimers():
                self.handle.deleteTimer(timer_ms)
            if not last:
                self.handle.registerTimer(int(new["ts"].max().timestamp() * 1000) + self.silent)
        yield self._emit(key, seq, x, y, t, last)

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:  # noqa: ANN001, N802, N803
        """The trip has been silent for too long: it is over."""
        none = np.zeros(0)
        yield self._emit(key, none.astype(int), none, none, none, True)

    def _emit(self, key, seq, x, y, t, last: bool) -> pd.DataFrame:  # noqa: ANN001
        done = 0
        if self.kept.exists():
            old = self.kept.get()
            seq, x, y, t = (np.concatenate((np.array(o), v)) for o, v in zip(old[:4], (seq, x, y, t), strict=True))
            done = int(old[4])
        if last:
            ok = seq >= 0
            seq, x, y, t = seq[ok], x[ok], y[ok], t[ok]
        fwd, open_ = walk(x, y, t, self.r)
        bwd, _ = (a[::-1] for a in walk(x[::-1], y[::-1], -t[::-1], self.r))
        upto = len(seq) if last else int(np.argmax(open_)) if open_.any() else len(seq)
        out = np.arange(done, upto)
        found = pd.DataFrame({"traj_id": np.full(len(out), key[0]), "seq": seq[out].astype(np.int32), "dwell": np.maximum(fwd[out], bwd[out])})
        if last:
            self.kept.clear()
            return found
        # Backward walks of the samples not yet emitted and of later ones near them stop at the last sample outside of the first open circle.
        start = upto
        if upto < len(seq):
            far = np.flatnonzero((x[:upto] - x[upto]) ** 2 + (y[:upto] - y[upto]) ** 2 >= (2 * self.r) ** 2)
            start = int(far[-1]) if len(far) else 0
        else:
            start = max(0, len(seq) - 1)
        if upto == len(seq):
            far = np.flatnonzero((x - x[-1]) ** 2 + (y - y[-1]) ** 2 >= (2 * self.r) ** 2)
            start = int(far[-1]) if len(far) else 0
        self.kept.update((seq[start:].astype(int).tolist(), x[start:].tolist(), y[start:].tolist(), t[start:].tolist(), int(upto - start)))
        return found

    def close(self) -> None:
        pass


def dwell(stream: DataFrame, r: float, silent: float | None = None, late: str = "0 seconds") -> DataFrame:
    """(traj_id, seq, dwell) once a sample's circle was left or its trip is over.

    A trip is over after a row with seq -1, or, if ``silent`` seconds are given, once the
    watermark of ``ts`` (as late as ``late``) has passed its last row by so much; then no
    state stays behind of trips that end without a word.
    """
    out = "traj_id long, seq int, dwell double"
    if silent is None:
        return stream.groupBy("traj_id").transformWithStateInPandas(_Dwell(r), outputStructType=out, outputMode="Append", timeMode="None")
    timed = stream.withWatermark("ts", late).groupBy("traj_id")
    return timed.transformWithStateInPandas(_Dwell(r, int(silent * 1000)), outputStructType=out, outputMode="Append", timeMode="EventTime")


def standing_query(stream: DataFrame, queries: DataFrame) -> DataFrame:
    """(query_id, i, traj_id, d): the distances so far of every place and trajectory, as samples with w arrive.

    The query set is static and small; the state is one number per place and trajectory.
    """
    q = sized(queries.select("query_id", "i", F.col("x").alias("qx"), F.col("y").alias("qy")), MOST_PLACES)
    d = weighted(F.col("qx"), F.col("qy"), F.col("x"), F.col("y"), F.col("w"))
    return stream.crossJoin(q).groupBy("query_id", "i", "traj_id").agg(F.min(d).alias("d"))


def keep_topk(k: int, update: Callable[[DataFrame, int], None]) -> Callable[[DataFrame, int], None]:
    """For foreachBatch over a standing query in complete mode: the k best trajectories of each query."""
    from wayrank.operators.distance import to_query
    from wayrank.operators.exact import ranked

    return lambda batch, n: update(ranked(to_query(batch), k), n)


def run_to_memory(stream: DataFrame, name: str, mode: str = "append", checkpoint: str | None = None) -> StreamingQuery:
    """All that is there, into a table in memory."""
    writer = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True)
    query = (writer.option("checkpointLocation", checkpoint) if checkpoint else writer).start()
    query.awaitTermination()
    return query


def run_to_end(stream: DataFrame) -> DataFrame:
    """All that is there, and the whole result after it (complete mode)."""
    spark = stream.sparkSession
    path, last = scratch(spark, "stream"), {}

    def keep(batch: DataFrame, n: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/result-{n}")
        last["path"] = f"{path}/result-{n}"

    query = stream.writeStream.outputMode("complete").foreachBatch(keep).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.parquet(last["path"]) if last else spark.createDataFrame([], stream.schema)


def run_appended(stream: DataFrame) -> DataFrame:
    """All that is there, and what was appended."""
    path = scratch(stream.sparkSession, "stream")
    run_to_files(stream, f"{path}/result", f"{path}/state")
    return stream.sparkSession.read.schema(stream.schema).parquet(f"{path}/result")


def run_to_files(stream: DataFrame, path: str, checkpoint: str) -> StreamingQuery:
    """All that is there, appended to Parquet files; a restart goes on from the checkpoint."""
    query = stream.writeStream.format("parquet").option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start(path)
    query.awaitTermination()
    return query
