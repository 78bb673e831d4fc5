"""Rank merging of sorted lists: the FA and TA schemes, in set form.

A stream is a table (query_id, i, rank, id, val): list i of a query gives ids in order
of val, rank from 1; an id may come again, only its first entry counts. Reading all
lists in turn one entry each is a round. Where the sequential schemes stop follows from
the ranks alone, so answers and the exact access counts are aggregations:

* FA stops at the k-th smallest, over ids, of the largest of its first ranks; all ids
  with an entry up to there are candidates, their missing values are fetched.
* TA knows a candidate's score when it is first seen. A candidate is settled once it is
  seen and its score is at most the sum of the round's values; that point is the larger
  of two depths, and TA stops at the k-th smallest of them.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from wayrank.operators.distance import summed
from wayrank.operators.ranks import rank_by_range


def lists(df: DataFrame, id_: str, cols: Sequence[str], depth: int | None = None) -> DataFrame:
    """Sorted lists of a table's columns, as a stream of query 0; ranks come from ranges, so no task holds a whole list, and ``depth`` cuts them."""
    long = df.select(F.col(id_).cast("bigint").alias("id"), *[F.col(c).cast("double") for c in cols]).unpivot(["id"], list(cols), "name", "val")
    i = F.element_at(F.create_map(*[x for j, c in enumerate(cols) for x in (F.lit(c), F.lit(j))]), F.col("name"))
    out = rank_by_range(long.select(F.lit(0).alias("query_id"), i.alias("i"), "id", "val"), ["i"], ["val", "id"])
    return out.where(F.col("rank") <= depth) if depth else out


def totals(df: DataFrame, id_: str, cols: Sequence[str]) -> DataFrame:
    """(query_id, id, score): the sums over the same columns."""
    total = F.lit(0.0)
    for c in cols:
        total = total + F.col(c).cast("double")
    return df.select(F.lit(0).alias("query_id"), F.col(id_).cast("bigint").alias("id"), total.alias("score"))


def firsts(stream: DataFrame, sizes: DataFrame, stop_check: str) -> DataFrame:
    """First entries (query_id, i, id, rank, val, key, m); key is the round or, for ``access``, the position."""
    first = stream.groupBy("query_id", "i", "id").agg(F.min("rank").alias("rank"), F.min("val").alias("val")).join(sizes, "query_id")
    key = F.col("rank") if stop_check == "round" else (F.col("rank") - 1) * F.col("m") + F.col("i") + 1
    return first.withColumn("key", key.cast("bigint"))


def kth(df: DataFrame, k: int, value: str, out: str) -> DataFrame:
    """(query_id, out): the k-th smallest value of each query, absent with fewer rows."""
    order = F.row_number().over(Window.partitionBy("query_id").orderBy(value))
    return df.withColumn("_n", order).where(F.col("_n") <= k).groupBy("query_id").agg(F.max("_n").alias("_n"), F.max(value).alias(out)).where(F.col("_n") == k).drop("_n")


def sizes_of(stream: DataFrame) -> DataFrame:
    return stream.groupBy("query_id").agg(F.countDistinct("i").cast("int").alias("m"))


def fa_stop(stream: DataFrame, sizes: DataFrame, k: int, stop_check: str = "round") -> DataFrame:
    """(query_id, stop): where FA stops; absent if the stream is too short."""
    complete = firsts(stream, sizes, stop_check).groupBy("query_id", "id").agg(F.count(F.lit(1)).alias("n"), F.first("m").alias("m"), F.max("key").alias("key")).where("n = m")
    return kth(complete, k, "key", "stop")


def fa_seen(stream: DataFrame, sizes: DataFrame, stops: DataFrame, stop_check: str = "round") -> DataFrame:
    """(query_id, id, known): FA's candidates and, as (i -> val), what the stream told of each."""
    read = firsts(stream, sizes, stop_check).join(stops, "query_id").where("key <= stop")
    return read.groupBy("query_id", "id").agg(F.map_from_entries(F.collect_list(F.struct("i", "val"))).alias("known"), F.first("m").alias("m"))


def fa(stream: DataFrame, scores: DataFrame, k: int, stop_check: str = "round") -> tuple[DataFrame, DataFrame]:
    """Answers (query_id, rank, id, score) and costs of FA over whole lists."""
    sizes = sizes_of(stream)
    stops = fa_stop(stream, sizes, k, stop_check)
    seen = fa_seen(stream, sizes, stops, stop_check)
    answers = best(seen.join(scores, ["query_id", "id"]), k)
    missing = seen.groupBy("query_id").agg(F.count(F.lit(1)).alias("seen"), F.sum(F.col("m") - F.size("known")).alias("rand_access"))
    rounds = F.col("stop") if stop_check == "round" else F.ceil(F.col("stop") / F.col("m"))
    seq = F.col("stop") * F.col("m") if stop_check == "round" else F.col("stop")
    costs = stops.join(sizes, "query_id").join(missing, "query_id")
    return answers, costs.select("query_id", rounds.cast("bigint").alias("depth"), seq.cast("bigint").alias("seq_access"), F.col("rand_access").cast("bigint").alias("rand_access"), F.col("seen").cast("bigint").alias("seen"))


def thresholds(stream: DataFrame, sizes: DataFrame) -> DataFrame:
    """(query_id, rank, tau): the sum of the values of each whole round."""
    tau = stream.groupBy("query_id", "rank").agg(summed(F.col("val"), F.col("i")).alias("tau"), F.count(F.lit(1)).alias("n"))
    return tau.join(sizes, "query_id").where("n = m").select("query_id", "rank", "tau")


def ta_settled(stream: DataFrame, sizes: DataFrame, scores: DataFrame, ties: str = "any") -> DataFrame:
    """(query_id, id, score, first, settled): when each candidate was seen and is settled (null: not within the stream)."""
    seen = stream.groupBy("query_id", "id").agg(F.min("rank").alias("first")).join(scores, ["query_id", "id"])
    tau = thresholds(stream, sizes).select("query_id", F.col("tau").alias("v"), F.lit(1).alias("kind"), F.col("rank").alias("d"))
    late = 0 if ties == "any" else 2
    asked = seen.select("query_id", F.col("score").alias("v"), F.lit(late).alias("kind"), "id", "score", "first")
    # Downwards, so that the frame only grows: the lowest threshold from a score on.
    ahead = Window.partitionBy("query_id").orderBy(F.col("v").desc(), F.col("kind").desc()).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    both = asked.unionByName(tau, allowMissingColumns=True).withColumn("reach", F.min("d").over(ahead)).where(F.col("kind") == late)
    return both.select("query_id", "id", "score", "first", F.when(F.col("reach").isNotNull(), F.greatest("first", "reach")).alias("settled"))


def ta(stream: DataFrame, scores: DataFrame, k: int, ties: str = "any") -> tuple[DataFrame, DataFrame]:
    """Answers and costs of TA over whole lists; ``ties="strict"`` goes on while the k-th score equals the threshold."""
    sizes = sizes_of(stream)
    end = stream.groupBy("query_id").agg(F.max("rank").alias("end"))
    settled = ta_settled(stream, sizes, scores, ties).join(end, "query_id").withColumn("settled", F.coalesce("settled", "end")).drop("end")
    stops = kth(settled, k, "settled", "stop")
    seen = settled.join(stops, "query_id").where("first <= stop")
    n = seen.groupBy("query_id").agg(F.count(F.lit(1)).alias("seen"))
    costs = stops.join(sizes, "query_id").join(n, "query_id")
    return best(seen, k), costs.select("query_id", F.col("stop").cast("bigint").alias("depth"), (F.col("stop") * F.col("m")).cast("bigint").alias("seq_access"), ((F.col("m") - 1) * F.col("seen")).cast("bigint").alias("rand_access"), F.col("seen").cast("bigint").alias("seen"))


def best(candidates: DataFrame, k: int) -> DataFrame:
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy("score", "id"))
    return candidates.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "id", "score")


def trace(stream: DataFrame, scores: DataFrame, k: int, upto: int) -> DataFrame:
    """Per round up to ``upto``: ids seen, ids complete, the threshold and the k-th score so far."""
    sizes = sizes_of(stream)
    first = firsts(stream, sizes, "round")
    each = first.groupBy("query_id", "id").agg(F.min("rank").alias("seen_at"), F.when(F.count(F.lit(1)) == F.first("m"), F.max("rank")).alias("full_at")).join(scores, ["query_id", "id"])
    rounds = thresholds(stream, sizes).where(F.col("rank") <= upto)
    at = each.where(F.col("seen_at") <= upto).withColumn("rank", F.explode(F.sequence(F.col("seen_at").cast("int"), F.lit(upto))))
    w = Window.partitionBy("query_id", "rank").orderBy("score", "id")
    counted = at.withColumn("_n", F.row_number().over(w)).groupBy("query_id", "rank").agg(
        F.count(F.lit(1)).alias("seen"), F.count(F.when(F.col("full_at") <= F.col("rank"), 1)).alias("complete"), F.max(F.when(F.col("_n") == k, F.col("score"))).alias("kth_score")
    )
    return rounds.join(counted, ["query_id", "rank"]).select("query_id", F.col("rank").alias("depth"), "seen", "complete", "tau", "kth_score")


def kept(known: Column, i: Column) -> Column:
    return F.element_at(known, i)
