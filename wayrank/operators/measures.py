"""Cost and quality measures."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from wayrank.operators import boundtree
from wayrank.operators.boundtree import BoundTree
from wayrank.operators.distance import MOST_PLACES, summed, to_places, weighted
from wayrank.operators.exact import topk
from wayrank.operators.gridindex import GridIndex, traj_stream
from wayrank.operators.importance import unit
from wayrank.session import checkpointed, sized


@dataclass(frozen=True)
class BlockModel:
    """Bytes of index entries and of a block."""

    block: int = 512
    entry: int = 20
    candidate: int = 24
    list_head: int = 4

    def blocks(self, bytes_: Column) -> Column:
        return F.greatest(F.lit(1), F.ceil(bytes_ / self.block)).cast("bigint")


def rounds_read(lists: DataFrame, places: DataFrame, costs: DataFrame) -> DataFrame:
    """(query_id, i, rank, depth, entries): how far each grid list has been read in each round up to ``costs.depth``.

    That is up to the first entry whose bound is above the distance just released: a
    running count over bounds and distances in one order, list by list.
    """
    at = sized(places.select("query_id", "i", "cell"))
    entries = lists.select("cell", "lb").join(at, "cell").select("query_id", "i", F.col("lb").alias("v"), F.lit(0).alias("kind"))
    stops = sized(costs.select("query_id", "depth"))
    shown = traj_stream(lists, places).join(stops, "query_id").where("rank <= depth").select("query_id", "i", F.col("val").alias("v"), F.lit(1).alias("kind"), "rank", "depth")
    both = entries.unionByName(shown, allowMissingColumns=True)
    list_ = Window.partitionBy("query_id", "i")
    read = F.sum(1 - F.col("kind")).over(list_.orderBy("v", "kind").rowsBetween(Window.unboundedPreceding, 0))
    both = both.withColumn("read", read).withColumn("n", F.sum(1 - F.col("kind")).over(list_)).where("kind = 1")
    return both.select("query_id", "i", "rank", "depth", F.least(F.col("n"), F.col("read") + 1).alias("entries"))


def list_reads(lists: DataFrame, places: DataFrame, costs: DataFrame) -> DataFrame:
    """(query_id, i, entries, depth): entries read when the search stopped."""
    return rounds_read(lists, places, costs).where("rank = depth").select("query_id", "i", "entries", "depth")


def grid_reads(index: GridIndex, queries: DataFrame, costs: DataFrame, model: BlockModel | None = None) -> DataFrame:
    """(query_id, seq_blocks, peak_queue) of a grid search that stopped at ``costs.depth``.

    The queue of a round holds what its lists have read and not released; the largest counts.
    """
    model = model or BlockModel()
    places = index.located(queries)
    rounds = checkpointed(rounds_read(index.ordered, places, costs))
    peak = rounds.groupBy("query_id", "rank").agg(F.sum(F.col("entries") - F.col("rank")).alias("held")).groupBy("query_id").agg(F.max("held").cast("bigint").alias("peak_queue"))
    read = rounds.where("rank = depth").join(sized(places.select("query_id", "i", "cell")), ["query_id", "i"])
    lists = index.ordered.select("cell", F.col("rank").alias("entry"), F.size("cand").alias("c")).join(sized(read.drop("rank")), "cell").where("entry <= entries")
    sizes = lists.groupBy("query_id", "i").agg(F.sum(F.lit(model.entry) + F.col("c") * model.candidate).alias("bytes"))
    return sizes.groupBy("query_id").agg(F.sum(model.blocks(F.col("bytes"))).alias("seq_blocks")).join(peak, "query_id")


def tree_reads(tree: BoundTree, queries: DataFrame, costs: DataFrame) -> DataFrame:
    """(query_id, seq_blocks, peak_queue) of a tree search: a node is a block.

    When a sample has been given, its list has opened the nodes whose bounds are no larger; the
    queue holds what they brought, less what was taken from it. Of all rounds the largest
    sum over a query's lists counts.
    """
    upto = costs.agg(F.max("depth")).first()[0] or 1
    stream = checkpointed(boundtree.nn_stream(tree, queries, int(upto)).join(sized(costs.select("query_id", "depth")), "query_id").where("rank <= depth"))
    last = stream.where("rank = depth").select("query_id", "i", F.col("val").alias("d"))
    opened = checkpointed(boundtree.opened(tree, queries.join(last, ["query_id", "i"])))
    nodes = opened.select("query_id", "i", F.col("lb").alias("v"), F.lit(0).alias("kind"), (F.col("n_children") - 1).alias("more"))
    shown = stream.select("query_id", "i", F.col("val").alias("v"), F.lit(1).alias("kind"), F.lit(0).alias("more"), "rank")
    held = F.lit(1) + F.sum("more").over(Window.partitionBy("query_id", "i").orderBy("v", "kind").rowsBetween(Window.unboundedPreceding, 0)) - F.col("rank")
    queues = nodes.unionByName(shown, allowMissingColumns=True).withColumn("held", held).where("kind = 1").groupBy("query_id", "rank").agg(F.sum("held").alias("held"))
    peak = queues.groupBy("query_id").agg(F.max("held").cast("bigint").alias("peak_queue"))
    return opened.groupBy("query_id").agg(F.count(F.lit(1)).alias("seq_blocks")).join(peak, "query_id")


def random_blocks(costs: DataFrame) -> DataFrame:
    """(query_id, rand_blocks): each fetched list is at least one block; candidate lists are shorter than one."""
    return costs.select("query_id", F.col("rand_access").alias("rand_blocks"))


def quality(answers: DataFrame, place_dist: DataFrame) -> DataFrame:
    """(query_id, rank, traj_id, quality): time spent at the matched samples, summed over a query's places."""
    matched = answers.join(place_dist, ["query_id", "traj_id"])
    return matched.groupBy("query_id", "rank", "traj_id").agg(summed(F.col("match_dwell"), F.col("i")).alias("quality"))


def quality_both(wpoints: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """(query_id, measure, rank, traj_id, quality) for weighted answers and for the plain baseline, each with its own matches."""
    out = None
    for name, points in (("weighted", wpoints), ("plain", unit(wpoints))):
        one = quality(topk(points, queries, k), to_places(points, queries)).withColumn("measure", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


def mean_quality(each: DataFrame) -> DataFrame:
    """(measure, rank, mean_quality), averaged over queries."""
    return each.groupBy("measure", "rank").agg(F.avg("quality").alias("mean_quality"))


def answer_sheet(wpoints: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """Both answer lists with both sums and the dwell of each match (measure, query_id, rank, traj_id, weighted_sum, plain_sum, dwells)."""
    from wayrank.operators.distance import to_query

    near = {"weighted": to_places(wpoints, queries), "plain": to_places(unit(wpoints), queries)}
    sums = {n: to_query(d).withColumnRenamed("dist", f"{n}_sum") for n, d in near.items()}
    both = sums["weighted"].join(sums["plain"], ["query_id", "traj_id"])
    out = None
    for name, points in (("weighted", wpoints), ("plain", unit(wpoints))):
        dwells = near[name].groupBy("query_id", "traj_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("i", "match_dwell"))), lambda s: s["match_dwell"]).alias("dwells"))
        one = topk(points, queries, k).select("query_id", "rank", "traj_id").join(both, ["query_id", "traj_id"]).join(dwells, ["query_id", "traj_id"]).withColumn("measure", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out.select("measure", "query_id", "rank", "traj_id", "weighted_sum", "plain_sum", "dwells")


def overlap(wpoints: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """(query_id, shared): how many of the k weighted answers are among the plain ones."""
    a, b = topk(wpoints, queries, k), topk(wpoints, queries, k, "plain")
    return a.join(b.select("query_id", "traj_id", F.lit(1).alias("hit")), ["query_id", "traj_id"], "left").groupBy("query_id").agg(F.count("hit").alias("shared"))


def index_size(index: GridIndex, model: BlockModel | None = None) -> DataFrame:
    """One row: entries, cells, mean candidates per entry, bytes."""
    model = model or BlockModel()
    c = F.size("cand")
    return index.ordered.agg(
        F.count(F.lit(1)).alias("entries"), F.countDistinct("cell").alias("cells"), F.round(F.avg(c), 6).alias("mean_candidates"), F.sum(F.lit(model.entry) + c * model.candidate).cast("bigint").alias("bytes")
    )


def touched(seen: DataFrame, total: int) -> DataFrame:
    """(query_id, share): the share of all trajectories that a search saw."""
    return seen.select("query_id", (F.col("seen") / F.lit(total)).alias("share"))


def stream_redundancy(stream: DataFrame) -> DataFrame:
    """(query_id, accesses, repeats): entries of trajectories that came before in their list."""
    per = stream.groupBy("query_id", "i").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("id").alias("ids"))
    return per.groupBy("query_id").agg(F.sum("n").alias("accesses"), F.sum(F.col("n") - F.col("ids")).alias("repeats"))


def bound_slack(tree: BoundTree, places: DataFrame) -> DataFrame:
    """(query_id, i, mean_ratio): how far leaves' bounds are below the least true distance in them."""
    q = sized(places.select("query_id", "i", F.col("x").alias("qx"), F.col("y").alias("qy")), MOST_PLACES)

    true = tree.points.crossJoin(q).groupBy("query_id", "i", "leaf_id").agg(F.min(weighted(F.col("qx"), F.col("qy"), F.col("x"), F.col("y"), F.col("w"))).alias("d"))
    bound = tree.nodes.where("level = 0").crossJoin(q).select("query_id", "i", F.col("node_id").alias("leaf_id"), boundtree.lower_bound(F.col("qx"), F.col("qy")).alias("lb"))
    both = true.join(bound, ["query_id", "i", "leaf_id"]).where("d > 0")
    return both.groupBy("query_id", "i").agg(F.avg(F.col("lb") / F.col("d")).alias("mean_ratio"))


def timed(run: Callable[[], DataFrame], repeats: int = 3) -> float:
    """Median wall seconds of evaluating all rows, after one warm-up."""
    seconds = []
    for _ in range(repeats + 1):
        start = time.perf_counter()
        run().write.format("noop").mode("overwrite").save()
        seconds.append(time.perf_counter() - start)
    return sorted(seconds[1:])[(len(seconds) - 1) // 2]


def timed_cpu(spark: SparkSession, run: Callable[[], DataFrame]) -> tuple[float, float]:
    """Wall seconds of evaluating all rows once, and CPU seconds of the executors' JVMs meanwhile."""
    before, start = _cpu(spark), time.perf_counter()
    run().write.format("noop").mode("overwrite").save()
    return time.perf_counter() - start, _cpu(spark) - before


def _cpu(spark: SparkSession) -> float:
    """CPU seconds of all stages that the application's status store still holds."""
    jvm = spark.sparkContext._jvm
    jvm.org.apache.spark.sql.classic.SparkSession  # noqa: B018  the classic session's context has the store
    store = spark._jsparkSession.sparkContext().statusStore()
    stages = store.stageList(None, False, False, spark.sparkContext._gateway.new_array(jvm.double, 0), jvm.java.util.ArrayList())
    return sum(stages.apply(k).executorCpuTime() for k in range(stages.size())) / 1e9


def ratios(seconds: dict[str, float], base: str) -> dict[str, float]:
    """Times slower than ``base``."""
    return {n: s / seconds[base] for n, s in seconds.items()}
