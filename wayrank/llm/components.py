"""Connected components of links between 64-bit nodes, on DataFrames.

Alternating star contraction: the large-star step links every larger neighbour of a
node to the least node around it, the small-star step does so for the smaller ones.
Links only ever get fewer, and about log(n) rounds leave one star per component.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wayrank.llm.common import cut


def _star(links: DataFrame, large: bool) -> DataFrame:
    """links: (a, b) with a > b."""
    if large:
        near = links.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(links.select(F.col("b").alias("u"), F.col("a").alias("v")))
    else:
        near = links.select(F.col("a").alias("u"), F.col("b").alias("v"))
    least = near.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    joined = near.join(least, "u")
    if large:
        out = joined.where("v > u").select(F.col("v").alias("a"), F.col("m").alias("b"))
    else:
        own = least.select(F.col("u").alias("a"), F.col("m").alias("b"))
        out = joined.where("v <> m").select(F.col("v").alias("a"), F.col("m").alias("b")).unionByName(own)
    return out.where("a > b").distinct()


def components(links: DataFrame, a: str = "a", b: str = "b", most_rounds: int = 60) -> DataFrame:
    """(node, root) for every node that has a link to another; root is the least node.

    Links to itself and repeated links don't matter; no links give an empty result.
    Each round is written to the checkpoint folder; only counts reach the driver.
    """
    now = cut(links.where(F.col(a) != F.col(b)).select(F.greatest(a, b).alias("a"), F.least(a, b).alias("b")).distinct())
    for _ in range(most_rounds):
        sums = now.agg(F.count(F.lit(1)).alias("n"), F.bit_xor(F.xxhash64("a", "b")).alias("x")).first()
        if not sums["n"]:
            break
        new = cut(_star(_star(now, True), False))
        after = new.agg(F.count(F.lit(1)).alias("n"), F.bit_xor(F.xxhash64("a", "b")).alias("x")).first()
        now = new
        if after == sums:
            break
    else:
        raise RuntimeError("components did not settle")
    roots = now.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct()
    return now.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(roots)
