"""Sharding by a hierarchical weighted hash tree.

Shards hang in racks, racks in regions. A key descends region, rack, shard; at each
level every child draws ``-ln(u) / weight`` from a hash of key and child, and the
least draw wins, so a child is chosen in proportion to its weight. A draw depends
on nothing but key, child and the child's weight: changing a weight moves keys only
into or out of the subtrees whose weights change.

A shard that is added comes as a region of its own. All other subtrees keep their
weights, so the new shard takes rows only into itself and none move elsewhere.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Hexadecimal digits of a digest that make a draw, and their range.
DIGITS, RANGE = 13, float(2**52)
#: Buckets within a shard, by which its slots are counted.
BUCKETS = 256


@dataclass(frozen=True)
class Leaf:
    region: int
    rack: int
    shard: int
    weight: float = 1.0


@dataclass(frozen=True)
class HashTree:
    leaves: tuple[Leaf, ...]
    seed: int = 7

    @staticmethod
    def of(shards: int, base: int = 8, racks: int = 2, per_rack: int = 2, seed: int = 7) -> HashTree:
        """The layout for a number of shards: the first ``base`` share regions of
        ``racks`` racks of ``per_rack`` shards, each later one is a region."""
        if shards < 1:
            raise ValueError("a tree needs a shard")
        each = racks * per_rack
        first = [Leaf(s // each, s % each // per_rack, s) for s in range(min(shards, base))]
        return HashTree((*first, *(Leaf(s, 0, s) for s in range(base, shards))), seed)

    def grown(self, weight: float = 1.0) -> HashTree:
        """One more shard, in a new region."""
        region, shard = max(x.region for x in self.leaves) + 1, max(x.shard for x in self.leaves) + 1
        return HashTree((*self.leaves, Leaf(max(region, shard), 0, shard, weight)), self.seed)

    def place(self, key: Column) -> Column:
        """The shard of a key (any column; null counts as the empty string)."""
        text = F.coalesce(key.cast("string"), F.lit(""))

        def draw(name: str, weight: float) -> Column:
            digest = F.md5(F.concat(F.lit(f"{self.seed}/{name}|"), text))
            u = (F.conv(F.substring(digest, 1, DIGITS), 16, 10).cast("bigint") + F.lit(0.5)) / F.lit(RANGE)
            return -F.log(u) / F.lit(float(weight))

        def pick(options: Sequence[tuple[int, str, float]]) -> Column:
            live = [x for x in options if x[2] > 0]
            if len(live) == 1:
                return F.lit(live[0][0])
            return F.array_min(F.array(*[F.struct(draw(n, w).alias("d"), F.lit(i).alias("i")) for i, n, w in live]))["i"]

        def total(leaves: Sequence[Leaf]) -> float:
            return sum(x.weight for x in leaves)

        def descend(leaves: Sequence[Leaf], name: str, levels: Sequence[str]) -> Column:
            groups = {}
            for x in leaves:
                groups.setdefault(getattr(x, levels[0]), []).append(x)
            chosen = pick([(i, f"{name}{i}", total(g)) for i, g in sorted(groups.items())])
            if len(levels) == 1:
                return chosen
            out: Column | None = None
            for i, g in sorted(groups.items()):
                if total(g) > 0:
                    below = descend(g, f"{name}{i}.", levels[1:])
                    out = F.when(chosen == i, below) if out is None else out.when(chosen == i, below)
            return out

        return descend(self.leaves, "", ("region", "rack", "shard")).cast("int")


def size_of(text: Column) -> Column:
    return F.coalesce(F.octet_length(text), F.lit(0)).cast("bigint") + F.lit(1)


def shard_documents(docs: DataFrame, tree: HashTree, *, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """Shard, slot and next placement of every document.

    Returns doc_id, size (UTF-8 bytes plus one; null text has none), text_crc32, law
    ``key``, shard, slot (gapless from 0 in each shard, by bucket and doc_id) and
    grown_shard (with one more shard). Only ids, sizes and checksums are shuffled;
    slots are counted per shard and bucket, so no task holds a shard. Repeated rows
    get slots of their own, a null id is placed like the empty string, an empty
    table gives an empty result, other columns are not read.
    """
    here, key = tree.place(F.col("doc_id")), F.col(doc_id).alias("doc_id")
    bucket = F.coalesce(F.pmod(F.col("doc_id"), F.lit(BUCKETS)), F.lit(0)).cast("int")
    ids = docs.select(key).select(here.alias("shard"), bucket.alias("bucket"))
    counts = ids.groupBy("shard", "bucket").agg(F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy("shard").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.select("shard", "bucket", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("start"))
    body = F.coalesce(F.col(text), F.lit(""))
    rows = docs.select(key, size_of(F.col(text)).alias("size"), F.crc32(body).alias("text_crc32")).select("*", here.alias("shard"), bucket.alias("bucket"), tree.grown().place(F.col("doc_id")).alias("grown_shard"))
    rank = F.row_number().over(Window.partitionBy("shard", "bucket").orderBy("doc_id", "size", "text_crc32")) - 1
    return (
        rows.withColumn("rank", rank)
        .join(starts, ["shard", "bucket"])
        .select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", (F.col("start") + F.col("rank")).cast("bigint").alias("slot"), "grown_shard")
    )
