"""Approximate nearest neighbours: a navigable small-world graph per shard.

Vectors are dealt to shards by a hash of their id. Each shard's graph has layers; a
vector's top layer is drawn from its id. A layer is one flat array of neighbour
positions, padded with -1. Vectors are inserted in batches: a batch searches the graph
so far (all its members at once, as arrays), compares its members with one another,
keeps diverse neighbours and links back. Queries visit every shard in blocks, and
each shard's best are merged.

Equal vectors of a shard are one node with several ids, so copies neither crowd the
neighbour lists nor hide one another. Largest inner product is made nearest by one more component, which brings all vectors
of a shard to the same length; a query has 0 there. Scores are inner products of the
original vectors in double precision.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


@dataclass
class Graph:
    """A shard's index. ``layers[0]`` has a row for each vector; row i of layer l > 0 is that of vector ``members[l][i]``."""

    ids: np.ndarray  # vector i has ids[starts[i]:starts[i + 1]], ascending
    starts: np.ndarray
    vectors: np.ndarray  # double, as given, all different
    layers: list[np.ndarray]
    members: list[np.ndarray]
    entry: int


def _augment(vectors: np.ndarray) -> np.ndarray:
    squares = (vectors * vectors).sum(1)
    return np.hstack((vectors, np.sqrt(np.maximum(squares.max() - squares, 0))[:, None])).astype(np.float32)


def _beam(points: np.ndarray, queries: np.ndarray, neighbours: np.ndarray, start: np.ndarray, width: int, at_once: int = 4) -> tuple[np.ndarray, np.ndarray]:
    """Best-first search of many queries at once; ``start``: positions (queries x s), -1 for none.
    Returns positions and similarities, best first."""
    q, n = len(queries), len(points)
    seen = np.zeros((q, n + 1), bool)
    rows = np.arange(q)[:, None]
    sims = np.where(start >= 0, np.einsum("qsd,qd->qs", points[start], queries), -np.inf)
    seen[rows, start] = True
    beam, score = np.full((q, width), -1), np.full((q, width), -np.inf, np.float32)
    keep = min(width, start.shape[1])
    order = np.argsort(-sims, axis=1)[:, :keep]
    beam[:, :keep], score[:, :keep] = np.take_along_axis(start, order, 1), np.take_along_axis(sims, order, 1)
    fresh = beam >= 0
    live = np.arange(q)
    while len(live):
        pick = np.argsort(np.where(fresh[live], -score[live], np.inf), axis=1)[:, :at_once]
        usable = np.take_along_axis(fresh[live], pick, 1)
        np.put_along_axis(f := fresh[live], pick, False, 1)
        nodes = np.where(usable, np.take_along_axis(beam[live], pick, 1), -1)
        near = np.where(nodes[:, :, None] >= 0, neighbours[nodes], -1).reshape(len(live), -1)
        near = np.where(seen[live[:, None], near], -1, near)
        near.sort(axis=1)  # a node that two of them name counts once
        near[:, 1:][near[:, 1:] == near[:, :-1]] = -1
        seen[live[:, None], near] = True
        seen[:, n] = False
        s = np.where(near >= 0, np.einsum("qsd,qd->qs", points[near], queries[live]), -np.inf).astype(np.float32)
        all_at, all_s = np.hstack((beam[live], near)), np.hstack((score[live], s))
        all_f = np.hstack((f, near >= 0))
        top = np.argpartition(-all_s, width - 1, axis=1)[:, :width]
        beam[live], score[live], fresh[live] = (np.take_along_axis(x, top, 1) for x in (all_at, all_s, all_f))
        live = live[fresh[live].any(1)]
    order = np.argsort(-score, axis=1, kind="stable")
    return np.take_along_axis(beam, order, 1), np.take_along_axis(score, order, 1)


def _diverse(points: np.ndarray, at: np.ndarray, sims: np.ndarray, most: int) -> np.ndarray:
    """Of candidates (rows; best first, -1 for none) those nearer to the centre than to any kept before; then the best others."""
    b, c = at.shape
    kept = np.full((b, most), -1)
    count = np.zeros(b, int)
    chosen = np.zeros((b, c), bool)
    vec = points[at]
    # All points have equal length, so nearer means a larger inner product.
    to_kept = np.full((b, c), -np.inf, np.float32)
    for j in range(c):
        ok = (at[:, j] >= 0) & (count < most) & (to_kept[:, j] < sims[:, j])
        who = np.flatnonzero(ok)
        if not len(who):
            continue
        kept[who, count[who]] = at[who, j]
        count[who] += 1
        chosen[who, j] = True
        to_kept[who] = np.maximum(to_kept[who], np.einsum("bcd,bd->bc", vec[who], vec[who, j]))
    for j in range(c):
        who = np.flatnonzero((at[:, j] >= 0) & ~chosen[:, j] & (count < most))
        kept[who, count[who]] = at[who, j]
        count[who] += 1
    return kept


def _link_back(points: np.ndarray, layer: np.ndarray, new: np.ndarray, chosen: np.ndarray) -> None:
    """Add the reverse of links from ``new`` to ``chosen``; full rows keep their most diverse."""
    most = layer.shape[1]
    src, dst = np.repeat(new, chosen.shape[1]), chosen.ravel()
    src, dst = src[dst >= 0], dst[dst >= 0]
    order = np.argsort(dst, kind="stable")
    src, dst = src[order], dst[order]
    nodes, first, count = np.unique(dst, return_index=True, return_counts=True)
    wide = int(count.max()) if len(count) else 0
    for lo in range(0, len(nodes), 2048):
        part = slice(lo, lo + 2048)
        extra = np.full((len(nodes[part]), wide), -1)
        for i in range(wide):
            has = count[part] > i
            extra[has, i] = src[first[part][has] + i]
        both = np.hstack((layer[nodes[part]], extra))
        sims = np.where(both >= 0, np.einsum("bcd,bd->bc", points[both], points[nodes[part]]), -np.inf)
        order = np.argsort(-sims, axis=1, kind="stable")
        both, sims = np.take_along_axis(both, order, 1), np.take_along_axis(sims, order, 1)
        room = (both >= 0).sum(1) <= most
        layer[nodes[part]] = np.where(room[:, None], both[:, :most], _diverse(points, both, sims, most))


def build(all_ids: np.ndarray, vectors: np.ndarray, *, m: int = 16, width: int = 64, batch: int = 256) -> Graph:
    """Graph of a shard: rows of up to 2m neighbours on the lowest layer, m above."""
    order = np.argsort(all_ids, kind="stable")
    all_ids, vectors = all_ids[order], np.ascontiguousarray(vectors[order]) + 0.0  # no negative zeros
    _, first, group = np.unique(vectors.view(f"V{vectors.shape[1] * 8}").ravel(), return_index=True, return_inverse=True)
    sizes = np.bincount(group, minlength=len(first))
    all_ids, starts = all_ids[np.argsort(group, kind="stable")], np.concatenate(([0], np.cumsum(sizes)))
    vectors, ids = vectors[first], all_ids[starts[:-1]]
    n = len(ids)
    points = _augment(vectors)
    u = np.array([(xxhash.xxh64_intdigest(int(i).to_bytes(8, "little", signed=True), 3) + 1) / 2**64 for i in ids])
    level = np.minimum((-np.log(u) / np.log(m)).astype(int), 6)
    order = np.lexsort((ids, -level))
    top = int(level.max())
    layers = [np.full((n, 2 * m if k == 0 else m), -1) for k in range(top + 1)]
    entry = int(order[0])
    done = 1
    while done < n:
        group = order[done : done + max(1, min(batch, done))]
        group = group[level[group] == level[group[0]]]  # a batch lies on the same layers
        own = int(level[group[0]])
        at = np.full((len(group), 1), entry)
        for k in range(top, -1, -1):
            if k > own:
                at, _ = _beam(points, points[group], layers[k], at[:, :1], 1, 1)
                continue
            found, sims = _beam(points, points[group], layers[k], at, width)
            at = found
            mates = points[group] @ points[group].T
            np.fill_diagonal(mates, -np.inf)
            few = min(m, len(group) - 1)
            if few:
                close = np.argpartition(-mates, few - 1, axis=1)[:, :few]
                found = np.hstack((found, group[close]))
                sims = np.hstack((sims, np.take_along_axis(mates, close, 1)))
            best = np.argsort(-sims, axis=1, kind="stable")
            chosen = _diverse(points, np.take_along_axis(found, best, 1), np.take_along_axis(sims, best, 1), m)
            layers[k][group, :m] = chosen
            _link_back(points, layers[k], group, chosen)
        done += len(group)
    members = [np.arange(n)] + [np.flatnonzero(level >= k) for k in range(1, top + 1)]
    return Graph(all_ids, starts, vectors, [layers[0], *(layers[k][members[k]] for k in range(1, top + 1))], members, entry)


def search(graph: Graph, queries: np.ndarray, k: int, width: int = 224) -> tuple[np.ndarray, np.ndarray]:
    """Ids (queries x k, -1 for none) and inner products in double precision, best first, ties to the smaller id."""
    n, points = len(graph.vectors), graph.vectors.astype(np.float32)
    asked = queries.astype(np.float32)
    at = np.full((len(queries), 1), graph.entry)
    for level in range(len(graph.layers) - 1, 0, -1):
        full = np.full((n, graph.layers[level].shape[1]), -1)
        full[graph.members[level]] = graph.layers[level]
        at, _ = _beam(points, asked, full, at[:, :1], 1, 1)
    at, _ = _beam(points, asked, graph.layers[0], at, max(width, k))
    score = np.where(at >= 0, np.einsum("qsd,qd->qs", graph.vectors[at], queries), -np.inf)
    # No more than the k smallest ids of a vector can be among the k best.
    counts = np.where(at >= 0, np.minimum(np.diff(graph.starts), k)[at], 0)
    wide = int(counts.max())
    ids = np.full((*at.shape, wide), np.iinfo(np.int64).max)
    for j in range(wide):
        has = counts > j
        ids[has, j] = graph.ids[graph.starts[at[has]] + j]
    ids, score = ids.reshape(len(at), -1), np.repeat(score, wide, axis=1)
    score[ids == np.iinfo(np.int64).max] = -np.inf
    order = np.lexsort((ids, -score), axis=1)[:, :k]
    ids, score = np.take_along_axis(ids, order, 1), np.take_along_axis(score, order, 1)
    return np.where(np.isinf(score), -1, ids), score


def usable(vector: Column) -> Column:
    """Not null, not empty, all components finite, not all zero."""
    good = F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf")))
    return F.coalesce(vector.isNotNull() & (F.size(vector) > 0) & good & F.exists(vector, lambda x: x != 0), F.lit(False))


INDEX = "dim int, shard int, ids binary, starts binary, vectors binary, levels int, widths binary, counts binary, members binary, neighbours binary, entry int"


def index(vectors: DataFrame, *, vec_id: str = "vec_id", vector: str = "embedding", rows: int = 8192) -> DataFrame:
    """One row per shard with its graph as flat arrays. All usable vectors are indexed; shards have about ``rows``."""
    slim = vectors.select(F.col(vec_id).cast("bigint").alias("id"), F.col(vector).cast("array<double>").alias("v")).where(F.col("id").isNotNull() & usable(F.col("v")))
    shards = max(1, -(-slim.count() // rows))
    slim = slim.select(F.size("v").alias("dim"), F.pmod(F.xxhash64("id"), F.lit(shards)).cast("int").alias("shard"), "id", "v")

    def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values("id", kind="stable")
        g = build(frame["id"].to_numpy(np.int64), np.stack(frame["v"].to_numpy()).astype(float))
        return pd.DataFrame([{
            "dim": key[0], "shard": key[1], "ids": g.ids.astype("<i8").tobytes(), "starts": g.starts.astype("<i8").tobytes(), "vectors": g.vectors.astype("<f8").tobytes(), "levels": len(g.layers),
            "widths": np.array([x.shape[1] for x in g.layers], "<i4").tobytes(), "counts": np.array([len(x) for x in g.members], "<i4").tobytes(),
            "members": np.concatenate(g.members).astype("<i4").tobytes(), "neighbours": np.concatenate([x.ravel() for x in g.layers]).astype("<i4").tobytes(), "entry": g.entry,
        }])

    return slim.groupBy("dim", "shard").applyInPandas(run, INDEX)


def load(row: pd.Series) -> Graph:
    """The graph of an index row."""
    ids, starts = np.frombuffer(row["ids"], "<i8"), np.frombuffer(row["starts"], "<i8")
    widths, counts = np.frombuffer(row["widths"], "<i4"), np.frombuffer(row["counts"], "<i4")
    flat, names = np.frombuffer(row["neighbours"], "<i4").astype(np.int64), np.frombuffer(row["members"], "<i4").astype(np.int64)
    stops, ends = np.cumsum(widths * counts), np.cumsum(counts)
    layers = [flat[e - w * c : e].reshape(c, w) for e, w, c in zip(stops, widths, counts, strict=True)]
    members = [names[e - c : e] for e, c in zip(ends, counts, strict=True)]
    return Graph(ids, starts, np.frombuffer(row["vectors"], "<f8").reshape(len(starts) - 1, -1), layers, members, int(row["entry"]))


def nearest(vectors: DataFrame, *, vec_id: str = "vec_id", vector: str = "embedding", every: int = 20, k: int = 20, rows: int = 8192, block: int = 256) -> DataFrame:
    """The ``k`` nearest others of every vector whose id is divisible by ``every``.

    Returns query_id, rank (from 1), vec_id, score; nearest first, ties to the smaller
    id. Vectors that are null, empty, zero or hold null or non-finite components, and
    rows without an id, take no part; vectors are compared with those of equal length
    only. An empty table gives an empty result, other columns are not read. A shard's
    task holds its graph and one block of queries.
    """
    graphs = index(vectors, vec_id=vec_id, vector=vector, rows=rows)
    asked = vectors.select(F.col(vec_id).cast("bigint").alias("id"), F.col(vector).cast("array<double>").alias("v")).where(F.col("id").isNotNull() & (F.col("id") % every == 0) & usable(F.col("v")))
    n = vectors.count()
    shards = max(1, -(-n // rows))
    asked = asked.select(F.size("v").alias("dim"), "id", "v", F.pmod(F.xxhash64("id", F.lit(1)), F.lit(max(1, -(-n // (every * block))))).cast("int").alias("block"))
    blocks = asked.groupBy("dim", "block").agg(F.collect_list(F.struct("id", "v")).alias("queries"))  # about ``block`` rows each, by a hash
    sent = blocks.select("dim", F.explode(F.sequence(F.lit(0), F.lit(shards - 1))).alias("shard"), "block", "queries")
    both = graphs.withColumn("block", F.lit(-1)).unionByName(sent, allowMissingColumns=True)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        graph, of = None, None
        for frame in frames:
            for row in frame.to_dict("records"):
                if row["block"] < 0:
                    graph, of = load(row), (row["dim"], row["shard"])
                    continue
                if of != (row["dim"], row["shard"]):
                    continue  # no vectors there
                ids = np.array([q["id"] for q in row["queries"]], np.int64)
                found, score = search(graph, np.array([q["v"] for q in row["queries"]], float), k + 1)
                out = pd.DataFrame({"query_id": np.repeat(ids, found.shape[1]), "vec_id": found.ravel(), "score": score.ravel()})
                yield out[~np.isinf(score.ravel()) & (out["query_id"] != out["vec_id"])]

    found = both.repartition(max(1, shards), "dim", "shard").sortWithinPartitions("dim", "shard", "block").mapInPandas(run, "query_id long, vec_id long, score double")
    best = Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
