"""SimHash near-duplicates with vantage-point trees.

Fingerprints are 64-bit SimHashes of word shingles. Two fingerprints that differ in
at most ``r`` bits differ in at most ``r // blocks`` bits within at least one of
``blocks`` equal parts of the word. For each part one vantage-point tree splits the
space of that part: an inner node has a vantage point and a radius; a fingerprint is
at home inside or outside the ball. Because of the triangle inequality a partner
within ``s`` bits of it (in that part) can be on the other side only if its distance
to the vantage point is within ``s`` of the boundary, so only such boundary cases
visit the other side as well. A leaf is a shard: its visitors are compared with those
at home, the same way again by smaller trees, until few are left, and all 64 bits of
those. Every pair within ``r`` bits therefore meets in a leaf.

The trees are built from a bounded sample of fingerprints; their depth follows the
number of distinct ones. A leaf emits no pairs but a spanning forest of those it
found, so a group of copies of any size costs a link per member.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from wayrank.llm.common import cut, per_text
from wayrank.llm.components import components
from wayrank.session import sized


#: The highest of 64 bits: unsigned numbers become signed ones by it.
SIGN = 1 << 63


def of_hashes(h: np.ndarray) -> int:
    """The bits that are 1 in over half the hashes; 0 without any."""
    n, ones = len(h), np.zeros(64, np.int64)
    for i in range(0, n, 65536):
        bits = np.unpackbits(h[i : i + 65536].astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        ones += bits.sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > n, bitorder="little").view("<u8")[0])


def fingerprint(text: str | None, words: int = 4, seed: int = 42) -> int:
    """SimHash of the word shingles of a text, A-Z lower-cased; 0 without words."""
    parts = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not parts:
        return 0
    n = max(1, len(parts) - words + 1)
    joined, ends = b" ".join(parts), np.cumsum(np.fromiter(map(len, parts), np.int64, len(parts)) + 1)
    starts = (ends[:n] - np.fromiter(map(len, parts[:n]), np.int64, n) - 1).tolist()
    stops = (ends[min(words, len(parts)) - 1 :] - 1).tolist()
    digest = xxhash.xxh64_intdigest
    h = np.fromiter((digest(joined[i:j], seed) for i, j in zip(starts, stops, strict=True)), np.uint64, n)
    return of_hashes(h)


def fingerprint_column(text: Column, words: int = 4, seed: int = 42) -> Column:
    """The fingerprint as a signed long."""
    return per_text(text, "bigint", lambda t: (fingerprint(t, words, seed) ^ SIGN) - SIGN)


def parts_of(blocks: int) -> list[np.uint64]:
    """Masks of the parts of a word."""
    edges = [64 * i // blocks for i in range(blocks + 1)]
    return [np.uint64(((1 << (b - a)) - 1) << a) for a, b in zip(edges, edges[1:], strict=False)]


def _split(values: np.ndarray, rng: np.random.Generator) -> tuple[int, int, np.ndarray] | None:
    """A vantage point, a radius and distances, so that about half the values are inside; None if all are alike."""
    for _ in range(4):
        at = values[rng.integers(len(values))]
        d = np.bitwise_count(values ^ at)
        lo, hi = int(d.min()), int(d.max())
        if lo < hi:
            counts = np.cumsum(np.bincount(d, minlength=hi + 1))
            radius = int(np.argmin(np.abs(counts[:hi] - len(values) / 2)))
            return int(at), radius, d
    return None


def grow_tree(sample: np.ndarray, depth: int, seed: int) -> list[tuple[int, int, int, int]]:
    """Nodes (vantage, radius, inside, outside); a child below 0 is leaf ``-child - 1``."""
    rng, nodes, leaves = np.random.default_rng(seed), [], [0]

    def leaf() -> int:
        leaves[0] += 1
        return -leaves[0]

    def grow(values: np.ndarray, left: int) -> int:
        cut_at = _split(values, rng) if left and len(values) >= 8 else None
        if cut_at is None:
            return leaf()
        at, radius, d = cut_at
        k = len(nodes)
        nodes.append((at, radius, 0, 0))
        nodes[k] = (at, radius, grow(values[d <= radius], left - 1), grow(values[d > radius], left - 1))
        return k

    grow(sample, depth)
    return nodes


def descend(nodes: list[tuple[int, int, int, int]], values: np.ndarray, slack: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(index, leaf, home) of every leaf that a value lives in or visits."""
    if not nodes:
        return np.arange(len(values)), np.zeros(len(values), np.int64), np.ones(len(values), bool)
    out, todo = [], [(0, np.arange(len(values)), np.ones(len(values), bool))]
    while todo:
        k, who, home = todo.pop()
        if not len(who):
            continue
        if k < 0:
            out.append((who, np.full(len(who), -k - 1, np.int64), home))
            continue
        at, radius, inside, outside = nodes[k]
        d = np.bitwise_count(values[who] ^ np.uint64(at)).astype(np.int64)
        near, far = d <= radius + slack, d > radius - slack
        todo.append((inside, who[near], home[near] & (d[near] <= radius)))
        todo.append((outside, who[far], home[far] & (d[far] > radius)))
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))


class Forest:
    """Union-find over positions, by arrays."""

    def __init__(self, n: int) -> None:
        self.root = np.arange(n)

    def join(self, a: np.ndarray, b: np.ndarray) -> None:
        while len(a):
            a, b = self.find(a), self.find(b)
            keep = a != b
            a, b = a[keep], b[keep]
            np.minimum.at(self.root, np.maximum(a, b), np.minimum(a, b))

    def find(self, a: np.ndarray) -> np.ndarray:
        while True:
            up = self.root[a]
            if np.array_equal(up, self.root[up]):
                return up
            self.root = self.root[self.root]
            a = up


def link_leaf(values: np.ndarray, home: np.ndarray, mask: np.uint64, slack: int, bits: int, small: int = 192, seed: int = 1) -> tuple[np.ndarray, np.ndarray]:
    """A spanning forest, as (value, value), of the pairs of one at home and any other within ``bits``."""
    rng, forest, part = np.random.default_rng(seed), Forest(len(values)), values & mask
    todo = [(np.flatnonzero(home), np.arange(len(values)))]
    while todo:
        here, ask = todo.pop()
        if not len(here) or not len(ask):
            continue
        cut_at = _split(part[here], rng) if len(here) > small else None
        if cut_at is None:
            step = max(1, 2_000_000 // len(here))
            for i in range(0, len(ask), step):
                x, y = np.nonzero(np.bitwise_count(values[ask[i : i + step], None] ^ values[here]) <= bits)
                x, y = ask[i + x], here[y]
                forest.join(x[x != y], y[x != y])
            continue
        at, radius, d = cut_at
        e = np.bitwise_count(part[ask] ^ np.uint64(at)).astype(np.int64)
        todo.append((here[d <= radius], ask[e <= radius + slack]))
        todo.append((here[d > radius], ask[e > radius - slack]))
    root = forest.find(np.arange(len(values)))
    linked = np.flatnonzero(root != np.arange(len(values)))
    return values[linked], values[root[linked]]


def links(prints: DataFrame, fp: str = "fp", *, bits: int = 4, blocks: int = 3, sample: int = 8192, leaf: int = 4096, seed: int = 5) -> DataFrame:
    """Links (a, b) that span all pairs of distinct fingerprints within ``bits``.

    ``prints`` must be distinct longs. ``sample`` bounds what the trees are built
    from, ``leaf`` is the number of fingerprints at home in a leaf that the depth
    aims at; neither changes which pairs are found.
    """
    n = prints.count()
    known = [r[0] for r in prints.orderBy(F.xxhash64(F.col(fp), F.lit(seed)), fp).limit(sample).collect()]
    values = np.array(known, np.int64).view(np.uint64)
    depth = max(0, int(np.ceil(np.log2(max(1, n) / leaf))))
    masks, slack = parts_of(blocks), bits // blocks
    trees = [grow_tree(values & m, depth, seed + i) for i, m in enumerate(masks)] if len(values) else [[]] * blocks

    def deal(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            v = frame[fp].to_numpy(np.int64).view(np.uint64)
            for i, (m, tree) in enumerate(zip(masks, trees, strict=True)):
                who, at, home = descend(tree, v & m, slack)
                yield pd.DataFrame({"tree": np.full(len(who), i, np.int32), "leaf": at, "fp": v[who].view(np.int64), "home": home})

    def join(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        a, b = link_leaf(frame["fp"].to_numpy(np.int64).view(np.uint64), frame["home"].to_numpy(bool), masks[key[0]], slack, bits)
        return pd.DataFrame({"a": a.view(np.int64), "b": b.view(np.int64)})

    dealt = prints.select(F.col(fp).alias(fp)).mapInPandas(deal, "tree int, leaf long, fp long, home boolean")
    return dealt.groupBy("tree", "leaf").applyInPandas(join, "a long, b long")


def near_groups(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", words: int = 4, bits: int = 4) -> DataFrame:
    """doc_id, fp (signed long) and component_id of every document.

    The component is the least doc_id that links of at most ``bits`` differing bits
    reach, itself included. Texts without words (null, empty) have fingerprint zero
    and link like any other. Repeated rows stay, a null id counts only if its group
    has no other, an empty table gives an empty result, other columns are not read.
    Copies are one fingerprint; only fingerprints and ids are shuffled.
    """
    slim = cut(docs.select(F.col(doc_id).alias("doc_id"), fingerprint_column(F.col(text), words).alias("fp")))
    prints = cut(slim.groupBy("fp").agg(F.min("doc_id").alias("first")))
    roots = components(links(prints.select("fp"), bits=bits))
    # Only linked fingerprints have a root; groups, one row each, are broadcast up to a bound, so a giant one is no hot key.
    rooted = cut(prints.join(roots.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "first", "root"))
    least = cut(rooted.where("root is not null").groupBy("root").agg(F.min("first").alias("least")))
    named = rooted.join(sized(least), "root", "left").select("fp", F.when(F.col("root").isNull(), F.col("first")).otherwise(F.col("least")).alias("component_id"))
    return slim.join(named, "fp").select("doc_id", "fp", "component_id")
