"""Document fingerprints from prefix polynomial hashes.

``Prefixes`` holds, for two prime moduli, the running sums of code points times
powers of a base. Any span's hash is a difference of two entries, shifted to a common
power, so span equality takes constant time and a longest common extension takes a
binary search. A fingerprint is the text's length and hash, the hashes of beginnings
and endings at fixed lengths that grow by an eighth (a ladder on which a common
beginning or end is found by binary search from the fingerprints alone), and the least
hashes among all spans of 32 code points. The likeness of two fingerprints is 1 for
equal texts, or else the larger of the share of the longer text that common beginning
and end cover, and the resemblance of the two samples of spans.
"""

from __future__ import annotations

import functools
import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wayrank.llm.common import width

#: Primes below 2**31, and bases.
MODULI = (2147483647, 2147483629)
BASES = (911382323, 972663749)
#: Length of sampled spans, and how many are kept.
SPAN, SAMPLE = 32, 32


@functools.cache
def _powers(which: int, size: int) -> np.ndarray:
    """base**i modulo the prime, for i below ``size`` (a power of two)."""
    p = np.ones(1, np.uint64)
    m, b = MODULI[which], BASES[which]
    while len(p) < size:
        p = np.concatenate((p, p * np.uint64(pow(b, len(p), m)) % np.uint64(m)))
    return p


def _powers_to(which: int, n: int) -> np.ndarray:
    return _powers(which, max(1024, 1 << max(0, n - 1).bit_length()))


def codes_of(text: str | None) -> np.ndarray:
    return np.frombuffer((text or "").encode("utf-32-le", "surrogatepass"), "<u4")


class Prefixes:
    """Prefix hashes of a text: ``sums[k][i]`` is that of its first i code points."""

    def __init__(self, codes: np.ndarray) -> None:
        self.n = len(codes)
        self.sums = []
        for k, m in enumerate(MODULI):
            terms = (codes.astype(np.uint64) + np.uint64(1)) * _powers_to(k, self.n)[: self.n] % np.uint64(m)
            self.sums.append(np.concatenate((np.zeros(1, np.uint64), np.cumsum(terms, dtype=np.uint64) % np.uint64(m))))

    def span(self, start: int | np.ndarray, length: int | np.ndarray, at: int, k: int) -> np.ndarray:
        """Hash of spans, as if they began at position ``at`` (at least every start)."""
        m, start = np.uint64(MODULI[k]), np.asarray(start)
        raw = (self.sums[k][start + length] + m - self.sums[k][start]) % m
        return raw * _powers_to(k, at + 1)[at - start] % m

    def whole(self) -> tuple[int, int]:
        return int(self.sums[0][-1]), int(self.sums[1][-1])


def same_span(a: Prefixes, i: int, b: Prefixes, j: int, length: int) -> bool:
    """Are the spans of a length at i in a and at j in b equal?"""
    at = max(i, j)
    return all(int(a.span(i, length, at, k)) == int(b.span(j, length, at, k)) for k in range(2))


def common_extension(a: Prefixes, i: int, b: Prefixes, j: int) -> int:
    """The longest length for which the spans at i in a and at j in b are equal."""
    low, high = 0, min(a.n - i, b.n - j)
    while low < high:
        mid = (low + high + 1) // 2
        low, high = (mid, high) if same_span(a, i, b, j, mid) else (low, mid - 1)
    return low


def rungs(n: int) -> np.ndarray:
    """Lengths at which beginnings and endings are hashed: each about an eighth more than the one before."""
    out, x = [], 1
    while x <= n:
        out.append(x)
        x += max(1, x // 8)
    return np.array(out, np.int64)


@dataclass(frozen=True)
class Fingerprint:
    n: int
    hash: tuple[int, int]
    head: np.ndarray
    tail: np.ndarray
    spans: np.ndarray

    def __str__(self) -> str:
        parts = ("".join(f"{int(x):08x}" for x in part) for part in (self.head, self.tail, self.spans))
        return ".".join((f"{self.n:x}", f"{self.hash[0]:08x}{self.hash[1]:08x}", *parts))

    @staticmethod
    def parse(text: str) -> Fingerprint:
        n, whole, *parts = text.split(".")
        head, tail, spans = (np.array([int(p[i : i + 8], 16) for i in range(0, len(p), 8)], np.uint64) for p in parts)
        return Fingerprint(int(n, 16), (int(whole[:8], 16), int(whole[8:], 16)), head, tail, spans)


def fingerprint(codes: np.ndarray) -> Fingerprint:
    """Fingerprint of a text given by its code points; the empty text has empty ladders."""
    p, at = Prefixes(codes), rungs(len(codes))
    n, m0 = p.n, np.uint64(MODULI[0])
    head = p.sums[1][at] if n else np.zeros(0, np.uint64)
    # Endings have other powers; all are brought to those of the text's end.
    tail = p.span(n - at, at, n, 1) if n else np.zeros(0, np.uint64)
    # As an ending's hash must not depend on what stands before, position n counts as 0.
    if n:
        tail = tail * np.uint64(pow(pow(BASES[1], n, MODULI[1]), -1, MODULI[1])) % np.uint64(MODULI[1])
    if n < SPAN:
        spans = np.array([p.whole()[0]], np.uint64) if n else np.zeros(0, np.uint64)
    else:
        first = np.arange(n - SPAN + 1)
        raw = p.span(first, SPAN, n - SPAN, 0) * np.uint64(pow(pow(BASES[0], n - SPAN, MODULI[0]), -1, MODULI[0])) % m0
        mixed = ((raw * np.uint64(0x9E3779B97F4A7C15)) ^ (raw >> np.uint64(13))) * np.uint64(0xD6E8FEB86659FD93) >> np.uint64(32)
        few = np.unique(np.partition(mixed, 8 * SAMPLE)[: 8 * SAMPLE]) if len(mixed) > 8 * SAMPLE else np.unique(mixed)
        if len(few) < SAMPLE < len(mixed):
            few = np.unique(mixed)
        spans = few[:SAMPLE]
    return Fingerprint(n, p.whole(), head, tail, spans)


def _common(a: np.ndarray, b: np.ndarray) -> int:
    """Length of the longest rung at which two ladders agree, by binary search."""
    low, high = 0, min(len(a), len(b))
    while low < high:
        mid = (low + high + 1) // 2
        low, high = (mid, high) if a[mid - 1] == b[mid - 1] else (low, mid - 1)
    return int(_ladder(low)[-1]) if low else 0


@functools.cache
def _ladder(count: int) -> np.ndarray:
    out = [1]
    while len(out) < count:
        out.append(out[-1] + max(1, out[-1] // 8))
    return np.array(out)


def likeness(a: Fingerprint, b: Fingerprint) -> float:
    """From 0 to 1; 1 for equal texts, two empty ones among them."""
    if a.n == b.n and a.hash == b.hash:
        return 1.0
    if not a.n or not b.n:
        return 0.0
    ends = min(1.0, (_common(a.head, b.head) + _common(a.tail, b.tail)) / max(a.n, b.n))
    union = np.union1d(a.spans, b.spans)[:SAMPLE]
    both = np.isin(union, a.spans, assume_unique=True) & np.isin(union, b.spans, assume_unique=True)
    return float(min(max(ends, both.mean()), 0.999))


def fingerprint_documents(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", parts: int | None = None) -> DataFrame:
    """Fingerprints of every text, of its edited text, and how like they and the next
    document's are.

    The next document is the next in descending doc_id, after the last the first; the
    edited text has the last half of the code points replaced by the first as many (or
    all) of the next one. Rows are dealt out in ranges of their order; each range also
    gets the row that follows its last. Of rows with one id, or without any, which come
    last, the order is by a hash of the text and then the text, so that many such rows
    lie in several ranges. Null text is empty, an empty table gives an empty result,
    other columns are not read.
    """
    spark = docs.sparkSession
    n = parts or max(1, width(spark))
    # Ascending: no id is last, the highest id first (a number's complement turns the order round), then the text's hash.
    place = F.struct(F.col("doc_id").isNull().alias("none"), F.coalesce(F.bitwise_not("doc_id"), F.lit(0)).alias("back"), F.xxhash64("text").alias("mark"))
    read = docs.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    spread = read.select(place.alias("place")).repartitionByRange(n, "place").groupBy(F.spark_partition_id().alias("p")).agg(F.min("place").alias("head"))
    heads = sorted(tuple(r["head"]) for r in spread.collect()) or [(True, 0, 0)]  # one place for each range
    starts = F.array(*[F.struct(F.lit(a).alias("none"), F.lit(b).cast("bigint").alias("back"), F.lit(c).cast("bigint").alias("mark")) for a, b, c in heads])
    # Range k goes from heads[k] to before heads[k + 1]; the row at heads[k + 1] also comes to it, as the follower of its last.
    own = F.greatest(F.size(F.filter(starts, lambda h: h <= F.col("place"))) - 1, F.lit(0))
    follows = F.array_position(starts, F.col("place"))  # from 1; 0 if it starts no range
    before = F.when(follows == 1, F.lit(len(heads) - 1)).otherwise((follows - 2).cast("int"))
    home = F.array(F.struct(own.cast("int").alias("part"), F.lit(0).alias("extra")))
    both = F.when(follows > 0, F.concat(home, F.array(F.struct(before.cast("int").alias("part"), F.lit(1).alias("extra"))))).otherwise(home)
    rows = read.withColumn("place", place).withColumn("to", F.explode(both)).select("to.part", "to.extra", "place", "doc_id", "text")
    dealt = rows.repartitionById(len(heads), F.col("part")).sortWithinPartitions("part", "extra", "place", "text")

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        last, part = None, None
        for frame in frames:
            out = []
            for here, extra, key, body in zip(frame["part"], frame["extra"], frame["key"], frame["text"], strict=True):
                if here != part:
                    last, part = None, here
                if extra and last is None:
                    continue
                codes = codes_of(body)
                now = (key, codes, fingerprint(codes))
                if last is not None:
                    out.append(_edited(*last, codes, now[2]))
                last = None if extra else now
            yield pd.DataFrame(out, columns=names).astype({"doc_id": "Int64"})

    names = ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]
    # A long column with nulls would come as doubles, which lose digits.
    return dealt.select("part", "extra", F.col("doc_id").cast("string").alias("key"), "text").mapInPandas(run, "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")


def _edited(key: str | None, codes: np.ndarray, own: Fingerprint, after: np.ndarray, after_print: Fingerprint) -> tuple:
    half = len(codes) // 2
    new = np.concatenate((codes[: len(codes) - half], after[:half]))
    new_print = fingerprint(new)
    sha = hashlib.sha256(new.astype("<u4").tobytes().decode("utf-32-le", "surrogatepass").encode("utf-8", "surrogatepass")).hexdigest()
    return None if key is None else int(key), len(codes), sha, str(own), str(new_print), likeness(own, new_print), likeness(own, after_print)
