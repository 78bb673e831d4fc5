"""Best-fit packing with matching of large items.

Only lengths decide where a piece fits, and there are at most ``capacity`` lengths.
So the documents are counted by length, the plan is made for those counts, and each
piece finds its place in the plan by its rank among the pieces of its length:

* pieces above a third of the capacity go at most two to a sequence: from the
  longest on, each is matched with the longest partner that still fits;
* shorter pieces, longest first, go to the sequence with the least gap that holds
  them, or else to a new one.

Sequences with equal gaps are handled as ranges, a placement as (length, ranks,
first sequence, offset), so the plan's size depends on the capacity and not on the
number of documents.
"""

from __future__ import annotations

import base64
import functools
import json
import zlib
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from wayrank.llm.common import cut, width

#: Buckets within a length, by which its pieces are ranked, at least.
BUCKETS = 64


@dataclass(frozen=True)
class Placement:
    length: int
    rank: int  # the first of ``count`` ranks
    count: int
    sequence: int
    offset: int


def plan(counts: dict[int, int], capacity: int) -> list[Placement]:
    """Where ``counts[length]`` pieces of each length go; sequences are numbered from 0."""
    left = {n: c for n, c in sorted(counts.items()) if c > 0}
    if any(not 0 < n <= capacity for n in left):
        raise ValueError("a piece must have 1 to capacity tokens")
    used: dict[int, int] = dict.fromkeys(left, 0)
    out: list[Placement] = []
    gaps: dict[int, list[tuple[int, int]]] = {}  # gap: ranges (first sequence, count)
    made = 0

    def put(length: int, count: int, sequence: int, offset: int) -> None:
        out.append(Placement(length, used[length], count, sequence, offset))
        used[length] += count
        left[length] -= count

    def free(gap: int, sequence: int, count: int) -> None:
        if count and gap:
            gaps.setdefault(gap, []).append((sequence, count))

    large = sorted((n for n in left if 3 * n > capacity), reverse=True)
    for n in large:
        while left[n]:
            mate = next((m for m in large if m <= capacity - n and left[m] and (m != n or left[m] > 1)), None)
            count = left[n] if mate is None else left[n] // 2 if mate == n else min(left[n], left[mate])
            put(n, count, made, 0)
            if mate is not None:
                put(mate, count, made, n)
            free(capacity - n - (mate or 0), made, count)
            made += count
    for n in sorted((n for n in left if 3 * n <= capacity), reverse=True):
        while left[n]:
            gap = min((g for g in gaps if g >= n), default=None)
            if gap is None:
                count = -(-left[n] // (capacity // n))
                free(capacity, made, count)
                made += count
                continue
            first, have = gaps[gap].pop()
            if not gaps[gap]:
                del gaps[gap]
            count = min(have, left[n])
            put(n, count, first, capacity - gap)
            free(gap - n, first, count)
            free(gap, first + count, have - count)
    return out


@functools.cache
def _quick(name: str):  # noqa: ANN202
    """The vocabulary's ranks, and the special tokens' strings of the JSON file."""
    from wayrank import _tokenizer_assets
    import tiktoken

    rows = open(_tokenizer_assets.path(f"{name}.tiktoken"), "rb").read().splitlines()  # noqa: SIM115
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, rows)}
    with open(_tokenizer_assets.path(f"{name}.json"), encoding="utf-8") as f:
        body = f.read()
    added, _ = json.JSONDecoder().raw_decode(body, body.index("[", body.index('"added_tokens"')))  # the vocabulary isn't parsed
    special = tuple(t["content"] for t in added)
    return tiktoken.Encoding(name, pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={}), special


@functools.cache
def _full(name: str):  # noqa: ANN202
    """The tokenizer of the JSON file; some 50 MB, loaded by a worker that meets a special token's string."""
    from wayrank import _tokenizer_assets
    from tokenizers import Tokenizer

    return Tokenizer.from_file(_tokenizer_assets.path(f"{name}.json"))


def encode(text: str | None, name: str = "byte_bpe_50k") -> list[int]:
    """Ids as the tokenizer's JSON file gives them, without added special tokens.

    The same vocabulary's ranks give the same ids in a quarter of the time; a text
    that holds a special token's string goes through the JSON file itself.
    """
    quick, special = _quick(name)
    text = text or ""
    if any(s in text for s in special):
        return _full(name).encode(text, add_special_tokens=False).ids
    return quick.encode_ordinary(text)


def pieces_of(ids: np.ndarray, capacity: int) -> Iterator[tuple[int, int]]:
    """(start, length) of the pieces: the first has what is left over, the others the capacity."""
    n = len(ids)
    first = n % capacity or min(n, capacity)
    yield 0, first
    for start in range(first, n, capacity):
        yield start, capacity


def cut_documents(docs: DataFrame, doc_id: str, text: str, capacity: int, name: str, end: int) -> DataFrame:
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cols: tuple[list, ...] = ([], [], [], [], [])
            for key, body in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                ids = np.array([*encode(body.as_py(), name), end], "<u4")
                for i, (start, length) in enumerate(pieces_of(ids, capacity)):
                    for c, x in zip(cols, (key, i, start, length, zlib.crc32(ids[start : start + length].tobytes())), strict=True):
                        c.append(x)
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], ["doc_id", "piece", "start", "length", "ids_crc32"])

    slim = docs.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.col(text).alias("text"))
    return slim.mapInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long")


def pack(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", capacity: int = 1024, tokenizer: str = "byte_bpe_50k", end: int = 2) -> DataFrame:
    """Pieces of all documents with their sequence and offset.

    A document is its ids and the id ``end``; longer ones than ``capacity`` are cut,
    the first piece being the shorter one. Null text is empty (one id). Repeated rows
    are packed each, an empty table gives an empty result, other columns are not
    read. Text is read and tokenized once; then only slim rows move.
    """
    slim = cut_documents(docs, doc_id, text, capacity, tokenizer, end)
    buckets = max(BUCKETS, width(docs.sparkSession))
    slim = slim.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(buckets)).cast("int"))
    slim = cut(slim)
    counted = cut(slim.groupBy("length", "bucket").agg(F.count(F.lit(1)).alias("n")))  # at most capacity x buckets rows
    counts = {r["length"]: r["n"] for r in counted.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    ends = np.array([(p.length, p.rank, p.count, p.sequence, p.offset) for p in plan(counts, capacity)], np.int64).reshape(-1, 5)
    spark = docs.sparkSession
    rows = spark.createDataFrame(pa.table({n: ends[:, i] for i, n in enumerate(("length", "rank0", "count", "sequence0", "offset"))}))
    places = rows.groupBy("length").agg(F.array_sort(F.collect_list(F.struct("rank0", "count", "sequence0", "offset"))).alias("places"))
    before = Window.partitionBy("length").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    starts = counted.select("length", "bucket", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    rank = F.row_number().over(Window.partitionBy("length", "bucket").orderBy("doc_id", "piece", "ids_crc32")) - 1
    ranked = slim.withColumn("own", rank).join(starts, ["length", "bucket"]).withColumn("rank", F.col("base") + F.col("own"))
    at = F.filter("places", lambda p: (p["rank0"] <= F.col("rank")) & (F.col("rank") < p["rank0"] + p["count"]))[0]
    placed = ranked.join(F.broadcast(places), "length").withColumn("at", at)  # a row per length
    return placed.select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("at.sequence0") + F.col("rank") - F.col("at.rank0")).alias("sequence_id"), F.col("at.offset").alias("offset"))
