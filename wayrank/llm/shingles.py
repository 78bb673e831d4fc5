"""Near copies by the resemblance of their sets of word shingles.

Texts are near copies if the Jaccard similarity of their shingle sets reaches a bound.
Candidates come first from SimHash: fingerprints of the shingle sets are linked within a
few bits by vantage-point trees, and what the links reach is a bucket. For texts that are
farther apart in bits than the trees can tell from chance (similarity 0.8 is some ten of
64), banded least hashes give further buckets: two texts share a band with the similarity
to the power of the hashes in a band. A bucket of many texts is dealt out in chunks that
all hold the bucket's least text, so no task grows with a group. In a chunk every pair
that is not yet linked is compared by its whole shingle sets, so each link is exact.
Buckets whose texts are then still in several groups are dealt out once more, so that
every two of their texts from different groups meet (``_across``); what can be missed is
a pair that neither the trees nor a band bring together.
"""

from __future__ import annotations

from functools import cache

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from wayrank.llm import simhash
from wayrank.llm.common import cut, per_text, row_of
from wayrank.llm.components import components

#: Keys that may be broadcast (some sixteen bytes each).
MOST_SENT = 500_000


def words_of(text: str | None) -> list[bytes]:
    """Words of a text, A-Z lower-cased."""
    return (text or "").encode("utf-8", "surrogatepass").lower().split()


def shingles(parts: list[bytes], words: int = 5) -> np.ndarray:
    """Sorted distinct hashes of the shingles; a text of fewer words is one shingle."""
    if not parts:
        return np.zeros(0, np.uint64)
    joined, stops, digest = b" ".join(parts), [-1], xxhash.xxh64_intdigest
    for p in parts:
        stops.append(stops[-1] + len(p) + 1)
    n, words = max(1, len(parts) - words + 1), min(words, len(parts))
    return np.unique(np.fromiter((digest(joined[stops[i] + 1 : stops[i + words]]) for i in range(n)), np.uint64, n))


def alike(a: np.ndarray, b: np.ndarray, least: float = 0.8) -> bool:
    """Whether the Jaccard similarity of two shingle sets is at least ``least``."""
    if min(len(a), len(b)) < least * max(len(a), len(b)) - 1e-9:
        return False
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both >= least * (len(a) + len(b) - both) - 1e-9


@cache
def _draws(n: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(seed)
    return rng.integers(0, 2**63, n, np.uint64) * np.uint64(2) + np.uint64(1), rng.integers(0, 2**63, n, np.uint64)


def bands_of(hashes: np.ndarray, bands: int, rows: int, seed: int) -> np.ndarray:
    """One key per band, as signed longs; none without shingles."""
    if not len(hashes):
        return np.zeros(0, np.int64)
    times, plus = _draws(bands * rows, seed)
    least = np.full(bands * rows, np.iinfo(np.uint64).max, np.uint64)
    for i in range(0, len(hashes), 256):
        np.minimum(least, (hashes[i : i + 256, None] * times + plus).min(axis=0), out=least)
    keys = [xxhash.xxh64_intdigest(x.tobytes(), k) for k, x in enumerate(least.reshape(bands, rows))]
    return np.array(keys, np.uint64).view(np.int64)


def _key(parts: list[bytes]) -> int:
    return xxhash.xxh64_intdigest(b" ".join(parts)) - 2**63


def mark_of(text: Column) -> Column:
    """What tells texts apart: two hashes, 96 bits together."""
    return F.struct(F.xxhash64(text).alias("a"), F.hash(text).alias("b"))


def _sized(df: DataFrame) -> DataFrame:
    """Broadcast if it has few rows."""
    return F.broadcast(df) if df.count() <= MOST_SENT else df


def by_trees(prints: DataFrame) -> DataFrame:
    """(fp, band) of every fp in ``prints`` (fp, sim: SimHash as a signed long): the bucket is what links of the trees reach."""
    near = cut(components(simhash.links(prints.select("sim").distinct(), "sim")))
    reached = prints.select("fp", "sim").join(_sized(near), F.col("sim") == F.col("node"), "left")
    return reached.select("fp", F.xxhash64(F.lit("trees"), F.coalesce("root", "sim")).alias("band"))


def _roots(slim: DataFrame, read: DataFrame, words: int, least: float, chunk: int) -> DataFrame:
    """(fp, root) of every fp in ``slim`` (fp, mark, bands), root null without near copies; ``read`` (mark, text) gives the shingle sets of candidates.

    Candidates' texts are found again by their mark, which is no Python function, so
    that texts are read by workers once to be signed and, candidates only, once more.
    """
    prints = cut(slim.groupBy("fp").agg(F.first("bands").alias("bands"), F.first("sim").alias("sim"), F.min("mark").alias("mark")))
    met = by_trees(prints).unionByName(prints.select("fp", F.explode("bands").alias("band")))
    many = met.groupBy("band").agg(F.count(F.lit(1)).alias("n"), F.min("fp").alias("least")).where("n > 1")
    part = F.pmod(F.xxhash64("fp", "band"), F.ceil(F.col("n") / F.lit(chunk)).cast("bigint"))
    chunks = met.join(many, "band").groupBy("band", "least", part.alias("part")).agg(F.collect_set("fp").alias("fps"))
    # Texts that meet in several bands are compared once.
    chunks = chunks.select(F.array_sort(F.array_union("fps", F.array("least"))).alias("fps")).where(F.size("fps") > 1).distinct()
    asked = cut(chunks.select(F.xxhash64("fps").alias("chunk"), F.explode("fps").alias("fp")))
    need = cut(asked.select("fp").distinct().join(prints.select("fp", "mark"), "fp"))
    keyed = read.select("mark", "text").join(_sized(need), "mark").select("fp", "text")
    sets = cut(keyed.dropDuplicates(["fp"]).select("fp", per_text(F.col("text"), "binary", lambda t: shingles(words_of(t), words).tobytes()).alias("set")))

    def link(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values("fp")
        fps, every, root, out = frame["fp"].tolist(), [np.frombuffer(s, np.uint64) for s in frame["set"]], list(range(len(frame))), []

        def find(i: int) -> int:
            while root[i] != i:
                i = root[i] = root[root[i]]
            return i

        for i in range(len(fps)):
            for j in range(i):
                if find(i) != find(j) and alike(every[i], every[j], least):
                    root[find(i)] = find(j)
                    out.append((fps[i], fps[j]))
        return pd.DataFrame(out, columns=["a", "b"], dtype=np.int64)

    links = asked.join(sets, "fp").groupBy("chunk").applyInPandas(link, "a long, b long")
    roots = cut(components(links))
    wide = cut(met.join(many.where(F.col("n") > chunk).select("band"), "band"))
    more = None if wide.isEmpty() else cut(_across(wide, roots, sets, least, chunk))
    if more is not None and not more.isEmpty():
        roots = components(more.unionByName(roots.select(F.col("node").alias("a"), F.col("root").alias("b"))))
    return prints.select("fp").join(roots.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "root")


def _across(wide: DataFrame, roots: DataFrame, sets: DataFrame, least: float, chunk: int) -> DataFrame:
    """Links (a, b) that buckets ``wide`` (fp, band) still lack: all pairs of texts in different groups (``roots``: node, root) are compared.

    Buckets of the same texts are one. A bucket is dealt out in parts of about ``chunk``
    texts, large groups in parts of their own, and parts meet two by two, but for those
    of one group: a giant group costs its strays a visit each, not all its pairs.
    """
    sole = wide.join(roots.withColumnRenamed("node", "fp"), "fp", "left").select("band", "fp", F.coalesce("root", "fp").alias("root"))
    same = [F.count(F.lit(1)).alias("n"), F.bit_xor(F.xxhash64("fp")).alias("x"), F.bit_xor(F.xxhash64("fp", F.lit(1))).alias("y")]
    open_ = sole.groupBy("band").agg(*same, F.min("root").alias("low"), F.max("root").alias("high")).where("low < high")
    sole = cut(sole.join(_sized(cut(open_.groupBy("n", "x", "y").agg(F.min("band").alias("band")))).select("band"), "band"))
    groups = cut(sole.groupBy("band", "root").agg(F.count(F.lit(1)).alias("n")))
    few = groups.where(F.col("n") < chunk).groupBy("band").agg(F.sum("n").alias("mixed"))
    groups = cut(groups.join(few, "band", "left").withColumn("own", F.when(F.col("n") >= chunk, F.col("root"))))
    spread = F.when(F.col("own").isNull(), F.pmod(F.xxhash64("root", "band"), F.ceil(F.col("mixed") / F.lit(chunk)))).otherwise(F.pmod(F.xxhash64("fp", "band"), F.ceil(F.col("n") / F.lit(chunk))))
    dealt = cut(sole.join(_sized(groups), ["band", "root"]).select("band", "fp", "root", "own", spread.alias("part")))
    parts = cut(dealt.select("band", "own", "part").distinct().select("*", F.xxhash64("own", "part").alias("at")))
    one, two = parts.select("band", F.col("own").alias("own1"), F.col("at").alias("one")), parts.select("band", F.col("own").alias("own2"), F.col("at").alias("two"))
    meet = one.join(two, "band").where("one <= two and (own1 is null or own2 is null or own1 <> own2)")
    meet = meet.select("band", F.xxhash64("band", "one", "two").alias("chunk"), F.explode(F.array_distinct(F.array("one", "two"))).alias("at"))
    asked = meet.join(dealt.select("band", "fp", "root", F.xxhash64("own", "part").alias("at")), ["band", "at"]).select("chunk", "at", "fp", "root")

    def link(frame: pd.DataFrame) -> pd.DataFrame:
        fps, every, at = frame["fp"].tolist(), [np.frombuffer(s, np.uint64) for s in frame["set"]], frame["at"].to_numpy()
        group, out, alone = frame["root"].to_numpy().copy(), [], len(frame["at"].unique()) == 1
        for i in range(len(fps)):
            for j in range(i):
                if group[i] != group[j] and (alone or at[i] != at[j]) and alike(every[i], every[j], least):
                    group[group == group[i]] = group[j]
                    out.append((fps[i], fps[j]))
        return pd.DataFrame(out, columns=["a", "b"], dtype=np.int64)

    return asked.join(sets, "fp").groupBy("chunk").applyInPandas(link, "a long, b long")


def _least(first: DataFrame, roots: DataFrame, out: str) -> DataFrame:
    """(fp, out): of ``first`` (fp, first) the least value of each group. Groups, one row each,
    are broadcast up to a bound, so that a giant one is no hot key."""
    rooted = cut(first.join(roots, "fp"))
    least = cut(rooted.where("root is not null").groupBy("root").agg(F.min("first").alias("least")))
    return rooted.join(_sized(least), "root", "left").select("fp", F.when(F.col("root").isNull(), F.col("first")).otherwise(F.col("least")).alias(out))


def _signed(read: DataFrame, words: int, bands: int, rows: int, seed: int) -> DataFrame:
    """``read`` without the text, with fp (hash of the words), sim (SimHash of the shingle set) and bands."""

    def sign(text: str | None) -> tuple[int, int, list[int]]:
        parts = words_of(text)
        hashes = shingles(parts, words)
        return _key(parts), (simhash.of_hashes(hashes) ^ simhash.SIGN) - simhash.SIGN, bands_of(hashes, bands, rows, seed).tolist()

    signed = per_text(F.col("text"), "struct<fp: bigint, sim: bigint, bands: array<bigint>>", sign)
    keep = [c for c in read.columns if c != "text"]
    return cut(read.select(*keep, signed.alias("signed")).select(*keep, "signed.*"))


def near_groups(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", words: int = 5, least: float = 0.8, bands: int = 24, rows: int = 6, chunk: int = 64, seed: int = 9) -> DataFrame:
    """doc_id, fp (signed long: hash of the words) and component_id of every document.

    The component is the least doc_id that pairs of similarity ``least`` or more reach,
    itself included. Texts of the same words, none included, are one. Repeated rows stay,
    a null id counts only if its group has no other, an empty table gives an empty
    result, other columns are not read.
    """
    read = docs.select(F.col(doc_id).alias("doc_id"), mark_of(F.col(text)).alias("mark"), F.col(text).alias("text"))
    slim = _signed(read, words, bands, rows, seed)
    named = _least(slim.groupBy("fp").agg(F.min("doc_id").alias("first")), _roots(slim, read, words, least, chunk), "component_id")
    return slim.select("doc_id", "fp").join(named, "fp").select("doc_id", "fp", "component_id")


def keep_one(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", words: int = 5, least: float = 0.8, bands: int = 24, rows: int = 6, chunk: int = 64, seed: int = 9) -> DataFrame:
    """``docs`` with one row of each group of near copies: that with the least id, nulls
    last, and of several the one with the least hash of the text.

    Rows are told apart by id and text: different texts with one id or without any are
    different documents, each kept unless its own text has a near copy that is. Of rows
    that are alike in both one stays. Texts without words are one group. An empty table
    gives an empty result; all columns come through, whatever their names. Keys of
    dropped rows are broadcast up to ``MOST_SENT``, beyond it rows are joined to them.
    """
    mark = mark_of(F.col(text))
    read = docs.select(F.col(doc_id).alias("id"), mark.alias("mark"), F.col(text).alias("text"))
    slim = _signed(read, words, bands, rows, seed)
    own = F.struct(F.col("id").isNull().alias("no_id"), "id", "mark")
    # The least row of each text, then of each group: partial aggregates, however large a group is.
    kept = _least(slim.groupBy("fp").agg(F.min(own).alias("first")), _roots(slim, read, words, least, chunk), "kept")
    keys = slim.groupBy("fp", "id", "mark").agg(F.count(F.lit(1)).alias("n")).join(kept, "fp")
    stays = F.col("id").eqNullSafe(F.col("kept.id")) & (F.col("mark") == F.col("kept.mark"))
    keys = cut(keys.where(~stays | (F.col("n") > 1)).select(F.col("id").alias("key_id"), F.col("mark").alias("key_mark"), stays.alias("stays")))
    whole = docs.select(F.col(doc_id).alias("id"), mark.alias("mark"), row_of(docs).alias("row"))
    same = F.col("id").eqNullSafe(F.col("key_id")) & (F.col("mark") == F.col("key_mark"))
    out = whole.join(_sized(keys), same, "left_anti")
    repeated = keys.where("stays")
    if not repeated.isEmpty():
        out = out.unionByName(whole.join(_sized(repeated), same, "left_semi").dropDuplicates(["id", "mark"]))
    return out.select("row.*")
