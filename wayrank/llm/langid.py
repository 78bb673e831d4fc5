"""Language identification by nearest centroids.

A text is a TF-IDF vector of hashed letter n-grams (one to three letters, words set
apart by a space), scaled to length one. Each language has several centroids, found
by spherical k-means over its vectors. A text has the language of the centroid with
the largest cosine and is rejected if that cosine is far below what texts of its
length and of known language reach.
"""

from __future__ import annotations

import functools
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from wayrank.llm.common import hash_bound, held_out, per_text

#: Length of the hashed vectors.
DIM = 8192
UNKNOWN = "und"
#: No letters are assigned from here on.
LAST = 0x323FF


@functools.cache
def _letters() -> tuple[np.ndarray, np.ndarray]:
    """For code points below LAST (the last is no letter and stands for all above): is it a
    letter; its lower case (where that is one code point)."""
    is_letter = np.fromiter((chr(i).isalpha() for i in range(LAST + 1)), bool, LAST + 1)
    lower = np.arange(LAST + 1, dtype=np.uint32)
    for i in np.flatnonzero(is_letter).tolist():
        if len(x := chr(i).lower()) == 1:
            lower[i] = ord(x)
    return is_letter, lower


def ngrams(text: str | None) -> tuple[np.ndarray, np.ndarray, int]:
    """Hashed n-grams of the whole text (ascending), their counts, and the number of letters."""
    is_letter, lower = _letters()
    codes = np.frombuffer((text or "").encode("utf-32-le", "surrogatepass"), "<u4")
    codes = np.minimum(codes, LAST)
    letter = is_letter[codes]
    n = int(letter.sum())
    if not n:
        return np.zeros(0, np.int64), np.zeros(0), 0
    keep = letter | np.concatenate(([False], letter[:-1]))
    c = np.where(letter, lower[codes], 32)[keep].astype(np.uint64)
    c = np.concatenate((np.array([32], np.uint64), c, np.array([32], np.uint64)))
    one = c * np.uint64(0x9E3779B97F4A7C15)
    two = (one[:-1] ^ (one[:-1] >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9) + one[1:]
    three = (two[:-1] ^ (two[:-1] >> np.uint64(31))) * np.uint64(0x94D049BB133111EB) + one[2:]
    counts = np.zeros(DIM, np.int64)
    for h in (one, two, three):
        h = (h ^ (h >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
        counts += np.bincount((h >> np.uint64(64 - DIM.bit_length() + 1)).astype(np.int64), minlength=DIM)
    at = np.flatnonzero(counts)
    return at, counts[at].astype(float), n


@dataclass(frozen=True)
class Model:
    langs: tuple[str, ...]  # of each centroid
    centroids: np.ndarray  # rows of length one
    idf: np.ndarray
    floors: np.ndarray  # least cosine by log2 of the number of letters

    def weigh(self, at: np.ndarray, counts: np.ndarray) -> np.ndarray:
        v = np.log1p(counts) * self.idf[at]
        return v / max(np.linalg.norm(v), 1e-12)

    def predict(self, text: str | None) -> tuple[str, float, bool]:
        """Language, cosine in [0, 1] and whether the text is rejected; ties to the first language."""
        at, counts, n = ngrams(text)
        if not n or not self.langs:
            return UNKNOWN, 0.0, True
        cosine = self.centroids[:, at] @ self.weigh(at, counts)
        best = int(np.argmax(cosine))
        score = float(min(1.0, max(0.0, cosine[best])))
        return self.langs[best], score, bool(score < self.floors[_bin(n)])


def _bin(letters: int) -> int:
    return min(15, letters.bit_length() - 1)


def _cluster(x: np.ndarray, k: int, rounds: int = 12) -> np.ndarray:
    """Spherical k-means; the first centre is the mean, each further one the row farthest from those so far."""
    centres = x.mean(0, keepdims=True)
    while len(centres) < k:
        centres = np.vstack((centres, x[np.argmin((x @ centres.T).max(1))]))
    for _ in range(rounds):
        near = (x @ centres.T).argmax(1)
        centres = np.vstack([x[near == j].sum(0) if (near == j).any() else centres[j] for j in range(k)])
        centres /= np.maximum(np.linalg.norm(centres, axis=1, keepdims=True), 1e-12)
    return centres


def fit(docs: DataFrame, *, text: str = "text", lang: str = "lang", key: str = "doc_id", sample: int = 3000, clusters: int = 3, slack: float = 0.5) -> Model:
    """Learn from rows with a language: at most about ``sample`` texts, in equal
    parts by language, chosen by a hash of key and text, of rows alike in both one. Texts
    without letters teach nothing.
    """
    known = docs.where(F.col(lang).isNotNull() & (F.col(lang) != UNKNOWN)).select(F.col(lang).alias("lang"), F.xxhash64(F.col(key).cast("string"), F.col(text)).alias("h"), F.col(text).alias("text"))
    sizes = {r["lang"]: r["count"] for r in known.groupBy("lang").count().orderBy("lang").limit(sample).collect()}
    if not sizes:
        return Model((), np.zeros((0, DIM)), np.ones(DIM), np.zeros(16))
    each = max(1, sample // len(sizes))
    # The least hashes: a share of all rows that holds about ``each`` of a language.
    bound = F.lit(None).cast("long")
    for name, n in sizes.items():
        bound = F.when(F.col("lang") == name, F.lit(hash_bound(each / n))).otherwise(bound)

    def vectors(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            rows = [(name, *ngrams(body)) for name, body in zip(frame["lang"], frame["text"], strict=True)]
            rows = [r for r in rows if r[3]]
            yield pd.DataFrame({"lang": [r[0] for r in rows], "at": [r[1].astype("<u2").tobytes() for r in rows], "counts": [r[2].astype("<u4").tobytes() for r in rows], "n": [r[3] for r in rows]})

    chosen = known.where(F.col("h") <= bound).dropDuplicates(["lang", "h"]).select("lang", "text")
    got = chosen.mapInPandas(vectors, "lang string, at binary, counts binary, n long").collect()
    got = sorted(got, key=lambda r: (r["lang"], bytes(r["at"]), bytes(r["counts"])))
    df, rows = np.zeros(DIM), {}
    for r in got:
        at = np.frombuffer(r["at"], "<u2").astype(np.int64)
        df[at] += 1
        rows.setdefault(r["lang"], []).append((at, np.frombuffer(r["counts"], "<u4"), r["n"]))
    idf = (np.log((1 + len(got)) / (1 + df)) + 1).astype(np.float32)
    langs, centroids, floors = [], [], np.full(16, np.inf)
    for name in sorted(rows):  # one language's vectors at a time are dense
        x = np.zeros((len(rows[name]), DIM), np.float32)
        for v, (at, c, _) in zip(x, rows[name], strict=True):
            v[at] = np.log1p(c) * idf[at]
        x /= np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-12)
        own = _cluster(x, max(1, min(clusters, len(x) // 8)))
        for best, (_, _, n) in zip((x @ own.T).max(1), rows[name], strict=True):
            floors[_bin(n)] = min(floors[_bin(n)], float(best))
        langs += [name] * len(own)
        centroids.append(own)
    floors = np.minimum.accumulate(floors[::-1])[::-1] * slack
    floors[np.isinf(floors)] = floors[np.isfinite(floors)].max() if np.isfinite(floors).any() else 0.0
    return Model(tuple(langs), np.vstack(centroids).astype(np.float32) if centroids else np.zeros((0, DIM), np.float32), idf, floors)


def predict_column(model: Model, text: Column) -> Column:
    """Struct of lang, score and rejected for a text column."""

    return per_text(text, "struct<lang: string, score: double, rejected: boolean>", model.predict)


def identify(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", lang: str = "lang") -> DataFrame:
    """doc_id, held_out, lang_pred, score and rejected for every document.

    Learns from rows outside the held-out fold, predicts from the text alone. Null
    texts and texts without letters are ``und`` with score 0, as is everything if no
    row teaches a language. Repeated rows stay, an empty table gives an empty result,
    other columns are not read.
    """
    slim = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"), F.col(lang).alias("lang"))
    model = fit(slim.where(~held_out(F.col("doc_id"))))
    got = slim.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), predict_column(model, F.col("text")).alias("p"))
    return got.select("doc_id", "held_out", F.col("p.lang").alias("lang_pred"), F.col("p.score").alias("score"), F.col("p.rejected").alias("rejected"))
