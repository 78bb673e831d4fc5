"""Toxicity by weak supervision.

Voters are lexicon words and word beginnings found by how much more often toxic than
other labelled texts hold them, and patterns of shouting and address. Each fires on a
text or stays silent. A generative model of the votes, fitted by expectation maximisation
over labelled and unlabelled texts (labels anchor it), estimates how often each voter
fires on either class, and from what co-occurs beyond that, how far voters repeat one
another; repeated evidence counts less. Its posteriors are the labels that a logistic
regression on the voters' hits is trained on, and that classifier scores all texts.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import ahocorasick
import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from wayrank.llm.common import hash_bound, held_out, per_text

WORDS = re.compile(r"[^\W\d_]+")
# What the pattern voters look for.
#: Lengths of the word beginnings that may become voters.
STEMS = (4, 5, 6)
PATTERNS = {
    "shouting": re.compile(r"(?:\b[^\W\d_a-zà-þ]{4,}\b[^\w]+){4,}"),
    "exclaiming": re.compile(r"!{2,}"),
    "addressing": re.compile(r"\byou(?:'re| are)\b|\bdu bist\b|\btu es\b|\beres\b", re.I),
    "masking": re.compile(r"[^\W\d_][*@#$]{1,6}[^\W\d_]"),
    "stretching": re.compile(r"([^\W\d_])\1{3}"),
    "commanding": re.compile(r"\b(?:shut up|get lost|go away|halt(?:'s| die) |hau ab|tais[- ]toi|va-t'en|cállate|lárgate)", re.I),
    "hating": re.compile(r"\b(?:hate|despise|hasse|verachte|déteste|méprise|odio|desprecio)\b", re.I),
}


def features(text: str | None) -> set[str]:
    """Words, and word beginnings followed by ``*``."""
    words = set(WORDS.findall((text or "").lower()))
    return words | {f"{w[:n]}*" for w in words for n in STEMS if len(w) >= n}


@dataclass(frozen=True)
class Voters:
    """Lexicon (words and ``stem*``) and pattern voters."""

    lexicon: tuple[str, ...]
    patterns: tuple[str, ...] = tuple(PATTERNS)
    _at: dict = field(default_factory=dict, compare=False, repr=False)

    def __getstate__(self) -> dict:
        return {"lexicon": self.lexicon, "patterns": self.patterns, "_at": {}}

    def __setstate__(self, state: dict) -> None:
        self.__dict__.update(state)

    def __len__(self) -> int:
        return len(self.lexicon) + len(self.patterns)

    def hits(self, text: str | None) -> np.ndarray:
        """How often each voter finds its word or pattern in the whole text."""
        out, text = np.zeros(len(self)), text or ""
        if self.lexicon:
            if "a" not in self._at:
                a = ahocorasick.Automaton()
                for i, w in enumerate(self.lexicon):
                    stem = w.rstrip("*")
                    a.add_word(stem, (*a.get(stem, ()), (i, len(stem), w.endswith("*"))))
                a.make_automaton()
                self._at["a"] = a
            low = text.lower()
            for end, found in self._at["a"].iter(low):
                for i, n, is_stem in found:
                    start = end - n + 1
                    if (not start or not low[start - 1].isalpha()) and (is_stem or end + 1 == len(low) or not low[end + 1].isalpha()):
                        out[i] += 1
        for j, name in enumerate(self.patterns):
            out[len(self.lexicon) + j] = 1.0 if PATTERNS[name].search(text) else 0.0
        return out


def _evidence(t: np.ndarray, o: np.ndarray, base: float) -> np.ndarray:
    """Log likelihood ratio of a feature that t toxic and o other texts hold, where toxic ones have the share ``base``."""
    p = np.clip(t / np.maximum(t + o, 1), 1e-12, 1 - 1e-12)
    ratio = t * np.log(p / base) + o * np.log((1 - p) / (1 - base))
    return np.where(p > base, ratio, 0.0)


def choose_lexicon(rows: list[tuple[str, int, int]], toxic: int, other: int, most: int = 384, lift: float = 12.0, among: float = 1e6) -> tuple[str, ...]:
    """Candidates from (feature, toxic texts, other texts): those with lift and with
    more evidence than chance gives the best of ``among`` features, most evidence first."""
    if not rows:
        return ()
    t, o = (np.array([r[i] for r in rows], float) for i in (1, 2))
    found = _evidence(t, o, toxic / (toxic + other))
    high = ((t + 0.2) / (toxic + 1)) / ((o + 0.2) / (other + 1)) >= lift
    order = sorted(np.flatnonzero(high & (found >= np.log(among))), key=lambda i: (-found[i], -len(rows[i][0]), rows[i][0]))
    return tuple(rows[i][0] for i in order[:most])


def narrow_lexicon(names: tuple[str, ...], fired: np.ndarray, y: np.ndarray) -> list[int]:
    """Greedy cover: of the candidates (columns) those that stay evidence for toxic texts
    (y = 1) when a text counts 0.3 times as much for each chosen one that it holds already;
    the rest only come along in texts that are toxic anyway. Of a word and its
    beginnings one is chosen."""
    stems = [n.rstrip("*") for n in names]
    barred = np.zeros(len(names), bool)
    out, weight, other = [], (y == 1).astype(float), (y == 0).sum()
    o, least = fired[y == 0].sum(0), 2 + 1.5 * np.log(max(1, fired.shape[1]))
    while len(out) < fired.shape[1] and weight.sum() > 0:
        found = _evidence(weight @ fired, o, weight.sum() / (weight.sum() + other))
        found[barred] = 0
        best = int(np.argmax(found))
        if found[best] < least:
            break
        out.append(best)
        barred |= np.array([n.startswith(stems[best]) or stems[best].startswith(n) for n in stems])
        weight[fired[:, best] > 0] *= 0.3
    return sorted(out)


@dataclass(frozen=True)
class LabelModel:
    """Chances that voters fire on other (0) and toxic (1) texts, weights for repeated evidence, share of toxic texts."""

    fires: np.ndarray
    weight: np.ndarray
    prior: float

    def posterior(self, votes: np.ndarray) -> np.ndarray:
        p = np.clip(self.fires, 1e-4, 1 - 1e-4)
        fired, silent = np.log(p[1] / p[0]), np.log((1 - p[1]) / (1 - p[0]))
        # The strongest vote counts in full, those that repeat it by their weights.
        first = np.maximum(votes * ((1 - self.weight) * fired), 0).max(axis=1, initial=0.0)
        z = votes @ (self.weight * (fired - silent)) + first + (self.weight * silent).sum() + np.log(self.prior / (1 - self.prior))
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def fit_label_model(votes: np.ndarray, labels: np.ndarray, rounds: int = 25, clamp: bool = True) -> LabelModel:
    """votes: 0/1 per text and voter; labels: 1, 0 or -1 where unknown.

    Known labels are where posteriors start; with ``clamp`` they stay what they are, else
    the model judges these texts like others from the second round on.
    """
    known = labels >= 0
    start = labels[known].mean() if known.any() else 0.1
    post = np.where(known, labels, np.where(votes.sum(1) >= 1, 0.7, 0.02)).astype(float)
    weight = np.ones(votes.shape[1])
    model = None
    for _ in range(rounds):
        on = np.stack([((1 - post) @ votes + 0.05) / ((1 - post).sum() + 1), (post @ votes + 0.5) / (post.sum() + 1)])
        # Correlation within the toxic class beyond independence: voters that fire together share one vote.
        v = (votes - on[1]) * np.sqrt(post)[:, None]
        cov = v.T @ v / max(post.sum(), 1.0)
        sd = np.sqrt(np.maximum(np.diag(cov), 1e-9))
        excess = np.clip(cov / np.outer(sd, sd), 0, 1)
        np.fill_diagonal(excess, 1.0)
        weight = 1 / np.where(excess > 0.3, excess, 0).sum(1).clip(1)
        model = LabelModel(on, weight, float(np.clip(post.mean() if not known.all() else start, 1e-3, 0.999)))
        new = np.where(known & clamp, labels, model.posterior(votes))
        if np.abs(new - post).max() < 1e-6:
            break
        post = new
    return model


@dataclass(frozen=True)
class Model:
    voters: Voters
    labels: LabelModel | None
    coef: np.ndarray
    bias: float

    def score(self, text: str | None) -> float:
        if not len(self.coef):
            return 0.0
        z = float(_design(self.voters.hits(text)[None], len(self.voters.lexicon))[0] @ self.coef + self.bias)
        return float(1 / (1 + np.exp(-np.clip(z, -30, 30))))


def _design(hits: np.ndarray, lexicon: int) -> np.ndarray:
    """Features of the classifier: what fires, whether any lexicon voter fires, and how many."""
    words = hits[:, :lexicon].sum(1, keepdims=True)
    return np.hstack((np.minimum(hits, 1), words > 0, np.log1p(words)))


def train_linear(x: np.ndarray, y: np.ndarray, ridge: float = 0.05, rounds: int = 40) -> tuple[np.ndarray, float]:
    """Logistic regression on soft labels by Newton's method."""
    a = np.hstack((x, np.ones((len(x), 1))))
    w, penalty = np.zeros(a.shape[1]), np.full(a.shape[1], ridge)
    penalty[-1] = 1e-3
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        step = np.linalg.solve((a * (p * (1 - p))[:, None]).T @ a + np.diag(penalty), a.T @ (y - p) - penalty * w)
        w += step * min(1.0, 4 / max(np.abs(step).max(), 1e-9))
        if np.abs(step).max() < 1e-6:
            break
    return w[:-1], float(w[-1])


def fit(docs: DataFrame, labels: DataFrame, *, doc_id: str = "doc_id", text: str = "text", toxic: str = "toxic", sample: int = 6000, unlabelled: int = 6000, features_seen: int = 20_000, most: int = 384, clamp: bool = True) -> Model:
    """Learn from at most ``sample`` labelled texts of each class and about ``unlabelled``
    others, chosen by a hash, all outside the held-out fold.

    Of rows with one id the text with the least hash teaches. These bounds, the
    ``features_seen`` (those that toxic texts hold the most beyond others) and the ``most``
    lexicon candidates made of them limit what the driver learns from; scoring reads all
    texts, whole, with whatever was learned.
    """
    spark = docs.sparkSession
    slim = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text")).where(~held_out(F.col("doc_id")))
    marks = labels.where(F.col(toxic).isin(0, 1) & F.col(doc_id).isNotNull()).select(F.col(doc_id).alias("doc_id"), F.col(toxic).cast("int").alias("y")).where(~held_out(F.col("doc_id")))
    marks = marks.groupBy("doc_id").agg(F.max("y").alias("y"))
    order = F.xxhash64(F.col("doc_id").cast("string"))
    chosen = [(r["doc_id"], r["y"]) for y in (0, 1) for r in marks.where(F.col("y") == y).orderBy(order, "doc_id").limit(sample).collect()]
    n = [sum(1 for _, y in chosen if y == c) for c in (0, 1)]
    if not all(n):
        return Model(Voters((), ()), None, np.zeros(0), 0.0)
    # 2 * sample rows at most; as an Arrow table they need no Python workers of another kind.
    known = F.broadcast(spark.createDataFrame(pa.table({"doc_id": pa.array([d for d, _ in chosen], pa.int64()), "y": pa.array([y for _, y in chosen], pa.int32())})))

    def count(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        seen = (Counter(), Counter())
        for frame in frames:
            for body, y in zip(frame["text"], frame["y"], strict=True):
                seen[y].update(features(body))
        names = list(seen[0].keys() | seen[1].keys())
        for i in range(0, len(names), 50_000):
            part = names[i : i + 50_000]
            yield pd.DataFrame({"f": part, "t": [seen[1][f] for f in part], "o": [seen[0][f] for f in part]})

    one = slim.join(known, "doc_id").groupBy("doc_id").agg(F.min_by("text", F.xxhash64("text")).alias("text"), F.min("y").alias("y"))
    labelled = one.withColumn("same", F.xxhash64("text")).dropDuplicates(["same", "y"])  # copies are no further evidence
    least = max(3, 0.002 * n[1])
    rows = labelled.select("text", "y").mapInPandas(count, "f string, t long, o long").groupBy("f").agg(F.sum("t").alias("t"), F.sum("o").alias("o")).where(F.col("t") >= least)
    rows = rows.orderBy(((F.col("t") + 0.2) / (F.col("o") + 0.2)).desc(), "f").limit(features_seen).collect()
    voters = Voters(choose_lexicon([(r["f"], r["t"], r["o"]) for r in rows], n[1], n[0], most))

    def vote(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            yield pd.DataFrame({"y": frame["y"], "hits": [np.minimum(voters.hits(t), 255).astype(np.uint8).tobytes() for t in frame["text"]]})

    total = slim.count()
    mark = F.xxhash64("doc_id", "text")  # of rows alike in both one is enough
    some = slim.withColumn("mark", mark).where(F.col("mark") <= F.lit(hash_bound(unlabelled / max(total, 1)))).join(known, "doc_id", "left_anti").dropDuplicates(["mark"])
    votes = labelled.select("text", "y").unionByName(some.select("text", F.lit(-1).alias("y"))).mapInPandas(vote, "y int, hits binary").collect()
    votes = sorted((r["y"], bytes(r["hits"])) for r in votes)
    if not {0, 1} <= {y for y, _ in votes}:
        return Model(Voters((), ()), None, np.zeros(0), 0.0)
    hits = np.frombuffer(b"".join(h for _, h in votes), np.uint8).reshape(len(votes), len(voters))
    fired, y = (hits > 0).astype(np.float32), np.array([v[0] for v in votes])
    kept = narrow_lexicon(voters.lexicon, fired[:, : len(voters.lexicon)], y)
    columns = [*kept, *range(len(voters.lexicon), len(voters))]
    voters, fired, hits = Voters(tuple(voters.lexicon[i] for i in kept)), fired[:, columns].astype(float), hits[:, columns].astype(float)
    model = fit_label_model(fired, y, clamp=clamp)
    coef, bias = train_linear(_design(hits, len(voters.lexicon)), model.posterior(fired))
    return Model(voters, model, coef, bias)


def score_column(model: Model, text: Column) -> Column:
    return per_text(text, "double", model.score)


def score(docs: DataFrame, labels: DataFrame, *, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, held_out, score and predicted for every document.

    Scores depend on the text alone; null is the empty text. Labels that are null or
    not 0 or 1 teach nothing, of several for one id the highest counts; without both
    classes all scores are 0. Repeated rows stay, an empty table gives an empty
    result, other columns are not read.
    """
    model = fit(docs, labels, doc_id=doc_id, text=text)
    got = docs.select(F.col(doc_id).alias("doc_id"), held_out(F.col(doc_id)).alias("held_out"), score_column(model, F.col(text)).alias("score"))
    return got.withColumn("predicted", (F.col("score") >= 0.5).cast("int"))
