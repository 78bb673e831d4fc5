"""Top-k trajectories over the grid indexes: FA, TA and the bulk form.

FA and TA advance all queries together in rounds of growing pages of their lists. In a
round each query's pages meet in one group, whose size the page bounds: there its arrays
tell how far the scheme can have come at most, and so which distances are still missing;
these random accesses are one join for all queries; then a second look at the arrays gives
the stop, the answers and the costs. Queries that don't stop within their pages go on. The
counts are those of the sequential schemes, whatever the pages are. Lists that are longer
than a group may be are finished by the set forms of ``merge``.
"""

from __future__ import annotations

import pickle
from collections.abc import Callable, Sequence
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wayrank.operators import merge
from wayrank.operators.distance import summed
from wayrank.operators.exact import ranked
from wayrank.operators.gridindex import GridIndex, at_hand, in_cells, lookup_distance, nearest_candidate, page_of, traj_stream
from wayrank.session import checkpointed

#: Random accesses of one round that may be broadcast to the index.
FEW_PAIRS = 500_000
#: Entries of a query's pages that may meet in one group.
MOST_PAGE = 4_000_000
#: Answers of a round that the driver may hold, to hand them on as a local table.
MOST_ANSWERS = 200_000


@dataclass(frozen=True)
class Found:
    """Answers (query_id, rank, traj_id, dist) and costs (query_id, depth, seq_access, rand_access, seen)."""

    answers: DataFrame
    costs: DataFrame


@dataclass
class Page:
    """What a query has read: per id the first rank and value in each list, and the sum of each whole round."""

    ids: np.ndarray
    ranks: np.ndarray  # ids x lists; NEVER where a list has not shown the id
    vals: np.ndarray  # nan there
    tau: np.ndarray
    ended: bool
    stop: int = 0

    @property
    def first(self) -> np.ndarray:
        return self.ranks.min(axis=1)

    def scores(self) -> np.ndarray:
        return _in_order(self.vals)

    def reach(self, score: np.ndarray, ties: str) -> np.ndarray:
        """The first round whose sum is at least (``strict``: above) a score; one more than there are if none is."""
        return np.searchsorted(self.tau, score, "left" if ties == "any" else "right") + 1


NEVER = np.iinfo(np.int64).max


def _in_order(vals: np.ndarray) -> np.ndarray:
    """Sums over the lists in their order, as everywhere."""
    out = np.zeros(len(vals))
    for j in range(vals.shape[1]):
        out = out + vals[:, j]
    return out


def read_page(i: np.ndarray, rank: np.ndarray, id_: np.ndarray, val: np.ndarray, m: int, ended: bool) -> Page:
    ids, who = np.unique(id_, return_inverse=True)
    ranks, vals = np.full((len(ids), m), NEVER), np.full((len(ids), m), np.nan)
    back = np.argsort(-rank, kind="stable")  # an id's first entry is written last
    ranks[who[back], i[back]], vals[who[back], i[back]] = rank[back], val[back]
    whole = int(np.bincount(i, minlength=m).min())
    rounds = np.zeros((whole, m))
    within = rank <= whole
    rounds[rank[within] - 1, i[within]] = val[within]
    return Page(ids, ranks, vals, np.maximum.accumulate(_in_order(rounds)), ended)


def released(lb: np.ndarray, i: np.ndarray, val: np.ndarray, id_: np.ndarray, upto: int, m: int) -> tuple[np.ndarray, np.ndarray, bool]:
    """Of entries in a grid list's pages: which ones no later entry can precede, their ranks by distance, and whether all lists have ended."""
    count = np.bincount(i, minlength=m)
    last = np.full(m, -np.inf)
    np.maximum.at(last, i, lb)
    last[count < upto] = np.inf
    out = np.flatnonzero(val <= last[i])
    out = out[np.lexsort((id_[out], val[out], i[out]))]
    first = np.flatnonzero(np.r_[True, i[out][1:] != i[out][:-1]]) if len(out) else np.zeros(0, int)
    length = np.diff(np.r_[first, len(out)])
    return out, np.arange(len(out)) - np.repeat(first, length) + 1, bool((count < upto).all())


def plan_ta(p: Page, k: int, ties: str) -> np.ndarray:
    """Ids (positions) whose scores TA may need: those seen by a round at which it has stopped for certain.

    Scores that the page tells in full give an upper limit of the k-th best; TA has stopped
    once a round's sum reaches it and the ids that give it have been seen.
    """
    first, full = p.first, np.flatnonzero(~np.isnan(p.vals).any(axis=1))
    score = p.scores()[full]
    best = full[np.lexsort((first[full], score))[:k]]
    if len(best) == k:
        limit = p.scores()[best].max()
        rounds = int(p.reach(np.array([limit]), ties)[0])
        if rounds <= len(p.tau):
            return np.flatnonzero(first <= max(rounds, int(first[best].max())))
    return np.flatnonzero(first <= (NEVER - 1 if p.ended else len(p.tau)))


def finish_ta(p: Page, k: int, ties: str) -> tuple[np.ndarray, dict[str, int]] | None:
    """Answers (positions, best first) and costs; None if TA doesn't stop within the page."""
    known = np.flatnonzero(~np.isnan(p.vals).any(axis=1))
    score, first, m = p.scores()[known], p.first[known], p.vals.shape[1]
    end = int(p.ranks[p.ranks < NEVER].max(initial=0))
    rounds = p.reach(score, ties)
    settled = np.maximum(first, np.where(rounds <= len(p.tau), rounds, end if p.ended else NEVER - 1))
    order = np.sort(settled)
    few = min(k, len(order)) if p.ended else k
    if not few or len(order) < few or order[few - 1] >= NEVER - 1:
        return None
    stop = int(order[few - 1])
    seen = known[first <= stop]
    best = seen[np.lexsort((p.ids[seen], p.scores()[seen]))[:k]]
    return best, {"depth": stop, "seq_access": stop * m, "rand_access": (m - 1) * len(seen), "seen": len(seen)}


def plan_fa(p: Page, k: int, by_round: bool) -> np.ndarray | None:
    """FA's candidates (positions), and its stop in ``p.stop``; None if it doesn't stop within the page."""
    m, keys = p.vals.shape[1], _keys(p, by_round)
    done = np.sort(keys.max(axis=1))
    done = done[done < NEVER]
    few = min(k, len(done)) if p.ended else k
    upto = NEVER - 1 if p.ended else len(p.tau) * (1 if by_round else m)
    if not few or len(done) < few or done[few - 1] > upto:
        return None
    p.stop = int(done[few - 1])
    return np.flatnonzero(keys.min(axis=1) <= p.stop)


def _keys(p: Page, by_round: bool) -> np.ndarray:
    """When each entry comes: its round or its position among all accesses."""
    m = p.vals.shape[1]
    return p.ranks if by_round else np.where(p.ranks < NEVER, (np.minimum(p.ranks, NEVER // (2 * m)) - 1) * m + np.arange(m) + 1, NEVER)


def finish_fa(p: Page, k: int, by_round: bool) -> tuple[np.ndarray, dict[str, int]]:
    m, shown = p.vals.shape[1], _keys(p, by_round) <= p.stop
    seen = np.flatnonzero(shown.any(axis=1))
    best = seen[np.lexsort((p.ids[seen], p.scores()[seen]))[:k]]
    depth = p.stop if by_round else -(-p.stop // m)
    return best, {"depth": depth, "seq_access": p.stop * m if by_round else p.stop, "rand_access": int((~shown[seen]).sum()), "seen": len(seen)}


def _sizes(places: DataFrame) -> DataFrame:
    return places.groupBy("query_id").agg(F.count(F.lit(1)).cast("int").alias("m"))


def complete_scores(seen: DataFrame, places: DataFrame, fetch) -> DataFrame:  # noqa: ANN001
    """(query_id, id, score): exact sums of candidates (query_id, id, known), unknown values by ``fetch``."""
    at = places.select("query_id", "i", "x", "y", "cell")
    cells = seen.select("query_id", "id", "known").join(at, "query_id").withColumn("val", F.element_at("known", F.col("i")))
    have = cells.where("val is not null").select("query_id", "id", "i", "val")
    got = fetch(cells.where("val is null").select("query_id", "i", "x", "y", "cell", F.col("id").alias("traj_id"))).select("query_id", F.col("traj_id").alias("id"), "i", F.col("d").alias("val"))
    return have.unionByName(got).groupBy("query_id", "id").agg(summed(F.col("val"), F.col("i")).alias("score"))


def whole_lists(places: DataFrame, k: int, method: str, stream: DataFrame, fetch, stop_check: str, ties: str) -> Found:  # noqa: ANN001
    """The set forms over lists to their ends, however long."""
    sizes, m = _sizes(places), F.col("m")
    stream = checkpointed(stream)
    if method == "fa":
        stops = merge.fa_stop(stream, sizes, k, stop_check)
        seen = checkpointed(merge.fa_seen(stream, sizes, stops, stop_check))
        best = merge.best(complete_scores(seen, places, fetch), k)
        cells = seen.groupBy("query_id").agg(F.count(F.lit(1)).alias("seen"), F.sum(m - F.size("known")).alias("rand_access"))
        in_rounds = stop_check == "round"
        depth, seq = (F.col("stop"), F.col("stop") * m) if in_rounds else (F.ceil(F.col("stop") / m), F.col("stop"))
    else:
        firsts = stream.groupBy("query_id", "i", "id").agg(F.min("val").alias("val")).groupBy("query_id", "id").agg(F.map_from_entries(F.collect_list(F.struct("i", "val"))).alias("known"))
        end = stream.groupBy("query_id").agg(F.max("rank").alias("end"))
        settled = checkpointed(merge.ta_settled(stream, sizes, complete_scores(firsts, places, fetch), ties).join(end, "query_id").withColumn("settled", F.coalesce("settled", "end")).drop("end"))
        stops = merge.kth(settled, k, "settled", "stop")
        seen = settled.join(stops, "query_id").where("first <= stop")
        best = merge.best(seen, k)
        cells = seen.join(sizes, "query_id").groupBy("query_id").agg(F.count(F.lit(1)).alias("seen"), ((F.first("m") - 1) * F.count(F.lit(1))).alias("rand_access"))
        depth, seq = F.col("stop"), F.col("stop") * m
    cost = stops.join(sizes, "query_id").join(cells, "query_id").select("query_id", *[c.cast("bigint").alias(n) for n, c in (("depth", depth), ("seq_access", seq), ("rand_access", F.col("rand_access")), ("seen", F.col("seen")))])
    return Found(best.select("query_id", "rank", F.col("id").alias("traj_id"), F.col("score").alias("dist")), cost)


COSTS = ("depth", "seq_access", "rand_access", "seen")


def advance(places: DataFrame, k: int, method: str, page, fetch, **options) -> Found:  # noqa: ANN001
    """One method's rounds, see ``advance_all``."""
    return advance_all(places, k, (method,), page, fetch, **options)[method]


def advance_all(places: DataFrame, k: int, methods: Sequence[str], page, fetch, *, first: int, growth: int = 4, stop_check: str = "round", ties: str = "any", most_page: int = MOST_PAGE) -> dict[str, Found]:  # noqa: ANN001
    """Rounds of growing pages over places (query_id, i, x, y, cell; i from 0), for several methods at once:
    a query goes on until all of them have stopped within its pages, which don't change their counts.

    ``page(places, upto)`` gives either entries (query_id, i, id, val, lb) of grid lists or
    samples (query_id, i, id, val, seq, whole), all up to some value of each list, and for ``upto`` None a whole
    stream (query_id, i, rank, id, val); ``fetch(pairs)`` gives exact distances. Per round
    pages and results are materialised; the driver gets the ids of queries that have stopped.
    """
    spark, kind = places.sparkSession, dict(places.dtypes)["query_id"]
    sizes = _sizes(places)
    known = {r["query_id"]: r["m"] for r in sizes.collect()}  # the stated query set
    most, left, todo, upto, answers, costs = max(known.values(), default=1), set(known), places, first, None, None
    by_round = stop_check == "round"
    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))

    def add(best: DataFrame, cost: DataFrame) -> None:
        nonlocal answers, costs
        answers, costs = (best, cost) if answers is None else (answers.unionByName(best), costs.unionByName(cost))

    while left:
        if upto * most > most_page:
            for at, method in enumerate(methods):
                found = whole_lists(todo, k, method, page(todo, None), fetch, stop_check, ties)
                add(*(df.withColumn("scheme", F.lit(at)) for df in (found.answers, found.costs)))
            break
        plan, finish = _round(k, methods, by_round, ties, upto)
        # Dealt out by query to a fixed number of tasks: a group is few bytes and much work.
        read = page(todo, upto).join(sizes, "query_id").repartition(max(1, min(tasks, len(left))), "query_id")
        planned = checkpointed(read.groupBy("query_id").applyInPandas(plan, f"query_id {kind}, i int, id long, state binary"))
        pairs = planned.where("state is null").select("query_id", "i", F.col("id").alias("traj_id")).join(todo.select("query_id", "i", "x", "y", "cell"), ["query_id", "i"])
        got = fetch(F.broadcast(pairs) if upto * sum(known[q] ** 2 for q in left) <= FEW_PAIRS else pairs)  # a page bounds what is asked for
        got = got.select("query_id", "i", F.col("traj_id").alias("id"), F.col("d").alias("val"))
        both = planned.where("state is not null").select("query_id", "state").unionByName(got, allowMissingColumns=True)
        both = both.repartition(max(1, min(tasks, len(left))), "query_id")
        done = both.groupBy("query_id").applyInPandas(finish, f"query_id {kind}, scheme int, rank int, traj_id long, dist double, depth long, seq_access long, rand_access long, seen long")
        done = spark.createDataFrame(done.toArrow()) if len(left) * k * len(methods) <= MOST_ANSWERS else checkpointed(done)
        add(done.select("query_id", "scheme", "rank", "traj_id", "dist"), done.where("rank = 1").select("query_id", "scheme", *COSTS))
        stopped = done.where("rank = 1").select("query_id").distinct()
        left -= {r["query_id"] for r in stopped.collect()}
        upto = min(upto * growth, most_page // most) if upto * most <= most_page // 2 else upto * growth  # the largest page before whole lists
        todo = places.where(F.col("query_id").isin(list(left))) if len(left) <= 1000 else places.join(stopped, "query_id", "left_anti")
        places = todo
    if answers is None:
        empty = spark.createDataFrame([], f"query_id {kind}, scheme int, rank int, traj_id long, dist double, {', '.join(f'{c} long' for c in COSTS)}")
        answers, costs = empty.select("query_id", "scheme", "rank", "traj_id", "dist"), empty.select("query_id", "scheme", *COSTS)
    return {m: Found(*(df.where(F.col("scheme") == at).drop("scheme") for df in (answers, costs))) for at, m in enumerate(methods)}


def _round(k: int, methods: Sequence[str], by_round: bool, ties: str, upto: int) -> tuple[Callable, Callable]:
    """The two looks at a query's pages, as functions of its group."""

    def plan(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        m = int(frame["m"].iloc[0])
        i, id_, val = frame["i"].to_numpy(), frame["id"].to_numpy(np.int64), frame["val"].to_numpy(float)
        if "lb" in frame:
            rows, rank, ended = released(frame["lb"].to_numpy(float), i, val, id_, upto, m)
            i, id_, val = i[rows], id_[rows], val[rows]
        else:
            rows = np.lexsort((frame["seq"].to_numpy(), id_, val, i))
            i, id_, val = i[rows], id_[rows], val[rows]
            first = np.flatnonzero(np.r_[True, i[1:] != i[:-1]])
            rank, ended = np.arange(len(i)) - np.repeat(first, np.diff(np.r_[first, len(i)])) + 1, bool(frame["whole"].iloc[0])
        p = read_page(i, rank, id_, val, m, ended)
        asks = [plan_fa(p, k, by_round) if method == "fa" else plan_ta(p, k, ties) for method in methods]
        if any(ask is None for ask in asks):
            return pd.DataFrame({"query_id": [], "i": [], "id": [], "state": []})
        ask = np.unique(np.concatenate(asks))
        row, col = np.nonzero(np.isnan(p.vals[ask]))
        n = len(row)
        return pd.DataFrame({"query_id": [key[0]] * (n + 1), "i": [None, *col.tolist()], "id": [None, *p.ids[ask][row].tolist()], "state": [pickle.dumps(p), *[None] * n]}).astype({"i": "Int32", "id": "Int64"})

    def finish(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        p: Page = pickle.loads(frame["state"].dropna().iloc[0])
        new = frame[frame["state"].isna()]
        p.vals[np.searchsorted(p.ids, new["id"].to_numpy(np.int64)), new["i"].to_numpy(np.int64)] = new["val"].to_numpy(float)
        got = [finish_fa(p, k, by_round) if method == "fa" else finish_ta(p, k, ties) for method in methods]
        if any(g is None for g in got):
            return pd.DataFrame({c: [] for c in ("query_id", "scheme", "rank", "traj_id", "dist", *COSTS)})
        rows = [
            pd.DataFrame({"query_id": key[0], "scheme": np.full(len(best), at, np.int32), "rank": np.arange(1, len(best) + 1, dtype=np.int32), "traj_id": p.ids[best], "dist": p.scores()[best], **cost})
            for at, (best, cost) in enumerate(got)
        ]
        return pd.concat(rows)

    return plan, finish


def search(index: GridIndex, queries: DataFrame, k: int, method: str = "ta", *, first: int | None = None, stop_check: str = "round", ties: str = "any", **options) -> Found:
    """grid-TA or grid-FA."""
    return search_lists(index.ordered, index.lookup, index.located(queries), k, method, first=first, stop_check=stop_check, ties=ties, **options)


def search_lists(lists: DataFrame, lookup: DataFrame, places: DataFrame, k: int, method: str = "ta", *, first: int | None = None, **options) -> Found:
    """The same over lists and lookups by cells of any kind, for places that have their cell."""
    return _search_lists(lists, lookup, places, k, (method,), first, **options)[method]


def search_all(index: GridIndex, queries: DataFrame, k: int, methods: Sequence[str] = ("ta", "fa"), *, first: int | None = None, **options) -> dict[str, Found]:
    """Several methods on the same pages."""
    return _search_lists(index.ordered, index.lookup, index.located(queries), k, methods, first, **options)


def _search_lists(lists: DataFrame, lookup: DataFrame, places: DataFrame, k: int, methods: Sequence[str], first: int | None, **options) -> dict[str, Found]:
    places = at_hand(places)
    lists, lookup = in_cells(lists, places), in_cells(lookup, places)

    def page(todo: DataFrame, upto: int | None) -> DataFrame:
        if upto is None:
            return traj_stream(lists, todo).select("query_id", "i", "rank", "id", "val")
        return page_of(lists, todo, upto).select("query_id", "i", "id", "val", "lb")

    return advance_all(places, k, methods, page, lambda pairs: lookup_distance(lookup, pairs), first=first or 32 * k, **options)


def ta(index: GridIndex, queries: DataFrame, k: int, **options) -> DataFrame:
    return search(index, queries, k, "ta", **options).answers


def fa(index: GridIndex, queries: DataFrame, k: int, **options) -> DataFrame:
    return search(index, queries, k, "fa", **options).answers


def bulk(index: GridIndex, queries: DataFrame, k: int, widen: int = 4) -> DataFrame:
    """Exact answers in two passes, without rounds: sum the bounds of each trajectory,
    evaluate the most promising ``widen * k`` exactly, which gives a limit for the k-th
    answer, then evaluate all whose summed bounds are within it. Sums of bounds are
    aggregated twice and written nowhere; Spark keeps ``widen * k`` of each query and task."""
    at = at_hand(index.located(queries))
    places = at.select("query_id", "i", F.col("x").alias("qx"), F.col("y").alias("qy"), "cell")
    lists, lookup = in_cells(index.ordered, at), in_cells(index.lookup, at)
    bounds = lists.select("cell", "traj_id", "lb").join(places, "cell").groupBy("query_id", "traj_id").agg(summed(F.col("lb"), F.col("i")).alias("dist"))

    def evaluate(pairs: DataFrame) -> DataFrame:
        asked = pairs.select("query_id", "traj_id").join(places, "query_id")
        d = nearest_candidate(F.col("cand"), F.col("qx"), F.col("qy"))
        return asked.join(lookup.select("traj_id", "cell", "cand"), ["traj_id", "cell"]).groupBy("query_id", "traj_id").agg(summed(d, F.col("i")).alias("dist"))

    limit = checkpointed(merge.kth(evaluate(ranked(bounds, widen * k)).withColumnRenamed("dist", "score"), k, "score", "limit"))
    near = bounds.join(limit, "query_id", "left").where(F.col("limit").isNull() | (F.col("dist") <= F.col("limit") * (1 + 1e-12)))
    return ranked(evaluate(near), k)
