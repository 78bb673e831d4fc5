"""Grid indexes: which samples of a trajectory can be nearest in a cell, and cells' trajectories by lower bound.

Leaves (traj_id, level, code, cand) are the quadtree nodes at which a trajectory's
descent stopped: one sample is left, or the deepest level is reached. From them come

* the lookup index (traj_id, cell, cand, lb): random access to a trajectory's distance,
* the ordered index (cell, rank, lb, traj_id, cand): a cell's trajectories by bound,

either for all cells of a level, for the cells of a query set only, or, in the prefix
layout, for the nodes themselves: a cell's list is then that of its prefixes together.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from wayrank.functions.geo import dist, rect_mindist
from wayrank.operators.distance import MOST_PLACES
from wayrank.operators.dominance import box_prune, disc_prune, rival_prune
from wayrank.operators.grid import Space, located, rect_of, rects_of
from wayrank.operators.ranks import rank_by_range
from wayrank.session import checkpointed, sized

CAND = "array<struct<seq:int,x:double,y:double,w:double>>"


#: Samples of one trajectory that descend together; what is longer descends in parts that are joined by cell.
LONGEST = 16_384
#: Samples that a task has in hand at a time, at least.
TOGETHER = 8_192
#: Cells whose paths may be sent to the tasks, and cells that a filter names.
MOST_CELLS, NAMED_CELLS = 100_000, 2_000


@dataclass(frozen=True)
class Leaves:
    """Leaves as flat arrays: group, level, code and number of candidates of each, and all candidates' positions."""

    group: np.ndarray
    level: np.ndarray
    code: np.ndarray
    count: np.ndarray
    who: np.ndarray


def descend_many(group: np.ndarray, seq: np.ndarray, x: np.ndarray, y: np.ndarray, w: np.ndarray, space: Space, h: int, cells: np.ndarray | None = None) -> Leaves:
    """Leaves of several trajectories (groups, ascending), all nodes of a level at once.

    With ``cells`` (of level h) only nodes that such a cell lies in are opened. Few of them are
    leaves, so what is above the cells only meets its best rival; all cells are pruned in full.
    """
    live = np.flatnonzero(w > 0)
    groups, node = np.unique(group[live], return_inverse=True)
    dead = np.setdiff1d(group, groups)
    none = np.zeros(len(dead), np.int64)
    got = [(dead, none, none, none, np.zeros(0, np.int64))]
    codes, who = np.zeros(len(groups), np.int64), live
    for level in range(h + 1):
        if cells is not None:
            asked = np.isin(codes, cells >> (2 * (h - level)))[node]
            node, who = node[asked], who[asked]
        if not len(node):
            break
        rects = rects_of(codes, level, space)[node]
        keep = box_prune(node, x[who], y[who], w[who], rects) if cells is None else rival_prune(node, seq[who], x[who], y[who], w[who], rects)
        node, who, rects = node[keep], who[keep], rects[keep]
        if cells is None or level == h:
            keep = disc_prune(node, seq[who], x[who], y[who], w[who], rects, complete=level == h)
            node, who = node[keep], who[keep]
        first = np.flatnonzero(np.r_[True, node[1:] != node[:-1]])
        count = np.diff(np.r_[first, len(node)])
        done = (count == 1) | (level == h)
        ends = np.repeat(done, count)
        at = node[first[done]]
        got.append((groups[at], np.full(len(at), level), codes[at], count[done], who[ends]))
        node, who = node[~ends], who[~ends]
        old, place = np.unique(node, return_inverse=True)
        groups, codes = np.repeat(groups[old], 4), (codes[old][:, None] * 4 + np.arange(4)).ravel()
        child = np.concatenate([place * 4 + q for q in range(4)])
        order = np.argsort(child, kind="stable")
        node, who = child[order], np.tile(who, 4)[order]
    return Leaves(*(np.concatenate(c) for c in zip(*got, strict=True)))


def descend_one(seq: np.ndarray, x: np.ndarray, y: np.ndarray, w: np.ndarray, space: Space, h: int) -> list[tuple[int, int, np.ndarray]]:
    """Leaves (level, code, positions) of one trajectory."""
    got = descend_many(np.zeros(len(seq), np.int64), seq, x, y, w, space, h)
    ends = np.cumsum(got.count)
    return [(int(n), int(c), got.who[e - k : e]) for n, c, k, e in zip(got.level, got.code, got.count, ends, strict=True)]


def _listed(counts: np.ndarray, seq: np.ndarray, x: np.ndarray, y: np.ndarray, w: np.ndarray) -> pa.ListArray:
    """Candidates as an Arrow list column, without a Python object for any."""
    flat = pa.StructArray.from_arrays([pa.array(seq, pa.int32()), *(pa.array(v, pa.float64()) for v in (x, y, w))], ["seq", "x", "y", "w"])
    return pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(counts)], pa.int32()), flat)


def descend(wpoints: DataFrame, space: Space, h: int, only_cells: DataFrame | None = None, longest: int = LONGEST) -> DataFrame:
    """Leaves (traj_id, level, code, cand) of all trajectories, or those that some cells (cell) of level h lie in.

    One shuffle by trajectory; a task reads on until it has ``TOGETHER`` samples of whole
    trajectories and lets them descend at once. A trajectory of more than ``longest``
    samples is dealt out in parts; what its parts hold in a cell is joined and pruned once
    more, so its leaves are cells of level h.
    """
    cells = None if only_cells is None else named_cells(only_cells)
    deal = wpoints.select("traj_id", "seq", "x", "y", "w", F.floor(F.col("seq") / longest).cast("int").alias("part"))
    schema = f"traj_id long, part int, level int, code long, cand {CAND}"

    def leaves_of(ids: np.ndarray, part: np.ndarray, seq: np.ndarray, x: np.ndarray, y: np.ndarray, w: np.ndarray) -> pa.RecordBatch:
        at, got = _descent(ids, part, seq, x, y, w, space, h, cells)
        cand = _listed(got.count, seq[got.who], x[got.who], y[got.who], w[got.who])
        return pa.RecordBatch.from_arrays([pa.array(ids[at]), pa.array(part[at], pa.int32()), pa.array(got.level, pa.int32()), pa.array(got.code, pa.int64()), cand], names)

    names = ["traj_id", "part", "level", "code", "cand"]

    leaves = _dealt(deal).mapInArrow(lambda batches: _by_parts(batches, leaves_of), schema)
    if not (deal.agg(F.max("part")).first()[0] or 0):
        return leaves.drop("part")
    long = deal.where("part > 0").select("traj_id").distinct()
    leaves = checkpointed(leaves)
    whole = leaves.join(long, "traj_id", "left_anti").drop("part")
    pieces = _cells_of(leaves.join(long, "traj_id", "left_semi"), h, only_cells).groupBy("traj_id", "cell").agg(F.flatten(F.collect_list("cand")).alias("cand"))

    def prune(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cand, codes = batch.column(2), batch.column(1).to_numpy()
            counts = np.diff(cand.offsets.to_numpy())
            seq, x, y, w = (cand.flatten().field(k).to_numpy() for k in range(4))
            node = np.repeat(np.arange(len(counts)), counts)
            rects = rects_of(codes, h, space)[node]
            keep = np.flatnonzero(box_prune(node, x, y, w, rects)) if len(node) else node
            if len(node):
                keep = keep[disc_prune(node[keep], seq[keep], x[keep], y[keep], w[keep], rects[keep])]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.full(len(codes), h), pa.int32()), batch.column(1), _listed(np.bincount(node[keep], minlength=len(codes)), seq[keep], x[keep], y[keep], w[keep])], ["traj_id", "level", "code", "cand"])

    return whole.unionByName(pieces.mapInArrow(prune, f"traj_id long, level int, code long, cand {CAND}"))


def named_cells(only_cells: DataFrame) -> np.ndarray | None:
    """The cells (cell) in order, if tasks may know them all."""
    rows = only_cells.select("cell").distinct().limit(MOST_CELLS + 1).collect()
    return np.unique(np.array([r["cell"] for r in rows], np.int64)) if len(rows) <= MOST_CELLS else None


def _dealt(deal: DataFrame) -> DataFrame:
    # A fixed number of tasks: the rows are few bytes and much work, so they aren't put together by their size.
    tasks = int(deal.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return deal.repartition(tasks, "traj_id", "part").sortWithinPartitions("traj_id", "part", "seq")


def _by_parts(batches: Iterator[pa.RecordBatch], made: Callable[..., pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """What ``made`` gives for rows (traj_id, seq, x, y, w, part) of whole parts, some together."""
    held: list[np.ndarray] | None = None
    for batch in batches:
        cols = [batch.column(k).to_numpy(zero_copy_only=False) for k in (0, 5, 1, 2, 3, 4)]
        held = cols if held is None else [np.concatenate(c) for c in zip(held, cols, strict=True)]
        starts = np.flatnonzero(np.r_[True, (held[0][1:] != held[0][:-1]) | (held[1][1:] != held[1][:-1])])
        # Whole groups only; the last one may go on.
        cut = 0
        for stop in starts[1:]:
            if stop - cut >= TOGETHER:
                yield made(*(c[cut:stop] for c in held))
                cut = stop
        held = [c[cut:] for c in held]
    if held is not None and len(held[0]):
        yield made(*held)


def _descent(ids: np.ndarray, part: np.ndarray, seq: np.ndarray, x: np.ndarray, y: np.ndarray, w: np.ndarray, space: Space, h: int, cells: np.ndarray | None) -> tuple[np.ndarray, Leaves]:
    """Leaves of some parts, and the row that each leaf's part begins with."""
    new = np.r_[True, (ids[1:] != ids[:-1]) | (part[1:] != part[:-1])]
    got = descend_many(np.cumsum(new) - 1, seq, x, y, w, space, h, cells)
    return np.flatnonzero(new)[got.group], got


def lookups(wpoints: DataFrame, space: Space, h: int, only_cells: DataFrame, longest: int = LONGEST) -> DataFrame:
    """The lookup index for some cells: ``candidates`` of ``descend``, made by the tasks that descend.

    A leaf's cells follow one another among the cells in order, so no join is needed;
    more cells than tasks may know, and long trajectories, take the two steps.
    """
    cells = named_cells(only_cells)
    deal = wpoints.select("traj_id", "seq", "x", "y", "w", F.floor(F.col("seq") / longest).cast("int").alias("part"))
    if cells is None or (deal.agg(F.max("part")).first()[0] or 0):
        return candidates(descend(wpoints, space, h, only_cells, longest), space, h, only_cells)

    def entries_of(ids: np.ndarray, part: np.ndarray, seq: np.ndarray, x: np.ndarray, y: np.ndarray, w: np.ndarray) -> pa.RecordBatch:
        at, got = _descent(ids, part, seq, x, y, w, space, h, cells)
        low = np.searchsorted(cells, got.code << (2 * (h - got.level)))
        many = np.searchsorted(cells, (got.code + 1) << (2 * (h - got.level))) - low
        leaf = np.repeat(np.arange(len(low)), many)
        cell = cells[low[leaf] + _within(many)]
        count = got.count[leaf]
        who = got.who[np.repeat((np.cumsum(got.count) - got.count)[leaf], count) + _within(count)]
        x0, y0, x1, y1 = np.repeat(rects_of(cell, h, space), count, axis=0).T
        dx, dy = np.maximum(np.maximum(x0 - x[who], x[who] - x1), 0), np.maximum(np.maximum(y0 - y[who], y[who] - y1), 0)
        lb, some = np.full(len(cell), np.inf), count > 0
        if len(who):
            lb[some] = np.minimum.reduceat(np.sqrt(dx * dx + dy * dy) / w[who], (np.cumsum(count) - count)[some])
        cand = _listed(count, seq[who], x[who], y[who], w[who])
        return pa.RecordBatch.from_arrays([pa.array(ids[at][leaf]), pa.array(cell, pa.int64()), cand, pa.array(lb)], ["traj_id", "cell", "cand", "lb"])

    return _dealt(deal).mapInArrow(lambda batches: _by_parts(batches, entries_of), f"traj_id long, cell long, cand {CAND}, lb double")


def _within(counts: np.ndarray) -> np.ndarray:
    """0, 1, ... within each of some runs."""
    return np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts)


def _cells_of(leaves: DataFrame, h: int, only_cells: DataFrame | None) -> DataFrame:
    """(traj_id, cell, cand): leaves as cells of level h, all or only some (cell)."""
    if only_cells is None:
        low, high = F.expr(f"shiftleft(code, 2 * ({h} - level))"), F.expr(f"shiftleft(code + 1, 2 * ({h} - level)) - 1")
        return leaves.select("traj_id", F.explode(F.sequence(low, high)).alias("cell"), "cand")
    return leaves.join(prefixes(only_cells.select("cell").distinct(), h), ["level", "code"]).select("traj_id", "cell", "cand")


def cell_bound(cand: Column, x0: Column, y0: Column, x1: Column, y1: Column) -> Column:
    """Lower bound of the distance from any place in a rectangle; infinite without candidates."""
    return F.coalesce(F.array_min(F.transform(cand, lambda p: rect_mindist(p["x"], p["y"], x0, y0, x1, y1) / p["w"])), F.lit(float("inf")))


def nearest_candidate(cand: Column, x: Column, y: Column) -> Column:
    """Distance of a place by the candidates of its cell."""
    return F.coalesce(F.array_min(F.transform(cand, lambda p: dist(x, y, p["x"], p["y"]) / p["w"])), F.lit(float("inf")))


def prefixes(cells: DataFrame, h: int) -> DataFrame:
    """(cell, level, code): the nodes that each cell of level h lies in."""
    return cells.select("cell", F.explode(F.sequence(F.lit(0), F.lit(h))).alias("level")).withColumn("code", F.expr(f"shiftright(cell, 2 * ({h} - level))"))


def candidates(leaves: DataFrame, space: Space, h: int, only_cells: DataFrame | None = None) -> DataFrame:
    """The lookup index (traj_id, cell, cand, lb), for all cells of level h or only some (cell)."""
    return _cells_of(leaves, h, only_cells).withColumn("lb", cell_bound(F.col("cand"), *rect_of(F.col("cell"), h, space)))


def ordered(lookup: DataFrame, wide: bool = False) -> DataFrame:
    """The ordered index (cell, rank, lb, traj_id, cand).

    A cell's list has an entry for every trajectory. With ``wide`` lists are dealt out by
    range, so that no task holds a whole one.
    """
    if wide:
        return rank_by_range(lookup.select("cell", "lb", "traj_id", "cand"), ["cell"], ["lb", "traj_id"]).select("cell", "rank", "lb", "traj_id", "cand")
    rank = F.row_number().over(Window.partitionBy("cell").orderBy("lb", "traj_id"))
    return lookup.select("cell", rank.alias("rank"), "lb", "traj_id", "cand")


@dataclass(frozen=True)
class GridIndex:
    """Both indexes over the cells of one level."""

    space: Space
    h: int
    lookup: DataFrame
    ordered: DataFrame

    def located(self, queries: DataFrame) -> DataFrame:
        """Places with their cells; a place outside the space is an error (``api.stop_search`` makes a space that holds the places)."""
        at = located(queries, self.space, self.h)
        cell = F.when(F.col("inside"), F.col("cell")).otherwise(F.raise_error(F.lit("a place lies outside the data space")).cast("bigint"))
        return at.withColumn("cell", cell).drop("inside")


def build(wpoints: DataFrame, space: Space, h: int, only_cells: DataFrame | None = None, leaves: DataFrame | None = None) -> GridIndex:
    """For all cells, or those of a query set only. The descent runs once: lookups are materialised, lists made of them."""
    leaves = descend(wpoints, space, h, only_cells) if leaves is None else leaves
    lookup = checkpointed(candidates(leaves, space, h, only_cells))
    return GridIndex(space, h, lookup, ordered(lookup))


def store(wpoints: DataFrame, space: Space, h: int, path: str, mode: str = "errorifexists") -> None:
    """Both indexes of all cells, written: lists by (cell, rank), lookups by (cell, traj_id).

    Rows are dealt out and sorted by these keys, so a file's row groups have narrow ranges
    and a page of a list, or some lookups, read little more than their rows.
    """
    lookup = checkpointed(candidates(descend(wpoints, space, h), space, h))
    lists = ordered(lookup, wide=True)
    lists.repartitionByRange("cell", "rank").sortWithinPartitions("cell", "rank").write.mode(mode).parquet(f"{path}/ordered")
    lookup.repartitionByRange("cell", "traj_id").sortWithinPartitions("cell", "traj_id").write.mode(mode).parquet(f"{path}/lookup")


def stored(spark: SparkSession, path: str, space: Space, h: int) -> GridIndex:
    """What ``store`` wrote; searches push cells and ranks down to the files."""
    return GridIndex(space, h, spark.read.parquet(f"{path}/lookup"), spark.read.parquet(f"{path}/ordered"))


def in_cells(entries: DataFrame, places: DataFrame) -> DataFrame:
    """Entries of the places' cells; few cells are named in the filter, so that it reaches the files."""
    cells = [r["cell"] for r in places.select("cell").distinct().limit(NAMED_CELLS + 1).collect()]
    return entries.where(F.col("cell").isin(cells)) if len(cells) <= NAMED_CELLS else entries


def at_hand(places: DataFrame) -> DataFrame:
    """A query set of at most ``MOST_PLACES`` rows as a local table, which Spark broadcasts
    by its size, counts and filters without a job; a larger one is materialised."""
    few = places.limit(MOST_PLACES + 1).toArrow()
    return places.sparkSession.createDataFrame(few) if few.num_rows <= MOST_PLACES else checkpointed(places)


def lookup_distance(lookup: DataFrame, pairs: DataFrame) -> DataFrame:
    """Random access: pairs (..., x, y, cell, traj_id) with the exact distance d, by an equi-join on (traj_id, cell)."""
    return pairs.join(lookup.select("traj_id", "cell", "cand"), ["traj_id", "cell"]).withColumn("d", nearest_candidate(F.col("cand"), F.col("x"), F.col("y"))).drop("cand")


def page_of(ordered_ix: DataFrame, places: DataFrame, upto: int | None = None) -> DataFrame:
    """(query_id, i, entry, lb, id, val): the first ``upto`` entries of each place's list with exact distances."""
    page = ordered_ix if upto is None else ordered_ix.where(F.col("rank") <= upto)
    at = places.select("query_id", "i", F.col("x").alias("qx"), F.col("y").alias("qy"), "cell")
    read = page.withColumnRenamed("rank", "entry").join(at, "cell")  # a local query set is broadcast, a large one is not
    return read.select("query_id", "i", "entry", "lb", F.col("traj_id").alias("id"), nearest_candidate(F.col("cand"), F.col("qx"), F.col("qy")).alias("val"))


def traj_stream(ordered_ix: DataFrame, places: DataFrame, upto: int | None = None) -> DataFrame:
    """Sequential access: (query_id, i, rank, id, val, lb) in order of exact distance.

    Reads the first ``upto`` entries of each place's list (all if None) and releases
    those trajectories that no later entry can precede: d at most the last bound read.
    """
    read = page_of(ordered_ix, places, upto)
    list_ = Window.partitionBy("query_id", "i")
    if upto is not None:
        last = F.when(F.count(F.lit(1)).over(list_) < upto, F.lit(float("inf"))).otherwise(F.max("lb").over(list_))
        read = read.withColumn("last", last).where(F.col("val") <= F.col("last")).drop("last")
    return read.withColumn("rank", F.row_number().over(list_.orderBy("val", "id"))).select("query_id", "i", "rank", "id", "val", "lb")


def prefix_list(leaves: DataFrame, places: DataFrame, space: Space, h: int) -> DataFrame:
    """Entries of each place's cell from the prefix layout: its ancestors' leaves together, with the cell's own bounds."""
    rows = leaves.join(prefixes(places.select("cell").distinct(), h), ["level", "code"]).select("cell", "traj_id", "cand")
    return ordered(rows.withColumn("lb", cell_bound(F.col("cand"), *rect_of(F.col("cell"), h, space))))


def over_leaves(wpoints: DataFrame, space: Space, cells: DataFrame, max_level: int, places: DataFrame | None = None, nodes: DataFrame | None = None) -> DataFrame:
    """The lookup index over linear-quadtree leaves (level, code): each leaf is a cell.

    A trajectory's candidates in a leaf are those of its node that contains the leaf, or
    of its nodes within the leaf together. The leaf table is small and broadcast-checked
    by Spark; joins are equi-joins on prefixes. With ``places`` (cell, as ``leaf_of``
    names it) only their leaves are indexed, and descents go nowhere else; ``nodes`` are
    the descents' leaves, if they have been made.
    """
    if places is not None:
        cells = cells.withColumn("cell", leaf_name(F.col("level"), F.col("code"))).join(places.select("cell").distinct(), "cell", "left_semi")
    if nodes is None:
        below = F.sequence(F.expr(f"shiftleft(code, 2 * ({max_level} - level))"), F.expr(f"shiftleft(code + 1, 2 * ({max_level} - level)) - 1"))
        nodes = descend(wpoints, space, max_level, None if places is None else cells.select(F.explode(below).alias("cell")))
    cells = checkpointed(cells.select("level", "code"))
    # Rectangles are reckoned per cell, not per entry: their formula is long, and cells are few.
    corners = [v.alias(n) for v, n in zip(rect_of(F.col("code"), F.col("level"), space), ("x0", "y0", "x1", "y1"), strict=True)]
    c = checkpointed(cells.select(F.col("level").alias("c_level"), F.col("code").alias("c_code"), leaf_name(F.col("level"), F.col("code")).alias("cell"), *corners))
    above = nodes.join(sized(containing(cells)), ["level", "code"]).select("traj_id", "c_level", "c_code", "cand")
    below = ancestors(nodes.select("traj_id", "level", "code", "cand")).join(sized(c.select("c_level", "c_code")), ["c_level", "c_code"])
    # A trajectory has one node around a leaf, or some within it.
    joined = below.groupBy("traj_id", "c_level", "c_code").agg(F.array_distinct(F.flatten(F.collect_list("cand"))).alias("cand"))
    named = above.unionByName(joined).join(sized(c), ["c_level", "c_code"])
    return named.withColumn("lb", cell_bound(F.col("cand"), *map(F.col, ("x0", "y0", "x1", "y1")))).select("traj_id", "cell", "cand", "lb")


def containing(cells: DataFrame) -> DataFrame:
    """(c_level, c_code, level, code): the nodes that contain each linear-quadtree leaf, itself included."""
    c = cells.select(F.col("level").alias("c_level"), F.col("code").alias("c_code"))
    return c.select("c_level", "c_code", F.explode(F.expr("sequence(0, c_level)")).alias("level")).withColumn("code", F.expr("shiftright(c_code, 2 * (c_level - level))"))


def ancestors(nodes: DataFrame) -> DataFrame:
    """Nodes (level, code, ...) with each of their proper prefixes (c_level, c_code)."""
    up = nodes.where("level > 0").select("*", F.explode(F.expr("sequence(0, level - 1)")).alias("c_level"))
    return up.withColumn("c_code", F.expr("shiftright(code, 2 * (level - c_level))")).drop("level", "code")


def sizes_over(nodes: DataFrame, cells: DataFrame) -> DataFrame:
    """One row (entries, cells) of the whole lookup index over linear-quadtree leaves, counted
    on the descents' leaves: an entry is written for every trajectory and leaf, which is not needed to count it."""
    c = cells.select(F.col("level").alias("c_level"), F.col("code").alias("c_code"))
    around = nodes.groupBy("level", "code").agg(F.count(F.lit(1)).alias("n")).join(sized(containing(cells)), ["level", "code"]).select("c_level", "c_code", "n")
    within = ancestors(nodes.select("traj_id", "level", "code")).join(sized(c), ["c_level", "c_code"]).distinct().groupBy("c_level", "c_code").agg(F.count(F.lit(1)).alias("n"))
    by_cell = around.unionByName(within).groupBy("c_level", "c_code").agg(F.sum("n").alias("n"))
    return by_cell.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("entries"), F.count(F.lit(1)).alias("cells"))


def leaf_name(level: Column, code: Column) -> Column:
    """One number for a node: its code behind a leading 1."""
    return F.pow(F.lit(4.0), level).cast("bigint") + code


def leaf_of(places: DataFrame, cells: DataFrame, space: Space, max_level: int) -> DataFrame:
    """Places with the linear-quadtree leaf that they lie in, by an equi-join on prefixes."""
    from wayrank.operators.grid import code_of

    at = places.withColumn("deep", code_of(F.col("x"), F.col("y"), space, max_level)).withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(max_level))))
    at = at.withColumn("code", F.expr(f"shiftright(deep, 2 * ({max_level} - level))"))
    return at.join(cells.select("level", "code"), ["level", "code"]).withColumn("cell", leaf_name(F.col("level"), F.col("code"))).drop("deep", "level", "code")


def append(lookup: DataFrame, new: DataFrame) -> DataFrame:
    """The lookup index with further trajectories' entries; each trajectory's are independent."""
    return lookup.unionByName(new.select(*lookup.columns))


def remove(lookup: DataFrame, gone: DataFrame) -> DataFrame:
    """The lookup index without some trajectories (traj_id)."""
    return lookup.join(gone.select("traj_id").distinct(), "traj_id", "left_anti")


def rerank(old: DataFrame, lookup: DataFrame, touched: DataFrame) -> DataFrame:
    """The ordered index after a change: only lists of touched cells (cell) are made anew."""
    cells = touched.select("cell").distinct()
    return old.join(cells, "cell", "left_anti").unionByName(ordered(lookup.join(cells, "cell", "left_semi")))
