"""DuckDB SQL for the registered queries, put together from common table expressions."""

from __future__ import annotations

import re
from math import log, pi


def ctes(*parts: tuple[str, str]) -> str:
    """A WITH clause of (name, select) pairs; repeated names count once."""
    seen: dict[str, str] = {}
    for name, body in parts:
        seen.setdefault(name, body)
    return "with " + ",\n".join(f"{n} as materialized ({b})" for n, b in seen.items()) + "\n"


def _walk(name: str, source: str, traj: str, order: str, dx: str, dy: str, xs: int, ys: int, t: str) -> tuple[str, str]:
    over = f"over (partition by {traj} order by {order} rows between unbounded preceding and current row)"
    return name, f"""
      select {traj} as traj_id, cast(row_number() {over} - 1 as integer) as seq,
             cast(sum({dx}) {over} as double) / cast({xs} as double) as x, cast(sum({dy}) {over} as double) / cast({ys} as double) as y, {t} as t
      from {source}"""


K = "cast(json_extract(props, '$.k') as bigint)"
T_USER = "cast(epoch_us(ts) as double) / cast(1000000 as double) / cast(120 as double)"
WALK_USER = _walk("walk_user", "events", "user_id", "ts, event_id", f"{K} * 100 - 4950", "cast(round(value * 100) - 5000 as bigint)", 50, 50, T_USER)
WALK_SUPPLIER = _walk(
    "walk_supplier", "lineitem", "l_suppkey", "l_shipdate, l_orderkey, l_linenumber, l_partkey, l_extendedprice",
    "cast(l_quantity as bigint) * 400 - 10200", "cast(round(l_extendedprice) - 52950 as bigint)", 100, 300, "cast(epoch_us(l_shipdate) as double) / cast(1000000 as double) / cast(1000 as double)",
)


def _visit(name: str, source: str, traj: str, order: str, x: str, day: str, w: str) -> tuple[str, str]:
    days = f"cast(date_diff('day', date '1995-01-01', cast({day} as date)) as double)"
    return name, f"""
      select {traj} as traj_id, cast(row_number() over (partition by {traj} order by {order}) - 1 as integer) as seq, {x} as x,
             {days} * 2 as y, {days} * 86400 as t, cast(0 as double) as dwell, {w} as w from {source}"""


VISIT_PART = _visit("visit_part", "lineitem", "l_partkey", "l_shipdate, l_orderkey, l_linenumber, l_suppkey, l_extendedprice", "l_extendedprice / cast(20 as double)", "l_shipdate", "l_quantity / cast(50 as double)")
VISIT_CUSTOMER = _visit("visit_customer", "orders", "o_custkey", "o_orderdate, o_orderkey", "o_totalprice / cast(100 as double)", "o_orderdate", "cast(6 - cast(substr(o_orderpriority, 1, 1) as integer) as double)")
SPOT_USER = ("spot_user", f"""
      select user_id as traj_id, cast(row_number() over (partition by user_id order by ts, event_id) - 1 as integer) as seq,
             cast({K} * 50 as double) as x, value * cast(10 as double) as y, {T_USER} as t from events""")
EMBED_PLANE = ("embed_plane", """
      select cast(label as bigint) as traj_id, cast(row_number() over (partition by label order by vec_id) - 1 as integer) as seq,
             cast(embedding[1] as double) * 1000 as x, cast(embedding[2] as double) * 1000 as y, cast(vec_id as double) as t, cast(0 as double) as dwell, cast(1 as double) as w from embeddings""")


def lehmer(a: str, b: str, seed: int = 42) -> str:
    return f"((((cast({a} as bigint) * 1000003 + cast({b} as bigint) * 7919 + {seed}) % 2147483647) * 48271) % 2147483647)"


def unit_hash(a: str, b: str, seed: int = 42) -> str:
    return f"(cast({lehmer(a, b, seed)} as double) / cast(2147483647 as double))"


def cloned(source: str, copies: int) -> tuple[str, str]:
    far = f"(case when c > 0 then {unit_hash('traj_id', 'c * 2')} * 200 else 0 end)"
    turn = f"({unit_hash('traj_id', 'c * 2 + 1')} * {2 * pi!r}::double)"
    return "cloned", f"select traj_id * {copies} + c as traj_id, seq, x + {far} * cos({turn}) as x, y + {far} * sin({turn}) as y, t from {source}, range({copies}) g(c)"


def picked(source: str, n: int, name: str = "wp") -> tuple[str, str]:
    """n trajectories, each a random one of ``source``, moved by at most 200 m."""
    far, turn = f"{unit_hash('c', '4')} * 200", f"({unit_hash('c', '5')} * {2 * pi!r}::double)"
    return name, f"""
      select c as traj_id, s.seq, s.x + {far} * cos({turn}) as x, s.y + {far} * sin({turn}) as y, s.t, s.dwell, s.w
      from (select c, {lehmer('c', '3')} % (select count(distinct traj_id) from {source}) as pos from range({n}) g(c)) p
      join (select traj_id, row_number() over (order by traj_id) - 1 as pos from (select distinct traj_id from {source})) o using (pos) join {source} s on s.traj_id = o.traj_id"""


def stay(source: str, r: float) -> list[tuple[str, str]]:
    """Common table expressions ending in ``stay`` (traj_id, seq, x, y, t, fwd, bwd)."""
    far = f"(a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) >= cast({r * r} as double)"

    def share(i: str, o: str) -> str:
        a = f"(({o}.x - {i}.x) * ({o}.x - {i}.x) + ({o}.y - {i}.y) * ({o}.y - {i}.y))"
        b = f"(({o}.x - {i}.x) * ({i}.x - p.x) + ({o}.y - {i}.y) * ({i}.y - p.y))"
        c = f"(({i}.x - p.x) * ({i}.x - p.x) + ({i}.y - p.y) * ({i}.y - p.y) - cast({r * r} as double))"
        return f"((sqrt({b} * {b} - {a} * {c}) - {b}) / {a})"

    return [
        ("hits", f"select a.traj_id, a.seq, min(case when b.seq > a.seq then b.seq end) as f, max(case when b.seq < a.seq then b.seq end) as g from {source} a join {source} b on a.traj_id = b.traj_id and a.seq <> b.seq and {far} group by all"),
        ("ends", f"select traj_id, arg_max(t, seq) as t_last, arg_min(t, seq) as t_first from {source} group by traj_id"),
        ("stay", f"""
          select p.traj_id, p.seq, p.x, p.y, p.t,
                 case when h.f is null then e.t_last - p.t else (fi.t - p.t) + {share('fi', 'fo')} * (fo.t - fi.t) end as fwd,
                 case when h.g is null then p.t - e.t_first else (p.t - gi.t) + {share('gi', 'go')} * (gi.t - go.t) end as bwd
          from {source} p join ends e on e.traj_id = p.traj_id left join hits h on h.traj_id = p.traj_id and h.seq = p.seq
          left join {source} fo on fo.traj_id = p.traj_id and fo.seq = h.f left join {source} fi on fi.traj_id = p.traj_id and fi.seq = h.f - 1
          left join {source} go on go.traj_id = p.traj_id and go.seq = h.g left join {source} gi on gi.traj_id = p.traj_id and gi.seq = h.g + 1"""),
    ]


def weigh(source: str, r: float = 50, alpha: float = 0.002, name: str = "wp") -> list[tuple[str, str]]:
    return [*stay(source, r), (name, f"select traj_id, seq, x, y, t, greatest(fwd, bwd) as dwell, 1 - exp(-cast({alpha!r} as double) * greatest(fwd, bwd)) as w from stay")]


def queries(source: str = "wp", count: int = 20, m: int = 3, fraction: float = 0.1) -> list[tuple[str, str]]:
    far, turn = f"{unit_hash('query_id', 'i * 2 + 100')} * 200", f"({unit_hash('query_id', 'i * 2 + 101')} * {2 * pi!r}::double)"
    return [
        ("pool", f"select * from (select *, row_number() over (partition by traj_id order by w desc, seq) as n, greatest({m}, ceil(count(*) over (partition by traj_id) * cast({fraction} as double))) as few from {source}) where n <= few"),
        ("picked", f"select traj_id, cast(unnest(range(r, {count}, n)) as integer) as query_id from (select traj_id, row_number() over (order by {lehmer('traj_id', '17')}, traj_id) - 1 as r, least({count}, count(*) over ()) as n from (select distinct traj_id from {source})) where r < n"),
        ("drawn", f"select * from (select query_id, cast(row_number() over (partition by query_id order by {lehmer('query_id', 'seq + 1000')}, seq) - 1 as integer) as i, x as px, y as py from pool join picked using (traj_id)) where i < {m}"),
        ("q", f"select query_id, i, round(px + {far} * cos({turn}), 2) as x, round(py + {far} * sin({turn}), 2) as y from drawn"),
    ]


def near(source: str = "wp", weighted: bool = True, name: str = "near", q: str = "q") -> tuple[str, str]:
    d = "sqrt((q.x - p.x) * (q.x - p.x) + (q.y - p.y) * (q.y - p.y))"
    d = f"case when p.w > 0 then {d} / p.w else cast('inf' as double) end" if weighted else d
    return name, f"select query_id, i, traj_id, min(d) as d, arg_min(seq, (d, seq)) as match_seq, arg_min(dwell, (d, seq)) as match_dwell from (select q.query_id, q.i, p.traj_id, p.seq, p.dwell, {d} as d from {source} p, {q} q) group by all"


def total(m: int, col: str = "d") -> str:
    """The sum over places in their order; a query may have fewer than m."""
    return " + ".join(f"coalesce(max(case when i = {i} then {col} end), 0)" for i in range(m))


def sums(m: int = 3, name: str = "sums", source: str = "near") -> tuple[str, str]:
    return name, f"select query_id, traj_id, {total(m)} as dist from {source} group by all"


def topk(k: int = 5, source: str = "sums", extra: str = "query_id") -> str:
    return f"select query_id, rank, traj_id, round(dist, 4) as dist from (select *, cast(row_number() over (partition by {extra} order by dist, traj_id) as integer) as rank from {source}) where rank <= {k}"


USER = [WALK_USER, *weigh("walk_user"), *queries()]
EXACT = ctes(*USER, near(), sums()) + topk()
PLAIN = ctes(*USER, near(weighted=False), sums()) + topk()


def fa_costs(k: int) -> list[tuple[str, str]]:
    return [
        ("first_", "select query_id, i, id, min(rank) as rank, min(val) as val from stream group by all"),
        ("sizes", "select query_id, count(distinct i) as m from stream group by all"),
        ("complete", "select f.query_id, id, max(rank) as mx from first_ f join sizes using (query_id) group by f.query_id, id, m having count(*) = m"),
        ("stop", f"select query_id, mx as stop from (select *, row_number() over (partition by query_id order by mx) as n from complete) where n = {k}"),
        ("seen", "select f.query_id, id, count(*) as known from first_ f join stop using (query_id) where rank <= stop group by all"),
        ("costs", "select query_id, cast(stop as bigint) as depth, cast(stop * m as bigint) as seq_access, cast(sum(m - known) as bigint) as rand_access, cast(count(*) as bigint) as seen from seen join stop using (query_id) join sizes using (query_id) group by query_id, stop, m"),
    ]


def ta_costs(k: int, m: int) -> list[tuple[str, str]]:
    return [
        ("sizes", "select query_id, count(distinct i) as m from stream group by all"),
        ("first_", "select query_id, id, min(rank) as first from stream group by all"),
        ("tau", f"select query_id, rank, {total(m, 'val')} as tau from stream group by all having count(*) = {m}"),
        ("last_", "select query_id, max(rank) as stop from stream group by all"),
        ("reach", "select s.query_id, s.id, s.score, f.first, greatest(f.first, coalesce(min(t.rank), max(l.stop))) as settled from scores s join first_ f using (query_id, id) join last_ l on l.query_id = s.query_id left join tau t on t.query_id = s.query_id and t.tau >= s.score group by s.query_id, s.id, s.score, f.first"),
        ("stop", f"select query_id, settled as stop from (select *, row_number() over (partition by query_id order by settled) as n from reach) where n = {k}"),
        ("costs", "select query_id, cast(stop as bigint) as depth, cast(stop * m as bigint) as seq_access, cast((m - 1) * count(*) as bigint) as rand_access, cast(count(*) as bigint) as seen from reach join stop using (query_id) join sizes using (query_id) where first <= stop group by query_id, stop, m"),
    ]


COSTS = "select query_id, depth, seq_access, rand_access, seen from costs"
GRID_STREAM = ("stream", "select query_id, i, row_number() over (partition by query_id, i order by d, traj_id) as rank, traj_id as id, d as val from near")
TREE_STREAM = ("stream", """select query_id, i, row_number() over (partition by query_id, i order by d, traj_id, seq) as rank, traj_id as id, d as val
   from (select q.query_id, q.i, p.traj_id, p.seq, sqrt((q.x - p.x) * (q.x - p.x) + (q.y - p.y) * (q.y - p.y)) / p.w as d from wp p, q q where p.w > 0)""")
SCORES = ("scores", "select query_id, traj_id as id, dist as score from sums")

PART_STREAM = ("stream", "select 0 as query_id, i, row_number() over (partition by i order by val, id) as rank, id, val from (select p_partkey as id, 0 as i, cast(p_size as double) as val from part union all select p_partkey, 1, p_retailprice from part)")
PART_SCORES = ("scores", "select 0 as query_id, p_partkey as id, cast(0 as double) + cast(p_size as double) + p_retailprice as score from part")


def best(k: int, source: str = "scores") -> str:
    return f"select query_id, cast(row_number() over (partition by query_id order by score, id) as integer) as rank, id, round(score, 6) as score from {source} qualify rank <= {k}"


def quality(m: int, k: int, measure: str, source: str, prefix: str = "") -> list[tuple[str, str]]:
    """(query_id, rank, traj_id, quality) as ``<measure>_q``."""
    return [
        near(weighted=measure == "weighted", name=f"{measure}_near"),
        sums(m, f"{measure}_sums", f"{measure}_near"),
        (f"{measure}_top", f"select * from (select *, row_number() over (partition by query_id order by dist, traj_id) as rank from {measure}_sums) where rank <= {k}"),
        (f"{measure}_q", f"select '{measure}' as measure, t.query_id, t.rank, t.traj_id, {total(m, 'n.match_dwell')} as quality from {measure}_top t join {measure}_near n using (query_id, traj_id) group by all"),
    ]


def geo() -> tuple[str, str]:
    from math import cos, radians

    per_lon = 111320.0 * cos(radians(39.9))
    return "geo", f"select traj_id, seq, cast(39.9 as double) + y / cast(111320 as double) as lat, cast(116.4 as double) + x / {per_lon!r}::double as lon from walk_user"


def utm() -> str:
    from math import sqrt

    a, f = 6378137.0, 1 / 298.257223563
    n = f / (2 - f)
    radius = a / (1 + n) * (1 + n**2 / 4 + n**4 / 64)
    terms = (n / 2 - 2 * n**2 / 3 + 5 * n**3 / 16, 13 * n**2 / 48 - 3 * n**3 / 5, 61 * n**3 / 240)
    ecc = 2 * sqrt(n) / (1 + n)
    east = " + ".join(["eta", *(f"{t!r}::double * cos({2 * j} * xi) * sinh({2 * j} * eta)" for j, t in enumerate(terms, 1))])
    north = " + ".join(["xi", *(f"{t!r}::double * sin({2 * j} * xi) * cosh({2 * j} * eta)" for j, t in enumerate(terms, 1))])
    return ctes(
        WALK_USER, geo(),
        ("a", f"select traj_id, seq, cast(floor((lon + 180) / 6) as bigint) % 60 + 1 as zone, sin(lat * {pi / 180!r}::double) as s, lon from geo"),
        ("b", f"select traj_id, seq, zone, sinh(atanh(s) - {ecc!r}::double * atanh({ecc!r}::double * s)) as c, (lon - ((zone - 1) * 6 - 177)) * {pi / 180!r}::double as lam from a"),
        ("d", "select traj_id, seq, zone, atan2(c, cos(lam)) as xi, atanh(sin(lam) / sqrt(c * c + 1)) as eta from b"),
    ) + f"select traj_id, seq, cast(zone as integer) as zone, round(500000 + ({east}) * {0.9996 * radius!r}::double, 3) as x, round(({north}) * {0.9996 * radius!r}::double, 3) as y from d"


def thinned(source: str = "walk_user", min_gap: float = 30, min_move: float = 1) -> list[tuple[str, str]]:
    """(traj_id, seq, x, y, t, old_seq) as ``thinned``. Recursive: each step takes the next sample and carries the last one kept."""
    return [
        ("thinned", f"""
        with recursive steps as (select traj_id, seq, x, y, t, x as kx, y as ky, t as kt, true as keep from {source} where seq = 0
        union all
        select p.traj_id, p.seq, p.x, p.y, p.t, case when ok then p.x else s.kx end, case when ok then p.y else s.ky end, case when ok then p.t else s.kt end, ok
        from steps s join (select * from {source}) p on p.traj_id = s.traj_id and p.seq = s.seq + 1,
             lateral (select p.t - s.kt >= {min_gap} and (p.x - s.kx) * (p.x - s.kx) + (p.y - s.ky) * (p.y - s.ky) >= {min_move * min_move} as ok) z)
        select traj_id, cast(row_number() over (partition by traj_id order by seq) - 1 as integer) as seq, x, y, t, seq as old_seq from steps where keep"""),
    ]


def thin(min_gap: float = 30, min_move: float = 1) -> str:
    return ctes(WALK_USER, *thinned("walk_user", min_gap, min_move)) + "select traj_id, seq, round(x, 6) as x, round(y, 6) as y, old_seq from thinned"


PROFILE = ctes(WALK_USER, ("s", "select traj_id, t - lag(t) over (partition by traj_id order by seq) as gap, sqrt((x - lag(x) over (partition by traj_id order by seq)) * (x - lag(x) over (partition by traj_id order by seq)) + (y - lag(y) over (partition by traj_id order by seq)) * (y - lag(y) over (partition by traj_id order by seq))) as step from walk_user"), ("e", "select traj_id, count(*) as n, sum(gap) as gaps, sum(step) as steps, count(step) as n_steps from s group by 1")) + "select count(*) as n_traj, cast(sum(n) as bigint) as n_points, min(n) as len_min, quantile_cont(n, 0.5) as len_median, max(n) as len_max, round(sum(gaps) / sum(n_steps), 3) as mean_gap, round(sum(steps) / sum(n_steps), 3) as mean_step from e"

LN100 = log(100.0)


def sweep(base: list[tuple[str, str]], settings: list[tuple[int, int]], count: int = 20, made: bool = False) -> str:
    """Mean costs (algorithm, m, k, depth, seq_access, rand_access) of the four algorithms over (m, k), from whole
    streams. ``base`` ends in ``wp``; with ``made`` it also has the queries ``q`` of size 3."""
    ms, q, parts = sorted({m for m, _ in settings}), [], []
    for m in ms:
        if made:
            q.append(f"select query_id * 100 + {m} as query_id, i, x, y from q")
            continue
        for name, body in queries(m=m, count=count):
            for n in ("pool", "picked", "drawn"):
                body = re.sub(rf"\b{n}\b", f"{n}_{m}", body)
            parts.append((f"{name}_{m}", body))
        q.append(f"select query_id * 100 + {m} as query_id, i, x, y from q_{m}")
    most = max(ms)
    out = [
        *base, *parts, ("asked", " union all ".join(q)), near(q="asked"), sums(most), SCORES,
        ("sizes", "select query_id, count(*) as m from asked group by 1"),
        ("ks", "select * from (values " + ", ".join(f"({m}, {k})" for m, k in sorted(set(settings))) + ") t(m, k)"),
        ("grid_stream", GRID_STREAM[1]), ("tree_stream", TREE_STREAM[1].replace("wp p, q q", "wp p, asked q")),
    ]
    for a in ("grid", "tree"):
        out += [
            (f"{a}_first", f"select query_id, i, id, min(rank) as rank, min(val) as val from {a}_stream group by all"),
            (f"{a}_full", f"select f.query_id, m, id, max(rank) as mx from {a}_first f join sizes s on s.query_id = f.query_id group by f.query_id, m, id having count(*) = m"),
            (f"{a}_fstop", f"select query_id, f.m, ks.k, mx as stop from (select *, row_number() over (partition by query_id order by mx) as n from {a}_full) f join ks on ks.m = f.m and n = ks.k"),
            (f"{a}_fa", f"""select query_id, m, k, stop as depth, stop * m as seq_access, sum(m - known) as rand_access
               from (select f.query_id, t.m, t.k, t.stop, id, count(*) as known from {a}_first f join {a}_fstop t on t.query_id = f.query_id and f.rank <= t.stop group by all) group by query_id, m, k, stop"""),
            (f"{a}_tau", f"select query_id, tau, min(rank) as rank from (select t.query_id, rank, {total(most, 'val')} as tau from {a}_stream t join sizes s on s.query_id = t.query_id group by t.query_id, rank, m having count(*) = m) group by query_id, tau"),
            (f"{a}_seen", f"select f.query_id, f.id, f.first, s.score, e.stop as last from (select query_id, id, min(rank) as first from {a}_first group by all) f join scores s on s.query_id = f.query_id and s.id = f.id join (select query_id, max(rank) as stop from {a}_stream group by 1) e on e.query_id = f.query_id"),
            (f"{a}_settled", f"select s.query_id, z.m, s.id, s.first, greatest(s.first, coalesce(t.rank, s.last)) as settled from {a}_seen s asof left join {a}_tau t on s.query_id = t.query_id and t.tau >= s.score join sizes z on z.query_id = s.query_id"),
            (f"{a}_tstop", f"select query_id, f.m, ks.k, settled as stop from (select *, row_number() over (partition by query_id order by settled) as n from {a}_settled) f join ks on ks.m = f.m and n = ks.k"),
            (f"{a}_ta", f"select t.query_id, t.m, t.k, t.stop as depth, t.stop * t.m as seq_access, (t.m - 1) * count(*) as rand_access from {a}_settled s join {a}_tstop t on t.query_id = s.query_id and s.first <= t.stop group by t.query_id, t.m, t.k, t.stop"),
        ]
    one = "select '{0}' as algorithm, cast(m as integer) as m, cast(k as integer) as k, round(avg(depth), 3) as depth, round(avg(seq_access), 3) as seq_access, round(avg(rand_access), 3) as rand_access from {0} group by m, k"
    return ctes(*out) + " union all ".join(one.format(n) for n in ("grid_ta", "grid_fa", "tree_ta", "tree_fa"))


SPACE = ("space_", "select min(x) - 500 as low_x, min(y) - 500 as low_y, max(x) + 500 as high_x, max(y) + 500 as high_y from wp")


def cell_at(h: int) -> str:
    """Column and row of (x, y) in ``space_``."""
    n = 1 << h
    one = "least(greatest(cast(floor(({0} - low_{0}) / ((high_{0} - low_{0}) / {1})) as bigint), 0), {2})"
    return f"{one.format('x', n, n - 1)} as ci, {one.format('y', n, n - 1)} as cj"


def mindist(x: str = "x", y: str = "y") -> str:
    """Distance to the box x0, y0, x1, y1."""
    dx, dy = f"greatest(x0 - {x}, 0, {x} - x1)", f"greatest(y0 - {y}, 0, {y} - y1)"
    return f"sqrt({dx} * {dx} + {dy} * {dy})"


def maxdist(x: str = "x", y: str = "y") -> str:
    dx, dy = f"greatest(abs({x} - x0), abs({x} - x1))", f"greatest(abs({y} - y0), abs({y} - y1))"
    return f"sqrt({dx} * {dx} + {dy} * {dy})"


def boxes(low: int, high: int, space: tuple[str, str] = SPACE) -> list[tuple[str, str]]:
    """``boxes`` (level, code, x0, y0, x1, y1): all cells of the levels from low to high."""
    every = " union all ".join(f"select {h} as level, {1 << h} as n, ci, cj from range({1 << h}) a(ci), range({1 << h}) b(cj)" for h in range(low, high + 1))
    code = " + ".join(f"((ci >> {b}) & 1) * {1 << (2 * b)} + ((cj >> {b}) & 1) * {1 << (2 * b + 1)}" for b in range(max(high, 1)))
    edge = "low_{0} + {1} * ((high_{0} - low_{0}) / n)"
    sides = f"{edge.format('x', 'ci')} as x0, {edge.format('y', 'cj')} as y0, {edge.format('x', '(ci + 1)')} as x1, {edge.format('y', '(cj + 1)')} as y1"
    return [space, ("boxes", f"select level, cast({code} as bigint) as code, {sides} from ({every}), space_")]


def held(rects: str, key: str) -> list[tuple[str, str]]:
    """``held`` (key, traj_id, n_cand): the samples that no other one of their trajectory beats all over a rectangle of ``rects``."""
    names = [k.strip() for k in key.split(",")]
    same = " and ".join(f"b.{k} = a.{k}" for k in (*names, "traj_id"))
    gap = "(b.w * b.w - a.w * a.w)"
    circle = f"(b.w * b.w * a.x - a.w * a.w * b.x) / {gap} as cx, (b.w * b.w * a.y - a.w * a.w * b.y) / {gap} as cy, a.w * b.w * sqrt((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y)) / abs({gap}) as rad"
    line = "b.x * b.x + b.y * b.y - a.x * a.x - a.y * a.y"
    least = "least(2 * (b.x - a.x) * a.x0, 2 * (b.x - a.x) * a.x1) + least(2 * (b.y - a.y) * a.y0, 2 * (b.y - a.y) * a.y1)"
    return [
        ("seen_", f"select {key}, x0, y0, x1, y1, traj_id, seq, x, y, w, {mindist()} / w as near, {maxdist()} / w as far from {rects}, wp where w > 0"),
        ("boxed", f"select * from (select *, min(far) over (partition by {key}, traj_id) as least from seen_) where near <= least * (1 + 1e-9)"),
        ("rivals", f"select a.*, {gap} as gap, a.x = b.x and a.y = b.y as together, b.seq < a.seq as later, {circle}, {least} as side, {line} as edge from boxed a join boxed b on {same} and b.seq <> a.seq"),
        ("lost", f"""select distinct {key}, traj_id, seq from rivals where case when together then gap > 0 or (gap = 0 and later)
           when gap = 0 then side > edge + 1e-9 * abs(edge) when gap > 0 then {mindist('cx', 'cy')} > rad * (1 + 1e-9) else {maxdist('cx', 'cy')} < rad * (1 - 1e-9) end"""),
        ("held", f"select {key}, traj_id, count(*) as n_cand, min(near) as lb from boxed anti join lost using ({key}, traj_id, seq) group by all"),
    ]


def candidates(low: int, high: int, space: tuple[str, str] = SPACE) -> list[tuple[str, str]]:
    """``held`` (level, code, traj_id, n_cand, lb) in all cells of the levels."""
    return [*boxes(low, high, space), *held("boxes", "level, code")]


def reads(h: int) -> list[tuple[str, str]]:
    """``reads`` (query_id, seq_blocks, peak_queue) of a search over grid lists that stopped at ``costs``.

    In a round a list has been read up to the first entry whose bound is above the distance just released."""
    edge = "low_{0} + {1} * ((high_{0} - low_{0}) / " + str(1 << h) + ")"
    sides = f"{edge.format('x', 'ci')} as x0, {edge.format('y', 'cj')} as y0, {edge.format('x', '(ci + 1)')} as x1, {edge.format('y', '(cj + 1)')} as y1"
    return [
        SPACE, ("cells_", f"select *, ci * 100000 + cj as code from (select query_id, i, {cell_at(h)} from q, space_)"),
        ("rect_", f"select distinct code, {sides} from cells_, space_"), *held("rect_", "code"),
        ("entry", "select query_id, i, traj_id as id, lb, n_cand, row_number() over (partition by query_id, i order by lb, traj_id) as entry, count(*) over (partition by query_id, i) as n from cells_ join held using (code)"),
        ("rounds", "select s.query_id, s.i, s.rank, s.val from stream s join costs c on c.query_id = s.query_id and s.rank <= c.depth"),
        ("taken", "select r.query_id, r.i, r.rank, least(any_value(e.n), count(*) filter (where e.lb <= r.val) + 1) as entries from rounds r join entry e on e.query_id = r.query_id and e.i = r.i group by all"),
        ("queues", "select query_id, max(held_) as peak_queue from (select query_id, rank, sum(entries - rank) as held_ from taken group by all) group by 1"),
        ("lists", "select e.query_id, e.i, sum(20 + 24 * n_cand) as bytes from entry e join taken t on t.query_id = e.query_id and t.i = e.i join costs c on c.query_id = t.query_id and c.depth = t.rank where e.entry <= t.entries group by all"),
        ("reads", "select query_id, sum(greatest(1, ceil(bytes / 512))) as seq_blocks, any_value(peak_queue) as peak_queue from lists join queues using (query_id) group by 1"),
    ]


def quadtree(source: str, capacity: int, deepest: int) -> list[tuple[str, str]]:
    """``leaves_`` (level, code, n_points) of the linear quadtree over ``source`` in ``space_``."""
    code = " + ".join(f"((ci >> {b}) & 1) * {1 << (2 * b)} + ((cj >> {b}) & 1) * {1 << (2 * b + 1)}" for b in range(deepest))
    return [
        SPACE, ("deep", f"select cast({code} as bigint) as cell from (select {cell_at(deepest)} from {source}, space_)"),
        ("node_", f"select l as level, cell >> (2 * ({deepest} - l)) as code, count(*) as n from deep, range({deepest + 1}) g(l) group by all"),
        ("split_", f"select level, code from node_ where n > {capacity} and level < {deepest}"),
        ("known_", "select 0 as level, 0 as code union all select level + 1, code * 4 + k from split_, range(4) g(k)"),
        ("leaves_", "select k.level, k.code, coalesce(n.n, 0) as n_points from known_ k left join node_ n on n.level = k.level and n.code = k.code anti join split_ s on s.level = k.level and s.code = k.code"),
    ]
