"""The registered queries of this package."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from wayrank.llm import ann, fingerprints, htmltext, langid, mixing, packing, sharding, simhash, toxicity, url_filter
from wayrank.llm.common import table

#: (verdict, host, path) of the rules of ``op7``.
RULES = [("allow", "org", "/"), ("block", "example.org", "/es/"), ("block", "example.org", "/en/1"), ("allow", "com", "/fr/"), ("block", "com", "/de/")]


def op1_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.fingerprint_documents(table(spark, sf_dir, "documents"))


def op2_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.identify(table(spark, sf_dir, "documents"))


def op3_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shard_documents(table(spark, sf_dir, "documents"), sharding.HashTree.of(8))


def op4_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann.nearest(table(spark, sf_dir, "embeddings"))


def op5_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return htmltext.main_text(table(spark, sf_dir, "pages"))


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.score(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op7_url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filter.judge(table(spark, sf_dir, "pages"), url_filter.rule_frame(spark, RULES))


def op8_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"))


def op9_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = simhash.near_groups(table(spark, sf_dir, "documents"))
    return got.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op10_mixture(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = mixing.mix(table(spark, sf_dir, "documents"))
    return got.select("doc_id", "size", "source_size", F.round("target", 6).alias("target"), "taken")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_fingerprints, op2_language, op3_shards, op4_neighbours, op5_main_text, op6_toxicity, op7_url_rules, op8_packing, op9_near_duplicates, op10_mixture)}


SPLIT_URL = """
    select page_id, lower_host as host, path from (
      select page_id, translate(regexp_extract(rest, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as lower_host,
             regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) as path
      from (select page_id, case when contains(url, '://') then substr(url, instr(url, '://') + 3) else '' end as rest from pages))
"""

ORACLES = {
    "op7_url_rules": f"""
    with u as ({SPLIT_URL}),
    r(verdict, rhost, rpath) as (values ('allow', 'org', '/'), ('block', 'example.org', '/es/'), ('block', 'example.org', '/en/1'), ('allow', 'com', '/fr/'), ('block', 'com', '/de/')),
    m as (select u.page_id, u.host, u.path, r.rhost || r.rpath as rule, r.verdict,
                 row_number() over (partition by u.page_id, u.host, u.path order by length(r.rhost || r.rpath) desc nulls last) as n
          from u left join r on (u.host = r.rhost or ends_with(u.host, '.' || r.rhost)) and starts_with(u.path, r.rpath))
    select page_id, host, path, rule, coalesce(verdict, 'allow') as verdict from m where n = 1
    """,
}


def _place_sql(tree: sharding.HashTree) -> str:
    """A shard of the hash tree as a SQL expression over ``k``, the key's text."""

    def draw(name: str, weight: float) -> str:
        u = f"(cast('0x' || substr(md5('{tree.seed}/{name}|' || k), 1, {sharding.DIGITS}) as bigint) + 0.5::double) / {sharding.RANGE!r}::double"
        return f"-ln({u}) / {weight!r}::double"

    def pick(options: list[tuple[int, str, float]], then: dict[int, str]) -> str:
        if len(options) == 1:
            return then[options[0][0]]
        draws = {i: draw(n, w) for i, n, w in options}
        least = f"least({', '.join(draws.values())})"
        return "case " + " ".join(f"when {d} = {least} then {then[i]}" for i, d in draws.items()) + " end"

    def descend(leaves: list[sharding.Leaf], name: str, levels: tuple[str, ...]) -> str:
        groups: dict[int, list[sharding.Leaf]] = {}
        for x in leaves:
            groups.setdefault(getattr(x, levels[0]), []).append(x)
        below = {i: str(i) if len(levels) == 1 else descend(g, f"{name}{i}.", levels[1:]) for i, g in groups.items()}
        return pick([(i, f"{name}{i}", float(sum(x.weight for x in g))) for i, g in sorted(groups.items())], below)

    return descend(list(tree.leaves), "", ("region", "rack", "shard"))


ORACLES["op3_shards"] = f"""
    with t as (select list_transform(range(256), lambda n: list_reduce(list_concat([n], range(8)), lambda c, i: case when c & 1 = 1 then xor(c >> 1, 3988292384) else c >> 1 end)) as crc),
    d as (select doc_id, coalesce(doc_id::varchar, '') as k, hex(encode(coalesce(text, ''))) as h, coalesce(octet_length(encode(text)), 0) + 1 as size from documents),
    c as (select doc_id, k, size, xor(list_reduce(list_concat([4294967295::bigint], list_transform(regexp_extract_all(h, '..'), lambda b: ('0x' || b)::bigint)), lambda c, b: xor(c >> 8, t.crc[(xor(c, b) & 255) + 1])), 4294967295) as text_crc32 from d, t),
    p as (select *, {_place_sql(sharding.HashTree.of(8))} as shard, {_place_sql(sharding.HashTree.of(8).grown())} as grown_shard from c)
    select doc_id, size::bigint as size, text_crc32::bigint as text_crc32, 'key' as law, shard::integer as shard,
           cast(row_number() over (partition by shard order by coalesce(doc_id % {sharding.BUCKETS}, 0), doc_id, size, text_crc32) - 1 as bigint) as slot, grown_shard::integer as grown_shard from p
"""

ORACLES["op10_mixture"] = """
    with recursive d as (select doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+')) as size, md5('11|' || coalesce(doc_id::varchar, '')) as digest from documents),
    s as (select source, coalesce('s' || source, 'n') as src, sum(size)::bigint as source_size, count(*) as n from d group by all),
    o as (select *, 1 + (row_number() over (order by source nulls last) - 1) % 3 as w, sum(source_size) over ()::double as total, 3 * source_size as cap from s),
    f(step, src, target, done) as (  -- shares what is above the caps again until nothing is
      select 0, src, null::double, false from o
      union all
      select step + 1, src, case when done then target when share > cap then cap::double else share end, done or share > cap from (
        select f.step, f.src, f.target, f.done, o.cap, (o.total - coalesce(sum(case when f.done then o.cap end) over (), 0)) * o.w / sum(case when not f.done then o.w end) over () as share
        from f join o using (src)) where step < 40),
    g as (select o.*, f.target from o join f using (src) where f.step = 40),
    b as (select *, least(4096, greatest(1, floor(sum(source_size) over () / (count(*) over () * 4096))))::bigint as block, ceil(least(n / 500, 20000.0))::bigint as shards from g),
    p as (select d.*, b.src, b.source_size, b.target, b.block, ('0x' || substr(digest, 1, 8))::bigint % b.shards as shard from d join b on d.source is not distinct from b.source),
    l as (select src, shard, sum(size)::bigint as line, any_value(target) as target, any_value(source_size) as source_size, greatest(1, round(sum(size) / any_value(block)))::bigint as nb from p group by all having sum(size) > 0),
    h as (select src, any_value(target) * sum(nb) / any_value(source_size) as wish from l group by src),
    hs as (select *, round(sum(wish) over ())::bigint as seats from h),
    hq as (select src, count(*) as quota from (select src, row_number() over (order by wish / (j + 0.5::double) desc, src, j) as r, seats from hs, lateral (select unnest(range(0, ceil(wish + 3)::bigint)) as j)) where r <= seats group by src),
    ls as (select l.*, hq.quota, sum(nb) over (partition by src) as all_nb from l join hq using (src)),
    lq as (select src, shard, count(*) as got from (select src, shard, quota, row_number() over (partition by src order by nb / (j + 0.5::double) desc, shard, j) as r from ls, lateral (select unnest(range(0, ceil(quota * nb / all_nb + 3)::bigint)) as j)) where r <= quota group by all),
    q as (select ls.src, ls.shard, ls.line, ls.nb, least(coalesce(lq.got, 0), 3 * ls.nb) as got from ls left join lq using (src, shard)),
    t as (select src, shard, line, nb, got // nb as passes, k, (k * line + nb - 1) // nb as low, ((k + 1) * line + nb - 1) // nb as high,
                 row_number() over (partition by src, shard order by md5('11|' || src || '|' || shard || '|' || k)) <= got % nb as chosen from q, lateral (select unnest(range(0, nb)) as k)),
    a as (select *, sum(size) over (partition by src, shard order by digest, doc_id, size rows between unbounded preceding and current row) as stop from p),
    c as (select a.doc_id, a.size, a.source_size, a.target, a.src, a.shard, a.digest, coalesce(sum(case when chosen then least(a.stop, t.high) - greatest(a.stop - a.size, t.low) end), 0) as covered, max(t.passes) as passes
          from a left join t on a.src = t.src and a.shard = t.shard and a.size > 0 and t.low < a.stop and t.high > a.stop - a.size group by all)
    select doc_id, size::bigint as size, source_size::bigint as source_size, round(target, 6) as target, (coalesce(passes, 0) * size + covered)::bigint as taken from c
"""


def oracle_sql() -> dict[str, str]:
    return dict(ORACLES)
