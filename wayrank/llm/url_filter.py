"""URL filters by a sort-merge range join over reversed-host keys.

A rule is a host and a path prefix. Its canonical key is the host's labels in
reverse order, joined by dots, the byte 0xFE and the path: ``org.example`` FE ``/es/``.
Every URL has one key for each suffix of its host that has no more labels than the
rules' hosts have, so a rule fits the URL exactly if one of those keys starts with the
rule's key, that is, lies in the interval from the key to the key followed by the byte
0xFF. No UTF-8 text holds FE or FF, so a host ends at a label's border even before an
empty path. These intervals nest or are disjoint. A sweep over keys and interval ends
in sorted order therefore needs one stack of the rules that are open; each interval
end carries the stack that holds from there on.

Everything is DataFrame functions. Rule boundaries are copied to every salt, URLs
go to one, so each task sweeps an even share of the URLs whatever their hosts.
"""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from wayrank.llm.common import width


def split_url(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lower-cased) and path of a URL; both empty for null or without ``://``."""
    at = F.instr(url, "://")
    rest = F.coalesce(F.when(at > 0, F.substr(url, at + 3)), F.lit(""))
    host = F.translate(F.regexp_extract(rest, r"^([^/?#]*)", 1), string.ascii_uppercase, string.ascii_lowercase)
    return host, F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)


def rule_frame(spark: SparkSession, rules: list[tuple[str, str, str]]) -> DataFrame:
    """Rules from (verdict, host, path) triples, as literals of the plan."""
    names = ("verdict", "host", "path")
    rows = [F.struct(*[F.lit(v).cast("string").alias(n) for n, v in zip(names, r, strict=True)]) for r in rules]
    kind = "array<struct<verdict:string,host:string,path:string>>"
    return spark.range(1).select(F.inline(F.array(*rows).cast(kind)))


def _lower(host: str) -> Column:
    return F.translate(host, string.ascii_uppercase, string.ascii_lowercase)


def _key(reversed_host: Column, path: Column) -> Column:
    return F.concat(F.encode(reversed_host, "utf-8"), F.unhex(F.lit("FE")), F.encode(path, "utf-8"))


def _boundaries(rules: DataFrame) -> DataFrame:
    """Interval ends with the stack of rules (outermost first) that holds from there on."""
    rev = F.array_join(F.reverse(F.split(_lower("host"), r"\.")), ".")
    one = (
        rules.where("host is not null and path is not null and verdict in ('allow', 'block')")
        .select(_key(rev, F.col("path")).alias("key"), F.concat(_lower("host"), "path").alias("rule"), F.length("host").alias("hosts"), "verdict")
        .groupBy("key", "rule", "hosts")
        .agg(F.max("verdict").alias("verdict"))
    )
    entry = F.struct(F.length("rule").alias("len"), F.col("hosts"), F.col("rule"), F.col("verdict"))
    outer = one.select(F.col("key").alias("prefix"), entry.alias("entry"))
    prefixes = one.select("key", F.explode(F.sequence(F.lit(1), F.length("key"))).alias("n")).select("key", F.expr("substring(key, 1, n)").alias("prefix"))
    chain = prefixes.join(outer, "prefix").groupBy("key").agg(F.array_sort(F.collect_list("entry")).alias("stack"))
    ends = F.array(
        F.struct(F.col("key").alias("at"), F.lit(1).alias("kind"), F.col("stack").alias("stack")),
        F.struct(F.concat("key", F.unhex(F.lit("FF"))).alias("at"), F.lit(0).alias("kind"), F.slice("stack", F.lit(1), F.size("stack") - 1).alias("stack")),
    )
    return chain.select(F.explode(ends).alias("e")).select("e.*")


def judge(pages: DataFrame, rules: DataFrame, *, url: str = "url", keep: tuple[str, ...] = ("page_id",), default: str = "allow") -> DataFrame:
    """Verdict for every row of ``pages``.

    Returns ``keep``, host, path, rule (host and path of the longest rule that fits,
    ties to the longer host; null if none) and verdict (``default`` without a rule).
    Of two rules with one key, ``block`` wins; rules with nulls are ignored.
    Repeated rows stay repeated, a null url has empty host and path, an empty table
    gives an empty result, other columns are not read.
    """
    spark = pages.sparkSession
    salts = 4 * width(spark)
    host, path = split_url(F.col(url))
    rows = pages.select(*[F.col(c).alias(f"k{i}") for i, c in enumerate(keep)], host.alias("host"), path.alias("path"))
    rows = rows.withColumn("uid", F.monotonically_increasing_id())
    rows = rows.withColumn("salt", F.pmod(F.xxhash64("uid", "host", "path"), F.lit(salts)).cast("int"))
    own = [f"k{i}" for i in range(len(keep))]
    # A suffix with more labels than any rule's host can't fit: a host of any length has few keys.
    deepest = rules.agg(F.coalesce(F.max(F.size(F.split("host", r"\."))), F.lit(0)).alias("deepest"))
    rows = rows.crossJoin(F.broadcast(deepest)).withColumn("labels", F.reverse(F.split("host", r"\.")))  # one row
    few = F.greatest(F.lit(1), F.least(F.size("labels"), F.col("deepest")))
    keys = F.transform(F.sequence(F.lit(1), few), lambda n: _key(F.array_join(F.slice("labels", F.lit(1), n), "."), F.col("path")))
    asked = rows.select("salt", F.explode(keys).alias("at"), F.lit(2).alias("kind"), "uid", "host", "path", *own)
    ends = _boundaries(rules).select(F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("salt"), "at", "kind", "stack")
    swept = asked.unionByName(ends, allowMissingColumns=True).withColumn(
        "open", F.last("stack", ignorenulls=True).over(Window.partitionBy("salt").orderBy("at", "kind").rowsBetween(Window.unboundedPreceding, 0))
    )
    best = F.when(F.size("open") > 0, F.element_at("open", -1))
    found = swept.where("kind = 2").groupBy("salt", "uid").agg(*[F.first(c).alias(c) for c in (*own, "host", "path")], F.max(best).alias("best"))
    return found.select(
        *[F.col(f"k{i}").alias(c) for i, c in enumerate(keep)],
        "host",
        "path",
        F.col("best.rule").alias("rule"),
        F.coalesce("best.verdict", F.lit(default)).alias("verdict"),
    )
