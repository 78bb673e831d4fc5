"""Mixing sources to target weights by Sainte-Lague apportionment.

Targets share a total among sources by weight; no target passes ``most`` times its
source's size, what is left over is shared again by weight (a water level over the
sources, found from running sums). Every source is laid out in shards; in a shard
the documents stand in seeded order on a line of words that is divided into blocks
of equal length. Highest quotients turn targets into whole numbers of blocks, first
for the sources, then for each source's shards. A shard's quota is met by whole
passes over its blocks and, for the rest, by the blocks with the least seeded
digests. A document gives the words that chosen blocks cover.

Only ids, sources and sizes are shuffled; everything is DataFrame functions.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from wayrank.llm.common import WORD, cut, row_of


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("bigint")


def apportion(units: DataFrame, group: list[str], unit: list[str], weight: str, seats: str, out: str) -> DataFrame:
    """Sainte-Lague quotas: within each group, ``seats`` go to the highest quotients
    ``weight / (j + 1/2)``, ties in the order of ``unit``.

    A divisor that is surely too large gives each unit its sure seats; only the few
    quotients between it and one that is surely too small compete for the rest, so
    at most about three rows per unit are ranked. Returns the columns of ``units``
    and ``out``; units without weight get none.
    """
    w, s = F.col(weight).cast("double"), F.col(seats).cast("double")
    all_w = F.sum(F.when(w > 0, w)).over(Window.partitionBy(*group))
    n = F.sum(F.when(w > 0, 1.0)).over(Window.partitionBy(*group))
    df = units.withColumn("_w", all_w).withColumn("_n", n)
    sure = F.when((w > 0) & (s > F.col("_n") / 2), F.floor(w * (s - F.col("_n") / 2) / F.col("_w") + 0.5 - 1e-9)).otherwise(0)
    most = F.when((w > 0) & (s > 0), F.floor(w * (s + F.col("_n") / 2) / F.col("_w") + 0.5) + 1).otherwise(0)
    df = df.withColumn("_sure", F.greatest(sure, F.lit(0)).cast("bigint")).withColumn("_most", most.cast("bigint"))
    df = df.withColumn("_left", F.col(seats) - F.sum("_sure").over(Window.partitionBy(*group)))
    rivals = F.when(F.col("_most") > F.col("_sure"), F.sequence(F.col("_sure"), F.col("_most") - 1))
    rank = F.row_number().over(Window.partitionBy(*group).orderBy((F.col(weight).cast("double") / (F.col("_j") + 0.5)).desc_nulls_last(), *unit, "_j"))
    won = F.sum(F.when(F.col("_j").isNotNull() & (F.col("_rank") <= F.col("_left")), 1).otherwise(0))
    return (
        df.select("*", F.explode_outer(rivals).alias("_j"))
        .withColumn("_rank", rank)
        .groupBy(*units.columns)
        .agg((F.first("_sure") + won).cast("bigint").alias(out))
    )


def source_targets(sizes: DataFrame, weights: tuple[float, ...], share: float, most: float) -> DataFrame:
    """Targets of sources: ``sizes`` has source and source_size, one row each.

    Weights repeat over the sources in code point order, null last. The one ordered
    window is over the sources, not over documents.
    """
    order = Window.orderBy(F.col("source").asc_nulls_last())
    w = F.element_at(F.array(*[F.lit(float(x)) for x in weights]), (F.col("pos") % len(weights) + 1).cast("int"))
    df = sizes.withColumn("pos", F.row_number().over(order) - 1).withColumn("weight", w)
    df = df.withColumn("cap", F.col("source_size") * F.lit(float(most)))
    df = df.withColumn("total", F.sum("source_size").over(Window.partitionBy()) * F.lit(float(share)))
    by_level = Window.orderBy(F.col("cap") / F.col("weight"), "pos")
    df = df.withColumn("capped", F.coalesce(F.sum("cap").over(by_level.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)))
    df = df.withColumn("open", F.sum("weight").over(by_level.rowsBetween(0, Window.unboundedFollowing)))
    df = df.withColumn("level", (F.col("total") - F.col("capped")) / F.col("open"))
    # The water level is that of the first source, by cap per weight, which it doesn't reach.
    level = F.min(F.when(F.col("level") * F.col("weight") <= F.col("cap"), F.struct(F.col("cap") / F.col("weight"), "pos", "level"))).over(Window.partitionBy())
    df = df.withColumn("level", level["level"])
    return df.select("source", "source_size", "weight", F.coalesce(F.least(F.col("cap"), F.col("level") * F.col("weight")), F.col("cap")).alias("target"))


def mix(
    docs: DataFrame,
    *,
    doc_id: str = "doc_id",
    text: str = "text",
    source: str = "source",
    weights: tuple[float, ...] = (1, 2, 3),
    share: float = 1.0,
    most: int = 3,
    seed: int = 11,
    blocks: int = 4096,
    longest: int = 4096,
    docs_per_shard: int = 500,
    most_shards: int = 20_000,
    whole: bool = False,
) -> DataFrame:
    """How much of every document the mix takes.

    Returns doc_id, source, size (words; null text 0), source_size, target (its
    source's) and taken (words, repeats counted, at most ``most`` times the size). A
    source has about ``blocks`` blocks of at most ``longest`` words, in shards of
    about ``docs_per_shard`` documents (more beyond ``most_shards``), so a source with
    a third of all rows only has more shards. The seed and the ids decide; reruns agree. Repeated rows stay,
    a null source is one source and the last, an empty table gives an empty result,
    other columns are not read. With ``whole`` documents are taken or left as they are:
    in a shard's seeded order those whose middle lies within the words of its last
    blocks, so a shard misses its quota by half a document at most.
    """
    slim = docs.select(F.col(doc_id).alias("doc_id"), F.col(source).alias("source"), word_count(F.col(text)).alias("size"))
    digest = F.md5(F.concat(F.lit(f"{seed}|"), F.coalesce(F.col("doc_id").cast("string"), F.lit(""))))
    slim = cut(slim.withColumn("digest", digest))
    by_source = slim.groupBy("source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("n"))
    goal = source_targets(by_source.select("source", "source_size"), weights, share, most)
    spread = Window.partitionBy()
    goal = (
        goal.join(by_source.select(F.col("source").alias("s2"), "n"), F.col("source").eqNullSafe(F.col("s2")))
        .drop("s2")
        .withColumn("shards", F.ceil(F.least(F.col("n") / F.lit(docs_per_shard), F.lit(float(most_shards)))))
        .withColumn("block", F.least(F.lit(longest), F.greatest(F.lit(1), F.floor(F.sum("source_size").over(spread) / (F.count(F.lit(1)).over(spread) * F.lit(blocks))))).cast("bigint"))
    )
    goal = cut(goal)
    named = F.broadcast(goal.select(F.col("source").alias("s2"), "source_size", "target", "shards", "block"))  # a row per source
    placed = slim.join(named, F.col("source").eqNullSafe(F.col("s2"))).drop("s2")
    placed = placed.withColumn("shard", F.conv(F.substring("digest", 1, 8), 16, 10).cast("bigint") % F.col("shards"))
    # Null and text sources must not meet in a key.
    key = F.concat(F.when(F.col("source").isNull(), F.lit("n")).otherwise(F.lit("s")), F.coalesce("source", F.lit("")))
    placed = placed.withColumn("src", key)
    lines = placed.groupBy("src", "shard").agg(F.sum("size").alias("line"), F.first("block").alias("block"), F.first("target").alias("target"), F.first("source_size").alias("source_size"))
    lines = lines.where("line > 0").withColumn("nb", F.greatest(F.lit(1), F.round(F.col("line") / F.col("block"))).cast("bigint"))
    wish = lines.groupBy("src").agg((F.first("target") * F.sum("nb") / F.first("source_size")).alias("wish")).withColumn("one", F.lit(1))
    wish = wish.withColumn("seats", F.round(F.sum("wish").over(Window.partitionBy("one"))).cast("bigint"))
    quota = apportion(wish, ["one"], ["src"], "wish", "seats", "quota").select("src", "quota")
    shares = apportion(lines.join(F.broadcast(quota), "src").select("src", "shard", "line", "nb", "quota"), ["src"], ["shard"], "nb", "quota", "got")
    got = F.least(F.col("got"), F.col("nb") * most)

    def ticket(src: Column, shard: Column, k: Column) -> Column:
        return F.md5(F.concat_ws("|", F.lit(str(seed)), src, shard.cast("string"), k.cast("string")))

    shares = shares.withColumn("got", got).withColumn("passes", F.floor(F.col("got") / F.col("nb"))).withColumn("extra", (F.col("got") % F.col("nb")).cast("int"))
    tickets = F.array_sort(F.transform(F.sequence(F.lit(0).cast("bigint"), F.col("nb") - 1), lambda k: ticket(F.col("src"), F.col("shard"), k)))
    shares = shares.withColumn("last_ticket", F.when(F.col("extra") > 0, F.element_at(tickets, F.greatest(F.col("extra"), F.lit(1)))).otherwise(F.lit("")))
    shares = shares.select("src", "shard", "line", "nb", "passes", "extra", "last_ticket")
    along = Window.partitionBy("src", "shard").orderBy("digest", "doc_id", "size").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    laid = placed.withColumn("stop", F.sum("size").over(along)).withColumn("start", F.col("stop") - F.col("size"))
    laid = laid.join(shares, ["src", "shard"], "left")

    def edge(k: Column) -> Column:
        return F.floor((k * F.col("line") + F.col("nb") - 1) / F.col("nb"))

    first, last = (F.expr(f"({x} * nb) div line") for x in ("start", "(stop - 1)"))
    covered = F.aggregate(
        F.sequence(first, last),
        F.lit(0).cast("bigint"),
        lambda acc, k: acc + F.when(ticket(F.col("src"), F.col("shard"), k) <= F.col("last_ticket"), F.least(F.col("stop"), edge(k + 1)) - F.greatest(F.col("start"), edge(k))).otherwise(0).cast("bigint"),
    )
    if whole:
        covered = F.when((F.col("start") + F.col("stop")) * F.col("nb") <= 2 * F.col("extra") * F.col("line"), F.col("size")).otherwise(0)
    taken = F.when((F.col("size") > 0) & F.col("nb").isNotNull(), F.col("passes") * F.col("size") + covered).otherwise(0)
    return laid.select("doc_id", "source", "size", "source_size", "target", taken.cast("bigint").alias("taken"))


def _sharing(docs: DataFrame, taken: DataFrame, doc_id: str, text: str) -> DataFrame:
    """(row, words, text, and the columns of ``taken``) for the rows of ``docs``; ``taken`` is told by id and size."""
    rows = docs.select(F.col(doc_id).alias("id"), word_count(F.col(text)).alias("words"), F.col(text).alias("text"), row_of(docs).alias("row"))
    return rows.join(taken, F.col("id").eqNullSafe(F.col("doc_id")) & (F.col("words") == F.col("size")))


def apply_mix(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """The documents themselves, as often as ``mix`` takes them.

    Each document comes in as many whole copies as its taken words hold, and, if words
    are left, in one more copy cut to its first so many words, joined by spaces. The
    columns are those of ``docs``, whatever their names. Rows with one id and one size
    share what they take evenly, so a row is found again by id and size. Texts without
    words (null, empty) have nothing to take and go; an empty table gives an empty result.
    """
    taken = mix(docs, doc_id=doc_id, text=text, **options).groupBy("doc_id", "size").agg(F.floor(F.sum("taken") / F.count(F.lit(1))).alias("taken")).where("taken > 0")
    rows = _sharing(docs, cut(taken), doc_id, text)
    copies, left = F.expr("taken div size").cast("int"), F.col("taken") % F.col("size")
    cuts = F.concat(F.array_repeat(F.lit(0).cast("bigint"), copies), F.when(left > 0, F.array(left)).otherwise(F.array().cast("array<bigint>")))
    first = F.array_join(F.slice(F.regexp_extract_all("text", F.lit(WORD), F.lit(0)), F.lit(1), F.col("cut").cast("int")), " ")
    rows = rows.select("row", "text", F.explode(cuts).alias("cut"))
    changed = F.col("row").withField("`" + text + "`", first)
    if "n_chars" in docs.columns:
        changed = changed.withField("n_chars", F.char_length(first).cast(docs.schema["n_chars"].dataType))
    return rows.select(F.when(F.col("cut") > 0, changed).otherwise(F.col("row")).alias("row")).select("row.*")


def apply_whole(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """The documents themselves, unchanged, as often as ``mix`` with ``whole`` takes them.

    The columns are those of ``docs``, whatever their names. Rows with one id and one
    size share the copies of their group as evenly as whole copies can be. Texts without
    words go, an empty table gives an empty result.
    """
    taken = mix(docs, doc_id=doc_id, text=text, whole=True, **options).where("size > 0").groupBy("doc_id", "size")
    taken = cut(taken.agg((F.sum("taken") / F.first("size")).cast("bigint").alias("copies"), F.count(F.lit(1)).alias("sharing")).where("copies > 0"))
    rows, copies = _sharing(docs, taken, doc_id, text), F.col("copies")
    if not taken.where("sharing > 1").isEmpty():
        rank = F.row_number().over(Window.partitionBy("id", "words").orderBy(F.xxhash64("text"), "text"))
        rows = rows.withColumn("turn", rank)
        copies = F.expr("copies div sharing") + F.when(F.col("turn") <= F.col("copies") % F.col("sharing"), 1).otherwise(0)
    return rows.select("row", F.explode(F.array_repeat(F.lit(1), copies.cast("int")))).select("row.*")
