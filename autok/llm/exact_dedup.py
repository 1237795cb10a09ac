"""Exact deduplication by skew-safe combining.

Digests are counted first: only texts whose digest and length occur twice are moved. Those are combined
three times, and the whole normalised text is part of every grouping key, so a digest alone never
decides:

1. inside each input partition (the map side of the first aggregation),
2. among the local winners of one (salt, digest, text) - copies of a hot text spread over all salts,
3. among the salts' winners of one (digest, text).

The verdicts of groups come back to the rows on digest and length, broadcast while they are few, else
repeated for every salt, so a hot text's rows stay spread. A digest shared by two different texts
stops the job instead of merging them.

Defined results: null text counts as empty; a null id loses against every other id and is never the
smallest unless the whole group has none; repeated rows with one id are one kept and the rest
dropped, while rows with one id and different texts are judged by their texts; an empty table gives an
empty table; other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import SPACE, cut, small_side


def normalised(text: F.Column) -> F.Column:
    """Each run of white space as one space; null as empty."""
    return F.regexp_replace(F.coalesce(text.cast("string"), F.lit("")), f"[{SPACE}]+", " ")


def digests(docs: DataFrame, id_col: str, text_col: str, salts: int, *more: F.Column) -> DataFrame:
    """__id, __t (normalised), __sha, __len, __salt of each row."""
    rows = docs.select(F.col(id_col).alias("__id"), normalised(F.col(text_col)).alias("__t"), *more)
    return rows.withColumns({"__sha": F.sha2(F.col("__t").cast("binary"), 256), "__len": F.octet_length("__t"), "__salt": F.pmod(F.xxhash64("__id", F.monotonically_increasing_id()), F.lit(salts)).cast("int")})


def beside(rows: DataFrame, few: DataFrame, salts: int, how: str, broadcast_rows: int) -> DataFrame:
    """rows joined with a cut table keyed by __sha and __len; without a hot task when it is too large to be broadcast."""
    side = small_side(few, broadcast_rows)
    if side is not few:
        return rows.join(side, ["__sha", "__len"], how)
    salted = few.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return rows.join(salted, ["__sha", "__len", "__salt"], how)


def groups(docs: DataFrame, heads: DataFrame, id_col: str = "doc_id", text_col: str = "text", salts: int = 16, broadcast_rows: int = 500_000) -> DataFrame:
    """One row for each text of two or more rows: __sha, __len, keep_id, group_size, as a cut table. heads: the rows' digests."""
    counted = heads.groupBy("__salt", "__sha", "__len").agg(F.count(F.lit(1)).alias("__n")).groupBy("__sha", "__len").agg(F.sum("__n").alias("__n"))
    twice = cut(counted.where("__n > 1").select("__sha", "__len"), "twice")
    rows = beside(digests(docs, id_col, text_col, salts), twice, salts, "left_semi", broadcast_rows)
    salted = rows.groupBy("__salt", "__sha", "__t").agg(F.count(F.lit(1)).alias("__n"), F.min("__id").alias("__min"))
    whole = salted.groupBy("__sha", "__t").agg(F.sum("__n").alias("group_size"), F.min("__min").alias("keep_id"))
    narrow = whole.select("__sha", F.octet_length("__t").alias("__len"), "keep_id", "group_size")
    checked = narrow.groupBy("__sha", "__len").agg(F.count(F.lit(1)).alias("__texts"), F.min("keep_id").alias("keep_id"), F.sum("group_size").alias("group_size"))
    collision = F.when(F.col("__texts") > 1, F.raise_error(F.lit("two texts share a SHA-256 digest and a length")))
    return cut(checked.select("__sha", "__len", "keep_id", F.coalesce(collision.cast("bigint"), F.col("group_size")).alias("group_size")), "groups")


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", salts: int = 16, broadcast_rows: int = 500_000) -> DataFrame:
    """One row per input row: doc_id, keep_id, group_size, kept, text_sha256."""
    heads = cut(digests(docs, id_col, text_col, salts).select("__id", "__sha", "__len", "__salt"), "digests")
    joined = beside(heads, groups(docs, heads, id_col, text_col, salts, broadcast_rows), salts, "left", broadcast_rows)
    one = F.lit(1).cast("bigint")
    alone = joined.where("group_size is null").select("__id", F.col("__id").alias("keep_id"), one.alias("group_size"), F.lit(True).alias("kept"), "__sha")
    # Of rows that repeat the winner, one is kept: only they have to be numbered.
    again = joined.where("group_size is not null")
    winner = F.col("__id").eqNullSafe(F.col("keep_id"))
    lost = again.where(~winner).select("__id", "keep_id", "group_size", F.lit(False).alias("kept"), "__sha")
    won = again.where(winner).groupBy("__id", "__sha", "__len", "keep_id", "group_size").agg(F.count(F.lit(1)).alias("__rows"))
    won = won.withColumn("__nth", F.explode(F.sequence(one, F.col("__rows")))).select("__id", "keep_id", "group_size", (F.col("__nth") == 1).alias("kept"), "__sha")
    return alone.unionByName(lost).unionByName(won).select(F.col("__id").alias(id_col), "keep_id", "group_size", "kept", F.col("__sha").alias("text_sha256"))


def deduplicated(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", salts: int = 16, broadcast_rows: int = 500_000) -> DataFrame:
    """The rows that stay, with the columns of the input: every text once, in the row of its smallest id."""
    heads = cut(digests(docs, id_col, text_col, salts).select("__id", "__sha", "__len", "__salt"), "digests")
    rows = digests(docs, id_col, text_col, salts, F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("__row")).drop("__t")
    joined = beside(rows, groups(docs, heads, id_col, text_col, salts, broadcast_rows), salts, "left", broadcast_rows)
    alone = joined.where("group_size is null").select("__row")
    won = joined.where(F.col("group_size").isNotNull() & F.col("__id").eqNullSafe(F.col("keep_id"))).dropDuplicates(["__sha", "__len"]).select("__row")
    return alone.unionByName(won).select(*[F.col("__row").getField(c).alias(c) for c in docs.columns])
