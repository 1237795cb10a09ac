"""Mixing sources to target weights by systematic sampling.

A document of source s is expected ``rate = target(s) / size(s)`` times. Within a source the
expected copies are summed in order of (length class, hash bucket, length), one random offset is added, and a
document is emitted once for each integer that its part of the sum crosses. So its copies are
the rate rounded down or up, and every length class gets its share.

The running sum is distributed: rows are counted per (source, length class, hash bucket), the small
table of counts is summed up in order, and rows are ranked only within their bucket. A source with a
third of all rows is spread over many buckets.

With a ``stratum_col`` the sum goes by stratum before length class, so each stratum of a source (its
documents of one language, say) gets its share of the source's copies, up to one document.

Targets: sources share the mix by weight; none gets more than ``most`` times its own size, and the
excess goes to the others by weight until none is above. The level at which this ends is found from
running sums over the sources ordered by size / weight.

Defined results: null text has size 0 and is never lost from the table (its copies take 0 words);
null source is a source of its own, last in order; repeated rows are separate documents; an empty
table gives an empty table; other columns are carried in a struct, so their names cannot clash.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import SPACE, cut, unpacked, whole_rows

#: Up to so many sources are broadcast (under 100 bytes each); more are joined by shuffle.
BROADCAST_SOURCES = 20_000


def word_count(text: Column) -> Column:
    """Number of maximal runs of other characters than white space; null: 0."""
    return F.coalesce(F.regexp_count(text, F.lit(f"[^{SPACE}]+")), F.lit(0)).cast("bigint")


def portable_hash(seed: int, c: Column) -> Column:
    """60 bits of an md5, which any SQL engine has too; null as the empty string."""
    return F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(c.cast("string"), F.lit("")))), 1, 15), 16, 10).cast("bigint")


def targets(per_source: DataFrame, weights: tuple[float, ...] = (1, 2, 3), most: float = 3.0) -> DataFrame:
    """__source, __size, __rows -> the same with __target and __rate."""
    order = W.orderBy(F.col("__source").asc_nulls_last())
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), ((F.row_number().over(order) - 1) % len(weights) + 1).cast("int"))
    s = per_source.withColumn("__w", weight).withColumn("__cap", F.col("__size") * F.lit(float(most)))
    by = W.orderBy(F.col("__cap") / F.col("__w"), F.col("__source").asc_nulls_last())
    before = by.rowsBetween(W.unboundedPreceding, -1)
    everything = W.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    s = s.withColumns(
        {
            "__full": F.coalesce(F.sum("__cap").over(before), F.lit(0.0)),
            "__open": F.sum("__w").over(by.rowsBetween(0, W.unboundedFollowing)),
            "__all": F.sum("__size").over(everything),
        }
    )
    # If the sources before this one are at their caps, so much is left per unit of weight.
    s = s.withColumn("__level", (F.col("__all") - F.col("__full")) / F.col("__open"))
    fits = F.col("__level") * F.col("__w") <= F.col("__cap")
    level = F.first(F.when(fits, F.col("__level")), ignorenulls=True).over(by.rowsBetween(W.unboundedPreceding, W.unboundedFollowing))
    s = s.withColumn("__target", F.least("__cap", F.coalesce(level * F.col("__w"), F.col("__cap"))))
    rate = F.when(F.col("__size") > 0, F.col("__target") / F.col("__size")).otherwise(F.lit(0.0))
    return s.select("__source", "__size", "__rows", "__target", rate.alias("__rate"))


def copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights: tuple[float, ...] = (1, 2, 3), most: float = 3.0, seed: int = 20, bucket_rows: int = 4096, buckets: int = 2048, broadcast_sources: int = BROADCAST_SOURCES, carry: list[str] | None = None, stratum_col: str | None = None) -> DataFrame:
    """Each row (or its columns ``carry``) as __row with __size, __source_size, __target and __copies (how often the mix has it)."""
    named = {"__source": F.col(source_col).cast("string"), "__size": word_count(F.col(text_col)), "__h": portable_hash(seed, F.col(id_col)), "__id": F.col(id_col)}
    strata = ["__stratum"] if stratum_col else []
    if stratum_col:
        named["__stratum"] = F.coalesce(F.concat(F.lit("="), F.col(stratum_col).cast("string")), F.lit(""))
    # The texts' words are counted once, into a narrow table; whole rows are read again only if they are to be carried.
    narrow = cut(whole_rows(docs, carry or [id_col], **named), "sizes")
    rows = narrow if carry else whole_rows(docs, **named)
    plan = cut(targets(narrow.groupBy("__source").agg(F.sum("__size").alias("__size"), F.count(F.lit(1)).alias("__rows")), weights, most), "targets")
    split = F.least(F.lit(buckets).cast("bigint"), F.ceil(F.col("__rows") / bucket_rows))
    by_source = plan.select(
        F.col("__source").alias("__s"), F.col("__size").alias("__source_size"), "__target", "__rate", split.alias("__split"),
        (portable_hash(seed, F.col("__source")) / F.lit(float(1 << 60))).alias("__offset"),
    )
    if plan.count() <= broadcast_sources:
        by_source = F.broadcast(by_source)

    def tag(some: DataFrame) -> DataFrame:
        some = some.join(by_source, F.col("__source").eqNullSafe(F.col("__s"))).drop("__s")
        return some.withColumns({"__source": F.coalesce(F.concat(F.lit("="), F.col("__source")), F.lit("")), "__class": F.floor(F.log((F.col("__size") + 1).cast("double")) * 5.7).cast("int"), "__bucket": F.pmod(F.col("__h"), F.col("__split"))})

    key = ["__source", *strata, "__class", "__bucket"]
    counts = tag(narrow).groupBy(*key).agg(F.count(F.lit(1)).alias("__in"))
    starts = counts.select(*key, F.coalesce(F.sum("__in").over(W.partitionBy("__source").orderBy(*key[1:]).rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("__start"))
    ranked = tag(rows).withColumn("__nth", F.row_number().over(W.partitionBy(*key).orderBy("__size", "__h", "__id")))
    at = F.col("__start") + F.col("__nth")
    crossed = lambda k: F.floor(k * F.col("__rate") + F.col("__offset"))
    return ranked.join(starts, key).select("__row", "__size", "__source_size", "__target", (crossed(at) - crossed(at - 1)).cast("bigint").alias("__copies"))


def mix(docs: DataFrame, **options) -> DataFrame:
    """The mix itself: the columns of the input, each row as often as it is taken."""
    taken = copies(docs, **options).where("__copies > 0")
    return unpacked(taken.select(F.explode(F.array_repeat("__row", F.col("__copies").cast("int"))).alias("__row")), docs.columns)
