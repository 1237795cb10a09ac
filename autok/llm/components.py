"""Connected components of a link table, by alternating star contractions as joins and grouped minima."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, drop


def components(links: DataFrame, most_rounds: int = 60) -> DataFrame:
    """links a, b (bigint) -> v, root: the smallest id of v's component, for every v that is not its own root.

    Each round links every larger neighbour of a node to the node's smallest neighbour, then does the
    same among smaller neighbours; the table only shrinks towards stars around the smallest ids. A hub
    is split by Spark's skew join; minima are combined on the map side. Self-links and nulls are ignored.
    """
    e = cut(links.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct(), "links")
    before = None
    for _ in range(most_rounds):
        both = e.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(e.select(F.col("b").alias("u"), F.col("a").alias("v")))
        least = both.groupBy("u").agg(F.least(F.first("u"), F.min("v")).alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        least = large.groupBy("a").agg(F.min("b").alias("m"))
        down = large.join(least, "a")
        small = down.select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(least.select("a", F.col("m").alias("b"))).where("a <> b").distinct()
        old, e = e, cut(small, "stars")
        drop(old)
        now = e.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if now == before:
            break
        before = now
    return e.select(F.col("a").alias("v"), F.col("b").alias("root"))
