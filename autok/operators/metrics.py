"""Accuracy and cost measures."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def contingency(df: DataFrame, a: str, b: str) -> DataFrame:
    """a, b, n: non-empty cells only."""
    return df.groupBy(F.col(a).alias("a"), F.col(b).alias("b")).agg(F.count(F.lit(1)).alias("n"))


def vi(df: DataFrame, a: str, b: str, base: float = 2) -> DataFrame:
    """One row: n, h_a, h_b, mutual, vi = H(A|B) + H(B|A). The table of cells is summed, not the rows, after the first aggregate."""
    cells = contingency(df, a, b)
    t = cells.withColumns({"na": F.sum("n").over(W.partitionBy("a")), "nb": F.sum("n").over(W.partitionBy("b")), "all": F.sum("n").over(W.partitionBy(F.lit(1)))})
    p, log = F.col("n") / F.col("all"), lambda c: F.log(c) / math.log(base)
    return t.agg(
        F.max("all").alias("n"), F.sum(-p * log(F.col("na") / F.col("all"))).alias("h_a"), F.sum(-p * log(F.col("nb") / F.col("all"))).alias("h_b"),
        F.sum(p * log(F.col("n") * F.col("all") / (F.col("na") * F.col("nb")))).alias("mutual"), F.sum(-p * (log(F.col("n") / F.col("na")) + log(F.col("n") / F.col("nb")))).alias("vi"),
    )


def delta_k(real: Column, estimated: Column) -> Column:
    return F.abs(real - estimated) / real


def speed_up(baseline: Column, ours: Column) -> Column:
    return baseline / ours


def purity(df: DataFrame, a: str, b: str) -> DataFrame:
    """Share of rows in the most frequent true class of their cluster (a true, b estimated)."""
    cells = contingency(df, a, b)
    return cells.groupBy("b").agg(F.max("n").alias("top"), F.sum("n").alias("n")).agg((F.sum("top") / F.sum("n")).alias("purity"))


def adjusted_rand(df: DataFrame, a: str, b: str) -> DataFrame:
    cells = contingency(df, a, b)
    c2 = lambda n: n * (n - 1) / 2.0
    both = cells.agg(F.sum(c2(F.col("n"))).alias("ij"), F.sum("n").alias("n"))
    ra = cells.groupBy("a").agg(F.sum("n").alias("m")).agg(F.sum(c2(F.col("m"))).alias("i"))
    rb = cells.groupBy("b").agg(F.sum("n").alias("m")).agg(F.sum(c2(F.col("m"))).alias("j"))
    t = both.crossJoin(ra).crossJoin(rb)
    expected = F.col("i") * F.col("j") / c2(F.col("n"))
    return t.select(((F.col("ij") - expected) / ((F.col("i") + F.col("j")) / 2 - expected)).alias("ari"))


def ranges(runs: DataFrame, by: list[str], over: str, measures: list[str]) -> DataFrame:
    """Per ``by``: largest minus smallest of each measure over the values of a parameter."""
    means = runs.groupBy(*by, over).agg(*[F.avg(m).alias(m) for m in measures])
    return means.groupBy(*by).agg(*[(F.max(m) - F.min(m)).alias(f"{m}_range") for m in measures])


def averages(runs: DataFrame, by: list[str], measures: list[str], rollup: bool = False) -> DataFrame:
    g = runs.rollup(*by) if rollup else runs.groupBy(*by)
    return g.agg(*[F.avg(m).alias(m) for m in measures], F.count(F.lit(1)).alias("runs"))
