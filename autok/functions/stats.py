"""Statistics that the splitters need, as NumPy functions and as column expressions of the same form."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..sources.points import cut

#: Coefficients of the public Chebyshev fit of ln erfc, relative error 1.2e-7, constant first.
ERFC = (-1.26551223, 1.00002368, 0.37409196, 0.09678418, -0.18628806, 0.27886807, -1.13520398, 1.48851587, -0.82215223, 0.17087277)
#: Fixed value: critical value of the corrected statistic at 0.0001, mean and variance estimated.
AD_DEFAULT = (1e-4, 1.8692)
LOWEST = math.log(1e-300)
#: Tables of group statistics are broadcast up to so many rows.
FEW = 100_000


def log_phi(z: np.ndarray) -> np.ndarray:
    """ln of the standard normal distribution function."""
    x = np.abs(z) / math.sqrt(2)
    t = 1 / (1 + 0.5 * x)
    poly = np.zeros_like(x)
    for c in reversed(ERFC):
        poly = poly * t + c
    upper = np.log(t) - x * x + poly - math.log(2)  # ln of the tail beyond |z|
    return np.maximum(np.where(z < 0, upper, np.log1p(-np.minimum(np.exp(upper), 1 - 1e-16))), LOWEST)


def log_phi_column(z: Column) -> Column:
    x = F.abs(z) / math.sqrt(2)
    t = 1 / (1 + 0.5 * x)
    poly = F.lit(0.0)
    for c in reversed(ERFC):
        poly = poly * t + c
    upper = F.log(t) - x * x + poly - math.log(2)
    return F.greatest(F.when(z < 0, upper).otherwise(F.log1p(-F.exp(upper))), F.lit(LOWEST))


def log_phi_sql(z: str) -> str:
    x, t = f"(abs({z})/{math.sqrt(2)!r})", f"(1/(1+0.5*abs({z})/{math.sqrt(2)!r}))"
    poly = "0.0e0"
    for c in reversed(ERFC):
        poly = f"({poly}*{t}+({c!r}))"
    upper = f"(ln({t})-{x}*{x}+{poly}-{math.log(2)!r})"
    return f"greatest(CASE WHEN {z}<0 THEN {upper} ELSE ln(1-exp({upper})) END, {LOWEST!r})"


def ad_statistic(z: np.ndarray) -> float:
    """Corrected Anderson-Darling statistic of a sample against a normal law with estimated mean and variance."""
    n = len(z)
    dev = z.std(ddof=1)
    if n < 2 or dev == 0:
        return 0.0
    s = np.sort((z - z.mean()) / dev)
    i = np.arange(1, n + 1)
    a2 = -n - float(((2 * i - 1) * (log_phi(s) + log_phi(-s[::-1]))).sum()) / n
    return a2 * (1 + 4 / n - 25 / (n * n))


def ad_p_value(a: float) -> float:
    """Public approximation of the p-value by four pieces."""
    if a >= 0.6:
        return math.exp(1.2937 - 5.709 * a + 0.0186 * a * a)
    if a >= 0.34:
        return math.exp(0.9177 - 4.279 * a - 1.38 * a * a)
    if a >= 0.2:
        return 1 - math.exp(-8.318 + 42.796 * a - 59.938 * a * a)
    return 1 - math.exp(-13.436 + 101.14 * a - 223.73 * a * a)


def ad_critical(alpha: float = 1e-4) -> float:
    """Value whose p-value is alpha; the published one at 0.0001."""
    if alpha == AD_DEFAULT[0]:
        return AD_DEFAULT[1]
    lo, hi = 0.0, 10.0
    for _ in range(80):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if ad_p_value(mid) > alpha else (lo, mid)
    return (lo + hi) / 2


def anderson_darling(
    df: DataFrame, by: list[str], col: str, alpha: float = 1e-4, mode: str = "exact", rows: int = 5000, id_col: str | None = None, bins: int = 2000, bucket_rows: int = 1_000_000, buckets: int = 512
) -> DataFrame:
    """by..., n, a2, gaussian. ``exact`` tests all rows, ``sample`` the ``rows`` of least hash per group, ``bins`` quantile mid-points.

    No group is sorted in one task: rows are first counted by value, so repeated values are one row, and
    in groups of more than ``bucket_rows`` rows values are dealt to ranges between approximate quantiles; a
    rank is the count of the ranges before plus the rank in the range, so it is exact whatever the quantiles.
    """
    z = df.select(*by, F.col(col).cast("double").alias("__z"), *([id_col] if id_col else [])).where("__z is not null")
    if mode == "sample":
        key = F.xxhash64(F.col(id_col)) if id_col else F.xxhash64("__z")
        # A hash filter first: only about the sample's rows are shuffled and ranked.
        sizes = few(z.groupBy(*by).agg(F.count(F.lit(1)).alias("__all")))
        z = z.join(sizes, by).where(F.pmod(key, F.lit(1 << 30)) < F.lit(float(1 << 30)) * F.least(F.lit(1.0), F.lit(2.0 * rows) / F.col("__all")))
        z = z.withColumn("__k", F.row_number().over(W.partitionBy(*by).orderBy(key, "__z"))).where(F.col("__k") <= rows).select(*by, "__z")
    elif mode == "bins":
        at = [(k + 0.5) / bins for k in range(bins)]
        z = z.groupBy(*by).agg(F.percentile_approx("__z", F.array(*map(F.lit, at)), F.lit(20 * bins)).alias("__q")).select(*by, F.explode("__q").alias("__z"))
    values = cut(z.groupBy(*by, "__z").agg(F.count(F.lit(1)).alias("__c")), "values")
    weighted = F.sum(F.col("__c") * F.col("__z")) / F.sum("__c")
    apart = F.col("__z") - F.col("__m")
    means = values.groupBy(*by).agg(F.sum("__c").alias("n"), weighted.alias("__m"))
    squares = values.join(means, by).groupBy(*by, "n", "__m").agg(F.sum(F.col("__c") * apart * apart).alias("__ss"))
    moments = cut(squares.select(*by, "n", "__m", F.when(F.col("n") > 1, F.sqrt(F.col("__ss") / F.greatest(F.col("n") - 1, F.lit(1)))).alias("__s")), "moments")
    groups = moments.agg(F.count(F.lit(1)).alias("rows"), F.max("n").alias("largest")).first()
    s = values.join(F.broadcast(moments) if groups["rows"] <= FEW else moments, by).withColumn("__u", F.when(F.col("__s") > 0, apart / F.when(F.col("__s") > 0, F.col("__s"))))
    inside = F.coalesce(F.sum("__c").over(W.partitionBy(*by, "__b").orderBy("__z").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    if (groups["largest"] or 0) > bucket_rows:
        cuts = F.percentile_approx("__z", F.array(*[F.lit(k / buckets) for k in range(1, buckets)]), F.lit(20 * buckets))
        s = s.join(few(values.groupBy(*by).agg(cuts.alias("__cuts"))), by).withColumn("__b", F.size(F.filter("__cuts", lambda q: q < F.col("__z")))).drop("__cuts")
        held = s.groupBy(*by, "__b").agg(F.sum("__c").alias("__in"))
        before = held.select(*by, "__b", F.coalesce(F.sum("__in").over(W.partitionBy(*by).orderBy("__b").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("__before"))
        s = s.withColumn("__r", inside).join(few(before), [*by, "__b"])
    else:
        s = s.withColumn("__b", F.lit(0)).withColumn("__r", inside).withColumn("__before", F.lit(0))
    n, c = F.col("n").cast("double"), F.col("__c").cast("double")
    low = (F.col("__before") + F.col("__r")).cast("double")
    # Ranks low+1 ... low+c: the sums of 2i-1 (lower tail) and of 2(n-i)+1 (upper tail) in closed form.
    lower = c * (2 * low + c)
    term = lower * log_phi_column(F.col("__u")) + (2 * n * c - lower) * log_phi_column(-F.col("__u"))
    a = s.groupBy(*by, "n").agg(F.sum(F.when(F.col("__u").isNotNull(), term)).alias("__t"))
    a2 = (-n - F.col("__t") / n) * (1 + 4 / n - 25 / (n * n))
    return a.select(*by, "n", a2.alias("a2"), (a2 <= ad_critical(alpha)).alias("gaussian"))


def few(df: DataFrame) -> DataFrame:
    """A table of some rows per group, written once and counted; marked for broadcast only if it has few rows."""
    t = cut(df, "few")
    return F.broadcast(t) if t.count() <= FEW else t


def bic(n: float, d: int, sizes: list[float], sse: float, prior: bool = True) -> float:
    """Score of n rows with len(sizes) spherical clusters of one variance; -inf where it is undefined.

    With ``prior`` a row's likelihood includes its cluster's share of the rows, which makes halving a
    wide region costly; without, each row counts under its own cluster alone and the search splits on to k_max.
    """
    k = len(sizes)
    if n <= k or sse <= 0 or min(sizes) <= 0:
        return -math.inf
    var = sse / (d * (n - k))
    like = (sum(s * math.log(s / n) for s in sizes) if prior else 0.0) - n * d / 2 * math.log(2 * math.pi * var) - d * (n - k) / 2
    return like - ((k - 1) + d * k + 1) / 2 * math.log(n)


def bic_column(n: Column, d: int, sizes: list[Column], sse: Column) -> Column:
    k = len(sizes)
    var = sse / (d * (n - k))
    like = -n * d / 2 * F.log(2 * math.pi * var) - d * (n - k) / 2
    for s in sizes:
        like = like + s * F.log(s / n)
    return like - ((k - 1) + d * k + 1) / 2 * F.log(n)


def covariance(df: DataFrame, by: list[str], features: list[str]) -> DataFrame:
    """by..., i, j, cov: population covariance of each pair of features, one aggregate."""
    cells = [(i, j) for i in range(len(features)) for j in range(i, len(features))]
    wide = df.groupBy(*by).agg(*[F.covar_pop(features[i], features[j]).alias(f"__{i}_{j}") for i, j in cells])
    return wide.select(*by, F.inline(F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j"), F.col(f"__{i}_{j}").alias("cov")) for i, j in cells])))


def principal_axis(cov: np.ndarray, method: str = "power", rounds: int = 1000, tol: float = 1e-12) -> tuple[float, np.ndarray]:
    """Largest eigenvalue and its vector; the first non-zero entry is positive."""
    if method == "eig":
        values, vectors = np.linalg.eigh(cov)
        value, v = float(values[-1]), vectors[:, -1]
    else:
        v = np.abs(np.diag(cov)) + 1e-3 * np.arange(1, len(cov) + 1) * (np.trace(cov) + 1e-30)
        v = v / np.linalg.norm(v)
        for _ in range(rounds):
            w = cov @ v
            size = np.linalg.norm(w)
            if size == 0:
                break
            w = w / size
            if np.linalg.norm(w - v) < tol:
                v = w
                break
            v = w
        value = float(v @ cov @ v)
    lead = v[np.argmax(np.abs(v) > 1e-9)]
    return value, -v if lead < 0 else v


def pca_children(mean: np.ndarray, cov: np.ndarray, method: str = "eig") -> np.ndarray:
    """Two seeds on the principal axis, at the means of the two halves of a normal law."""
    return axis_children(mean, *principal_axis(cov, method))


def axis_children(mean: np.ndarray, value: float, v: np.ndarray) -> np.ndarray:
    step = math.sqrt(2 * max(value, 0) / math.pi) * v
    return np.stack([mean + step, mean - step])
