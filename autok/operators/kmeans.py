"""k-means steps: as plans over DataFrames, and as NumPy kernels for one group of points."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType

from ..functions import geometry as geo
from .wide import WIDE, summarize_blocks

# ---------------------------------------------------------------- NumPy


def nearest(x: np.ndarray, c: np.ndarray, block: int = 1 << 16) -> np.ndarray:
    """Number of the nearest centroid, lowest number on ties; in blocks that stay in a core's cache. The points' own squares, equal for all centroids, are left out."""
    step, half, turned = max(256, block // max(1, len(c))), (c * c).sum(axis=1) / 2, np.ascontiguousarray(c.T, dtype=float)
    out = np.zeros(len(x), int)
    for i in range(0, len(x), step):
        d = x[i : i + step] @ turned
        np.subtract(half, d, out=d)
        d.argmin(axis=1, out=out[i : i + step])
    return out


def means(x: np.ndarray, label: np.ndarray, old: np.ndarray) -> np.ndarray:
    """Means of the clusters; an empty one keeps its centroid."""
    k = len(old)
    n = np.bincount(label, minlength=k)
    sums = np.stack([np.bincount(label, weights=x[:, i], minlength=k) for i in range(x.shape[1])], axis=1)
    return np.where(n[:, None] > 0, sums / np.maximum(n, 1)[:, None], old)


def lloyd(x: np.ndarray, c: np.ndarray, max_iter: int = 100, tol: float = 0.0) -> tuple[np.ndarray, np.ndarray, int]:
    """Centroids, labels and rounds, until no centroid moves by more than ``tol``."""
    for t in range(1, max_iter + 1):
        label = nearest(x, c)
        new = means(x, label, c)
        moved = float(np.abs(new - c).max()) if len(c) else 0.0
        c = new
        if moved <= tol:
            break
    return c, nearest(x, c), t


def elkan(x: np.ndarray, c: np.ndarray, max_iter: int = 100, tol: float = 0.0) -> tuple[np.ndarray, np.ndarray, int]:
    """Lloyd's result with distance bounds: a point is measured only against centroids its bounds cannot exclude."""
    dist = lambda a, b: np.sqrt(((a - b) ** 2).sum(axis=-1))
    low = np.sqrt(((x[:, None] - c[None]) ** 2).sum(axis=2))
    label = low.argmin(axis=1)
    up = low[np.arange(len(x)), label]
    for t in range(1, max_iter + 1):
        new = means(x, label, c)
        shift = dist(new, c)
        c = new
        if float(np.abs(shift).max()) <= tol:
            break
        low = np.maximum(low - shift[None], 0)
        up = up + shift[label]
        between = dist(c[:, None], c[None])
        np.fill_diagonal(between, np.inf)
        half = between.min(axis=1) / 2
        open_ = np.flatnonzero(up >= half[label])
        if len(open_):
            exact = dist(x[open_], c[label[open_]])
            up[open_], low[open_, label[open_]] = exact, exact
            may = (low[open_] <= exact[:, None] + 1e-12) & (between[label[open_]] / 2 <= exact[:, None] + 1e-12)
            may[np.arange(len(open_)), label[open_]] = True
            rows, cols = np.nonzero(may)
            low[open_[rows], cols] = dist(x[open_[rows]], c[cols])
            seen = np.where(may, low[open_], np.inf)
            label[open_] = seen.argmin(axis=1)
            up[open_] = seen.min(axis=1)
    return c, nearest(x, c), t


def kmeanspp(x: np.ndarray, k: int, rng: np.random.Generator) -> np.ndarray:
    """Seeds drawn with probability in proportion to the squared distance to those drawn before."""
    c = [x[rng.integers(len(x))]]
    d2 = ((x - c[0]) ** 2).sum(axis=1)
    while len(c) < k:
        total = d2.sum()
        at = int(np.searchsorted(np.cumsum(d2), rng.random() * total, "right")) if total > 0 else int(rng.integers(len(x)))
        c.append(x[min(at, len(x) - 1)])
        d2 = np.minimum(d2, ((x - c[-1]) ** 2).sum(axis=1))
    return np.stack(c)


# ---------------------------------------------------------------- plans


def assign_by_join(df: DataFrame, centroids: DataFrame, features: list[str], id_cols: list[str], most: int = 1000) -> DataFrame:
    """Assignment as SQL: every point meets a broadcast list of centroids (cluster, g), at most ``most``; ties go to the lowest. Longer lists are for ``assign_grouped``, which multiplies no row."""
    if (k := centroids.count()) > most:
        raise ValueError(f"{k} centroids are too many for a join with every point")
    d2 = geo.total(F.zip_with(F.array(*[F.col(f).cast("double") for f in features]), F.col("g"), lambda a, b: (a - b) * (a - b)))
    met = df.crossJoin(F.broadcast(centroids.select("cluster", "g")))
    best = met.groupBy(*id_cols).agg(F.min(F.struct(d2.alias("d2"), F.col("cluster"))).alias("best"))
    return best.select(*id_cols, F.col("best.cluster").alias("cluster"), F.col("best.d2").alias("d2"))


def assign_native(features: list[Column], centers: np.ndarray) -> Column:
    """Number of the nearest centroid as one expression; for lists short enough to be a literal."""
    d2 = []
    for c in centers:
        e = F.lit(0.0)
        for f, v in zip(features, c.tolist(), strict=True):
            e = e + (f - F.lit(v)) * (f - F.lit(v))
        d2.append(e)
    if len(d2) == 1:
        return F.lit(0)
    all_ = F.array(*d2)
    return (F.array_position(all_, F.array_min(all_)) - 1).cast("int")


def assign_grouped(df: DataFrame, features: list[str], centers: dict[int, tuple[list[int], np.ndarray]], group: str | None = None, out: str = "cluster") -> DataFrame:
    """Nearest centroid among those of the row's group, in Arrow batches; a map without a shuffle.

    ``centers`` goes out once per executor as a broadcast of groups x k x d numbers.
    """
    shared = df.sparkSession.sparkContext.broadcast(centers)

    @F.pandas_udf(IntegerType())
    def pick(batches: Iterator[tuple[pd.Series, ...]]) -> Iterator[pd.Series]:
        table = shared.value
        for first, *cols in batches:
            x = np.stack([c.to_numpy(dtype=float) for c in cols], axis=1)
            g, label = first.to_numpy(), np.full(len(first), -1, np.int32)
            for key in np.unique(g):
                if int(key) in table:
                    names, c = table[int(key)]
                    at = np.flatnonzero(g == key)
                    label[at] = np.asarray(names, np.int32)[nearest(x[at], c)]
            yield pd.Series(label)

    key = F.col(group) if group else F.lit(0)
    return df.withColumn(out, pick(key.cast("long"), *[F.col(f).cast("double") for f in features]))


def update(df: DataFrame, features: list[str], *cluster: str) -> DataFrame:
    """cluster, n, g: the means of the clusters, with map-side sums."""
    by = list(cluster) or ["cluster"]
    if len(features) > WIDE:
        return summarize_blocks(df, by, features).select(*by, "n", "g")
    return df.groupBy(*by).agg(F.count(F.lit(1)).alias("n"), F.array(*[F.avg(f) for f in features]).alias("g"))


def objective(df: DataFrame, features: list[str], centers: np.ndarray) -> DataFrame:
    """One row: the sum of squared distances to the nearest centroid."""
    label = assign_native([F.col(f) for f in features], centers) if centers.size <= 4096 else None
    rows = df.withColumn("cluster", label) if label is not None else assign_grouped(df, features, {0: (list(range(len(centers))), centers)})
    at = F.array(*[F.array(*map(F.lit, c)) for c in centers.tolist()])
    d2 = F.lit(0.0)
    for i, f in enumerate(features):
        d2 = d2 + F.pow(F.col(f) - at[F.col("cluster")][i], F.lit(2.0))
    return rows.agg(F.sum(d2).alias("objective"))


def lloyd_distributed(df: DataFrame, features: list[str], centers: np.ndarray, max_iter: int = 20, tol: float = 1e-9) -> tuple[np.ndarray, int]:
    """One aggregate job per round; only k x d numbers come back."""
    for t in range(1, max_iter + 1):
        rows = assign_grouped(df, features, {0: (list(range(len(centers))), centers)})
        new = centers.copy()
        for r in update(rows, features).collect():
            new[r["cluster"]] = r["g"]
        moved = float(np.abs(new - centers).max())
        centers = new
        if moved <= tol:
            break
    return centers, t


def seed_distributed(df: DataFrame, features: list[str], k: int, id_col: str, seed: int = 1) -> np.ndarray:
    """k-means++ seeds over a DataFrame: each next seed is the row of largest ln(u)/D2 key, u from a hash of its id."""
    u = lambda j: (F.pmod(F.xxhash64(F.lit(seed + j), F.col(id_col)), F.lit(1 << 40)) + 1) / F.lit(float((1 << 40) + 1))
    chosen: list[list[float]] = []
    for j in range(k):
        d2 = F.lit(1.0)
        if chosen:
            d2 = F.least(*[_d2(features, c) for c in chosen]) if len(chosen) > 1 else _d2(features, chosen[0])
        key = F.log(u(j)) / F.when(d2 > 0, d2)
        row = df.select(*features, key.alias("__key")).where("__key is not null").orderBy(F.desc("__key")).limit(1).collect()
        if not row:
            break
        chosen.append([float(row[0][f]) for f in features])
    return np.array(chosen)


def sq_distance_udf(shared):
    """Squared distance to the nearest of the broadcast centroids."""

    @F.pandas_udf("double")
    def far(batches: Iterator[tuple[pd.Series, ...]]) -> Iterator[pd.Series]:
        c = shared.value
        for cols in batches:
            x = np.stack([v.to_numpy(dtype=float) for v in cols], axis=1)
            yield pd.Series(((x - c[nearest(x, c)]) ** 2).sum(axis=1))

    return far


def seed_oversampled(df: DataFrame, features: list[str], k: int, id_col: str, rounds: int = 5, factor: float = 2.0, seed: int = 1) -> np.ndarray:
    """Seeds in a number of passes that does not grow with k: each round draws about factor x k rows at once, with
    chance in proportion to the squared distance to those drawn before; the draws, weighted by the rows
    nearest to them, are then reduced to k on the driver (rounds x factor x k rows reach it)."""
    spark = df.sparkSession
    first = df.orderBy(F.xxhash64(F.lit(seed), F.col(id_col)), *features).select(*features).limit(1).collect()
    if not first:
        return np.zeros((0, len(features)))
    drawn = np.array([[float(v) for v in first[0]]])
    for t in range(rounds):
        rows = df.select(id_col, *features).withColumn("__d2", sq_distance_udf(spark.sparkContext.broadcast(drawn))(*[F.col(f).cast("double") for f in features]))
        total = rows.agg(F.sum("__d2")).first()[0] or 0.0
        if total <= 0:
            break
        u = F.pmod(F.xxhash64(F.lit(seed + 1 + t), F.col(id_col)), F.lit(1 << 40)) / F.lit(float(1 << 40))
        got = rows.where(u < F.col("__d2") * F.lit(factor * k / total)).select(*features).collect()
        drawn = np.unique(np.concatenate([drawn, np.array([[float(v) for v in r] for r in got]).reshape(-1, len(features))]), axis=0)
    if len(drawn) <= k:
        return drawn
    label = assign_grouped(df, features, {0: (list(range(len(drawn))), drawn)})
    w = np.zeros(len(drawn))
    for r in label.groupBy("cluster").agg(F.count(F.lit(1)).alias("n")).collect():
        w[r["cluster"]] = r["n"]
    rng = np.random.default_rng(seed)
    c = [drawn[int(rng.choice(len(drawn), p=w / w.sum()))]]
    d2 = ((drawn - c[0]) ** 2).sum(axis=1)
    while len(c) < k and (w * d2).sum() > 0:
        c.append(drawn[int(rng.choice(len(drawn), p=w * d2 / (w * d2).sum()))])
        d2 = np.minimum(d2, ((drawn - c[-1]) ** 2).sum(axis=1))
    centers = np.array(c)
    for _ in range(20):
        at = nearest(drawn, centers)
        sums = np.stack([np.bincount(at, weights=w * drawn[:, i], minlength=len(centers)) for i in range(drawn.shape[1])], axis=1)
        mass = np.bincount(at, weights=w, minlength=len(centers))
        centers = np.where(mass[:, None] > 0, sums / np.maximum(mass, 1)[:, None], centers)
    return centers


#: More seeds than this are drawn by oversampling rather than one pass each.
MANY_SEEDS = 16


def seeds(df: DataFrame, features: list[str], k: int, id_col: str, seed: int = 1) -> np.ndarray:
    return (seed_oversampled if k > MANY_SEEDS else seed_distributed)(df, features, k, id_col, seed=seed)


def _d2(features: list[str], c: list[float]) -> Column:
    e = F.lit(0.0)
    for f, v in zip(features, c, strict=True):
        e = e + (F.col(f) - F.lit(v)) * (F.col(f) - F.lit(v))
    return e


def fit_kmeans(df: DataFrame, features: list[str], k: int, start: np.ndarray | None = None, id_col: str | None = None, max_iter: int = 20) -> tuple[DataFrame, np.ndarray]:
    """Final clustering with a known k: from given seeds (such as merged means) or k-means++ ones."""
    centers = start[:k] if start is not None else seeds(df, features, k, id_col)
    centers, _ = lloyd_distributed(df, features, np.asarray(centers, float), max_iter)
    return assign_grouped(df, features, {0: (list(range(len(centers))), centers)}), centers


def ml_kmeans(df: DataFrame, features: list[str], k: int, seed: int = 1, bisecting: bool = False) -> DataFrame:
    """The library's fixed-k algorithms, for reference: cluster column added."""
    from pyspark.ml.clustering import BisectingKMeans, KMeans
    from pyspark.ml.feature import VectorAssembler

    rows = VectorAssembler(inputCols=features, outputCol="__v").transform(df)
    algo = (BisectingKMeans if bisecting else KMeans)(k=k, seed=seed, featuresCol="__v", predictionCol="cluster")
    return algo.fit(rows).transform(rows).drop("__v")
