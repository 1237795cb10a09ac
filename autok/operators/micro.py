"""Micro-clusters first, a second algorithm on their summaries after: the two-phase method that the paper sets aside."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kmeans as km
from .boxes import fold, summarize


def micro_macro(df: DataFrame, features: list[str], cell: float, k: int, seed: int = 1) -> tuple[DataFrame, np.ndarray]:
    """Grid cells of side ``cell`` are the micro-clusters (count, mean, error in one aggregate); weighted
    k-means on their means gives k groups. Returns micro-clusters with their group, and the centroids."""
    key = [F.floor(F.col(f) / cell).cast("long").alias(f"c{i}") for i, f in enumerate(features)]
    micro = summarize(df.select(*features, *key), [f"c{i}" for i in range(len(features))], features)
    rows = micro.select("n", "g").collect()
    x, w = np.array([r["g"] for r in rows], float), np.array([r["n"] for r in rows], float)
    c = km.kmeanspp(x, k, np.random.default_rng(seed))
    for _ in range(50):
        label = km.nearest(x, c)
        new = np.stack([np.average(x[label == j], axis=0, weights=w[label == j]) if (label == j).any() else c[j] for j in range(k)])
        if np.allclose(new, c):
            break
        c = new
    at = F.array(*[F.col("g")[i] for i in range(len(features))])
    macro = micro.withColumn("cluster", km.assign_native([at[i] for i in range(len(features))], c))
    return fold(macro, ["cluster"], len(features)), c
