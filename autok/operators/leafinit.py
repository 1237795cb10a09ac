"""Estimate of the clusters inside every leaf: three ways to run the capped G-search."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kmeans as km
from . import splitting as sp
from .boxes import summarize
from .kdtree import Tree

#: Options of the search inside one worker, and of the one over tables.
LOCAL = {"alpha", "cap_mode", "global_refine", "min_test_rows", "test_rows"}
BATCHED = {"alpha", "test_rows", "ad_mode", "rounds", "global_refine", "max_rounds"}
CENTROID = "leaf_id long, cluster int, g array<double>"


def _search(features: list[str], cap: float | None, options: dict):
    def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        x = pdf[features].to_numpy(dtype=float)
        x = x[np.lexsort(x.T[::-1])]  # the same result in whatever order rows arrive
        c, _ = sp.g_search(x, cap, **options)
        c = c[np.lexsort(c.T[::-1])]
        return pd.DataFrame({"leaf_id": key[0], "cluster": np.arange(len(c), dtype=np.int32), "g": list(c)})

    return run


def init_leaves(rows: DataFrame, tree: Tree, k_max: float, mode: str = "auto", max_leaf_rows: int = 200_000, cap_rule: str = "eq3", id_col: str = "point_id", seed: int = 0, count: sp.Counters | None = None, **options) -> dict[int, tuple[list[int], np.ndarray]]:
    """rows carry leaf_id. Returns the centroids of each leaf.

    local: one group of rows per leaf goes to a worker. batched: all leaves advance together over the
    whole data. auto takes local for leaves of at most ``max_leaf_rows`` rows and batched for the others, so
    every row counts in either. sample, only where it is asked for: about ``max_leaf_rows`` rows of each
    larger leaf, chosen by a hash of the id before anything is shuffled.
    """
    if unknown := set(options) - LOCAL - BATCHED:
        raise TypeError(f"unknown options {sorted(unknown)}")
    count = count if count is not None else sp.Counters()
    cap = sp.leaf_cap(k_max, len(tree.leaves), cap_rule)
    f = tree.features
    large = [i for i in tree.leaves if mode == "batched" or (mode == "auto" and tree.nodes[i].n > max_leaf_rows)]
    out: dict[int, tuple[list[int], np.ndarray]] = {}
    if large:
        state = sp.g_means(rows.where(F.col("leaf_id").isin(large)), f, id_col, group="leaf_id", caps=dict.fromkeys(large, cap), count=count, **{k: v for k, v in options.items() if k in BATCHED})
        out |= state.centers()
    rest = [i for i in tree.leaves if i not in out]
    if not rest:
        return out
    part = rows.select("leaf_id", *f, id_col)
    part = part.where(F.col("leaf_id").isin(rest)) if large else part
    if mode == "sample":
        keep = F.lit(1.0)
        for i in tree.leaves:
            if tree.nodes[i].n > max_leaf_rows:
                keep = F.when(F.col("leaf_id") == i, F.lit(max_leaf_rows / tree.nodes[i].n)).otherwise(keep)
        part = part.where(F.pmod(F.xxhash64(F.lit(seed), F.col(id_col)), F.lit(1 << 30)) < keep * F.lit(float(1 << 30)))
    count.passes += 1
    got = part.select("leaf_id", *f).groupBy("leaf_id").applyInPandas(_search(f, cap, {k: v for k, v in options.items() if k in LOCAL}), CENTROID).collect()  # leaves x cap rows
    for i in rest:
        mine = sorted((r for r in got if r["leaf_id"] == i), key=lambda r: r["cluster"])
        out[i] = ([r["cluster"] for r in mine], np.array([r["g"] for r in mine])) if mine else ([0], (tree.nodes[i].mins + tree.nodes[i].maxes)[None] / 2)
    return out


def leaf_boxes(rows: DataFrame, tree: Tree, centers: dict[int, tuple[list[int], np.ndarray]]) -> DataFrame:
    """leaf_id, cluster, n, g, mins, maxes, sse: exact summaries of all rows, in one pass."""
    labelled = km.assign_grouped(rows, tree.features, centers, "leaf_id")
    return summarize(labelled, ["leaf_id", "cluster"], tree.features)
