"""Splitters that find k by themselves: G-search (normality test) and X-search (BIC).

Both exist as NumPy kernels for one group of points, and as level-synchronous drivers over
DataFrames in which all clusters of all groups advance together: one aggregate job per step, with
centroids as the only state that comes back.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import stats
from . import kmeans as km
from .boxes import summarize
from .wide import WIDE, principal_axes, summarize_blocks

# ---------------------------------------------------------------- NumPy


def _two_means(x: np.ndarray, seeds: np.ndarray, max_iter: int = 30) -> tuple[np.ndarray, np.ndarray] | None:
    c, label, _ = km.lloyd(x, seeds, max_iter, 1e-9)
    return (c, label) if len(np.unique(label)) == 2 else None


def looks_normal(x: np.ndarray, c: np.ndarray, critical: float, test_rows: int | None = None) -> bool:
    """Anderson-Darling on the projections to the line through two children."""
    v = c[0] - c[1]
    z = x @ v / max(float(v @ v), 1e-300)
    if test_rows and len(z) > test_rows:
        z = z[np.linspace(0, len(z) - 1, test_rows).astype(int)]
    return stats.ad_statistic(z) <= critical


def g_search(x: np.ndarray, cap: float | None = None, alpha: float = 1e-4, cap_mode: str = "soft", global_refine: bool = True, min_test_rows: int = 8, test_rows: int | None = None, start: np.ndarray | None = None, trace: list | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Centroids and labels. Accepted centroids are remembered and not tested again; a capped search stops after the round that reaches the cap."""
    critical = stats.ad_critical(alpha)
    c = x.mean(axis=0, keepdims=True) if start is None else np.asarray(start, float)
    label = km.nearest(x, c)
    accepted = np.zeros(len(c), bool)
    while not accepted.all() and (cap is None or len(c) < cap):
        splits: dict[int, tuple[np.ndarray, np.ndarray, float]] = {}
        for j in np.flatnonzero(~accepted):
            at = np.flatnonzero(label == j)
            part = x[at]
            accepted[j] = True
            if len(at) < min_test_rows or not np.any(part.std(axis=0) > 0):
                continue
            cov = np.atleast_2d(np.cov(part.T, bias=True))
            got = _two_means(part, stats.pca_children(part.mean(axis=0), cov))
            if got is not None and not looks_normal(part, got[0], critical, test_rows):
                splits[int(j)] = (got[0], at[got[1] == 1], float(len(at)))
                accepted[j] = False
        if cap_mode == "hard" and cap is not None:
            room = max(0, int(cap) - len(c))
            for j in sorted(splits, key=lambda j: -splits[j][2])[room:]:
                accepted[j] = True
                del splits[j]
        if trace is not None:
            trace.append((len(c), len(splits), int(accepted.sum())))
        for j, (two, second, _) in splits.items():
            label[second] = len(c)
            c = np.concatenate([c, two[1:]])
            c[j] = two[0]
            accepted = np.append(accepted, False)
        if splits and global_refine:
            c, label, _ = km.lloyd(x, c, 20, 1e-6)
    keep = np.flatnonzero(np.bincount(label, minlength=len(c)) > 0)
    c = c[keep]
    label = np.searchsorted(keep, label)
    return km.means(x, label, c), label


def x_search(x: np.ndarray, k_max: float, k_min: int = 1, seed: int = 1, prior: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Alternate k-means with the present centroids and BIC-tested halving of each region, up to k_max."""
    rng = np.random.default_rng(seed)
    c = x.mean(axis=0, keepdims=True) if k_min == 1 else km.kmeanspp(x, k_min, rng)
    while True:
        c, label, _ = km.lloyd(x, c, 50, 1e-6)
        out, room = [], int(k_max) - len(c)
        for j in range(len(c)):
            part = x[label == j]
            two = None
            if room > 0 and len(part) > 2 and np.any(part.std(axis=0) > 0):
                two = _two_means(part, stats.pca_children(part.mean(axis=0), np.atleast_2d(np.cov(part.T, bias=True))))
            if two is not None:
                n, d = part.shape
                sse1 = float(((part - part.mean(axis=0)) ** 2).sum())
                sse2 = float(((part - two[0][two[1]]) ** 2).sum())
                if stats.bic(n, d, np.bincount(two[1]).tolist(), sse2, prior) > stats.bic(n, d, [n], sse1, prior):
                    out += list(two[0])
                    room -= 1
                    continue
            out.append(c[j])
        grown = len(out) > len(c)
        c = np.array(out)
        if not grown or len(c) >= k_max:
            return km.lloyd(x, c, 50, 1e-6)[:2]


# ---------------------------------------------------------------- DataFrames


@dataclass
class Counters:
    """Passes over the detail data, jobs and tests of one run."""

    passes: int = 0
    tests: int = 0
    rounds: int = 0
    merges: int = 0
    pair_tests: int = 0
    stopped: str = ""  # the limit that ended a search before it was done


@dataclass
class State:
    """Centroids by group: rows (cluster, g, accepted)."""

    groups: dict[int, list[list]] = field(default_factory=dict)

    def centers(self) -> dict[int, tuple[list[int], np.ndarray]]:
        return {g: ([r[0] for r in rows], np.array([r[1] for r in rows])) for g, rows in self.groups.items()}


def _parents(df: DataFrame, features: list[str], group: str, active: list[tuple[int, int]], least: int, count: Counters) -> tuple[dict[tuple[int, int], np.ndarray], dict[tuple[int, int], tuple[float, float]]]:
    """For each active cluster two child seeds on its principal axis, and its size and squared error.

    Up to WIDE features the covariances are one aggregate; beyond, power steps over block sums.
    """
    d, wanted = len(features), set(active)
    if d > WIDE:
        boxes = {(r[0], r[1]): r for r in summarize_blocks(df, [group, "cluster"], features).collect() if (r[0], r[1]) in wanted}
        held = {k: (r["n"], r["sse"]) for k, r in boxes.items()}
        means = {k: np.array(r["g"]) for k, r in boxes.items() if r["n"] >= least and r["sse"] > 0}
        axes, passes = principal_axes(df, features, [group, "cluster"], means) if means else ({}, 0)
        count.passes += 1 + passes
        return {k: stats.axis_children(means[k], *axes[k]) for k in means}, held
    cells = [(i, j) for i in range(d) for j in range(i, d)]
    rows = df.groupBy(group, "cluster").agg(F.count(F.lit(1)).alias("n"), F.array(*[F.avg(f) for f in features]).alias("g"), F.array(*[F.covar_pop(features[i], features[j]) for i, j in cells]).alias("cov")).collect()
    count.passes += 1
    seeds, held = {}, {}
    for r in rows:
        if (r[0], r[1]) in wanted:
            cov = np.zeros((d, d))
            for (i, j), v in zip(cells, r["cov"], strict=True):
                cov[i, j] = cov[j, i] = v
            held[r[0], r[1]] = (r["n"], r["n"] * float(np.trace(cov)))
            if r["n"] >= least and np.trace(cov) > 0:
                seeds[r[0], r[1]] = stats.pca_children(np.array(r["g"]), cov)
    return seeds, held


def two_means_batch(df: DataFrame, features: list[str], group: str, parents: dict[tuple[int, int], np.ndarray], rounds: int, count: Counters) -> tuple[dict[tuple[int, int], np.ndarray], dict[tuple[int, int], tuple[list[float], float]]]:
    """Refine the two children of every parent at once; also their sizes and joint squared error."""
    key = F.col(group).cast("long") * (1 << 20) + F.col("cluster")
    code = {(g, c): g * (1 << 20) + c for g, c in parents}
    part = df.withColumn("__parent", key).where(F.col("__parent").isin(list(code.values())))
    now = {k: v.copy() for k, v in parents.items()}
    for t in range(rounds):
        rows = km.assign_grouped(part, features, {code[k]: ([0, 1], v) for k, v in now.items()}, "__parent", "__child")
        got = summarize(rows, ["__parent", "__child"], features).collect()
        count.passes += 1
        back = {v: k for k, v in code.items()}
        sizes: dict[tuple[int, int], dict[int, tuple[float, float]]] = {}
        moved = 0.0
        for r in got:
            k = back[r["__parent"]]
            sizes.setdefault(k, {})[r["__child"]] = (r["n"], r["sse"])
            moved = max(moved, float(np.abs(now[k][r["__child"]] - r["g"]).max()))
            now[k][r["__child"]] = r["g"]
        if moved < 1e-6:
            break
    stats_of = {k: ([x[0] for x in s.values()], sum(x[1] for x in s.values())) for k, s in sizes.items() if len(s) == 2}
    return now, stats_of


def g_means(
    df: DataFrame, features: list[str], id_col: str, k_max: float | None = None, alpha: float = 1e-4, group: str | None = None, caps: dict[int, float] | None = None, test_rows: int | None = None, ad_mode: str = "exact",
    rounds: int = 12, global_refine: bool = False, count: Counters | None = None, max_rounds: int | None = None, k_min: int = 1, start: np.ndarray | None = None, local_rows: int = 0,
) -> State:
    """G-search over a DataFrame; with ``group`` (and caps by group) it is the batched leaf estimator.

    Starts from the mean, from ``k_min`` seeds or from given centroids. Every test is on all rows of a
    cluster and the search ends when no cluster is left to split, unless ``ad_mode`` or a limit says otherwise;
    a search that a limit has ended is marked in ``count.stopped``. A cluster of at most ``local_rows`` rows goes to
    a worker that ends its search over these rows; that is for searches without bounds and refining rounds, where
    no cluster's search depends on another's.
    """
    if local_rows and (k_max is not None or caps or global_refine or max_rounds is not None or test_rows):
        raise ValueError("a search with bounds or refining rounds has no part that ends by itself")
    count = count if count is not None else Counters()
    g = group or "__g"
    df = df if group else df.withColumn("__g", F.lit(0))
    if start is None and k_min > 1:
        if group:
            raise ValueError("k_min is for a search without groups")
        start = km.seeds(df, features, k_min, id_col)
        count.passes += k_min
    if start is not None:
        state = State({0: [[i, np.asarray(c, float), False] for i, c in enumerate(start)]})
        _refine(df, features, g, state, count)
    else:
        state = State({int(r[0]): [[0, np.array(r["g"]), False]] for r in summarize(df, [g], features).select(g, "g").collect()})
        count.passes += 1
    while True:
        if max_rounds is not None and count.rounds >= max_rounds:
            count.stopped = "rounds"
            break
        count.rounds += 1
        if k_max is not None and any(len(rows) >= k_max and not all(r[2] for r in rows) for rows in state.groups.values()):
            count.stopped = "k_max"
        active = [(k, r[0]) for k, rows in state.groups.items() if (cap := (caps or {}).get(k, k_max)) is None or len(rows) < cap for r in rows if not r[2]]
        if not active:
            break
        labelled = km.assign_grouped(df, features, state.centers(), g)
        parents, held = _parents(labelled, features, g, active, 8, count)
        if small := [k for k in active if k in parents and held[k][0] <= local_rows]:
            _finish(labelled, features, g, small, alpha, state, count)
            active, parents = [k for k in active if k not in set(small)], {k: v for k, v in parents.items() if k not in set(small)}
        children, sized = two_means_batch(labelled, features, g, parents, rounds, count) if parents else ({}, {})
        verdict = _test_batch(labelled, features, g, id_col, {k: children[k] for k in sized}, alpha, ad_mode, test_rows) if sized else {}
        count.passes += bool(sized)
        count.tests += len(verdict)
        for k, c in active:
            row = next(r for r in state.groups[k] if r[0] == c)
            if verdict.get((k, c), True):
                row[2] = True
            else:
                row[1] = children[k, c][0]
                state.groups[k].append([max(r[0] for r in state.groups[k]) + 1, children[k, c][1], False])
        if global_refine:
            _refine(df, features, g, state, count)
    return state


def _finish(labelled: DataFrame, features: list[str], group: str, small: list[tuple[int, int]], alpha: float, state: State, count: Counters) -> None:
    """End the search of each of these clusters in a worker of its own; all its centroids are accepted."""

    def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        x = pdf[features].to_numpy(dtype=float)
        c, _ = g_search(x[np.lexsort(x.T[::-1])], None, alpha, global_refine=False)
        return pd.DataFrame({"g_": key[0], "c_": key[1], "g": list(c[np.lexsort(c.T[::-1])])})

    wanted = labelled.sparkSession.createDataFrame(small, "w_ long, k_ int")
    part = labelled.join(F.broadcast(wanted), (F.col(group) == F.col("w_")) & (F.col("cluster") == F.col("k_"))).select(F.col("w_").alias("g_"), F.col("k_").alias("c_"), *features)
    found: dict[tuple[int, int], list[np.ndarray]] = {}
    for r in part.groupBy("g_", "c_").applyInPandas(run, "g_ long, c_ int, g array<double>").collect():
        found.setdefault((r["g_"], r["c_"]), []).append(np.array(r["g"]))
    count.passes += 1
    for (k, c), centers in found.items():
        rows = state.groups[k]
        next(r for r in rows if r[0] == c)[1:] = [centers[0], True]
        first = max(r[0] for r in rows) + 1
        rows += [[first + i, x, True] for i, x in enumerate(centers[1:])]


def _test_batch(labelled: DataFrame, features: list[str], group: str, id_col: str, children: dict[tuple[int, int], np.ndarray], alpha: float, mode: str, rows: int | None) -> dict[tuple[int, int], bool]:
    """Normality of every tested cluster's projections, one plan for all."""
    spark = labelled.sparkSession
    lines = [(int(k[0]), int(k[1]), [float(x) for x in (c[0] - c[1]) / max(float(((c[0] - c[1]) ** 2).sum()), 1e-300)]) for k, c in children.items()]
    axes = spark.createDataFrame(lines, "g_ long, c_ int, v array<double>")
    on = (F.col(group) == F.col("g_")) & (F.col("cluster") == F.col("c_"))
    z = F.lit(0.0)
    for i, f in enumerate(features):
        z = z + F.col(f) * F.col("v")[i]
    projected = labelled.join(F.broadcast(axes), on).select("g_", "c_", id_col, z.alias("z"))
    got = stats.anderson_darling(projected, ["g_", "c_"], "z", alpha, mode if rows else "exact", rows or 0, id_col)
    return {(r["g_"], r["c_"]): r["gaussian"] is None or r["gaussian"] for r in got.collect()}


def _refine(df: DataFrame, features: list[str], group: str, state: State, count: Counters, rounds: int = 3) -> None:
    """A few k-means rounds with all centroids of every group."""
    for _ in range(rounds):
        rows = km.assign_grouped(df, features, state.centers(), group)
        count.passes += 1
        for r in km.update(rows, features, group, "cluster").collect():
            next(x for x in state.groups[int(r[0])] if x[0] == r["cluster"])[1] = np.array(r["g"])


def x_means(df: DataFrame, features: list[str], k_max: float, k_min: int = 1, id_col: str | None = None, rounds: int = 12, refine_rounds: int = 5, count: Counters | None = None, prior: bool = False) -> State:
    """X-search over a DataFrame; ``prior`` as in the score."""
    count = count if count is not None else Counters()
    df = df.withColumn("__g", F.lit(0))
    if k_min == 1:
        first = [np.array(summarize(df, ["__g"], features).first()["g"])]
    else:
        first = list(km.seeds(df, features, k_min, id_col))
    count.passes += 1
    state = State({0: [[i, c, False] for i, c in enumerate(first)]})
    d = len(features)
    while True:
        count.rounds += 1
        _refine(df, features, "__g", state, count, refine_rounds)
        rows = state.groups[0]
        if len(rows) >= k_max:
            return state
        labelled = km.assign_grouped(df, features, state.centers(), "__g")
        parents, held = _parents(labelled, features, "__g", [(0, r[0]) for r in rows], 3, count)
        children, sized = two_means_batch(labelled, features, "__g", parents, rounds, count) if parents else ({}, {})
        grown = False
        for (_, c), (sizes, sse) in sorted(sized.items()):
            n, whole = held[0, c]
            count.tests += 1
            if len(rows) < k_max and stats.bic(n, d, sizes, sse, prior) > stats.bic(n, d, [n], whole, prior):
                row = next(r for r in rows if r[0] == c)
                row[1] = children[0, c][0]
                rows.append([max(r[0] for r in rows) + 1, children[0, c][1], False])
                grown = True
        if not grown:
            return state


def leaf_cap(k_max: float, w: int, rule: str = "eq3") -> float | None:
    """Most clusters that a leaf may have."""
    if rule == "none":
        return None
    return k_max / w if rule == "ratio_only" or w < math.sqrt(k_max) else math.sqrt(k_max)
