"""Summaries and principal axes of wide points: sums over blocks of rows instead of one aggregate per feature.

Plans with a scalar aggregate per feature (or per pair of features) stop being sensible at some tens of
features. Here every partition sums its rows as matrices and sends one row per group, so what is
shuffled is partitions x groups x d numbers, and no d x d matrix is ever made.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: More features than this take the block path.
WIDE = 64
STATE = "n long, g array<double>, mins array<double>, maxes array<double>, sse double"

Part = tuple[int, np.ndarray, np.ndarray, np.ndarray, float]


def union(a: Part | None, b: Part) -> Part:
    """Box of two disjoint sets of points."""
    if a is None:
        return b
    n, gap = a[0] + b[0], b[1] - a[1]
    return n, a[1] + gap * (b[0] / n), np.minimum(a[2], b[2]), np.maximum(a[3], b[3]), a[4] + b[4] + a[0] * b[0] / n * float(gap @ gap)


def _by_key(pdf: pd.DataFrame, by: list[str]) -> Iterator[tuple[tuple, np.ndarray]]:
    if not by:
        yield (), np.arange(len(pdf))
        return
    for key, rows in pdf.groupby(by, sort=False, dropna=False).indices.items():
        yield key if isinstance(key, tuple) else (key,), rows


def _frame(by: list[str], held: dict[tuple, Part]) -> pd.DataFrame:
    out = {c: [k[i] for k in held] for i, c in enumerate(by)}
    out |= {name: [p[i] for p in held.values()] for i, name in enumerate(("n", "g", "mins", "maxes", "sse"))}
    return pd.DataFrame(out)


def summarize_blocks(df: DataFrame, by: list[str], features: list[str]) -> DataFrame:
    """by..., n, g, mins, maxes, sse for any number of features."""
    kinds = {f.name: f.dataType.simpleString() for f in df.select(*by).schema} if by else {}
    schema = ", ".join([*[f"`{c}` {t}" for c, t in kinds.items()], STATE])

    def part(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: dict[tuple, Part] = {}
        for pdf in batches:
            x = pdf[features].to_numpy(dtype=float)
            for key, rows in _by_key(pdf, by):
                b = x[rows]
                if len(b):
                    g = b.mean(axis=0)
                    held[key] = union(held.get(key), (len(b), g, b.min(axis=0), b.max(axis=0), float(((b - g) ** 2).sum())))
        if held:
            yield _frame(by, held)

    def whole(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        now = None
        for r in pdf.sort_values(["n", "sse"]).itertuples(index=False):
            now = union(now, (r.n, np.asarray(r.g), np.asarray(r.mins), np.asarray(r.maxes), r.sse))
        return _frame(by, {tuple(key): now})

    return df.select(*by, *[F.col(f).cast("double").alias(f) for f in features]).mapInPandas(part, schema).groupBy(*by).applyInPandas(whole, schema)


def principal_axes(df: DataFrame, features: list[str], by: list[str], means: dict[tuple, np.ndarray], rounds: int = 30, tol: float = 1e-6) -> tuple[dict[tuple, tuple[float, np.ndarray]], int]:
    """Largest eigenvalue and axis of each group's covariance by power steps, all groups in one pass a step; and the passes.

    A step sums (x - m) ((x - m) . v) over the rows of each group: the covariance times v without the covariance.
    """
    d = len(features)
    axes = {k: np.ones(d) / np.sqrt(d) + np.linspace(0, 1e-3, d) for k in means}
    axes = {k: v / np.linalg.norm(v) for k, v in axes.items()}
    values, passes = dict.fromkeys(means, 0.0), 0
    kinds = {f.name: f.dataType.simpleString() for f in df.select(*by).schema}
    schema = ", ".join([*[f"`{c}` {t}" for c, t in kinds.items()], "n long, s array<double>"])
    rows = df.select(*by, *[F.col(f).cast("double").alias(f) for f in features])
    for _ in range(rounds):
        shared = df.sparkSession.sparkContext.broadcast((means, axes))

        def part(batches: Iterator[pd.DataFrame], shared=shared) -> Iterator[pd.DataFrame]:
            m, v = shared.value
            held: dict[tuple, tuple[int, np.ndarray]] = {}
            for pdf in batches:
                x = pdf[features].to_numpy(dtype=float)
                for key, at in _by_key(pdf, by):
                    if key in m:
                        b = x[at] - m[key]
                        n, s = held.get(key, (0, 0.0))
                        held[key] = (n + len(b), s + b.T @ (b @ v[key]))
            if held:
                yield pd.DataFrame({c: [k[i] for k in held] for i, c in enumerate(by)} | {"n": [p[0] for p in held.values()], "s": [p[1] for p in held.values()]})

        def whole(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
            return pd.DataFrame({c: [key[i]] for i, c in enumerate(by)} | {"n": [int(pdf.n.sum())], "s": [np.sum(np.stack(pdf.s.to_numpy()), axis=0)]})

        moved, passes = 0.0, passes + 1
        for r in rows.mapInPandas(part, schema).groupBy(*by).applyInPandas(whole, schema).collect():  # groups x d numbers
            k, w = tuple(r[c] for c in by), np.array(r["s"]) / r["n"]
            size = float(np.linalg.norm(w))
            values[k] = float(w @ axes[k])
            if size > 0:
                moved = max(moved, float(np.linalg.norm(w / size - axes[k])))
                axes[k] = w / size
        if moved < tol:
            break
    lead = lambda v: -v if v[np.argmax(np.abs(v) > 1e-9)] < 0 else v
    return {k: (values[k], lead(axes[k])) for k in means}, passes
