"""Planted Gaussian mixtures carried by the keys of given tables.

A row's draw is arithmetic on the md5 of its key, so Spark and any SQL engine give the same points.
Parameters of a mixture are drawn once from a seed, with the rejection rule that no mean lies in
another component's box, and are a small literal table from then on.
"""

from __future__ import annotations

import math
import re
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Mixture:
    """weights: upper ends of the components' intervals; means; lower Cholesky factors."""

    name: str
    table: str
    key: str
    ends: tuple[float, ...]
    means: tuple[tuple[float, ...], ...]
    factors: tuple[tuple[tuple[float, ...], ...], ...]

    @property
    def k(self) -> int:
        return len(self.ends)

    @property
    def d(self) -> int:
        return len(self.means[0])

    @property
    def features(self) -> list[str]:
        return [f"f{i}" for i in range(self.d)]


def _two_d(name: str, table: str, key: str, rows: list[tuple[float, tuple[float, float], tuple[float, float, float]]], spread: float = 1.0) -> Mixture:
    return Mixture(name, table, key, tuple(r[0] for r in rows), tuple((r[1][0] * spread, r[1][1] * spread) for r in rows), tuple(((a, 0.0), (b, c)) for _, _, (a, b, c) in rows))


#: Five components, three of which overlap.
FIVE = [(0.30, (0, 0), (1.0, 0.60, 0.80)), (0.55, (4.4, 0.5), (1.0, -0.36, 1.14473)), (0.70, (0.8, 5.6), (1.1, 0.30, 1.16190)), (0.88, (20, 14), (1.4, 0.42, 0.56)), (1.0, (-18, 12), (0.8, -0.80, 1.38564))]


@lru_cache
def drawn(name: str, table: str, key: str, k: int, d: int, seed: int) -> Mixture:
    """Random means, random full covariances, unequal sizes; a component is redrawn while a mean lies in another's box of four deviations."""
    rng = np.random.default_rng(seed)
    side = 9.0 * k ** (1 / d)

    def one() -> tuple[np.ndarray, np.ndarray]:
        a = rng.standard_normal((d, d)) * 0.5
        return rng.uniform(0, side, d), np.linalg.cholesky(a @ a.T + 0.15 * np.eye(d))

    parts = [one() for _ in range(k)]
    for _ in range(20_000):
        m = np.array([p[0] for p in parts])
        reach = np.array([4 * np.sqrt((p[1] ** 2).sum(axis=1)) for p in parts])
        inside = np.all(np.abs(m[:, None] - m[None]) <= reach[None], axis=2)
        np.fill_diagonal(inside, False)
        bad = np.flatnonzero(inside.any(axis=1))
        if not len(bad):
            break
        parts[int(bad[0])] = one()
    w = rng.uniform(0.5, 1.5, k)
    ends = np.round(np.cumsum(w / w.sum()), 6)
    ends[-1] = 1.0
    r6 = lambda v: float(round(float(v), 6))
    return Mixture(name, table, key, tuple(map(float, ends)), tuple(tuple(map(r6, p[0])) for p in parts), tuple(tuple(tuple(map(r6, row)) for row in p[1]) for p in parts))


#: The table and key that carry the mixtures of so many components.
KEYS = {10: ("events", "event_id"), 32: ("orders", "o_orderkey"), 80: ("lineitem", "concat_ws('|', l_orderkey, l_partkey, l_suppkey, l_linenumber, l_extendedprice)")}


@lru_cache
def mixture(name: str) -> Mixture:
    if name == "mix5_2d":
        return _two_d(name, "orders", "o_orderkey", FIVE)
    if name == "mix5_2d_apart":
        return _two_d(name, "orders", "o_orderkey", FIVE, 4.0)
    if name == "mix_sphere":
        return _two_d(name, "events", "event_id", [(0.2 * (i + 1), (12.0 * math.cos(i), 12.0 * math.sin(i)), (1.0, 0.0, 1.0)) for i in range(5)])
    if name == "mix1":
        return _two_d(name, "events", "event_id", [(1.0, (0, 0), (1.0, 0.0, 1.0))])
    if name == "mix_small":
        return _two_d(name, "orders", "o_orderkey", [(e - 0.003 * (i == 4), m, f) for i, (e, m, f) in enumerate(FIVE)] + [(1.0, (30, -20), (0.3, 0.0, 0.3))])
    if name == "mix5_2d_events":
        return _two_d(name, "events", "event_id", FIVE)
    size, d = re.fullmatch(r"mix(10|32|80)_([468])d", name).groups()
    kd = (*KEYS[int(size)], int(size), int(d))
    return drawn(name, *kd, seed=100 + 10 * kd[2] + kd[3])


def _u(j: int, key: Column, rep: int = 0) -> Column:
    name = f"u{j}:" if rep == 0 else f"u{j}.{rep}:"
    return F.conv(F.substring(F.md5(F.concat(F.lit(name), key.cast("string"))), 1, 8), 16, 10).cast("bigint").cast("double")


def rows(spark: SparkSession, sf_dir: str, m: Mixture, rep: int = 0) -> DataFrame:
    """point_id, label (component), f0 ...: a projection of the key column. Each repetition draws other points from the same mixture."""
    base = spark.read.parquet(f"{sf_dir}/{m.table}.parquet").select(F.expr(m.key).alias("point_id"))
    key = F.col("point_id")
    u0 = _u(0, key, rep) / 2.0**32
    # The ends are ascending. A chain of 80 conditions is too long a method for Java's compiler.
    label = F.size(F.filter(F.array(*map(F.lit, m.ends[:-1])), lambda end: end <= u0)) if m.k > 1 else F.lit(0)
    z = []
    for p in range((m.d + 1) // 2):
        a, b = (_u(2 * p + 1, key, rep) + 1) / 2.0**32, _u(2 * p + 2, key, rep) / 2.0**32
        r = F.sqrt(-2 * F.log(a))
        z += [r * F.cos(2 * math.pi * b), r * F.sin(2 * math.pi * b)]
    drawn_ = base.select("point_id", label.alias("label"), *[c.alias(f"z{i}") for i, c in enumerate(z)])
    means, factors = F.array(*[F.array(*map(F.lit, x)) for x in m.means]), F.array(*[F.array(*[F.array(*map(F.lit, r)) for r in f]) for f in m.factors])
    out = []
    for i in range(m.d):
        x = means[F.col("label")][i]
        for j in range(i + 1):
            x = x + factors[F.col("label")][i][j] * F.col(f"z{j}")
        out.append(F.round(x, 6).alias(f"f{i}"))
    return drawn_.select("point_id", F.col("label").cast("int").alias("label"), *out)


def sql(m: Mixture) -> str:
    """The same as one SELECT for DuckDB, without a trailing semicolon."""
    u = lambda j: f"('0x'||substr(md5('u{j}:'||cast(point_id as varchar)),1,8))::BIGINT::DOUBLE"
    label = " ".join(f"WHEN u0 < {e!r} THEN {i}" for i, e in enumerate(m.ends[:-1]))
    label = f"CASE {label} ELSE {m.k - 1} END" if label else "0"
    key = m.key.replace("concat_ws('|', ", "concat_ws('|', ")
    z = []
    for p in range((m.d + 1) // 2):
        r = f"sqrt(-2*ln(({u(2 * p + 1)}+1)/4294967296.0))"
        z += [f"{r}*cos({2 * math.pi!r}*({u(2 * p + 2)}/4294967296.0)) AS z{2 * p}", f"{r}*sin({2 * math.pi!r}*({u(2 * p + 2)}/4294967296.0)) AS z{2 * p + 1}"]
    pick = lambda vals: "CASE label " + " ".join(f"WHEN {i} THEN {v!r}::DOUBLE" for i, v in enumerate(vals)) + " END"
    f = [f"round({' + '.join([pick([x[i] for x in m.means]), *[f'({pick([x[i][j] for x in m.factors])})*z{j}' for j in range(i + 1)]])}, 6) AS f{i}" for i in range(m.d)]
    return f"SELECT point_id, label, {', '.join(f)} FROM (SELECT *, {label} AS label FROM (SELECT point_id, {u(0)}/4294967296.0 AS u0, {', '.join(z)} FROM (SELECT {key} AS point_id FROM {m.table})))"
