"""Box summaries: bounding box, count, mean and squared error of groups of points, and what follows from them."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import geometry as geo
from .wide import WIDE, summarize_blocks


def bounding_box(df: DataFrame, by: list[str], features: list[str]) -> DataFrame:
    """by..., mins, maxes."""
    if len(features) > WIDE:
        return summarize_blocks(df, by, features).select(*by, "mins", "maxes")
    return df.groupBy(*by).agg(F.array(*[F.min(f).cast("double") for f in features]).alias("mins"), F.array(*[F.max(f).cast("double") for f in features]).alias("maxes"))


def summarize(df: DataFrame, by: list[str], features: list[str]) -> DataFrame:
    """by..., n, g, mins, maxes, sse in one aggregate; the error comes from mergeable central moments. Wide points take block sums."""
    if len(features) > WIDE:
        return summarize_blocks(df, by, features)
    sse = F.lit(0.0)
    for f in features:
        sse = sse + F.count(F.lit(1)) * F.var_pop(f)
    return df.groupBy(*by).agg(
        F.count(F.lit(1)).alias("n"), F.array(*[F.avg(f) for f in features]).alias("g"),
        F.array(*[F.min(f).cast("double") for f in features]).alias("mins"), F.array(*[F.max(f).cast("double") for f in features]).alias("maxes"), sse.alias("sse"),
    )


def bounds(boxes: DataFrame, by: list[str], d: int) -> DataFrame:
    """Bounds of a list of boxes: by..., mins, maxes."""
    return boxes.groupBy(*by).agg(F.array(*[F.min(F.col("mins")[i]) for i in range(d)]).alias("mins"), F.array(*[F.max(F.col("maxes")[i]) for i in range(d)]).alias("maxes"))


def fold(boxes: DataFrame, by: list[str], d: int) -> DataFrame:
    """One box for each list: counts, weighted means, joint error and bounds; as the merge of a set."""
    n = F.sum("n")
    sums = boxes.groupBy(*by).agg(
        n.alias("n"), F.array(*[F.sum(F.col("n") * F.col("g")[i]) / n for i in range(d)]).alias("g"),
        F.array(*[F.min(F.col("mins")[i]) for i in range(d)]).alias("mins"), F.array(*[F.max(F.col("maxes")[i]) for i in range(d)]).alias("maxes"),
        F.sum("sse").alias("__within"),
        # Between-groups error, dimension by dimension as a weighted variance about the joint mean.
        *[F.sum(F.col("n") * F.col("g")[i] * F.col("g")[i]).alias(f"__q{i}") for i in range(d)],
    )
    between = F.lit(0.0)
    for i in range(d):
        between = between + F.greatest(F.lit(0.0), F.col(f"__q{i}") - F.col("n") * F.col("g")[i] * F.col("g")[i])
    return sums.select(*by, "n", "g", "mins", "maxes", (F.col("__within") + between).alias("sse"))


def pairs(boxes: DataFrame, by: list[str], pos: str = "pos") -> DataFrame:
    """Unordered pairs of the boxes of a list: by..., x and y (structs), on summaries only."""
    row = F.struct(pos, "n", "g", "mins", "maxes", "sse")
    a = boxes.select(*by, row.alias("x"))
    b = boxes.select(*by, row.alias("y"))
    on = F.col(f"x.{pos}") < F.col(f"y.{pos}")
    return a.join(b, by).where(on) if by else a.crossJoin(b).where(on)


def apd(boxes: DataFrame, by: list[str], pos: str = "pos") -> DataFrame:
    """Average distance of the means over pairs; lists of one box are not in the result."""
    p = pairs(boxes, by, pos)
    return p.groupBy(*by).agg(F.avg(geo.distance(F.col("x.g"), F.col("y.g"))).alias("apd"))


@dataclass(frozen=True)
class Criteria:
    """Constants of the merge test. Defaults are the published settings."""

    eps1: float = 2.0
    eps4: float = 10.0
    lam: float = 0.75
    evo: str = "node_share"  # raw, rms_over_length, relative_growth
    c4_strict: bool = False
    use: frozenset[str] = frozenset({"c1", "c2", "c3", "c4"})


def criteria(p: DataFrame, tau: Column, length: Column, th: Column, node_sse: Column, c: Criteria = Criteria()) -> DataFrame:
    """The pair table with the inputs of each criterion and c1 ... c4, mergeable."""
    x, y = (lambda f: F.col(f"x.{f}")), (lambda f: F.col(f"y.{f}"))
    dg, dc = geo.delta_g(x("g"), y("g")), geo.delta_c(x("mins"), x("maxes"), y("mins"), y("maxes"))
    mh = geo.min_dist(x("mins"), x("maxes"), y("mins"), y("maxes"))
    joint = geo.union_sse(x("n"), x("g"), x("sse"), y("n"), y("g"), y("sse"))
    evo = {
        "node_share": joint / node_sse,
        "raw": joint,
        "rms_over_length": F.sqrt(joint / (x("n") + y("n"))) / length,
        "relative_growth": (joint - x("sse") - y("sse")) / joint,
    }[c.evo]
    out = p.withColumns({"delta_g": dg, "delta_c": dc, "min_h": mh, "ratio": dg / length, "tau": tau, "evo": evo})
    near = F.col("min_h") / length
    tests = {
        "c1": F.col("ratio") < F.col("tau") / c.eps1,
        "c2": F.col("delta_g") < F.col("delta_c"),
        "c3": (F.col("min_h") == 0) & (F.col("delta_g") < c.lam * F.col("delta_c")),
        "c4": (F.col("evo") <= th) & (near < F.col("tau") / c.eps4 if c.c4_strict else near <= F.col("tau") / c.eps4),
    }
    out = out.withColumns({k: v if k in c.use else F.lit(k in ("c1", "c2")) for k, v in tests.items()})
    return out.withColumn("mergeable", F.col("c1") & F.col("c2") & (F.col("c3") | F.col("c4")))


@dataclass
class Boxes:
    """A list of boxes on the driver or in a worker. members: the leaf boxes that each is made of."""

    n: np.ndarray
    g: np.ndarray
    mins: np.ndarray
    maxes: np.ndarray
    sse: np.ndarray
    members: list[tuple]

    @classmethod
    def of(cls, rows: list, member) -> Boxes:
        """Rows with n, g, mins, maxes, sse; member gives the tuple of leaf boxes of a row."""
        pick = lambda f: np.array([r[f] for r in rows], float)
        return cls(pick("n"), pick("g"), pick("mins"), pick("maxes"), pick("sse"), [member(r) for r in rows])

    def __len__(self) -> int:
        return len(self.n)

    def take(self, at) -> Boxes:
        at = np.asarray(at, int)
        return Boxes(self.n[at], self.g[at], self.mins[at], self.maxes[at], self.sse[at], [self.members[i] for i in at])

    def __add__(self, other: Boxes) -> Boxes:
        return Boxes(*(np.concatenate([getattr(self, f), getattr(other, f)]) for f in ("n", "g", "mins", "maxes", "sse")), self.members + other.members)

    def merged(self) -> Boxes:
        """All of them as one box."""
        n = self.n.sum()
        g = (self.n[:, None] * self.g).sum(axis=0) / n
        sse = self.sse.sum() + float((self.n * ((self.g - g) ** 2).sum(axis=1)).sum())
        return Boxes(np.array([n]), g[None], self.mins.min(axis=0)[None], self.maxes.max(axis=0)[None], np.array([sse]), [tuple(m for ms in self.members for m in ms)])

    def length(self) -> float:
        return float(np.linalg.norm(self.maxes.max(axis=0) - self.mins.min(axis=0))) if len(self) else 0.0

    def apd(self) -> float:
        """Average distance of the means over pairs; 0 for fewer than two boxes."""
        m = len(self)
        if m < 2:
            return 0.0
        d = np.linalg.norm(self.g[:, None] - self.g[None], axis=2)
        return float(d.sum() / (m * (m - 1)))

    def min_dist(self, i: int) -> np.ndarray:
        gap = np.maximum(0, np.maximum(self.mins[i] - self.maxes, self.mins - self.maxes[i]))
        return np.linalg.norm(gap, axis=1)
