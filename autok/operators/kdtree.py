"""kd-tree over a DataFrame: only the node table is on the driver; points carry a leaf number."""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType

from ..functions import geometry as geo


@dataclass(frozen=True)
class MinLeaf:
    """Least number of rows of a leaf (psi): a share of all rows, or a count."""

    value: float
    kind: str = "fraction"

    @classmethod
    def fraction(cls, f: float) -> MinLeaf:
        return cls(f)

    @classmethod
    def rows(cls, m: int) -> MinLeaf:
        return cls(m, "rows")

    def of(self, n: float) -> float:
        return self.value * n if self.kind == "fraction" else self.value


@dataclass
class Node:
    """Number 1 is the root; the children of i are 2i (values up to sv) and 2i+1."""

    node_id: int
    n: float
    mins: np.ndarray
    maxes: np.ndarray
    sd: int | None = None
    sv: float | None = None

    @property
    def depth(self) -> int:
        return self.node_id.bit_length()

    @property
    def is_leaf(self) -> bool:
        return self.sd is None


@dataclass
class Tree:
    features: list[str]
    nodes: dict[int, Node] = field(default_factory=dict)
    tie: str = "less"

    @property
    def leaves(self) -> list[int]:
        return sorted(i for i, n in self.nodes.items() if n.is_leaf)

    def post_order(self) -> list[int]:
        """Every node after its children."""
        out: list[int] = []

        def walk(i: int) -> None:
            if not self.nodes[i].is_leaf:
                walk(2 * i)
                walk(2 * i + 1)
            out.append(i)

        walk(1)
        return out

    def levels(self) -> list[list[int]]:
        """Inner nodes from the deepest level up; nodes of one level are independent."""
        by: dict[int, list[int]] = {}
        for i, n in self.nodes.items():
            if not n.is_leaf:
                by.setdefault(n.depth, []).append(i)
        return [sorted(by[d]) for d in sorted(by, reverse=True)]

    def route(self, x: np.ndarray) -> np.ndarray:
        at = np.ones(len(x), np.int64)
        for _ in range(64):
            moved = False
            for i in np.unique(at):
                node = self.nodes[int(i)]
                if not node.is_leaf:
                    rows = np.flatnonzero(at == i)
                    v = x[rows, node.sd]
                    at[rows] = 2 * i + ((v > node.sv) if self.tie == "less" else (v >= node.sv))
                    moved = True
            if not moved:
                return at
        return at

    def route_column(self) -> Column:
        """The leaf of a row as nested CASE expressions, in generated code."""
        def expr(i: int) -> Column:
            n = self.nodes[i]
            if n.is_leaf:
                return F.lit(i).cast("long")
            f = F.col(self.features[n.sd]).cast("double")
            go = f <= F.lit(n.sv) if self.tie == "less" else f < F.lit(n.sv)
            return F.when(go, expr(2 * i)).otherwise(expr(2 * i + 1))

        return expr(1)

    def table(self, spark: SparkSession) -> DataFrame:
        rows = [(n.node_id, n.depth, int(n.n), n.mins.tolist(), n.maxes.tolist(), n.sd, n.sv, n.is_leaf) for _, n in sorted(self.nodes.items())]
        return spark.createDataFrame(rows, "node_id long, depth int, n long, mins array<double>, maxes array<double>, sd int, sv double, is_leaf boolean")

    @classmethod
    def from_table(cls, rows: list, features: list[str], tie: str = "less") -> Tree:
        return cls(features, {r["node_id"]: Node(r["node_id"], r["n"], np.array(r["mins"]), np.array(r["maxes"]), r["sd"], r["sv"]) for r in rows}, tie)


#: Trees of up to so many leaves are routed by an expression, larger ones in Arrow batches.
EXPRESSION_LEAVES = 64


def route(df: DataFrame, tree: Tree, out: str = "leaf_id") -> DataFrame:
    """Adds the leaf of each row; a map without a shuffle."""
    if len(tree.leaves) <= EXPRESSION_LEAVES:
        return df.withColumn(out, tree.route_column())
    shared = df.sparkSession.sparkContext.broadcast(tree)

    @F.pandas_udf(LongType())
    def leaf(batches: Iterator[tuple[pd.Series, ...]]) -> Iterator[pd.Series]:
        for cols in batches:
            yield pd.Series(shared.value.route(np.stack([c.to_numpy(dtype=float) for c in cols], axis=1)))

    return df.withColumn(out, leaf(*[F.col(f).cast("double") for f in tree.features]))


def _stats(df: DataFrame, features: list[str], at: Column) -> dict[int, Node]:
    rows = df.groupBy(at.alias("__node")).agg(F.count(F.lit(1)).alias("n"), F.array(*[F.min(f).cast("double") for f in features]).alias("mins"), F.array(*[F.max(f).cast("double") for f in features]).alias("maxes")).collect()
    return {r["__node"]: Node(r["__node"], r["n"], np.array(r["mins"]), np.array(r["maxes"])) for r in rows}


def _choose(node: Node, rule: str, medians: dict[tuple[int, int], float] | None, rng: np.random.Generator | None) -> tuple[int, float] | None:
    """Dimension and value of a cut; None if the points are all equal."""
    side = node.maxes - node.mins
    if not np.any(side > 0):
        return None
    sd = int(side.argmax())
    if rng is not None:  # one of the widest dimensions, for forests
        wide = np.flatnonzero(side >= 0.7 * side.max())
        sd = int(rng.choice(wide))
    sv = float((node.mins[sd] + node.maxes[sd]) / 2) if rule != "median" else medians[node.node_id, sd]
    return (sd, sv) if node.mins[sd] <= sv < node.maxes[sd] else None


def build_tree(df: DataFrame, features: list[str], psi: MinLeaf = MinLeaf(0.10), rule: str = "midpoint", max_depth: float | None = None, depth_log_base: float = 2, tie: str = "less", mode: str = "exact", sample_rows: int = 200_000, id_col: str | None = None, seed: int | None = None, exact_median: bool = False) -> Tree:
    """Longest side, cut in its middle; a node stays a leaf at depth log(n) or with fewer than 2 psi rows.

    exact: one aggregate over the rows per level, of the nodes that are still open. sample: planes
    from a hashed sample on the driver (bounded by ``sample_rows``), then exact boxes and counts in one pass.
    rule: midpoint of the points' box; sliding_midpoint_cell (middle of the cell, slid to the nearest
    point if a side would be empty); median.
    """
    if mode == "sample":
        return _from_sample(df, features, psi, rule, max_depth, depth_log_base, tie, sample_rows, id_col, seed)
    tree, rng = Tree(features, tie=tie), np.random.default_rng(seed) if seed is not None else None
    open_ = _stats(df, features, F.lit(1))
    if not open_:
        return tree
    tree.nodes.update(open_)
    n = open_[1].n
    limit, least = (max_depth if max_depth is not None else math.log(max(n, 1)) / math.log(depth_log_base)), 2 * psi.of(n)
    cells = {1: (open_[1].mins.copy(), open_[1].maxes.copy())}
    while open_:
        cuttable = {i: v for i, v in open_.items() if v.depth < limit and v.n >= least}
        medians = _medians(df, tree, cuttable, exact_median) if rule == "median" and cuttable else None
        for i, node in cuttable.items():
            cut = _cell_cut(df, tree, node, cells[i]) if rule == "sliding_midpoint_cell" else _choose(node, rule, medians, rng)
            if cut:
                node.sd, node.sv = cut
                lo, hi = cells[i]
                a, b = hi.copy(), lo.copy()
                a[cut[0]] = b[cut[0]] = cut[1]
                cells[2 * i], cells[2 * i + 1] = (lo, a), (b, hi)
        split = [i for i, v in open_.items() if not v.is_leaf]
        if not split:
            break
        children = [c for i in split for c in (2 * i, 2 * i + 1)]
        for c in children:  # placeholders until their boxes are known
            tree.nodes[c] = Node(c, 0, cells[c][0], cells[c][1])
        at = tree.route_column()
        found = _stats(df.withColumn("__leaf", at).where(F.col("__leaf").isin(children)), features, F.col("__leaf"))
        for i in split:
            if 2 * i not in found or 2 * i + 1 not in found:  # a side stayed empty
                tree.nodes[i].sd = tree.nodes[i].sv = None
                for c in (2 * i, 2 * i + 1):
                    tree.nodes.pop(c)
                    found.pop(c, None)
        tree.nodes.update(found)
        open_ = found
    return tree


def _medians(df: DataFrame, tree: Tree, nodes: dict[int, Node], exact: bool) -> dict[tuple[int, int], float]:
    widest = {i: int((n.maxes - n.mins).argmax()) for i, n in nodes.items()}
    rows = df.withColumn("__leaf", tree.route_column()).where(F.col("__leaf").isin(list(nodes)))
    value = F.lit(None).cast("double")
    for i, sd in widest.items():
        value = F.when(F.col("__leaf") == i, F.col(tree.features[sd]).cast("double")).otherwise(value)
    agg = F.median("__v") if exact else F.percentile_approx("__v", 0.5, 10_000)
    return {(r["__leaf"], widest[r["__leaf"]]): float(r["m"]) for r in rows.withColumn("__v", value).groupBy("__leaf").agg(agg.alias("m")).collect()}


def _cell_cut(df: DataFrame, tree: Tree, node: Node, cell: tuple[np.ndarray, np.ndarray]) -> tuple[int, float] | None:
    side = np.where(node.maxes > node.mins, cell[1] - cell[0], -1.0)
    sd = int(side.argmax())
    if side[sd] <= 0:
        return None
    sv = float((cell[0][sd] + cell[1][sd]) / 2)
    if sv < node.mins[sd]:
        return sd, float(node.mins[sd])
    if sv >= node.maxes[sd]:  # slide down: the largest value below the upper end
        r = df.withColumn("__leaf", tree.route_column()).where(F.col("__leaf") == node.node_id).where(F.col(tree.features[sd]) < F.lit(float(node.maxes[sd]))).agg(F.max(tree.features[sd]).cast("double")).first()
        return (sd, float(r[0])) if r[0] is not None else None
    return sd, sv


def build_local(x: np.ndarray, features: list[str], least: float, limit: float, tie: str = "less", rng: np.random.Generator | None = None, rule: str = "midpoint") -> Tree:
    """The same tree over an array."""
    tree, todo = Tree(features, tie=tie), [(1, x)] if len(x) else []
    while todo:
        i, part = todo.pop()
        node = tree.nodes[i] = Node(i, len(part), part.min(axis=0), part.max(axis=0))
        if node.depth >= limit or len(part) < least:
            continue
        sd = int((node.maxes - node.mins).argmax())
        cut = _choose(node, rule, {(i, sd): float(np.median(part[:, sd]))}, rng)
        if cut:
            less = part[:, cut[0]] <= cut[1] if tie == "less" else part[:, cut[0]] < cut[1]
            if 0 < less.sum() < len(part):
                node.sd, node.sv = cut
                todo += [(2 * i, part[less]), (2 * i + 1, part[~less])]
    return tree


def _from_sample(df, features, psi, rule, max_depth, base, tie, sample_rows, id_col, seed) -> Tree:
    n = df.count()
    key = F.xxhash64(F.lit(seed or 0), F.col(id_col)) if id_col else F.xxhash64(F.lit(seed or 0), *features)
    share = min(1.0, sample_rows / max(n, 1))
    some = df.where(F.pmod(key, F.lit(1 << 30)) < int(share * (1 << 30))).select(*[F.col(f).cast("double").alias(f) for f in features])
    x = some.toPandas().to_numpy(dtype=float).reshape(-1, len(features))
    limit = max_depth if max_depth is not None else math.log(max(n, 1)) / math.log(base)
    tree = build_local(x, features, 2 * psi.of(n) * len(x) / max(n, 1), limit, tie, np.random.default_rng(seed) if seed is not None else None, rule)
    for i, node in (_stats(route(df, tree), features, F.col("leaf_id")) if tree.nodes else {}).items():
        old = tree.nodes[i]
        old.n, old.mins, old.maxes = node.n, node.mins, node.maxes
    for i in tree.post_order() if tree.nodes else []:
        node = tree.nodes[i]
        if not node.is_leaf:
            a, b = tree.nodes[2 * i], tree.nodes[2 * i + 1]
            node.n, node.mins, node.maxes = a.n + b.n, np.minimum(a.mins, b.mins), np.maximum(a.maxes, b.maxes)
    return tree


def build_forest(df: DataFrame, features: list[str], r: int, psi: MinLeaf = MinLeaf(0.10), sample_rows: int = 200_000, id_col: str | None = None, seed: int = 1) -> list[Tree]:
    """r sampled trees, each cut along a random one of its widest dimensions."""
    return [build_tree(df, features, psi, mode="sample", sample_rows=sample_rows, id_col=id_col, seed=seed + k) for k in range(r)]


def touching_leaves(tree: Tree, mins: list[float], maxes: list[float]) -> list[int]:
    lo, hi = np.array(mins), np.array(maxes)
    return [i for i in tree.leaves if np.all(tree.nodes[i].mins <= hi) and np.all(tree.nodes[i].maxes >= lo)]


def range_query(df: DataFrame, tree: Tree, mins: list[float], maxes: list[float], leaf_col: str | None = None) -> DataFrame:
    """Rows inside a box. With a stored leaf column only the leaves that the box touches are read."""
    rows = df.where(F.col(leaf_col).isin(touching_leaves(tree, mins, maxes))) if leaf_col else df
    return rows.where(geo.within([F.col(f) for f in tree.features], mins, maxes))


def knn(df: DataFrame, tree: Tree, query: list[float], k: int, id_col: str, leaf_col: str | None = None) -> DataFrame:
    """The k rows nearest to a point, ties by id. With a stored leaf column, leaves that cannot hold one are pruned."""
    q = np.array(query)
    d2 = F.lit(0.0)
    for f, v in zip(tree.features, query, strict=True):
        d2 = d2 + (F.col(f) - F.lit(v)) * (F.col(f) - F.lit(v))
    rows = df
    if leaf_col:
        gap = {i: float((np.maximum(0, np.maximum(tree.nodes[i].mins - q, q - tree.nodes[i].maxes)) ** 2).sum()) for i in tree.leaves}
        far = {i: float((np.maximum(np.abs(tree.nodes[i].mins - q), np.abs(tree.nodes[i].maxes - q)) ** 2).sum()) for i in tree.leaves}
        held, reach = 0.0, math.inf
        for i in sorted(far, key=far.get):
            held += tree.nodes[i].n
            if held >= k:
                reach = far[i]
                break
        rows = df.where(F.col(leaf_col).isin([i for i in tree.leaves if gap[i] <= reach]))
    return rows.select(id_col, F.sqrt(d2).alias("dist")).orderBy("dist", id_col).limit(k)
