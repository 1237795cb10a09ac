"""The tree-merge estimator end to end, with the two baselines behind the same call."""

from __future__ import annotations

import json
import time
from dataclasses import dataclass, field, replace

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import kdtree as kt
from ..operators import kmeans as km
from ..operators import leafinit as li
from ..operators import merge as mg
from ..operators import splitting as sp
from ..operators.boxes import Boxes, Criteria
from ..sources.points import cut


@dataclass
class Model:
    """Tree, leaf centroids, root boxes and the map from leaf clusters to final clusters."""

    tree: kt.Tree
    centers: dict[int, tuple[list[int], np.ndarray]]
    boxes: Boxes
    trace: mg.Trace
    counters: sp.Counters
    seconds: dict[str, float] = field(default_factory=dict)

    @property
    def k(self) -> int:
        return len(self.boxes)

    @property
    def merge_map(self) -> dict[tuple[int, int], int]:
        return {m: j for j, ms in enumerate(self.boxes.members) for m in ms}

    def transform(self, df: DataFrame, out: str = "cluster") -> DataFrame:
        """Adds the cluster: leaf, nearest centroid there, final number; a map without a shuffle."""
        final = self.merge_map
        named = {leaf: ([final[leaf, c] for c in ids], g) for leaf, (ids, g) in ((i, (_present(v, final, i))) for i, v in self.centers.items()) if len(ids)}
        return km.assign_grouped(kt.route(df, self.tree, "__leaf"), self.tree.features, named, "__leaf", out).drop("__leaf")

    def box_table(self, spark: SparkSession) -> DataFrame:
        b = self.boxes
        rows = [(j, int(b.n[j]), b.g[j].tolist(), b.mins[j].tolist(), b.maxes[j].tolist(), float(b.sse[j])) for j in range(len(b))]
        return spark.createDataFrame(rows, "cluster int, n long, g array<double>, mins array<double>, maxes array<double>, sse double")

    def map_table(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(a, b, c) for (a, b), c in sorted(self.merge_map.items())], "leaf_id long, leaf_cluster int, cluster int")

    def trace_table(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([tuple(map(int, r)) for r in self.trace.rows], "node long, step int, boxes int, by_c3 int, by_c4 int, left int")

    def save(self, spark: SparkSession, path: str) -> None:
        self.tree.table(spark).write.mode("overwrite").parquet(f"{path}/node")
        self.box_table(spark).write.mode("overwrite").parquet(f"{path}/box")
        self.map_table(spark).write.mode("overwrite").parquet(f"{path}/map")
        rows = [(i, int(c), g.tolist()) for i, (ids, gs) in self.centers.items() for c, g in zip(ids, gs, strict=True)]
        spark.createDataFrame(rows, li.CENTROID).write.mode("overwrite").parquet(f"{path}/centroid")
        spark.createDataFrame([(json.dumps({"features": self.tree.features, "tie": self.tree.tie}),)], "about string").write.mode("overwrite").json(f"{path}/about")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> Model:
        about = json.loads(spark.read.schema("about string").json(f"{path}/about").first()["about"])
        tree = kt.Tree.from_table(spark.read.parquet(f"{path}/node").collect(), about["features"], about["tie"])
        centers: dict[int, tuple[list[int], np.ndarray]] = {}
        for r in sorted(spark.read.parquet(f"{path}/centroid").collect(), key=lambda r: (r["leaf_id"], r["cluster"])):
            ids, g = centers.get(r["leaf_id"], ([], np.zeros((0, len(r["g"])))))
            centers[r["leaf_id"]] = ([*ids, r["cluster"]], np.concatenate([g, [r["g"]]]))
        members: dict[int, list] = {}
        for r in spark.read.parquet(f"{path}/map").collect():
            members.setdefault(r["cluster"], []).append((r["leaf_id"], r["leaf_cluster"]))
        rows = sorted(spark.read.parquet(f"{path}/box").collect(), key=lambda r: r["cluster"])
        return cls(tree, centers, Boxes.of(rows, lambda r: tuple(members[r["cluster"]])), mg.Trace(), sp.Counters())


def _present(v: tuple[list[int], np.ndarray], final: dict, leaf: int) -> tuple[list[int], np.ndarray]:
    """Leaf centroids that own rows; one that lost all of them to others has no box."""
    at = [j for j, c in enumerate(v[0]) if (leaf, c) in final]
    return [v[0][j] for j in at], v[1][at]


@dataclass
class Leaves:
    """What the passes over the detail data leave behind: all that a merge under any criteria needs."""

    tree: kt.Tree
    centers: dict[int, tuple[list[int], np.ndarray]]
    lists: dict[int, Boxes]
    counters: sp.Counters
    seconds: dict[str, float]


@dataclass
class TreeMergeEstimator:
    """k_max: most clusters to look for. psi: least leaf. th_evo: limit of the fourth criterion."""

    k_max: float
    psi: kt.MinLeaf = kt.MinLeaf(0.10)
    th_evo: float = mg.TH_EVO
    thevo_rule: str = mg.THEVO_RULE
    criteria: Criteria = Criteria()
    small_rules: mg.SmallRules | None = mg.SmallRules()
    cap_rule: str = "eq3"
    split_rule: str = "midpoint"
    tree_mode: str = "exact"
    leaf_mode: str = "auto"
    max_leaf_rows: int = 200_000
    sample_rows: int = 200_000
    merge_single_leaf: bool = False
    id_col: str = "point_id"
    seed: int = 0
    leaf_options: dict = field(default_factory=dict)

    def fit(self, df: DataFrame, features: list[str], tree: kt.Tree | None = None) -> Model:
        """The model over df; over a tree that is given, else over one of its own."""
        return self.merged(self.leaves(df, features, tree))

    def leaves(self, df: DataFrame, features: list[str], tree: kt.Tree | None = None) -> Leaves:
        """Tree, leaf centroids and their boxes; criteria and limits of the merge play no part in them."""
        count, clock, at = sp.Counters(), {}, time.perf_counter()

        def lap(name: str) -> None:
            nonlocal at
            clock[name], at = time.perf_counter() - at, time.perf_counter()

        # Written once: the tree's levels and the leaves read columns, not the expressions that made them.
        points = cut(df.select(self.id_col, *[F.col(f).cast("double").alias(f) for f in features]), "points")
        lap("points")
        if tree is None:
            tree = kt.build_tree(points, features, self.psi, self.split_rule, mode=self.tree_mode, sample_rows=self.sample_rows, id_col=self.id_col)
            count.passes += max((n.depth for n in tree.nodes.values()), default=1) if self.tree_mode == "exact" else 2
        if not tree.nodes:
            raise ValueError("no rows")
        lap("tree")
        rows = kt.route(points, tree)
        centers = li.init_leaves(rows, tree, self.k_max, self.leaf_mode, self.max_leaf_rows, self.cap_rule, self.id_col, self.seed, count, **self.leaf_options)
        found = li.leaf_boxes(rows, tree, centers).collect()  # leaves x leaf clusters rows
        count.passes += 1
        lap("leaves")
        lists: dict[int, Boxes] = {}
        for i in tree.leaves:
            mine = sorted((r for r in found if r["leaf_id"] == i), key=lambda r: r["cluster"])
            lists[i] = Boxes.of(mine, lambda r: ((r["leaf_id"], r["cluster"]),))
        return Leaves(tree, centers, lists, count, clock)

    def merged(self, found: Leaves) -> Model:
        """The model from the leaves, which stay as they are."""
        tree, lists, count, at = found.tree, found.lists, replace(found.counters), time.perf_counter()
        trace = mg.Trace()
        trace.th = mg.adapt_th_evo(self.th_evo, self.k_max, sum(map(len, lists.values())), self.thevo_rule)
        root = mg.merge_tree(lists, tree, trace.th, self.criteria, trace)
        if tree.nodes[1].is_leaf and self.merge_single_leaf and len(root) > 1:
            length = root.length()
            root = mg.local_merge(root, root.apd() / length if length else 0.0, length, trace.th, float(root.merged().sse[0]), self.criteria, trace, 1)
        if self.small_rules:
            root = mg.regularize(root, tree.nodes[1].n, self.small_rules)
        count.merges, count.pair_tests = len(trace.rows), trace.pair_tests
        return Model(tree, found.centers, root, trace, count, found.seconds | {"merge": time.perf_counter() - at})


def estimate(df: DataFrame, features: list[str], algo: str, k_max: float, id_col: str = "point_id", safety: float | None = None, **options) -> tuple[int, DataFrame, sp.Counters]:
    """k, the labelled rows and the counters of one method: tme, g or x. G has no bound; a ``safety`` stop that is asked for and reached is noted in the counters."""
    if algo == "tme":
        model = TreeMergeEstimator(k_max, id_col=id_col, **options).fit(df, features)
        return model.k, model.transform(df), model.counters
    count, points = sp.Counters(), cut(df, "points")
    state = sp.g_means(points, features, id_col, k_max=safety, count=count, **options) if algo == "g" else sp.x_means(points, features, k_max, count=count, **options)
    centers = state.centers()
    return len(centers[0][0]), km.assign_grouped(points, features, centers), count


def consensus_k(df: DataFrame, features: list[str], k_max: float, trees: int = 3, id_col: str = "point_id", sample_rows: int = 200_000, seed: int = 1, **options) -> tuple[int, list[int]]:
    """The median of the estimates over the trees of a forest, and the estimates."""
    points = cut(df, "points")
    forest = kt.build_forest(points, features, trees, options.get("psi", kt.MinLeaf(0.10)), sample_rows, id_col, seed)
    each = [TreeMergeEstimator(k_max, id_col=id_col, **options).fit(points, features, t).k for t in forest]
    return int(sorted(each)[len(each) // 2]), each
