"""Merging of box lists from the leaves to the root, and the treatment of small clusters there."""

from __future__ import annotations

import math
from dataclasses import dataclass, field, replace

import numpy as np

from .boxes import Boxes, Criteria
from .kdtree import Tree


#: One set of defaults for the estimator, the ML stage and the streams: the limit of the fourth criterion and how the leaves adapt it.
TH_EVO, THEVO_RULE = 0.05, "off"


@dataclass
class Trace:
    """Every merge with its reason; counts of tests."""

    rows: list[tuple] = field(default_factory=list)  # node, step, merged boxes, by c3, by c4, list length after
    pair_tests: int = 0
    th: float = 0.0


def mergeable(b: Boxes, i: int, tau: float, length: float, th: float, node_sse: float, c: Criteria) -> tuple[np.ndarray, np.ndarray]:
    """For box i against all: the merge test, and whether the third criterion alone decides it."""
    dg = np.linalg.norm(b.g - b.g[i], axis=1)
    if length == 0:  # all points coincide
        all_ = np.ones(len(b), bool)
        all_[i] = False
        return all_, all_
    mid = (b.mins + b.maxes) / 2
    dc, mh = np.linalg.norm(mid - mid[i], axis=1), b.min_dist(i)
    n = b.n + b.n[i]
    joint = b.sse + b.sse[i] + b.n * b.n[i] / n * dg * dg
    if c.evo == "node_share":
        evo = joint / node_sse if node_sse > 0 else np.zeros(len(b))
    elif c.evo == "raw":
        evo = joint
    elif c.evo == "rms_over_length":
        evo = np.sqrt(joint / n) / length
    else:
        evo = np.where(joint > 0, (joint - b.sse - b.sse[i]) / np.where(joint > 0, joint, 1), 0.0)
    near = mh / length
    t1 = dg / length < tau / c.eps1 if "c1" in c.use else np.ones(len(b), bool)
    t2 = dg < dc if "c2" in c.use else np.ones(len(b), bool)
    t3 = (mh == 0) & (dg < c.lam * dc) if "c3" in c.use else np.zeros(len(b), bool)
    t4 = (evo <= th) & ((near < tau / c.eps4) if c.c4_strict else (near <= tau / c.eps4)) if "c4" in c.use else np.zeros(len(b), bool)
    test = t1 & t2 & (t3 | t4)
    test[i] = False
    return test, t3


def _greedy(b: Boxes, partners, note=None) -> Boxes:
    """Replace the box under the cursor and its partners by one box at the end and start again; else go on."""
    at = 0
    while at < len(b) - 1:
        hit = partners(b, at)
        group = np.flatnonzero(hit)
        if len(group):
            if note:
                note(at, group, b)
            chosen = np.zeros(len(b), bool)
            chosen[group] = chosen[at] = True
            b = b.take(np.flatnonzero(~chosen)) + b.take([at, *group]).merged()
            at = 0
        else:
            at += 1
    return b


def local_merge(b: Boxes, tau: float, length: float, th: float, node_sse: float, c: Criteria = Criteria(), trace: Trace | None = None, node: int = 0) -> Boxes:
    def partners(list_: Boxes, i: int) -> np.ndarray:
        if trace is not None:
            trace.pair_tests += len(list_) - 1
        test, partners.third = mergeable(list_, i, tau, length, th, node_sse, c)
        return test

    def note(i: int, group: np.ndarray, list_: Boxes) -> None:
        if trace is not None:
            by3 = int(partners.third[group].sum())
            trace.rows.append((node, len(trace.rows), len(group) + 1, by3, len(group) - by3, len(list_) - len(group)))

    return _greedy(b, partners, note)


def global_merge(less: Boxes, greater: Boxes, th: float, c: Criteria = Criteria(), trace: Trace | None = None, node: int = 0) -> Boxes:
    """Each child's list by itself, in the space of the parent, then both together."""
    both = less + greater
    length, sse = both.length(), float(both.merged().sse[0])
    ratio = lambda b: b.apd() / length if length else 0.0
    parts = [local_merge(b, ratio(b), length, th, sse, c, trace, node) if len(b) > 1 else b for b in (less, greater)]
    whole = parts[0] + parts[1]
    return local_merge(whole, ratio(whole), length, th, sse, c, trace, node)


def adapt_th_evo(th: float, k_max: float, sum_k: float, rule: str = "text") -> float:
    """text: unchanged if the leaves found k_max clusters at least, else lowered by the lack; equation, ratio, off."""
    if rule == "off" or sum_k <= 0:
        return th
    dk = 1 - k_max / sum_k
    if rule == "equation":
        return th if dk >= 1 else th + dk
    if rule == "ratio":
        return th if sum_k / k_max >= 1 else th + (sum_k / k_max - 1)
    return th if dk >= 0 else th + dk


def merge_tree(lists: dict[int, Boxes], tree: Tree, th: float, c: Criteria = Criteria(), trace: Trace | None = None) -> Boxes:
    """Leaves to root; needs the summaries only, so its cost does not depend on the number of points."""
    now = dict(lists)
    for level in tree.levels():
        for i in level:
            now[i] = global_merge(now.pop(2 * i), now.pop(2 * i + 1), th, c, trace, i)
    return now[1]


def merge_tree_distributed(boxes, tree: Tree, d: int, th: float, c: Criteria = Criteria()):
    """The same over a table of boxes (leaf_id, cluster, n, g, mins, maxes, sse): one grouped map per level,
    for lists too long for the driver. Lineage is cut by a written table each level."""
    from pyspark.sql import functions as F

    from ..sources.points import cut

    schema = "node long, pos int, n double, g array<double>, mins array<double>, maxes array<double>, sse double, members array<struct<leaf:long,cluster:int>>"
    now = boxes.select(F.col("leaf_id").alias("node"), F.col("cluster").alias("pos"), F.col("n").cast("double").alias("n"), "g", "mins", "maxes", "sse", F.array(F.struct(F.col("leaf_id").alias("leaf"), F.col("cluster").alias("cluster"))).alias("members"))

    def one(key, pdf):
        import pandas as pd

        parts = []
        for child in (2 * key[0], 2 * key[0] + 1):
            rows = pdf[pdf.node == child].sort_values("pos")
            parts.append(Boxes(rows.n.to_numpy(), *(np.stack(rows[f].to_numpy()) for f in ("g", "mins", "maxes")), rows.sse.to_numpy(), [tuple((m["leaf"], m["cluster"]) for m in ms) for ms in rows.members]))
        b = global_merge(parts[0], parts[1], th, c)
        return pd.DataFrame({"node": key[0], "pos": range(len(b)), "n": b.n, "g": list(b.g), "mins": list(b.mins), "maxes": list(b.maxes), "sse": b.sse, "members": [[{"leaf": x, "cluster": y} for x, y in ms] for ms in b.members]})

    for level in tree.levels():
        children = [x for i in level for x in (2 * i, 2 * i + 1)]
        here = now.where(F.col("node").isin(children))
        up = here.groupBy(F.shiftright("node", 1).alias("parent")).applyInPandas(one, schema)
        now = cut(now.where(~F.col("node").isin(children)).unionByName(up), "boxes")
    return now


# ---------------------------------------------------------------- small clusters


@dataclass(frozen=True)
class SmallRules:
    eps1: float = 8.0
    eps2: float = 4.0
    part1: str = "greedy"  # components


def small(b: Boxes, n: float) -> np.ndarray:
    return b.n < math.sqrt(n)


def regularize(b: Boxes, n: float, rules: SmallRules = SmallRules()) -> Boxes:
    """Small boxes that are close become one; those still small join a close large box, or stay."""
    if len(b) < 2:
        return b
    length = b.length()
    tau = b.apd() / length if length else 0.0
    few = small(b, n)
    close = lambda list_, i: (list_.min_dist(i) / length < tau / rules.eps1) if length else np.ones(len(list_), bool)
    if few.sum() > 1:
        mine, others = b.take(np.flatnonzero(few)), b.take(np.flatnonzero(~few))

        def partners(list_: Boxes, i: int) -> np.ndarray:
            hit = close(list_, i)
            hit[i] = False
            return hit

        b = others + (_components(mine, close) if rules.part1 == "components" else _greedy(mine, partners))
    few = small(b, n)
    large = np.flatnonzero(~few)
    if few.any() and len(large):
        length = b.length()
        tau = b.apd() / length if length else 0.0
        goes: dict[int, list[int]] = {}
        for i in np.flatnonzero(few):
            gap = b.min_dist(i)[large]
            dg = np.linalg.norm(b.g[large] - b.g[i], axis=1)
            best = min(range(len(large)), key=lambda k: (gap[k], dg[k], k))
            if length == 0 or gap[best] / length < tau / rules.eps2:
                goes.setdefault(int(large[best]), []).append(int(i))
        taken = {i for v in goes.values() for i in v}
        out = None
        for i in range(len(b)):
            if i in taken:
                continue
            one = b.take([i, *goes[i]]).merged() if i in goes else b.take([i])
            out = one if out is None else out + one
        b = out
    return b


def _components(b: Boxes, close) -> Boxes:
    root = list(range(len(b)))

    def find(i: int) -> int:
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(b)):
        for j in np.flatnonzero(close(b, i)):
            a, z = find(i), find(int(j))
            root[max(a, z)] = min(a, z)
    groups: dict[int, list[int]] = {}
    for i in range(len(b)):
        groups.setdefault(find(i), []).append(i)
    out = None
    for at in groups.values():
        one = b.take(at).merged() if len(at) > 1 else b.take(at)
        out = one if out is None else out + one
    return out


def only(c: Criteria, *names: str) -> Criteria:
    """The criteria without the others, for ablations."""
    return replace(c, use=frozenset(names))
