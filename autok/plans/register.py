"""SQL face: functions on boxes and a table function that splits one group of points."""

from __future__ import annotations

import numpy as np
from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from ..operators import splitting as sp

#: SQL functions over array<double>, as expressions that the optimizer sees through.
SQL_FUNCTIONS = {
    "vec_distance": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", "sqrt(aggregate(zip_with(a, b, (x, y) -> (x - y) * (x - y)), 0D, (s, v) -> s + v))"),
    "box_min_dist": ("amin ARRAY<DOUBLE>, amax ARRAY<DOUBLE>, bmin ARRAY<DOUBLE>, bmax ARRAY<DOUBLE>", "DOUBLE", "sqrt(aggregate(zip_with(zip_with(amin, bmax, (x, y) -> x - y), zip_with(bmin, amax, (x, y) -> x - y), (p, q) -> pow(greatest(0D, p, q), 2)), 0D, (s, v) -> s + v))"),
    "box_diagonal": ("mins ARRAY<DOUBLE>, maxes ARRAY<DOUBLE>", "DOUBLE", "sqrt(aggregate(zip_with(mins, maxes, (x, y) -> (x - y) * (x - y)), 0D, (s, v) -> s + v))"),
    "union_error": ("n1 DOUBLE, g1 ARRAY<DOUBLE>, s1 DOUBLE, n2 DOUBLE, g2 ARRAY<DOUBLE>, s2 DOUBLE", "DOUBLE", "s1 + s2 + n1 * n2 / (n1 + n2) * aggregate(zip_with(g1, g2, (x, y) -> (x - y) * (x - y)), 0D, (s, v) -> s + v)"),
}


@udtf(returnType="cluster int, n long, g array<double>, mins array<double>, maxes array<double>, sse double")
class GroupBoxes:
    """Boxes of one partition of points by capped G-search: the table has columns features and cap and is partitioned by the group."""

    def __init__(self) -> None:
        self.rows: list[list[float]] = []
        self.cap: float | None = None

    def eval(self, row):
        self.rows.append(list(row["features"]))
        self.cap = row["cap"]

    def terminate(self):
        if not self.rows:  # a task without a partition
            return
        x = np.array(self.rows, float)
        x = x[np.lexsort(x.T[::-1])]
        c, label = sp.g_search(x, self.cap)
        for j in range(len(c)):
            p = x[label == j]
            yield j, len(p), p.mean(axis=0).tolist(), p.min(axis=0).tolist(), p.max(axis=0).tolist(), float(((p - p.mean(axis=0)) ** 2).sum())


def register(spark: SparkSession) -> None:
    for name, (args, kind, body) in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {kind} RETURN {body}")
    spark.udtf.register("group_boxes", GroupBoxes)
