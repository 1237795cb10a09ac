"""Planted mixtures as a data source: spark.read.format("planted").option("mixture", ...).option("rows", ...)."""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from .generator import Mixture, mixture


class _Range(InputPartition):
    def __init__(self, start: int, stop: int) -> None:
        self.start, self.stop = start, stop


def draw(m: Mixture, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Labels and points of integer keys, by the same arithmetic as the plan."""
    def u(j: int) -> np.ndarray:
        return np.array([int(hashlib.md5(f"u{j}:{k}".encode()).hexdigest()[:8], 16) for k in keys.tolist()], float)

    label = np.searchsorted(np.array(m.ends[:-1]), u(0) / 2**32, "right")
    z = []
    for p in range((m.d + 1) // 2):
        r, t = np.sqrt(-2 * np.log((u(2 * p + 1) + 1) / 2**32)), 2 * math.pi * u(2 * p + 2) / 2**32
        z += [r * np.cos(t), r * np.sin(t)]
    z = np.stack(z[: m.d], axis=1)
    means, factors = np.array(m.means), np.array(m.factors)
    return label, np.round(means[label] + np.einsum("nij,nj->ni", factors[label], z), 6)


class PlantedReader(DataSourceReader):
    def __init__(self, m: Mixture, n: int, parts: int) -> None:
        self.m, self.n, self.parts = m, n, parts

    def partitions(self) -> list[InputPartition]:
        cuts = np.linspace(0, self.n, self.parts + 1).astype(int).tolist()
        return [_Range(a, b) for a, b in zip(cuts[:-1], cuts[1:], strict=True) if b > a] or [_Range(0, 0)]

    def read(self, partition: _Range) -> Iterator[pa.RecordBatch]:
        for at in range(partition.start, partition.stop, 10_000):
            keys = np.arange(at, min(at + 10_000, partition.stop))
            label, x = draw(self.m, keys)
            yield pa.RecordBatch.from_arrays([pa.array(keys), pa.array(label, pa.int32()), *[pa.array(x[:, i]) for i in range(self.m.d)]], names=["point_id", "label", *self.m.features])


class Planted(DataSource):
    @classmethod
    def name(cls) -> str:
        return "planted"

    def schema(self) -> str:
        return "point_id bigint, label int, " + ", ".join(f"{f} double" for f in mixture(self.options["mixture"]).features)

    def reader(self, schema) -> PlantedReader:
        return PlantedReader(mixture(self.options["mixture"]), int(self.options.get("rows", 10_000)), int(self.options.get("parts", 4)))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(Planted)
