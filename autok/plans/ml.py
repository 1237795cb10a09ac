"""The estimator as a stage of an ML pipeline."""

from __future__ import annotations

from pyspark import keyword_only
from pyspark.ml import Estimator, Model
from pyspark.ml.param import Param, Params, TypeConverters
from pyspark.sql import DataFrame

from ..operators import merge as mg
from ..operators.kdtree import MinLeaf
from . import estimate as est


class _Shared(Params):
    kMax = Param(Params._dummy(), "kMax", "most clusters", TypeConverters.toFloat)
    psi = Param(Params._dummy(), "psi", "least share of rows in a leaf", TypeConverters.toFloat)
    thEvo = Param(Params._dummy(), "thEvo", "limit of the fourth criterion", TypeConverters.toFloat)
    thEvoRule = Param(Params._dummy(), "thEvoRule", "how the leaves adapt that limit", TypeConverters.toString)
    inputCols = Param(Params._dummy(), "inputCols", "feature columns", TypeConverters.toListString)
    idCol = Param(Params._dummy(), "idCol", "id column", TypeConverters.toString)
    predictionCol = Param(Params._dummy(), "predictionCol", "cluster column", TypeConverters.toString)


class TreeMerge(Estimator, _Shared):
    @keyword_only
    def __init__(self, *, kMax: float = 50.0, psi: float = 0.10, thEvo: float = mg.TH_EVO, thEvoRule: str = mg.THEVO_RULE, inputCols: list[str] | None = None, idCol: str = "point_id", predictionCol: str = "cluster") -> None:
        super().__init__()
        self._set(**{k: v for k, v in self._input_kwargs.items() if v is not None})
        self._setDefault(kMax=50.0, psi=0.10, thEvo=mg.TH_EVO, thEvoRule=mg.THEVO_RULE, idCol="point_id", predictionCol="cluster")

    def _fit(self, dataset: DataFrame) -> TreeMergeModel:
        get = self.getOrDefault
        e = est.TreeMergeEstimator(get("kMax"), MinLeaf.fraction(get("psi")), get("thEvo"), get("thEvoRule"), id_col=get("idCol"))
        return TreeMergeModel(e.fit(dataset, get("inputCols")), get("predictionCol"))


class TreeMergeModel(Model, _Shared):
    def __init__(self, model: est.Model, prediction: str = "cluster") -> None:
        super().__init__()
        self.model = model
        self._set(predictionCol=prediction, inputCols=model.tree.features)

    @property
    def k(self) -> int:
        return self.model.k

    def _transform(self, dataset: DataFrame) -> DataFrame:
        return self.model.transform(dataset, self.getOrDefault("predictionCol"))

    def save(self, path: str) -> None:
        from pyspark.sql import SparkSession

        self.model.save(SparkSession.getActiveSession(), path)

    @classmethod
    def load(cls, path: str) -> TreeMergeModel:
        from pyspark.sql import SparkSession

        return cls(est.Model.load(SparkSession.getActiveSession(), path))
