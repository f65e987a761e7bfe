"""Lean EM as an estimator with fit, transform, save and load."""

from __future__ import annotations

from pyspark import keyword_only
from pyspark.ml import Estimator, Model
from pyspark.ml.param.shared import HasInputCol, HasOutputCol, Param, Params, TypeConverters
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..matrix.layouts import Mat
from . import em
from .core import Model as Fit


class LeanEMModel(Model, HasInputCol, HasOutputCol):
    def __init__(self, fit: Fit, inputCol: str = "features", outputCol: str = "z"):
        super().__init__()
        self.fit_ = fit
        self._setDefault(inputCol="features", outputCol="z")
        self._set(inputCol=inputCol, outputCol=outputCol)

    def _transform(self, dataset: DataFrame) -> DataFrame:
        from ..functions.udf import pca_project

        return dataset.withColumn(self.getOutputCol(), pca_project(self.fit_)(F.col(self.getInputCol()).cast("array<double>")))

    def save(self, path: str) -> None:
        from pyspark.sql import SparkSession

        from ..sources.model_store import write_model

        write_model(SparkSession.active(), self.fit_, path)

    @classmethod
    def load(cls, path: str, inputCol: str = "features", outputCol: str = "z") -> LeanEMModel:
        from pyspark.sql import SparkSession

        from ..sources.model_store import read_model

        return cls(read_model(SparkSession.active(), path), inputCol, outputCol)


class LeanEMEstimator(Estimator, HasInputCol, HasOutputCol):
    k = Param(Params._dummy(), "k", "components", TypeConverters.toInt)
    maxIter = Param(Params._dummy(), "maxIter", "iterations", TypeConverters.toInt)
    seed = Param(Params._dummy(), "seed", "random seed", TypeConverters.toInt)

    @keyword_only
    def __init__(self, *, k: int = 10, maxIter: int = 10, seed: int = 0, inputCol: str = "features", outputCol: str = "z"):
        super().__init__()
        self._setDefault(k=10, maxIter=10, seed=0, inputCol="features", outputCol="z")
        self._set(**self._input_kwargs)

    def _fit(self, dataset: DataFrame) -> LeanEMModel:
        vec = F.col(self.getInputCol()).cast("array<double>")
        rows = dataset.select(F.monotonically_increasing_id().alias("row_id"), vec.alias("vec"))
        first = rows.select(F.size("vec")).first()
        if first is None:
            raise ValueError("no rows to fit")
        D = first[0]
        mat = Mat(rows, rows.count(), D, "dense").pinned()
        fit = em.finalize(em.lean_em_fit(mat, self.getOrDefault("k"), max_iter=self.getOrDefault("maxIter"), seed=self.getOrDefault("seed")), mat)
        mat.df.unpersist()
        return LeanEMModel(fit, self.getInputCol(), self.getOutputCol())
