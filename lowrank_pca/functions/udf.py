"""Scores as Arrow UDFs, vector functions as native expressions, table functions."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DoubleType, IntegerType, LongType, StructField, StructType

from ..models.core import Model


def pca_project(model: Model):
    """Dense vectors to coordinates in the model's orthonormal basis."""
    A = model.W if np.allclose(model.W.T @ model.W, np.eye(model.d), atol=1e-9) else model.basis()
    shift = model.mu @ A

    @F.pandas_udf(ArrayType(DoubleType()))
    def project(vec: pd.Series) -> pd.Series:
        return pd.Series(list(np.stack(vec.to_list()) @ A - shift)) if len(vec) else pd.Series([], dtype=object)

    return project


def pca_project_sparse(model: Model):
    """Sparse rows (idx, val) to the same coordinates."""
    A = model.basis()
    shift = model.mu @ A

    @F.pandas_udf(ArrayType(DoubleType()))
    def project(idx: pd.Series, val: pd.Series) -> pd.Series:
        return pd.Series([np.asarray(v) @ A[np.asarray(i, int)] - shift for i, v in zip(idx, val)], dtype=object)

    return project


def pca_residual(model: Model):
    """Squared distance of a dense vector to the model's plane."""
    Q, mu = model.basis(), model.mu

    @F.pandas_udf(DoubleType())
    def residual(vec: pd.Series) -> pd.Series:
        y = np.stack(vec.to_list()) - mu
        return pd.Series((y**2).sum(1) - ((y @ Q) ** 2).sum(1))

    return residual


@F.pandas_udf(ArrayType(DoubleType()))
def vec_sum(v: pd.Series) -> list:
    """Element-wise sum of a group's arrays."""
    return np.sum(np.stack(v.to_list()), axis=0).tolist()


def dot(a: Column, b: Column) -> Column:
    """Dot product of two arrays in native expressions."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)


def norm2(a: Column) -> Column:
    return F.sqrt(dot(a, a))


class MatrixRows:
    """Packed row to triples."""

    def eval(self, row_id: int, idx: list, val: list):
        for j, v in zip(idx, val):
            yield row_id, j, v


class PrincipalComponents:
    """Components of dense rows (vec) of few columns. A partition holds their D x D sums, never its rows; a table of
    many partitions is better served by ``baselines.cov_eig_fit``."""

    HOLD = 4096

    def __init__(self):
        self.rows, self.n, self.shift, self.sum, self.gram = [], 0, None, 0.0, 0.0

    def _put(self):
        y = np.array(self.rows, float)
        self.shift = y.mean(0) if self.shift is None else self.shift
        y = y - self.shift
        self.n, self.sum, self.gram, self.rows = self.n + len(y), self.sum + y.sum(0), self.gram + y.T @ y, []

    def eval(self, row, d: int):
        self.rows.append(row["vec"])
        self.d = d
        if len(self.rows) >= self.HOLD:
            self._put()

    def terminate(self):
        if self.rows:
            self._put()
        if not self.n:
            return
        cov = (self.gram - np.outer(self.sum, self.sum) / self.n) / max(self.n - 1, 1)
        lam, V = np.linalg.eigh(cov)
        for k in range(min(self.d, len(lam), self.n)):
            v = V[:, -1 - k]
            yield k, float(max(lam[-1 - k], 0.0)), (v * (-1 if v[np.abs(v).argmax()] < 0 else 1)).tolist()


class ExplainedVariance:
    """A fit's variances to rows: component, variance, its share of the total and the shares so far."""

    def eval(self, variances: list, total: float):
        so_far = 0.0
        for k, v in enumerate(variances or []):
            so_far += v
            yield k, v, v / total if total else 0.0, so_far / total if total else 0.0


def register(spark: SparkSession) -> None:
    """``matrix_rows``, ``principal_components`` and ``explained_variance`` as SQL table functions."""
    triples = StructType([StructField("row_id", LongType()), StructField("col_id", IntegerType()), StructField("v", DoubleType())])
    comps = StructType([StructField("component", IntegerType()), StructField("variance", DoubleType()), StructField("loading", ArrayType(DoubleType()))])
    shares = StructType([StructField("component", IntegerType()), *[StructField(n, DoubleType()) for n in ("variance", "ratio", "cumulative")]])
    spark.udtf.register("explained_variance", F.udtf(ExplainedVariance, returnType=shares))
    spark.udtf.register("matrix_rows", F.udtf(MatrixRows, returnType=triples))
    spark.udtf.register("principal_components", F.udtf(PrincipalComponents, returnType=comps))
