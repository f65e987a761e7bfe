"""Scores, reconstructions and residuals of rows; the estimator for ML pipelines."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..kernels.passes import row_pass
from ..matrix.layouts import Mat
from .core import Model


def transform(mat: Mat, model: Model, kind: str = "projection", center: bool = True) -> DataFrame:
    """(row_id, z): coordinates in an orthonormal basis ("projection") or posterior means ("latent")."""
    A = model.basis() if kind == "projection" and not _orthonormal(model.W) else model.W if kind == "projection" else model.projector()[0]
    shared = mat.df.sparkSession.sparkContext.broadcast((A, model.mu @ A if center else np.zeros(A.shape[1])))
    return row_pass(mat, lambda b: {"z": b.times(shared.value[0]) - shared.value[1]}, "row_id long, z array<double>")


def _orthonormal(W: np.ndarray) -> bool:
    return bool(np.allclose(W.T @ W, np.eye(W.shape[1]), atol=1e-9))


def parts(model: Model, basis: str, add_mean: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(A, W, mu): z = (y - mu) A, reconstruction z W' + mu."""
    mu = model.mu if add_mean else np.zeros(model.D)
    if basis == "latent":
        return model.projector()[0], model.W, mu
    return model.W @ np.linalg.pinv(model.W.T @ model.W), model.W, mu


def reconstruct(mat: Mat, model: Model, basis: str = "pinv") -> DataFrame:
    """(row_id, y): the rows as the model sees them."""
    A, W, mu = parts(model, basis, True)
    shared = mat.df.sparkSession.sparkContext.broadcast((A, W, mu, mu @ A))

    def step(b):
        A_, W_, mu_, image = shared.value
        return {"y": (b.times(A_) - image) @ W_.T + mu_}

    return row_pass(mat, step, "row_id long, y array<double>", dense=True)


def residuals(mat: Mat, model: Model) -> DataFrame:
    """(row_id, residual): squared distance of each row to the model's plane, less its part within the plane: no row is
    made dense. Rows that are not there (see ``Mat.with_rows``) have none."""
    Q, mu = model.basis(), model.mu
    shared = mat.df.sparkSession.sparkContext.broadcast((Q, mu, mu @ Q, float(mu @ mu)))

    def step(b):
        Q_, mu_, image, own = shared.value
        whole = ((b.full - mu_) ** 2).sum(1) if b.full is not None else b.squares() - 2 * b.times(mu_[:, None])[:, 0] + own
        return {"residual": np.maximum(whole - ((b.times(Q_) - image) ** 2).sum(1), 0)}

    return row_pass(mat, step, "row_id long, residual double")


def explained(spark, model: Model) -> DataFrame:
    """(component, variance, ratio, cumulative) of a finished model."""
    total = float(model.variances.sum() + model.nu * max(model.D - model.d, 0))
    rows = [(k, float(v), float(v / total) if total else 0.0) for k, v in enumerate(model.variances)]
    from pyspark.sql import Window

    df = spark.createDataFrame(rows, "component int, variance double, ratio double")
    return df.withColumn("cumulative", F.sum("ratio").over(Window.orderBy("component").rowsBetween(Window.unboundedPreceding, 0)))
