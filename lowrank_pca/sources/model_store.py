"""Models and matrices as Parquet folders that any session can read."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..matrix.layouts import Mat
from ..models.core import Model


def write_model(spark: SparkSession, model: Model, path: str) -> None:
    """``loadings`` (col_id, mean, w), ``small`` (one row: N, nu, variances), ``trace``; replaces what is there."""
    rows = [(j, float(model.mu[j]), model.W[j].tolist()) for j in range(model.D)]
    spark.createDataFrame(rows, "col_id int, mean double, w array<double>").write.mode("overwrite").parquet(f"{path}/loadings")
    var = None if model.variances is None else model.variances.tolist()
    spark.createDataFrame([(model.N, model.nu, var)], "N long, nu double, variances array<double>").write.mode("overwrite").parquet(f"{path}/small")
    trace = [(int(t["iter"]), float(t["nu"])) for t in model.trace]
    spark.createDataFrame(trace, "iter int, nu double").write.mode("overwrite").parquet(f"{path}/trace")


def read_model(spark: SparkSession, path: str) -> Model:
    rows = spark.read.parquet(f"{path}/loadings").orderBy("col_id").collect()
    small = spark.read.parquet(f"{path}/small").first()
    trace = [{"iter": r["iter"], "nu": r["nu"]} for r in spark.read.parquet(f"{path}/trace").orderBy("iter").collect()]
    var = None if small["variances"] is None else np.array(small["variances"])
    return Model(np.array([r["w"] for r in rows]), small["nu"], np.array([r["mean"] for r in rows]), small["N"], trace, var)


def write_packed(mat: Mat, path: str, buckets: int = 16) -> None:
    """Packed rows in folders by a hash of the row, so that nested row samples read their buckets only."""
    mat.df.withColumn("row_bucket", F.pmod(F.xxhash64("row_id"), F.lit(buckets)).cast("int")).write.mode("overwrite").partitionBy("row_bucket").parquet(path)


def read_packed(spark: SparkSession, path: str, N: int, D: int, layout: str, buckets: list[int] | None = None) -> Mat:
    df = spark.read.parquet(path)
    if buckets is not None:
        df = df.where(F.col("row_bucket").isin(buckets))
    return Mat(df.drop("row_bucket"), N, D, layout)


def write_triples(triples: DataFrame, path: str, kind: str = "csv") -> None:
    getattr(triples.select("row_id", "col_id", "v").write.mode("overwrite"), kind)(path)


def read_triples(spark: SparkSession, path: str, kind: str = "csv") -> DataFrame:
    """The schema is fixed, never inferred."""
    return getattr(spark.read.schema("row_id long, col_id int, v double"), kind)(path)
