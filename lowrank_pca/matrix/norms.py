"""Norms of Y less its column means, from the non-zeros alone, and their dense counterparts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .ops import column_means


def centered_energy(triples: DataFrame, N: int) -> DataFrame:
    """Squared Frobenius norm: every row starts from the means' energy, non-zeros correct it."""
    m = column_means(triples, N)
    fixed = triples.join(F.broadcast(m), "col_id").agg(F.sum(F.col("v") * F.col("v") - 2 * F.col("v") * F.col("mean")).alias("fix"))
    base = m.agg(F.sum(F.col("mean") * F.col("mean")).alias("base"))
    return fixed.crossJoin(base).select((F.col("fix") + N * F.col("base")).alias("energy"))


def centered_energy_dense(rows: DataFrame, D: int) -> DataFrame:
    """The same for dense rows (vec), every cell centred one by one; the means are one row."""
    means = rows.agg(F.array(*[F.avg(F.get("vec", F.lit(j))) for j in range(D)]).alias("m"))
    gaps = rows.crossJoin(F.broadcast(means)).select(F.aggregate(F.zip_with("vec", "m", lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x).alias("e"))
    return gaps.agg(F.sum("e").alias("energy"))


def centered_norm(triples: DataFrame, N: int, kind: str) -> DataFrame:
    """``l1`` (sum of absolute values), ``induced1`` (largest column sum), ``induced_inf`` (largest row sum over all
    rows), ``max`` (largest absolute value): a base for empty cells, corrected where there are values."""
    m = column_means(triples, N)
    cells = triples.join(m, "col_id").withColumn("fix", F.abs(F.col("v") - F.col("mean")) - F.abs("mean"))
    base = m.agg(F.sum(F.abs("mean")).alias("row_base"))
    if kind == "l1":
        return cells.agg(F.sum("fix").alias("f")).crossJoin(base).select((F.col("f") + N * F.col("row_base")).alias("norm"))
    if kind == "induced1":
        return cells.groupBy("col_id").agg((F.sum("fix") + N * F.max(F.abs("mean"))).alias("c")).agg(F.max("c").alias("norm"))
    if kind == "induced_inf":
        rows = cells.groupBy("row_id").agg(F.sum("fix").alias("f")).agg(F.max("f").alias("f"), F.count("*").alias("n"))
        best = F.when(F.col("n") < N, F.greatest("f", F.lit(0.0))).otherwise(F.col("f"))
        return rows.crossJoin(base).select((F.coalesce(best, F.lit(0.0)) + F.col("row_base")).alias("norm"))
    if kind == "max":
        full = cells.groupBy("col_id").agg(F.max(F.abs(F.col("v") - F.col("mean"))).alias("a"), F.count("*").alias("n"), F.max(F.abs("mean")).alias("b"))
        return full.agg(F.max(F.when(F.col("n") < N, F.greatest("a", "b")).otherwise(F.col("a"))).alias("norm"))
    raise ValueError(kind)
