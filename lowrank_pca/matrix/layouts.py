"""How a matrix lies in a DataFrame.

* ``sparse``: row_id long, idx array<int> (ascending), val array<double>; ``binary``: no val, every value is 1
* ``dense``: row_id long, vec array<double>
* triples: row_id long, col_id int, v double: the relational form, for SQL and for tests

Rows without non-zeros need not be there; N counts them all the same.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Mat:
    df: DataFrame
    N: int
    D: int
    layout: str = "sparse"

    def pinned(self) -> Mat:
        """Kept in memory and on disk; at sizes beyond the cluster's memory, scan Parquet again instead."""
        return replace(self, df=self.df.persist(StorageLevel.MEMORY_AND_DISK))

    def with_rows(self, ids: DataFrame) -> Mat:
        """Names every row: the row_ids of ``ids`` that have no non-zeros come in as empty rows."""
        own = ids.select("row_id").join(self.df, "row_id", "left")
        empty = {"idx": F.array().cast("array<int>"), "val": F.array().cast("array<double>")}
        return replace(self, df=own.select("row_id", *[F.coalesce(c, empty[c]).alias(c) for c in self.df.columns if c != "row_id"]))

    def columns_below(self, k: int) -> Mat:
        """The first ``k`` columns; rows that lose all their non-zeros stay in N."""
        if self.layout == "dense":
            return replace(self, df=self.df.select("row_id", F.slice("vec", 1, k).alias("vec")), D=k)
        keep = F.size(F.filter("idx", lambda j: j < k))  # idx ascends
        cut = [F.slice(c, F.lit(1), keep).alias(c) for c in self.df.columns if c != "row_id"]
        return replace(self, df=self.df.select("row_id", *cut), D=k)

    def sampled(self, fraction: float, seed: int = 0) -> Mat:
        """Rows whose hash is below ``fraction``: the same rows in every run, nested for growing fractions."""
        own = self.df.where(hash_below("row_id", fraction, seed))
        return replace(self, df=own, N=max(1, own.count()))


def hash_below(row_id: str, fraction: float, seed: int = 0):
    """A portable hash (whole-number arithmetic that any SQL has) of the id, below ``fraction`` of its range."""
    h = F.pmod(F.pmod(F.col(row_id), F.lit(1_000_003)) * F.lit(48_271) + F.lit(seed * 7_919 + 11), F.lit(1_000_003))
    return F.pmod(h * F.lit(69_621) + F.lit(7), F.lit(1_000_003)) < F.lit(int(fraction * 1_000_003))


def pack(triples: DataFrame, N: int, D: int, *, binary: bool = False) -> Mat:
    """Triples to packed rows: one shuffle by row, arrays sorted by column."""
    cells = F.array_sort(F.collect_list(F.struct("col_id") if binary else F.struct("col_id", "v")))
    rows = triples.groupBy("row_id").agg(cells.alias("c"))
    cols = ["row_id", F.col("c.col_id").cast("array<int>").alias("idx")]
    if not binary:
        cols.append(F.col("c.v").cast("array<double>").alias("val"))
    return Mat(rows.select(*cols), N, D, "binary" if binary else "sparse")


def unpack(mat: Mat) -> DataFrame:
    """Packed or dense rows to triples (non-zeros only)."""
    if mat.layout == "dense":
        cells = mat.df.select("row_id", F.posexplode("vec").alias("col_id", "v"))
        return cells.where("v <> 0").select("row_id", "col_id", F.col("v").cast("double").alias("v"))
    if mat.layout == "binary":
        return mat.df.select("row_id", F.explode("idx").alias("col_id"), F.lit(1.0).alias("v"))
    zipped = mat.df.select("row_id", F.explode(F.arrays_zip("idx", "val")).alias("c"))
    return zipped.select("row_id", F.col("c.idx").alias("col_id"), F.col("c.val").alias("v"))


def checked(triples: DataFrame, missing: str = "error") -> DataFrame:
    """Rejects NaN and infinities, and nulls unless ``missing`` is zero; drops zeros; sums repeated cells."""
    v = F.col("v")
    bad = v.isNull() | F.isnan(v) | (F.abs(v) == float("inf")) if missing == "error" else F.isnan(v) | (F.abs(v) == float("inf"))
    safe = F.when(bad, F.raise_error(F.lit("a cell is null, NaN or infinite")).cast("double")).otherwise(F.coalesce(v, F.lit(0.0)))
    own = triples.select("row_id", F.col("col_id").cast("int").alias("col_id"), safe.alias("v"))
    return own.groupBy("row_id", "col_id").agg(F.sum("v").alias("v")).where("v <> 0")
