"""Which engine for which sizes, and why."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from ..matrix.layouts import Mat


@dataclass(frozen=True)
class Budget:
    """Bytes that a node may spend on broadcast loadings and the driver on a covariance."""

    broadcast: int = 1 << 30
    driver: int = 1 << 31
    covariance_columns: int = 4000
    gram_rows: int = 4000


def choose(mat: Mat, d: int, budget: Budget = Budget()) -> dict[str, str]:
    """engine: covariance for few dense columns, gram for few rows, lean_em, or wide where D x d numbers don't fit."""
    need = 8 * mat.D * d
    if mat.layout == "dense" and mat.D <= budget.covariance_columns and 24 * mat.D**2 <= budget.driver:
        engine, why = "covariance", f"{mat.D} dense columns: one pass, {8 * mat.D**2 / 1e6:.1f} MB on the driver"
    elif mat.N <= budget.gram_rows and 8 * mat.N * mat.D <= budget.driver:
        engine, why = "gram", f"{mat.N} rows: their Gram matrix is smaller than the columns'"
    elif need <= budget.broadcast:
        engine, why = "lean_em", f"loadings of {need / 1e6:.1f} MB are broadcast, one pass an iteration"
    else:
        engine, why = "wide", f"loadings of {need / 1e9:.1f} GB stay distributed"
    fill = min(1.0, 200_000 / max(mat.D, 1))
    return {"engine": engine, "why": why, "emit": "dense" if fill > 1 / 3 else "touched", "merge": "keyed"}


def fit(mat: Mat, d: int, budget: Budget = Budget(), stage=None, **how):
    """Fits with the chosen engine; the wide one gives a WideModel and by default writes a table an iteration."""
    from ..matrix.layouts import unpack
    from ..models import baselines, em
    from ..models.core import random_start
    from ..session import written

    plan = choose(mat, d, budget)
    if plan["engine"] == "covariance":
        return baselines.cov_eig_fit(mat, d, max_D=budget.covariance_columns)
    if plan["engine"] == "gram":
        return baselines.gram_eig_fit(mat, d, max_N=budget.gram_rows)
    if plan["engine"] == "lean_em":
        return em.finalize(em.lean_em_fit(mat, d, **{"emit": plan["emit"], "merge": plan["merge"]} | how), mat)
    seed = how.get("seed", 0)
    return em.em_relational_fit(unpack(mat), mat.N, mat.D, d, nu=random_start(1, 1, seed)[1], seed=seed + 1, wide=True, stage=stage or written, max_iter=how.get("max_iter", 10))


def explain(mat: Mat, d: int, budget: Budget = Budget()) -> str:
    p = choose(mat, d, budget)
    return f"N={mat.N} D={mat.D} d={d} layout={mat.layout}: engine {p['engine']} ({p['why']}), emit {p['emit']}, merge {p['merge']}"


def broadcast_if_small(df: DataFrame, rows: int = 1_000_000) -> DataFrame:
    """Marks ``df`` for broadcast only after its rows have been counted."""
    from pyspark.sql import functions as F

    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df
