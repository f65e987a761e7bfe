"""Reconstruction error on sampled rows, share of the ideal, time to target, subspace agreement."""

from __future__ import annotations

import time

import numpy as np

from ..kernels.passes import sum_pass
from ..matrix.layouts import Mat
from ..models.core import Model, StopRule
from ..models.score import parts


#: Numbers of a reconstruction that a task holds at once: so few stay in a core's cache.
TILE = 1 << 16
WIDE = 4096


def recon_error(mat: Mat, model: Model, *, norm: str = "entry", sample: float | None = None, rel: bool = True, basis: str = "pinv", add_mean: bool = True, seed: int = 0) -> float:
    """1-norm of Y less its reconstruction, row by row, nothing stored; rows without non-zeros count like all others. norm: "entry" (sum of absolute values),
    "induced" (largest column sum) or "fro" (squared). rel divides by the same norm of the rows themselves.

    Every cell is met: the reconstruction is made tile by tile, and Y is taken off where it isn't zero. Only "induced" has
    sums for each column."""
    own = mat.sampled(sample, seed) if sample is not None else mat
    # rows without non-zeros aren't there to be met or drawn; of a sample their share is expected
    absent = mat.N - own.N if sample is None else (mat.N - mat.df.count()) * sample
    A, W, mu = parts(model, basis, add_mean)
    shared = mat.df.sparkSession.sparkContext.broadcast((A, np.ascontiguousarray(np.hstack([W, mu[:, None]]).T), mu @ A))
    size = np.square if norm == "fro" else np.abs
    D, by_column = mat.D, norm == "induced"

    def step(b, s):
        A_, back, image = shared.value
        z = np.hstack([b.times(A_) - image, np.ones((b.n, 1))])
        if b.full is None:  # the non-zeros of a tile's columns side by side
            order = np.argsort(b.idx // WIDE, kind="stable")
            row, idx, val = b.row[order], b.idx[order], b.values()[order]
            edges = np.searchsorted(idx // WIDE, np.arange(-(-D // WIDE) + 1))
        whole = size(b.values() if b.full is None else b.full)
        out = np.zeros((D if by_column else 1, 2))  # column sums, or one sum of all
        if by_column:
            out[:, 1] = np.bincount(b.idx, whole, D) if b.full is None else whole.sum(0)
        else:
            out[0, 1] = whole.sum()
        rows = max(1, TILE // min(D, WIDE))
        for t, c in enumerate(range(0, D, WIDE)):
            for a in range(0, b.n, rows):
                gap = z[a : a + rows] @ back[:, c : c + WIDE]
                if b.full is None:
                    x, y = edges[t] + np.searchsorted(row[edges[t] : edges[t + 1]], (a, a + rows))
                    gap[row[x:y] - a, idx[x:y] - c] -= val[x:y]
                else:
                    gap -= b.full[a : a + rows, c : c + WIDE]
                size(gap, out=gap)
                if by_column:
                    out[c : c + WIDE, 0] += gap.sum(0)
                else:
                    out[0, 0] += gap.sum()
        s.add("c", out)
        s.add("rows", b.n)

    got = sum_pass(own, step, {"c": D if by_column else 1, "rows": 1})
    shared.destroy()
    c = got.get("c", np.zeros((D if by_column else 1, 2)))
    if sample is None:
        absent -= (float(got["rows"][0, 0]) if "rows" in got else 0) - own.N
    nothing = size(W @ (mu @ A) - mu)  # what a row of zeros is off by
    c[:, 0] += absent * (nothing if by_column else nothing.sum())
    top, base = c.max(0)
    return float(top / base) if rel else float(top)


def ideal_error(mat: Mat, d: int, *, exact: bool = True, iters: int = 100, **how) -> float:
    """Error with d components after many iterations, or of the exact solution where the columns are few."""
    from ..models import baselines, em

    fit = baselines.cov_eig_fit(mat, d) if exact and mat.D <= 4000 else em.lean_em_fit(mat, d, max_iter=iters)
    return recon_error(mat, fit, **how)


def percent_of_ideal(error: float, ideal: float, kind: str = "error") -> float:
    """kind "error": the ideal error over the error; "accuracy": 1 less the error over 1 less the ideal error."""
    if kind == "accuracy":
        return 100 * (1 - error) / (1 - ideal) if ideal != 1 else 100.0
    return 100 * ideal / error if error else 100.0


def accuracy_trace(mat: Mat, d: int, fit=None, *, max_iter: int = 10, norm: str = "entry", sample: float | None = None, target_pct: float | None = None, ideal: float | None = None, **how) -> list[dict]:
    """Error, share of the ideal and seconds since the start after every iteration of lean EM (or of ``fit``)."""
    from ..models import em

    ideal = ideal_error(mat, d, norm=norm, sample=sample) if ideal is None else ideal
    began = time.perf_counter()

    def watch(model):
        seconds = time.perf_counter() - began
        e = recon_error(mat, model, norm=norm, sample=sample)
        return {"err": e, "pct_ideal": percent_of_ideal(e, ideal), "since_start": seconds}

    return (fit or em.lean_em_fit)(mat, d, stop=StopRule(max_iter, target_pct=target_pct), watch=watch, **how).trace


def time_to_target(trace: list[dict], target_pct: float = 95) -> float | None:
    return next((t["since_start"] for t in trace if t["pct_ideal"] >= target_pct), None)


def subspace_gap(a: np.ndarray, b: np.ndarray) -> float:
    """Smallest cosine of the principal angles: 1 where the spans agree."""
    return float(np.linalg.svd(np.linalg.qr(a)[0].T @ np.linalg.qr(b)[0], compute_uv=False).min())


def invariants(model: Model, E0: float | None = None) -> dict[str, float]:
    """How far a finished model is from orthonormal, ordered, and (with E0) from keeping all energy."""
    gram = model.W.T @ model.W
    out = {"orthonormal": float(np.abs(gram - np.eye(model.d)).max()), "ordered": float(np.diff(model.variances).max(initial=0))}
    return out | ({"captured": float(model.variances.sum() * (model.N - 1) / E0)} if E0 else {})
