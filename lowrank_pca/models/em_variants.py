"""EM in other shapes: the dense reference, one job per operation, missing cells, mixtures."""

from __future__ import annotations

from dataclasses import replace

import numpy as np
from pyspark.sql import functions as F

from ..kernels.passes import Meter, row_pass, sum_pass
from ..matrix.layouts import Mat
from .core import NOISE_FLOOR, Model, check_d, random_start, solve_right
from ..session import released, size_of, written
from .em import energy_pass, mean_pass


#: Bytes of a column's moments times columns that a task of the missing-cells fit may hold.
MOMENTS = 1 << 30


def em_reference_fit(Y: np.ndarray, d: int, *, max_iter: int = 10, W: np.ndarray | None = None, nu: float | None = None, posterior_weight: str = "once", seed: int = 0) -> Model:
    """The starting point: centre a dense matrix, then every product as it stands. For small matrices and tests."""
    N, D = Y.shape
    check_d(d, N, D)
    if W is None:
        W, nu = random_start(D, d, seed)
    mu = Y.mean(0)
    Yc = Y - mu
    E0, trace = float((Yc**2).sum()), []
    for it in range(1, max_iter + 1):
        inv = np.linalg.inv(W.T @ W + nu * np.eye(d))
        Z = Yc @ W @ inv
        gzz = Z.T @ Z + nu * inv * (N if posterior_weight == "per_row" else 1)
        W = solve_right(Yc.T @ Z, gzz)
        t3 = sum(float(Z[i] @ W.T @ Yc[i]) for i in range(N))
        nu = max((E0 + float(np.trace(gzz @ W.T @ W)) - 2 * t3) / N / D, NOISE_FLOOR)
        trace.append({"iter": it, "nu": nu})
    return Model(W, nu, mu, N, trace)


def em_jobwise_fit(mat: Mat, d: int, *, max_iter: int = 3, W: np.ndarray | None = None, nu: float | None = None, store=None, meter: Meter | None = None, seed: int = 0) -> Model:
    """Every product its own job, the latent matrix stored and read again by its three consumers.

    ``store`` (DataFrame to DataFrame) keeps the N x d latents, by default as files whose size goes to the meter:
    what makes this way lose.
    """
    check_d(d, mat.N, mat.D)
    meter = meter if meter is not None else Meter()
    if W is None:
        W, nu = random_start(mat.D, d, seed)
    mu = mean_pass(mat, meter)
    E0, D = energy_pass(mat, mu, meter), mat.D
    names = [f"z{k}" for k in range(d)]
    trace = []
    for it in range(1, max_iter + 1):
        model = Model(W, nu, mu, mat.N)
        B, zbar = model.projector()
        inv = np.linalg.inv(W.T @ W + nu * np.eye(d))
        latents = stored_latents(mat, B, zbar, store, meter)
        cols = latents.select(*[F.get("z", F.lit(k)).alias(n) for k, n in enumerate(names)])
        s = cols.agg(F.count("*").alias("n"), *[F.sum(F.col(names[i]) * F.col(names[j])).alias(f"g{i}_{j}") for i in range(d) for j in range(i, d)]).first()
        gzz = np.array([[s[f"g{min(i, j)}_{max(i, j)}"] or 0.0 for j in range(d)] for i in range(d)]) + (mat.N - s["n"]) * np.outer(zbar, zbar)
        gzz = gzz + nu * inv
        both = mat.df.join(latents, "row_id")
        wide = Mat(both, mat.N, D, mat.layout)
        gyz, zsum, rows = _joined_cross(wide, D, d, meter)
        gyz = gyz - np.outer(mu, zsum - (mat.N - rows) * zbar)
        W = solve_right(gyz, gzz)
        t3 = float((W * gyz).sum())
        nu = max((E0 + float(np.trace(gzz @ W.T @ W)) - 2 * t3) / (mat.N * D), NOISE_FLOOR)
        trace.append({"iter": it, "nu": nu, "bytes_task": mat.N * d * 8, "bytes_stored": meter.jobs[-2]["bytes_stored"]})
        released(latents)
    return Model(W, nu, mu, mat.N, trace)


def stored_latents(mat: Mat, B: np.ndarray, zbar: np.ndarray, store=None, meter: Meter | None = None):
    """The N x d latent rows as a table: task output of N x d numbers, and as many bytes of files as they take."""
    shared = mat.df.sparkSession.sparkContext.broadcast((B, zbar))
    out = (store or written)(row_pass(mat, lambda b: {"z": b.times(shared.value[0]) - shared.value[1]}, "row_id long, z array<double>"))
    if meter is not None:
        meter.add("latents", bytes_task=mat.N * B.shape[1] * 8, bytes_stored=size_of(out) if hasattr(out, "written_at") else 0)
    return out


def gzz_from_stored(mat: Mat, B: np.ndarray, zbar: np.ndarray, meter: Meter | None = None) -> np.ndarray:
    """The latent moment by way of stored latent rows, written and read back: an ablation of computing them again."""
    d = B.shape[1]
    z = stored_latents(mat, B, zbar, meter=meter)
    cells = [F.sum(F.get("z", F.lit(i)) * F.get("z", F.lit(j))).alias(f"g{i}_{j}") for i in range(d) for j in range(i, d)]
    s = z.agg(F.count("*").alias("n"), *cells).first()
    released(z)
    own = np.array([[s[f"g{min(i, j)}_{max(i, j)}"] or 0.0 for j in range(d)] for i in range(d)])
    return own + (mat.N - s["n"]) * np.outer(zbar, zbar)


def _joined_cross(mat: Mat, D: int, d: int, meter: Meter) -> tuple[np.ndarray, np.ndarray, float]:
    """Y'Z from rows that carry their stored latents, the sums of these, and how many rows there are."""
    cols = {"dense": ["row_id", "vec"], "binary": ["row_id", "idx"], "sparse": ["row_id", "idx", "val"]}[mat.layout]

    def step(b, s):
        at, sums = b.t_times(b.z)
        s.add("g", sums, at, (D, d))
        s.add("zsum", b.z.sum(0))
        s.add("rows", b.n)

    got = sum_pass(replace(mat, df=mat.df.select(*cols, "z")), step, {"g": D, "zsum": 1, "rows": 1}, wide=True)
    out = got.get("g", np.zeros((D, d)))
    meter.add("stored_cross", bytes_task=out.nbytes, columns=len(cols))
    return out, got["zsum"][0] if "zsum" in got else np.zeros(d), float(got["rows"][0, 0]) if "rows" in got else 0.0


def em_missing_fit(mat: Mat, d: int, *, max_iter: int = 10, seed: int = 0, W: np.ndarray | None = None, nu: float | None = None) -> Model:
    """EM where cells that are not there are unknown: each row's latent from its own columns, each column's loading
    and mean from its own rows. With nothing missing it is the per-row fit. The trace has the log-likelihood of the known
    cells before each iteration."""
    D = mat.D
    if W is None:
        W, nu = random_start(D, d, seed)
    if 8 * D * (d * d + 2 * d + 2) > MOMENTS:
        raise MemoryError(f"{D} columns with {d} x {d} moments each don't fit a task")
    total = _observed(mat)
    mu = np.divide(total["sum"][:, 0], total["n"][:, 0], out=np.zeros(D), where=total["n"][:, 0] > 0)
    cells, trace = float(total["n"].sum()), []
    for it in range(1, max_iter + 1):
        shared = mat.df.sparkSession.sparkContext.broadcast((W, nu, mu))

        def step(b, s, shared=shared):
            W_, nu_, mu_ = shared.value
            row, idx, val = (np.repeat(np.arange(b.n), D), np.tile(np.arange(D), b.n), b.full.ravel()) if b.full is not None else (b.row, b.idx, b.values())
            seen = ~np.isnan(val)
            row, idx, y = row[seen], idx[seen], val[seen] - mu_[idx[seen]]
            outer = np.einsum("ji,jk->jik", W_, W_).reshape(D, d * d)
            starts = np.flatnonzero(np.diff(row, prepend=-1))
            if not len(starts):
                return
            Ks = np.add.reduceat(outer[idx], starts, axis=0).reshape(-1, d, d) + nu_ * np.eye(d)
            rhs = np.add.reduceat(W_[idx] * y[:, None], starts, axis=0)
            z = np.linalg.solve(Ks, rhs[:, :, None])[:, :, 0]
            zz = np.einsum("ni,nk->nik", z, z) + nu_ * np.linalg.inv(Ks)
            own = np.diff(np.append(starts, len(row)))
            gaps = np.add.reduceat(y * y, starts) - (rhs * z).sum(1)
            s.add("loglik", float(-(own * np.log(2 * np.pi) + (own - d) * np.log(nu_) + np.linalg.slogdet(Ks)[1] + gaps / nu_).sum() / 2))
            local = np.repeat(np.arange(len(starts)), np.diff(np.append(starts, len(row))))
            order = np.argsort(idx, kind="stable")
            cols = idx[order]
            at = np.flatnonzero(np.diff(cols, prepend=-1))
            part = np.hstack([zz.reshape(-1, d * d)[local[order]], z[local[order]] * y[order][:, None], z[local[order]], (y[order] ** 2)[:, None], np.ones((len(order), 1))])
            s.add("m", np.add.reduceat(part, at, axis=0), cols[at], (D, d * d + 2 * d + 2))

        got = sum_pass(mat, step, {"m": D, "loglik": 1})
        m = got["m"]
        S, g, zs, yy, n = m[:, : d * d].reshape(D, d, d), m[:, d * d : d * d + d], m[:, d * d + d : d * d + 2 * d], m[:, -2], m[:, -1]
        W = np.linalg.solve(S + 1e-12 * np.eye(d), g[:, :, None])[:, :, 0]
        nu = max(float((yy - 2 * (W * g).sum(1) + np.einsum("ji,jik,jk->j", W, S, W)).sum()) / cells, NOISE_FLOOR)
        full = bool((n == mat.N).all())
        if not full:
            rest = total["sum"][:, 0] - n * mu - (W * zs).sum(1)
            mu = mu + np.divide(rest, n, out=np.zeros(D), where=n > 0)
        trace.append({"iter": it, "nu": nu, "cells": int(cells), "loglik": float(got["loglik"][0, 0])})
    return Model(W, nu, mu, mat.N, trace)


def _observed(mat: Mat) -> dict[str, np.ndarray]:
    D = mat.D

    def step(b, s):
        idx, val = (np.tile(np.arange(D), b.n), b.full.ravel()) if b.full is not None else (b.idx, b.values())
        seen = ~np.isnan(val)
        s.add("sum", np.bincount(idx[seen], val[seen], D)[:, None], np.arange(D), (D, 1))
        s.add("n", np.bincount(idx[seen], minlength=D)[:, None], np.arange(D), (D, 1))

    return sum_pass(mat, step, {"sum": D, "n": D})


def em_mixture_fit(mat: Mat, d: int, k: int, *, max_iter: int = 10, seed: int = 0) -> list[tuple[float, Model]]:
    """k local models weighted by responsibilities: one pass an iteration with a set of moments for each.

    Each model's moments are those of its responsibility-weighted rows; a model's loadings then take one EM step
    on them. Returns (share, model) by falling share.
    """
    D, rng = mat.D, np.random.default_rng(seed)
    check_d(d, mat.N, D)
    mu0 = mean_pass(mat)
    scale = np.sqrt(energy_pass(mat, mu0) / (mat.N * D))
    share = np.full(k, 1 / k)
    models = [Model(rng.standard_normal((D, d)) * scale, float(scale**2), mu0 + (rng.standard_normal(D) * scale * 0.5 if k > 1 else 0), mat.N) for _ in range(k)]
    for it in range(1, max_iter + 1):
        shared = mat.df.sparkSession.sparkContext.broadcast((share, [(m.W, m.nu, m.mu) for m in models]))

        def step(b, s, shared=shared):
            p, parts = shared.value
            logs = np.empty((b.n, k))
            zs = []
            for c, (W_, nu_, mu_) in enumerate(parts):
                K = W_.T @ W_ + nu_ * np.eye(d)
                yw = b.times(W_) - mu_ @ W_
                sq = b.squares()
                dist = sq - 2 * b.times(mu_[:, None])[:, 0] + mu_ @ mu_
                z = np.linalg.solve(K, yw.T).T
                logs[:, c] = np.log(p[c] + 1e-300) - 0.5 * ((D - d) * np.log(nu_) + np.linalg.slogdet(K)[1] + (dist - (yw * z).sum(1)) / nu_ + D * np.log(2 * np.pi))
                zs.append(z)
            top = logs.max(1, keepdims=True)
            r = np.exp(logs - top)
            s.add("loglik", float((top[:, 0] + np.log(r.sum(1))).sum()))
            r /= r.sum(1, keepdims=True)
            for c, (W_, nu_, mu_) in enumerate(parts):
                z, w = zs[c], r[:, c]
                sq = b.squares()
                cols, sums = b.t_times(np.hstack([z * w[:, None], w[:, None]]))
                s.add(f"gyz{c}", sums, cols, (D, d + 1))
                s.add(f"gzz{c}", (z * w[:, None]).T @ z)
                s.add(f"zsum{c}", (z * w[:, None]).sum(0))
                s.add(f"r{c}", np.array([w.sum(), (w * sq).sum()]))

        heights = {"loglik": 1} | {f"{n}{c}": h for c in range(k) for n, h in (("gyz", D), ("gzz", d), ("zsum", 1), ("r", 1))}
        m = sum_pass(mat, step, heights)
        new = []
        for c, old in enumerate(models):
            R, sq = m[f"r{c}"][0]
            R = max(R, 1e-9)
            gy, zs = m[f"gyz{c}"], m[f"zsum{c}"][0]
            inv = np.linalg.inv(old.W.T @ old.W + old.nu * np.eye(d))
            # first the mean, then the loadings about it: latents are linear in the mean, so their moments move along
            mu = gy[:, d] / R
            shift = inv @ (old.W.T @ (mu - old.mu))
            zs, gzz = zs - R * shift, m[f"gzz{c}"] - np.outer(zs, shift) - np.outer(shift, zs) + R * np.outer(shift, shift)
            gyz = gy[:, :d] - np.outer(gy[:, d], shift) - np.outer(mu, zs)
            W = solve_right(gyz, gzz + R * old.nu * inv)
            nu = max((sq - R * float(mu @ mu) - float((W * gyz).sum())) / (R * D), NOISE_FLOOR)
            new.append(Model(W, nu, mu, mat.N, [*old.trace, {"iter": it, "nu": nu, "loglik": float(m["loglik"][0, 0]), "share": R / mat.N}]))
            share[c] = R / mat.N
        models, share = new, share / share.sum()
    return sorted(zip(share.tolist(), models), key=lambda x: -x[0])
