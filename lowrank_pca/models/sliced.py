"""Lean EM whose loadings, D x d numbers, are too many for the driver's memory.

They lie in a file of the driver, some components side by side. A pass over the data meets one such slice: it broadcasts
D x few numbers and gets as many back, which take the slice's place. Products between slices need no pass, as
(Yc B1)'(Yc B2) = B1' (Yc' Yc B2). Every row and cell is met for every slice, so results are those of ``em.lean_em_fit``.
"""

from __future__ import annotations

import os
import tempfile
import time
from dataclasses import dataclass, field

import numpy as np

from ..kernels.passes import Meter, sum_pass
from ..matrix.layouts import Mat
from .core import NOISE_FLOOR, StopRule, check_d, less_outer, log_likelihood_of, solve_right
from .em import energy_pass, mean_pass, moment_pass

#: Bytes of a slice; also of the loadings that ``em.lean_em_fit`` may keep in memory.
SLICE = 1 << 26
ROWS = 1 << 14


def too_tall(D: int, d: int) -> bool:
    return 8 * D * d > SLICE


class Slices:
    """D x d numbers in a file; one slice, or ROWS rows, in memory at a time."""

    def __init__(self, D: int, d: int, limit: int | None = None):
        n = -(-d // max(1, (limit or SLICE) // (8 * D)))
        self.D, self.d = D, d
        edges = [d * k // n for k in range(n + 1)]
        self.parts = list(zip(edges[:-1], edges[1:]))
        self.file = tempfile.TemporaryFile()

    def _read(self, k: int, a: int, b: int) -> np.ndarray:
        first, last = self.parts[k]
        out = np.empty((b - a, last - first))
        view, at = memoryview(out).cast("B"), 8 * (self.D * first + a * (last - first))
        while len(view):
            got = os.preadv(self.file.fileno(), [view], at)
            if not got:
                raise OSError("the file of loadings is shorter than it was written")
            view, at = view[got:], at + got
        return out

    def _write(self, k: int, a: int, rows: np.ndarray) -> None:
        first, last = self.parts[k]
        view, at = memoryview(np.ascontiguousarray(rows, float)).cast("B"), 8 * (self.D * first + a * (last - first))
        while len(view):
            put = os.pwrite(self.file.fileno(), view, at)
            view, at = view[put:], at + put

    def __getitem__(self, k: int) -> np.ndarray:
        return self._read(k, 0, self.D)

    def __setitem__(self, k: int, value: np.ndarray) -> None:
        self._write(k, 0, value)

    def rows(self):
        """(first row, ROWS rows of all components) in turn."""
        for a in range(0, self.D, ROWS):
            yield a, np.hstack([self._read(k, a, min(a + ROWS, self.D)) for k in range(len(self.parts))])

    def gram(self) -> np.ndarray:
        out = np.zeros((self.d, self.d))
        for _, rows in self.rows():
            out += rows.T @ rows
        return out

    def right(self, by: np.ndarray) -> None:
        """Multiplied by a d x d matrix, in place."""
        for a, rows in self.rows():
            new = rows @ by
            for k, (first, last) in enumerate(self.parts):
                self._write(k, a, new[:, first:last])

    def orthonormalise(self, rounds: int = 2) -> None:
        """By Cholesky of the Gram matrix; a second round wins back the digits that the first loses."""
        for _ in range(rounds):
            G = self.gram()
            try:
                L = np.linalg.cholesky(G)
            except np.linalg.LinAlgError:
                L = np.linalg.cholesky(G + 1e-13 * np.trace(G) * np.eye(self.d))
            self.right(np.linalg.inv(L).T)

    def close(self) -> None:
        self.file.close()


@dataclass
class SlicedModel:
    """As ``core.Model``, its loadings in a file. E0: energy of the centred matrix."""

    W: Slices
    nu: float
    mu: np.ndarray
    N: int
    E0: float
    trace: list[dict] = field(default_factory=list)
    variances: np.ndarray | None = None

    @property
    def D(self) -> int:
        return self.W.D

    @property
    def d(self) -> int:
        return self.W.d


def moments(mat: Mat, B: Slices, mu: np.ndarray, *, keep: bool = False, meter: Meter | None = None) -> np.ndarray:
    """(Yc B)'(Yc B); B becomes Yc' Yc B unless ``keep``."""
    gzz = np.zeros((B.d, B.d))
    for k, (a, b) in enumerate(B.parts):
        own = B[k]
        m = moment_pass(mat, own, mu @ own, meter=meter)
        gzz[a:b, a:b] = m["gzz"]
        gyz = less_outer(m.pop("gyz"), mu, m["zsum"])
        del own
        for j in range(k + 1, len(B.parts)):
            c, d = B.parts[j]
            gzz[c:d, a:b] = B[j].T @ gyz
            gzz[a:b, c:d] = gzz[c:d, a:b].T
        if not keep:
            B[k] = gyz
    return gzz


def lean_em_fit(mat: Mat, d: int, *, max_iter: int = 10, seed: int = 0, init: tuple | None = None, limit: int | None = None, meter: Meter | None = None) -> SlicedModel:
    """``em.lean_em_fit`` with its fused noise term. init: (W, nu); else each slice starts from normal numbers of its own seed."""
    check_d(d, mat.N, mat.D)
    stop, meter = StopRule(max_iter), meter if meter is not None else Meter()
    mu = mean_pass(mat, meter)
    E0 = energy_pass(mat, mu, meter)
    S = Slices(mat.D, d, limit)
    for k, (a, b) in enumerate(S.parts):
        S[k] = np.random.default_rng([seed, k]).standard_normal((mat.D, b - a)) if init is None else init[0][:, a:b]
    nu = max(abs(float(np.random.default_rng([seed, d]).standard_normal())), NOISE_FLOOR) if init is None else init[1]
    trace: list[dict] = []
    G = S.gram()
    last = np.eye(d)  # the loadings are what lies in S times this
    while True:
        began, before = time.perf_counter(), len(meter.jobs)
        K = G + nu * np.eye(d)
        S.right(last @ solve_right(np.eye(d), K))
        gzz = moments(mat, S, mu, meter=meter)
        loglik = log_likelihood_of(mat.N, mat.D, E0, G, nu, K @ gzz @ K)
        gzz = gzz + nu * np.linalg.inv(K)
        last, C = solve_right(np.eye(d), gzz), S.gram()
        G = last.T @ C @ last
        nu = max((E0 + float(np.trace(gzz @ G)) - 2 * float((last * C).sum())) / (mat.N * mat.D), NOISE_FLOOR)
        own = meter.jobs[before:]
        trace.append({"iter": len(trace) + 1, "nu": nu, "loglik": loglik, "seconds": time.perf_counter() - began, "bytes_task": sum(j["bytes_task"] for j in own), "bytes_broadcast": sum(j["bytes_broadcast"] for j in own)})
        if stop.done(trace):
            S.right(last)
            return SlicedModel(S, nu, mu, mat.N, E0, trace)


def finalize(model: SlicedModel, mat: Mat, meter: Meter | None = None) -> SlicedModel:
    """Ordered orthonormal components with their variances, in place."""
    model.W.orthonormalise()
    lam, V = np.linalg.eigh(moments(mat, model.W, model.mu, keep=True, meter=meter) / max(mat.N - 1, 1))
    order = np.argsort(lam)[::-1]
    model.W.right(V[:, order])
    model.variances = np.maximum(lam[order], 0)
    return model


def sketched(mat: Mat, mu: np.ndarray, E0: float, d: int, *, oversample: int = 10, power_iters: int = 4, seed: int = 0, start: np.ndarray | None = None, limit: int | None = None) -> SlicedModel:
    """``baselines.rsvd_fit`` likewise: d components of a randomized SVD; those that are left of the sketch become zeros."""
    p = min(d + oversample, mat.D, mat.N)
    S = Slices(mat.D, p, limit)
    for k, (a, b) in enumerate(S.parts):
        S[k] = np.random.default_rng([seed + 1, k]).standard_normal((mat.D, b - a)) if start is None else start[:, a:b]
    for _ in range(power_iters):
        moments(mat, S, mu)
        S.orthonormalise(1)
    lam, U = np.linalg.eigh(moments(mat, S, mu))
    root = U[:, lam > lam.max() * 1e-12] / np.sqrt(lam[lam > lam.max() * 1e-12])
    lam, U = np.linalg.eigh(root.T @ S.gram() @ root)
    order, by = np.argsort(lam)[::-1][:d], np.zeros((p, p))
    by[:, : len(order)] = root @ U[:, order] / np.sqrt(lam[order])
    S.right(by)
    return SlicedModel(S, 0.0, mu, mat.N, E0, [], lam[order] / max(mat.N - 1, 1))


def captured(mat: Mat, model: SlicedModel, meter: Meter | None = None) -> float:
    """Energy of the rows' coordinates, row by row; rows that are not there have the means' image."""
    total = 0.0
    for k in range(len(model.W.parts)):
        own = model.W[k]
        zbar = model.mu @ own
        shared = mat.df.sparkSession.sparkContext.broadcast((own, zbar))
        del own

        def step(b, s, shared=shared):
            s.add("e", float(((b.times(shared.value[0]) - shared.value[1]) ** 2).sum()))
            s.add("rows", b.n)

        got = sum_pass(mat, step, {"e": 1, "rows": 1}, job="captured", meter=meter)
        shared.destroy()
        rows = float(got["rows"][0, 0]) if "rows" in got else 0.0
        total += (float(got["e"][0, 0]) if "e" in got else 0.0) + (mat.N - rows) * float(zbar @ zbar)
    return total


def sampled_rows(mat: Mat, sample: float, seed: int = 0) -> tuple[list[tuple[np.ndarray, np.ndarray]], float]:
    """((columns, values) of the sampled rows, how many rows without non-zeros belong to them)."""
    rows = mat.sampled(sample, seed).df.collect()
    return [(np.array(r["idx"], int), np.ones(len(r["idx"])) if mat.layout == "binary" else np.array(r["val"])) for r in rows], (mat.N - mat.df.count()) * sample


def recon_error(model: SlicedModel, rows: list[tuple[np.ndarray, np.ndarray]], absent: float) -> float:
    """``accuracy.recon_error`` of orthonormal components on rows that are on the driver: every cell of them is met."""
    n, z = len(rows), np.zeros((len(rows) + 1, model.d))
    row = np.repeat(np.arange(n), [len(c) for c, _ in rows])
    col, val = (np.concatenate([np.zeros(0, t), *[r[i] for r in rows]]) for i, t in ((0, int), (1, float)))
    for k, (a, b) in enumerate(model.W.parts):
        own = model.W[k]
        np.add.at(z[:, a:b], row, own[col] * val[:, None])
        z[:, a:b] -= model.mu @ own
    order = np.argsort(col, kind="stable")
    row, col, val, off = row[order], col[order], val[order], 0.0
    for a, back in model.W.rows():
        x, y = np.searchsorted(col, (a, a + len(back)))
        for c in range(0, len(back), 1024):
            gap = z @ back[c : c + 1024].T + model.mu[a + c : a + c + 1024]
            u, v = x + np.searchsorted(col[x:y], (a + c, a + c + gap.shape[1]))
            gap[row[u:v], col[u:v] - a - c] -= val[u:v]
            np.abs(gap, out=gap)
            off += float(gap[:n].sum() + absent * gap[n].sum())
    return off / float(np.abs(val).sum())
