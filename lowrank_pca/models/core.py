"""What all fits share: the model, its small algebra, stop rules, starts."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

NOISE_FLOOR = 1e-12


@dataclass
class Model:
    """Loadings W (D x d), noise nu, column means mu, and the trace of the fit."""

    W: np.ndarray
    nu: float
    mu: np.ndarray
    N: int
    trace: list[dict] = field(default_factory=list)
    variances: np.ndarray | None = None

    @property
    def D(self) -> int:
        return self.W.shape[0]

    @property
    def d(self) -> int:
        return self.W.shape[1]

    def projector(self) -> tuple[np.ndarray, np.ndarray]:
        """(B, zbar): B = W K^-1 with K = W'W + nu I, and the image of the mean."""
        B = solve_right(self.W, self.W.T @ self.W + self.nu * np.eye(self.d))
        return B, self.mu @ B

    def basis(self) -> np.ndarray:
        """An orthonormal basis of the loadings' span."""
        return np.linalg.qr(self.W)[0]


@dataclass
class WideModel:
    """A fit whose loadings stay distributed: loadings (col_id, mean, w0, w1, ...) has a row for each of D columns."""

    loadings: object
    nu: float
    N: int
    D: int
    d: int
    trace: list[dict] = field(default_factory=list)


@dataclass(frozen=True)
class StopRule:
    """At most ``max_iter`` iterations; earlier once nu changes by less than ``tol`` or a share of the ideal is met."""

    max_iter: int = 10
    tol: float | None = None
    target_pct: float | None = None

    def done(self, trace: list[dict]) -> bool:
        last = trace[-1]
        if len(trace) >= self.max_iter:
            return True
        if self.target_pct is not None and last.get("pct_ideal", 0) >= self.target_pct:
            return True
        return self.tol is not None and len(trace) > 1 and abs(last["nu"] - trace[-2]["nu"]) <= self.tol * abs(last["nu"])


def solve_right(a: np.ndarray, s: np.ndarray) -> np.ndarray:
    """a s^-1 for a symmetric s; if s is not positive definite a little is added to its diagonal."""
    s = (s + s.T) / 2
    try:
        np.linalg.cholesky(s)
    except np.linalg.LinAlgError:
        s = s + (1e-12 * max(np.trace(s), 1e-300) / len(s) + 1e-300) * np.eye(len(s))
    return np.linalg.solve(s, a.T).T


def less_outer(a: np.ndarray, u: np.ndarray, v: np.ndarray, rows: int = 1 << 16) -> np.ndarray:
    """a - u v', in place, with no second array of its size."""
    for k in range(0, len(a), rows):
        a[k : k + rows] -= np.outer(u[k : k + rows], v)
    return a


def random_start(D: int, d: int, seed: int = 0) -> tuple[np.ndarray, float]:
    """Normal loadings and the absolute value of a normal noise, above zero."""
    rng = np.random.default_rng(seed)
    return rng.standard_normal((D, d)), max(abs(float(rng.standard_normal())), NOISE_FLOOR)


def hash_start(D: int, d: int, seed: int = 1) -> np.ndarray:
    """The same numbers as ``matrix.ops.hash_start``, whatever runs it."""
    col, k = np.arange(D, dtype=np.int64)[:, None], np.arange(d, dtype=np.int64)[None, :]

    def uniform(salt: int) -> np.ndarray:
        h = (col * 7_919 + k * 104_729 + seed * 1_299_709 + salt) * 48_271 % 2_147_483_647
        h = (h * 69_621 + salt) % 2_147_483_647
        return (h + 0.5) / 2_147_483_647.0

    return np.sqrt(-2.0 * np.log(uniform(17))) * np.cos(6.283185307179586 * uniform(101))


def check_d(d: int, N: int, D: int) -> None:
    if not 1 <= d <= min(max(N - 1, 1), D):
        raise ValueError(f"{d} components of {N} rows and {D} columns: at most min(N - 1, D)")


def log_likelihood(N: int, E0: float, W: np.ndarray, nu: float, YW_sq: np.ndarray) -> float:
    """Log-likelihood under N(mu, nu I + W W'), by d x d algebra. YW_sq: (Yc W)'(Yc W)."""
    return log_likelihood_of(N, len(W), E0, W.T @ W, nu, YW_sq)


def log_likelihood_of(N: int, D: int, E0: float, gram: np.ndarray, nu: float, YW_sq: np.ndarray) -> float:
    """The same from gram, W'W."""
    d = len(gram)
    K = gram + nu * np.eye(d)
    logdet = (D - d) * np.log(nu) + np.linalg.slogdet(K)[1]
    trace = (E0 - np.trace(np.linalg.solve(K, YW_sq))) / nu
    return float(-(N * (D * np.log(2 * np.pi) + logdet) + trace) / 2)


def finished(model: Model, cov_W: np.ndarray | None = None) -> Model:
    """Ordered unit components with the sign that makes the largest entry positive."""
    W = model.W * np.where(model.W[np.abs(model.W).argmax(0), np.arange(model.d)] < 0, -1, 1)
    return Model(W, model.nu, model.mu, model.N, model.trace, model.variances)
