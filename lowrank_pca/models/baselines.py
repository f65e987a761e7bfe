"""The methods lean EM is compared with: covariance, row Gram, QR and bidiagonal SVD, Lanczos, randomized SVD."""

from __future__ import annotations

import numpy as np

from ..kernels.passes import Meter, row_pass, sum_pass
from ..matrix.layouts import Mat
from ..session import released, written
from .core import Model, check_d, finished, less_outer
from .em import energy_pass, mean_pass, moment_pass

#: Spark's own row matrix refuses more columns than this.
BUILTIN_COLUMNS = 65_535


class TooWide(MemoryError):
    """The covariance would not fit the driver: recorded as a failed run in comparisons."""


def _model(V: np.ndarray, variances: np.ndarray, mu: np.ndarray, mat: Mat, E0: float | None = None) -> Model:
    d = V.shape[1]
    rest = mat.D - d
    nu = max(((E0 / max(mat.N - 1, 1)) - variances.sum()) / rest, 0.0) if E0 is not None and rest else 0.0
    return finished(Model(V, nu, mu, mat.N, [], variances))


def cov_eig_fit(mat: Mat, d: int, *, max_D: int = 6000, driver_bytes: int = 1 << 31, meter: Meter | None = None) -> Model:
    """Covariance without centring a cell: Gram sums per task, the means' part taken off, eigenvectors on the driver.

    D x D numbers meet on one machine; more than ``max_D`` columns or ``driver_bytes`` raise TooWide.
    """
    check_d(d, mat.N, mat.D)
    D = mat.D
    if D > max_D or 8 * D * D * 3 > driver_bytes:
        raise TooWide(f"{D} columns need {8 * D * D / 1e9:.1f} GB for the covariance alone")
    mu = mean_pass(mat, meter)

    def step(b, s):
        if "gram" not in s.arrays:
            s.add("gram", np.zeros((D, D)))
        b.gram(s.arrays["gram"])

    gram = sum_pass(mat, step, {"gram": D}, job="covariance", meter=meter, dense=mat.layout == "dense", wide=D > 1024).get("gram", np.zeros((D, D)))
    C = (gram - mat.N * np.outer(mu, mu)) / (mat.N - 1)
    lam, V = np.linalg.eigh(C)
    return _model(V[:, ::-1][:, :d], np.maximum(lam[::-1][:d], 0), mu, mat, float(np.trace(C)) * (mat.N - 1))


def cov_eig_builtin(mat: Mat, d: int, *, max_D: int = BUILTIN_COLUMNS, driver_bytes: int = 1 << 31) -> Model:
    """Spark's own PCA; variances from its explained ratios and the total variance. Its covariance is on the driver, so
    the same widths are refused as by ``cov_eig_fit``."""
    if mat.D > min(max_D, BUILTIN_COLUMNS) or 8 * mat.D * mat.D * 3 > driver_bytes:
        raise TooWide(f"{mat.D} columns")
    from pyspark.ml.feature import PCA
    from pyspark.ml.functions import array_to_vector
    from pyspark.sql import functions as F

    rows = mat.df.select(array_to_vector(F.col("vec")).alias("v")) if mat.layout == "dense" else _vectors(mat)
    absent = mat.N - mat.df.count()
    if absent > 0:  # Spark's counts the rows it is given
        rows = rows.unionByName(_vectors(Mat(mat.df.sparkSession.range(absent).select(F.array().cast("array<int>").alias("idx")), absent, mat.D, "binary")))
    fit = PCA(k=d, inputCol="v", outputCol="o").fit(rows)
    mu = mean_pass(mat)
    E0 = energy_pass(mat, mu)
    return _model(fit.pc.toArray(), fit.explainedVariance.toArray() * E0 / (mat.N - 1), mu, mat, E0)


def _vectors(mat: Mat):
    from pyspark.ml.linalg import SparseVector, VectorUDT
    from pyspark.sql import functions as F

    D = mat.D
    make = F.udf(lambda i, v: SparseVector(D, i, v), VectorUDT())
    return mat.df.select(make("idx", "val" if mat.layout == "sparse" else F.transform("idx", lambda _: F.lit(1.0))).alias("v"))


def gram_eig_fit(mat: Mat, d: int, *, max_N: int = 4000, block: int = 4096, driver_bytes: int = 1 << 28) -> Model:
    """The row side for N much below D: eigenvectors of Yc Yc' (N x N), mapped back by one more pass.

    Rows that are not there are rows of zeros. Up to ``max_N`` rows and ``driver_bytes`` of working space the N x N Gram
    matrix is summed on the driver over blocks of columns; beyond, it stays distributed (``_gram_far``).
    """
    check_d(d, mat.N, mat.D)
    mu = mean_pass(mat)
    if mat.N > max_N or 8 * mat.N * mat.D * 3 > driver_bytes:
        return _gram_far(mat, d, mu)
    rows = row_pass(mat, lambda b: {"y": b.dense()}, "row_id long, y array<double>", dense=True).orderBy("row_id").toArrow()
    Y = np.zeros((mat.N, mat.D))
    if rows.num_rows:
        Y[: rows.num_rows] = np.concatenate([c.flatten().to_numpy(zero_copy_only=False) for c in rows["y"].chunks]).reshape(rows.num_rows, mat.D)
    Yc = Y - mu
    G = sum(Yc[:, a : a + block] @ Yc[:, a : a + block].T for a in range(0, mat.D, block))
    lam, U = np.linalg.eigh(G)
    lam, U = np.maximum(lam[::-1][:d], 0), U[:, ::-1][:, :d]
    V = Yc.T @ U / np.where(lam > 0, np.sqrt(np.maximum(lam, 1e-300)), 1)
    return _model(V, lam / (mat.N - 1), mu, mat, float((Yc**2).sum()))


def _gram_far(mat: Mat, d: int, mu: np.ndarray, *, tol: float = 1e-3, kept: int = 12, seed: int = 0) -> Model:
    """Eigenvectors of the Gram matrix where it doesn't fit the driver: products of rows by ``pair_sums``, written once as
    packed rows, and a block Krylov space of it, a pass for each block of d + 10 vectors. The means' part of the matrix is
    carried beside every product.

    Runs until the residual of each of the d values is ``tol`` of it at most, as Lanczos does, or the space is used up;
    a space of ``kept`` blocks starts anew from its best vectors. The driver holds N x (2 kept (d + 10)) numbers.
    """
    import pyarrow as pa
    from pyspark.sql import functions as F

    from ..kernels.pairs import pair_sums
    from ..matrix.layouts import unpack

    spark, N, D = mat.df.sparkSession, mat.N, mat.D
    image = spark.sparkContext.broadcast(mu)
    t_of = row_pass(mat, lambda b: {"t": b.times(image.value[:, None])[:, 0]}, "row_id long, t double").toArrow()
    ids, t_ = t_of["row_id"].to_numpy(), t_of["t"].to_numpy()
    order = np.argsort(ids)
    ids, R = ids[order], len(ids)
    t, q = np.zeros(N), float(mu @ mu)
    t[:R] = t_[order]
    at = spark.createDataFrame(pa.table({"row_id": pa.array(ids), "at": pa.array(np.arange(R))}))

    def finish(i, j, s):
        starts = np.flatnonzero(np.diff(i, prepend=i[0] - 1))
        for a in range(0, len(starts), 64):
            ends = np.append(starts, len(i))[a : a + 65]
            own = slice(ends[0], ends[-1])
            offsets = pa.array((ends - ends[0]).astype(np.int32))
            yield [pa.array(i[ends[:-1]]), pa.ListArray.from_arrays(offsets, pa.array(j[own].astype(np.int32))), pa.ListArray.from_arrays(offsets, pa.array(s[own]))]

    cells = written(unpack(mat).join(F.broadcast(at), "row_id").select(F.col("col_id").alias("g"), F.col("at").alias("m"), "v"))
    half = written(pair_sums(cells, finish, "row_id long, idx array<int>, val array<double>"))
    S = Mat(half, N, N)

    def diagonal(b, s):
        own = b.idx == b.ids[b.row]
        s.add("d", b.val[own][:, None], b.idx[own], (N, 1))

    diag = sum_pass(S, diagonal, {"d": N}).get("d", np.zeros((N, 1)))

    def times(X):
        shared = spark.sparkContext.broadcast(X)

        def step(b, s):
            X_ = shared.value
            s.add("y", b.times(X_), b.ids, X_.shape)
            cols, sums = b.t_times(X_[b.ids])
            s.add("y", sums, cols, X_.shape)

        y = sum_pass(S, step, {"y": N}).get("y", np.zeros(X.shape)) - diag * X
        shared.unpersist()
        ones = X.sum(0)
        return y - np.outer(t, ones) - (t @ X) + q * ones

    p = min(N, d + 10)
    new = np.linalg.qr(np.random.default_rng(seed).standard_normal((N, p)))[0]
    Q, GQ = np.zeros((N, 0)), np.zeros((N, 0))
    while True:
        Q, GQ = np.hstack([Q, new]), np.hstack([GQ, times(new)])
        T = Q.T @ GQ
        lam, Z = np.linalg.eigh((T + T.T) / 2)
        lam, Z = lam[::-1], Z[:, ::-1]
        top = slice(0, min(len(lam), p))
        gap = GQ @ Z[:, top] - (Q @ Z[:, top]) * lam[top]
        worst = float((np.linalg.norm(gap[:, :d], axis=0) / np.maximum(lam[:d], 1e-300)).max())
        if worst <= tol or Q.shape[1] >= N:
            break
        if Q.shape[1] + p > kept * p:
            Q, GQ = Q @ Z[:, : 2 * p], GQ @ Z[:, : 2 * p]
        for _ in range(2):
            gap = gap - Q @ (Q.T @ gap)
        U, size, _ = np.linalg.svd(gap, full_matrices=False)
        new = U[:, size > 1e-10 * max(lam[0], 1e-300)][:, : N - Q.shape[1]]
        for _ in range(2):
            new = np.linalg.qr(new - Q @ (Q.T @ new))[0]
        if not new.shape[1]:
            break
    lam, U = np.maximum(lam[:d], 0), Q @ Z[:, :d]
    scaled = U / np.where(lam > 0, np.sqrt(np.maximum(lam, 1e-300)), 1)
    shared = spark.sparkContext.broadcast((ids, scaled))

    def back(b, s):
        ids_, U_ = shared.value
        cols, sums = b.t_times(U_[np.searchsorted(ids_, b.ids)])
        s.add("v", sums, cols, (D, d))

    V = sum_pass(mat, back, {"v": D}).get("v", np.zeros((D, d))) - np.outer(mu, scaled.sum(0))
    released(cells, half)
    fit = _model(V, lam / (N - 1), mu, mat, float(diag.sum() - 2 * t.sum() + N * q))
    fit.trace.append({"residual": worst})
    return fit


def tall_r(mat: Mat, mu: np.ndarray) -> np.ndarray:
    """R of the QR factors of the centred matrix: one per task, then one of the stacked R's, over and over."""
    import pyarrow as pa

    layout, D = mat.layout, mat.D
    shared = mat.df.sparkSession.sparkContext.broadcast(mu)

    def rs(batch):
        vals = batch.column(1)
        ends, flat = vals.offsets.to_numpy(), vals.values.to_numpy(zero_copy_only=False)
        for n, a, b in zip(batch.column(0).to_pylist(), ends[:-1], ends[1:]):
            yield n, flat[a:b].reshape(-1, D)

    def first(batches):
        from ..kernels.blocks import blocks

        R, n = np.zeros((0, D)), 0
        for batch in batches:
            if batch.num_rows:
                for b in blocks(batch, layout, D, dense=True):
                    R, n = np.linalg.qr(np.vstack([R, b.dense() - shared.value]), mode="r"), n + b.n
        yield pa.RecordBatch.from_arrays([pa.array([n], pa.int64()), pa.array([R.ravel()], pa.list_(pa.float64()))], ["n", "r"])

    def merge(batches):
        R, n = np.zeros((0, D)), 0
        for batch in batches:
            for m, r in rs(batch):
                R, n = np.linalg.qr(np.vstack([R, r]), mode="r"), n + m
        yield pa.RecordBatch.from_arrays([pa.array([n], pa.int64()), pa.array([R.ravel()], pa.list_(pa.float64()))], ["n", "r"])

    level = mat.df.mapInArrow(first, "n long, r array<double>")
    for parts in (64, 8):  # small numbers of small squares, however many tasks made them
        level = level.repartition(parts).mapInArrow(merge, "n long, r array<double>")
    R, n = np.zeros((0, D)), 0
    for batch in level.toArrow().to_batches():
        for m, r in rs(batch):
            R, n = np.linalg.qr(np.vstack([R, r]), mode="r"), n + m
    if n < mat.N:
        R = np.linalg.qr(np.vstack([R, np.sqrt(mat.N - n) * mu[None, :]]), mode="r")
    return R


def bidiagonal(A: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(B, V): A = U B V' with B upper bidiagonal and square at most, by Householder reflections from both sides. A is overwritten."""
    m, n = A.shape
    V = np.eye(n)

    def reflector(x):
        v = x.copy()
        v[0] += np.copysign(np.linalg.norm(x), x[0])
        norm = np.linalg.norm(v)
        return v / norm if norm else v

    for k in range(min(m, n)):
        v = reflector(A[k:, k])
        A[k:, k:] -= np.outer(2 * v, v @ A[k:, k:])
        if k < n - 2:
            v = reflector(A[k, k + 1 :])
            A[k:, k + 1 :] -= np.outer(A[k:, k + 1 :] @ v, 2 * v)
            V[:, k + 1 :] -= 2 * np.outer(V[:, k + 1 :] @ v, v)
    return np.triu(np.tril(A[:n], 1)), V


def qr_bidiag_svd_fit(mat: Mat, d: int, *, qr_first: bool = True, max_D: int = 3000, driver_bytes: int = 1 << 28) -> Model:
    """Dense SVD in three steps: tall QR on the cluster, bidiagonal form and its SVD on the driver.

    qr_first=False reduces the whole centred matrix at once where it has ``driver_bytes`` at most; a larger one still
    goes through its QR factor, which has the same singular values and right vectors.
    """
    check_d(d, mat.N, mat.D)
    if mat.D > max_D:
        raise TooWide(f"{mat.D} columns")
    mu = mean_pass(mat)
    if qr_first or 8 * mat.N * mat.D > driver_bytes:
        A = tall_r(mat, mu)
    else:
        rows = row_pass(mat, lambda b: {"y": b.dense()}, "row_id long, y array<double>", dense=True).toArrow()
        A, at = np.tile(-mu, (mat.N, 1)), 0
        for c in rows["y"].chunks:
            A[at : at + len(c)] += c.flatten().to_numpy(zero_copy_only=False).reshape(len(c), mat.D)
            at += len(c)
        del rows
    B, V = bidiagonal(A)
    _, s, vt = np.linalg.svd(B, full_matrices=False)
    return _model((V @ vt.T)[:, :d], s[:d] ** 2 / (mat.N - 1), mu, mat, float((s**2).sum()))


def _ritz(alpha: list[float], beta: list[float]) -> tuple[np.ndarray, np.ndarray]:
    """Values and vectors of the tridiagonal matrix, largest first."""
    lam, S = np.linalg.eigh(np.diag(alpha) + np.diag(beta, 1) + np.diag(beta, -1))
    return lam[::-1], S[:, ::-1]


def lanczos_svd_fit(mat: Mat, d: int, *, center: str = "implicit", steps: int | None = None, tol: float = 1e-3, seed: int = 0, meter: Meter | None = None) -> Model:
    """Lanczos on Yc'Yc with full reorthogonalisation; a pass for each step.

    Runs until the Ritz residual of each of the d values is ``tol`` of the value at most, which bounds the value's own
    relative error, or the space is used up. steps: so many whatever the residuals. The trace has the steps and the
    largest residual.

    center: "implicit" keeps Y sparse, "dense" centres every cell in the task, "none" is the truncated SVD of Y.
    """
    check_d(d, mat.N, mat.D)
    D = mat.D
    mu = mean_pass(mat, meter)
    used = np.zeros(D) if center == "none" else mu
    fixed, steps = steps is not None, min(D, steps or D)
    rng = np.random.default_rng(seed)
    Q, alpha, beta = [rng.standard_normal(D)], [], []
    Q[0] /= np.linalg.norm(Q[0])
    for k in range(steps):
        m = moment_pass(mat, Q[k][:, None], np.array([used @ Q[k]]), meter=meter, center="dense" if center == "dense" else "propagate", mu=used)
        w = m["gyz"][:, 0] - (0 if center == "dense" else used * m["zsum"][0])
        alpha.append(float(w @ Q[k]))
        for _ in range(2):
            for q in Q:
                w = w - (w @ q) * q
        b = float(np.linalg.norm(w))
        lam, S = _ritz(alpha, beta)
        worst = float((b * np.abs(S[-1, :d]) / np.maximum(lam[:d], 1e-300)).max())
        met = not fixed and k + 1 >= d and worst <= tol
        if b < 1e-10 * max(1.0, abs(alpha[0])) or k == steps - 1 or met:
            break
        beta.append(b)
        Q.append(w / b)
    n = len(alpha)
    fit = _model(np.array(Q[:n]).T @ S[:, :d], np.maximum(lam[:d], 0) / (mat.N - 1), used, mat, energy_pass(mat, used, meter))
    fit.trace.append({"steps": n, "residual": worst})
    return fit


def rsvd_fit(mat: Mat, d: int, *, oversample: int = 10, power_iters: int = 0, seed: int = 0, store_q=None, implicit: bool = True, meter: Meter | None = None) -> Model:
    """Randomized SVD with the mean carried beside every product.

    The sketch S = Yc O is orthonormalised by Cholesky of S'S, twice; F = Yc'Q gives the components. store_q
    (DataFrame to DataFrame) writes the N x (d + p) basis between the jobs and reads it back, as the MapReduce rival
    does; else its rows are recomputed in the pass that needs them. implicit=False does not centre.
    """
    check_d(d, mat.N, mat.D)
    D = mat.D
    p = min(d + oversample, D, mat.N)
    mu = mean_pass(mat, meter) if implicit else np.zeros(D)
    E0 = energy_pass(mat, mu, meter)
    O = np.random.default_rng(seed).standard_normal((D, p))

    def small_gram(A):
        return moment_pass(mat, A, mu @ A, meter=meter, cross=False)["gzz"]

    def back(A):
        """Yc'(Yc A): the rival's transposed product."""
        if store_q is not None:
            from .em_variants import _joined_cross, stored_latents

            stored = stored_latents(mat, A, mu @ A, store_q, meter)

            both = Mat(mat.df.join(stored, "row_id"), mat.N, D, mat.layout)
            total, zsum, rows = _joined_cross(both, D, A.shape[1], meter or Meter())
            released(stored)
            return less_outer(total, mu, zsum - (mat.N - rows) * (mu @ A))
        m = moment_pass(mat, A, mu @ A, meter=meter)
        return less_outer(m["gyz"], mu, m["zsum"])

    for _ in range(power_iters):
        O = np.linalg.qr(back(O))[0]
    for _ in range(2):  # twice: the Gram matrix loses half the digits
        G = small_gram(O)
        lam, U = np.linalg.eigh((G + G.T) / 2)
        keep = lam > lam.max() * 1e-12
        O = O @ (U[:, keep] / np.sqrt(lam[keep]))
    F_ = back(O)
    V, s, _ = np.linalg.svd(F_, full_matrices=False)
    return _model(V[:, :d], s[:d] ** 2 / (mat.N - 1), mu, mat, E0)


def rsvd_pca_fit(mat: Mat, d: int, **how) -> Model:
    """The MapReduce rival: implicit centring, its basis stored between jobs (``store_q``), no power iterations."""
    how.setdefault("store_q", written)
    return rsvd_fit(mat, d, **how)
