"""Lean EM: the latent linear-Gaussian model with means kept apart, latent rows recomputed, one pass an iteration."""

from __future__ import annotations

import time

import numpy as np

from ..kernels.passes import Meter, sum_pass
from ..matrix.layouts import Mat
from ..session import released
from .core import NOISE_FLOOR, Model, StopRule, WideModel, check_d, finished, less_outer, log_likelihood, random_start, solve_right


def mean_pass(mat: Mat, meter: Meter | None = None, merge: str = "keyed") -> np.ndarray:
    D = mat.D

    def step(b, s):
        cols, sums = b.t_times(np.ones((b.n, 1)))
        s.add("sum", sums, cols, (D, 1))

    got = sum_pass(mat, step, {"sum": D}, job="mean", meter=meter, merge=merge, across=1)
    return got.get("sum", np.zeros((D, 1)))[:, 0] / mat.N


def energy_pass(mat: Mat, mu: np.ndarray, meter: Meter | None = None, dense: bool = False, merge: str = "keyed") -> float:
    """Squared Frobenius norm of the centred matrix; rows that are not there add the means' energy too."""
    shared = mat.df.sparkSession.sparkContext.broadcast(mu)

    def step(b, s):
        m = shared.value
        s.add("e", float(((b.dense() - m) ** 2).sum()) if dense else b.energy(m))
        s.add("rows", b.n)

    got = sum_pass(mat, step, {"e": 1, "rows": 1}, job="energy", meter=meter, merge=merge, sent=mu.nbytes, dense=dense)
    shared.destroy()
    rows = float(got["rows"][0, 0]) if "rows" in got else 0.0
    return float(got["e"][0, 0] if "e" in got else 0.0) + (mat.N - rows) * float(mu @ mu)


def moment_pass(mat: Mat, B: np.ndarray, zbar: np.ndarray, *, meter: Meter | None = None, merge: str = "keyed", emit: str = "touched", consolidate: bool = True, center: str = "propagate", mu: np.ndarray | None = None, cross: bool = True) -> dict[str, np.ndarray]:
    """gzz, gyz and zsum over all N rows; latent rows live only inside the block.

    cross=False leaves gyz out, for callers that need none. consolidate=False runs a pass for each moment. center="dense" subtracts the means cell by cell first, and
    "twice" takes the mean's image off a second time: ablations.
    """
    D, d = B.shape
    shared = mat.df.sparkSession.sparkContext.broadcast((B, zbar, mu))

    def stepper(what):
        def step(b, s):
            B_, zbar_, mu_ = shared.value
            if center == "dense":
                y = b.dense() - mu_
                z = y @ B_
                if "gyz" in what:
                    s.add("gyz", y.T @ z, np.arange(D), (D, d))
            else:
                z = b.times(B_) - zbar_ * (2 if center == "twice" else 1)
                if "gyz" in what:
                    cols, sums = b.t_times(z)
                    s.add("gyz", sums, cols, (D, d))
            if "gzz" in what:
                s.add("gzz", z.T @ z)
                s.add("zsum", z.sum(0))
                s.add("rows", b.n)

        return step

    heights = {"gzz": d, "zsum": 1, "rows": 1, "gyz": D}
    out: dict[str, np.ndarray] = {}
    if not cross:
        heights.pop("gyz")
    for what in (("gzz",),) if not cross else (("gzz", "gyz"),) if consolidate else (("gzz",), ("gyz",)):
        out |= sum_pass(mat, stepper(what), heights, job="+".join(what), meter=meter, merge=merge, emit=emit, sent=B.nbytes + zbar.nbytes, dense=center == "dense", across=d)
    shared.destroy()  # else its files stay on every node until the driver collects its garbage
    if cross:
        out.setdefault("gyz", np.zeros((D, d)))
    missing = mat.N - float(out["rows"][0, 0] if "rows" in out else 0)
    z0 = -zbar
    out["gzz"] = out.get("gzz", np.zeros((d, d))) + missing * np.outer(z0, z0)
    out["zsum"] = out.get("zsum", np.zeros((1, d)))[0] + missing * z0
    return out


def cross_term_pass(mat: Mat, B: np.ndarray, zbar: np.ndarray, W: np.ndarray, mu: np.ndarray, *, order: str = "small_first", meter: Meter | None = None, merge: str = "keyed") -> float:
    """Sum of z W' yc' over all rows. small_first: W'y is a d-vector; dense_first: W z is a D-vector of each row."""
    shared = mat.df.sparkSession.sparkContext.broadcast((B, zbar, W, mu @ W))

    def step(b, s):
        B_, zbar_, W_, image = shared.value
        z = b.times(B_) - zbar_
        if order == "small_first":
            t = (z * (b.times(W_) - image)).sum()
        else:
            full = z @ W_.T
            t = (full * b.dense()).sum() - (z @ image).sum()
        s.add("t", float(t))
        s.add("rows", b.n)

    got = sum_pass(mat, step, {"t": 1, "rows": 1}, job="cross_term", meter=meter, merge=merge, sent=B.nbytes + W.nbytes, dense=order == "dense_first")
    shared.destroy()
    rows = float(got["rows"][0, 0]) if "rows" in got else 0
    return float(got["t"][0, 0] if "t" in got else 0) + (mat.N - rows) * float(zbar @ (mu @ W))


def lean_em_fit(mat: Mat, d: int, *, stop: StopRule | None = None, max_iter: int = 10, seed: int = 0, init: tuple | str = "random", fraction: float = 0.1, noise_term: str = "fused", posterior_weight: str = "once", merge: str = "keyed", emit: str = "touched", consolidate: bool = True, noise_order: str = "small_first", center: str = "propagate", mu: np.ndarray | None = None, meter: Meter | None = None, watch=None) -> Model:
    """Fits d components.

    init: "random", "smart" (a fit on a row sample first) or (W, nu). noise_term: "fused" gets the noise from the
    cross moment, "pass" from a second pass over the data. posterior_weight: the posterior covariance enters the
    latent moment "once" or "per_row" (maximum likelihood). mu: means to use instead of the data's. watch(model)
    may return numbers for the trace, such as pct_ideal for the stop rule.
    """
    check_d(d, mat.N, mat.D)
    stop, meter = stop or StopRule(max_iter), meter if meter is not None else Meter()
    own_mean = mu is None
    mu = mean_pass(mat, meter, merge) if own_mean else mu
    E0 = energy_pass(mat, mu, meter, merge=merge)
    if init == "smart":
        init = smart_start(mat, d, fraction=fraction, seed=seed, mu=mu, posterior_weight=posterior_weight)
    W, nu = random_start(mat.D, d, seed) if init == "random" else init
    model = Model(W, nu, mu, mat.N)
    while True:
        began, before = time.perf_counter(), len(meter.jobs)
        B, zbar = model.projector()
        K = model.W.T @ model.W + model.nu * np.eye(d)
        m = moment_pass(mat, B, zbar, meter=meter, merge=merge, emit=emit, consolidate=consolidate, center=center, mu=mu)
        gyz = m["gyz"] if center == "dense" else less_outer(m["gyz"], mu, m["zsum"])  # zero unless mu is not the rows' own mean
        loglik = log_likelihood(mat.N, E0, model.W, model.nu, K @ m["gzz"] @ K)
        gzz = m["gzz"] + model.nu * np.linalg.inv(K) * (mat.N if posterior_weight == "per_row" else 1)
        W = solve_right(gyz, gzz)
        t3 = float((W * gyz).sum()) if noise_term == "fused" else cross_term_pass(mat, B, zbar, W, mu, order=noise_order, meter=meter, merge=merge)
        t2 = float(np.trace(gzz @ W.T @ W))
        nu = max((E0 + t2 - 2 * t3) / (mat.N * mat.D), NOISE_FLOOR)
        own = meter.jobs[before:]
        entry = {"iter": len(model.trace) + 1, "nu": nu, "loglik": loglik, "seconds": time.perf_counter() - began, "bytes_task": sum(j["bytes_task"] for j in own), "bytes_broadcast": sum(j["bytes_broadcast"] for j in own)}
        model = Model(W, nu, mu, mat.N, [*model.trace, entry])
        if watch is not None:
            entry |= watch(model)
        if stop.done(model.trace):
            return model


def smart_start(mat: Mat, d: int, *, fraction: float = 0.1, iters: int = 10, seed: int = 0, mu: np.ndarray | None = None, posterior_weight: str = "once") -> tuple[np.ndarray, float]:
    """(W, nu) of a fit on a hash sample of the rows, centred by the whole matrix's means; the state is D x d only."""
    mu = mean_pass(mat) if mu is None else mu
    sample = mat.sampled(fraction, seed)
    if sample.N <= d:
        return random_start(mat.D, d, seed)
    sample = sample.pinned()
    small = lean_em_fit(sample, d, max_iter=iters, seed=seed, mu=mu, posterior_weight=posterior_weight)
    sample.df.unpersist()
    return small.W, small.nu


def finalize(model: Model, mat: Mat, meter: Meter | None = None) -> Model:
    """Ordered orthonormal components with their variances (over N - 1): one pass with the basis of the span."""
    Q = model.basis()
    m = moment_pass(mat, Q, model.mu @ Q, meter=meter)
    lam, V = np.linalg.eigh(m["gzz"] / max(mat.N - 1, 1))
    order = np.argsort(lam)[::-1]
    return finished(Model(Q @ V[:, order], model.nu, model.mu, mat.N, model.trace, np.maximum(lam[order], 0)))


def em_relational_fit(triples, N: int, D: int, d: int, *, W=None, nu: float, max_iter: int = 3, posterior_weight: str = "once", wide: bool = False, stage=None, seed: int = 1) -> Model | WideModel:
    """The iteration as joins and aggregations on triples (row_id, col_id, v).

    wide=False broadcasts the loadings, D x d numbers that the caller has checked. wide=True keeps them a DataFrame joined by shuffle, for loadings beyond a
    node's memory, and returns them as one, whatever D: only d x d numbers reach the driver, each loading row is
    updated where it lies, and ``stage`` (DataFrame to DataFrame, such as a written table) cuts the lineage after every
    iteration. W: the start as D x d numbers, as a DataFrame (col_id, w0, w1, ...), or None for ``ops.start_value``
    of ``seed``, made where it lies.
    """
    from pyspark.sql import functions as F

    from ..matrix.ops import column_means, start_value

    spark = triples.sparkSession
    check_d(d, N, D)
    means = column_means(triples, N)
    names = [f"w{k}" for k in range(d)]
    if W is None:
        start = spark.range(D).select(F.col("id").cast("int").alias("col_id"))
        start = start.select("col_id", *[start_value(F.col("col_id"), F.lit(k), seed).alias(n) for k, n in enumerate(names)])
    else:
        start = W if hasattr(W, "columns") else spark.createDataFrame([(j, *map(float, W[j])) for j in range(D)], "col_id int, " + ", ".join(f"{n} double" for n in names))
    load = start.join(means, "col_id", "left").withColumn("mean", F.coalesce("mean", F.lit(0.0)))
    q = load.agg(F.sum(F.col("mean") * F.col("mean"))).first()[0]
    fix = triples.join(means, "col_id").agg(F.sum(F.col("v") * F.col("v") - 2 * F.col("v") * F.col("mean"))).first()[0]
    E0 = fix + N * q
    trace, kept = [], []
    for it in range(1, max_iter + 1):
        dots = load.agg(*[F.sum(F.col(a) * F.col(b)).alias(f"{a}_{b}") for i, a in enumerate(names) for b in names[i:]], *[F.sum(F.col("mean") * F.col(a)).alias(f"m_{a}") for a in names]).first()
        K = np.array([[dots[f"w{min(i, j)}_w{max(i, j)}"] for j in range(d)] for i in range(d)]) + nu * np.eye(d)
        inv = np.linalg.inv(K)
        zbar = np.array([dots[f"m_{a}"] for a in names]) @ inv
        side = load if wide else F.broadcast(load)
        u = triples.join(side, "col_id").groupBy("row_id").agg(*[F.sum(F.col("v") * F.col(a)).alias(a) for a in names])
        z = u.select("row_id", *[(sum(F.col(a) * float(inv[i, k]) for i, a in enumerate(names)) - float(zbar[k])).alias(f"z{k}") for k in range(d)])
        z = stage(z) if stage else z.persist()
        s = z.agg(F.count("*").alias("n"), *[F.sum(f"z{k}").alias(f"s{k}") for k in range(d)], *[F.sum(F.col(f"z{i}") * F.col(f"z{j}")).alias(f"g{i}_{j}") for i in range(d) for j in range(i, d)]).first()
        gzz = np.array([[s[f"g{min(i, j)}_{max(i, j)}"] for j in range(d)] for i in range(d)]) + (N - s["n"]) * np.outer(zbar, zbar)
        zsum = np.array([s[f"s{k}"] for k in range(d)]) - (N - s["n"]) * zbar
        gzz = gzz + nu * inv * (N if posterior_weight == "per_row" else 1)
        ginv = np.linalg.inv(gzz)
        g = triples.join(z, "row_id").groupBy("col_id").agg(*[F.sum(F.col("v") * F.col(f"z{k}")).alias(f"g{k}") for k in range(d)])
        g = load.select("col_id", "mean").join(g, "col_id", "left").select("col_id", "mean", *[(F.coalesce(f"g{k}", F.lit(0.0)) - F.col("mean") * float(zsum[k])).alias(f"g{k}") for k in range(d)])
        new = g.select("col_id", "mean", *[f"g{k}" for k in range(d)], *[sum(F.col(f"g{i}") * float(ginv[i, k]) for i in range(d)).alias(names[k]) for k in range(d)])
        new = stage(new) if stage else new.persist()
        t3 = new.agg(F.sum(sum(F.col(f"g{k}") * F.col(names[k]) for k in range(d)))).first()[0]
        nu = max((E0 - t3) / (N * D), NOISE_FLOOR)
        load = new.select("col_id", "mean", *names)
        trace.append({"iter": it, "nu": nu})
        released(z, *kept)  # the loadings of the last iteration are all that the next one reads
        kept = [new]
    if wide:
        return WideModel(load, nu, N, D, d, trace)
    rows = load.orderBy("col_id").collect()
    return Model(np.array([[r[n] for n in names] for r in rows]), nu, np.array([r["mean"] for r in rows]), N, trace)
