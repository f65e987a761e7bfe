"""The comparisons: methods side by side on one matrix, ablations, growth with rows, columns, tasks, and bytes moved.

Every function takes matrices and gives plain rows; times are wall clock and so differ from run to run.
"""

from __future__ import annotations

import time
import tracemalloc
from collections.abc import Callable

import numpy as np

from ..kernels.passes import Meter
from ..matrix.layouts import Mat
from ..models import baselines, em, em_variants, sliced
from ..models.core import Model, StopRule, random_start
from . import accuracy, cost

METHODS = ("lean_em", "builtin_covariance", "randomized_svd", "job_wise")
TARGET = 95.0
MOST = 10


def capped(mat: Mat, d: int) -> int:
    return max(1, min(d, mat.N - 1, mat.D))


def ideal(mat: Mat, d: int, *, sample: float | None = None, iters: int = 12) -> float:
    """Error of the exact solution where the columns are few, else after many iterations."""
    fit = baselines.cov_eig_fit(mat, d) if mat.D <= 2000 else em.lean_em_fit(mat, d, max_iter=iters)
    return accuracy.recon_error(mat, fit, sample=sample)


def em_race(mat: Mat, d: int, best: float, *, sample: float | None = None, target: float = TARGET, max_iter: int = MOST, **how) -> dict:
    """Lean EM until its error is ``target`` % of the ideal: seconds without the time that measuring takes."""
    meter, began, spent = Meter(), time.perf_counter(), [0.0]
    rows: list[dict] = []

    def watch(model: Model) -> dict:
        stopped = time.perf_counter()
        e = accuracy.recon_error(mat, model, sample=sample)
        row = {"err": e, "pct_ideal": accuracy.percent_of_ideal(e, best), "since_start": stopped - began - spent[0]}
        spent[0] += time.perf_counter() - stopped
        rows.append(row)
        return row

    fit = em.lean_em_fit(mat, d, stop=StopRule(max_iter, target_pct=target), watch=watch, meter=meter, **how)
    return {"status": "ok", "seconds": rows[-1]["since_start"], "iterations": len(rows), "pct_ideal": rows[-1]["pct_ideal"], "trace": rows, "meter": meter, "model": fit}


def rival_race(mat: Mat, d: int, best: float, *, sample: float | None = None, target: float = TARGET, most: int = 4, **how) -> dict:
    """Randomized SVD with its basis stored, its sketch repeated once more until the target: seconds of all runs, as a
    run tells only at its end whether it was enough."""
    rows, meter, seconds = [], Meter(), 0.0
    for power in range(most):
        began = time.perf_counter()
        fit = baselines.rsvd_pca_fit(mat, d, power_iters=power, meter=meter, **how)
        seconds += time.perf_counter() - began
        e = accuracy.recon_error(mat, fit, sample=sample)
        rows.append({"err": e, "pct_ideal": accuracy.percent_of_ideal(e, best), "since_start": seconds})
        if rows[-1]["pct_ideal"] >= target:
            break
    return {"status": "ok", "seconds": seconds, "iterations": len(rows), "pct_ideal": rows[-1]["pct_ideal"], "trace": rows, "meter": meter, "model": fit}


def timed(fit: Callable[[], Model], mat: Mat, best: float, sample: float | None) -> dict:
    """One run of a method that has no iterations; one that refuses the size is recorded as failed."""
    began = time.perf_counter()
    try:
        model = fit()
    except MemoryError:
        return {"status": "fail", "seconds": None, "iterations": 0, "pct_ideal": None}
    took = time.perf_counter() - began
    return {"status": "ok", "seconds": took, "iterations": 1, "pct_ideal": accuracy.percent_of_ideal(accuracy.recon_error(mat, model, sample=sample), best)}


def compare(mat: Mat, d: int, methods: tuple[str, ...] = METHODS, *, sample: float | None = None, seed: int = 0) -> list[dict]:
    """Each method on one matrix, with as many components."""
    d = capped(mat, d)
    best, out, lean = ideal(mat, d, sample=sample), [], None
    for name in methods:
        if name == "lean_em":
            got = lean = em_race(mat, d, best, sample=sample, seed=seed)
        elif name == "builtin_covariance":
            got = timed(lambda: baselines.cov_eig_builtin(mat, d), mat, best, sample)
        elif name == "randomized_svd":
            got = rival_race(mat, d, best, sample=sample, seed=seed)
        else:  # the same iterations as lean EM, job by job
            rounds = lean["iterations"] if lean else 3
            W, nu = random_start(mat.D, d, seed)
            got = timed(lambda: em_variants.em_jobwise_fit(mat, d, max_iter=rounds, W=W, nu=nu), mat, best, sample) | {"iterations": rounds}
        out.append({"method": name, "n_rows": mat.N, "n_cols": mat.D, "components": d} | {k: got[k] for k in ("status", "seconds", "iterations", "pct_ideal")})
    return out


def _took(run: Callable[[], object]) -> tuple[float, object]:
    began = time.perf_counter()
    out = run()
    return time.perf_counter() - began, out


def ablation(mat: Mat, d: int, seed: int = 0) -> list[dict]:
    """Each of three choices against its opposite, on one operand: seconds, their ratio, and whether results agree."""
    d = capped(mat, d)
    W, nu = random_start(mat.D, d, seed)
    mu = em.mean_pass(mat)
    B, zbar = Model(W, nu, mu, mat.N).projector()
    em.moment_pass(mat, B, zbar)  # the first pass also builds what is pinned
    lean_s, lean = _took(lambda: em.moment_pass(mat, B, zbar))
    dense_s, dense = _took(lambda: em.moment_pass(mat, B, zbar, center="dense", mu=mu))
    stored_s, stored = _took(lambda: em_variants.gzz_from_stored(mat, B, zbar))
    fast_s, fast = _took(lambda: em.energy_pass(mat, mu))
    slow_s, slow = _took(lambda: em.energy_pass(mat, mu, dense=True))
    same = lambda a, b: bool(np.allclose(a, b, rtol=1e-6, atol=1e-6 * (np.abs(a).max() if np.size(a) else 1)))
    rows = [("mean_propagation", lean_s, dense_s, same(lean["gzz"], dense["gzz"])), ("recomputed_latents", lean_s, stored_s, same(lean["gzz"], stored)), ("sparse_energy", fast_s, slow_s, same(fast, slow))]
    return [{"what": w, "seconds_with": a, "seconds_without": b, "ratio": cost.ratio(b, a), "same": ok} for w, a, b, ok in rows]


def speedup_by_tasks(mat: Mat, d: int, tasks: tuple[int, ...] = (1, 2, 4, 8)) -> list[dict]:
    """One iteration on the matrix dealt to 1, 2, 4, ... tasks that run at once."""
    d, times = capped(mat, d), {}
    for n in tasks:
        own = Mat(mat.df.repartition(n, "row_id"), mat.N, mat.D, mat.layout).pinned()
        own.df.count()
        mu = em.mean_pass(own)
        W, nu = random_start(mat.D, d)
        B, zbar = Model(W, nu, mu, mat.N).projector()
        times[n] = min(_took(lambda: em.moment_pass(own, B, zbar))[0] for _ in range(2))  # noqa: B023
        own.df.unpersist()
    return [{"tasks": n, "seconds": times[n], "speedup": s} for n, s in cost.speedup(times).items()]


def time_by_rows(mat: Mat, d: int, shares: tuple[float, ...] = (0.01, 0.03, 0.1, 0.3, 1.0)) -> list[dict]:
    """Seconds to the target on nested row samples, lean EM and its rival."""
    out = []
    for share in shares:
        own = (mat if share >= 1 else mat.sampled(share)).pinned()
        k = capped(own, d)
        best = ideal(own, k)
        for name, race in (("lean_em", em_race), ("randomized_svd", rival_race)):
            got = race(own, k, best)
            out.append({"share": share, "n_rows": own.N, "method": name, "seconds": got["seconds"], "pct_ideal": got["pct_ideal"]})
        if share < 1:
            own.df.unpersist()
    return out


def time_and_memory_by_columns(mat: Mat, d: int, columns: tuple[int, ...], max_D: int = 6000) -> list[dict]:
    """Seconds and the driver's memory on the first columns: two iterations of lean EM and the covariance method. Loadings
    that the driver should not hold lie in a file (``models.sliced``).

    array_mb: largest sum of the driver's Python allocations; peak_mb: resident memory with the JVM, which never shrinks.
    """
    out = []
    for D in columns:
        own = mat.columns_below(D).pinned()
        own.df.count()
        k = capped(own, d)
        lean = sliced if sliced.too_tall(D, k) else em
        for name, run in (("lean_em", lambda: lean.lean_em_fit(own, k, max_iter=2)), ("covariance", lambda: baselines.cov_eig_fit(own, k, max_D=max_D))):  # noqa: B023
            tracemalloc.start()
            try:
                with cost.DriverMemoryProbe(0.2) as probe:
                    seconds, _ = _took(run)
                status = "ok"
            except MemoryError:
                seconds, status = None, "fail"
            held = tracemalloc.get_traced_memory()[1] / 1e6
            tracemalloc.stop()
            out.append({"columns": D, "method": name, "status": status, "seconds": seconds, "array_mb": held, "peak_mb": probe.peak_mb})
        own.df.unpersist()
    return out


def bytes_by_method(mat: Mat, d: int, iters: int = 2) -> list[dict]:
    """What each method hands on between its phases: task output, broadcasts, files, and what Spark shuffled."""
    spark, d = mat.df.sparkSession, capped(mat, d)
    W, nu = random_start(mat.D, d)
    runs = {
        "lean_em": lambda m: em.lean_em_fit(mat, d, max_iter=iters, init=(W, nu), meter=m),
        "randomized_svd": lambda m: baselines.rsvd_pca_fit(mat, d, meter=m),
        "job_wise": lambda m: em_variants.em_jobwise_fit(mat, d, max_iter=iters, W=W, nu=nu, meter=m),
    }
    out = []
    for name, run in runs.items():
        meter, before = Meter(), cost.shuffled(spark)
        run(meter)
        row = {k: int(meter.total(k)) for k in ("bytes_task", "bytes_broadcast", "bytes_stored")}
        out.append({"method": name} | row | {"bytes_shuffle": cost.shuffled(spark) - before, "jobs": meter.jobs})
    return out


def growth_by_job(small: Mat, large: Mat, d: int) -> list[dict]:
    """Per job of lean EM and of the rival, task output and seconds on the larger matrix over those on the smaller."""
    out = []
    for method, k in (("lean_em", 0), ("randomized_svd", 1)):
        jobs = []
        for mat in (small, large):
            meter, rank = Meter(), capped(small, d)
            (em.lean_em_fit(mat, rank, max_iter=1, meter=meter) if k == 0 else baselines.rsvd_pca_fit(mat, rank, meter=meter))
            sums: dict[str, list] = {}
            for j in meter.jobs:
                have = sums.setdefault(j["job"], [0, 0.0])
                have[0] += j["bytes_task"]
                have[1] += j["seconds"]
            jobs.append(sums)
        out += [{"method": method, "job": j, "bytes_growth": cost.ratio(jobs[1][j][0], jobs[0][j][0]), "time_growth": cost.ratio(jobs[1][j][1], jobs[0][j][1])} for j in jobs[0] if j in jobs[1]]
    return out


def smart_start_overhead(mat: Mat, d: int, fraction: float = 0.1) -> list[dict]:
    """Seconds that the start on a sample takes, and iterations and seconds to the target with and without it."""
    d = capped(mat, d)
    best = ideal(mat, d)
    seconds, start = _took(lambda: em.smart_start(mat, d, fraction=fraction))
    cold, warm = em_race(mat, d, best), em_race(mat, d, best, init=start)
    return [{"start": n, "start_seconds": s, "iterations": r["iterations"], "seconds": s + r["seconds"], "first_pct": r["trace"][0]["pct_ideal"], "pct_ideal": r["pct_ideal"]} for n, s, r in (("random", 0.0, cold), ("smart", seconds, warm))]
