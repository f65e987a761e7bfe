"""Fits against a dense reference, exact SVD and the hand-made fixture."""

import numpy as np
import pytest

from lowrank_pca.kernels.passes import Meter
from lowrank_pca.matrix.layouts import Mat, checked, pack, unpack
from lowrank_pca.matrix import norms, ops
from lowrank_pca.measure import accuracy
from lowrank_pca.models import baselines, em, em_variants
from lowrank_pca.models.core import NOISE_FLOOR, StopRule, hash_start

F1 = [(0, 0, 1.0), (0, 2, 2.0), (2, 1, 3.0), (3, 0, 1.0), (3, 1, 1.0)]


@pytest.fixture(scope="module")
def small(spark):
    return pack(spark.createDataFrame(F1, "row_id long, col_id int, v double"), 4, 3)


@pytest.fixture(scope="module")
def planted(spark):
    rng = np.random.default_rng(3)
    Y = rng.standard_normal((200, 4)) * 3 @ rng.standard_normal((4, 12)) + rng.standard_normal((200, 12)) * 0.7 + rng.standard_normal(12) * 5
    df = spark.createDataFrame([(i, y.tolist()) for i, y in enumerate(Y)], "row_id long, vec array<double>")
    return Y, Mat(df, 200, 12, "dense").pinned()


def test_micro_fixture(spark, small):
    t = unpack(small)
    mu = em.mean_pass(small)
    assert np.allclose(mu, [0.5, 1, 0.5])
    assert em.energy_pass(small, mu) == pytest.approx(10)
    assert norms.centered_energy(t, 4).first()[0] == pytest.approx(10)
    for kind, want in (("l1", 9), ("induced1", 4), ("induced_inf", 3)):
        assert norms.centered_norm(t, 4, kind).first()[0] == pytest.approx(want)
    fit = baselines.cov_eig_fit(small, 3)
    assert np.allclose(fit.variances, [2.42933071, 0.71102483, 0.1929778])
    for weight, w, nu in (("once", [0.4, 1.2, 0.8], 0.71666667), ("per_row", [0.18181818, 0.54545455, 0.36363636], 0.78030303)):
        m = em.lean_em_fit(small, 1, max_iter=1, init=(np.ones((3, 1)), 1.0), posterior_weight=weight)
        assert np.allclose(m.W[:, 0], w) and m.nu == pytest.approx(nu)
    assert m.trace[0]["loglik"] == pytest.approx(-18.04985112)


def test_all_engines_agree(spark, planted):
    Y, mat = planted
    rng = np.random.default_rng(0)
    start = rng.standard_normal((12, 2)), 0.8
    want = em_variants.em_reference_fit(Y, 2, max_iter=3, W=start[0], nu=start[1])
    for how in ({}, {"merge": "driver"}, {"consolidate": False}, {"noise_term": "pass"}, {"noise_term": "pass", "noise_order": "dense_first"}, {"center": "dense"}, {"emit": "dense"}):
        got = em.lean_em_fit(mat, 2, max_iter=3, init=start, **how)
        assert np.allclose(got.W, want.W, atol=1e-8) and got.nu == pytest.approx(want.nu), how
    rel = em.em_relational_fit(unpack(mat), 200, 12, 2, W=start[0], nu=start[1], max_iter=3)
    assert np.allclose(rel.W, want.W, atol=1e-7)
    wide = em.em_relational_fit(unpack(mat), 200, 12, 2, W=start[0], nu=start[1], max_iter=2, wide=True)
    assert wide.trace[-1]["nu"] == pytest.approx(want.trace[1]["nu"])
    job = em_variants.em_jobwise_fit(mat, 2, max_iter=3, W=start[0], nu=start[1])
    assert np.allclose(job.W, want.W, atol=1e-7)
    twice = em.lean_em_fit(mat, 2, max_iter=3, init=start, center="twice")
    assert not np.allclose(twice.W, want.W, atol=1e-3)


def test_limits_of_the_noise_and_likelihood(spark, planted):
    Y, mat = planted
    lam = np.linalg.eigvalsh(np.cov(Y.T, bias=True))[::-1]
    once = em.lean_em_fit(mat, 4, stop=StopRule(60, tol=1e-12), merge="driver")
    # the covariance term that enters once leaves nu d / (N D) beside the discarded eigenvalues' share
    assert once.nu == pytest.approx(lam[4:].sum() / (12 - 4 / 200), rel=1e-4)
    row = em.lean_em_fit(mat, 4, stop=StopRule(40, tol=1e-12), merge="driver", posterior_weight="per_row")
    assert row.nu == pytest.approx(lam[4:].mean(), rel=1e-2)
    ll = [t["loglik"] for t in row.trace]
    assert all(b >= a - 1e-6 * abs(a) for a, b in zip(ll, ll[1:]))
    exact = np.linalg.svd(Y - Y.mean(0), full_matrices=False)[2][:4].T
    assert accuracy.subspace_gap(once.W, exact) > 1 - 1e-6


def test_baselines_match_svd(spark, planted):
    Y, mat = planted
    s, vt = np.linalg.svd(Y - Y.mean(0), full_matrices=False)[1:]
    fits = [
        baselines.cov_eig_fit(mat, 3), baselines.cov_eig_builtin(mat, 3), baselines.gram_eig_fit(mat, 3), baselines.qr_bidiag_svd_fit(mat, 3), baselines.qr_bidiag_svd_fit(mat, 3, qr_first=False),
        baselines.lanczos_svd_fit(mat, 3), baselines.lanczos_svd_fit(mat, 3, center="dense"), baselines.rsvd_fit(mat, 3, power_iters=2), baselines.rsvd_pca_fit(mat, 3),
    ]
    for fit in fits:
        assert np.allclose(fit.variances, s[:3] ** 2 / 199, rtol=1e-6)
        assert accuracy.subspace_gap(fit.W, vt[:3].T) > 1 - 1e-8
        assert accuracy.invariants(fit)["orthonormal"] < 1e-8
    with pytest.raises(MemoryError):
        baselines.cov_eig_fit(mat, 3, max_D=10)


def test_missing_and_mixture_reduce_to_per_row(spark, planted):
    Y, mat = planted
    start = np.random.default_rng(1).standard_normal((12, 2)), 0.7
    want = em.lean_em_fit(mat, 2, max_iter=3, init=start, posterior_weight="per_row")
    got = em_variants.em_missing_fit(mat, 2, max_iter=3, W=start[0], nu=start[1])
    assert np.allclose(got.W, want.W, atol=1e-6)
    parts = em_variants.em_mixture_fit(mat, 2, 1, max_iter=30)
    assert parts[0][0] == pytest.approx(1)
    assert parts[0][1].nu == pytest.approx(em.lean_em_fit(mat, 2, max_iter=60, posterior_weight="per_row", merge="driver").nu, rel=0.05)


def test_edges(spark, small):
    with pytest.raises(ValueError):
        em.lean_em_fit(small, 4)
    empty = Mat(spark.createDataFrame([], "row_id long, idx array<int>, val array<double>"), 5, 3)
    m = em.lean_em_fit(empty, 1, max_iter=2)
    assert m.nu == NOISE_FLOOR and np.allclose(m.mu, 0)
    twice = checked(spark.createDataFrame([(0, 0, 1.0), (0, 0, 2.0), (1, 1, 0.0)], "row_id long, col_id int, v double"))
    assert [tuple(r) for r in twice.collect()] == [(0, 0, 3.0)]
    with pytest.raises(Exception, match="null"):
        checked(spark.createDataFrame([(0, 0, None)], "row_id long, col_id int, v double")).collect()


def test_partitions_do_not_matter_and_bytes_add_up(spark, planted):
    _, mat = planted
    start = np.ones((12, 2)) * np.arange(1, 3), 0.7
    a = em.lean_em_fit(mat, 2, max_iter=2, init=start)
    b = em.lean_em_fit(Mat(mat.df.repartition(7), 200, 12, "dense"), 2, max_iter=2, init=start)
    assert np.allclose(a.W, b.W, atol=1e-8)
    meter = Meter()
    one = Mat(mat.df.coalesce(1), 200, 12, "dense")
    em.moment_pass(one, np.ones((12, 2)), np.zeros(2), meter=meter, emit="dense")
    assert meter.total("bytes_task") == (12 * 2 + 4 + 2 + 1) * 8


def test_smart_start_saves_iterations(spark, planted):
    _, mat = planted
    cold = em.lean_em_fit(mat, 4, max_iter=1, seed=5)
    warm = em.lean_em_fit(mat, 4, max_iter=1, seed=5, init="smart", fraction=0.3)
    assert accuracy.recon_error(mat, warm, norm="fro") < accuracy.recon_error(mat, cold, norm="fro")


def test_products_agree(spark, small):
    t = unpack(small)
    x = spark.createDataFrame([(i, [float(i + 1), 2.0]) for i in range(4)], "row_id long, z array<double>")
    rows = sorted(map(tuple, ops.t_times_rows(t, x).collect()))
    assert rows == sorted(map(tuple, ops.t_times_join(t, x).collect()))


def test_wide_fit_returns_its_loadings(spark):
    from lowrank_pca.plans import planner

    D = 1_200_000
    t = spark.range(60).selectExpr("id % 20 as row_id", "cast(id * 19997 as int) as col_id", "1.0D + id % 3 as v")
    wide = em.em_relational_fit(t, 20, D, 1, nu=0.5, max_iter=1, wide=True)
    got = wide.loadings.selectExpr("count(*)", "count(distinct col_id)", "count(w0)", "sum(abs(w0))").first()
    assert got[0] == got[1] == got[2] == D and got[3] > 0
    small = t.selectExpr("row_id", "cast(row_id % 7 as int) as col_id", "v").groupBy("row_id", "col_id").sum("v").toDF("row_id", "col_id", "v")
    a = em.em_relational_fit(small, 20, 9, 2, nu=0.5, max_iter=2, wide=True)
    b = em.em_relational_fit(small, 20, 9, 2, W=hash_start(9, 2), nu=0.5, max_iter=2)
    rows = a.loadings.orderBy("col_id").collect()
    assert np.allclose([[r["w0"], r["w1"]] for r in rows], b.W) and np.allclose([r["mean"] for r in rows], b.mu) and a.nu == pytest.approx(b.nu)
    planned = planner.fit(pack(small, 20, 9), 2, planner.Budget(broadcast=1, driver=1), max_iter=1)
    assert planned.loadings.count() == 9


@pytest.mark.parametrize("name", ["lanczos_dense_w4", "leanem_w4"])
def test_registered_fits_run_until_they_have_their_components(spark, name):
    """Lanczos: each variance within 0.1 %; lean EM: 95 % of the variance that ten components can have."""
    from lowrank_pca.matrix import ingest
    from lowrank_pca.workloads import fits

    sf = "/root/testdata/sf0.01"
    got = fits.FITTED[name](spark, sf)[1].variances
    ideal = baselines.cov_eig_fit(ingest.embeddings(spark, sf), 10).variances
    assert got == pytest.approx(ideal, rel=1e-3) if name.startswith("lanczos") else got.sum() >= 0.95 * ideal.sum()
