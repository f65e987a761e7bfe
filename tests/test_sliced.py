"""Fits whose loadings lie in a file, held against those in memory."""

from __future__ import annotations

import numpy as np

from lowrank_pca.matrix.layouts import Mat
from lowrank_pca.measure import accuracy, experiments
from lowrank_pca.models import baselines, em, sliced
from lowrank_pca.models.core import hash_start
from lowrank_pca.workloads import catalog


def _mat(spark, values=False):
    rng = np.random.default_rng(3)
    rows = [(i, sorted(rng.choice(90, rng.integers(1, 12), replace=False).tolist())) for i in range(140)]
    if values:
        return Mat(spark.createDataFrame([(i, j, rng.normal(size=len(j)).tolist()) for i, j in rows], "row_id long, idx array<int>, val array<double>"), 143, 90)
    return Mat(spark.createDataFrame(rows, "row_id long, idx array<int>"), 143, 90, "binary")


def test_sliced_fit_is_the_fit_in_memory(spark):
    for mat in (_mat(spark), _mat(spark, True)):
        start = hash_start(90, 7), 0.5
        a, b = em.lean_em_fit(mat, 7, max_iter=3, init=start), sliced.lean_em_fit(mat, 7, max_iter=3, init=start, limit=8 * 90 * 2)
        assert len(b.W.parts) == 4
        for x, y in zip(a.trace, b.trace):
            assert abs(x["nu"] - y["nu"]) < 1e-12 and abs(x["loglik"] - y["loglik"]) < 1e-6
        assert np.allclose(a.W, np.hstack([rows for rows in (b.W[k] for k in range(4))]), atol=1e-9)
        a, b = em.finalize(a, mat), sliced.finalize(b, mat)
        assert np.allclose(a.variances, b.variances) and np.abs(b.W.gram() - np.eye(7)).max() < 1e-12
        assert abs(sliced.captured(mat, b) - a.variances.sum() * 142) < 1e-9
        rows, absent = sliced.sampled_rows(mat, 1.1)
        assert len(rows) == 140 and abs(sliced.recon_error(b, rows, absent / 1.1) - accuracy.recon_error(mat, a)) < 1e-9
        best = sliced.sketched(mat, b.mu, b.E0, 7, start=np.random.default_rng(0).standard_normal((90, 17)), limit=8 * 90 * 6)
        same = baselines.rsvd_fit(mat, 7, power_iters=4)
        assert np.allclose(best.variances, same.variances) and abs(sliced.recon_error(best, rows, absent / 1.1) - accuracy.recon_error(mat, same)) < 1e-8


def test_full_vocabulary_by_slices(spark, monkeypatch):
    at = "/root/testdata/sf0.001"
    whole = catalog.queries()["leanem_full_w2"](spark, at).collect()
    monkeypatch.setattr(sliced, "SLICE", 1 << 22)
    monkeypatch.setattr(baselines, "rsvd_fit", None)
    monkeypatch.setattr(em, "lean_em_fit", None)
    assert catalog.queries()["leanem_full_w2"](spark, at).collect() == whole


def test_times_by_columns_with_loadings_in_a_file(spark, monkeypatch):
    monkeypatch.setattr(sliced, "SLICE", 8 * 90)
    monkeypatch.setattr(em, "lean_em_fit", None)
    got = experiments.time_and_memory_by_columns(_mat(spark), 3, (90,))
    assert [(r["method"], r["status"]) for r in got] == [("lean_em", "ok"), ("covariance", "ok")]
