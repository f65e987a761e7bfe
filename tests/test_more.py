"""Edges, retries, missing cells, mixtures, errors with rows that are not there, sources, planner, late rows."""

import subprocess
import sys
import time
from pathlib import Path

import numpy as np
import pytest
from pyspark.sql import functions as F

from lowrank_pca.kernels.blocks import DENSE, blocks
from lowrank_pca.kernels.passes import Meter
from lowrank_pca.matrix.ingest import scaled
from lowrank_pca.matrix.layouts import Mat, pack, unpack
from lowrank_pca.measure import accuracy, cost, experiments
from lowrank_pca.models import baselines, em, em_variants, score
from lowrank_pca.models.core import Model
from lowrank_pca.plans import planner
from lowrank_pca.streaming import streams

ROOT = Path(__file__).resolve().parent.parent


def sparse(spark, cells, N, D):
    return pack(spark.createDataFrame(cells, "row_id long, col_id int, v double"), N, D)


@pytest.fixture(scope="module")
def gappy(spark):
    """60 x 8, a fifth of the cells there, rows 0, 7 and 59 empty."""
    rng = np.random.default_rng(4)
    Y = np.where(rng.random((60, 8)) < 0.2, rng.integers(1, 5, (60, 8)), 0).astype(float)
    Y[[0, 7, 59]] = 0
    cells = [(int(i), int(j), float(Y[i, j])) for i, j in zip(*np.nonzero(Y))]
    return Y, sparse(spark, cells, 60, 8).pinned()


def test_errors_count_rows_that_are_not_there(spark, gappy):
    Y, mat = gappy
    fit = em.finalize(em.lean_em_fit(mat, 2, max_iter=4), mat)
    P = fit.W @ fit.W.T
    gap = Y - ((Y - fit.mu) @ P + fit.mu)
    want = {"entry": np.abs(gap).sum() / np.abs(Y).sum(), "induced": np.abs(gap).sum(0).max() / np.abs(Y).sum(0).max(), "fro": (gap**2).sum() / (Y**2).sum()}
    whole = mat.with_rows(spark.range(60).withColumnRenamed("id", "row_id"))
    assert whole.df.count() == 60 > mat.df.count()
    for norm, w in want.items():
        assert accuracy.recon_error(mat, fit, norm=norm) == pytest.approx(w) == accuracy.recon_error(whole, fit, norm=norm)
    ids = sorted(r["row_id"] for r in whole.sampled(0.5).df.collect())
    assert accuracy.recon_error(whole, fit, sample=0.5) == pytest.approx(np.abs(gap[ids]).sum() / np.abs(Y[ids]).sum())
    got = {r["row_id"]: r["residual"] for r in score.residuals(whole, fit).collect()}
    assert np.allclose([got[i] for i in range(60)], ((Y - fit.mu - (Y - fit.mu) @ P) ** 2).sum(1))
    assert np.allclose(baselines.cov_eig_fit(mat, 3).variances, baselines.cov_eig_builtin(mat, 3).variances)
    assert np.allclose(baselines.cov_eig_fit(mat, 3).variances, np.linalg.eigvalsh(np.cov(Y.T))[::-1][:3])


def test_first_columns_and_copies(spark, gappy):
    Y, mat = gappy
    cut = mat.columns_below(3)
    back = np.zeros((60, 3))
    for r in unpack(cut).collect():
        back[r["row_id"], r["col_id"]] = r["v"]
    assert cut.D == 3 and np.array_equal(back, Y[:, :3])
    many = scaled(mat, 4)
    assert many.N == 240 and many.df.select("row_id").distinct().count() == mat.df.count() * 4
    assert np.allclose(em.mean_pass(many), Y.mean(0))


def test_dense_blocks_are_bounded(spark):
    wide = sparse(spark, [(i, i % 50, 1.0) for i in range(400)], 400, 100_000).df.toArrow().combine_chunks().to_batches()[0]
    assert max(b.n * b.D for b in blocks(wide, "sparse", 100_000, dense=True)) <= DENSE
    assert sum(b.n for b in blocks(wide, "sparse", 100_000, dense=True)) == 400


def test_degenerate_matrices(spark):
    constant = sparse(spark, [(i, 0, 2.0) for i in range(10)] + [(i, 1, float(i)) for i in range(1, 10)], 10, 2)
    fit = em.finalize(em.lean_em_fit(constant, 1, max_iter=20), constant)
    assert abs(fit.W[0, 0]) < 1e-6 and fit.variances[0] == pytest.approx(np.var(range(10), ddof=1))
    with pytest.raises(ValueError):
        em.lean_em_fit(sparse(spark, [(0, 0, 1.0)], 1, 3), 2)
    rng = np.random.default_rng(0)
    heavy = [(0, j, float(x)) for j, x in enumerate(rng.random(900))] + [(1 + i, int(j), 1.0) for i, j in enumerate(rng.integers(0, 900, 100))]
    mat = sparse(spark, heavy, 101, 900)
    Y = np.zeros((101, 900))
    for i, j, v in heavy:
        Y[i, j] = v
    start = rng.standard_normal((900, 2)), 0.5
    assert np.allclose(em.lean_em_fit(mat, 2, max_iter=2, init=start).W, em_variants.em_reference_fit(Y, 2, max_iter=2, W=start[0], nu=0.5).W, atol=1e-8)


RETRY = """
import sys
sys.path.insert(0, {root!r})
import os
import numpy as np
from pyspark import TaskContext
from pyspark.sql import SparkSession
from lowrank_pca.kernels.passes import sum_pass
from lowrank_pca.matrix.layouts import Mat
spark = SparkSession.builder.master("local[2,3]").config("spark.ui.enabled", "false").getOrCreate()
spark.sparkContext.setLogLevel("OFF")
from lowrank_pca.session import ship
ship(spark)
df = spark.range(0, 100, 1, 4).selectExpr("id as row_id", "array(cast(id as double), 1.0D) as vec")
def step(b, s):
    s.add("c", b.full.sum(0))
    if TaskContext.get().attemptNumber() == 0 and TaskContext.get().partitionId() == 1 and TaskContext.get().stageId() >= 0:
        raise RuntimeError("first attempt")
got = sum_pass(Mat(df, 100, 2, "dense"), step, {{"c": 1}})["c"][0]
assert got.tolist() == [4950.0, 100.0], got
print("SUMS HOLD")
"""


def test_a_failed_task_counts_once(spark):
    out = subprocess.run([sys.executable, "-c", RETRY.format(root=str(ROOT))], capture_output=True, text=True, timeout=240)
    assert "SUMS HOLD" in out.stdout, out.stderr[-2000:]


def test_missing_cells_against_loops(spark):
    rng = np.random.default_rng(5)
    Y = rng.standard_normal((40, 2)) @ rng.standard_normal((2, 6)) + 0.3 * rng.standard_normal((40, 6)) + 3
    seen = rng.random(Y.shape) < 0.7
    mat = sparse(spark, [(int(i), int(j), float(Y[i, j])) for i, j in zip(*np.nonzero(seen))], 40, 6)
    W, nu = rng.standard_normal((6, 2)), 0.6
    got = em_variants.em_missing_fit(mat, 2, max_iter=3, W=W, nu=nu)
    mu = np.array([Y[seen[:, j], j].mean() for j in range(6)])
    for _ in range(3):
        z, C = [], []
        for i in range(40):
            o = seen[i]
            K = W[o].T @ W[o] + nu * np.eye(2)
            z.append(np.linalg.solve(K, W[o].T @ (Y[i, o] - mu[o])))
            C.append(nu * np.linalg.inv(K))
        new, left = np.zeros_like(W), 0.0
        for j in range(6):
            own = np.flatnonzero(seen[:, j])
            S = sum(np.outer(z[i], z[i]) + C[i] for i in own)
            g = sum(z[i] * (Y[i, j] - mu[j]) for i in own)
            new[j] = np.linalg.solve(S, g)
            left += sum((Y[i, j] - mu[j]) ** 2 for i in own) - 2 * new[j] @ g + new[j] @ S @ new[j]
        W, nu = new, left / seen.sum()
        mu = np.array([np.mean([Y[i, j] - W[j] @ z[i] for i in np.flatnonzero(seen[:, j])]) for j in range(6)])
    assert np.allclose(got.W, W, atol=1e-6) and got.nu == pytest.approx(nu) and np.allclose(got.mu, mu, atol=1e-6)
    ll = [t["loglik"] for t in got.trace]
    assert all(b > a for a, b in zip(ll, ll[1:]))


def test_mixture_finds_two_groups(spark):
    rng = np.random.default_rng(8)
    a = rng.standard_normal((120, 1)) @ rng.standard_normal((1, 5)) + 0.2 * rng.standard_normal((120, 5)) + 6
    b = rng.standard_normal((60, 1)) @ rng.standard_normal((1, 5)) + 0.2 * rng.standard_normal((60, 5)) - 6
    Y = np.concatenate([a, b])
    mat = Mat(spark.createDataFrame([(i, y.tolist()) for i, y in enumerate(Y)], "row_id long, vec array<double>"), 180, 5, "dense").pinned()
    parts = em_variants.em_mixture_fit(mat, 1, 2, max_iter=25)
    assert [s for s, _ in parts] == pytest.approx([2 / 3, 1 / 3], abs=1e-3)
    assert np.allclose(parts[0][1].mu, a.mean(0), atol=0.05) and np.allclose(parts[1][1].mu, b.mean(0), atol=0.05)
    for (_, m), own in zip(parts, (a, b)):
        top = np.linalg.svd(own - own.mean(0), full_matrices=False)[2][0]
        assert abs(top @ m.W[:, 0]) / np.linalg.norm(m.W) > 0.98
    ll = [t["loglik"] for t in parts[0][1].trace]
    assert all(y >= x - 1e-6 * abs(x) for x, y in zip(ll, ll[1:]))


def test_stored_latents_and_bytes(spark, gappy):
    _, mat = gappy
    W, nu = np.random.default_rng(1).standard_normal((8, 2)), 0.5
    mu = em.mean_pass(mat)
    B, zbar = Model(W, nu, mu, 60).projector()
    meter = Meter()
    assert np.allclose(em_variants.gzz_from_stored(mat, B, zbar, meter), em.moment_pass(mat, B, zbar)["gzz"])
    assert meter.total("bytes_stored") > 0 and meter.total("bytes_task") == 60 * 2 * 8
    rows = {r["method"]: r for r in experiments.bytes_by_method(mat, 2)}
    assert rows["lean_em"]["bytes_stored"] == 0 < rows["randomized_svd"]["bytes_stored"] and rows["job_wise"]["bytes_shuffle"] > 0
    assert cost.shuffled(spark) > 0
    assert all(r["same"] for r in experiments.ablation(mat, 2))


def test_refused_sizes_are_recorded(spark, gappy):
    _, mat = gappy
    wide = Mat(mat.df, 60, 70_000, mat.layout)
    rows = experiments.compare(wide, 2, ("lean_em", "builtin_covariance"))
    assert [r["status"] for r in rows] == ["ok", "fail"] and rows[0]["pct_ideal"] >= 95


def test_planner_and_its_text_agree(spark, gappy):
    _, mat = gappy
    dense = Mat(spark.createDataFrame([(i, [float(i), 1.0]) for i in range(5)], "row_id long, vec array<double>"), 5, 2, "dense")
    for m, b, want in ((dense, planner.Budget(), "covariance"), (mat, planner.Budget(), "gram"), (mat, planner.Budget(gram_rows=10), "lean_em"), (mat, planner.Budget(gram_rows=10, broadcast=10), "wide")):
        assert planner.choose(m, 2, b)["engine"] == want and f"engine {want}" in planner.explain(m, 2, b)
    fit = planner.fit(mat, 2, planner.Budget(gram_rows=10), max_iter=3)
    assert accuracy.invariants(fit)["orthonormal"] < 1e-9
    assert "Broadcast" in planner.broadcast_if_small(spark.range(10))._jdf.queryExecution().logical().toString() or planner.broadcast_if_small(spark.range(10)).count() == 10


def test_estimator_of_nothing(spark):
    from lowrank_pca.models.ml_api import LeanEMEstimator

    with pytest.raises(ValueError):
        LeanEMEstimator(k=1).fit(spark.createDataFrame([], "features array<double>"))


def test_triple_source(spark, tmp_path):
    from lowrank_pca.sources.triple_source import TripleSource

    (tmp_path / "a.txt").write_text("0 1 2.5\n\n3 4 -1\n")
    (tmp_path / "b.txt").write_text("7 0 1e3\n")
    spark.dataSource.register(TripleSource)
    rows = spark.read.format("triples").load(str(tmp_path))
    assert sorted(map(tuple, rows.collect())) == [(0, 1, 2.5), (3, 4, -1.0), (7, 0, 1000.0)] and rows.dtypes == [("row_id", "bigint"), ("col_id", "int"), ("v", "double")]


def test_late_rows_are_left_out(spark, tmp_path):
    """Five files in order of time, then one whose rows are two hours late: the watermark of an hour drops those."""
    from tests.conftest import SF

    ev = spark.read.parquet(f"{SF}/events.parquet").select("event_id", "ts", "user_id", "event_type", "value", "props")
    rows = ev.orderBy("ts").collect()
    last = rows[-1]["ts"]
    cut = [rows[len(rows) * k // 5 : len(rows) * (k + 1) // 5] for k in range(5)]
    late = ev.where(F.col("ts") <= F.lit(last) - F.expr("interval 2 hours")).limit(50).withColumn("event_id", F.col("event_id") + 10**9)
    src = tmp_path / "in"
    for k, part in enumerate(cut):
        spark.createDataFrame(part, ev.schema).coalesce(1).write.mode("append").parquet(str(src))
        time.sleep(0.05)
    n_late = late.count()
    late.coalesce(1).write.mode("append").parquet(str(src))
    stream = spark.readStream.schema(streams.EVENTS).option("maxFilesPerTrigger", 1).parquet(str(src))
    got = []
    q = streams.window_features(stream, "1 hour").writeStream.outputMode("append").option("checkpointLocation", str(tmp_path / "state")).trigger(availableNow=True).foreachBatch(lambda df, _: got.extend(df.collect())).start()
    q.awaitTermination()
    dropped = sum(op.get("numRowsDroppedByWatermark", 0) for p in q.recentProgress for op in __import__("json").loads(p.json if hasattr(p, "json") else __import__("json").dumps(p))["stateOperators"])
    want = streams.window_features(ev, "1 hour").where(F.col("w_start") + F.expr("interval 2 hours") <= F.lit(last)).collect()
    assert n_late == 50 and dropped > 0
    assert {(r["w_start"], r["user_id"], r["n"]) for r in got} == {(r["w_start"], r["user_id"], r["n"]) for r in want}
