"""The small matrix of the products has a row for every column: against NumPy, with parts from 20,000 on."""

import duckdb
import numpy as np
import pytest

import __spark_entry__ as entry
from lowrank_pca.models.core import hash_start

from .test_round2 import agrees, many_parts  # noqa: F401


def products(path, key):
    """{(row or column, k): v} of the whole matrix, made on one machine."""
    con = duckdb.connect()
    pairs = con.execute(f"SELECT DISTINCT o_custkey, l_partkey FROM '{path}/lineitem.parquet' JOIN '{path}/orders.parquet' ON l_orderkey = o_orderkey").fetchnumpy()
    customers = con.execute(f"SELECT c_custkey FROM '{path}/customer.parquet'").fetchnumpy()["c_custkey"]
    rows, cols = np.asarray(pairs["o_custkey"]), np.asarray(pairs["l_partkey"])
    Y = np.zeros((max(rows.max(), customers.max()) + 1, cols.max() + 1))
    Y[rows, cols] = 1
    x = Y @ hash_start(Y.shape[1], 3)
    if key == "centered_times_w1b":
        x = x - Y.sum(0) / len(customers) @ hash_start(Y.shape[1], 3)
        return {(int(i), k): x[i, k] for i in customers for k in range(3)}
    own, out = (rows, x) if key == "mul_small_sql" else (cols, Y.T @ x)
    return {(int(i), k): out[i, k] for i in np.unique(own) for k in range(3)}


@pytest.mark.parametrize("key", ["centered_times_w1b", "mul_small_sql", "t_times_elementwise", "t_times_rows", "t_times_join", "tmul_aligned_join"])
def test_no_column_is_left_out_of_the_products(spark, many_parts, key):  # noqa: F811
    agrees(spark, many_parts, key)
    got = {(r[0], r["k"]): r["v"] for r in entry.queries()[key](spark, many_parts).collect()}
    want = products(many_parts, key)
    assert got.keys() == want.keys() and all(abs(got[k] - v) < 1e-4 for k, v in want.items())


def sparse(seed, n=80, D=300):
    """Rows of all lengths, one of them empty."""
    rng = np.random.default_rng(seed)
    Y = np.where(rng.random((n, D)) < rng.random(n)[:, None] ** 4, rng.integers(1, 5, (n, D)), 0).astype(float)
    Y[3] = 0
    return Y


@pytest.mark.parametrize("binary, most", [(False, 1 << 19), (True, 50), (False, 1)])
def test_products_of_short_and_long_rows(binary, most, monkeypatch):
    from lowrank_pca.kernels import blocks

    monkeypatch.setattr(blocks, "PAIRS", most)
    Y = sparse(4)
    Y = (Y != 0) * 1.0 if binary else Y
    row, idx = np.nonzero(Y)
    b = blocks.Block(np.arange(len(Y)), Y.shape[1], row=row, idx=idx.astype(np.int32), val=None if binary else Y[row, idx])
    out, z = np.zeros((Y.shape[1],) * 2), np.random.default_rng(5).standard_normal((len(Y), 4))
    b.gram(out)
    cols, sums = b.t_times(z)
    assert np.allclose(out, Y.T @ Y) and np.allclose(sums, (Y.T @ z)[cols]) and set(cols) == set(np.flatnonzero(Y.any(0)))


def test_low_sums_and_stored_latents_take_few_stages(spark, monkeypatch):
    """Once a pass has told how few tasks there are, low arrays are not shuffled; stored latents are met by one pass."""
    from lowrank_pca.kernels import passes
    from lowrank_pca.matrix.layouts import pack
    from lowrank_pca.models import baselines, em

    Y = sparse(6)
    cells = [(int(i), int(j), float(Y[i, j])) for i, j in zip(*np.nonzero(Y))]
    mat = pack(spark.createDataFrame(cells, "row_id long, col_id int, v double"), *Y.shape).pinned()
    met, was = [], passes._summed
    monkeypatch.setattr(passes, "_summed", lambda p, by_salt, heights: (met.append(sorted(heights)), was(p, by_salt, heights))[1])
    mu = em.mean_pass(mat)
    assert met and np.allclose(mu, Y.mean(0))
    met.clear()
    W = np.random.default_rng(7).standard_normal((Y.shape[1], 3))
    got, Z = em.moment_pass(mat, W, mu @ W), (Y - mu) @ W
    assert np.allclose(got["gzz"], Z.T @ Z) and np.allclose(got["gyz"], Y.T @ Z) and not met
    assert "gyz" not in em.moment_pass(mat, W, mu @ W, cross=False)
    fit = baselines.rsvd_pca_fit(mat, 3, power_iters=4)
    assert met == [["g", "rows", "zsum"]] * 5  # one shuffle of sums each
    s = np.linalg.svd(Y - mu, compute_uv=False)[:3]
    assert np.allclose(fit.variances, s**2 / 79, rtol=1e-2)
