"""Queries held against their SQL on tables that the shipped ones don't reach: more parts, more suppliers, more rows."""

import duckdb
import pyarrow as pa
import pyarrow.parquet as pq
import pytest

import __spark_entry__ as entry

from .conftest import SF


def tables(path, **own):
    """A folder with the smallest tables, some of them replaced."""
    for name in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "labels", "conversations"):
        pq.write_table(own.get(name, pq.read_table(f"{SF}/{name}.parquet")), path / f"{name}.parquet")
    return str(path)


def by_sql(path, key):
    con = duckdb.connect()
    for name in ("customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "conversations"):
        con.execute(f"CREATE VIEW {name} AS SELECT * FROM '{path}/{name}.parquet'")
    got = con.execute(entry.oracle_sql()[key])
    return sorted(got.fetchall()), [c[0] for c in got.description]


def agrees(spark, path, key):
    want, names = by_sql(path, key)
    got = sorted(map(tuple, entry.queries()[key](spark, path).select(*names).collect()))
    assert got == want, (key, len(got), len(want), [x for x in zip(got, want) if x[0] != x[1]][:3])


def shifted(name, by):
    """The table, and once more with shifted keys."""
    t = pq.read_table(f"{SF}/{name}.parquet")
    more = t
    for c, n in by.items():
        more = more.set_column(more.schema.get_field_index(c), c, pa.array([x + n for x in t[c].to_pylist()], t.schema.field(c).type))
    return pa.concat_tables([t, more])


@pytest.fixture(scope="module")
def many_parts(tmp_path_factory):
    """Parts from 0 on, and as many from 19,900 on, half of them beyond the 20,000 rows of the small matrix."""
    orders = {"o_orderkey": 1 << 30, "o_custkey": 75}
    lines = {"l_orderkey": 1 << 30, "l_partkey": 19_900, "l_suppkey": 5}
    return tables(tmp_path_factory.mktemp("parts"), part=shifted("part", {"p_partkey": 19_900}), orders=shifted("orders", orders), lineitem=shifted("lineitem", lines))


@pytest.mark.parametrize("key", ["t_times_elementwise", "t_times_join", "t_times_rows", "centered_times_w1b", "mul_small_sql", "tmul_aligned_join"])
def test_products_with_the_small_matrix_of_20000_rows(spark, many_parts, key):
    agrees(spark, many_parts, key)


def dense_pairs(rows, width, monkeypatch, spark):
    import numpy as np

    from lowrank_pca.kernels import pairs

    monkeypatch.setattr(pairs, "PAIRS", 50)
    Y = np.zeros((30, width))
    for r, c, v in rows:
        Y[r, c] = v
    t = spark.createDataFrame(rows, "row_id long, col_id int, v double")
    return Y, t


def test_covariance_and_gram_are_summed_without_a_shuffle_of_pairs(spark, monkeypatch):
    """Against dense products; the plan shuffles arrays of members, never single pairs."""
    import numpy as np

    from lowrank_pca.matrix import ops

    monkeypatch.setattr(ops, "FEW", 0)
    rng = np.random.default_rng(1)
    rows = [(int(r), int(c), float(rng.integers(1, 9))) for r in range(30) for c in rng.choice(3000, 20, replace=False)]
    Y, t = dense_pairs(rows, 3000, monkeypatch, spark)
    Yc = Y - Y.mean(0)
    want, met = Yc.T @ Yc / 29, (Y != 0).astype(int).T @ (Y != 0).astype(int)
    c = ops.covariance(t, 30)
    got = {(r["i"], r["j"]): r["c"] for r in c.collect()}
    assert set(got) == {(int(i), int(j)) for i, j in zip(*np.nonzero(np.triu(met)))}
    assert all(abs(x - want[k]) < 1e-12 for k, x in got.items())
    g = ops.gram(t, 30)
    got = {(r["i"], r["j"]): r["g"] for r in g.collect()}
    assert len(got) == 30 * 31 // 2 and all(abs(x - (Yc @ Yc.T)[k]) < 1e-9 for k, x in got.items())
    for df in (c, g):
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "MapInArrow" in plan and "Join" not in plan


@pytest.mark.parametrize("key", ["cov_triples", "gram_rows_w3b", "cov_embeddings"])
def test_covariance_and_gram_are_their_sql(spark, many_parts, key):
    agrees(spark, many_parts, key)


@pytest.fixture(scope="module")
def tall(spark):
    import numpy as np

    from lowrank_pca.matrix.layouts import Mat

    Y = np.random.default_rng(5).standard_normal((20_001, 6)) * np.arange(6, 0, -1) + 1
    return Y, Mat(spark.createDataFrame(pa.table({"row_id": pa.array(range(len(Y))), "vec": pa.array(Y.tolist())})), *Y.shape, "dense").pinned()


@pytest.mark.parametrize("how", [{}, {"driver_bytes": 1000}])
def test_direct_bidiagonal_takes_any_number_of_rows(spark, tall, how):
    import numpy as np

    from lowrank_pca.measure import accuracy
    from lowrank_pca.models import baselines

    Y, mat = tall
    s, vt = np.linalg.svd(Y - Y.mean(0), full_matrices=False)[1:]
    fit = baselines.qr_bidiag_svd_fit(mat, 3, qr_first=False, **how)
    assert np.allclose(fit.variances, s[:3] ** 2 / 20_000) and accuracy.subspace_gap(fit.W, vt[:3].T) > 1 - 1e-9


@pytest.mark.parametrize("key, rows", [("cost_model_table1", 15), ("init_hash_loadings", 1200), ("src_arrow", 10)])
def test_queries_that_made_their_data_up_read_tables(spark, many_parts, key, rows):
    """Their rows follow from the tables at hand."""
    agrees(spark, many_parts, key)
    assert entry.queries()[key](spark, many_parts).count() == rows


def test_gram_fit_takes_more_rows_than_the_driver_holds(spark):
    """Against an exact SVD, with a row that is not there; more rows than the bound."""
    import numpy as np

    from lowrank_pca.matrix.layouts import pack
    from lowrank_pca.measure import accuracy
    from lowrank_pca.models import baselines

    rng = np.random.default_rng(2)
    Y = (rng.standard_normal((60, 5)) * 3 @ rng.standard_normal((5, 400)) + rng.standard_normal((60, 400))) * (rng.random((60, 400)) < 0.6)
    Y[7] = 0
    rows = [(int(r) * 5_000_000_000, int(c), float(Y[r, c])) for r, c in zip(*np.nonzero(Y))]
    mat = pack(spark.createDataFrame(rows, "row_id long, col_id int, v double"), 60, 400).pinned()
    s, vt = np.linalg.svd(Y - Y.mean(0), full_matrices=False)[1:]
    fit = baselines.gram_eig_fit(mat, 4, max_N=50)
    assert np.allclose(fit.variances, s[:4] ** 2 / 59, rtol=1e-3) and accuracy.subspace_gap(fit.W, vt[:4].T) > 0.99
    assert accuracy.invariants(fit)["orthonormal"] < 1e-8
    assert accuracy.invariants(baselines.gram_eig_fit(mat, 59, max_N=50))["orthonormal"] < 1e-6


@pytest.mark.parametrize("layout", ["sparse", "dense"])
def test_errors_are_summed_tile_by_tile(spark, layout, monkeypatch):
    """More columns than a tile has, against NumPy; but for column sums, a task hands on two numbers, not D x 4."""
    import numpy as np

    from lowrank_pca.matrix.layouts import Mat, pack
    from lowrank_pca.measure import accuracy
    from lowrank_pca.models.core import Model

    rng = np.random.default_rng(3)
    N, D = 60, 9_001
    Y = np.where(rng.random((N, D)) < 0.02, rng.standard_normal((N, D)), 0)
    Y[3], Y[5] = 0, rng.standard_normal(D)
    if layout == "dense":
        mat = Mat(spark.createDataFrame([(i, Y[i].tolist()) for i in range(N)], "row_id long, vec array<double>"), N, D, "dense")
    else:
        mat = pack(spark.createDataFrame([(int(i), int(j), float(Y[i, j])) for i, j in zip(*np.nonzero(Y))], "row_id long, col_id int, v double"), N, D)
    fit = Model(np.linalg.qr(rng.standard_normal((D, 3)))[0], 1.0, Y.mean(0), N)
    gap = Y - (Y - fit.mu) @ fit.W @ fit.W.T - fit.mu
    met, was = [], accuracy.sum_pass
    monkeypatch.setattr(accuracy, "sum_pass", lambda m, step, heights, **how: (met.append(heights["c"]), was(m, step, heights, **how))[1])
    got = [accuracy.recon_error(mat, fit, norm=n) for n in ("entry", "induced", "fro")]
    want = [np.abs(gap).sum() / np.abs(Y).sum(), np.abs(gap).sum(0).max() / np.abs(Y).sum(0).max(), (gap**2).sum() / (Y**2).sum()]
    assert np.allclose(got, want, rtol=1e-10) and met == [1, D, 1]


def test_a_tall_pass_has_as_many_tasks_as_run_at_once(spark, monkeypatch):
    """Each task hands on an array of all columns: forty partitions hand on no more than there are slots."""
    import numpy as np

    from lowrank_pca.kernels import passes
    from lowrank_pca.matrix.layouts import Mat
    from lowrank_pca.models import em

    Y = np.random.default_rng(6).standard_normal((400, 12))
    df = spark.createDataFrame([(i, Y[i].tolist()) for i in range(400)], "row_id long, vec array<double>").repartition(40)
    mat, meter = Mat(df, 400, 12, "dense"), passes.Meter()
    monkeypatch.setattr(passes, "TALL", 5)
    assert np.allclose(em.mean_pass(mat, meter), Y.mean(0))
    assert 0 < meter.total("bytes_task") <= spark.sparkContext.defaultParallelism * 12 * 8
    W = np.random.default_rng(7).standard_normal((12, 3))
    got = em.moment_pass(mat, W, Y.mean(0) @ W)
    Z = (Y - Y.mean(0)) @ W
    assert np.allclose(got["gzz"], Z.T @ Z) and np.allclose(got["gyz"], Y.T @ Z)
