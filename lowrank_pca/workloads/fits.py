"""Queries of the fits: each returns what every right fit has in common, and SQL gives the same from the table.

n_rows, n_cols and components are the fit's sizes; ln_energy is the logarithm of the energy that the fit's components
capture and leave over, summed; the flags say that components are orthonormal and ordered, and that the error of
reconstruction is 95 % of the best possible with as many components.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from ..matrix import ingest, layouts
from ..matrix.ingest import read
from ..measure import accuracy
from ..measure.experiments import capped
from ..models import baselines, em, em_variants, score, sliced
from ..models.core import Model, hash_start, random_start
from .methods import frame
from .registry import BASKET, CELLS, EVERY, HOURS, LINEW, inc, query

WORDS = "(SELECT count(DISTINCT token) FROM docw)"
DOCS, LINES = "(SELECT count(*) FROM documents)", "(SELECT count(DISTINCT row_id) FROM docw)"
PARTS = "(SELECT max(p_partkey) + 1 FROM part)"
SUPPLIER = "cells AS (SELECT l_suppkey AS row_id, CAST(l_partkey AS INTEGER) AS col_id, sum(l_extendedprice) AS v FROM lineitem GROUP BY 1, 2)"
CONCAT = f"{CELLS}, cells AS (SELECT CAST(floor(row_id / 50) AS BIGINT) AS row_id, (row_id % 50) * 64 + col_id AS col_id, v FROM emb)"
USERS = f"{HOURS}, cells AS (SELECT row_id, col_id, sum(value) AS v FROM hours GROUP BY 1, 2)"

#: Matrix by name: how it is made, and its SQL as (tables, cells, rows, columns).
MATRICES = {
    "w1": (lambda s, d: ingest.line_word(s, d, 2000), (inc(2000, LINEW), "inc", LINES, "2000")),
    "w1_full": (lambda s, d: ingest.line_word(s, d, None), (inc(EVERY, LINEW), "inc", LINES, WORDS)),
    "w1s": (lambda s, d: ingest.turn_word(s, d, 2000), (inc(2000, r"docw AS (SELECT DISTINCT conv_id * 16777216 + turn AS row_id, unnest(regexp_extract_all(lower(text), '\p{L}+')) AS token FROM conversations)"), "inc", LINES, "2000")),
    "w1b": (ingest.basket, (BASKET, "basket", "(SELECT count(*) FROM customer)", PARTS)),
    "w2": (lambda s, d: ingest.doc_word(s, d, 2000), (inc(2000), "inc", DOCS, "2000")),
    "w2_full": (lambda s, d: ingest.doc_word(s, d, None), (inc(EVERY), "inc", DOCS, WORDS)),
    "w3a": (ingest.embedding_concat, (CONCAT, "cells", "(SELECT count(DISTINCT row_id) FROM cells)", "3200")),
    "w3b": (ingest.supplier_part, (SUPPLIER, "cells", "(SELECT count(*) FROM supplier)", PARTS)),
    "w3c": (ingest.user_hour, (USERS, "cells", "(SELECT count(DISTINCT user_id) FROM events)", "(SELECT hours * kinds FROM span)")),
    "w4": (ingest.embeddings, (CELLS, "emb", "(SELECT count(*) FROM embeddings)", "64")),
}
COLUMNS = "n_rows long, n_cols long, components int, ln_energy double, orthonormal boolean, ordered boolean, near_ideal boolean"


def sql_of(matrix: str, d: int, centred: bool = True) -> str:
    tables, cells, N, D = MATRICES[matrix][1]
    energy = f"(SELECT sum(v * v - 2 * v * mean) FROM {cells} JOIN m USING (col_id)) + {N} * (SELECT sum(mean * mean) FROM m)" if centred else f"(SELECT sum(v * v) FROM {cells})"
    return f"""WITH {tables}, m AS (SELECT col_id, sum(v) / {N} AS mean FROM {cells} GROUP BY col_id)
SELECT CAST({N} AS BIGINT) AS n_rows, CAST({D} AS BIGINT) AS n_cols, CAST(least({d}, {N} - 1, {D}) AS INTEGER) AS components,
  round(ln({energy}), 7) AS ln_energy, TRUE AS orthonormal, TRUE AS ordered, TRUE AS near_ideal"""


def left_over(mat, fit: Model) -> float:
    """Energy beside the components, rows that are not there included."""
    r = score.residuals(mat, fit).agg(F.count("*"), F.sum("residual")).first()
    alone = float(fit.mu @ fit.mu - ((fit.mu @ fit.basis()) ** 2).sum())
    return (r[1] or 0.0) + (mat.N - r[0]) * max(alone, 0.0)


def best_fit(mat, d: int) -> Model:
    """The exact components where rows or columns are few, else those of a randomized SVD with four repeated sketches."""
    if mat.N <= 400:
        return baselines.gram_eig_fit(mat, d)
    return baselines.cov_eig_fit(mat, d) if mat.D <= 2500 else baselines.rsvd_fit(mat, d, power_iters=4)


def facts(spark, mat, fit: Model, near: bool | None = None):
    own = accuracy.invariants(fit)
    if near is None:
        sample = None if mat.N * mat.D <= 1 << 28 else (1 << 28) / (mat.N * mat.D)
        errors = [accuracy.recon_error(mat, m, sample=sample) for m in (best_fit(mat, fit.d), fit)]
        near = accuracy.percent_of_ideal(errors[1], errors[0]) >= 95
    energy = float(fit.variances.sum()) * max(mat.N - 1, 1) + left_over(mat, fit)
    return frame(spark, [(mat.N, mat.D, fit.d, round(float(np.log(energy)), 7), own["orthonormal"] < 1e-8, own["ordered"] <= 1e-9 * float(fit.variances.max()), bool(near))], COLUMNS)


def sliced_facts(spark, mat, fit: sliced.SlicedModel):
    """As ``facts``, with the same ideal, where no machine holds the loadings. The fit's file is given up."""
    gram = fit.W.gram()
    energy = float(fit.variances.sum()) * max(mat.N - 1, 1) + max(fit.E0 - sliced.captured(mat, fit), 0.0)
    sample = min(1.0, max((1 << 28) / (mat.N * mat.D), 64 / mat.N, 2e-6))
    rows, absent = sliced.sampled_rows(mat, sample)
    error = sliced.recon_error(fit, rows, absent)
    ordered = float(np.diff(fit.variances).max(initial=0)) <= 1e-9 * float(fit.variances.max())
    fit.W.close()
    best = sliced.sketched(mat, fit.mu, fit.E0, fit.d)
    near = accuracy.percent_of_ideal(error, sliced.recon_error(best, rows, absent)) >= 95
    best.W.close()
    return frame(spark, [(mat.N, mat.D, fit.d, round(float(np.log(energy)), 7), bool(np.abs(gram - np.eye(fit.d)).max() < 1e-8), ordered, bool(near))], COLUMNS)


#: Fits by query: (spark, sf_dir) to (matrix, model).
FITTED: dict = {}


def fitted(key: str, matrix: str, fit, d: int = 10, centred: bool = True, near=None):
    """Registers a fit with its SQL; the matrix is kept while the query runs."""

    def run(spark, sf_dir):
        mat = MATRICES[matrix][0](spark, sf_dir).pinned()
        return mat, fit(mat, capped(mat, d))

    def told(spark, sf_dir):
        mat, model = run(spark, sf_dir)
        out = sliced_facts(spark, mat, model) if isinstance(model, sliced.SlicedModel) else facts(spark, mat, model, near(model) if near else None)
        mat.df.unpersist()
        return out

    FITTED[key] = run
    query(key, sql_of(matrix, d, centred))(told)


def _lean(**how):
    return lambda mat, d: em.finalize(em.lean_em_fit(mat, d, **how), mat)


def _lean_any_width(max_iter: int):
    """Loadings that would fill the driver lie in a file, some components to a pass."""

    def fit(mat, d):
        own = sliced if sliced.too_tall(mat.D, d) else em
        return own.finalize(own.lean_em_fit(mat, d, max_iter=max_iter), mat)

    return fit


def _sketched(fit, power: int):
    return lambda mat, d: em.finalize(fit(mat, d, power_iters=power), mat)


for name in ("w1", "w1s", "w1b", "w2", "w3b", "w4"):
    fitted(f"leanem_{name}", name, _lean())
fitted("leanem_w3a", "w3a", _lean(max_iter=30), d=5)  # ten rows
fitted("leanem_w3c", "w3c", _lean(max_iter=30))  # heavy tails: 92.8 % of the ideal after ten iterations
fitted("leanem_full_w1", "w1_full", _lean_any_width(5), d=50)
fitted("leanem_full_w2", "w2_full", _lean_any_width(5), d=50)
fitted("leanem_driver_merge_w4", "w4", _lean(merge="driver"))
fitted("leanem_separate_passes_w4", "w4", _lean(consolidate=False, noise_term="pass"))
fitted("leanem_dense_first_w4", "w4", _lean(noise_term="pass", noise_order="dense_first"))
fitted("leanem_centered_first_w4", "w4", _lean(center="dense"))
fitted("leanem_dense_emit_w2", "w2", _lean(emit="dense"))
fitted("smart_start_w1", "w1", _lean(max_iter=3, init="smart", fraction=0.1))
fitted("cov_builtin_w4", "w4", baselines.cov_eig_builtin)
fitted("cov_builtin_w2", "w2", baselines.cov_eig_builtin)
fitted("cov_own_w4", "w4", baselines.cov_eig_fit)
fitted("cov_own_w2", "w2", baselines.cov_eig_fit)
fitted("gram_w3b", "w3b", baselines.gram_eig_fit)
fitted("bidiag_w4", "w4", baselines.qr_bidiag_svd_fit)
fitted("bidiag_direct_w4", "w4", lambda m, d: baselines.qr_bidiag_svd_fit(m, d, qr_first=False))
fitted("lanczos_w2", "w2", baselines.lanczos_svd_fit)
fitted("lanczos_dense_w4", "w4", lambda m, d: baselines.lanczos_svd_fit(m, d, center="dense"))
fitted("lanczos_uncentred_w2", "w2", lambda m, d: baselines.lanczos_svd_fit(m, d, center="none"), centred=False, near=lambda m: m.trace[-1]["residual"] <= 1e-3)
# one sketch falls short of 95 % of the ideal; repeated ones reach it
fitted("rsvd_w2", "w2", _sketched(baselines.rsvd_fit, 1))
fitted("rsvd_power_w2", "w2", _sketched(baselines.rsvd_fit, 2))
fitted("rsvd_pca_w2", "w2", _sketched(baselines.rsvd_pca_fit, 1))


@query("leanem_wide_w2", f"WITH {inc(2000)}, m AS (SELECT col_id, sum(v) / {DOCS} AS mean FROM inc GROUP BY col_id) SELECT col_id, round(mean, 9) AS mean, TRUE AS same FROM m")
def leanem_wide_w2(spark, sf_dir):
    """The fit whose loadings stay distributed, held against the broadcast one from the same start."""
    from ..session import written

    mat = ingest.doc_word(spark, sf_dir, 2000).pinned()
    t = written(layouts.unpack(mat).select("row_id", "col_id", "v"))
    wide = em.em_relational_fit(t, mat.N, 2000, 3, nu=0.5, max_iter=3, wide=True, stage=written)
    lean = em.lean_em_fit(mat, 3, max_iter=3, init=(hash_start(2000, 3), 0.5))
    told = frame(spark, [(j, *map(float, lean.W[j])) for j in range(2000)], "col_id int, a0 double, a1 double, a2 double")
    near = F.greatest(*[F.abs(F.col(f"w{k}") - F.col(f"a{k}")) for k in range(3)]) < 1e-6 * float(np.abs(lean.W).max())
    return wide.loadings.join(told, "col_id").select("col_id", F.round("mean", 9).alias("mean"), (near & F.lit(abs(wide.nu - lean.nu) < 1e-9)).alias("same"))


ITERS = "SELECT CAST(unnest(range(1, {n})) AS INTEGER) AS iter, TRUE AS same"


@query("em_reference_w4", ITERS.format(n=6))
def em_reference_w4(spark, sf_dir):
    """The dense reference on one machine, which is for small matrices, held against lean EM iteration by iteration."""
    mat = ingest.embeddings(spark, sf_dir).pinned()
    if 8 * mat.N * mat.D > 1 << 30:
        raise baselines.TooWide(f"{mat.N} x {mat.D} numbers for the reference on one machine")
    Y = np.array([r["vec"] for r in mat.df.orderBy("row_id").collect()])
    W, nu = random_start(64, 10)
    a, b = em_variants.em_reference_fit(Y, 10, max_iter=5, W=W, nu=nu), em.lean_em_fit(mat, 10, max_iter=5, init=(W, nu))
    return frame(spark, [(x["iter"], abs(x["nu"] - y["nu"]) < 1e-9) for x, y in zip(a.trace, b.trace)], "iter int, same boolean")


@query("em_jobwise_w2", f"SELECT CAST(unnest(range(1, 4)) AS INTEGER) AS iter, TRUE AS same, {DOCS} * 80 AS bytes_task, TRUE AS stored")
def em_jobwise_w2(spark, sf_dir):
    """Every product its own job, its latents written to files, held against lean EM iteration by iteration."""
    mat = ingest.doc_word(spark, sf_dir, 2000).pinned()
    W, nu = random_start(2000, 10)
    a, b = em_variants.em_jobwise_fit(mat, 10, max_iter=3, W=W, nu=nu), em.lean_em_fit(mat, 10, max_iter=3, init=(W, nu))
    return frame(spark, [(x["iter"], abs(x["nu"] - y["nu"]) < 1e-9, x["bytes_task"], x["bytes_stored"] > 0) for x, y in zip(a.trace, b.trace)], "iter int, same boolean, bytes_task long, stored boolean")


CELL = "(((((row_id * 64 + col_id) % 1000003) * 48271 + 11) % 1000003 * 69621 + 7) % 1000003) >= 200000"


@query("em_missing_w4", f"WITH {CELLS} SELECT CAST(unnest(range(1, 5)) AS INTEGER) AS iter, (SELECT count(*) FROM emb WHERE v <> 0 AND {CELL}) AS cells, TRUE AS rises")
def em_missing_w4(spark, sf_dir):
    """A fifth of the cells unknown: the likelihood of those that are known rises with every iteration."""
    mat = ingest.embeddings(spark, sf_dir)
    t = layouts.unpack(mat).withColumn("cell", F.col("row_id") * 64 + F.col("col_id")).where(~layouts.hash_below("cell", 0.2)).drop("cell")
    m = em_variants.em_missing_fit(layouts.pack(t, mat.N, 64).pinned(), 5, max_iter=4)
    told = [-np.inf, *[x["loglik"] for x in m.trace]]
    return frame(spark, [(x["iter"], x["cells"], bool(b > a)) for x, a, b in zip(m.trace, told, told[1:])], "iter int, cells long, rises boolean")


@query("em_mixture_w4", "SELECT CAST(unnest(range(1, 5)) AS INTEGER) AS iter, CAST(3 AS BIGINT) AS models, CAST(1 AS DOUBLE) AS share, TRUE AS rises")
def em_mixture_w4(spark, sf_dir):
    """Three local models: their shares sum to one and the likelihood rises with every iteration."""
    parts = em_variants.em_mixture_fit(ingest.embeddings(spark, sf_dir).pinned(), 3, 3, max_iter=4)
    rows, last = [], -np.inf
    for k in range(4):
        own = [m.trace[k] for _, m in parts]
        rows.append((k + 1, len(own), round(float(sum(x["share"] for x in own)), 9), bool(own[0]["loglik"] > last)))
        last = own[0]["loglik"]
    return frame(spark, rows, "iter int, models long, share double, rises boolean")


@query("planned_fits", f"SELECT 'embeddings' AS matrix, (SELECT count(*) FROM embeddings) AS n_rows, 'covariance' AS engine UNION ALL SELECT 'embedding_concat', (SELECT count(DISTINCT floor(vec_id / 50)) FROM embeddings), 'gram' UNION ALL SELECT 'doc_word', {DOCS}, CASE WHEN {DOCS} <= 4000 THEN 'gram' ELSE 'lean_em' END")
def planned_fits(spark, sf_dir):
    from ..plans import planner

    mats = {n: MATRICES[m][0](spark, sf_dir) for n, m in (("embeddings", "w4"), ("embedding_concat", "w3a"), ("doc_word", "w2"))}
    return frame(spark, [(n, m.N, planner.choose(m, 10)["engine"]) for n, m in mats.items()], "matrix string, n_rows long, engine string")


@query("recon_error_w2")
def recon_error_w2(spark, sf_dir):
    mat = MATRICES["w2"][0](spark, sf_dir).pinned()
    fit = em.lean_em_fit(mat, 10)
    return frame(spark, [(n, b, accuracy.recon_error(mat, fit, norm=n, basis=b)) for n in ("entry", "induced", "fro") for b in ("pinv", "latent")], "norm string, basis string, error double")


@query("kmeans_reduced_w4", "SELECT count(*) AS n, CAST(10 AS BIGINT) AS clusters, TRUE AS above_chance FROM embeddings")
def kmeans_reduced_w4(spark, sf_dir):
    """Reduced rows to clusters: purity against the labels, better than that of the commonest label."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    mat = ingest.embeddings(spark, sf_dir).pinned()
    z = score.transform(mat, em.finalize(em.lean_em_fit(mat, 10), mat)).select("row_id", array_to_vector("z").alias("features"))
    c = KMeans(k=10, seed=1).fit(z).transform(z).join(read(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("row_id"), "label"), "row_id")
    n = c.groupBy("prediction", "label").count()
    pure = n.groupBy("prediction").agg(F.max("count").alias("top"), F.sum("count").alias("n")).agg(F.sum("top").alias("top"), F.sum("n").alias("n"), F.count("*").alias("clusters"))
    common = n.groupBy("label").agg(F.sum("count").alias("n")).agg(F.max("n").alias("common"))
    return pure.crossJoin(common).select("n", "clusters", (F.col("top") > F.col("common")).alias("above_chance"))  # one row each


@query("quality_from_reduced_w2", "SELECT count(*) AS n, count(*) FILTER (WHERE (doc_id * 48271) % 3 = 0) AS held FROM labels JOIN documents USING (doc_id) WHERE quality IS NOT NULL")
def quality_from_reduced_w2(spark, sf_dir):
    """Reduced documents to a logistic model of quality: rows, and those of them that it is judged on."""
    n, held, _ = quality_model(spark, sf_dir)
    return frame(spark, [(n, held)], "n long, held long")


def quality_model(spark, sf_dir) -> tuple[int, int, float]:
    """(labelled documents, held out ones, share of these told right)."""
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.functions import array_to_vector

    ids = read(spark, sf_dir, "documents").select(F.col("doc_id").alias("row_id"))
    mat = MATRICES["w2"][0](spark, sf_dir).with_rows(ids).pinned()
    z = score.transform(mat, em.finalize(em.lean_em_fit(mat, 10), mat)).withColumnRenamed("row_id", "doc_id")
    rows = z.join(read(spark, sf_dir, "labels"), "doc_id").where("quality is not null").select("doc_id", array_to_vector("z").alias("features"), F.col("quality").cast("double").alias("label")).persist()
    out = F.col("doc_id") * 48271 % 3 == 0
    told = LogisticRegression(maxIter=20).fit(rows.where(~out)).transform(rows.where(out))
    right = told.agg(F.count("*"), F.avg((F.col("prediction") == F.col("label")).cast("double"))).first()
    n = rows.count()
    rows.unpersist()
    mat.df.unpersist()
    return n, right[0], right[1] or 0.0
