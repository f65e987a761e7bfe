"""All queries outside the subpackage llm."""

from __future__ import annotations

from ..operators import relational  # noqa: F401  registers its queries
from . import fits, methods, races  # noqa: F401
from .registry import ORACLES, QUERIES


def entry(spark, sf_dir):
    """Lean EM with ten components on the document x word matrix: variances joined with the iterations."""
    from ..matrix import ingest
    from ..models import em, score

    mat = ingest.doc_word(spark, sf_dir, 2000).pinned()
    fit = em.finalize(em.lean_em_fit(mat, 10, max_iter=5), mat)
    trace = methods.frame(spark, [(t["iter"] - 1, t["iter"], t["nu"], t["loglik"]) for t in fit.trace], "component int, iter int, nu double, loglik double")
    return score.explained(spark, fit).join(trace, "component", "left")


def queries():
    return dict(QUERIES)


def oracle_sql():
    return dict(ORACLES)
