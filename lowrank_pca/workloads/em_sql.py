"""EM unrolled in SQL: it sees the data only through the scatter matrix, so each iteration is a few small CTEs."""

from __future__ import annotations

from .registry import CELLS, NUM4

#: ``s`` (i, j, s): scatter of the centred columns; ``size`` (n, d): rows and columns.
MEASURES = (
    NUM4
    + ", cols AS (SELECT "
    + ", ".join(f"avg(y{i}) AS m{i}" for i in range(4))
    + " FROM num4), s AS MATERIALIZED ("
    + " UNION ALL ".join(f"SELECT {i} AS i, {j} AS j, sum((y{i} - m{i}) * (y{j} - m{j})) AS s FROM num4, cols" for i in range(4) for j in range(4))
    + "), size AS MATERIALIZED (SELECT CAST(count(*) AS DOUBLE) AS n, CAST(4 AS DOUBLE) AS d FROM num4)"
)
EMBEDDINGS = (
    CELLS
    + ", m AS (SELECT col_id, avg(v) AS mean FROM emb GROUP BY col_id), c AS (SELECT row_id, col_id, v - mean AS v FROM emb JOIN m USING (col_id))"
    + ", s AS MATERIALIZED (SELECT a.col_id AS i, b.col_id AS j, sum(a.v * b.v) AS s FROM c a JOIN c b ON a.row_id = b.row_id GROUP BY 1, 2)"
    + ", size AS MATERIALIZED (SELECT CAST(count(DISTINCT row_id) AS DOUBLE) AS n, CAST(64 AS DOUBLE) AS d FROM emb)"
)


def one(base: str, iters: int, nu: float, *, per_row: bool = False, select: str = "wnu") -> str:
    """One component from the start sin(1 + column). select: "wnu" (w and nu), "nu" or "loglik" by iteration."""
    weight = "(SELECT n FROM size)" if per_row else "1"
    ctes = [base, "e0 AS MATERIALIZED (SELECT sum(s) AS e FROM s WHERE i = j)", f"w0 AS MATERIALIZED (SELECT DISTINCT i, sin(CAST(1 + i AS DOUBLE)) AS w FROM s), n0 AS MATERIALIZED (SELECT CAST({nu} AS DOUBLE) AS nu)"]
    for t in range(iters):
        ctes += [
            f"k{t} AS MATERIALIZED (SELECT sum(w * w) + (SELECT nu FROM n{t}) AS k FROM w{t})",
            f"g{t} AS MATERIALIZED (SELECT s.i AS i, sum(s.s * w) / (SELECT k FROM k{t}) AS g FROM s JOIN w{t} ON s.j = w{t}.i GROUP BY s.i)",
            f"q{t} AS MATERIALIZED (SELECT sum(w * g) / (SELECT k FROM k{t}) AS zz FROM w{t} JOIN g{t} USING (i))",
            f"z{t} AS MATERIALIZED (SELECT zz + {weight} * (SELECT nu FROM n{t}) / (SELECT k FROM k{t}) AS gzz, zz FROM q{t})",
            f"w{t + 1} AS MATERIALIZED (SELECT i, g / (SELECT gzz FROM z{t}) AS w FROM g{t})",
            f"n{t + 1} AS MATERIALIZED (SELECT (e + (SELECT gzz FROM z{t}) * (SELECT sum(w * w) FROM w{t + 1}) - 2 * (SELECT sum(w * g) FROM w{t + 1} JOIN g{t} USING (i))) / ((SELECT n FROM size) * (SELECT d FROM size)) AS nu FROM e0)",
        ]
    if select == "wnu":
        out = " UNION ALL ".join(f"SELECT {t} AS iter, CAST(i AS INTEGER) AS col_id, round(w, 7) AS w, round((SELECT nu FROM n{t}), 7) AS nu FROM w{t}" for t in range(1, iters + 1))
    elif select == "nu":
        out = " UNION ALL ".join(f"SELECT {t} AS iter, round(nu, 7) AS nu FROM n{t}" for t in range(1, iters + 1))
    else:
        out = " UNION ALL ".join(
            f"SELECT {t + 1} AS iter, round(-((SELECT n FROM size) * ((SELECT d FROM size) * ln(2 * pi()) + ((SELECT d FROM size) - 1) * ln(nu) + ln(k)) + (e - zz * k) / nu) / 2 / (SELECT n FROM size), 6) AS loglik_row FROM n{t}, k{t}, e0, q{t}"
            for t in range(iters)
        )
    return f"WITH {', '.join(ctes)} {out}"


def two(base: str, iters: int, nu: float) -> str:
    """Two components from the starts sin(1 + column) and cos(1 + column), inverses in closed form."""

    def inverse(name: str, source: str) -> str:
        return f"{name} AS MATERIALIZED (SELECT c / t AS a, -b / t AS b, a / t AS c FROM (SELECT a, b, c, a * c - b * b AS t FROM {source}))"

    ctes = [base, "e0 AS MATERIALIZED (SELECT sum(s) AS e FROM s WHERE i = j)", f"w0 AS MATERIALIZED (SELECT DISTINCT i, sin(CAST(1 + i AS DOUBLE)) AS x, cos(CAST(1 + i AS DOUBLE)) AS y FROM s), n0 AS MATERIALIZED (SELECT CAST({nu} AS DOUBLE) AS nu)"]
    for t in range(iters):
        ctes += [
            f"k{t} AS MATERIALIZED (SELECT sum(x * x) + (SELECT nu FROM n{t}) AS a, sum(x * y) AS b, sum(y * y) + (SELECT nu FROM n{t}) AS c FROM w{t})",
            inverse(f"ki{t}", f"k{t}"),
            f"b{t} AS MATERIALIZED (SELECT i, x * a + y * b AS x, x * b + y * c AS y FROM w{t}, ki{t})",
            f"g{t} AS MATERIALIZED (SELECT s.i AS i, sum(s.s * x) AS x, sum(s.s * y) AS y FROM s JOIN b{t} ON s.j = b{t}.i GROUP BY s.i)",
            f"z{t} AS MATERIALIZED (SELECT sum(b{t}.x * g{t}.x) + (SELECT nu * a FROM n{t}, ki{t}) AS a, sum(b{t}.x * g{t}.y) + (SELECT nu * b FROM n{t}, ki{t}) AS b, sum(b{t}.y * g{t}.y) + (SELECT nu * c FROM n{t}, ki{t}) AS c FROM b{t} JOIN g{t} USING (i))",
            inverse(f"zi{t}", f"z{t}"),
            f"w{t + 1} AS MATERIALIZED (SELECT i, x * a + y * b AS x, x * b + y * c AS y FROM g{t}, zi{t})",
            f"n{t + 1} AS MATERIALIZED (SELECT (e - (SELECT sum(w{t + 1}.x * g{t}.x + w{t + 1}.y * g{t}.y) FROM w{t + 1} JOIN g{t} USING (i))) / ((SELECT n FROM size) * (SELECT d FROM size)) AS nu FROM e0)",
        ]
    out = " UNION ALL ".join(f"SELECT {t} AS iter, CAST(i AS INTEGER) AS col_id, round(x, 6) AS w0, round(y, 6) AS w1, round((SELECT nu FROM n{t}), 7) AS nu FROM w{t}" for t in range(1, iters + 1))
    return f"WITH {', '.join(ctes)} {out}"
