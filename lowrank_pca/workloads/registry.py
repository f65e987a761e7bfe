"""Queries by key, each with the SQL that gives the same rows, where SQL can."""

from __future__ import annotations

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(key: str, sql: str | None = None):
    def add(f):
        QUERIES[key] = f
        if sql is not None:
            ORACLES[key] = sql
        return f

    return add


#: SQL building blocks: words of documents and lines, baskets, measures, embeddings' cells.
DOCW = r"docw AS (SELECT DISTINCT doc_id AS row_id, unnest(regexp_extract_all(lower(text), '\p{L}+')) AS token FROM documents)"
LINEW = r"""cut AS (SELECT doc_id, string_split_regex(text, '[\n.!?]+') AS parts FROM documents),
 cutlines AS (SELECT doc_id, unnest(parts) AS t, unnest(range(len(parts))) AS line FROM cut),
 docw AS (SELECT DISTINCT doc_id * 16777216 + line AS row_id, unnest(regexp_extract_all(lower(t), '\p{L}+')) AS token FROM cutlines)"""
BASKET = "basket AS (SELECT DISTINCT o_custkey AS row_id, CAST(l_partkey AS INTEGER) AS col_id, CAST(1 AS DOUBLE) AS v FROM lineitem JOIN orders ON l_orderkey = o_orderkey)"
CELLS = "emb AS (SELECT vec_id AS row_id, CAST(unnest(range(len(embedding))) AS INTEGER) AS col_id, CAST(unnest(embedding) AS DOUBLE) AS v FROM embeddings)"
HOURS = """span AS (SELECT min(CAST(ts AS DATE)) AS first, (date_diff('day', min(CAST(ts AS DATE)), max(CAST(ts AS DATE))) + 1) * 24 AS hours, count(DISTINCT event_type) AS kinds FROM events),
 hours AS (SELECT user_id AS row_id, CAST((dense_rank() OVER (ORDER BY event_type) - 1) * span.hours + date_diff('day', first, CAST(ts AS DATE)) * 24 + hour(ts) AS INTEGER) AS col_id, value FROM events, span)"""
NUM4 = "num4 AS (SELECT l_quantity / 10 AS y0, l_extendedprice / 1e4 AS y1, l_discount * 10 AS y2, l_tax * 10 AS y3 FROM lineitem)"


def vocab(k: int) -> str:
    return f"vocab AS (SELECT token, df, CAST(col_id AS INTEGER) AS col_id FROM (SELECT token, count(*) AS df, row_number() OVER (ORDER BY count(*) DESC, token) - 1 AS col_id FROM docw GROUP BY token) WHERE col_id < {k})"


EVERY = 2_000_000_000  # columns of a vocabulary that is not cut


def inc(k: int, base: str = DOCW) -> str:
    return f"{base}, {vocab(k)}, inc AS (SELECT row_id, col_id, CAST(1 AS DOUBLE) AS v FROM docw JOIN vocab USING (token))"


def start_sql(col: str = "col_id", k: str = "k", seed: int = 1) -> str:
    def uniform(salt: int) -> str:
        h = f"(((CAST({col} AS BIGINT) * 7919 + CAST({k} AS BIGINT) * 104729 + {seed * 1_299_709 + salt}) * 48271) % 2147483647)"
        return f"((CAST(({h} * 69621 + {salt}) % 2147483647 AS DOUBLE) + CAST(0.5 AS DOUBLE)) / CAST(2147483647 AS DOUBLE))"

    return f"sqrt(CAST(-2.0 AS DOUBLE) * ln({uniform(17)})) * cos(CAST(6.283185307179586 AS DOUBLE) * {uniform(101)})"
