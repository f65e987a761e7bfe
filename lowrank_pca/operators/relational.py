"""Relational operators around the methods: from tables to matrices and back, one query each."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.udf import dot
from ..matrix import ingest, layouts, ops
from ..matrix.ingest import read
from ..session import scratch
from ..workloads.registry import BASKET, CELLS, DOCW, HOURS, LINEW, NUM4, inc, query, vocab


def _cells(spark, sf_dir) -> DataFrame:
    rows = read(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("row_id"), F.posexplode("embedding").alias("col_id", "v"))
    return rows.select("row_id", "col_id", F.col("v").cast("double").alias("v"))


# ---- sources and sinks


@query("scan_prune", "SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE l_quantity > 45 AND l_shipdate >= TIMESTAMP '1998-01-01'")
def scan_prune(spark, sf_dir):
    lines = read(spark, sf_dir, "lineitem").where((F.col("l_quantity") > 45) & (F.col("l_shipdate") >= F.lit("1998-01-01").cast("timestamp")))
    return lines.select("l_orderkey", "l_partkey", "l_quantity")


def _roundtrip(kind):
    def run(spark, sf_dir):
        from ..sources.model_store import read_triples, write_triples

        path = scratch(spark)
        write_triples(ingest.supplier_parts(spark, sf_dir).withColumn("v", F.round("v", 2)), path, kind)
        return read_triples(spark, path, kind)

    return run


SUPPLIER = "SELECT l_suppkey AS row_id, CAST(l_partkey AS INTEGER) AS col_id, round(sum(l_extendedprice), 2) AS v FROM lineitem GROUP BY 1, 2"
query("src_csv_roundtrip", SUPPLIER)(_roundtrip("csv"))
query("src_json_roundtrip", SUPPLIER)(_roundtrip("json"))


@query("src_arrow", "SELECT s_suppkey AS k, s_acctbal / 2 AS v FROM supplier")
def src_arrow(spark, sf_dir):
    """An Arrow table on the driver as a DataFrame: two columns of the suppliers, a table that fits it, read by Spark."""
    import pyarrow.compute as pc

    rows = read(spark, sf_dir, "supplier").select("s_suppkey", "s_acctbal").toArrow()
    return spark.createDataFrame(pa.table({"k": rows["s_suppkey"], "v": pc.divide(rows["s_acctbal"], 2.0)}))


@query("sink_packed_roundtrip", f"WITH {inc(200)} SELECT row_id, count(*) AS nnz, CAST(sum(col_id) AS BIGINT) AS cols FROM inc GROUP BY row_id")
def sink_packed_roundtrip(spark, sf_dir):
    from ..sources.model_store import read_packed, write_packed

    mat, path = ingest.doc_word(spark, sf_dir, 200), scratch(spark)
    write_packed(mat, path)
    return read_packed(spark, path, mat.N, mat.D, "binary").df.select("row_id", F.size("idx").cast("long").alias("nnz"), F.aggregate("idx", F.lit(0).cast("long"), lambda s, x: s + x).alias("cols"))


# ---- incidence and other matrices


@query("inc_doc_word", f"WITH {inc(2000)} SELECT * FROM inc")
def inc_doc_word(spark, sf_dir):
    return ingest.incidence(ingest.doc_words(spark, sf_dir), 2000)


@query("inc_line_word", f"WITH {inc(2000, LINEW)} SELECT * FROM inc")
def inc_line_word(spark, sf_dir):
    return ingest.incidence(ingest.line_words(spark, sf_dir), 2000)


@query("inc_basket", f"WITH {BASKET} SELECT * FROM basket")
def inc_basket(spark, sf_dir):
    return ingest.baskets(spark, sf_dir)


@query("inc_order_part", "SELECT l_orderkey AS row_id, CAST(l_partkey AS INTEGER) AS col_id, sum(l_quantity) AS v FROM lineitem GROUP BY 1, 2")
def inc_order_part(spark, sf_dir):
    return read(spark, sf_dir, "lineitem").groupBy(F.col("l_orderkey").alias("row_id"), F.col("l_partkey").cast("int").alias("col_id")).agg(F.sum("l_quantity").alias("v"))


@query("mat_supplier_part", SUPPLIER)
def mat_supplier_part(spark, sf_dir):
    return ingest.supplier_parts(spark, sf_dir).withColumn("v", F.round("v", 2))


@query("mat_user_hour", f"WITH {HOURS} SELECT row_id, col_id, round(sum(value), 4) AS v FROM hours GROUP BY 1, 2")
def mat_user_hour(spark, sf_dir):
    return ingest.user_hours(spark, sf_dir)[0].withColumn("v", F.round("v", 4))


@query("mat_emb_concat", f"WITH {CELLS} SELECT CAST(floor(row_id / 50) AS BIGINT) AS row_id, CAST((row_id % 50) * 64 + col_id AS INTEGER) AS col_id, v FROM emb")
def mat_emb_concat(spark, sf_dir):
    return _cells(spark, sf_dir).select(F.floor(F.col("row_id") / 50).cast("long").alias("row_id"), ((F.col("row_id") % 50) * 64 + F.col("col_id")).cast("int").alias("col_id"), "v")


@query("mat_emb_transposed", f"WITH {CELLS} SELECT CAST(col_id AS BIGINT) AS row_id, row_id AS col_id, v FROM emb")
def mat_emb_transposed(spark, sf_dir):
    return _cells(spark, sf_dir).select(F.col("col_id").cast("long").alias("row_id"), F.col("row_id").alias("col_id"), "v")


META = f"""WITH {inc(2000)}, {BASKET}, {CELLS},
 all_ AS (SELECT 'doc_word' AS matrix, row_id, col_id FROM inc UNION ALL SELECT 'basket', row_id, col_id FROM basket UNION ALL SELECT 'embeddings', row_id, col_id FROM emb),
 n AS (SELECT 'doc_word' AS matrix, (SELECT count(*) FROM documents) AS n UNION ALL SELECT 'basket', (SELECT count(*) FROM customer) UNION ALL SELECT 'embeddings', (SELECT count(*) FROM embeddings))
SELECT matrix, n.n AS n_rows, count(DISTINCT col_id) AS n_cols, count(*) AS nnz, round(count(*) / (CAST(n.n AS DOUBLE) * count(DISTINCT col_id)), 8) AS density FROM all_ JOIN n USING (matrix) GROUP BY matrix, n.n"""


@query("mat_meta", META)
def mat_meta(spark, sf_dir):
    mats = {"doc_word": (inc_doc_word(spark, sf_dir), "documents"), "basket": (ingest.baskets(spark, sf_dir), "customer"), "embeddings": (_cells(spark, sf_dir), "embeddings")}
    out = None
    for name, (t, source) in mats.items():
        n = read(spark, sf_dir, source).agg(F.count("*").alias("n_rows"))
        m = t.agg(F.count_distinct("col_id").alias("n_cols"), F.count("*").alias("nnz")).crossJoin(n)
        m = m.select(F.lit(name).alias("matrix"), "n_rows", "n_cols", "nnz", F.round(F.col("nnz") / (F.col("n_rows").cast("double") * F.col("n_cols")), 8).alias("density"))
        out = m if out is None else out.unionByName(m)
    return out


@query("pack_rows", f"WITH {inc(500)} SELECT row_id, array_to_string(list(col_id ORDER BY col_id), ',') AS cols, count(*) AS nnz FROM inc GROUP BY row_id")
def pack_rows(spark, sf_dir):
    return ingest.doc_word(spark, sf_dir, 500).df.select("row_id", F.array_join(F.col("idx").cast("array<string>"), ",").alias("cols"), F.size("idx").cast("long").alias("nnz"))


@query("unpack_rows", f"WITH {inc(500)} SELECT * FROM inc")
def unpack_rows(spark, sf_dir):
    return layouts.unpack(ingest.doc_word(spark, sf_dir, 500))


@query("inc_page_word", r"""WITH t AS (SELECT page_id, regexp_replace(html, '<[^>]*>', ' ', 'g') AS x FROM pages)
SELECT DISTINCT page_id AS row_id, unnest(regexp_extract_all(lower(x), '\p{L}+')) AS token FROM t""")
def inc_page_word(spark, sf_dir):
    plain = F.regexp_replace("html", "<[^>]*>", " ")
    return read(spark, sf_dir, "pages").select(F.col("page_id").alias("row_id"), F.explode(F.array_distinct(ingest.tokens(plain))).alias("token"))


# ---- filters and projections


@query("flt_topk_columns", f"WITH {DOCW}, {vocab(100)} SELECT token, df, col_id FROM vocab")
def flt_topk_columns(spark, sf_dir):
    return ingest.dictionary(ingest.doc_words(spark, sf_dir), top=100)


@query("flt_min_df", f"WITH {DOCW} SELECT token, count(*) AS df FROM docw GROUP BY token HAVING count(*) >= 5")
def flt_min_df(spark, sf_dir):
    return ingest.dictionary(ingest.doc_words(spark, sf_dir), min_df=5).select("token", "df")


HASHED = "((((({} % 1000003) * 48271 + 11) % 1000003) * 69621 + 7) % 1000003) < 100000"


@query("flt_hash_rows", f"SELECT doc_id, n_chars FROM documents WHERE {HASHED.format('doc_id')}")
def flt_hash_rows(spark, sf_dir):
    return read(spark, sf_dir, "documents").where(layouts.hash_below("doc_id", 0.1)).select("doc_id", "n_chars")


@query("sample_rows_hash", f"WITH {LINEW} SELECT DISTINCT row_id FROM docw WHERE {HASHED.format('row_id')}")
def sample_rows_hash(spark, sf_dir):
    return ingest.line_words(spark, sf_dir).select("row_id").where(layouts.hash_below("row_id", 0.1)).distinct()


@query("flt_nonzero", "SELECT l_orderkey, l_linenumber, l_discount FROM lineitem WHERE l_discount <> 0 AND l_discount IS NOT NULL AND NOT isnan(l_discount)")
def flt_nonzero(spark, sf_dir):
    x = F.col("l_discount")
    return read(spark, sf_dir, "lineitem").where((x != 0) & x.isNotNull() & ~F.isnan(x)).select("l_orderkey", "l_linenumber", "l_discount")


@query("proj_binarize", "SELECT o_orderkey, CASE WHEN o_totalprice > 150000 THEN 1 ELSE 0 END AS high FROM orders")
def proj_binarize(spark, sf_dir):
    return read(spark, sf_dir, "orders").select("o_orderkey", F.when(F.col("o_totalprice") > 150000, 1).otherwise(0).alias("high"))


@query("flt_date_slice", "SELECT l_orderkey, l_partkey FROM lineitem WHERE l_shipdate BETWEEN TIMESTAMP '1996-01-01' AND TIMESTAMP '1996-06-30'")
def flt_date_slice(spark, sf_dir):
    ts = lambda s: F.lit(s).cast("timestamp")
    return read(spark, sf_dir, "lineitem").where(F.col("l_shipdate").between(ts("1996-01-01"), ts("1996-06-30"))).select("l_orderkey", "l_partkey")


@query("flt_like_in", "SELECT p_partkey, p_brand FROM part WHERE p_size IN (1, 5, 10, 15) AND p_brand LIKE '%3'")
def flt_like_in(spark, sf_dir):
    return read(spark, sf_dir, "part").where(F.col("p_size").isin(1, 5, 10, 15) & F.col("p_brand").like("%3")).select("p_partkey", "p_brand")


# ---- joins


@query("join_vocab_lookup", f"WITH {DOCW}, {vocab(300)} SELECT row_id, token, col_id FROM docw JOIN vocab USING (token)")
def join_vocab_lookup(spark, sf_dir):
    words = ingest.doc_words(spark, sf_dir)
    return words.join(F.broadcast(ingest.dictionary(words, top=300)), "token").select("row_id", "token", "col_id")


@query("join_orders_lineitem", "SELECT o_custkey, count(*) AS n, round(sum(l_extendedprice), 2) AS total FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_custkey")
def join_orders_lineitem(spark, sf_dir):
    lines, orders = read(spark, sf_dir, "lineitem"), read(spark, sf_dir, "orders")
    return lines.hint("merge").join(orders, lines["l_orderkey"] == orders["o_orderkey"]).groupBy("o_custkey").agg(F.count("*").alias("n"), F.round(F.sum("l_extendedprice"), 2).alias("total"))


@query("rows_sampled_semi", f"SELECT doc_id, lang FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE {HASHED.format('doc_id')})")
def rows_sampled_semi(spark, sf_dir):
    some = read(spark, sf_dir, "labels").where(layouts.hash_below("doc_id", 0.1))
    return read(spark, sf_dir, "documents").join(some, "doc_id", "left_semi").select("doc_id", "lang")


@query("rows_empty_anti", f"WITH {inc(50)} SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT row_id FROM inc)")
def rows_empty_anti(spark, sf_dir):
    t = ingest.incidence(ingest.doc_words(spark, sf_dir), 50)
    docs = read(spark, sf_dir, "documents").select("doc_id")
    return docs.join(t, docs["doc_id"] == t["row_id"], "left_anti")


@query("dense_fill_means", f"WITH {BASKET}, m AS (SELECT col_id, sum(v) / (SELECT count(*) FROM customer) AS mean FROM basket GROUP BY col_id) SELECT CAST(p_partkey AS INTEGER) AS col_id, round(coalesce(mean, 0), 9) AS mean FROM part LEFT JOIN m ON m.col_id = p_partkey")
def dense_fill_means(spark, sf_dir):
    N = read(spark, sf_dir, "customer").count()
    m = ops.column_means(ingest.baskets(spark, sf_dir), N)
    cols = read(spark, sf_dir, "part").select(F.col("p_partkey").cast("int").alias("col_id"))
    return cols.join(m, "col_id", "left").select("col_id", F.round(F.coalesce("mean", F.lit(0.0)), 9).alias("mean"))


@query("sparse_vec_diff", f"WITH {BASKET} SELECT coalesce(a.row_id, b.row_id - 1) AS row_id, coalesce(a.col_id, b.col_id) AS col_id, coalesce(a.v, 0) - coalesce(b.v, 0) AS diff FROM basket a FULL OUTER JOIN basket b ON b.row_id = a.row_id + 1 AND b.col_id = a.col_id")
def sparse_vec_diff(spark, sf_dir):
    """Each sparse row less the row of the next id, non-zeros of either."""
    t = ingest.baskets(spark, sf_dir)
    a, b = t.select("row_id", "col_id", F.col("v").alias("a")), t.select(F.col("row_id") - 1, "col_id", F.col("v").alias("b")).toDF("row_id", "col_id", "b")
    return a.join(b, ["row_id", "col_id"], "full").select("row_id", "col_id", (F.coalesce("a", F.lit(0.0)) - F.coalesce("b", F.lit(0.0))).alias("diff"))


@query("feat_price_bands", "SELECT p_partkey, b.band FROM part JOIN (SELECT CAST(unnest(range(0, 40)) AS INTEGER) AS band) b ON p_retailprice >= b.band * 100 AND p_retailprice < (b.band + 1) * 100")
def feat_price_bands(spark, sf_dir):
    """A range join by its bin key: bands are equally wide, so the band of a price is a division, not a search."""
    parts = read(spark, sf_dir, "part").withColumn("band", F.floor(F.col("p_retailprice") / 100).cast("int"))
    bands = spark.range(40).select(F.col("id").cast("int").alias("band"))
    return parts.join(F.broadcast(bands), "band").where((F.col("p_retailprice") >= F.col("band") * 100) & (F.col("p_retailprice") < (F.col("band") + 1) * 100)).select("p_partkey", "band")


@query("feat_asof_purchase", "SELECT event_id, last_value(CASE WHEN event_type = 'purchase' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS last_purchase FROM events")
def feat_asof_purchase(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    bought = F.when(F.col("event_type") == "purchase", F.col("event_id"))
    return read(spark, sf_dir, "events").select("event_id", F.last(bought, ignorenulls=True).over(w).alias("last_purchase"))


@query("join_star_basket_profile", """SELECT r_name, p_type, count(*) AS nnz, count(DISTINCT o_custkey) AS n_rows FROM (SELECT DISTINCT o_custkey, l_partkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey)
JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey JOIN part ON l_partkey = p_partkey GROUP BY r_name, p_type""")
def join_star_basket_profile(spark, sf_dir):
    b = ingest.baskets(spark, sf_dir).select(F.col("row_id").alias("c_custkey"), F.col("col_id").cast("long").alias("p_partkey"))
    places = read(spark, sf_dir, "nation").join(read(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))  # 25 rows
    whole = b.join(read(spark, sf_dir, "customer").select("c_custkey", "c_nationkey"), "c_custkey").join(F.broadcast(places), F.col("c_nationkey") == F.col("n_nationkey"))
    return whole.join(read(spark, sf_dir, "part").select("p_partkey", "p_type"), "p_partkey").groupBy("r_name", "p_type").agg(F.count("*").alias("nnz"), F.count_distinct("c_custkey").alias("n_rows"))


@query("set_benchmark_overlap", rf"WITH {DOCW}, b AS (SELECT DISTINCT unnest(regexp_extract_all(lower(text), '\p{{L}}+')) AS token FROM benchmark) SELECT token FROM b WHERE token NOT IN (SELECT token FROM docw)")
def set_benchmark_overlap(spark, sf_dir):
    b = read(spark, sf_dir, "benchmark").select(F.explode(ingest.tokens(F.col("text"))).alias("token")).distinct()
    return b.join(ingest.doc_words(spark, sf_dir), "token", "left_anti")


# ---- aggregations


@query("agg_column_means", f"WITH {BASKET} SELECT col_id, round(sum(v) / (SELECT count(*) FROM customer), 9) AS mean FROM basket GROUP BY col_id")
def agg_column_means(spark, sf_dir):
    m = ops.column_means(ingest.baskets(spark, sf_dir), read(spark, sf_dir, "customer").count())
    return m.select("col_id", F.round("mean", 9).alias("mean"))


@query("agg_column_nnz", f"WITH {BASKET} SELECT col_id, count(*) AS nnz FROM basket GROUP BY col_id")
def agg_column_nnz(spark, sf_dir):
    return ingest.baskets(spark, sf_dir).groupBy("col_id").agg(F.count("*").alias("nnz"))


@query("agg_row_norms", "WITH t AS (SELECT l_suppkey AS row_id, l_partkey, sum(l_quantity) AS v FROM lineitem GROUP BY 1, 2) SELECT row_id, round(sqrt(sum(v * v)), 6) AS norm FROM t GROUP BY row_id")
def agg_row_norms(spark, sf_dir):
    t = read(spark, sf_dir, "lineitem").groupBy(F.col("l_suppkey").alias("row_id"), "l_partkey").agg(F.sum("l_quantity").alias("v"))
    return t.groupBy("row_id").agg(F.round(F.sqrt(F.sum(F.col("v") * F.col("v"))), 6).alias("norm"))


@query("agg_total_energy", f"WITH {CELLS} SELECT round(sum(v * v), 4) AS energy, count(*) AS nnz FROM emb")
def agg_total_energy(spark, sf_dir):
    return _cells(spark, sf_dir).agg(F.round(F.sum(F.col("v") * F.col("v")), 4).alias("energy"), F.count("*").alias("nnz"))


@query("agg_incidence_distinct", "SELECT l_suppkey, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY l_suppkey")
def agg_incidence_distinct(spark, sf_dir):
    return read(spark, sf_dir, "lineitem").groupBy("l_suppkey").agg(F.count_distinct("l_partkey").alias("parts"))


def _blocks(spark, sf_dir):
    docs = read(spark, sf_dir, "documents").select(F.col("doc_id").alias("row_id"), "lang")
    t = ingest.incidence(ingest.doc_words(spark, sf_dir), 400).withColumn("block", F.floor(F.col("col_id") / 100).cast("long"))
    return t.join(docs, "row_id")


LANGS = f"WITH {inc(400)}, x AS (SELECT lang, CAST(floor(col_id / 100) AS BIGINT) AS block, v FROM inc JOIN documents ON row_id = doc_id)"


@query("agg_rollup_sparsity", f"{LANGS} SELECT lang, block, count(*) AS nnz FROM x GROUP BY ROLLUP (lang, block)")
def agg_rollup_sparsity(spark, sf_dir):
    return _blocks(spark, sf_dir).rollup("lang", "block").agg(F.count("*").alias("nnz"))


@query("agg_cube_energy", f"{LANGS} SELECT lang, block, sum(v * v) AS energy FROM x GROUP BY CUBE (lang, block)")
def agg_cube_energy(spark, sf_dir):
    return _blocks(spark, sf_dir).cube("lang", "block").agg(F.sum(F.col("v") * F.col("v")).alias("energy"))


@query("agg_grouping_sets", f"{LANGS} SELECT lang, block, count(*) AS nnz FROM x GROUP BY GROUPING SETS ((lang), (block), ())")
def agg_grouping_sets(spark, sf_dir):
    x = _blocks(spark, sf_dir)
    return x.groupingSets([["lang"], ["block"], []], "lang", "block").agg(F.count("*").alias("nnz"))


@query("pivot_type_hour", "SELECT CAST(hour(ts) AS INTEGER) AS h, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'purchase') AS purchase, count(*) FILTER (event_type = 'view') AS view FROM events GROUP BY 1")
def pivot_type_hour(spark, sf_dir):
    p = read(spark, sf_dir, "events").groupBy(F.hour("ts").alias("h")).pivot("event_type", ["click", "purchase", "view"]).count()
    return p.na.fill(0)


@query("unpivot_lineitem", "SELECT l_orderkey, l_linenumber, 'discount' AS measure, l_discount AS v FROM lineitem UNION ALL SELECT l_orderkey, l_linenumber, 'tax', l_tax FROM lineitem")
def unpivot_lineitem(spark, sf_dir):
    lines = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", F.col("l_discount").alias("discount"), F.col("l_tax").alias("tax"))
    return lines.unpivot(["l_orderkey", "l_linenumber"], ["discount", "tax"], "measure", "v")


@query("agg_covar_builtin", "SELECT round(covar_samp(l_quantity, l_extendedprice) / 1e4, 6) AS c, round(covar_pop(l_discount, l_tax) * 1e4, 6) AS p, round(corr(l_quantity, l_extendedprice), 8) AS r FROM lineitem")
def agg_covar_builtin(spark, sf_dir):
    return read(spark, sf_dir, "lineitem").agg(F.round(F.covar_samp("l_quantity", "l_extendedprice") / 1e4, 6).alias("c"), F.round(F.covar_pop("l_discount", "l_tax") * 1e4, 6).alias("p"), F.round(F.corr("l_quantity", "l_extendedprice"), 8).alias("r"))


@query("agg_top_loading", f"WITH {CELLS} SELECT row_id, arg_max(col_id, abs(v)) AS at, round(max(abs(v)), 7) AS size FROM emb GROUP BY row_id")
def agg_top_loading(spark, sf_dir):
    return _cells(spark, sf_dir).groupBy("row_id").agg(F.max_by("col_id", F.abs("v")).alias("at"), F.round(F.max(F.abs("v")), 7).alias("size"))


@query("agg_array_sum", f"WITH {CELLS} SELECT label, col_id, round(sum(v), 5) AS s FROM emb JOIN embeddings ON row_id = vec_id GROUP BY label, col_id")
def agg_array_sum(spark, sf_dir):
    """Arrays summed in pieces of a label: a task stacks a piece, so a label may hold any share of the rows."""
    from ..functions.udf import vec_sum

    rows = read(spark, sf_dir, "embeddings").select("label", F.floor(F.col("vec_id") / 1024).alias("piece"), F.col("embedding").cast("array<double>").alias("v"))
    parts = rows.groupBy("label", "piece").agg(vec_sum("v").alias("s"))
    cells = parts.select("label", F.posexplode("s").alias("col_id", "x"))
    return cells.groupBy("label", "col_id").agg(F.round(F.sum("x"), 5).alias("s"))


@query("agg_approx_vocab")
def agg_approx_vocab(spark, sf_dir):
    return ingest.doc_words(spark, sf_dir).agg(F.approx_count_distinct("token", 0.02).alias("words"))


@query("agg_quantile_nnz")
def agg_quantile_nnz(spark, sf_dir):
    n = ingest.doc_words(spark, sf_dir).groupBy("row_id").agg(F.count("*").alias("nnz"))
    return n.agg(F.percentile_approx("nnz", [0.5, 0.9, 0.99], 1000).alias("nnz"))


# ---- windows, sorts, sets


@query("win_vocab_ids", f"WITH {DOCW} SELECT token, count(*) AS df, CAST(row_number() OVER (ORDER BY count(*) DESC, token) - 1 AS INTEGER) AS col_id FROM docw GROUP BY token")
def win_vocab_ids(spark, sf_dir):
    return ingest.dictionary(ingest.doc_words(spark, sf_dir))


@query("win_df_rank", f"WITH {DOCW}, {vocab(500)} SELECT token, CAST(rank() OVER (ORDER BY df DESC) AS INTEGER) AS r, CAST(dense_rank() OVER (ORDER BY df DESC) AS INTEGER) AS dr FROM vocab")
def win_df_rank(spark, sf_dir):
    w = Window.orderBy(F.desc("df"))
    return ingest.dictionary(ingest.doc_words(spark, sf_dir), top=500).select("token", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"))


@query("win_ntile_rows", "SELECT doc_id, CAST(ntile(10) OVER (PARTITION BY lang ORDER BY n_chars, doc_id) AS INTEGER) AS tile FROM documents")
def win_ntile_rows(spark, sf_dir):
    return tiles(read(spark, sf_dir, "documents").select("doc_id", "lang", "n_chars"), 10)


def tiles(docs, k: int):
    """ntile by n_chars, then doc_id, in each language: ranks are counts of shorter documents, summed over the different
    lengths, plus the place among documents of one length; no task sorts a whole language."""
    by = docs.groupBy("lang", "n_chars").agg(F.count("*").alias("same"))
    up = Window.partitionBy("lang").orderBy("n_chars").rowsBetween(Window.unboundedPreceding, -1)
    by = by.withColumn("before", F.coalesce(F.sum("same").over(up), F.lit(0))).withColumn("n", F.sum("same").over(Window.partitionBy("lang")))
    place = F.row_number().over(Window.partitionBy("lang", "n_chars").orderBy("doc_id")) - 1
    own = docs.withColumn("place", place)
    at = (own["lang"].eqNullSafe(by["lang"])) & (own["n_chars"].eqNullSafe(by["n_chars"]))
    r = own.join(by, at).select(own["doc_id"], (F.col("place") + F.col("before")).alias("rank"), F.floor(F.col("n") / k).alias("size"), (F.col("n") % k).alias("longer"))
    cut = F.col("longer") * (F.col("size") + 1)
    tile = F.when(F.col("rank") < cut, F.floor(F.col("rank") / (F.col("size") + 1))).otherwise(F.col("longer") + F.floor((F.col("rank") - cut) / F.greatest("size", F.lit(1))))
    return r.select("doc_id", (tile + 1).cast("int").alias("tile"))


@query("win_cum_energy", f"WITH {CELLS}, e AS (SELECT col_id, sum(v * v) AS e FROM emb GROUP BY col_id) SELECT col_id, round(sum(e) OVER (ORDER BY col_id) / sum(e) OVER (), 8) AS share FROM e")
def win_cum_energy(spark, sf_dir):
    e = _cells(spark, sf_dir).groupBy("col_id").agg(F.sum(F.col("v") * F.col("v")).alias("e"))  # one row per column
    up, whole = Window.orderBy("col_id").rowsBetween(Window.unboundedPreceding, 0), Window.partitionBy()
    return e.select("col_id", F.round(F.sum("e").over(up) / F.sum("e").over(whole), 8).alias("share"))


@query("win_lag_trace", "WITH d AS (SELECT CAST(date_trunc('day', ts) AS DATE) AS day, sum(value) AS v FROM events GROUP BY 1) SELECT day, round(v - lag(v) OVER (ORDER BY day), 4) AS gain FROM d")
def win_lag_trace(spark, sf_dir):
    d = read(spark, sf_dir, "events").groupBy(F.to_date("ts").alias("day")).agg(F.sum("value").alias("v"))
    return d.select("day", F.round(F.col("v") - F.lag("v").over(Window.orderBy("day")), 4).alias("gain"))


@query("win_range_events", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch(date_trunc('second', ts)) RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS n FROM events")
def win_range_events(spark, sf_dir):
    ev = read(spark, sf_dir, "events").withColumn("s", F.unix_timestamp(F.date_trunc("second", "ts")))
    return ev.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("s").rangeBetween(-3600, 0)).alias("n"))


@query("win_topk_per_lang", f"WITH {DOCW}, c AS (SELECT lang, token, count(*) AS n FROM docw JOIN documents ON row_id = doc_id GROUP BY 1, 2), r AS (SELECT *, row_number() OVER (PARTITION BY lang ORDER BY n DESC, token) AS k FROM c) SELECT lang, token, n FROM r WHERE k <= 5")
def win_topk_per_lang(spark, sf_dir):
    docs = read(spark, sf_dir, "documents").select(F.col("doc_id").alias("row_id"), "lang")
    c = ingest.doc_words(spark, sf_dir).join(docs, "row_id").groupBy("lang", "token").agg(F.count("*").alias("n"))
    k = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "token"))
    return c.withColumn("k", k).where("k <= 5").select("lang", "token", "n")


@query("topk_words", f"WITH {DOCW} SELECT token, count(*) AS df FROM docw GROUP BY token ORDER BY df DESC, token LIMIT 25")
def topk_words(spark, sf_dir):
    return ingest.doc_words(spark, sf_dir).groupBy("token").agg(F.count("*").alias("df")).orderBy(F.desc("df"), "token").limit(25)


@query("topk_residual_rows", f"WITH {CELLS}, m AS (SELECT col_id, avg(v) AS mean FROM emb GROUP BY col_id), r AS (SELECT row_id, sum((v - mean) * (v - mean)) AS e FROM emb JOIN m USING (col_id) GROUP BY row_id) SELECT row_id, round(e, 6) AS e FROM r ORDER BY e DESC, row_id LIMIT 20")
def topk_residual_rows(spark, sf_dir):
    c = _cells(spark, sf_dir)
    m = c.groupBy("col_id").agg(F.avg("v").alias("mean"))
    r = c.join(F.broadcast(m), "col_id").groupBy("row_id").agg(F.sum((F.col("v") - F.col("mean")) ** 2).alias("e"))
    return r.orderBy(F.desc("e"), "row_id").limit(20).select("row_id", F.round("e", 6).alias("e"))


@query("sort_triples", f"WITH {BASKET} SELECT row_id, col_id, row_number() OVER (PARTITION BY row_id ORDER BY col_id) AS at FROM basket")
def sort_triples(spark, sf_dir):
    packed = layouts.pack(ingest.baskets(spark, sf_dir), 0, 0, binary=True).df
    return packed.select("row_id", F.posexplode("idx").alias("p", "col_id")).select("row_id", "col_id", (F.col("p") + 1).cast("long").alias("at"))


WORDS = r"SELECT {} AS source, unnest(regexp_extract_all(lower(text), '\p{{L}}+')) AS token FROM {}"


@query("set_union_sources", f"WITH w AS ({WORDS.format(chr(39) + 'documents' + chr(39), 'documents')} UNION ALL {WORDS.format(chr(39) + 'conversations' + chr(39), 'conversations')}) SELECT source, count(*) AS n, count(DISTINCT token) AS words FROM w GROUP BY source")
def set_union_sources(spark, sf_dir):
    parts = [read(spark, sf_dir, t).select(F.lit(t).alias("source"), F.explode(ingest.tokens(F.col("text"))).alias("token")) for t in ("documents", "conversations")]
    return parts[0].unionByName(parts[1]).groupBy("source").agg(F.count("*").alias("n"), F.count_distinct("token").alias("words"))


def _word_sets(spark, sf_dir):
    return [read(spark, sf_dir, t).select(F.explode(ingest.tokens(F.col("text"))).alias("token")) for t in ("documents", "conversations")]


WORDSET = r"SELECT unnest(regexp_extract_all(lower(text), '\p{{L}}+')) AS token FROM {}"


@query("set_vocab_intersect", f"{WORDSET.format('documents')} INTERSECT {WORDSET.format('conversations')}")
def set_vocab_intersect(spark, sf_dir):
    a, b = _word_sets(spark, sf_dir)
    return a.intersect(b)


@query("set_vocab_except", f"{WORDSET.format('conversations')} EXCEPT {WORDSET.format('documents')}")
def set_vocab_except(spark, sf_dir):
    a, b = _word_sets(spark, sf_dir)
    return b.subtract(a)


@query("set_exceptall_triples", "SELECT l_suppkey, l_partkey FROM lineitem EXCEPT ALL SELECT l_suppkey, l_partkey FROM lineitem WHERE l_returnflag = 'R'")
def set_exceptall_triples(spark, sf_dir):
    lines = read(spark, sf_dir, "lineitem")
    return lines.select("l_suppkey", "l_partkey").exceptAll(lines.where("l_returnflag = 'R'").select("l_suppkey", "l_partkey"))


# ---- scalar functions


@query("fn_tokens", r"SELECT doc_id, CAST(len(regexp_extract_all(lower(text), '\p{L}+')) AS INTEGER) AS n, regexp_extract(lower(text), '\p{L}+') AS first FROM documents")
def fn_tokens(spark, sf_dir):
    t = ingest.tokens(F.col("text"))
    return read(spark, sf_dir, "documents").select("doc_id", F.size(t).alias("n"), F.coalesce(F.get(t, F.lit(0)), F.lit("")).alias("first"))


@query("fn_strip_html", "SELECT page_id, length(regexp_replace(html, '<[^>]*>', '', 'g')) AS n FROM pages")
def fn_strip_html(spark, sf_dir):
    return read(spark, sf_dir, "pages").select("page_id", F.length(F.regexp_replace("html", "<[^>]*>", "")).cast("long").alias("n"))


@query("fn_json_props", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events")
def fn_json_props(spark, sf_dir):
    return read(spark, sf_dir, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@query("fn_date_buckets", "SELECT event_id, CAST(hour(ts) AS INTEGER) AS h, CAST(date_diff('day', TIMESTAMP '2024-01-01', date_trunc('day', ts)) AS INTEGER) AS d FROM events")
def fn_date_buckets(spark, sf_dir):
    return read(spark, sf_dir, "events").select("event_id", F.hour("ts").alias("h"), F.datediff("ts", F.lit("2024-01-01").cast("date")).alias("d"))


@query("fn_dot_product", f"WITH {CELLS}, q AS (SELECT col_id, avg(v) AS qv FROM emb GROUP BY col_id) SELECT row_id, round(sum(v * qv), 6) AS dot FROM emb JOIN q USING (col_id) GROUP BY row_id")
def fn_dot_product(spark, sf_dir):
    """Each vector with the mean of all."""
    rows = read(spark, sf_dir, "embeddings")
    q = rows.agg(F.array(*[F.avg(F.get("embedding", F.lit(j)).cast("double")) for j in range(64)]).alias("q"))  # one row
    return rows.crossJoin(F.broadcast(q)).select(F.col("vec_id").alias("row_id"), F.round(dot(F.col("embedding"), F.col("q")), 6).alias("dot"))


@query("fn_row_l1_l2", f"WITH {CELLS} SELECT row_id, round(sum(abs(v)), 5) AS l1, round(sqrt(sum(v * v)), 5) AS l2, round(max(abs(v)), 6) AS linf FROM emb GROUP BY row_id")
def fn_row_l1_l2(spark, sf_dir):
    a = F.transform(F.col("embedding").cast("array<double>"), lambda x: F.abs(x))
    rows = read(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("row_id"), a.alias("a"))
    return rows.select("row_id", F.round(F.aggregate("a", F.lit(0.0), lambda s, x: s + x), 5).alias("l1"), F.round(F.sqrt(dot(F.col("a"), F.col("a"))), 5).alias("l2"), F.round(F.array_max("a"), 6).alias("linf"))


@query("fn_map_row", f"WITH {BASKET} SELECT row_id, count(*) AS n, CAST(max(col_id) AS INTEGER) AS last, sum(v * 2) AS twice FROM basket GROUP BY row_id")
def fn_map_row(spark, sf_dir):
    packed = layouts.pack(ingest.baskets(spark, sf_dir), 0, 0).df
    m = packed.select("row_id", F.transform_values(F.map_from_arrays("idx", "val"), lambda k, v: v * 2).alias("m"))
    return m.select("row_id", F.size("m").cast("long").alias("n"), F.array_max(F.map_keys("m")).alias("last"), F.aggregate(F.map_values("m"), F.lit(0.0), lambda s, x: s + x).alias("twice"))


@query("fn_array_concat_vectors", f"WITH {CELLS} SELECT CAST(floor(row_id / 50) AS BIGINT) AS row_id, count(*) AS n, round(sum(v), 5) AS s FROM emb GROUP BY 1")
def fn_array_concat_vectors(spark, sf_dir):
    rows = read(spark, sf_dir, "embeddings").select(F.floor(F.col("vec_id") / 50).cast("long").alias("row_id"), F.struct("vec_id", F.col("embedding").cast("array<double>").alias("e")).alias("x"))
    long_ = rows.groupBy("row_id").agg(F.flatten(F.transform(F.sort_array(F.collect_list("x")), lambda x: x["e"])).alias("v"))
    return long_.select("row_id", F.size("v").cast("long").alias("n"), F.round(F.aggregate("v", F.lit(0.0), lambda s, x: s + x), 5).alias("s"))


# ---- streams' batch twins


@query("win_tumbling_features", "SELECT time_bucket(INTERVAL '1 hour', ts) AS w_start, user_id, count(*) AS n, round(sum(value), 6) AS total FROM events GROUP BY 1, 2")
def win_tumbling_features(spark, sf_dir):
    from ..streaming.streams import window_features

    return window_features(read(spark, sf_dir, "events"), "1 hour").withColumn("total", F.round("total", 6))


@query("win_sliding_features", "SELECT time_bucket(INTERVAL '1 hour', ts) - k * INTERVAL '1 hour' AS w_start, user_id, count(*) AS n, round(sum(value), 6) AS total FROM events, (SELECT unnest(range(2)) AS k) GROUP BY 1, 2")
def win_sliding_features(spark, sf_dir):
    from ..streaming.streams import window_features

    return window_features(read(spark, sf_dir, "events"), "2 hours", "1 hour").withColumn("total", F.round("total", 6))


@query("win_session_features", """WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER w < INTERVAL '30 minutes' THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS session FROM g)
SELECT min(ts) AS w_start, user_id, count(*) AS n, round(sum(value), 6) AS total FROM s GROUP BY user_id, session""")
def win_session_features(spark, sf_dir):
    from ..streaming.streams import session_features

    return session_features(read(spark, sf_dir, "events"), "30 minutes").withColumn("total", F.round("total", 6))


# ---- streams that stream: files in, all of them read once, results from the sink


def _stream(spark, sf_dir):
    from ..streaming.streams import EVENTS

    return spark.readStream.schema(EVENTS).parquet(f"{sf_dir}/events*.parquet")


@query("stream_col_sums", "SELECT event_type, count(*) AS n, round(sum(value), 4) AS s, round(sum(value * value), 3) AS e FROM events GROUP BY event_type")
def stream_col_sums(spark, sf_dir):
    from ..streaming.streams import column_sums, drained

    s = drained(column_sums(_stream(spark, sf_dir)), "complete")
    return s.select("event_type", "n", F.round("s", 4).alias("s"), F.round("e", 3).alias("e"))


@query("stream_tumbling_features", "WITH w AS (SELECT time_bucket(INTERVAL '1 hour', ts) AS w_start, user_id, count(*) AS n, round(sum(value), 6) AS total FROM events GROUP BY 1, 2) SELECT * FROM w WHERE w_start + INTERVAL '2 hours' <= (SELECT max(ts) FROM events)")
def stream_tumbling_features(spark, sf_dir):
    """Windows that the watermark of an hour has closed."""
    from ..streaming.streams import drained, window_features

    return drained(window_features(_stream(spark, sf_dir), "1 hour"), "append").withColumn("total", F.round("total", 6))


@query("stream_once_each", "SELECT event_type, count(DISTINCT event_id) AS n FROM events GROUP BY event_type")
def stream_once_each(spark, sf_dir):
    """Each event arrives twice and counts once."""
    from ..streaming.streams import drained, once_each

    twice = _stream(spark, sf_dir).withColumn("again", F.explode(F.array(F.lit(1), F.lit(2)))).drop("again")
    return drained(once_each(twice).select("event_type", "event_id"), "append").groupBy("event_type").agg(F.count("*").alias("n"))


@query("stream_latest_latent", "SELECT user_id, count(*) AS n FROM events GROUP BY user_id")
def stream_latest_latent(spark, sf_dir):
    """State per user: how many latent rows went into its running mean."""
    from ..streaming.streams import drained, latest_latent

    rows = _stream(spark, sf_dir).select("user_id", F.array("value", F.lit(1.0)).alias("z"))
    return drained(latest_latent(rows), "update").groupBy("user_id").agg(F.max("n").alias("n"))


ROW_NORMS = "SELECT row_id, round(sum((v - mean) * (v - mean)), 6) AS sq FROM emb JOIN m USING (col_id) GROUP BY row_id"


@query("udf_residual", f"WITH {CELLS}, m AS (SELECT col_id, avg(v) AS mean FROM emb GROUP BY col_id) {ROW_NORMS}")
def udf_residual(spark, sf_dir):
    """A row's part within the plane and its residual make up its centred length."""
    from ..functions.udf import pca_project, pca_residual
    from ..models import baselines

    mat = ingest.embeddings(spark, sf_dir)
    fit = baselines.cov_eig_fit(mat, 8)
    z = mat.df.select("row_id", pca_project(fit)("vec").alias("z"), pca_residual(fit)("vec").alias("r"))
    return z.select("row_id", F.round(F.aggregate("z", F.lit(0.0), lambda s, x: s + x * x) + F.col("r"), 6).alias("sq"))


@query("udf_project_sparse", f"WITH {BASKET}, m AS (SELECT col_id, sum(v) / (SELECT count(*) FROM customer) AS mean FROM basket GROUP BY col_id) SELECT row_id, round(sum(v * v - 2 * v * mean) + (SELECT sum(mean * mean) FROM m), 6) AS sq FROM basket JOIN m USING (col_id) GROUP BY row_id")
def udf_project_sparse(spark, sf_dir):
    """The same of sparse rows; the residual comes from the pass over the matrix."""
    from ..functions.udf import pca_project_sparse
    from ..models import em, score

    mat = ingest.basket(spark, sf_dir).pinned()
    fit = em.finalize(em.lean_em_fit(mat, 5, max_iter=3), mat)
    ones = F.transform("idx", lambda _: F.lit(1.0))
    z = mat.df.select("row_id", pca_project_sparse(fit)("idx", ones).alias("z")).join(score.residuals(mat, fit), "row_id")
    return z.select("row_id", F.round(F.aggregate("z", F.lit(0.0), lambda s, x: s + x * x) + F.col("residual"), 6).alias("sq"))


@query("udtf_explained_variance", f"WITH {NUM4}, t AS (SELECT var_samp(y0) + var_samp(y1) + var_samp(y2) + var_samp(y3) AS total FROM num4) SELECT CAST(4 AS BIGINT) AS components, CAST(1 AS DOUBLE) AS share, round(total, 5) AS total FROM t")
def udtf_explained_variance(spark, sf_dir):
    from ..functions.udf import register
    from ..models import baselines

    register(spark)
    fit = baselines.cov_eig_fit(ingest.measures(spark, sf_dir).pinned(), 4)
    spark.createDataFrame([(fit.variances.tolist(), float(fit.variances.sum()))], "variances array<double>, total double").createOrReplaceTempView("fit_variances")
    out = spark.sql("SELECT e.* FROM fit_variances f, LATERAL explained_variance(f.variances, f.total) e")
    return out.agg(F.count("*").alias("components"), F.round(F.max("cumulative"), 9).alias("share"), F.round(F.sum("variance"), 5).alias("total"))
