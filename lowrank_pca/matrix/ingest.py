"""From tables to matrices: incidence of words, baskets, measures, embeddings."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..session import scratch, written
from .layouts import Mat, pack

#: A word is a run of letters of the lower-cased text; lines end at line feeds and sentence marks.
WORD = r"\p{L}+"
LINE = r"[\n.!?]+"


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokens(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit(WORD), F.lit(0))


def doc_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Different (row_id, token) of every document."""
    docs = read(spark, sf_dir, "documents").select(F.col("doc_id").alias("row_id"), "text")
    return docs.select("row_id", F.explode(F.array_distinct(tokens(F.col("text")))).alias("token"))


def line_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Different (row_id, token) of every line; row_id is doc_id * 2**24 + line number."""
    docs = read(spark, sf_dir, "documents").select("doc_id", F.posexplode(F.split("text", LINE)).alias("line", "text"))
    row = (F.col("doc_id") * (1 << 24) + F.col("line")).alias("row_id")
    return docs.select(row, F.explode(F.array_distinct(tokens(F.col("text")))).alias("token"))


def dictionary(words: DataFrame, *, top: int | None = None, min_df: int = 1) -> DataFrame:
    """(token, df, col_id): ids by falling document frequency, then token.

    With ``top`` the ranks come from a bounded top-k; without it from a range sort with counted offsets, so no
    single task ever sorts the whole vocabulary; the sorted words are a table in the shared folder.
    """
    df = words.groupBy("token").agg(F.count("*").alias("df")).where(F.col("df") >= min_df)
    if top is not None:
        best = df.orderBy(F.desc("df"), "token").limit(top)
        ranked = best.agg(F.array_sort(F.collect_list(F.struct((-F.col("df")).alias("k"), "token"))).alias("all"))
        return ranked.select(F.posexplode("all").alias("col_id", "x")).select("x.token", (-F.col("x.k")).alias("df"), "col_id")
    placed = df.repartitionByRange(F.desc("df"), "token").sortWithinPartitions(F.desc("df"), "token").withColumn("part", F.spark_partition_id()).withColumn("at", F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1))
    path = scratch(words.sparkSession)
    placed.write.parquet(path)  # both readers must see one range partitioning, whatever is run again
    placed = words.sparkSession.read.schema(placed.schema).parquet(path)
    sizes = placed.groupBy("part").agg(F.count("*").alias("n"))
    before = sizes.select("part", F.coalesce(F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    return placed.join(F.broadcast(before), "part").select("token", "df", (F.col("at") + F.col("before")).cast("int").alias("col_id"))


def incidence(words: DataFrame, top: int | None, min_df: int = 1) -> DataFrame:
    """Triples of the ``top`` most frequent words, or of all with ``min_df`` rows at least; the dictionary is broadcast
    if a count of its rows allows it."""
    from ..plans.planner import broadcast_if_small

    own = dictionary(words, top=top, min_df=min_df)
    own = F.broadcast(own) if top is not None and top <= 100_000 else broadcast_if_small(own)
    return words.join(own, "token").select("row_id", "col_id", F.lit(1.0).alias("v"))


def _words_matrix(words: DataFrame, N: int | None, top: int | None, min_df: int) -> Mat:
    words = written(words)  # texts are cut into words once; the dictionary and the matrix both read the table
    N = words.select(F.count_distinct("row_id")).first()[0] if N is None else N
    D = top if top is not None else words.groupBy("token").count().where(F.col("count") >= min_df).count()
    return pack(incidence(words, top, min_df), N, D, binary=True)


def doc_word(spark: SparkSession, sf_dir: str, top: int | None = 2000, min_df: int = 1) -> Mat:
    """Documents x words: the ``top`` most frequent ones, or with None the whole vocabulary."""
    return _words_matrix(doc_words(spark, sf_dir), read(spark, sf_dir, "documents").count(), top, min_df)


def line_word(spark: SparkSession, sf_dir: str, top: int | None = 2000, min_df: int = 1) -> Mat:
    """Lines x words, likewise; lines without words are no rows."""
    return _words_matrix(line_words(spark, sf_dir), None, top, min_df)


def turn_word(spark: SparkSession, sf_dir: str, top: int | None = 2000) -> Mat:
    """Turns of conversations x words: a second source of short rows. row_id is conv_id * 2**24 + turn."""
    turns = read(spark, sf_dir, "conversations").select((F.col("conv_id") * (1 << 24) + F.col("turn")).alias("row_id"), F.explode(F.array_distinct(tokens(F.col("text")))).alias("token"))
    return _words_matrix(turns.distinct(), None, top, 1)


def baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customer x part incidence triples; col_id is the part key, from 0 on."""
    lines = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    orders = read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    pairs = lines.join(orders, lines["l_orderkey"] == orders["o_orderkey"]).select(F.col("o_custkey").alias("row_id"), F.col("l_partkey").cast("int").alias("col_id")).distinct()
    return pairs.withColumn("v", F.lit(1.0))


def basket(spark: SparkSession, sf_dir: str) -> Mat:
    N = read(spark, sf_dir, "customer").count()
    D = read(spark, sf_dir, "part").agg(F.max("p_partkey") + 1).first()[0]
    return pack(baskets(spark, sf_dir), N, D, binary=True)


def supplier_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = read(spark, sf_dir, "lineitem")
    return lines.groupBy(F.col("l_suppkey").alias("row_id"), F.col("l_partkey").cast("int").alias("col_id")).agg(F.sum("l_extendedprice").alias("v"))


def supplier_part(spark: SparkSession, sf_dir: str) -> Mat:
    N = read(spark, sf_dir, "supplier").count()
    D = read(spark, sf_dir, "part").agg(F.max("p_partkey") + 1).first()[0]
    return pack(supplier_parts(spark, sf_dir), N, D)


def user_hours(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, int]:
    """(triples, columns) of user x (event type, hour) sums; col_id = type index * hours + hour since the first day."""
    ev = read(spark, sf_dir, "events").select("user_id", "event_type", "ts", "value")
    span = ev.agg(F.array_sort(F.collect_set("event_type")).alias("kinds"), F.min(F.to_date("ts")).alias("first"), F.max(F.to_date("ts")).alias("last"))
    span = span.withColumn("hours", (F.date_diff("last", "first") + 1) * 24)
    hour = F.date_diff(F.to_date("ts"), F.col("first")) * 24 + F.hour("ts")
    col = ((F.array_position("kinds", F.col("event_type")) - 1) * F.col("hours") + hour).cast("int")
    cells = ev.crossJoin(F.broadcast(span)).groupBy(F.col("user_id").alias("row_id"), col.alias("col_id")).agg(F.sum("value").alias("v"))  # one row of kinds and days
    one = span.select(F.size("kinds") * F.col("hours")).first()[0]
    return cells, int(one or 0)


def user_hour(spark: SparkSession, sf_dir: str) -> Mat:
    N = read(spark, sf_dir, "events").agg(F.count_distinct("user_id")).first()[0]
    cells, D = user_hours(spark, sf_dir)
    return pack(cells.where("v <> 0"), N, D)


def embeddings(spark: SparkSession, sf_dir: str) -> Mat:
    rows = read(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("row_id"), F.col("embedding").cast("array<double>").alias("vec"))
    return Mat(rows, rows.count(), 64, "dense")


def scaled(mat: Mat, times: int, jitter: float = 0.0, seed: int = 1) -> Mat:
    """``times`` copies of every row with ids of their own; dense rows may get a seeded jitter."""
    copies = mat.df.withColumn("copy_", F.explode(F.sequence(F.lit(0), F.lit(times - 1))))
    out = copies.withColumn("row_id", F.col("row_id") * times + F.col("copy_"))
    if jitter and mat.layout == "dense":
        noise = lambda x, j: x + jitter * ((F.pmod(F.xxhash64(F.col("row_id"), j, F.lit(seed)), F.lit(2_000_001)) - 1_000_000) / 1e6)
        out = out.withColumn("vec", F.transform("vec", noise))
    return Mat(out.drop("copy_"), mat.N * times, mat.D, mat.layout)


def embedding_concat(spark: SparkSession, sf_dir: str, group: int = 50) -> Mat:
    """Few very wide rows: ``group`` vectors side by side."""
    rows = read(spark, sf_dir, "embeddings").select(F.col("vec_id"), F.posexplode(F.col("embedding").cast("array<double>")).alias("p", "v"))
    cells = rows.select(F.floor(F.col("vec_id") / group).cast("long").alias("row_id"), ((F.col("vec_id") % group) * 64 + F.col("p")).cast("int").alias("col_id"), "v")
    N = cells.select(F.count_distinct("row_id")).first()[0]
    return pack(cells, N, group * 64)


def measures(spark: SparkSession, sf_dir: str) -> Mat:
    """Four scaled measures of every line item as a dense row."""
    lines = read(spark, sf_dir, "lineitem")
    vec = F.array(F.col("l_quantity") / 10, F.col("l_extendedprice") / 1e4, F.col("l_discount") * 10, F.col("l_tax") * 10)
    rows = lines.select(F.xxhash64("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber").alias("row_id"), vec.alias("vec"))
    return Mat(rows, lines.count(), 4, "dense")
