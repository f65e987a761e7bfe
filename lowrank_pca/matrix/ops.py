"""Products and means on triples: every plan the engine can choose, in relational form."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..kernels.pairs import pair_sums


def column_means(triples: DataFrame, N: int) -> DataFrame:
    """col_id, mean over all N rows, those without non-zeros included."""
    return triples.groupBy("col_id").agg((F.sum("v") / N).alias("mean"))


def start_value(col: Column, k: Column, seed: int = 1) -> Column:
    """A standard normal number from whole-number hashes of column and component, by the Box-Muller rule."""

    def uniform(salt: int) -> Column:
        h = F.pmod((col.cast("long") * 7_919 + k.cast("long") * 104_729 + F.lit(seed * 1_299_709 + salt).cast("long")) * 48_271, F.lit(2_147_483_647).cast("long"))
        h = F.pmod(h * 69_621 + F.lit(salt).cast("long"), F.lit(2_147_483_647).cast("long"))
        return (h.cast("double") + F.lit(0.5).cast("double")) / F.lit(2_147_483_647).cast("double")

    return F.sqrt(F.lit(-2.0).cast("double") * F.ln(uniform(17))) * F.cos(F.lit(6.283185307179586).cast("double") * uniform(101))


def hash_start(spark: SparkSession, D: int, d: int, seed: int = 1) -> DataFrame:
    """col_id, k, w for D columns and d components."""
    cells = spark.range(D * d)
    cells = cells.select(F.floor(F.col("id") / d).cast("int").alias("col_id"), (F.col("id") % d).cast("int").alias("k"))
    return cells.withColumn("w", start_value(F.col("col_id"), F.col("k"), seed))


def started(columns: DataFrame, d: int, seed: int = 1) -> DataFrame:
    """col_id, k, w for the given columns (col_id) and d components."""
    ks = F.explode(F.sequence(F.lit(0), F.lit(d - 1))).alias("k")
    return columns.select("col_id", ks).withColumn("w", start_value(F.col("col_id"), F.col("k"), seed))


def times_small(triples: DataFrame, small: DataFrame) -> DataFrame:
    """Y * B: (row_id, k, v). ``small`` (col_id, k, w) has a row for every column of Y; Spark broadcasts it if its size allows."""
    return triples.join(small, "col_id").groupBy("row_id", "k").agg(F.sum(F.col("v") * F.col("w")).alias("v"))


def centered_times(triples: DataFrame, small: DataFrame, rows: DataFrame, N: int) -> DataFrame:
    """(Y - mean) * B as Y * B - mean * B: Y stays sparse; rows (row_id) names all N rows."""
    image = column_means(triples, N).join(small, "col_id").groupBy("k").agg(F.sum(F.col("mean") * F.col("w")).alias("m"))
    own = times_small(triples, small)
    whole = rows.crossJoin(F.broadcast(image))  # one row per component
    return whole.join(own, ["row_id", "k"], "left").select("row_id", "k", (F.coalesce("v", F.lit(0.0)) - F.col("m")).alias("v"))


def t_times_rows(triples: DataFrame, x: DataFrame) -> DataFrame:
    """Y' * X by outer products of rows: x (row_id, z array) meets each non-zero of its row, sums go by column."""
    return triples.join(x, "row_id").select("col_id", F.posexplode(F.transform("z", lambda z: z * F.col("v"))).alias("k", "p")).groupBy("col_id", "k").agg(F.sum("p").alias("v"))


def t_times_join(triples: DataFrame, x: DataFrame) -> DataFrame:
    """Y' * X with Y transposed first and both sides partitioned by row for an aligned join."""
    turned = triples.select(F.col("col_id").alias("t_row"), F.col("row_id").alias("t_col"), "v").repartition("t_col")
    cells = x.select("row_id", F.posexplode("z").alias("k", "z")).repartition("row_id")
    return turned.hint("merge").join(cells, turned["t_col"] == cells["row_id"]).groupBy(F.col("t_row").alias("col_id"), "k").agg(F.sum(F.col("v") * F.col("z")).alias("v"))


def times_elementwise(a: DataFrame, b: DataFrame) -> DataFrame:
    """The definition: a (i, j, v) times b (j, k, w), summed over j."""
    return a.join(b, "j").groupBy("i", "k").agg(F.sum(F.col("v") * F.col("w")).alias("v"))


#: So few columns are summed before a shuffle: their pairs are few.
FEW = 1024
#: Columns or rows whose means the tasks of ``covariance`` and ``gram`` look up in a shared array.
SHARED = 20_000_000


def _lookup(frame: DataFrame, key: str, value: str) -> tuple[np.ndarray, np.ndarray]:
    """Keys, ascending, and their values."""
    got = frame.select(F.col(key).cast("long"), F.col(value).cast("double")).toArrow()
    keys, values = (got.column(c).to_numpy() for c in (0, 1))
    order = np.argsort(keys)
    return keys[order], values[order]


def covariance(triples: DataFrame, N: int, ddof: int = 1) -> DataFrame:
    """(i, j, c) for i <= j: sums of products of non-zeros, then the means' part taken off. Many columns by ``pair_sums``,
    few by a self-join on the row.

    Pairs of columns that never meet have the means' part alone and are left out. A mean for each column is shared with
    every task.
    """
    from ..session import written

    own = written(triples.select("row_id", "col_id", "v"))
    columns = own.select("col_id").where("col_id is not null").distinct().count()
    if columns <= FEW:
        a, b = own.alias("a"), own.alias("b")
        met = a.join(b, (F.col("a.row_id") == F.col("b.row_id")) & (F.col("a.col_id") <= F.col("b.col_id")))
        sums = met.groupBy(F.col("a.col_id").alias("i"), F.col("b.col_id").alias("j")).agg(F.sum(F.col("a.v") * F.col("b.v")).alias("s"))
        m = column_means(own, N)
        sums = sums.join(m.select(F.col("col_id").alias("i"), F.col("mean").alias("mi")), "i").join(m.select(F.col("col_id").alias("j"), F.col("mean").alias("mj")), "j")
        return sums.select("i", "j", ((F.col("s") - N * F.col("mi") * F.col("mj")) / (N - ddof)).alias("c"))
    if columns > SHARED:
        raise MemoryError(f"more than {SHARED} columns: their means do not fit a task")
    cols, means = _lookup(column_means(own, N).where("col_id is not null"), "col_id", "mean")
    shared = triples.sparkSession.sparkContext.broadcast((cols, means))
    kind = triples.schema["col_id"].dataType

    def finish(i, j, s):
        keys, mu = shared.value
        for a in range(0, len(i), 1 << 18):
            x, y = i[a : a + (1 << 18)], j[a : a + (1 << 18)]
            c = (s[a : a + (1 << 18)] - N * mu[np.searchsorted(keys, x)] * mu[np.searchsorted(keys, y)]) / (N - ddof)
            yield [pa.array(x), pa.array(y), pa.array(c)]

    got = pair_sums(own.select(F.col("row_id").alias("g"), F.col("col_id").alias("m"), "v"), finish, "i long, j long, c double")
    return got.select(F.col("i").cast(kind), F.col("j").cast(kind), "c")


def gram(triples: DataFrame, N: int) -> DataFrame:
    """(i, j, g) for rows i <= j of the row-by-row Gram matrix of Y less its means, for N much below D: a row's products
    by ``pair_sums``, and the task that has them adds the means' part for every later row, met or not."""
    from ..session import written

    own = written(triples.select("row_id", "col_id", "v"))
    m = column_means(own, N)
    images = own.join(m, "col_id").groupBy("row_id").agg(F.sum(F.col("v") * F.col("mean")).alias("t"))
    q = m.agg(F.sum(F.col("mean") * F.col("mean"))).first()[0] or 0.0
    shared = triples.sparkSession.sparkContext.broadcast((*_lookup(images.where("row_id is not null"), "row_id", "t"), q))
    kind = triples.schema["row_id"].dataType

    def finish(i, j, s):
        rows, t, q_ = shared.value
        starts = np.flatnonzero(np.diff(i, prepend=i[0] - 1))  # every row meets itself
        for a, b in zip(starts, np.append(starts[1:], len(i))):
            k = int(np.searchsorted(rows, i[a]))
            g = q_ - t[k] - t[k:]
            g[np.searchsorted(rows, j[a:b]) - k] += s[a:b]
            yield [pa.array(np.full(len(g), i[a])), pa.array(rows[k:]), pa.array(g)]

    got = pair_sums(own.select(F.col("col_id").alias("g"), F.col("row_id").alias("m"), "v"), finish, "i long, j long, g double")
    return got.select(F.col("i").cast(kind), F.col("j").cast(kind), "g")
