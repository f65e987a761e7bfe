"""Mixing sources to target weights: hash-random order, prefix sums over ranges, exact cuts; DataFrame operations only.

Every document has a random-looking key from its doc_id. Word counts are summed by source and key range; a prefix
sum over the ranges finds the range in which a source reaches its budget, and only that range is put in order to
find the document. What a document gives follows from comparing its key with that of the cut, so neither texts nor
rows are shuffled, and a source may hold any share of the rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, columns, spare, staged

WEIGHTS = (5, 2, 1)
MOST = 3
SEED = "mix"
#: Hex digits of a key that name its range: 16**3 ranges a source.
DIGITS = 3


def words(text: Column) -> Column:
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(WORD)).cast("long")


def key(doc_id: Column, seed: str = SEED) -> Column:
    return F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(doc_id.cast("string"), F.lit(""))).cast("binary"))


def targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST) -> DataFrame:
    """sizes (source, source_size) with weight and target: min(most x size, weight x level), the level such that
    the targets share the whole. One row per source, so the windows over all of them stay small."""
    order = Window.orderBy(F.col("source").asc_nulls_last())
    w = sizes.withColumn("weight", F.get(F.array(*[F.lit(x) for x in weights]), F.pmod(F.row_number().over(order) - 1, F.lit(len(weights)))).cast("long"))
    w = w.withColumn("ratio", most * F.col("source_size") / F.col("weight"))
    up = Window.orderBy("ratio", F.col("source").asc_nulls_last())
    before, after = up.rowsBetween(Window.unboundedPreceding, -1), up.rowsBetween(0, Window.unboundedFollowing)
    whole = up.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    w = w.withColumn("level", (F.sum("source_size").over(whole) - F.coalesce(F.sum(most * F.col("source_size")).over(before), F.lit(0).cast("long"))) / F.sum("weight").over(after))
    w = w.withColumn("level", F.max("level").over(whole))  # capping one source too many or too few gives a lower one
    return w.select("source", "source_size", "weight", F.least((most * F.col("source_size")).cast("double"), F.col("weight") * F.coalesce("level", F.lit(0.0))).alias("target"))


def cuts(docs: DataFrame, *, weights: tuple[int, ...] = WEIGHTS, most: int = MOST, seed: str = SEED) -> tuple[DataFrame, DataFrame]:
    """(sized, cuts). sized: doc_id, source, size, key. cuts, one row per source: size, target, whole epochs, the
    cut's key, and of the documents with that key their words and the words they give."""
    own = columns(docs, "doc_id", "text", "source")
    sized = staged(own.select("doc_id", "source", words(F.col("text")).alias("size"), key(F.col("doc_id"), seed).alias("key")), "sized")
    ranges = staged(sized.groupBy("source", F.substring("key", 1, DIGITS).alias("range")).agg(F.sum("size").alias("words")), "ranges")
    goal = targets(ranges.groupBy("source").agg(F.sum("words").alias("source_size")), weights, most)
    epochs = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("long")
    goal = goal.withColumn("epochs", epochs).withColumn("rest", F.floor("target").cast("long") - F.col("epochs") * F.col("source_size"))
    goal = staged(goal.withColumn("rest", F.when((F.col("epochs") >= most) | (F.col("rest") < 0), F.lit(0).cast("long")).otherwise(F.col("rest"))), "goal")
    same = lambda a, b: a["source"].eqNullSafe(b["source"])
    g = goal.select(F.col("source").alias("g_source"), "rest")
    along = Window.partitionBy("source").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    at = ranges.withColumn("before", F.coalesce(F.sum("words").over(along), F.lit(0).cast("long"))).join(g, F.col("source").eqNullSafe(F.col("g_source")))
    at = at.where("before < rest and rest <= before + words").select("g_source", "range", "before", "rest")
    near = sized.join(F.broadcast(at), F.col("source").eqNullSafe(F.col("g_source")) & (F.substring("key", 1, DIGITS) == F.col("range")))  # a row per source
    near = near.groupBy("g_source", "before", "rest", "key").agg(F.sum("size").alias("words"))
    inside = Window.partitionBy("g_source").orderBy("key").rowsBetween(Window.unboundedPreceding, -1)
    near = near.withColumn("before", F.col("before") + F.coalesce(F.sum("words").over(inside), F.lit(0).cast("long")))
    near = near.where("before < rest and rest <= before + words").select(F.col("g_source").alias("c_source"), F.col("key").alias("cut"), F.col("words").alias("cut_words"), (F.col("rest") - F.col("before")).alias("cut_takes"))
    found = goal.join(near, F.col("source").eqNullSafe(F.col("c_source")), "left")
    return sized, staged(found.select(F.col("source").alias("c_source"), "source_size", "target", "epochs", "cut", "cut_words", "cut_takes"), "cuts")


def mix(docs: DataFrame, **how) -> DataFrame:
    """doc_id, size, source_size, target, taken of every row.

    A source gives floor(target) words: whole epochs, then the documents before the cut, then the first words of
    the document at the cut. Rows with one doc_id have one key; at the cut they share what is left by their
    sizes. Null doc_ids have one key too, a null source is a source, null text has no words.
    """
    sized, cut = cuts(docs, **how)
    own = sized.join(cut, F.col("source").eqNullSafe(F.col("c_source")))
    rest = F.when(F.col("key") < F.col("cut"), F.col("size")).when(F.col("key") == F.col("cut"), F.floor(F.col("cut_takes") * F.col("size") / F.col("cut_words"))).otherwise(0)
    return own.select("doc_id", "size", "source_size", "target", (F.col("epochs") * F.col("size") + F.coalesce(rest, F.lit(0))).cast("long").alias("taken"))


def apply_mix(docs: DataFrame, **how) -> DataFrame:
    """``docs`` as often as the mix takes them, whole: a document at the cut comes in if half of it or more fits."""
    _, cut = cuts(docs, **how)
    k = key(docs["doc_id"], how.get("seed", SEED))
    own = docs.join(cut, docs["source"].eqNullSafe(cut["c_source"]))
    once = (k < cut["cut"]) | ((k == cut["cut"]) & (2 * cut["cut_takes"] >= cut["cut_words"]))
    times = (cut["epochs"] + F.when(once, 1).otherwise(0)).cast("int")
    own = own.withColumn(spare(own, "time_"), F.explode(F.when(times > 0, F.sequence(F.lit(1), times)).otherwise(F.array().cast("array<int>"))))
    return own.select(*[docs[c] for c in docs.columns])
