"""Exact duplicates with an extendible-hash index in shared files, in DataFrame operations only.

One scan writes an entry for each document: its hash key, length and SHA-256, no text. A bucket that holds more than
``capacity`` different keys splits by one more bit of the keys, and the directory doubles with the deepest bucket; the
directory (entry, bucket) and the buckets are tables in the shared folder. Keys are counted on the map side first, so
a key of any number of copies is one row for the task that owns its bucket. Only documents whose key the index has met
twice are scanned again: the directory gives the bucket, and the tasks that own the keys of a bucket chain texts of one
key and compare them byte by byte.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACE, columns, spare, staged, tasks_for

CAPACITY = 32_768
#: Cells that keys are counted in for each bucket that is expected: splits are decided on their sums.
CELLS = 16
BROADCAST_ROWS = 1_000_000


def normalised(text: Column) -> Column:
    return F.regexp_replace(F.coalesce(text, F.lit("")), SPACE, " ")


def directory(keys: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """(entry, depth, local, bucket) of the directory of ``keys`` (key: different longs); entries no key reaches are left out.

    Keys are counted by their lowest bits, so finely that an even hash leaves no cell over its capacity; a bucket is
    the shortest run of lowest bits, of ``local`` bits, whose cells sum to ``capacity`` at most. A cell that is over it
    all the same is one bucket: its owner has more to sort, and no result depends on it. All of it is DataFrame
    operations on 1 / (CELLS x capacity) of the keys; only their number reaches the driver.
    """
    n = keys.count()
    deepest = min(48, max(1, (CELLS * n // max(capacity, 1)).bit_length()))
    low = F.col("key").bitwiseAND((1 << deepest) - 1)
    cells = staged(keys.groupBy(low.alias("low")).agg(F.count("*").alias("n")), "cells")
    bits = lambda c, d: f"{c} & (shiftleft(1L, {d}) - 1)"
    sums = cells.select("n", "low", F.explode(F.sequence(F.lit(0), F.lit(deepest))).alias("d"))
    sums = staged(sums.groupBy("d", F.expr(bits("low", "d")).alias("bits")).agg(F.sum("n").alias("n")), "sums")
    over = sums.where(F.col("n") > capacity).select((F.col("d") + 1).alias("d"), F.col("bits").alias("parent"))
    leaves = sums.where((F.col("n") <= capacity) | (F.col("d") == deepest)).withColumn("parent", F.expr(f"case when d = 0 then 0 else {bits('bits', 'd - 1')} end"))
    leaves = staged(leaves.where("d = 0").unionByName(leaves.join(over, ["d", "parent"], "left_semi").select(leaves.columns)).select(F.col("d").alias("local"), "bits"), "leaves")
    depth = leaves.agg(F.max("local")).first()[0] or 0
    high = F.explode(F.expr(f"sequence(0L, shiftleft(1L, {depth} - local) - 1)"))
    out = leaves.select("local", "bits", high.alias("high")).withColumn("depth", F.lit(depth))
    return staged(out.select(F.expr("bits | shiftleft(high, local)").alias("entry"), "depth", "local", F.expr("bits | shiftleft(cast(local as long), 48)").alias("bucket")), "directory")


def with_bucket(rows: DataFrame, listed: DataFrame) -> DataFrame:
    """``rows`` (key and more) with the bucket that the directory names for the key."""
    depth = (listed.agg(F.max("depth")).first() or [None])[0] or 0
    few = listed.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS
    listed = listed.select("entry", "bucket")
    return rows.withColumn("entry", F.col("key").bitwiseAND((1 << depth) - 1)).join(F.broadcast(listed) if few else listed, "entry").drop("entry")


def entries(docs: DataFrame) -> DataFrame:
    own = columns(docs, "doc_id", "text").select("doc_id", normalised(F.col("text")).alias("n"))
    return own.select("doc_id", F.xxhash64("n").alias("key"), F.octet_length("n").alias("bytes"), F.sha2("n", 256).alias("text_sha256"))


def index(docs: DataFrame, *, capacity: int = CAPACITY) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(entries, directory, buckets): a row per document, per directory entry, and per key with its bucket, rows and
    smallest doc_id, in files by ranges of bucket and key."""
    own = staged(entries(docs), "entries")
    keys = staged(own.groupBy("key").agg(F.count("*").alias("rows"), F.min("doc_id").alias("first")), "keys")
    listed = directory(keys.select("key"), capacity)
    dealt = with_bucket(keys, listed).select("bucket", "key", "rows", "first")
    return own, listed, staged(dealt.repartitionByRange(tasks_for(docs), "bucket", "key").sortWithinPartitions("bucket", "key"), "buckets")


def groups(docs: DataFrame, **how) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256 of every row; null text is empty, an empty table gives no rows.

    keep_id is the smallest non-null doc_id of the equal texts, null if they have none. Rows that repeat both the
    doc_id and the text have the same values; ``dedupe`` keeps one of them.
    """
    own, listed, buckets = index(docs, **how)
    again = staged(buckets.where("rows > 1").select("bucket", "key"), "again")
    few = again.count() <= BROADCAST_ROWS
    texts = columns(docs, "doc_id", "text").select("doc_id", normalised(F.col("text")).alias("n")).withColumn("key", F.xxhash64("n"))
    met = with_bucket(texts, listed).join(F.broadcast(again) if few else again, ["bucket", "key"])
    chains = met.groupBy("bucket", "key", "n").agg(F.min("doc_id").alias("keep"), F.count("*").alias("size"))
    chains = staged(chains.select("key", F.octet_length("n").alias("bytes"), F.sha2("n", 256).alias("text_sha256"), "keep", "size"), "chains")
    out = own.join(chains, ["key", "bytes", "text_sha256"], "left")
    keep = F.when(F.col("size").isNull(), F.col("doc_id")).otherwise(F.col("keep"))
    return out.select("doc_id", keep.alias("keep_id"), F.coalesce("size", F.lit(1).cast("long")).alias("group_size"), F.coalesce(F.col("doc_id") == keep, F.col("size").isNull()).alias("kept"), "text_sha256", "key")


def dedupe(docs: DataFrame, **how) -> DataFrame:
    """``docs`` without the rows whose text is that of a row with a smaller doc_id; all columns stay."""
    found = staged(groups(docs, **how).select("doc_id", "kept", "key"), "groups")
    gone = found.where("not kept").select(F.col("doc_id").alias("gone_"), F.col("key").alias("key_")).distinct()
    gone = staged(gone, "gone")
    few = gone.count() <= BROADCAST_ROWS
    on = docs["doc_id"].eqNullSafe(gone["gone_"]) & (F.xxhash64(normalised(docs["text"])) == gone["key_"])
    kept = docs.join(F.broadcast(gone) if few else gone, on, "left_anti")
    again = found.where("kept").groupBy("doc_id", "key").count().where("count > 1")
    if again.isEmpty():
        return kept
    mark = spare(docs, "key_")
    kept = kept.withColumn(mark, F.xxhash64(normalised(F.col("text"))))
    return kept.dropDuplicates(["doc_id", mark]).drop(mark)
