"""Sharding by histogram sort: probe keys, count the exact bytes below them, refine, then exchange once.

The order of the documents is (hash of the text, doc_id): equal texts lie together, and a boundary cuts between
them only where their bytes are more than the tolerance. Each round counts bytes and rows in the ranges that still
hold a boundary, cut into 2**BITS parts; the driver sees at most shards x 2**BITS counts a round.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import columns, staged, tasks_for

SHARDS = 24
TOLERANCE = 0.0005
BITS = 12
LOW = -(1 << 63)


def sized(docs: DataFrame) -> DataFrame:
    """doc_id, size, text_crc32 and the order's key (h, id); null text: no bytes, null doc_id: before all others."""
    own = columns(docs, "doc_id", "text")
    raw = F.coalesce(F.col("text"), F.lit("")).cast("binary")
    return own.select("doc_id", (F.octet_length(raw) + 8).cast("long").alias("size"), F.crc32(raw).alias("text_crc32"), F.xxhash64(raw).alias("h"), F.coalesce("doc_id", F.lit(LOW)).alias("id"))


def _counts(df: DataFrame, part: Column, *more: Column) -> list:
    return df.groupBy(part.alias("part"), *more).agg(F.sum("size").alias("bytes"), F.count("*").alias("rows"), F.min("h").alias("least"), F.max("h").alias("most")).collect()


def splitters(own: DataFrame, shards: int = SHARDS, tolerance: float = TOLERANCE) -> tuple[list[tuple[int, int, int]], list[tuple[int, int, int]]]:
    """(boundaries, ranges): (h, id, rows before) of the shards' lower ends, and of the first round's ranges."""
    top = F.shiftrightunsigned(F.col("h").bitwiseXOR(LOW), 64 - BITS)
    first = sorted(_counts(own, top), key=lambda r: r["part"])
    if not first:
        return [], []
    total = sum(r["bytes"] for r in first)
    ranges, rows = [], 0
    for r in first:
        ranges.append(((r["part"] << (64 - BITS)) + LOW, LOW, rows))
        rows += r["rows"]
    ideal = total / shards
    allowed = max(1.0, tolerance * ideal)
    goals = [round(k * total / shards) for k in range(1, shards)]
    done: dict[int, tuple[int, int, int]] = {}
    # each open boundary: (range at this depth, bytes before it, rows before it)
    open_: dict[int, tuple[int, int, int]] = dict.fromkeys(range(len(goals)), (0, 0, 0))
    inside: dict[int, tuple[int, int, int, int]] = {}
    depth = 0
    while open_:
        depth += 1
        bits = min(64, BITS * depth)
        part = F.shiftrightunsigned(F.col("h").bitwiseXOR(LOW), 64 - bits)
        if depth == 1:
            found = {0: first}
        else:
            last = min(64, BITS * (depth - 1))
            up = F.shiftrightunsigned(F.col("h").bitwiseXOR(LOW), 64 - last)
            asked = sorted({(p - (1 << 64) if p >= 1 << 63 else p) for p, _, _ in open_.values()})
            found = {}
            for r in _counts(own.where(up.isin(asked)), part, up.alias("up")):
                found.setdefault(r["up"], []).append(r)
        nxt = {}
        for k, (p, below, rows) in open_.items():
            for r in sorted(found[p], key=lambda r: r["part"]):
                if below + r["bytes"] > goals[k] or below + r["bytes"] == goals[k]:
                    lo, hi = goals[k] - below, below + r["bytes"] - goals[k]
                    if min(lo, hi) <= allowed or r["rows"] == 1:
                        done[k] = (r["least"], LOW, rows) if lo < hi else (r["most"] + 1, LOW, rows + r["rows"])
                    elif r["least"] == r["most"]:
                        inside[k] = (r["least"], below, rows, r["bytes"] // r["rows"])
                    else:
                        nxt[k] = (r["part"], below, rows)
                    break
                below, rows = below + r["bytes"], rows + r["rows"]
        open_ = nxt
    for k, (h, below, rows, each) in inside.items():
        done[k] = (h, *_nth(own.where(F.col("h") == h), round((goals[k] - below) / each), rows))
    ends = [done[k] for k in range(len(goals))]
    return [max(ends[: k + 1]) for k in range(len(ends))], ranges


def _nth(same: DataFrame, n: int, rows: int) -> tuple[int, int]:
    """(id, rows before it) such that as near to ``n`` rows of ``same`` as its ids allow come before that id."""
    lo, hi = same.agg(F.min("id"), F.max("id")).first()
    hi, before = hi + 1, 0
    while hi - lo > 1:
        step = max(1, -(-(hi - lo) // (1 << BITS)))
        at = F.expr(f"cast(floor((cast(id as decimal(20,0)) - {lo}) / {step}) as long)")
        got = sorted((r["part"], r["rows"]) for r in same.where((F.col("id") >= lo) & (F.col("id") < hi)).groupBy(at.alias("part")).agg(F.count("*").alias("rows")).collect())
        for part, m in got:
            if before + m > n:
                lo, hi = lo + part * step, min(hi, lo + (part + 1) * step)
                break
            before += m
        else:
            return hi, rows + before
    return lo, rows + before


def _within(own: DataFrame, ranges: list[tuple[int, int, int]], least: int) -> list[tuple[int, int, int]]:
    """Edges by id inside every text that ``least`` rows or more share (at most rows / least texts)."""
    out = []
    for r in own.groupBy("h").agg(F.count("*").alias("rows"), F.min("id").alias("lo"), F.max("id").alias("hi")).where(F.col("rows") >= least).collect():
        start = max(x for x in ranges if x[0] <= r["h"])
        rows = start[2] + own.where((F.col("h") >= start[0]) & (F.col("h") < r["h"])).count()
        step = -(-(r["hi"] - r["lo"] + 1) // (1 << BITS))
        at = F.expr(f"cast(floor((cast(id as decimal(20,0)) - {r['lo']}) / {step}) as long)")
        taken = 0
        for part, n in sorted((x["part"], x["n"]) for x in own.where(F.col("h") == r["h"]).groupBy(at.alias("part")).agg(F.count("*").alias("n")).collect()):
            if taken >= least // 2:
                out.append((r["h"], r["lo"] + part * step, rows))
                taken = 0
            rows, taken = rows + n, taken + n
    return out


def place(own: DataFrame, shards: int = SHARDS, tolerance: float = TOLERANCE) -> DataFrame:
    """``own`` (see ``sized``) with shard and slot, its place in the shard, by one exchange of its rows."""
    spark = own.sparkSession
    ends, ranges = splitters(own, shards, tolerance)
    keep = max(1, -(-len(ranges) // (4 * tasks_for(own))))
    edges = sorted({*ends, *ranges[::keep], *_within(own, ranges, max(1000, own.count() // tasks_for(own)))})
    edges = [e for i, e in enumerate(edges) if i == 0 or e[:2] != edges[i - 1][:2]] or [(LOW, LOW, 0)]
    if edges[0][:2] != (LOW, LOW):
        edges = [(LOW, LOW, 0), *edges]
    table = spark.sparkContext.broadcast((np.array([e[0] for e in edges], object), np.array([e[1] for e in edges], object), np.array([e[2] for e in edges], np.int64)))
    lower = [(LOW, LOW, 0), *ends]
    shard_of = [max(s for s, x in enumerate(lower) if x[:2] <= e[:2]) for e in edges]
    base = spark.sparkContext.broadcast((np.array(shard_of), np.array([e[2] - lower[s][2] for e, s in zip(edges, shard_of)], np.int64)))
    names = own.columns

    def find(batches):
        hs, ids, _ = table.value
        top = np.array([min(h, (1 << 63) - 1) for h in hs], np.int64)
        cut = [i for i in range(len(hs)) if ids[i] != LOW or hs[i] >= 1 << 63]
        for batch in batches:
            h, d = (batch.column(names.index(c)).to_numpy(zero_copy_only=False) for c in ("h", "id"))
            at = np.searchsorted(top, h, side="right") - 1
            for i in reversed(cut):
                if hs[i] < 1 << 63:
                    at[(h == top[i]) & (at == i) & (d < ids[i])] -= 1
                else:
                    at[at == i] -= 1
            yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int64)), *batch.columns], ["part", *names])

    def number(batches):
        shard, offset = base.value
        last, n = -1, 0
        for batch in batches:
            part = batch.column(0).to_numpy(zero_copy_only=False)
            slot = np.empty(len(part), np.int64)
            starts = np.flatnonzero(np.append(True, part[1:] != part[:-1])) if len(part) else []
            for a, b in zip(starts, [*starts[1:], len(part)]):
                n = n if part[a] == last else 0
                slot[a:b] = offset[part[a]] + n + np.arange(b - a)
                last, n = part[a], n + b - a
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], pa.array(shard[part].astype(np.int32)), pa.array(slot)], [*names, "shard", "slot"])

    schema = ", ".join(f"`{n}` {k}" for n, k in own.dtypes)
    dealt = own.mapInArrow(find, "part long, " + schema).repartition(tasks_for(own), "part").sortWithinPartitions("part", "h", "id")
    return dealt.mapInArrow(number, schema + ", shard int, slot long")


def shard(docs: DataFrame, shards: int = SHARDS, tolerance: float = TOLERANCE) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard of every row; an empty table gives no rows.

    Law ``bytes``: shards differ by the tolerance or by one document. Repeated rows go by chance of their place.
    """
    out = place(staged(sized(docs), "sized"), shards, tolerance)
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def write_shards(docs: DataFrame, path: str, shards: int = SHARDS, tolerance: float = TOLERANCE) -> DataFrame:
    """Writes ``docs`` to ``path`` in folders shard=0..; texts cross the network once, to files in shard order."""
    ends, _ = splitters(staged(sized(docs), "sized"), shards, tolerance)
    raw = F.coalesce(docs["text"], F.lit("")).cast("binary")
    h, d = F.xxhash64(raw), F.coalesce(docs["doc_id"], F.lit(LOW))
    over = [((h > min(e[0], (1 << 63) - 1)) | ((h == e[0]) & (d >= e[1]))) if e[0] < 1 << 63 else F.lit(False) for e in ends]
    number = sum((F.when(o, 1).otherwise(0) for o in over), F.lit(0))
    dealt = docs.withColumn("shard", number.cast("int")).withColumn("order_", h)
    n = max(shards, tasks_for(docs))
    dealt = dealt.repartitionByRange(n, "shard", "order_").sortWithinPartitions("shard", "order_", "doc_id").drop("order_")
    dealt.write.partitionBy("shard").parquet(path)
    return docs.sparkSession.read.parquet(path)
