"""Sums over all pairs of members that meet in a group: Gram and covariance matrices of sparse cells.

A group goes once to each block of members that it touches, as one array from the first of them on; the block's task
makes the pairs and sums them at once, so no pair is ever shuffled or written.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Pairs that a task makes before it sums them.
PAIRS = 1 << 22
#: A key is (i less its block's first) * SPAN + (j - i).
SPAN = 1 << 40
#: Cells that a block of members has on average.
CELLS = 1 << 17


def triples_of(i: np.ndarray, j: np.ndarray, s: np.ndarray):
    """The plain answer: a row for every pair."""
    for a in range(0, len(i), 1 << 18):
        at = slice(a, a + (1 << 18))
        yield [pa.array(i[at]), pa.array(j[at]), pa.array(s[at])]


def pair_sums(cells: DataFrame, finish: Callable = triples_of, schema: str = "i long, j long, s double") -> DataFrame:
    """For all i <= j: sum of v_i * v_j over the groups that hold both. cells: (g, m, v), a member once a group.

    ``finish`` gets (i, j, s) of a whole block of members, by i and j, and yields the columns of ``schema``.
    """
    own = cells.where("g is not null and m is not null")
    low, high, cells_, ones = own.agg(F.min("m"), F.max("m"), F.count("*"), F.coalesce(F.min(F.col("v").eqNullSafe(1.0)), F.lit(False))).first()
    low, high = int(low or 0), int(high or 0)
    if high - low >= 1 << 31:
        raise ValueError("ids of members lie more than 2**31 apart")
    width = -(-(high - low + 1) // max(64, cells_ // CELLS))
    member = (F.col("m") - F.lit(low)).cast("int").alias("m")
    packed = own.groupBy("g").agg(F.array_sort(F.collect_list(F.struct(member) if ones else F.struct(member, F.col("v").cast("double").alias("v")))).alias("c"))
    packed = packed.select(F.col("c.m").alias("m"), *([] if ones else [F.col("c.v").alias("v")]))
    names = [c.split()[0] for c in schema.split(", ")]

    def deal(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            ends = batch.column(0).offsets.to_numpy()
            ends = ends - ends[0]
            flat = [batch.column(c).flatten().to_numpy(zero_copy_only=False) for c in range(batch.num_columns)]
            m = flat[0]
            block = m // width
            group = np.repeat(np.arange(batch.num_rows), np.diff(ends))
            first = np.flatnonzero((np.diff(block, prepend=-1) != 0) | (np.diff(group, prepend=-1) != 0))
            have = np.diff(first, append=len(m))  # members of the block in the group
            last = ends[group[first] + 1]
            sizes = last - first
            at = 0
            while at < len(first):  # batches of bounded size
                to = max(at + 1, int(np.searchsorted(np.cumsum(sizes[at:]), PAIRS // 4, side="right")) + at)
                n = sizes[at:to]
                take = np.repeat(first[at:to] - np.cumsum(n) + n, n) + np.arange(n.sum())
                offsets = pa.array(np.concatenate([[0], np.cumsum(n)]), pa.int32())
                yield pa.RecordBatch.from_arrays([pa.array(block[first[at:to]], pa.int32()), pa.array(have[at:to], pa.int32()), *[pa.ListArray.from_arrays(offsets, pa.array(x[take])) for x in flat]], ["block", "have", "m", "v"][: 2 + len(flat)])
                at = to

    def summed(keys, vals):
        key, val = np.concatenate(keys), np.concatenate(vals)
        order = np.argsort(key)
        key, val = key[order], val[order]
        starts = np.flatnonzero(np.diff(key, prepend=-1))
        return key[starts], np.add.reduceat(val, starts) if len(starts) else val

    def made(batch):
        """(block, keys, products) of a batch, in pieces of at most PAIRS pairs or of one member."""
        blocks, have = batch.column(0).to_numpy(), batch.column(1).to_numpy()
        ends = batch.column(2).offsets.to_numpy()
        ends = ends - ends[0]
        m = batch.column(2).flatten().to_numpy(zero_copy_only=False).astype(np.int64)
        v = None if ones else batch.column(3).flatten().to_numpy(zero_copy_only=False)
        row = np.repeat(np.arange(len(have)), have)
        at = ends[row] + np.arange(len(row)) - np.repeat(np.cumsum(have) - have, have)
        sizes = ends[row + 1] - at
        whole = np.cumsum(sizes)
        cuts = np.flatnonzero(np.diff(blocks[row], prepend=-1))
        for a, b in zip(cuts, np.append(cuts[1:], len(row))):
            while a < b:
                to = min(b, max(a + 1, int(np.searchsorted(whole, whole[a] - sizes[a] + PAIRS, side="right"))))
                n = sizes[a:to]
                left = np.repeat(at[a:to], n)
                right = left + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
                i = m[left]
                yield int(blocks[row[a]]), (i - int(blocks[row[a]]) * width) * SPAN + (m[right] - i), np.ones(len(left)) if ones else v[left] * v[right]
                a = to

    def run(batches):
        now, keys, vals, held, last = None, [], [], 0, 0

        def done():
            key, val = summed(keys, vals)
            i = key // SPAN
            j = key - i * SPAN
            i += low + now * width
            for columns in finish(i, i + j, val):
                yield pa.RecordBatch.from_arrays(columns, names)

        for batch in batches:
            if not batch.num_rows:
                continue
            for block, key, val in made(batch):
                if block != now:
                    if now is not None:
                        yield from done()
                    now, keys, vals, held, last = block, [], [], 0, 0
                keys.append(key)
                vals.append(val)
                held += len(key)
                if held - last > max(PAIRS, last):
                    one = summed(keys, vals)
                    keys, vals, held = [one[0]], [one[1]], len(one[0])
                    last = held
        if now is not None:
            yield from done()

    dealt = packed.mapInArrow(deal, "block int, have int, m array<int>" + ("" if ones else ", v array<double>"))
    return dealt.repartition("block").sortWithinPartitions("block").mapInArrow(run, schema)
