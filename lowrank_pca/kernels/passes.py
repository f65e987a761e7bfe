"""One pass over a matrix that ends in sums of arrays: partial sums per task, one record per block, summed by key.

No accumulators: a partial sum is a row, so retried or speculative tasks count once. A task holds the arrays it
sums and nothing else. Partial rows are summed in two levels, streaming, so no task holds more than one block.
"""

from __future__ import annotations

import gc
import time
from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ..matrix.layouts import Mat
from .blocks import Block, blocks

SCHEMA = "kind string, block int, salt int, cols array<int>, vals array<double>, width int, bytes_out long, parts int"
COLUMNS = 4096
#: Arrays of so many rows are summed by as many tasks as run at once, since each task hands on an array of its own.
TALL = 200_000
#: Numbers that the driver reads from each task as they are, if these are ``fan_in`` at most.
LOW = 1 << 16


@dataclass
class Meter:
    """Bytes that tasks emit, drivers broadcast and files hold, by job, and each job's seconds."""

    jobs: list[dict] = field(default_factory=list)

    def add(self, job: str, **more) -> None:
        self.jobs.append({"job": job, "bytes_task": 0, "bytes_broadcast": 0, "bytes_stored": 0, "seconds": 0.0} | more)

    def total(self, what: str) -> float:
        return sum(j[what] for j in self.jobs)


class Sums:
    """Arrays by name; rows of a tall one are only those touched, if asked."""

    def __init__(self):
        self.arrays: dict[str, np.ndarray] = {}
        self.touched: dict[str, np.ndarray] = {}

    def add(self, name: str, value: np.ndarray | float, rows: np.ndarray | None = None, shape: tuple | None = None) -> None:
        if rows is None:
            value = np.atleast_2d(np.asarray(value, float))
            if name in self.arrays:
                self.arrays[name] += value
            else:
                self.arrays[name] = value.copy()
            return
        if name not in self.arrays:
            self.arrays[name], self.touched[name] = np.zeros(shape), np.zeros(shape[0], bool)
        self.arrays[name][rows] += value
        self.touched[name][rows] = True


def _rows(kind: str, value: np.ndarray, salt: int, touched: np.ndarray | None, emit: str):
    for block in range(-(-len(value) // COLUMNS)):
        part = value[block * COLUMNS : (block + 1) * COLUMNS]
        cols = None
        if touched is not None and emit == "touched":
            own = np.flatnonzero(touched[block * COLUMNS : (block + 1) * COLUMNS])
            if not len(own):
                continue
            if len(own) * 3 < len(part):
                cols, part = own.astype(np.int32), part[own]
        size = part.size * 8 + (0 if cols is None else cols.size * 4)
        yield kind, block, salt, cols, np.ascontiguousarray(part).ravel(), value.shape[1], size, 1


def _batch(rows: list) -> pa.RecordBatch:
    kinds = [pa.string(), pa.int32(), pa.int32(), pa.list_(pa.int32()), pa.list_(pa.float64()), pa.int32(), pa.int64(), pa.int32()]
    return pa.RecordBatch.from_arrays([pa.array([r[c] for r in rows], k) for c, k in enumerate(kinds)], [x.split()[0] for x in SCHEMA.split(", ")])


def _partials(batch: pa.RecordBatch):
    """(kind, block, salt, cols, vals, width, bytes, parts) of every row; the arrays are views of Arrow's buffers."""
    kind, block, salt, width, size, parts = (batch.column(c).to_pylist() for c in (0, 1, 2, 5, 6, 7))
    cols, vals = batch.column(3), batch.column(4)
    at, ends = cols.offsets.to_numpy(), vals.offsets.to_numpy()
    flat_cols, flat = cols.values.to_numpy(zero_copy_only=False), vals.values.to_numpy(zero_copy_only=False)
    known = cols.is_valid().to_numpy(zero_copy_only=False)
    for i in range(batch.num_rows):
        own = flat_cols[at[i] : at[i + 1]] if known[i] else None
        yield kind[i], block[i], salt[i], own, flat[ends[i] : ends[i + 1]].reshape(-1, width[i]), width[i], size[i], parts[i]


def _summed(partials: DataFrame, by_salt: bool, heights: dict[str, int]) -> DataFrame:
    keys = ["kind", "block", "salt"] if by_salt else ["kind", "block"]

    def run(batches):
        key, total, meta = None, None, [0, 0]

        def done():
            kind, block, salt = (*key, 0)[:3]
            return _batch([(kind, block, salt, None, total.ravel(), total.shape[1], *meta)])

        for batch in batches:
            for kind, block, salt, cols, v, width, size, parts in _partials(batch):
                k = (kind, block, salt)[: len(keys)]
                if k != key:
                    if key is not None:
                        yield done()
                    key, total, meta = k, np.zeros((min(COLUMNS, heights[kind] - block * COLUMNS), width)), [0, 0]
                if cols is None:
                    total += v
                else:
                    total[cols] += v
                meta = [meta[0] + size, meta[1] + parts]
        if key is not None:
            yield done()

    return partials.repartition(*keys).sortWithinPartitions(*keys).mapInArrow(run, SCHEMA)


def sum_pass(mat: Mat, step: Callable[[Block, Sums], None], heights: dict[str, int], *, job: str = "pass", meter: Meter | None = None, merge: str = "keyed", emit: str = "touched", fan_in: int = 64, sent: int = 0, dense: bool = False, wide: bool = False, across: int = 1024) -> dict[str, np.ndarray]:
    """Runs ``step`` on every block and returns the sums of what it added. heights: rows of every summed array.

    merge="keyed" sums partial rows on the cluster, in two levels unless an earlier pass over the same rows has met
    ``fan_in`` tasks at most; "driver" reads them all, for few partitions only, and so does "keyed" after such a pass where the
    arrays have LOW numbers at most, ``across`` being the columns of the widest. A pass with an array of more than TALL rows
    has as many tasks as the session runs at once, and its shuffle files are given up at its end, not when the driver
    happens to collect its garbage; a ``wide`` one has so few tasks too. sent: bytes of the operands that the
    step's closure broadcasts, for the meter. dense: the step makes blocks dense.
    """
    layout, D = mat.layout, mat.D

    def run(batches):
        from pyspark import TaskContext

        sums = Sums()
        for batch in batches:
            if batch.num_rows:
                for b in blocks(batch, layout, D, dense=dense):
                    step(b, sums)
        salt = TaskContext.get().partitionId() % fan_in
        rows = [r for name, v in sums.arrays.items() for r in _rows(name, v, salt, sums.touched.get(name), emit)]
        for a in range(0, len(rows), 16):
            yield _batch(rows[a : a + 16])

    began = time.perf_counter()
    spark, tall = mat.df.sparkSession, max(heights.values()) > TALL
    few = tall or wide
    slots = max(spark.sparkContext.defaultParallelism, 1)
    partials = (mat.df.coalesce(slots) if few else mat.df).mapInArrow(run, SCHEMA)
    own = getattr(mat.df, "tasks_met", fan_in + 1)
    keyed = merge == "keyed" and (own > fan_in or sum(heights.values()) * across > LOW)
    if keyed:
        if min(own, slots if few else fan_in + 1) > fan_in:
            partials = _summed(partials, True, heights)
        partials = _summed(partials, False, heights)
    out: dict[str, np.ndarray] = {}
    emitted, met = 0, 0
    for batch in partials.toArrow().to_batches():
        for kind, block, _, cols, v, width, size, parts in _partials(batch):
            whole = out.setdefault(kind, np.zeros((heights[kind], width)))
            at = block * COLUMNS
            if cols is None:
                whole[at : at + len(v)] += v
            else:
                whole[at + cols] += v
            emitted, met = emitted + size, max(met, parts)
    if keyed and not few:
        mat.df.tasks_met = met
    if tall:
        del partials
        gc.collect()
        spark.sparkContext._jvm.System.gc()
    if meter is not None:
        meter.add(job, bytes_task=emitted, bytes_broadcast=sent, seconds=time.perf_counter() - began)
    return out


def row_pass(mat: Mat, answer: Callable[[Block], dict[str, np.ndarray]], schema: str, dense: bool = False) -> DataFrame:
    """One output row per row of the matrix; ``answer`` gives the columns after row_id (2-d arrays become lists).
    dense: the answer holds rows x D numbers."""
    layout, D = mat.layout, mat.D
    names = [c.split()[0] for c in schema.split(", ")]

    def run(batches):
        for batch in batches:
            if batch.num_rows:
                for b in blocks(batch, layout, D, dense=dense):
                    got = answer(b)
                    cols = [pa.array(b.ids)]
                    for name in names[1:]:
                        v = got[name]
                        cols.append(pa.ListArray.from_arrays(np.arange(0, v.size + 1, v.shape[1], dtype=np.int32), np.ascontiguousarray(v).ravel()) if v.ndim == 2 else pa.array(v))
                    yield pa.RecordBatch.from_arrays(cols, names)

    return mat.df.mapInArrow(run, schema)
