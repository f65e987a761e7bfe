"""Near-duplicate embeddings by signs of random projections.

Two vectors share a random sign with a probability that depends on their angle alone, so a pair at the threshold
meets in a range of ``bits`` equal signs with a known probability, however many vectors lie around it. Each pass
compares all pairs of every range, in units of bounded size, and there are as many passes as keep the probability
that a pair at the threshold meets in none below MISS. ``plan`` takes the number of signs from the row count and
the crowding; without signs all pairs are compared. Ranges only have to connect a component: inside it every pair is
then compared, so the number of links of a vector has no cap. Equal vectors are one vector with a weight throughout.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import columns, components, in_units, map_units, spanning, staged, tasks_for, unit_pairs

THRESHOLD = 0.9
#: Probability that a pair at the threshold meets in no pass.
MISS = 1e-6
MOST_BITS = 40
#: Numbers of a block of vectors, and rows at most; a unit compares two blocks.
CELLS = 1 << 17
BLOCK = 2048
#: Comparisons that cost as much as handing on a row.
PAIRS_A_ROW = 2000
#: Vectors from which the crowding is told: it moves the cost only, never the result.
SAMPLE = 2000
UNIT = 512


def passes_for(bits: int, threshold: float, miss: float) -> int:
    """Passes after which a pair at the threshold has met with probability 1 - miss."""
    meet = (1 - np.arccos(np.clip(threshold, -1, 1)) / np.pi) ** bits
    return 1 if meet >= 1 else int(np.ceil(np.log(miss) / np.log1p(-meet)))


def plan(sample: list[np.ndarray], rows: int, threshold: float, miss: float, block: int) -> tuple[int, int]:
    """(bits, passes) of the least cost: rows handed on, once for each block of their range, and pairs compared."""
    n = sum(len(m) for m in sample)
    if n < 2:
        return 0, 1
    agree = np.concatenate([1 - np.arccos(np.clip((m @ m.T)[np.triu_indices(len(m), 1)], -1, 1)) / np.pi for m in sample])
    best = (np.inf, 0, 1)
    for bits in range(MOST_BITS + 1):
        passes = passes_for(bits, threshold, miss)
        others = rows * float((agree**bits).sum()) / (n * (n - 1) / 2)
        best = min(best, (passes * (1 + others / block + others / 2 / PAIRS_A_ROW), bits, passes))
    return best[1], best[2]


def _planes(passes: int, bits: int, dims: int, seed: int = 11) -> np.ndarray:
    return np.random.default_rng([seed, dims]).standard_normal((dims, passes * bits))


def _unit_length(m: np.ndarray) -> np.ndarray:
    m = m / np.abs(m).max(1, keepdims=True)
    return m / np.linalg.norm(m, axis=1, keepdims=True)


def usable(vectors: DataFrame) -> DataFrame:
    """vec_id and v (array of double) of the vectors that can link: non-null, finite, not all zero."""
    own = columns(vectors, "vec_id", "embedding").select("vec_id", F.col("embedding").cast("array<double>").alias("v"))
    fine = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return own.where(F.col("vec_id").isNotNull() & F.col("v").isNotNull() & fine & F.exists("v", lambda x: x != 0))


def _matrix(column: pa.Array) -> list[tuple[np.ndarray, np.ndarray]]:
    """(rows, matrix) for each length of vectors in a batch."""
    sizes = np.diff(column.offsets.to_numpy())
    flat, starts = column.flatten().to_numpy(zero_copy_only=False), np.cumsum(sizes) - sizes
    out = []
    for n in np.unique(sizes):
        rows = np.flatnonzero(sizes == n)
        out.append((rows, flat[starts[rows][:, None] + np.arange(n)]))
    return out


def ranges(reps: DataFrame, bits: int, passes: int, vectors: bool) -> DataFrame:
    """pass, dims, lead (the range), node and, with ``vectors``, v of unit length, for every pass."""

    def project(batches):
        planes: dict[int, np.ndarray] = {}
        for batch in batches:
            ids = batch.column(0).to_numpy(zero_copy_only=False)
            for at, m in _matrix(batch.column(1)):
                dims, m = m.shape[1], _unit_length(m)
                if dims not in planes:
                    planes[dims] = _planes(passes, bits, dims)
                vecs = [pa.ListArray.from_arrays(np.arange(0, m.size + 1, dims, dtype=np.int32), m.ravel())] if vectors else []
                for p in range(passes):
                    lead = (m @ planes[dims][:, p * bits : (p + 1) * bits] >= 0) @ (1 << np.arange(bits, dtype=np.int64))
                    same = [np.full(len(m), p, np.int64), np.full(len(m), dims, np.int64), lead.astype(np.int64), ids[at]]
                    yield pa.RecordBatch.from_arrays([*map(pa.array, same), *vecs], ["pass", "dims", "lead", "node", *(["v"] if vectors else [])])

    return reps.select("node", "v").repartition(tasks_for(reps)).mapInArrow(project, "pass long, dims long, lead long, node long" + (", v array<double>" if vectors else ""))


def range_edges(reps: DataFrame, rows: int, threshold: float, miss: float, block: int, bits: int | None = None) -> DataFrame:
    """(a, b) edges that connect what has cosine >= threshold within a range; a unit gives fewer than it has rows."""
    if bits is None:
        own = reps.orderBy(F.xxhash64("node"), "node").limit(SAMPLE).select("node", "v").toArrow().combine_chunks()
        sample = [_unit_length(m) for c in own["v"].chunks for _, m in _matrix(c)]
        bits, passes = plan(sample, rows, threshold, miss, block)
    else:
        passes = passes_for(bits, threshold, miss)
    key = ["pass", "dims", "lead"]
    most = F.least(F.lit(block), F.greatest(F.lit(2), F.floor(F.lit(CELLS) / F.col("dims"))))
    crowded = ranges(reps, bits, passes, False).groupBy(key).agg(F.count("*").alias("rows")).select(*key, F.ceil(F.col("rows") / most).alias("blocks")).where("blocks > 1")
    crowded = staged(crowded, "crowded")
    few = crowded.limit(500_001).count() <= 500_000
    dealt = ranges(reps, bits, passes, True).join(F.broadcast(crowded) if few else crowded, key, "left").withColumn("blocks", F.coalesce("blocks", F.lit(1).cast("long")))
    dealt = dealt.withColumn("block", F.pmod(F.xxhash64("node"), F.col("blocks"))).withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)))
    dealt = dealt.withColumns({"lo": F.least("block", "other"), "hi": F.greatest("block", "other")})

    def compare(unit: pa.RecordBatch) -> list[tuple]:
        m = unit.column(7).flatten().to_numpy(zero_copy_only=False).reshape(unit.num_rows, -1)
        second = unit.column(5).to_numpy(zero_copy_only=False) == unit.column(4)[0].as_py()
        node = unit.column(6).to_numpy(zero_copy_only=False)
        one = second.all()
        i, j = (np.arange(len(m)),) * 2 if one else (np.flatnonzero(~second), np.flatnonzero(second))
        close = m[i] @ m[j].T >= threshold
        if one:
            np.fill_diagonal(close, False)
        if not close.any():
            return []
        left, right = close.any(1), close.any(0)
        at = np.union1d(i[left], j[right])
        linked = np.zeros((len(at), len(at)), bool)
        linked[np.ix_(np.searchsorted(at, i[left]), np.searchsorted(at, j[right]))] = close[np.ix_(left, right)]
        return [(int(node[at[x]]), int(node[at[y]])) for x, y in spanning(linked | linked.T)]

    return map_units(dealt, [*key, "lo", "hi"], ["block", "node", "v"], compare, "a long, b long").distinct()


def near_vectors(vectors: DataFrame, *, threshold: float = THRESHOLD, miss: float = MISS, window: int = BLOCK, bits: int | None = None) -> DataFrame:
    """vec_id, n_links, component_id, kept of every row (vec_id, embedding; other columns are not read).

    Vectors that are null, zero or hold null or non-finite components link with nothing, nor do vectors of
    different lengths; a null vec_id links with nothing. Repeated rows are equal vectors; other vectors that share
    a vec_id link like any others. window: rows of a block of comparisons at most. bits: signs of
    a range, else planned; the passes follow from them and ``miss``.
    """
    own = usable(vectors).groupBy("v").agg(F.min("vec_id").alias("least"), F.count("*").alias("weight")).withColumn("hash", F.xxhash64("v"))
    own = staged(own, "classes")
    # a class is the node of its smallest vec_id; further classes of one vec_id get nodes from their hash
    first = own.groupBy("least").agg(F.min("hash").alias("first"))
    node = F.when(F.col("hash") == F.col("first"), F.col("least")).otherwise(F.shiftrightunsigned("hash", 2).bitwiseOR(F.lit(1 << 62)))
    reps = staged(own.join(first, "least").select(node.alias("node"), "least", "v", "weight"), "vectors")
    edges = staged(range_edges(reps, reps.count(), threshold, miss, window, bits), "edges")
    found = staged(components(edges), "components")
    members = in_units(reps.drop("least").join(found, "node"), UNIT)

    def answer(unit: pa.RecordBatch) -> list[tuple]:
        m = unit.column(6).flatten().to_numpy(zero_copy_only=False).reshape(unit.num_rows, -1)
        block, weight, node = (unit.column(i).to_numpy(zero_copy_only=False) for i in (3, 5, 4))
        m = _unit_length(m)
        ok = (m @ m.T >= threshold) & unit_pairs(block, int(unit.column(1)[0].as_py()), int(unit.column(2)[0].as_py()))
        links = ok @ weight + ok.T @ weight
        return [(int(n), int(k)) for n, k in zip(node, links)]

    counted = map_units(members, ["component", "lo", "hi"], ["block", "node", "weight", "v"], answer, "node long, n long").groupBy("node").agg(F.sum("n").alias("n"))
    least = reps.join(found, "node").groupBy("component").agg(F.min("least").alias("component_id"))
    told = reps.join(found.join(least, "component"), "node", "left").join(counted, "node", "left")
    told = staged(told.select("v", (F.coalesce("n", F.lit(0)) + F.col("weight") - 1).cast("long").alias("n_links"), F.coalesce("component_id", "least").alias("component_id")), "told")
    rows = columns(vectors, "vec_id", "embedding").select("vec_id", F.col("embedding").cast("array<double>").alias("v"))
    can = usable(vectors).select("vec_id", "v")
    out = can.join(told, "v", "left").select("vec_id", "v", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component_id", "vec_id").alias("component_id"))
    out = out.unionByName(rows.where("vec_id is null").select("vec_id", "v", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id")))
    bad = F.col("v").isNull() | ~(F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists("v", lambda x: x != 0))
    out = out.unionByName(rows.where(F.col("vec_id").isNotNull() & bad).select("vec_id", "v", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id")))
    return out.select("vec_id", "n_links", "component_id", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(False)).alias("kept"))
