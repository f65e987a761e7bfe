"""Join of texts by the Jaccard similarity of their word shingles, with Bayesian pruning of candidates.

Texts of one word sequence are one class with a weight. Classes that share a band of MinHash values meet in a
unit of bounded size and are compared hash by hash: after each step the pairs whose posterior probability of
reaching the threshold is below the tolerance go. What is left connects components; inside each component all
pairs are pruned in the same way, and every pair that remains is verified on its whole shingle sets. No pair ever
becomes a row, so groups of any size cost rows in proportion to their members.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import columns, components, freed, in_units, map_units, spanning, staged, tasks_for, text_chunks, unit_pairs
from .shingles import HASHES, SIZE, minhashes, mix, shingles

THRESHOLD = 0.8
TOLERANCE = 1e-6
BAND = 4
STEP = 32
UNIT = 256
BROADCAST_ROWS = 1_000_000
SIGNED = "doc_id long, text_key long, c1 long, c2 long, n long, sig binary, bands array<long>"


def least_matches(threshold: float, tolerance: float, hashes: int = HASHES, step: int = STEP) -> dict[int, int]:
    """For each number of compared hashes, the fewest matches that keep a pair.

    The similarity is uniform before any comparison, so m matches of n leave it a beta law of m + 1 and n - m + 1;
    its mass over the threshold is a binomial sum.
    """
    from math import comb

    def over(m: int, n: int) -> float:
        return sum(comb(n + 1, k) * threshold**k * (1 - threshold) ** (n + 1 - k) for k in range(m + 1))

    return {n: next((m for m in range(n + 1) if over(m, n) >= tolerance), n) for n in range(step, hashes + 1, step)}


def survivors(sig: np.ndarray, asked: np.ndarray, least: dict[int, int]) -> np.ndarray:
    """The asked pairs (boolean matrix) that no step drops."""
    i, j = np.nonzero(asked)
    matches, done = np.zeros(len(i), np.int64), 0
    for n, m in least.items():
        keep = np.zeros(len(i), bool)
        for a in range(0, len(i), 20_000):
            s = slice(a, a + 20_000)
            matches[s] += (sig[i[s], done:n] == sig[j[s], done:n]).sum(1)
            keep[s] = matches[s] >= m
        i, j, matches, done = i[keep], j[keep], matches[keep], n
    out = np.zeros_like(asked)
    out[i, j] = True
    return out


def signatures(docs: DataFrame, size: int = SIZE) -> DataFrame:
    """One row per document: hash of its text, class (c1, c2: the hash of its words), shingles, 16 bits of each
    MinHash, band keys.

    Texts without words have n = 0 and no bands.
    """

    def sign(batches):
        for batch in batches:
            ids, keys = batch.column(0), batch.column(2)
            for first, texts in text_chunks(batch.column(1)):
                values, counts, whole = shingles(texts, size)
                mins = minhashes(values, counts)
                second = np.zeros(len(texts), np.uint64)
                some = counts > 0
                if some.any():
                    second[some] = np.add.reduceat(mix(values + np.uint64(3)), (np.cumsum(counts) - counts)[some])
                bands = np.zeros((len(texts), HASHES // BAND), np.uint64)
                for k in range(BAND):
                    bands = mix(bands + mins[:, k::BAND])
                sig = (mins >> np.uint64(48)).astype("<u2")
                lists = pa.ListArray.from_arrays(np.arange(0, bands.size + 1, bands.shape[1], dtype=np.int32), bands.view(np.int64).ravel())
                yield pa.RecordBatch.from_arrays(
                    [ids.slice(first, len(texts)), keys.slice(first, len(texts)), pa.array(whole.view(np.int64)), pa.array(second.view(np.int64)), pa.array(counts.astype(np.int64)), pa.array([s.tobytes() for s in sig], pa.binary()), lists],
                    [x.split()[0] for x in SIGNED.split(", ")],
                )
        freed()

    return columns(docs, "doc_id", "text").select("doc_id", "text", F.xxhash64("text").alias("text_key")).mapInArrow(sign, SIGNED)


def _sigs(column: pa.Array) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), "<u2").reshape(len(column), HASHES)


def candidate_edges(reps: DataFrame, threshold: float, tolerance: float) -> DataFrame:
    """(a, b) edges that connect all classes that share a band and survive the pruning."""
    least = least_matches(threshold, tolerance)
    banded = reps.select("node", F.posexplode("bands").alias("band", "key")).withColumn("component", F.xxhash64("band", "key")).select("component", "node")
    met = in_units(banded, UNIT, least=2).join(reps.select("node", "sig"), "node")

    def answer(unit: pa.RecordBatch) -> list[tuple]:
        node, block = unit.column(4).to_numpy(zero_copy_only=False), unit.column(3).to_numpy(zero_copy_only=False)
        left = survivors(_sigs(unit.column(5)), unit_pairs(block, int(unit.column(1)[0].as_py()), int(unit.column(2)[0].as_py())), least)
        return [(int(node[i]), int(node[j])) for i, j in spanning(left | left.T)] if left.any() else []

    return map_units(met, ["component", "lo", "hi"], ["block", "node", "sig"], answer, "a long, b long").distinct()


def intersections(sets: list[np.ndarray], asked: np.ndarray) -> np.ndarray:
    """Sizes of the intersections of sorted sets; exact. Small units go pair by pair, others by a product."""
    n = len(sets)
    out = np.zeros((n, n), np.int64)
    i, j = np.nonzero(asked)
    if len(i) <= 4 * n:
        for a, b in zip(i, j):
            x, y = (sets[a], sets[b]) if len(sets[a]) <= len(sets[b]) else (sets[b], sets[a])
            at = np.searchsorted(y, x)
            at[at == len(y)] = 0
            out[a, b] = int((y[at] == x).sum())
        return out
    flat, row = np.concatenate(sets), np.repeat(np.arange(n), [len(s) for s in sets])
    known, col, met = np.unique(flat, return_inverse=True, return_counts=True)
    keep = met[col] > 1
    rank = np.cumsum(met > 1) - 1
    row, col = row[keep], rank[col[keep]]
    total = int((met > 1).sum())
    for a in range(0, total, 4_096):
        b = min(total, a + 4_096)
        on = (col >= a) & (col < b)
        m = np.zeros((n, b - a), np.float32)
        m[row[on], col[on] - a] = 1
        out += (m @ m.T).astype(np.int64)
    return out


def jaccard_join(docs: DataFrame, *, threshold: float = THRESHOLD, tolerance: float = TOLERANCE, size: int = SIZE) -> DataFrame:
    """doc_id, class_id, n_links, copies_of, text_key, kept of every row (doc_id, text; other columns are not read).

    class_id: smallest doc_id that links reach. n_links: other documents at the threshold or over, copies
    included. copies_of: smallest doc_id with the same words. Texts that are null or have no words, and rows
    without doc_id, link with nothing. Repeated rows are copies; texts of other words that share a doc_id link like any
    others, and one of them is kept if they are one class. text_key: xxhash64 of the text.
    """
    least = least_matches(threshold, tolerance)
    signed = staged(signatures(docs, size), "signed")
    can = signed.where("n > 0 and doc_id is not null")
    reps = can.groupBy("c1", "c2").agg(F.min("doc_id").alias("doc_id"), F.count("*").alias("weight"))
    # a class is the node of its smallest doc_id; further classes of one doc_id get nodes from their hash
    further = F.row_number().over(Window.partitionBy("doc_id").orderBy("c1", "c2")) > 1
    reps = reps.withColumn("node", F.when(further, F.shiftrightunsigned("c1", 2).bitwiseOR(F.lit(1 << 62))).otherwise(F.col("doc_id")))
    one = can.join(reps, ["doc_id", "c1", "c2"]).dropDuplicates(["doc_id", "c1", "c2"])
    one = staged(one.select("node", "doc_id", "c1", "c2", "weight", "n", "sig", "bands"), "classes")
    found = staged(components(staged(candidate_edges(one, threshold, tolerance), "edges")), "components")
    members = staged(one.select("node", "doc_id", "c1", "weight", "sig").join(found, "node"), "members")
    asked = members.select("doc_id", F.col("c1").alias("c1_"), "node")
    asked = F.broadcast(asked) if members.count() <= BROADCAST_ROWS else asked
    texts = columns(docs, "doc_id", "text").join(asked, "doc_id")

    def whole_sets(batches):
        for batch in batches:
            want, nodes = batch.column(2).to_pylist(), batch.column(3).to_pylist()
            for first, part in text_chunks(batch.column(1)):
                values, counts, whole = shingles(part, size)
                sets, own, at = [], [], 0
                for k, c in enumerate(counts.tolist()):
                    if int(whole.view(np.int64)[k]) == want[first + k]:
                        sets.append(np.unique(values[at : at + c]).tobytes())
                        own.append(nodes[first + k])
                    at += c
                yield pa.RecordBatch.from_arrays([pa.array(own, pa.int64()), pa.array(sets, pa.binary())], ["node", "hashes"])
        freed()

    sets = texts.mapInArrow(whole_sets, "node long, hashes binary").dropDuplicates(["node"])
    units = in_units(members.join(sets, "node"), UNIT)

    def answer(unit: pa.RecordBatch) -> list[tuple]:
        node, block, weight = (unit.column(i).to_numpy(zero_copy_only=False) for i in (4, 3, 5))
        ok = survivors(_sigs(unit.column(6)), unit_pairs(block, int(unit.column(1)[0].as_py()), int(unit.column(2)[0].as_py())), least)
        if not ok.any():
            return []
        sets = [np.frombuffer(b, np.uint64) for b in unit.column(7).to_pylist()]
        sizes = np.array([len(s) for s in sets])
        both = intersections(sets, ok)
        ok &= both >= threshold * (sizes[:, None] + sizes[None, :] - both) - 1e-9
        links = ok @ weight + ok.T @ weight
        rows = [(int(n), None, int(k)) for n, k in zip(node, links) if k]
        return rows + [(int(node[i]), int(node[j]), 0) for i, j in spanning(ok | ok.T)]

    linked = staged(map_units(units, ["component", "lo", "hi"], ["block", "node", "weight", "sig", "hashes"], answer, "a long, b long, n long"), "links")
    final = components(linked.select("a", "b"))
    counted = linked.groupBy(F.col("a").alias("node")).agg(F.sum("n").alias("links"))
    more = one.where("node <> doc_id").select("node", "doc_id").join(final, "node")
    more = more.groupBy("component").agg(F.min(F.struct("doc_id", "node")).alias("more"), F.max(F.col("node") == F.col("component")).alias("only"))
    told = one.select("c1", "c2", "node", "doc_id", "weight").join(final, "node", "left").join(counted, "node", "left").join(more, "component", "left")
    by_more = F.coalesce(F.col("only") | (F.col("more.doc_id") < F.col("component")), F.lit(False))
    class_id = F.when(by_more, F.col("more.doc_id")).when(F.col("component").isNull(), F.col("doc_id")).otherwise(F.col("component"))
    top = F.col("node") == F.when(by_more, F.col("more.node")).otherwise(F.coalesce("component", "node"))
    told = told.select("c1", "c2", F.col("doc_id").alias("copies_of"), class_id.alias("class_id"), top.alias("top"), (F.coalesce("links", F.lit(0)) + F.col("weight") - 1).cast("long").alias("n_links"))
    alone = F.when((F.col("n") > 0) & F.col("doc_id").isNotNull(), F.lit(False)).otherwise(F.lit(True))
    rows = signed.select("doc_id", "text_key", "c1", "c2", alone.alias("alone"))
    out = rows.where("not alone").join(staged(told, "told"), ["c1", "c2"], "left")
    out = out.select("doc_id", "text_key", F.coalesce("class_id", "doc_id").alias("class_id"), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("copies_of", "doc_id").alias("copies_of"), (F.col("top") & (F.col("doc_id") == F.col("class_id"))).alias("kept"))
    out = out.unionByName(rows.where("alone").select("doc_id", "text_key", F.col("doc_id").alias("class_id"), F.lit(0).cast("long").alias("n_links"), F.col("doc_id").alias("copies_of"), F.lit(True).alias("kept")))
    return out


def one_of_each(docs: DataFrame, **how) -> DataFrame:
    """``docs`` with one document of each class: the one with the smallest doc_id. All columns stay.

    Rows that repeat doc_id and words stay or go together; documents without words or without doc_id all stay.
    """
    found = staged(jaccard_join(docs, **how), "classes")
    gone = staged(found.where("not kept").select(F.col("doc_id").alias("gone_"), F.col("text_key").alias("key_")).distinct(), "gone")
    few = gone.count() <= BROADCAST_ROWS
    on = (docs["doc_id"] == gone["gone_"]) & (F.xxhash64(docs["text"]) == gone["key_"])
    return docs.join(F.broadcast(gone) if few else gone, on, "left_anti")
