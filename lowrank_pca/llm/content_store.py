"""Content-addressed store of token ids: rolling-hash chunks stored once, recipes, Merkle manifests.

Store folder:

* ``objects``: Parquet rows (kind, digest, n, ids, chunks). Kind 0 is a chunk: its ids as little-endian unsigned
  integers of 2 bytes (4 if the vocabulary needs them). Kind 1 is a recipe: the chunk digests of a document, its
  digest the Merkle root over them. Each object is stored once, whatever the number of copies.
* ``index``: Parquet rows (part, pos, doc_id, start, n_tokens, root), ascending by doc_id (null first) within and
  across parts.
* ``manifest``: one row per pile of PILE index rows: documents, tokens, first start, and the Merkle root over digests
  of all that the index says of each document, its root included. Readers compute it again and compare.
"""

from __future__ import annotations

import struct
import uuid
import zlib
from hashlib import blake2b

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import columns, freed, own_dir, runs, staged, tasks_for, text_chunks
from .crc import joined_crc
from .token_ids import default_path, encoder

END = 2
OBJECTS = "kind long, slot long, digest binary, n long, ids binary, chunks array<binary>, doc_id long"
PILE = 4096
#: Words in each of a worker's two id tables.
WORDS = 300_000
#: Bytes of text that are encoded at once, one text at least.
AT_ONCE = 1 << 22
#: Ids that the rolling hash sees; no chunk but a text's last is shorter.
WINDOW = 8
MANIFEST = "part long, pile long, root binary, documents long, tokens long, start long"
ROLL = 0x9E3779B1


def digest(data: bytes) -> bytes:
    return blake2b(data, digest_size=16).digest()


def merkle(leaves: list[bytes]) -> bytes:
    """Root of a binary Merkle tree; an odd node goes up as it is; no leaves: digest of nothing."""
    level = list(leaves) or [digest(b"")]
    while len(level) > 1:
        level = [digest(b"\x01" + level[i] + level[i + 1]) if i + 1 < len(level) else level[i] for i in range(0, len(level), 2)]
    return digest(b"\x02" + level[0])


def rolling(ids: np.ndarray, window: int) -> np.ndarray:
    """Hash of the last ``window`` ids, a power of two, at each place: sums of a window are those of its two halves."""
    out = (ids.astype(np.uint32) + np.uint32(1)) * np.uint32(ROLL)
    out ^= out >> np.uint32(15)
    step = 1
    while step < window:
        half, out = out, out.copy()
        out[step:] += half[: max(0, len(ids) - step)] * np.uint32(pow(ROLL, step, 1 << 32))
        step *= 2
    return out * np.uint32(ROLL)


def marks(ids: np.ndarray, mean: int, window: int = WINDOW) -> np.ndarray:
    """Places after which the rolling hash is in its lowest ``mean``-th."""
    return np.flatnonzero(rolling(ids, window) <= np.uint32((1 << 32) // mean - 1)) + 1


def cuts(ids: np.ndarray, least: int, mean: int, most: int, window: int = WINDOW) -> list[int]:
    """Ends of the chunks: at marks, between ``least`` and ``most`` ids."""
    return cuts_at(marks(ids, mean, window).tolist() if len(ids) > least else [], len(ids), least, most)


def cuts_at(marked: list[int], n: int, least: int, most: int) -> list[int]:
    """As ``cuts``, from the marks of n ids. Those of many texts put together serve too where ``least`` is no shorter
    than the hash's window, as a text's first marks, which ids before it touch, are not used."""
    out, last = [], 0
    for c in marked:
        while c - last > most:
            last += most
            out.append(last)
        if c - last >= least and c < n:
            out.append(last := c)
    while n - last > most:
        last += most
        out.append(last)
    return [*out, n] if n > last or not out else out


def write_store(docs: DataFrame, path: str, *, tokenizer: str | None = None, end: int = END, least: int = 64, mean: int = 384, most: int = 4096) -> str:
    """Encodes every text of ``docs`` (doc_id, text; null text: empty) and writes the store.

    Texts are encoded many at once; ``least`` counts as WINDOW at least. Null doc_ids come first, repeated ones stay as rows of their own, other columns are not read, an empty table
    gives empty folders. One shuffle moves each chunk once per task that met it.
    """
    spark, tokenizer = docs.sparkSession, tokenizer or default_path()
    from tokenizers import Tokenizer

    width = "<u2" if max(Tokenizer.from_file(tokenizer).get_vocab_size(), end + 1) <= 1 << 16 else "<u4"

    def encode(batches):
        enc, seen = encoder(tokenizer, end, WORDS), set()
        for batch in batches:
            keys = batch.column(0).to_pylist()
            for first, texts in text_chunks(batch.column(1), AT_ONCE):
                ids, ends = enc.many(texts)
                starts = ends - np.diff(ends, prepend=0)
                marked = marks(ids, mean)
                near = np.searchsorted(marked, np.append(starts, len(ids)), side="right").tolist()
                raw, stored, wide = memoryview(ids).cast("B"), memoryview(ids.astype(width)).cast("B"), np.dtype(width).itemsize
                rows: list[tuple] = []
                for i, (start, end_) in enumerate(zip(starts.tolist(), ends.tolist())):
                    at, names = start, []
                    for e in cuts_at((marked[near[i] : near[i + 1]] - start).tolist(), end_ - start, max(least, WINDOW), most):
                        e += start
                        names.append(name := digest(raw[4 * at : 4 * e]))
                        if name not in seen:
                            seen.add(name)
                            rows.append((0, int.from_bytes(name[:7], "little"), name, e - at, stored[wide * at : wide * e].tobytes(), None, None))
                        at = e
                    root, key = merkle(names), keys[first + i]
                    if root not in seen:
                        seen.add(root)
                        rows.append((1, int.from_bytes(root[:7], "little"), root, end_ - start, None, names, None))
                    rows.append((2, int.from_bytes(digest(f"{key} {first + i}".encode())[:7], "little"), root, end_ - start, None, None, key))
                if len(seen) > 500_000:
                    seen.clear()
                kinds = [pa.int64(), pa.int64(), pa.binary(), pa.int64(), pa.binary(), pa.list_(pa.binary()), pa.int64()]
                yield pa.RecordBatch.from_arrays([pa.array([r[c] for r in rows], k) for c, k in enumerate(kinds)], [x.split()[0] for x in OBJECTS.split(", ")])
        freed()

    def once(batches):
        last = None
        for batch in batches:
            kind, names, keep = batch.column(0).to_pylist(), batch.column(2).to_pylist(), []
            for i, (k, name) in enumerate(zip(kind, names)):
                if k == 2 or (k, name) != last:
                    keep.append(i)
                last = (k, name)
            yield batch.take(pa.array(keep, pa.int64()))

    rows = columns(docs, "doc_id", "text").mapInArrow(encode, OBJECTS)
    rows = rows.repartition(tasks_for(docs), "slot").sortWithinPartitions("slot", "kind", "digest").mapInArrow(once, OBJECTS)
    objects = staged(rows.drop("slot"), "", f"{path}/objects")

    def numbered(batches):
        from pyspark import TaskContext

        part, pos, at, last = TaskContext.get().partitionId(), 0, 0, None
        for batch in batches:
            n = batch.column(1).to_numpy(zero_copy_only=False)
            ends, m = np.cumsum(n) + at, batch.num_rows
            if m:
                yield pa.RecordBatch.from_arrays([pa.array(np.full(m, part)), pa.array(np.arange(pos, pos + m)), batch.column(0), pa.array(ends - n), batch.column(1), batch.column(2)], ["part", "pos", "doc_id", "start", "n_tokens", "root"])
                pos, at = pos + m, int(ends[-1])

    listed = objects.where("kind = 2").select("doc_id", "n", F.col("digest").alias("root"))
    listed = listed.repartitionByRange(tasks_for(docs), F.col("doc_id").asc_nulls_first(), "root").sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "root")
    local = staged(listed.mapInArrow(numbered, "part long, pos long, doc_id long, start long, n_tokens long, root binary"), "index")
    parts = local.groupBy("part").agg(F.sum("n_tokens").alias("tokens"), F.count("*").alias("documents"))
    before = parts.select("part", F.coalesce(F.sum("tokens").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0).cast("long")).alias("before"))
    index = local.join(F.broadcast(before), "part").select("part", "pos", "doc_id", (F.col("start") + F.col("before")).alias("start"), "n_tokens", "root")
    index = staged(index, "", f"{path}/index")
    staged(piles(index), "", f"{path}/manifest")
    return path


def piles(index: DataFrame) -> DataFrame:
    """The manifest's rows, from the index: a pile of at most PILE documents is one run of a sorted task."""

    def summed(batches):
        for run in runs(batches, 2):
            part, pile, pos, ids, start, n, roots = (run.column(i).to_pylist() for i in range(7))
            leaves = [digest(struct.pack("<3q?q", p, s, k, i is None, i or 0) + r) for p, s, k, i, r in zip(pos, start, n, ids, roots)]
            rows = [[part[0]], [pile[0]], [merkle(leaves)], [len(pos)], [sum(n)], [start[0]]]
            kinds = [pa.int64(), pa.int64(), pa.binary(), *[pa.int64()] * 3]
            yield pa.RecordBatch.from_arrays([pa.array(r, k) for r, k in zip(rows, kinds)], [x.split()[0] for x in MANIFEST.split(", ")])

    own = index.select("part", F.floor(F.col("pos") / PILE).alias("pile"), "pos", "doc_id", "start", "n_tokens", "root")
    return own.repartition(tasks_for(index), "part", "pile").sortWithinPartitions("part", "pile", "pos").mapInArrow(summed, MANIFEST)


def verify(spark: SparkSession, path: str) -> None:
    """Raises if the index is not what the manifest says: a row lost, added, moved or changed, a pile lost."""
    told = spark.read.parquet(f"{path}/manifest")
    own = piles(spark.read.parquet(f"{path}/index"))
    names = ["root", "documents", "tokens", "start"]
    both = told.withColumn("told", F.struct(*names)).select("part", "pile", "told").join(own.withColumn("own", F.struct(*names)).select("part", "pile", "own"), ["part", "pile"], "full")
    bad = both.where(~F.col("told").eqNullSafe(F.col("own"))).select("part", "pile").limit(5).collect()
    if bad:
        raise ValueError(f"the index is not that of the manifest, first in piles {[tuple(r) for r in bad]}")


def chunk_facts(spark: SparkSession, path: str) -> DataFrame:
    """(digest, n, crc) of every stored chunk, from its bytes; raises if the bytes don't match the digest."""

    def check(batches):
        for batch in batches:
            names, sizes, data = (batch.column(i).to_pylist() for i in range(3))
            crcs = []
            for name, n, raw in zip(names, sizes, data):
                ids = np.frombuffer(raw, "<u2" if len(raw) == 2 * n else "<u4").astype("<u4").tobytes()
                if digest(ids) != name:
                    raise ValueError(f"chunk {name.hex()} is damaged")
                crcs.append(zlib.crc32(ids))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(crcs, pa.int64())], ["digest", "n", "crc"])

    return spark.read.parquet(f"{path}/objects").where("kind = 0").select("digest", "n", "ids").mapInArrow(check, "digest binary, n long, crc long")


def read_store(spark: SparkSession, path: str) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document, from the store's files, verified: the index by the
    manifest, chunks by their digests, recipes by their roots; a lost chunk, recipe, document or pile raises.

    Chunks are read and hashed where they lie; only their digests, lengths and CRCs are joined with the recipes,
    and the CRC of a document follows from those of its chunks. No id crosses the network.
    """
    verify(spark, path)
    recipes = spark.read.parquet(f"{path}/objects").where("kind = 1").select(F.col("digest").alias("root"), F.posexplode("chunks").alias("pos", "digest"))
    told = recipes.join(chunk_facts(spark, path), "digest", "left").groupBy("root").agg(F.sort_array(F.collect_list(F.struct("pos", "digest", "n", "crc"))).alias("parts"))

    def put_together(batches):
        for batch in batches:
            roots, parts = batch.column(0).to_pylist(), batch.column(1)
            starts = parts.offsets.to_numpy()[:-1] - parts.offsets.to_numpy()[0]
            flat = parts.flatten()
            if flat.field("n").null_count:
                raise ValueError("a recipe names a chunk that is not stored")
            n, names = flat.field("n").to_numpy(zero_copy_only=False), flat.field("digest").to_pylist()
            for root, a, b in zip(roots, starts, [*starts[1:], len(names)]):
                if merkle(names[a:b]) != root:
                    raise ValueError(f"recipe {root.hex()} is damaged")
            crc = joined_crc(flat.field("crc").to_numpy(zero_copy_only=False).astype(np.uint32), 4 * n, starts)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.add.reduceat(n, starts) if len(n) else n), pa.array(crc.astype(np.int64))], ["root", "n", "crc"])

    whole = told.mapInArrow(put_together, "root binary, n long, crc long")
    index = spark.read.parquet(f"{path}/index")
    both = index.join(whole.withColumnRenamed("n", "stored"), "root", "left")
    lost = F.raise_error(F.concat(F.lit("no whole recipe for the document at "), F.col("start").cast("string"))).cast("long")
    return both.select("doc_id", "start", F.when(F.col("stored") == F.col("n_tokens"), F.col("stored")).otherwise(lost).alias("n_tokens"), F.col("crc").alias("ids_crc32"))


def reconstruct(spark: SparkSession, path: str, doc_ids: DataFrame) -> DataFrame:
    """(doc_id, start, ids: array of long) of the documents in ``doc_ids`` (doc_id; null is none), put together from chunks.

    Every chunk is held against its digest and every document's chunks against its root; what is lost or changed
    raises. Documents that share a doc_id all come back; an empty ``doc_ids`` gives no rows.
    """
    index = spark.read.parquet(f"{path}/index").join(doc_ids.select("doc_id").distinct(), "doc_id", "left_semi")
    objects = spark.read.parquet(f"{path}/objects")
    recipes = objects.where("kind = 1").select(F.col("digest").alias("root"), F.posexplode("chunks").alias("pos", "digest"))
    chunks = objects.where("kind = 0").select("digest", "n", "ids")
    rows = index.withColumnRenamed("pos", "place").join(recipes, "root", "left").join(chunks, "digest", "left").groupBy("part", "place", "doc_id", "start", "n_tokens", "root")
    whole = rows.agg(F.sort_array(F.collect_list(F.struct("pos", "digest", "n", "ids"))).alias("parts"))

    def decode(batches):
        for batch in batches:
            ids = []
            for start, size, root, parts in zip(*(batch.column(i).to_pylist() for i in range(1, 5))):
                if any(p["ids"] is None for p in parts):
                    raise ValueError(f"the document at {start} lacks a recipe or a chunk")
                own = [np.frombuffer(p["ids"], "<u2" if len(p["ids"]) == 2 * p["n"] else "<u4").astype("<u4") for p in parts]
                if merkle([digest(x.tobytes()) for x in own]) != root or sum(map(len, own)) != size:
                    raise ValueError(f"the document at {start} is damaged")
                ids.append(np.concatenate(own).astype(np.int64))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(ids, pa.list_(pa.int64()))], ["doc_id", "start", "ids"])

    return whole.select("doc_id", "start", "n_tokens", "root", "parts").mapInArrow(decode, "doc_id long, start long, ids array<long>")


def store_digest(docs: DataFrame) -> DataFrame:
    """Writes ``docs`` to a fresh store in the shared folder and returns what its files say of each document."""
    path = f"{own_dir(docs.sparkSession)}/store-{uuid.uuid4().hex}"
    write_store(docs, path)
    return read_store(docs.sparkSession, path)
