"""What several operators share: tables in the shared folder, Arrow runs, connected components."""

from __future__ import annotations

import contextlib
import os
import tempfile
import uuid
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SPACE = r"[\x20\x09-\x0D]+"
WORD = r"[^\x20\x09-\x0D]+"


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; a temporary one only where none is set and Spark runs locally."""
    found = spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if found:
        return found
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return os.path.join(tempfile.gettempdir(), "llm-shared")


def own_dir(spark: SparkSession) -> str:
    """The application's own folder in the shared one."""
    return f"{shared_dir(spark)}/llm-{spark.sparkContext.applicationId}"


def staged(df: DataFrame, name: str, path: str | None = None) -> DataFrame:
    """Writes ``df`` as Parquet in the shared folder and reads it back: cuts the lineage, survives lost executors."""
    path = path or f"{own_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.staged_at = path
    return out


def _delete(spark: SparkSession, path: str) -> None:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def dropped(*frames: DataFrame) -> None:
    """Deletes staged tables that nothing reads any more."""
    for df in frames:
        _delete(df.sparkSession, df.staged_at)


def cleanup(spark: SparkSession) -> None:
    """Deletes all that the operators staged for this application; call it once their results have been used."""
    _delete(spark, own_dir(spark))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def columns(df: DataFrame, *names: str) -> DataFrame:
    """Only the named columns, so that extra columns can't clash."""
    return df.select(*[df[n] for n in names])


def spare(df: DataFrame, name: str) -> str:
    """``name``, made longer until ``df`` has no such column."""
    have = {c.lower() for c in df.columns}
    while name.lower() in have:
        name += "_"
    return name


def tasks_for(df: DataFrame) -> int:
    return int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))


def slices(sizes: np.ndarray, limit: int, rows: int = 1 << 30) -> Iterator[tuple[int, int]]:
    """Ranges of at most ``rows`` rows whose sizes add up to ``limit`` at most, or that are one row."""
    ends = np.cumsum(sizes)
    a, n = 0, len(sizes)
    while a < n:
        base = ends[a - 1] if a else 0
        b = min(max(a + 1, int(np.searchsorted(ends, base + limit, side="right"))), a + rows)
        yield a, b
        a = b


def text_chunks(column: pa.Array, limit: int = 1 << 18, rows: int = 1 << 30) -> Iterator[tuple[int, list[bytes]]]:
    """(first row, UTF-8 texts) in pieces of bounded bytes and rows; null is empty."""
    import pyarrow.compute as pc

    column = pc.fill_null(column, "")
    for a, b in slices(pc.binary_length(column).to_numpy(zero_copy_only=False), limit, rows):
        yield a, column.slice(a, b - a).cast(pa.binary()).to_pylist()


def freed() -> None:
    """Hands memory that arrays no longer use back to the system: workers outlive their tasks and share an executor."""
    import ctypes

    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # not every C library can
        ctypes.CDLL(None).malloc_trim(0)


def runs(batches: Iterable[pa.RecordBatch], keys: int) -> Iterator[pa.RecordBatch]:
    """The rows of each key, in turn; the input is sorted by its first ``keys`` columns, which are non-null longs."""
    rest: list[pa.RecordBatch] = []
    last = None

    def joined() -> pa.RecordBatch:
        return rest[0] if len(rest) == 1 else pa.Table.from_batches(rest).combine_chunks().to_batches()[0]

    for batch in batches:
        if not batch.num_rows:
            continue
        k = np.stack([batch.column(i).to_numpy(zero_copy_only=False) for i in range(keys)])
        cuts = [0, *(np.flatnonzero((k[:, 1:] != k[:, :-1]).any(0)) + 1).tolist(), batch.num_rows]
        if rest and tuple(k[:, 0]) != last:
            yield joined()
            rest = []
        for a, b in zip(cuts, cuts[1:]):
            rest.append(batch.slice(a, b - a))
            if b < batch.num_rows:
                yield joined()
                rest = []
        last = tuple(k[:, -1])
    if rest:
        yield joined()


class Forest:
    """Union-find over positions; ``join`` tells whether the two were apart."""

    def __init__(self, n: int):
        self.up = list(range(n))

    def find(self, i: int) -> int:
        up = self.up
        while up[i] != i:
            up[i] = up[up[i]]
            i = up[i]
        return i

    def join(self, i: int, j: int) -> bool:
        i, j = self.find(i), self.find(j)
        if i == j:
            return False
        self.up[max(i, j)] = min(i, j)
        return True


def spanning(linked: np.ndarray) -> list[tuple[int, int]]:
    """Edges that connect what a symmetric boolean matrix connects, fewer than its rows."""
    n, seen, out = len(linked), np.zeros(len(linked), bool), []
    for root in range(n):
        if seen[root]:
            continue
        seen[root], front = True, [root]
        while front:
            i = front.pop()
            new = np.flatnonzero(linked[i] & ~seen)
            seen[new] = True
            out += [(root, int(j)) for j in new]
            front += new.tolist()
    return out


#: A node with more than this share of all edge ends is heavy: there are at most so many, whatever the edges.
HEAVY = 500


def components(edges: DataFrame) -> DataFrame:
    """(node, component) of every node of ``edges`` (a, b: longs); component is the smallest node.

    Alternating stars: each node hands its larger neighbours, then its smaller ones, to the smallest node it
    knows, until nothing moves, however many rounds that takes. Nodes with very many neighbours are summed before the
    shuffle (min); what joins a heavy node meets it by a broadcast of at most HEAVY rows, so no task gets its edges.
    Every round is a table in the shared folder.
    """

    def least_of(pairs: DataFrame, start: bool) -> tuple[DataFrame, DataFrame, DataFrame]:
        """(a, m) of the light nodes and of the heavy ones, and their table; with ``start`` a node knows itself."""
        m = F.least("a", F.min("b")) if start else F.min("b")
        low = staged(pairs.groupBy("a").agg(m.alias("m"), F.count("*").alias("n")), "low")
        heavy = F.col("n") * HEAVY > (low.agg(F.sum("n")).first()[0] or 0)
        return low.where(~heavy).select("a", "m"), low.where(heavy).select("a", "m"), low

    def joined(pairs: DataFrame, low: tuple[DataFrame, DataFrame, DataFrame]) -> DataFrame:
        heavy = F.broadcast(low[1])  # fewer than HEAVY rows
        return pairs.join(heavy, "a").unionByName(pairs.join(heavy, "a", "left_anti").join(low[0], "a"))

    e = edges.where("a is not null and b is not null and a <> b")
    e = e.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    e, before = staged(e, "edges"), None
    while True:
        state = e.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if state == before or not state[0]:
            break
        before, last = state, e
        both = e.unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = least_of(both, True)
        large = staged(joined(both.where("b > a"), low).select(F.col("b").alias("a"), F.col("m").alias("b")).distinct(), "large")
        down = least_of(large, False)
        small = joined(large, down).select(F.when(F.col("b") == F.col("m"), F.col("a")).otherwise(F.col("b")).alias("a"), F.col("m").alias("b"))
        e = staged(small.where("a <> b").distinct(), "edges")
        dropped(last, low[2], large, down[2])
    roots = e.select(F.col("b").alias("a")).distinct()
    return e.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(roots.select(F.col("a").alias("node"), F.col("a").alias("component")))


def in_units(members: DataFrame, size: int, least: int = 1) -> DataFrame:
    """Deals the members of each component into units that hold every pair of one component exactly once.

    members: node, component, and more. A component of at most ``size`` members is one unit; a larger one is cut
    into blocks by a hash of the node, and each two blocks make a unit. Adds lo, hi (the blocks) and block.
    Components with fewer than ``least`` members are left out.
    """
    sizes = members.groupBy("component").agg(F.count("*").alias("members_")).where(F.col("members_") >= least)
    m = members.join(sizes, "component").withColumn("blocks_", F.ceil(F.col("members_") / size))
    m = m.withColumn("block", F.pmod(F.xxhash64("node"), F.col("blocks_"))).withColumn("other_", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks_") - 1)))
    return m.withColumns({"lo": F.least("block", "other_"), "hi": F.greatest("block", "other_")}).drop("members_", "blocks_", "other_")


def unit_pairs(block: np.ndarray, lo: int, hi: int) -> np.ndarray:
    """Which pairs (upper triangle) of a unit's rows this unit answers for."""
    upper = np.triu(np.ones((len(block), len(block)), bool), 1)
    return upper if lo == hi else upper & (block[:, None] != block[None, :])


def map_units(df: DataFrame, keys: list[str], rest: list[str], answer: Callable[[pa.RecordBatch], list[tuple]], schema: str) -> DataFrame:
    """Runs ``answer`` on the rows of each key (non-null longs): one shuffle, one sort, one Arrow pass."""
    cols = schema.split(", ")

    def run(batches):
        out: list[tuple] = []

        def flush():
            kinds = {"long": pa.int64(), "double": pa.float64()}
            return pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], kinds[c.split()[1]]) for i, c in enumerate(cols)], [c.split()[0] for c in cols])

        for run_ in runs(batches, len(keys)):
            out += answer(run_)
            if len(out) > 20_000:
                yield flush()
                out.clear()
        if out:
            yield flush()
        freed()

    return df.select(*keys, *rest).repartition(tasks_for(df), *keys).sortWithinPartitions(*keys).mapInArrow(run, schema)
