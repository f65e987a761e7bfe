"""Best-fit packing by exact complements: fill gaps with one, two or three lengths that fit them to the token.

Only the histogram of lengths (at most ``size`` numbers) reaches the driver. It is packed there into patterns,
each with a multiplicity; every piece then finds its sequence from its length and its rank among the pieces of
that length. The rank is the place within its task plus the counts of the tasks before: no sort, no text moved.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import columns, freed, staged, text_chunks
from .token_ids import default_path, encoder

SIZE = 1024
END = 2
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long, task long, place long"


def pieces(docs: DataFrame, *, size: int = SIZE, tokenizer: str | None = None, end: int = END) -> DataFrame:
    """The pieces of every document (doc_id, text; null text: empty): one, or whole ``size``s after a first shorter one."""
    tokenizer = tokenizer or default_path()

    def cut(batches):
        from pyspark import TaskContext

        enc, task, met = encoder(tokenizer, end), TaskContext.get().partitionId(), np.zeros(size + 1, np.int64)
        for batch in batches:
            keys = batch.column(0).to_pylist()
            for first, texts in text_chunks(batch.column(1)):
                rows: list[tuple] = []
                for i, text in enumerate(texts):
                    raw = enc.ids(text.decode())
                    n, at = len(raw) // 4, 0
                    for k in range(-(-n // size)):
                        step = n % size or size if k == 0 else size
                        rows.append((keys[first + i], k, at, step, zlib.crc32(raw[4 * at : 4 * (at + step)]), task, int(met[step])))
                        met[step] += 1
                        at += step
                kinds = [pa.int64(), pa.int32(), *[pa.int64()] * 5]
                yield pa.RecordBatch.from_arrays([pa.array([r[c] for r in rows], k) for c, k in enumerate(kinds)], [x.split()[0] for x in PIECES.split(", ")])
        freed()

    return columns(docs, "doc_id", "text").mapInArrow(cut, PIECES)


class Sums:
    """Index of the sums of two lengths that are there: for each sum the larger parts, most first. Sums of three are
    a length and an indexed sum of two."""

    def __init__(self, have: np.ndarray):
        n = np.flatnonzero(have)
        a, b = (x.ravel() for x in np.meshgrid(n, n, indexing="ij"))
        fits = (a >= b) & (a + b < len(have))
        a, total = a[fits], (a + b)[fits]
        order = np.lexsort((-a, total))
        self.part, self.at = a[order], np.searchsorted(total[order], np.arange(len(have) + 1))

    def two(self, gap: int, most: int, have: np.ndarray) -> np.ndarray:
        """Larger parts, at most ``most``, of the sums that fill ``gap`` with lengths still there."""
        if gap < 2:
            return self.part[:0]
        b = self.part[self.at[gap] : self.at[gap + 1]]
        return b[(b <= most) & (have[b] > 0) & (have[gap - b] > 0)]


def floors(size: int) -> list[int]:
    """Lengths down to which sums of two and three are looked for, lowest first."""
    return sorted({size * k // 16 for k in (4, 5, 6, 8, 10, 12, 14, 15)} | {size - 2})


def plan(counts: dict[int, int], size: int = SIZE) -> list[tuple[list[int], int]]:
    """Patterns (lengths, multiplicity) that use every length as often as it is there."""
    return plans(counts, size)[0]


def plans(counts: dict[int, int], size: int = SIZE) -> tuple[list[tuple[list[int], int]], int]:
    """(patterns, sequences closed by complements). Sums of two and three that reach down to short lengths close the
    most sequences but may use up the short pieces that the rest needs: of the floors whose plan has the fewest
    sequences, the one with the most closed by complements is taken."""
    tried = [_plan(counts, size, least) for least in floors(size)]
    return min(tried, key=lambda p: (sum(m for _, m in p[0]), -p[1]))


def _plan(counts: dict[int, int], size: int, least: int) -> tuple[list[tuple[list[int], int]], int]:
    """First every gap is filled with a single length, then those of lengths above ``least`` with sums of two, then of
    three; of several sums of two the one goes first whose scarcer length is there most often, half of it at a time, so
    that no length is used up while another would do. What finds no exact complement goes to the fullest open
    sequences that still hold it, longest first.
    """
    have = np.zeros(size + 1, np.int64)
    for n, c in counts.items():
        have[n] = c
    out: list[tuple[list[int], int]] = []
    closed, sums = 0, Sums(have)

    def use(parts: list[int], share: int = 1) -> int:
        need = {p: parts.count(p) for p in parts}
        m = min(int(have[p]) // k for p, k in need.items())
        m = -(-m // share)
        for p, k in need.items():
            have[p] -= m * k
        if m:
            out.append((parts, m))
        return m

    use([size])
    for n in range(size - 1, (size - 1) // 2, -1):
        closed += use([n, size - n])
    for n in range(size - 1, least, -1):
        while have[n] and len(b := sums.two(size - n, n, have)):
            b = b[np.argsort(-np.minimum(have[b], have[size - n - b]), kind="stable")]
            if not (m := next((m for x in b.tolist() if (m := use([n, x, size - n - x], 2))), 0)):
                break
            closed += m
    for n in range(size - 1, least, -1):
        gap = size - n
        for a in np.flatnonzero(have[: min(n, gap) + 1])[::-1].tolist():
            rest = gap - a
            if not have[n] or 3 * a < gap:
                break
            if rest >= 2:
                closed += sum(use([n, a, x, rest - x]) for x in sums.two(rest, a, have).tolist())
    room: dict[int, list[list]] = {}
    for n in np.flatnonzero(have)[::-1].tolist():
        while have[n]:
            fit = next((g for g in range(n, size) if room.get(g)), None)
            if fit is None:
                per = size // n
                full, rest = divmod(int(have[n]), per)
                for k, m in ((per, full), (rest, 1)):
                    if k and m:
                        room.setdefault(size - k * n, []).append([[n] * k, m])
                have[n] = 0
                continue
            parts, m = room[fit].pop()
            k = min(fit // n, int(have[n]))
            take = min(m, int(have[n]) // k)
            room.setdefault(fit - k * n, []).append([parts + [n] * k, take])
            if m > take:
                room[fit].append([parts, m - take])
            have[n] -= k * take
    return out + [(parts, m) for same in room.values() for parts, m in same], closed


def places(patterns: list[tuple[list[int], int]]) -> dict[str, np.ndarray]:
    """For each length, which ranks go to which sequences: rows (key, sequence, offset), ascending by key."""
    used: dict[int, int] = {}
    rows, sequence = [], 0
    for parts, m in patterns:
        at = 0
        for n in parts:
            rows.append(((n << 48) + used.get(n, 0), sequence, at))
            used[n] = used.get(n, 0) + m
            at += n
        sequence += m
    table = np.array(sorted(rows) or np.zeros((0, 3)), np.int64)
    return {"key": table[:, 0], "sequence": table[:, 1], "offset": table[:, 2]}


def pack(docs: DataFrame, *, size: int = SIZE, tokenizer: str | None = None, end: int = END) -> DataFrame:
    """Every piece with sequence_id and offset; null doc_ids, empty texts and repeated rows are packed like others.

    Columns of ``docs`` beyond doc_id and text are not read; an empty table gives no rows.
    """
    spark = docs.sparkSession
    cut = staged(pieces(docs, size=size, tokenizer=tokenizer, end=end), "pieces")
    by_task = cut.groupBy("task", "length").agg(F.max("place").alias("most"))
    by_task = by_task.select("task", "length", (F.col("most") + 1).alias("n"))
    w = Window.partitionBy("length").orderBy("task").rowsBetween(Window.unboundedPreceding, -1)
    before = by_task.select("task", "length", F.coalesce(F.sum("n").over(w), F.lit(0).cast("long")).alias("before"))
    counts = {r["length"]: r["n"] for r in by_task.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # at most ``size`` rows
    table = spark.sparkContext.broadcast(places(plan(counts, size)))

    def place(batches):
        t = table.value
        for batch in batches:
            n, rank = batch.column(3).to_numpy(zero_copy_only=False), batch.column(5).to_numpy(zero_copy_only=False)
            key = (n << 48) + rank
            at = np.searchsorted(t["key"], key, side="right") - 1
            more = [pa.array(t["sequence"][at] + key - t["key"][at]), pa.array(t["offset"][at])]
            yield pa.RecordBatch.from_arrays([batch.column(i) for i in range(5)] + more, ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    ranked = cut.join(before, ["task", "length"]).select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("place") + F.col("before")).alias("rank"))
    return ranked.mapInArrow(place, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")
