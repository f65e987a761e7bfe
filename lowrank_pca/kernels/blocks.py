"""Blocks of rows as arrays: compressed sparse rows or dense, cut by non-zeros so that memory is bounded; kernels that
make rows dense ask for blocks that are cut by rows x columns too."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

LIMIT = 50_000
#: Numbers of a dense array that a kernel makes of a block.
DENSE = 1 << 21
#: Rows with so many non-zeros at most have their z x z products made together, PAIRS of them at once.
SHORT = 64
PAIRS = 1 << 19


@dataclass
class Block:
    """Some rows of Y. Sparse: row, idx, val of every non-zero (no val: every value is 1); dense: the matrix itself.
    z: latent rows that were stored beside them."""

    ids: np.ndarray
    D: int
    row: np.ndarray | None = None
    idx: np.ndarray | None = None
    val: np.ndarray | None = None
    full: np.ndarray | None = None
    z: np.ndarray | None = None

    @property
    def n(self) -> int:
        return len(self.ids)

    def times(self, b: np.ndarray) -> np.ndarray:
        """Y * b; rows without non-zeros give zeros."""
        if self.full is not None:
            return self.full @ b
        out = np.zeros((self.n, b.shape[1]))
        if len(self.row):
            starts = np.flatnonzero(np.diff(self.row, prepend=-1))
            out[self.row[starts]] = np.add.reduceat(self._scaled(b[self.idx], slice(None)), starts, axis=0)
        return out

    def _scaled(self, rows: np.ndarray, at) -> np.ndarray:
        return rows if self.val is None else rows * self.val[at][:, None]

    def values(self) -> np.ndarray:
        return np.ones(len(self.idx)) if self.val is None else self.val

    def squares(self) -> np.ndarray:
        """Squared length of every row."""
        return (self.full**2).sum(1) if self.full is not None else np.bincount(self.row, self.values() ** 2, self.n)

    def gram(self, out: np.ndarray) -> None:
        """Adds Y'Y to ``out``: for sparse rows their z x z products, not D x D."""
        if self.full is not None:
            out += self.full.T @ self.full
            return
        sizes = np.bincount(self.row, minlength=self.n)
        ends = np.cumsum(sizes)
        for k in np.flatnonzero(sizes > SHORT):
            own = slice(ends[k] - sizes[k], ends[k])
            at = self.idx[own]
            out[at[:, None], at] += 1.0 if self.val is None else np.outer(self.val[own], self.val[own])
        cells = np.flatnonzero(sizes[self.row] <= SHORT)
        met = sizes[self.row[cells]]  # the cells that a cell of a short row meets
        whole, flat, a = np.cumsum(met), out.reshape(-1), 0
        while a < len(cells):
            b = max(a + 1, int(np.searchsorted(whole, whole[a] - met[a] + PAIRS, side="right")))
            n, first = met[a:b], (ends - sizes)[self.row[cells[a:b]]]
            right = np.repeat(first - np.cumsum(n) + n, n) + np.arange(n.sum())
            key = np.repeat(self.idx[cells[a:b]].astype(np.int64) * self.D, n) + self.idx[right]
            np.add.at(flat, key, 1.0 if self.val is None else np.repeat(self.val[cells[a:b]], n) * self.val[right])
            a = b

    def t_times(self, z: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The touched columns of Y' * z and their rows."""
        if self.full is not None:
            return np.arange(self.D), self.full.T @ z
        if not len(self.row):
            return np.zeros(0, int), np.zeros((0, z.shape[1]))
        if self.D <= len(self.idx):  # sums of all columns are few
            cols = np.flatnonzero(np.bincount(self.idx, minlength=self.D))
            sums = [np.bincount(self.idx, x[self.row] if self.val is None else x[self.row] * self.val, self.D)[cols] for x in np.ascontiguousarray(z.T, float)]
            return cols, np.stack(sums, axis=1)
        order = np.argsort(self.idx, kind="stable")
        cols = self.idx[order]
        starts = np.flatnonzero(np.diff(cols, prepend=-1))
        return cols[starts], np.add.reduceat(self._scaled(z[self.row[order]], order), starts, axis=0)

    def dense(self) -> np.ndarray:
        if self.full is not None:
            return self.full
        out = np.zeros((self.n, self.D))
        out[self.row, self.idx] = self.values()
        return out

    def energy(self, mu: np.ndarray) -> float:
        """Sum of squares of Y - mu: the means' energy for every row, corrected at the non-zeros."""
        if self.full is not None:
            return float(((self.full - mu) ** 2).sum())
        val = self.values()
        return float(self.n * (mu @ mu) + (val * (val - 2 * mu[self.idx])).sum())


def blocks(batch: pa.RecordBatch, layout: str, D: int, limit: int = LIMIT, dense: bool = False) -> Iterator[Block]:
    """The rows of a batch (row_id, then idx and val, or vec) in blocks of at most ``limit`` cells, or of one row.
    dense: the kernel makes arrays of rows x D numbers, so blocks have at most DENSE of them too. A column z of latent rows
    comes along."""
    ids, cells = batch.column(0).to_numpy(zero_copy_only=False), batch.column(1)
    ends = cells.offsets.to_numpy() - cells.offsets.to_numpy()[0]
    flat = cells.flatten().to_numpy(zero_copy_only=False)
    val = batch.column(2).flatten().to_numpy(zero_copy_only=False) if layout == "sparse" else None
    z = None
    if "z" in batch.schema.names and len(ids):
        z = batch.column("z").flatten().to_numpy(zero_copy_only=False).reshape(len(ids), -1)
    a, n, rows = 0, len(ids), max(1, DENSE // D) if dense else len(ids)
    while a < n:
        b = min(max(a + 1, int(np.searchsorted(ends, ends[a] + limit, side="right")) - 1), a + rows)
        s = slice(ends[a], ends[b])
        if layout == "dense":
            yield Block(ids[a:b], D, full=flat[s].reshape(b - a, D).astype(float), z=None if z is None else z[a:b])
        else:
            row = np.repeat(np.arange(b - a), np.diff(ends[a : b + 1]))
            yield Block(ids[a:b], D, row=row, idx=flat[s], val=val[s] if val is not None else None, z=None if z is None else z[a:b])
        a = b
