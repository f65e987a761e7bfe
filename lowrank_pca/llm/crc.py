"""CRC-32 of a concatenation from the CRC-32 of its parts, over arrays."""

from __future__ import annotations

import numpy as np

#: Fixed value: the reflected CRC-32 polynomial.
POLYNOMIAL = 0xEDB88320


def _apply(columns: np.ndarray, v: np.ndarray) -> np.ndarray:
    out = np.zeros_like(v)
    for j in range(32):
        out ^= np.where((v >> np.uint32(j)) & np.uint32(1), columns[j], np.uint32(0))
    return out


def _shifts(n: int) -> list[np.ndarray]:
    """Linear maps that append 2**k zero bytes, k = 0..n-1, as the images of the 32 bits."""
    bit = np.array([POLYNOMIAL, *(1 << i for i in range(31))], np.uint32)
    for _ in range(3):
        bit = _apply(bit, bit)
    out = [bit]
    for _ in range(n - 1):
        out.append(_apply(out[-1], out[-1]))
    return out


SHIFTS = _shifts(40)


def joined_crc(crcs: np.ndarray, sizes: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """CRC-32 of each group's parts put together. sizes: bytes of the parts; starts: first part of each group."""
    if not len(crcs):
        return np.zeros(0, np.uint32)
    total = np.cumsum(sizes.astype(np.int64))
    group = np.searchsorted(starts, np.arange(len(crcs)), side="right") - 1
    ends = np.append(starts[1:], len(crcs)) - 1
    after, v = total[ends][group] - total, crcs.astype(np.uint32)
    for k in range(int(after.max()).bit_length()):
        if len(on := np.flatnonzero((after >> k) & 1)):
            v[on] = _apply(SHIFTS[k], v[on])
    return np.bitwise_xor.reduceat(v, starts)
