"""Word shingles and MinHash values of many texts at once, on arrays of bytes.

A word is a longest run of ASCII letters, digits and bytes over 127; ASCII letters count as small ones. A shingle
is ``size`` words in a row; a text with fewer words, but one at least, has one shingle of all its words.
"""

from __future__ import annotations

import numpy as np

SIZE = 5
HASHES = 96
_rng = np.random.default_rng(5)
#: 0 for bytes between words, else a random value; large and small letters have the same.
BYTES = _rng.integers(1 << 40, 1 << 63, 256, dtype=np.uint64)
BYTES[65:91] = BYTES[97:123]
BYTES[[c for c in range(128) if not chr(c).isalnum()]] = 0
BASE = np.uint64(0xD6E8FEB86659FD93)
INVERSE = np.uint64(pow(int(BASE), -1, 1 << 64))
ROTATE = _rng.integers(1 << 40, 1 << 63, 64, dtype=np.uint64) | np.uint64(1)
FACTORS = _rng.integers(1 << 40, 1 << 63, 256, dtype=np.uint64) | np.uint64(1)
_powers = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _powers_to(n: int) -> list[np.ndarray]:
    if len(_powers[0]) < n:
        for k, base in enumerate((BASE, INVERSE)):
            p = np.full(n, base, np.uint64)
            p[0] = 1
            _powers[k] = np.cumprod(p)
    return _powers


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def words(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Hash of every word, and the number of words of each text."""
    data = np.frombuffer(b"\0".join(texts) + b"\0", np.uint8)
    value = BYTES[data]
    inside = value != 0
    edge = np.flatnonzero(np.diff(inside, prepend=False, append=False))
    start, end = edge[::2], edge[1::2]
    power, back = _powers_to(len(data) + 1)
    sums = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(value * power[: len(data)], out=sums[1:])
    ends = np.cumsum([len(t) + 1 for t in texts])
    return mix((sums[end] - sums[start]) * back[start]), np.diff(np.searchsorted(start, ends), prepend=0)


def shingles(texts: list[bytes], size: int = SIZE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hash of every shingle in order, the number of each text's, and a hash of each text's whole word sequence."""
    w, counts = words(texts)
    first = np.cumsum(counts) - counts
    n = np.where(counts >= size, counts - size + 1, counts > 0)
    total = np.zeros(max(0, len(w) - size + 1), np.uint64)
    for j in range(size):
        total += w[j : len(total) + j] * ROTATE[j]
    starts = np.cumsum(n) - n
    out = np.zeros(int(n.sum()), np.uint64)
    text = np.repeat(np.arange(len(texts)), n)
    at = first[text] + np.arange(len(out)) - starts[text]
    long = counts[text] >= size
    out[long] = mix(total[at[long]])
    for i in np.flatnonzero((counts > 0) & (counts < size)).tolist():
        own = w[first[i] : first[i] + counts[i]]
        out[starts[i]] = mix(np.array([(own * ROTATE[: len(own)]).sum(dtype=np.uint64) + np.uint64(len(own))], np.uint64))[0]
    place = np.arange(len(w), dtype=np.uint64) - np.repeat(first, counts).astype(np.uint64)
    seq = mix(w + mix(place + np.uint64(7)))
    whole = np.zeros(len(texts), np.uint64)
    some = counts > 0
    if some.any():
        whole[some] = np.add.reduceat(seq, first[some])
    return out, n, mix(whole + counts.astype(np.uint64))


def minhashes(values: np.ndarray, counts: np.ndarray, hashes: int = HASHES) -> np.ndarray:
    """texts x hashes; texts without shingles have the largest number."""
    out = np.full((len(counts), hashes), np.iinfo(np.uint64).max, np.uint64)
    some = counts > 0
    if some.any():
        starts = (np.cumsum(counts) - counts)[some]
        for k in range(hashes):
            out[some, k] = np.minimum.reduceat(values * FACTORS[k], starts)
    return out
