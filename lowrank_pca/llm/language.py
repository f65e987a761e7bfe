"""Language identification with hyperdimensional profiles.

Each letter has a random vector of +1 and -1. An n-gram is the product of its letters' vectors, each rotated by
its place; a document is the sum of its n-grams; a language is the sum of its documents. A document gets the
language whose sum has the largest cosine with its own. All sums are of whole numbers, so they are the same in
any order.
"""

from __future__ import annotations

import unicodedata
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import columns, freed, text_chunks
from .shingles import mix

DIMENSIONS = 1024
GRAM = 3
UNDETERMINED = "und"
#: Code points from here on hold no letters or marks; an n-gram number has a digit of this size for each place.
POINTS = 1 << 18
#: Texts handled at once: their n-gram counts and sums are arrays with a row for each.
ROWS = 256
#: Different n-grams of a language that a task counts before it adds their vectors up.
DISTINCT = 1 << 18


def _symbols() -> np.ndarray:
    """1 for letters, 2 for marks, which belong to letters in many scripts, 0 for all other code points."""
    out = np.zeros(0x110000, np.uint8)
    for c in range(POINTS):
        kind = unicodedata.category(chr(c))[0]
        out[c] = 1 if kind == "L" else 2 if kind == "M" else 0
    return out


def random_signs(points: np.ndarray, dimensions: int, seed: int) -> np.ndarray:
    """A row of +1 and -1 for each code point, from a hash of it: any letter of any script has its own."""
    word = np.arange(-(-dimensions // 64), dtype=np.uint64)
    x = points.astype(np.uint64)[:, None] * np.uint64(0x9E3779B97F4A7C15) + word * np.uint64(0xD6E8FEB86659FD93) + np.uint64(seed)
    bits = np.unpackbits(mix(mix(x)).astype("<u8").view(np.uint8).reshape(len(points), -1), axis=1, bitorder="little")
    return bits[:, :dimensions].astype(np.int8) * np.int8(2) - np.int8(1)


class Space:
    """The letters' vectors; turns texts into n-gram numbers and these into vectors."""

    def __init__(self, dimensions: int = DIMENSIONS, gram: int = GRAM, seed: int = 7):
        if not 1 <= gram <= 3:
            raise ValueError("n-grams of one to three letters have numbers of 63 bits")
        self.dimensions, self.gram, self.seed = dimensions, gram, seed
        self.symbol = _symbols()

    def grams(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """n-gram numbers, the text of each, and which texts have letters. Runs of other characters count as one."""
        padded = [f" {t.lower()} " for t in texts]
        point = np.frombuffer("".join(padded).encode("utf-32-le", "replace"), "<u4")
        kind = self.symbol[point]
        sizes = np.array([len(p) for p in padded], np.int64)
        doc = np.repeat(np.arange(len(texts)), sizes)
        has = np.bincount(doc[kind == 1], minlength=len(texts)) > 0
        keep = kind != 0
        s = np.where(keep, point, 0)
        keep[1:] |= s[:-1] != 0
        keep[np.cumsum(sizes) - sizes] = True
        s, doc, n = s[keep].astype(np.int64), doc[keep], self.gram
        if len(s) < n:
            return np.zeros(0, np.int64), np.zeros(0, np.int64), has
        code = np.zeros(len(s) - n + 1, np.int64)
        for k in range(n):
            code = code * POINTS + s[k : len(s) - n + 1 + k]
        inside = doc[: len(code)] == doc[n - 1 :]
        return code[inside], doc[: len(code)][inside], has

    def vectors(self, codes: np.ndarray) -> np.ndarray:
        out = None
        for k in range(self.gram):
            points, at = np.unique(codes // POINTS ** (self.gram - 1 - k) % POINTS, return_inverse=True)
            part = np.roll(random_signs(points, self.dimensions, self.seed), self.gram - 1 - k, axis=1)[at]
            out = part if out is None else out * part
        return out.astype(np.float32)

    def bundles(self, codes: np.ndarray, docs: np.ndarray, n: int, block: int = 2048) -> np.ndarray:
        """The sums of the n-gram vectors of ``n`` texts; exact while a text has under 2**24 n-grams, then float64."""
        out = np.zeros((n, self.dimensions))
        known, place = np.unique(codes, return_inverse=True)
        for a in range(0, len(known), block):
            b = min(len(known), a + block)
            in_block = (place >= a) & (place < b)
            counts = np.bincount(docs[in_block] * (b - a) + place[in_block] - a, minlength=n * (b - a)).reshape(n, b - a)
            kind = np.float32 if counts.sum(1).max(initial=0) < 1 << 24 else np.float64
            out += counts.astype(kind) @ self.vectors(known[a:b]).astype(kind)
        return out


_spaces: dict[tuple, Space] = {}


def space(dimensions: int, gram: int) -> Space:
    if (dimensions, gram) not in _spaces:
        _spaces[dimensions, gram] = Space(dimensions, gram)
    return _spaces[dimensions, gram]


def learn(docs: DataFrame, *, dimensions: int = DIMENSIONS, gram: int = GRAM) -> dict[str, np.ndarray]:
    """A vector for each non-null ``lang`` from the whole texts; a task hands on one vector for each language.

    Rows whose text or lang is null teach nothing, repeated rows count as often as they are there, other columns are
    not read; of an empty table nothing is learned.
    """

    def bundle(batches) -> Iterator[pa.RecordBatch]:
        sp = space(dimensions, gram)
        counts: dict[str, list] = {}
        totals: dict[str, np.ndarray] = {}

        def put(lang: str) -> None:
            seen, n = counts.pop(lang)
            total = totals.setdefault(lang, np.zeros(dimensions))
            for a in range(0, len(seen), 4096):
                total += n[a : a + 4096].astype(float) @ sp.vectors(seen[a : a + 4096]).astype(float)

        for batch in batches:
            langs = batch.column(1).to_pylist()
            for first, texts in text_chunks(batch.column(0)):
                codes, doc, _ = sp.grams([t.decode() for t in texts])
                own = np.array(langs[first : first + len(texts)], object)[doc]
                for lang in set(langs[first : first + len(texts)]):
                    seen, n = np.unique(codes[own == lang], return_counts=True)
                    have = counts.get(lang, [seen[:0], n[:0]])
                    both, at = np.unique(np.concatenate([have[0], seen]), return_inverse=True)
                    counts[lang] = [both, np.bincount(at, np.concatenate([have[1], n]), len(both)).astype(np.int64)]
                    if len(both) > DISTINCT:
                        put(lang)
        for lang in [*counts]:
            put(lang)
        for lang, total in totals.items():
            yield pa.RecordBatch.from_arrays([pa.array([lang] * dimensions), pa.array(np.arange(dimensions)), pa.array(total)], ["lang", "at", "v"])
        freed()

    rows = columns(docs, "text", "lang").where("lang is not null and text is not null").mapInArrow(bundle, "lang string, at long, v double")
    out: dict[str, np.ndarray] = {}
    for r in rows.groupBy("lang", "at").agg(F.sum("v").alias("v")).collect():  # languages x dimensions numbers
        out.setdefault(r["lang"], np.zeros(dimensions))[r["at"]] = r["v"]
    return dict(sorted(out.items()))


def predict(docs: DataFrame, profiles: dict[str, np.ndarray], *, carry: tuple[str, ...] = ("doc_id",), text: str | None = None, dimensions: int = DIMENSIONS, gram: int = GRAM) -> DataFrame:
    """``carry`` columns, lang_pred and score (the cosine, 0 to 1) from the whole text alone; the text as ``text``.
    evidence: as many different n-grams, each seen once, as would weigh as much (from the length of their sum).

    ``und`` and 0 where the text is null or has no letter, or where no language was learned. The first language
    in order of code points wins a tie. Rows, null ids and repeats stay as they are.
    """
    names = list(profiles)
    unit = np.stack([v / (np.linalg.norm(v) or 1) for v in profiles.values()]) if names else np.zeros((0, dimensions))
    shared = docs.sparkSession.sparkContext.broadcast((names, unit))

    def score(batches):
        sp, (known, units) = space(dimensions, gram), shared.value
        for batch in batches:
            lang, value, weight = [], [], []
            for _, texts in text_chunks(batch.column(batch.num_columns - 1), rows=ROWS):
                codes, doc, has = sp.grams([t.decode() for t in texts])
                whole = sp.bundles(codes, doc, len(texts))
                norms = np.linalg.norm(whole, axis=1)
                cos = (whole @ units.T) / np.where(norms, norms, 1)[:, None] if known else np.zeros((len(texts), 1))
                weight += (np.bincount(doc, minlength=len(texts)) ** 2.0 * dimensions / np.where(norms, norms, 1) ** 2).tolist()
                best = cos.argmax(1)
                sure = has & bool(known)
                lang += [known[b] if ok else UNDETERMINED for b, ok in zip(best, sure)]
                value += np.where(sure, np.clip(cos[np.arange(len(best)), best], 0, 1), 0).tolist()
            kept = batch.columns if text else batch.columns[:-1]
            yield pa.RecordBatch.from_arrays([*kept, pa.array(lang, pa.string()), pa.array(value, pa.float64()), pa.array(weight, pa.float64())], [*names_out, "lang_pred", "score", "evidence"])
        freed()

    kinds, names_out = dict(docs.dtypes) | {text or "": "string"}, [*carry, *([text] if text else [])]
    schema = ", ".join([*[f"`{c}` {kinds[c]}" for c in names_out], "lang_pred string", "score double", "evidence double"])
    return columns(docs, *carry, "text").mapInArrow(score, schema)


def held_out(doc_id: str = "doc_id"):
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 3 == 1, F.lit(False))


def identify(docs: DataFrame, **how) -> DataFrame:
    """Learns from the documents that aren't held out, predicts all: doc_id, held_out, lang_pred, score."""
    profiles = learn(docs.where(~held_out()), **how)
    return predict(docs, profiles, **how).select("doc_id", held_out().alias("held_out"), "lang_pred", "score")


def crc_of(doc_id: int) -> int:
    return zlib.crc32(str(doc_id).encode())
