"""Token ids of whole texts with the ``tokenizers`` library, each distinct word encoded once per worker."""

from __future__ import annotations

import json
import re
from codecs import charmap_decode

import numpy as np
import pyarrow as pa

#: Fixed values of byte-level BPE files: letters of the code points that the fast path knows, its word pattern,
#: and the printable stand-ins of bytes.
LETTERS = "A-Za-zªµºÀ-ÖØ-öø-ɏ"
KNOWN = re.compile(rf"[\x09-\x0D\x20-\x7E¡§©«®°±´¶·»¿×÷{LETTERS}‐-‧€]*")
WORDS = re.compile(rf"'s|'t|'re|'ve|'m|'ll|'d| ?[{LETTERS}]+| ?[0-9]+| ?[^\s{LETTERS}0-9]+|\s+(?!\S)|\s+")
PRINTED = [*range(33, 127), *range(161, 173), *range(174, 256)]
#: Classes of characters in the word pattern; code points from 0x250 on that are known are all OTHER.
UNKNOWN, LETTER, DIGIT, OTHER, SPACE, BLANK, STOP = range(7)


def _class(char: str) -> int:
    if not KNOWN.fullmatch(char):
        return UNKNOWN
    if char.isspace():
        return SPACE if char == " " else BLANK
    return LETTER if re.match(f"[{LETTERS}]", char) else DIGIT if char in "0123456789" else OTHER


CLASSES = np.array([_class(chr(c)) for c in range(0x2100)], np.uint8)
ONE_BYTE = np.where(np.arange(256) < 128, CLASSES[:256], UNKNOWN).astype(np.uint8)


def classes(data: np.ndarray) -> np.ndarray:
    """Class of the character that each byte of UTF-8 belongs to."""
    out = ONE_BYTE[data]
    two = np.flatnonzero((data >= 0xC2) & (data < 0xCA))
    out[two] = out[two + 1] = CLASSES[((data[two] & 0x1F).astype(np.int32) << 6) | (data[two + 1] & 0x3F)]
    three = np.flatnonzero(data == 0xE2)
    point = 0x2000 | ((data[three + 1] & 0x3F).astype(np.int32) << 6) | (data[three + 2] & 0x3F)
    out[three] = out[three + 1] = out[three + 2] = np.where(point < len(CLASSES), CLASSES[np.minimum(point, len(CLASSES) - 1)], UNKNOWN)
    return out


def word_starts(data: np.ndarray, kind: np.ndarray) -> np.ndarray:
    """Places where WORDS begins a match; every text is followed by one byte of class STOP, which is a word too."""
    before, after = np.concatenate(([STOP], kind[:-1])).astype(np.uint8), np.append(kind[1:], np.uint8(STOP))
    white = kind >= SPACE
    white &= kind <= BLANK
    shown = kind <= OTHER
    at = shown & (kind != before) & (before != SPACE)
    at |= kind == STOP
    at |= white & ((before <= OTHER) | (before == STOP) | (after <= OTHER))
    mark = np.flatnonzero((data == 39) & at)
    mark = mark[kind[mark + 1] == LETTER]
    one, two = data[mark + 1], data[np.minimum(mark + 2, len(data) - 1)]
    short = np.isin(one, np.frombuffer(b"stmd", np.uint8))
    long = np.isin(one, np.frombuffer(b"rv", np.uint8)) & (two == 101) | (one == 108) & (two == 108)
    ends = np.concatenate((mark[short] + 2, mark[long] + 3))
    at[mark[short | long] + 1] = False
    at[ends[kind[ends] == LETTER]] = True
    return np.flatnonzero(at)



def default_path() -> str:
    from lowrank_pca import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


class WordTable(dict):
    """Ids of words as bytes, learned when first asked for; ``most`` entries and as many of an older table.

    The one that fills becomes the older one and hands words on as they are met, so frequent words stay.
    """

    def __init__(self, learn, most: int):
        super().__init__()
        self.learn, self.most, self.older = learn, most, {}

    def __missing__(self, word: str) -> bytes:
        if len(self) >= self.most:
            self.older = dict(self)
            self.clear()
        out = self.older.get(word)
        if out is None:
            out = self.learn(word)
        self[word] = out
        return out


class IdEncoder:
    """``ids(text)``: little-endian unsigned 32-bit ids of the text, then ``end`` if given.

    Byte-level BPE never merges across words, so the ids of a text are those of its words. Words come from one
    regular expression, their ids from the library's model, kept in a table of at most twice ``words`` entries. Texts
    with other characters or with added tokens, and files of another kind, go to the library whole.
    """

    def __init__(self, path: str, end: int | None = None, words: int = 150_000):
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        kind = json.loads(self.tokenizer.to_str())
        pre, model = kind["pre_tokenizer"] or {}, kind["model"]
        self.by_word = not kind["normalizer"] and pre.get("type") == "ByteLevel" and not pre["add_prefix_space"] and pre["use_regex"] and model["type"] == "BPE" and not model["dropout"] and not model.get("ignore_merges")
        self.added = [t["content"] for t in kind["added_tokens"]]
        rest = iter(range(256, 512))
        self.shown = "".join(chr(b if b in PRINTED else next(rest)) for b in range(256))
        self.size = self.tokenizer.get_vocab_size()
        self.end = b"" if end is None else np.array([end], "<u4").tobytes()
        self.raw = [i.to_bytes(4, "little") for i in range(self.size)]
        self.model = self.tokenizer.model
        self.table = WordTable(self._learn, words)
        self.words, self.coded, self.older = words, {}, {}

    def _learn(self, word: str) -> bytes:
        return self._learn_bytes(word.encode())

    def _learn_bytes(self, word: bytes) -> bytes:
        tokens = self.model.tokenize(charmap_decode(word, "strict", self.shown)[0])
        return b"".join([self.raw[t.id] for t in tokens])

    def ids(self, text: str) -> bytes:
        if not self.by_word or not KNOWN.fullmatch(text) or any(t in text for t in self.added):
            return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes() + self.end
        return b"".join(map(self.table.__getitem__, WORDS.findall(text))) + self.end

    def many(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts one after another, each with ``end``; where each text's ids end), as ``ids`` has them.

        Words are found for all texts at once and each different one is looked up once, in a table of ``words`` entries
        and those of one call, and in the older table that it was before it filled.
        """
        data = np.frombuffer(b"\x00".join([*texts, b""]), np.uint8)
        stops = np.cumsum([len(t) + 1 for t in texts], dtype=np.int64) - 1
        kind = classes(data)
        kind[stops] = STOP
        odd = np.zeros(len(texts), bool)
        if not self.by_word:
            odd[:] = True
        else:
            odd[np.searchsorted(stops, np.flatnonzero(kind == UNKNOWN))] = True
            whole = data.tobytes()
            for token in [t.encode() for t in self.added]:
                if token in whole:
                    odd |= [token in t for t in texts]
        if odd.any():  # texts for the library are met as empty ones here
            keep = np.repeat(~odd, np.diff(stops, prepend=-1))
            keep[stops] = True
            data, kind = data[keep], kind[keep]
        starts = word_starts(data, kind)
        words = pa.Array.from_buffers(pa.binary(), len(starts), [None, pa.py_buffer(np.append(starts, len(data)).astype(np.int32)), pa.py_buffer(data)])
        coded = words.dictionary_encode()
        different = coded.dictionary.to_numpy(zero_copy_only=False).tolist()
        known = [*map(self.coded.get, different)]
        for i in [i for i, k in enumerate(known) if k is None]:
            word = different[i]
            known[i] = self.coded[word] = self.end if word == b"\x00" else self.older.get(word) or self._learn_bytes(word)
        if len(self.coded) > self.words:
            self.coded, self.older = {}, self.coded
        flat, sizes = np.frombuffer(b"".join(known), "<u4"), np.fromiter(map(len, known), np.int32, len(known)) // 4
        index = coded.indices.to_numpy()
        n = sizes[index]
        ends = np.cumsum(n, dtype=np.int32)
        at = np.repeat((np.cumsum(sizes, dtype=np.int32) - sizes)[index] - ends + n, n)
        at += np.arange(len(at), dtype=np.int32)
        out, ends = flat[at], ends[kind[starts] == STOP]
        if odd.any():
            parts, at = [], 0
            for text, o, e in zip(texts, odd, ends.tolist()):
                parts.append(np.frombuffer(self.ids(text.decode()), "<u4") if o else out[at:e])
                at = e
            out, ends = np.concatenate(parts), np.cumsum([len(p) for p in parts], dtype=np.int64)
        return out, ends


_encoders: dict[tuple, IdEncoder] = {}


def encoder(path: str, end: int | None, words: int = 150_000) -> IdEncoder:
    """One encoder per worker process and size of its table."""
    if (path, end, words) not in _encoders:
        _encoders[path, end, words] = IdEncoder(path, end, words)
    return _encoders[path, end, words]
