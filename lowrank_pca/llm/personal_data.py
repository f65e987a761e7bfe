"""Personal data by weak supervision: labelers vote on spans, EM weighs them, a span classifier decides.

One scan finds the base spans and wider candidates, with the votes of the labelers and a small feature code for
each. Only counts of (kind, votes, features) reach the driver: their number is bounded whatever the corpus. There
expectation-maximisation estimates how often each labeler is right and how likely each vote pattern is personal
data; a logistic classifier learns these probabilities from the features alone, none of which is a labeler's vote.
Candidates that the classifier takes are added to the base spans. Kinds beyond the base ones: secret, a credential
given to a name such as token or password.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import columns, freed, staged, text_chunks

BASE_KINDS = ("email", "ip", "card", "phone")
KINDS = (*BASE_KINDS, "secret")
#: The patterns of the base kinds. ``base_spans`` finds the same spans without going over a run twice.
EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
DIGIT = re.compile(r"[0-9]")
LOCAL = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789._%+-"
DOMAIN = re.compile(r"[A-Za-z0-9-]++(\.[A-Za-z0-9-]++)+")
NUMBERS = re.compile(r"[0-9]++(?:\.[0-9]++)*")
CHAIN = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
#: Wider candidates, each of bounded length.
WIDE_EMAIL = re.compile(r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{2,64}\x20?(?:\(at\)|\[at\]|@)\x20?[A-Za-z0-9-]{2,63}(?:\x20?(?:\(dot\)|\[dot\]|\.)\x20?[A-Za-z]{2,10}){1,4}", re.I)
WIDE_IP = re.compile(r"(?<![0-9A-Za-z.:])(?:[0-9]{1,3}(?:\x20?\.\x20[0-9]{1,3}|\x20\.\x20?[0-9]{1,3}|\[\.\][0-9]{1,3}){3}|(?:[0-9A-Fa-f]{1,4}:){7}[0-9A-Fa-f]{1,4}|(?:[0-9A-Fa-f]{1,4}:){2,6}:[0-9A-Fa-f]{1,4})(?![0-9A-Za-z:])")
WIDE_NUMBER = re.compile(r"(?<![0-9A-Za-z])\(?[0-9](?:[0-9]|[\x20().-]{1,2}(?=[0-9(])){5,22}[0-9](?![0-9A-Za-z])")
WIDE_SECRET = re.compile(r"(?<![A-Za-z0-9])[A-Za-z_-]{2,24}\x20?[=:]{1,2}\x20?[\"']?([A-Za-z0-9+/_.~-]{12,256})(?![A-Za-z0-9+/_.~-])")
#: Gazetteers and context words (fixed values).
DOMAINS = frozenset(
    "com org net edu gov mil int info biz name pro io co me tv app dev ai cloud online site xyz de fr es uk eu ch at be it nl pl pt se no dk fi ie cz sk hu ro bg gr hr si lt lv ee lu ru ua tr us ca mx br ar cl pe au nz jp cn kr in id th vn sg my ph hk tw za ng ke eg il ae sa".split()
)
#: Country calling codes of one and two digits, and the first two digits of those of three.
CALLING = frozenset("1 7 20 27 30 31 32 33 34 36 39 40 41 43 44 45 46 47 48 49 51 52 53 54 55 56 57 58 60 61 62 63 64 65 66 81 82 84 86 90 91 92 93 94 95 98 21 22 23 24 25 26 29 35 37 38 42 50 59 67 68 69 80 85 87 88 96 97 99".split())
#: Issuers of cards by their first digits.
ISSUERS = re.compile(r"4|5[1-5]|2(?:22[1-9]|2[3-9]|[3-6]|7[01]|720)|3(?:[47]|0[0-5]|[689]|5(?:2[89]|[3-8]))|6(?:011|4[4-9]|5|2)")
NAMES = frozenset("token secret key apikey api_key api-key access_key secret_key access_token auth_token auth bearer password passwd pwd pass passwort contraseña credential credentials private_key client_secret".split())
CUES = {
    0: re.compile(r"\b(?:e-?mail|mail|contact|kontakt|correo|courriel|write|schreib\w*|adresse|address|dirección)\b", re.I),
    1: re.compile(r"\b(?:ip|ipv[46]|host|server|serveur|servidor|address|adresse|dirección|login|log|client|from|von|depuis|desde)\b", re.I),
    2: re.compile(r"\b(?:card|credit|debit|visa|mastercard|amex|karte|kartennummer|carte|tarjeta|payment|zahlung|paiement|pago)\b", re.I),
    3: re.compile(r"\b(?:phone|tel|telephone|call|fax|mobile|cell|telefon|téléphone|teléfono|móvil|handy|anruf\w*|appel\w*|llam\w*)\b", re.I),
    4: re.compile(r"\b(?:api|auth\w*|credential\w*|config\w*|export|env|login|curl|header|access|zugang|accès|acceso)\b", re.I),
}
LABELERS = 4  # pattern, checksum or range, gazetteer, context; votes: 0 no, 1 yes, 2 abstains
MARKS = 10
NEAR = 32


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else d * 2 - 9 * (d > 4)
    return total % 10 == 0


def emails(text: str) -> list[tuple[int, int, int]]:
    """An email ends its local part at an @, so each @ is looked at once: back over the run before it, on over the
    labels after it."""
    out, low, at = [], 0, text.find("@")
    while at >= 0:
        start = low + len(text[low:at].rstrip(LOCAL))
        low = at + 1
        if start < at and (m := DOMAIN.match(text, at + 1)):
            out.append((start, 0, m.end()))
            low = m.end()
        at = text.find("@", low)
    return out


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind, end) of the base kinds, leftmost and non-overlapping in each kind, in time linear in the text."""
    out = emails(text)
    if DIGIT.search(text):
        for m in NUMBERS.finditer(text):  # four numbers of a chain after the other
            if m[0].count(".") >= 3:
                ends, at = m[0].split("."), m.start()
                for k in range(0, len(ends) - 3, 4):
                    four = ends[k : k + 4]
                    size = sum(map(len, four)) + 3
                    if all(len(p := f.lstrip("0")) < 4 and int(p or 0) <= 255 for f in four):
                        out.append((at, 1, at + size))
                    at += size + 1
        for m in CHAIN.finditer(text):
            if m.end() - m.start() >= 14 and 14 <= len(d := re.sub(r"[\x20-]", "", m[0])) <= 19 and luhn(d):
                out.append((m.start(), 2, m.end()))
        if "+" in text:
            out += [(m.start(), 3, m.end()) for m in PHONE.finditer(text) if 10 <= len(re.sub(r"[^0-9]", "", m[0])) <= 15]
    return sorted(out)


def wide_spans(text: str, base: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    """Candidates apart from the base spans; of one kind they don't overlap."""
    found = []
    if "@" in text or "(at)" in text or "[at]" in text:
        found += [(m.start(), 0, m.end()) for m in WIDE_EMAIL.finditer(text)]
    if DIGIT.search(text):
        found += [(m.start(), 1, m.end()) for m in WIDE_IP.finditer(text)]
        for m in WIDE_NUMBER.finditer(text):
            digits = re.sub(r"[^0-9]", "", m[0])
            if m[0].count(".") < 3 and 10 <= len(digits) <= 13 and re.search(r"[\x20().-]", m[0]):
                found.append((m.start(), 3, m.end()))
            elif len(digits) >= 14:  # numbers side by side: each by itself
                at = m.start()
                for g in re.finditer(r"[0-9]{14,19}(?![0-9])", m[0]):
                    if luhn(g[0]) and not (g.start() and m[0][g.start() - 1].isdigit()):
                        found.append((at + g.start(), 2, at + g.end()))
    if "=" in text or ":" in text:
        found += [(m.start(1), 4, m.end(1)) for m in WIDE_SECRET.finditer(text)]
    if not found:
        return found
    busy = np.array(sorted((s, e) for s, _, e in base) or [(0, 0)])
    ends = np.maximum.accumulate(busy[:, 1])
    at = np.searchsorted(busy[:, 0], [f[2] for f in found]) - 1
    return [f for f, i in zip(found, at.tolist()) if i < 0 or ends[i] <= f[0]]


def judge(text: str, span: tuple[int, int, int]) -> tuple[int, int]:
    """Votes (base 3) and feature code (base 2) of a span. The labelers see its pattern, its numbers, lists of names
    and the words before it; the features its make-up, its neighbours and the words after it."""
    start, kind, end = span
    s = text[start:end]
    digits = re.sub(r"[^0-9]", "", s)
    before, after = text[max(0, start - NEAR) : start], text[end : end + NEAR]
    cue = 1 if CUES[kind].search(before) else 2
    if kind == 0:
        shape, valid = EMAIL.fullmatch(s), ".." not in s and not s.startswith(".") and len(s) <= 254
        known = 1 if re.split(r"[^A-Za-z]+", s.lower())[-1] in DOMAINS else 0
    elif kind == 1:
        parts = [int(p) for p in re.findall("[0-9]{1,9}", s)]
        shape, valid = IP.fullmatch(s), ":" in s or (len(parts) == 4 and max(parts) <= 255 and not re.search(r"(?<![0-9])0[0-9]", s))
        known = 2 if ":" in s else 0 if parts[0] in (0, 255) or parts[0] > 223 else 1
    elif kind == 2:
        shape, valid, known = CARD.fullmatch(s), luhn(digits), 1 if ISSUERS.match(digits) else 0
    elif kind == 3:
        shape, valid = PHONE.fullmatch(s), 10 <= len(digits) <= 15 and len(set(digits)) > 2
        known = (1 if digits[:1] in CALLING or digits[:2] in CALLING else 0) if s[0] == "+" else 1 if s[0] == "(" or digits[0] == "0" else 0
    else:
        shape = re.fullmatch(r"[0-9a-f]{32,128}|[A-Za-z0-9+/_-]{20,256}={0,2}|[A-Z]{4}[A-Z0-9]{16}", s)
        valid = len(set(s)) >= 8 and bool(digits) and bool(re.search("[A-Za-z]", s))
        named = re.search(r"([^\s=:\"']+)[\s=:\"']*$", before)
        known = 1 if named and named[1].lower() in NAMES else 0
    votes = (1 if shape else 0, 1 if valid else 0, known, cue)
    kinds = sum(bool(re.search(c, s)) for c in ("[a-z]", "[A-Z]", "[0-9]", "[^A-Za-z0-9]"))
    marks = (
        5 * len(digits) >= 2 * len(s), bool(re.search(r"[\x20()]", s)), bool(re.search("[.-]", s)), len(s) >= 12, len(s) >= 20,
        kinds >= 3, not before or not before[-1].isalnum(), not after or not after[0].isalnum(), bool(CUES[kind].search(after)), 2 * len(set(s)) >= len(s),
    )
    return sum(v * 3**i for i, v in enumerate(votes)), sum(int(v) << i for i, v in enumerate(marks))


SPANS = "doc_id long, base array<struct<start:long,kind:int,end:long>>, more array<struct<start:long,kind:int,end:long,code:int>>, seen array<struct<kind:int,votes:int,code:int>>"


def candidates(docs: DataFrame) -> DataFrame:
    """One row per document (null text: empty): base spans, other candidates, and what the labelers say of both."""

    def scan(batches):
        span = pa.list_(pa.struct([("start", pa.int64()), ("kind", pa.int32()), ("end", pa.int64())]))
        wide = pa.list_(pa.struct([("start", pa.int64()), ("kind", pa.int32()), ("end", pa.int64()), ("code", pa.int32())]))
        said = pa.list_(pa.struct([("kind", pa.int32()), ("votes", pa.int32()), ("code", pa.int32())]))
        for batch in batches:
            base, more, seen = [], [], []
            for _, texts in text_chunks(batch.column(1)):
                for raw in texts:
                    text = raw.decode()
                    b = base_spans(text)
                    w = wide_spans(text, b)
                    told = [(s, *judge(text, s)) for s in [*b, *w]]
                    base.append([dict(start=s[0], kind=s[1], end=s[2]) for s in b])
                    more.append([dict(start=s[0], kind=s[1], end=s[2], code=c) for s, _, c in told[len(b) :]])
                    seen.append([dict(kind=s[1], votes=v, code=c) for s, v, c in told])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(base, span), pa.array(more, wide), pa.array(seen, said)], ["doc_id", "base", "more", "seen"])
        freed()

    return columns(docs, "doc_id", "text").mapInArrow(scan, SPANS)


def weigh(patterns: np.ndarray, counts: np.ndarray, rounds: int = 500) -> tuple[np.ndarray, np.ndarray]:
    """EM on vote patterns (rows of 0, 1, 2): labelers' tables P(vote | truth) and P(true | pattern).

    Starts from the share of yes votes; one added observation per cell keeps every probability above zero.
    """
    votes = np.where(patterns == 2, 0.5, patterns)
    p = np.clip(votes.mean(1), 0.05, 0.95)
    table = np.zeros((patterns.shape[1], 2, 3))
    for _ in range(rounds):
        for truth, w in ((1, p * counts), (0, (1 - p) * counts)):
            for k in range(patterns.shape[1]):
                table[k, truth] = np.bincount(patterns[:, k], w, 3) + 1
        table /= table.sum(2, keepdims=True)
        prior = ((p * counts).sum() + 1) / (counts.sum() + 2)
        logs = [np.log(q) + sum(np.log(table[k, t, patterns[:, k]]) for k in range(patterns.shape[1])) for t, q in ((0, 1 - prior), (1, prior))]
        p = 1 / (1 + np.exp(np.clip(logs[0] - logs[1], -50, 50)))
    return table, p


def classify(marks: np.ndarray, target: np.ndarray, weight: np.ndarray, ridge: float = 1.0, rounds: int = 25) -> np.ndarray:
    """Coefficients (the last is the constant) of a ridge logistic regression on soft targets, by Newton steps."""
    x = np.hstack([marks, np.ones((len(marks), 1))])
    beta = np.zeros(x.shape[1])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ beta, -30, 30)))
        h = (x * (weight * p * (1 - p))[:, None]).T @ x + ridge * np.eye(x.shape[1])
        beta = beta + np.linalg.solve(h, x.T @ (weight * (target - p)) - ridge * beta)
    return beta


def bits(codes: np.ndarray, n: int = MARKS) -> np.ndarray:
    return (codes[:, None] >> np.arange(n)) & 1


def train(found: DataFrame) -> dict[int, dict]:
    """For each kind: labelers' tables, classifier, and the feature codes that the classifier takes."""
    rows = found.select(F.explode("seen").alias("s")).groupBy("s.kind", "s.votes", "s.code").count().collect()  # at most 5 x 81 x 1024 rows
    out = {}
    for kind in range(len(KINDS)):
        own = [r for r in rows if r["kind"] == kind]
        if not own:
            continue
        votes, code, n = (np.array([r[c] for r in own]) for c in ("votes", "code", "count"))
        table, p = weigh((votes[:, None] // 3 ** np.arange(LABELERS)) % 3, n.astype(float))
        beta = classify(bits(code), p, n.astype(float))
        sure = 1 / (1 + np.exp(-np.hstack([bits(np.arange(1 << MARKS)), np.ones((1 << MARKS, 1))]) @ beta))
        out[kind] = {"labelers": table, "classifier": beta, "takes": np.flatnonzero(sure >= 0.5).tolist()}
    return out


def shown(spans: Column) -> Column:
    """kind:start:end by start, then kind, comma-joined."""
    name = F.array(*[F.lit(k) for k in KINDS])
    return F.concat_ws(",", F.transform(F.sort_array(spans), lambda s: F.concat_ws(":", F.get(name, s["kind"]), s["start"].cast("string"), s["end"].cast("string"))))


def _count(kind: int) -> Column:
    return F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long")


def _taken(found: DataFrame) -> list[int]:
    return [kind << MARKS | code for kind, model in train(found).items() for code in model["takes"]]


def detect(docs: DataFrame) -> DataFrame:
    """doc_id, base counts, base_sha256, spans, n_spans, and base and added as arrays of (start, kind, end).

    Null doc_ids and repeated rows stay rows of their own; an empty table gives no rows; other columns are not read.
    """
    found = staged(candidates(docs), "spans")
    plain = lambda s: F.struct(s["start"].alias("start"), s["kind"].alias("kind"), s["end"].alias("end"))
    taken = F.array(*[F.lit(t) for t in _taken(found)]).cast("array<int>")
    found = found.withColumn("added", F.transform(F.filter("more", lambda s: F.array_contains(taken, s["kind"] * (1 << MARKS) + s["code"])), plain))
    counts = [_count(k).alias(f"n_{name}") for k, name in enumerate(BASE_KINDS)]
    whole = F.concat("base", "added")
    return found.select("doc_id", *counts, F.sha2(shown(F.col("base")), 256).alias("base_sha256"), shown(whole).alias("spans"), F.size(whole).cast("long").alias("n_spans"), "base", "added")


def masked(docs: DataFrame) -> DataFrame:
    """``docs`` with the spans of each text replaced by <kind>; all rows and columns stay as they are.

    The first pass trains on all documents; the second finds the spans of each row again and puts them out of its own
    text, so nothing is joined: rows without doc_id, rows that repeat one and columns of any name are no special case.
    Of spans that overlap the leftmost goes first, and what another adds beyond it is put out too. A null text stays
    null.
    """
    takes = frozenset(_taken(staged(candidates(docs), "spans")))
    at, schema = docs.columns.index("text"), docs.schema

    def hide(batches):
        for batch in batches:
            out = []
            for row in batch.column(at):
                text = row.as_py()
                if text is not None:
                    base = base_spans(text)
                    spans = base + [w for w in wide_spans(text, base) if w[1] << MARKS | judge(text, w)[1] in takes]
                    parts, end = [], 0
                    for s, kind, e in sorted(spans):
                        if e > end:
                            parts += [text[end : max(s, end)], f"<{KINDS[kind]}>"]
                            end = e
                    text = "".join([*parts, text[end:]])
                out.append(text)
            yield pa.RecordBatch.from_arrays([pa.array(out, batch.schema.field(at).type) if i == at else c for i, c in enumerate(batch.columns)], schema=batch.schema)
        freed()

    return docs.mapInArrow(hide, schema)
