"""Operators on small tables with nulls, ties, repeats, clashing columns, long and empty texts."""

import collections
import hashlib
import re
import time
import unicodedata
import zlib

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from lowrank_pca.llm import chat, content_store, exact, jaccard, language, mixing, packing, personal_data, sharding, vectors
from lowrank_pca.llm.common import components
from lowrank_pca.llm.shingles import shingles
from lowrank_pca.llm.token_ids import IdEncoder, default_path

BASE = " ".join(f"word{i}" for i in range(120))
TEXTS = [
    (1, BASE, "en", "a"), (2, BASE, "en", "a"), (3, BASE.replace("word7 ", "other "), "en", "b"), (4, None, None, None), (5, "", "de", "b"),
    (6, "  \n\t ", "de", "b"), (7, "Mail me: joe.doe@mail.example.com or +1 (555) 123-4567, 10.0.0.1", "en", "c"), (8, "naïve café don't 東京 <|endoftext|> x", "fr", "c"),
    (9, "long " * 30_000, "en", "a"), (9, "long " * 30_000, "en", "a"), (None, "no id here at all", "en", "a"), (11, "two  spaces", "en", "b"), (12, "two spaces", "en", "b"), (13, "12345 !!!", "en", "c"),
]
SCHEMA = "doc_id long, text string, lang string, source string"


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(TEXTS, SCHEMA).withColumns({"size": F.lit("clash"), "key": F.lit(1), "n": F.lit(2), "h": F.lit(3), "component": F.lit(4), "part": F.lit(5)})


@pytest.fixture(scope="module")
def nothing(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    tk = Tokenizer.from_file(default_path())
    return lambda t: [*tk.encode(t or "", add_special_tokens=False).ids, 2]


def test_ids_are_the_library_s(library):
    enc = IdEncoder(default_path(), 2)
    for t in [t for _, t, _, _ in TEXTS] + ["a\n\n b", " x", "x ", "\t\t y", "it's 'tis we'll 12,5% Ünïcode ß x¿y", "  nb", "a\x00b", "😀 ok"]:
        assert np.frombuffer(enc.ids(t or ""), "<u4").tolist() == library(t)


def test_ids_of_many_texts_at_once(library, monkeypatch):
    enc = IdEncoder(default_path(), 2, 40)
    texts = [t or "" for _, t, _, _ in TEXTS[:8]] + ["", " ", "\n\n", "a\n\n b", "'s", "x''s 's\n's'lls'l", "don't've'd", "–é€ \t", "Ünï\x00c", "\x00", "ß\r\n", "12'5 7", "²", "<|endoftext|>"]
    for part in (texts, texts[8:], texts[::-1], []):
        ids, ends = enc.many([t.encode() for t in part])
        assert [x.tolist() for x in np.split(ids, ends)[:-1]] == [library(t) for t in part] and len(ends) == len(part)
    learned, learn = [], enc._learn_bytes
    monkeypatch.setattr(enc, "_learn_bytes", lambda w: learned.append(w) or learn(w))
    enc.many([b"once ever once", b" once ever ever"] * 9)
    assert len(learned) == len(set(learned))
    ids = np.random.default_rng(1).integers(0, 900, 40_000).astype(np.uint32)
    one, at = content_store.marks(ids, 384), 20_003
    assert content_store.cuts_at((one[one > at] - at).tolist(), len(ids) - at, 64, 4096) == content_store.cuts(ids[at:], 64, 384, 4096)


def test_store_round_trip(spark, docs, nothing, library, tmp_path):
    path = content_store.write_store(docs, str(tmp_path / "store"))
    got = sorted(((r["doc_id"] or -1, r["n_tokens"], r["ids_crc32"]) for r in content_store.read_store(spark, path).collect()))
    crc = lambda t: zlib.crc32(np.array(library(t), "<u4").tobytes())
    assert got == sorted((i or -1, len(library(t)), crc(t)) for i, t, _, _ in TEXTS)
    rows = content_store.read_store(spark, path).orderBy(F.asc_nulls_first("doc_id"), "start").collect()
    assert [r["start"] for r in rows] == np.cumsum([0] + [r["n_tokens"] for r in rows])[:-1].tolist()
    back = content_store.reconstruct(spark, path, docs.where("doc_id = 9 or doc_id = 3")).collect()
    assert {r["doc_id"]: r["ids"] for r in back} == {9: library(TEXTS[8][1]), 3: library(TEXTS[2][1])} and len(back) == 3
    assert content_store.store_digest(nothing).count() == 0
    raw = spark.read.parquet(f"{path}/objects").where("kind = 0")
    assert raw.count() == raw.select("digest").distinct().count()
    assert content_store.reconstruct(spark, path, docs.select("doc_id").where("false")).count() == 0


DAMAGE = {
    "index": lambda df: df.where("doc_id is null or doc_id <> 7"),
    "manifest": lambda df: df.withColumn("tokens", F.col("tokens") + 1),
    "chunk": lambda df: df.withColumn("ids", F.when(F.col("kind") == 0, F.concat(F.unhex(F.lit("0000")), F.expr("substring(ids, 3)"))).otherwise(F.col("ids"))),
    "recipe": lambda df: df.withColumn("chunks", F.when(F.col("kind") == 1, F.reverse("chunks")).otherwise(F.col("chunks"))),
    "lost chunk": lambda df: df.where("kind <> 0 or n < 100"),
    "lost recipe": lambda df: df.where("kind <> 1 or size(chunks) < 2"),
}


@pytest.mark.parametrize("what", DAMAGE)
def test_damaged_store_raises(spark, docs, tmp_path, what):
    path = content_store.write_store(docs, str(tmp_path / "store"))
    part = what if what in ("index", "manifest") else "objects"
    kept = spark.read.parquet(f"{path}/{part}")
    DAMAGE[what](kept).write.parquet(str(tmp_path / "other"))
    for f in (tmp_path / "store" / part).iterdir():
        f.unlink()
    for f in (tmp_path / "other").iterdir():
        f.rename(tmp_path / "store" / part / f.name)
    with pytest.raises(Exception, match="damaged|not stored|not that of the manifest|no whole recipe"):
        content_store.read_store(spark, path).collect()
    if part == "objects":
        with pytest.raises(Exception, match="damaged|lacks"):
            content_store.reconstruct(spark, path, docs).collect()


def test_cuts_follow_content():
    ids = np.random.default_rng(0).integers(0, 50_000, 20_000)
    a = content_store.cuts(ids, 64, 384, 4096)
    b = content_store.cuts(np.concatenate([[1, 2, 3], ids]), 64, 384, 4096)
    assert len({x + 3 for x in a} & set(b)) > 0.9 * len(a) and a[-1] == len(ids)
    assert content_store.cuts(np.zeros(10_000, np.uint32), 64, 384, 4096)[-1] == 10_000


def test_personal_data(spark, docs, nothing):
    rows = {r["doc_id"]: r for r in personal_data.detect(docs).collect()}
    assert (rows[7]["n_email"], rows[7]["n_ip"], rows[7]["n_card"], rows[7]["n_phone"]) == (1, 1, 0, 1)
    assert rows[7]["spans"].startswith("email:9:33") and rows[4]["spans"] == "" and rows[13]["spans"] == ""
    assert personal_data.detect(nothing).count() == 0
    assert personal_data.base_spans("4111 1111 1111 1111 and 4111 1111 1111 1112") == [(0, 2, 19)]
    assert personal_data.base_spans("1.2.3.999 300.1.1.1 1.2.3.4.5") == [(20, 1, 27)]


def plain_spans(text):
    """The contract's patterns as they are written."""
    digits = lambda t: re.sub("[^0-9]", "", t)
    out = [(m.start(), 0, m.end()) for m in personal_data.EMAIL.finditer(text)]
    out += [(m.start(), 1, m.end()) for m in personal_data.IP.finditer(text) if max(map(int, m[0].split("."))) <= 255]
    out += [(m.start(), 2, m.end()) for m in personal_data.CARD.finditer(text) if 14 <= len(digits(m[0])) <= 19 and personal_data.luhn(digits(m[0]))]
    return sorted(out + [(m.start(), 3, m.end()) for m in personal_data.PHONE.finditer(text) if 10 <= len(digits(m[0])) <= 15])


@given(st.one_of(*[st.text(a, max_size=60) for a in ("a@.b-_", "01.2 ", "0123456789 -", "+01 ().-9a", "a@.1+ -_(", "4 1-", "é@a.1")]))
@settings(max_examples=1500, deadline=None)
def test_base_spans_are_the_patterns(text):
    assert personal_data.base_spans(text) == plain_spans(text)


def test_personal_data_by_brute_force(spark):
    from tests.conftest import SF

    rows = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text")
    text = {r["doc_id"]: r["text"] or "" for r in rows.collect()}
    got = personal_data.detect(rows).collect()
    name = personal_data.KINDS
    for r in got:
        want = plain_spans(text[r["doc_id"]])
        shown = ",".join(f"{name[k]}:{s}:{e}" for s, k, e in want)
        assert r["base_sha256"] == hashlib.sha256(shown.encode()).hexdigest()
        assert [r[f"n_{k}"] for k in name[:4]] == [sum(w[1] == i for w in want) for i in range(4)]
        assert set(shown.split(",")) - {""} <= set(r["spans"].split(",")) and r["n_spans"] == len(r["base"]) + len(r["added"])
    assert len(got) == len(text)


def test_long_runs_take_linear_time():
    began = time.perf_counter()
    for t in ("1" * 400_000, "a" * 400_000 + "@", "1." * 200_000, "a@" * 200_000, "+1" + " " * 400_000, "a=" * 200_000, "ab:" * 150_000, "1 " * 200_000):
        personal_data.wide_spans(t, personal_data.base_spans(t))
    assert time.perf_counter() - began < 20


def test_candidates_are_taken_and_refused(spark):
    """Spans beyond the base ones: clear ones are added, look-alikes are not."""
    rng = np.random.default_rng(3)
    word = lambda: "".join(rng.choice(list("abcdefgh"), 6))
    hexes = lambda n: "".join(rng.choice(list("0123456789abcdef"), n))
    rows = []
    for i in range(400):
        kind = i % 5
        text = [f"contact {word()}@{word()}.com or call phone +1 (555) 010-{1000 + i}", f"write mail to {word()} (at) {word()} (dot) org now", f'api token = "{hexes(40)}" {word()}', f"ratio: {word()}{word()}{word()} and time 10:20:30 {word()}", f"{word()} = {'x' * 20} {word()}"][kind]
        rows.append((i, text))
    got = {r["doc_id"]: r["spans"] for r in personal_data.detect(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    share = lambda kind, what: np.mean([what in got[i] for i in range(kind, 400, 5)])
    assert share(1, "email") == 1 and share(2, "secret") == 1
    assert share(3, ":") == 0 and share(4, "secret") == 0


def test_masked_row_by_row(spark, docs, nothing):
    rows = [(None, "a.b@c.de x"), (3, "mail a.b@c.de"), (3, "no data"), (3, "10.0.0.1, a@b.co"), (4, None), (5, "")]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumns({"spans_": F.lit("s"), "base": F.lit(1)})
    out = personal_data.masked(df)
    assert out.columns == df.columns
    assert sorted((r["text"] or "-") for r in out.collect()) == sorted(["<email> x", "mail <email>", "no data", "<ip>, <email>", "-", "-"])
    assert personal_data.masked(docs).where("doc_id = 7").first()["text"] == "Mail me: <email> or <phone>, <ip>"
    assert personal_data.masked(nothing).count() == 0


def test_em_finds_the_good_labeler():
    rng = np.random.default_rng(0)
    truth = rng.random(4000) < 0.4
    votes = np.stack([np.where(rng.random(4000) < acc, truth, ~truth) for acc in (0.95, 0.8, 0.55)], axis=1).astype(int)
    kinds, n = np.unique(votes, axis=0, return_counts=True)
    table, _ = personal_data.weigh(kinds, n.astype(float))
    right = (table[:, 1, 1] + table[:, 0, 0]) / 2
    assert right[0] > right[1] > right[2] and right[0] > 0.9


def test_language(spark, docs, nothing):
    more = spark.createDataFrame([(100 + i, t, l, "s") for i in range(60) for t, l in (("the quick brown fox and the lazy dog with that", "en"), ("le renard brun et la paresseuse avec une école", "fr"))], SCHEMA)
    train = more.unionByName(docs.select("doc_id", "text", F.lit(None).cast("string").alias("lang"), "source"))
    got = {r["doc_id"]: r for r in language.identify(train).collect()}
    assert got[4]["lang_pred"] == got[5]["lang_pred"] == got[13]["lang_pred"] == "und"
    held = [r for i, r in got.items() if i and i >= 100 and r["held_out"]]
    assert held and all(0 <= r["score"] <= 1 for r in got.values())
    assert language.identify(nothing).count() == 0
    assert all(r["held_out"] == (language.crc_of(i) % 3 == 1) for i, r in got.items() if i is not None)


def test_language_by_hand(spark):
    """Profiles and cosines from a plain loop over letters and n-grams; held-out accuracy on the given table."""
    from tests.conftest import SF

    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text", "lang")
    other = [(10**6 + 2 * i + (lang == "el"), t, lang) for i in range(30) for t, lang in (("быстрая коричневая лиса и ленивая собака " + "да " * i, "ru"), ("η γρήγορη καφέ αλεπού και ο τεμπέλης σκύλος " + "ναι " * i, "el"))]
    docs = docs.unionByName(spark.createDataFrame(other, docs.schema))
    rows = docs.collect()

    def grams(text):
        out, gap = [0], True
        for ch in (text or "").lower():
            letter = ch.isalpha() or unicodedata.category(ch)[0] == "M"
            if letter:
                out.append(ord(ch))
            elif not gap:
                out.append(0)
            gap = not letter
        if not gap:
            out.append(0)
        return collections.Counter(zip(out, out[1:], out[2:]))

    signs = {}

    def vector(counts):
        total = np.zeros(language.DIMENSIONS)
        for g, n in counts.items():
            v = 1
            for k, p in enumerate(g):
                if p not in signs:
                    signs[p] = language.random_signs(np.array([p]), language.DIMENSIONS, 7)[0].astype(float)
                v = v * np.roll(signs[p], 2 - k)
            total += n * v
        return total

    held = lambda i: zlib.crc32(str(i).encode()) % 3 == 1
    sums = collections.defaultdict(lambda: np.zeros(language.DIMENSIONS))
    own = {r["doc_id"]: vector(grams(r["text"])) for r in rows}
    for r in rows:
        if not held(r["doc_id"]) and r["lang"] is not None and r["text"] is not None:
            sums[r["lang"]] += own[r["doc_id"]]
    got = {r["doc_id"]: r for r in language.identify(docs).collect()}
    for r in rows:
        cos = {k: float(own[r["doc_id"]] @ v / np.linalg.norm(v) / (np.linalg.norm(own[r["doc_id"]]) or 1)) for k, v in sums.items()}
        best = max(sorted(cos), key=cos.get)
        if any(ch.isalpha() for ch in r["text"] or ""):
            assert got[r["doc_id"]]["lang_pred"] == best and abs(got[r["doc_id"]]["score"] - max(0, cos[best])) < 1e-6
        else:
            assert got[r["doc_id"]]["lang_pred"] == "und"
    told = [r for r in rows if held(r["doc_id"]) and r["lang"] and got[r["doc_id"]]["lang_pred"] != "und" and len(r["text"]) > 40]
    right = [got[r["doc_id"]]["lang_pred"] == r["lang"] for r in told]
    assert len(right) > 60 and np.mean(right) >= 0.98
    assert {got[r["doc_id"]]["lang_pred"] for r in told} >= {"ru", "el"}


def test_short_clean_documents_stay(spark):
    import corpus_pipeline
    from tests.conftest import SF

    short = ["Avec.", "A.", "pour", "pas", "du", "was", "by", "a", "und", "los", "pas du", "was by", "du du du du du du du du du du du du du du du", "por los", "ich auch"]
    junk = ["".join(np.random.default_rng(k).choice([chr(c) for c in range(0x430, 0x450)], 400)) for k in range(3)] + ["123 !!", ""]
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text", "lang")
    more = spark.createDataFrame([(10**9 + i, t, None) for i, t in enumerate(short + junk)], "doc_id long, text string, lang string")
    kept = {r["doc_id"] - 10**9 for r in corpus_pipeline.language_id(spark, docs.unionByName(more), SF).where(f"doc_id >= {10**9}").collect()}
    assert kept == set(range(len(short)))


def test_chat_round_trip(spark):
    odd = "a\\<|im_end|>\n<|part|>\\\\<|\\"
    rows = [(1, 2, "assistant", odd), (1, 0, "user", "hi"), (1, 1, "user", odd), (1, 3, "assistant", None), (2, None, None, None), (None, 0, "us\ner", "x"), (3, 0, "assistant", "a"), (3, 0, "assistant", "a")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("turns", F.lit(1))
    back = {r["conv_id"]: [(t["role"], t["text"]) for t in r["turns"]] for r in chat.read_chats(chat.format_chats(df)).collect()}
    assert back[1] == [("user", "hi"), ("user", odd), ("assistant", odd), ("assistant", "")]
    assert back[2] == [("", "")] and back[None] == [("us\ner", "x")] and back[3] == [("assistant", "a")] * 2
    whole = {r["conv_id"]: r for r in chat.format_chats(df).collect()}
    assert whole[1]["formatted"].count(chat.START) == 2
    assert "".join(s["text"] for s in whole[1]["segments"]) == whole[1]["formatted"]
    assert chat.chat_digest(df.where("false")).count() == 0
    loss = {r["conv_id"]: r["loss"] for r in chat.read_loss(chat.format_chats(df)).collect()}
    assert loss == {1: odd, 2: "", None: "", 3: "aa"}
    wrong = chat.format_chats(df).withColumn("segments", F.transform("segments", lambda s: F.struct(s["text"].alias("text"), (~s["loss"]).alias("loss"))))
    assert {r["loss"] for r in chat.read_loss(wrong).where("conv_id = 3").collect()} != {"aa"}
    with pytest.raises(Exception, match="make up"):
        chat.read_loss(chat.format_chats(df).withColumn("formatted", F.lit("x"))).collect()


def components_of(n, edges):
    up = list(range(n))

    def find(i):
        while up[i] != i:
            i = up[i]
        return i

    for a, b in edges:
        a, b = sorted((find(a), find(b)))
        up[b] = a
    return [find(i) for i in range(n)]


def test_vectors(spark):
    rng = np.random.default_rng(4)
    centres = rng.standard_normal((6, 16))
    V = np.concatenate([centres[rng.integers(0, 6, 250)] + rng.standard_normal((250, 16)) * 0.25, rng.standard_normal((100, 16)), np.ones((40, 16))]).astype(np.float32)
    rows = [(i, v.tolist(), 0) for i, v in enumerate(V)] + [(900, None, 1), (901, [0.0] * 16, 1), (902, [float("nan")] * 16, 1), (903, [None] * 16, 1), (904, [1.0], 1), (None, [1.0] * 16, 1)]
    got = vectors.near_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<float>, component int"), window=8).collect()
    by = {r["vec_id"]: r for r in got}
    U = V.astype(float) / np.linalg.norm(V.astype(float), axis=1, keepdims=True)
    S = U @ U.T >= 0.9
    np.fill_diagonal(S, False)
    assert [by[i]["n_links"] for i in range(len(V))] == S.sum(1).tolist()
    assert [by[i]["component_id"] for i in range(len(V))] == components_of(len(V), zip(*np.nonzero(S)))
    assert len(got) == len(rows) and all(by[i]["n_links"] == 0 for i in (900, 901, 902, 903, 904, None))


@pytest.mark.parametrize("bits", [None, 6])
def test_vectors_meet_in_a_crowd(spark, bits):
    """A third of the rows lies around one direction, cosine 0.8 to each other; planted pairs there have 0.905."""
    rng = np.random.default_rng(0)
    n, pairs, dims = 6000, 200, 64
    unit = lambda m: m / np.linalg.norm(m, axis=1, keepdims=True)
    V, U, w = unit(rng.standard_normal((n, dims))), rng.standard_normal((n // 3, dims)), rng.standard_normal((pairs, dims))
    U[:, 0] = w[:, 0] = 0
    U = unit(U)
    w = unit(w - (w * U[:pairs]).sum(1, keepdims=True) * U[:pairs])
    U[pairs : 2 * pairs] = 0.525 * U[:pairs] + np.sqrt(1 - 0.525**2) * w
    V[: n // 3] = np.sqrt(0.8) * np.eye(dims)[0] + np.sqrt(0.2) * U
    rows = spark.createDataFrame([(i, v) for i, v in enumerate(V.tolist())], "vec_id long, embedding array<double>")
    got = {r["vec_id"]: r for r in vectors.near_vectors(rows, bits=bits).collect()}
    S = V @ V.T >= 0.9
    np.fill_diagonal(S, False)
    assert [got[i]["n_links"] for i in range(n)] == S.sum(1).tolist()
    assert all(got[i]["component_id"] == got[i + pairs]["component_id"] for i in range(pairs))


def test_passes_keep_the_stated_miss():
    for bits in (1, 8, 20):
        meet = (1 - np.arccos(0.9) / np.pi) ** bits
        assert (1 - meet) ** vectors.passes_for(bits, 0.9, 1e-6) <= 1e-6
    even = [np.random.default_rng(1).standard_normal((500, 64))]
    even = [m / np.linalg.norm(m, axis=1, keepdims=True) for m in even]
    found = [vectors.plan(even, n, 0.9, 1e-6, 2048) for n in (1_000, 1_000_000, 100_000_000)]
    assert found[0] == (0, 1) and found[0][0] < found[1][0] < found[2][0] and found[1][1] < found[2][1]


def test_vectors_of_one_id(spark):
    rows = [(1, [1.0, 0.0]), (5, [1.0, 0.0]), (1, [0.0, 1.0]), (7, [0.0, 1.0]), (1, [-1.0, 0.0]), (9, [-1.0, 0.01])]
    got = vectors.near_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect()
    assert sorted((r["vec_id"], r["n_links"], r["component_id"]) for r in got) == [(1, 1, 1)] * 3 + [(5, 1, 1), (7, 1, 1), (9, 1, 1)]


def brute(texts):
    sets = []
    for t in texts:
        w = re.findall(rb"[a-z0-9\x80-\xff]+", bytes(b + 32 if 65 <= b <= 90 else b for b in (t or "").encode()))
        sets.append({tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set())
    return [(i, j) for j in range(len(sets)) for i in range(j) if sets[i] and len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]) - 1e-9]


def test_jaccard(spark, docs, nothing):
    rng = np.random.default_rng(7)
    texts = []
    for g in range(12):
        words = [f"w{x}" for x in rng.integers(0, 5000, 90)]
        for _ in range(30 if g == 0 else 6):
            own = list(words)
            for at in rng.integers(0, 90, rng.integers(0, 4)):
                own[at] = "new" + str(rng.integers(0, 99))
            texts.append(" ".join(own))
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").withColumn("node", F.lit(1))
    got = {r["doc_id"]: r for r in jaccard.jaccard_join(df).collect()}
    links = brute(texts)
    n = collections.Counter(i for e in links for i in e)
    assert [got[i]["n_links"] for i in range(len(texts))] == [n[i] for i in range(len(texts))]
    assert [got[i]["class_id"] for i in range(len(texts))] == components_of(len(texts), links)
    odd = jaccard.jaccard_join(docs).collect()
    by = {r["doc_id"]: r for r in odd}
    assert len(odd) == len(TEXTS) and by[2]["class_id"] == by[3]["class_id"] == 1 and by[4]["n_links"] == by[5]["n_links"] == 0
    assert jaccard.jaccard_join(nothing).count() == 0
    assert {r["doc_id"] for r in jaccard.one_of_each(docs).collect()} >= {1, 4, 5, 6, 7, None} and jaccard.one_of_each(docs).where("doc_id in (2, 3)").isEmpty()


def test_jaccard_keeps_other_texts_of_a_repeated_id(spark):
    rows = [(3, BASE), (5, BASE.replace("word7 ", "other ")), (5, "nothing like the text above at all"), (9, BASE), (9, BASE)]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumns({"text_key": F.lit(1), "key_": F.lit(2), "gone_": F.lit(3)})
    kept = jaccard.one_of_each(df)
    assert sorted((r["doc_id"], r["text"]) for r in kept.collect()) == [(3, BASE), (5, rows[2][1])] and kept.columns == df.columns


def test_shingles_match_words():
    a, n, whole = shingles([b"A b c d e f", b"a B c d e f!", b"one two", b"", b"One, two"])
    assert n.tolist() == [2, 2, 1, 0, 1] and a[0] == a[2] and a[1] == a[3] and a[4] == a[5] and whole[0] == whole[1]


def test_pruning_tables():
    least = jaccard.least_matches(0.8, 1e-6)
    assert list(least) == [32, 64, 96] and all(0 < m < 0.8 * n for n, m in least.items())


def test_packing(spark, docs, nothing, library):
    rows = packing.pack(docs).collect()
    ids = {(i, t): library(t) for i, t, _, _ in TEXTS}
    by_seq = collections.defaultdict(list)
    for r in rows:
        by_seq[r["sequence_id"]].append((r["offset"], r["length"]))
        want = [x for (i, _), x in ids.items() if i == r["doc_id"]]
        assert any(zlib.crc32(np.array(x[r["start"] : r["start"] + r["length"]], "<u4").tobytes()) == r["ids_crc32"] for x in want)
    for parts in by_seq.values():
        parts.sort()
        assert [o for o, _ in parts] == np.cumsum([0] + [n for _, n in parts])[:-1].tolist() and sum(n for _, n in parts) <= 1024
    assert sum(r["length"] for r in rows) == sum(len(library(t)) for _, t, _, _ in TEXTS)
    assert packing.pack(nothing).count() == 0


def test_plan_uses_everything_once():
    rng = np.random.default_rng(1)
    for _ in range(5):
        counts = collections.Counter(rng.integers(1, 1025, 3000).tolist())
        plan = packing.plan(dict(counts))
        used = collections.Counter()
        for parts, m in plan:
            assert sum(parts) <= 1024
            for p in parts:
                used[p] += m
        assert used == counts and sum(m for _, m in plan) <= 1.03 * -(-sum(n * c for n, c in counts.items()) // 1024)


def test_complements_close_most_sequences():
    rng = np.random.default_rng(2)
    counts = dict(collections.Counter(rng.integers(1, 1025, 20_000).tolist()))
    patterns, closed = packing.plans(counts)
    full = sum(m for parts, m in patterns if sum(parts) == 1024 and len(parts) > 1)
    assert sum(m for _, m in patterns) <= 1.003 * -(-sum(n * c for n, c in counts.items()) // 1024)
    assert full >= closed >= 0.6 * sum(m for parts, m in patterns if parts != [1024])
    assert packing.plans({700: 3, 324: 3, 500: 2, 300: 2, 224: 2, 400: 1, 200: 1, 174: 1, 250: 1})[1] == 6  # a length, a sum of two, a sum of three
    assert packing.plans({}) == ([], 0) and packing.plans({1: 1}) == ([([1], 1)], 0)


def extendible(keys, capacity):
    """A plain extendible hash table: keys put in one by one, the directory doubled when a bucket with all its bits splits."""
    depth, table = 0, [(0, [])]
    for k in keys:
        while True:
            local, own = table[k & ((1 << depth) - 1)]
            if len(own) < capacity:
                own.append(k)
                break
            if local == depth:
                table, depth = table + table, depth + 1
            for bit in (0, 1):
                half = (local + 1, [x for x in own if x >> local & 1 == bit])
                for e in range(1 << depth):
                    if table[e][1] is own and e >> local & 1 == bit:
                        table[e] = half
    return depth, table


def test_directory_is_that_of_single_inserts(spark):
    keys = [int(x) for x in np.random.default_rng(5).integers(-(2**63), 2**63 - 1, 700)]
    depth, table = extendible(keys, 8)
    df = spark.createDataFrame([(k,) for k in keys], "key long")
    listed = {r["entry"]: r for r in exact.directory(df, 8).collect()}
    assert depth > 5 and {r["depth"] for r in listed.values()} == {depth}
    for e, (local, own) in enumerate(table):
        if own:
            assert listed[e]["local"] == local
    dealt = collections.defaultdict(set)
    for r in exact.with_bucket(df, spark.createDataFrame(list(listed.values()))).collect():
        dealt[r["bucket"]].add(r["key"])
    assert {frozenset(x) for x in dealt.values()} == {frozenset(own) for _, own in table if own}
    assert exact.directory(df.where("false"), 8).count() == 0
    # at the default capacity the directory doubles as well
    many = spark.range(100_000).select(F.xxhash64("id").alias("key"))
    assert exact.directory(many).agg(F.max("depth")).first()[0] >= 2


def test_components_of_any_shape(spark):
    """A path of 300, a star of 2,000 and random edges: the smallest node of each, whatever the rounds."""
    rng = np.random.default_rng(6)
    edges = [(i, i + 1) for i in range(300)] + [(5000, 5001 + i) for i in range(2000)] + [tuple(map(int, e)) for e in rng.integers(8000, 8400, (250, 2))] + [(5, 5)]
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    want = components_of(8400, edges)
    assert got == {n: want[n] for e in edges if e[0] != e[1] for n in e}
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_exact(spark, docs, nothing):
    got = [(r["doc_id"], r["keep_id"], r["group_size"], r["kept"]) for r in exact.groups(docs, capacity=2).collect()]
    assert sorted(got, key=str) == sorted([(1, 1, 2, True), (2, 1, 2, False), (3, 3, 1, True), (4, 4, 2, True), (5, 4, 2, False), (6, 6, 1, True), (7, 7, 1, True), (8, 8, 1, True), (9, 9, 2, True), (9, 9, 2, True), (None, None, 1, True), (11, 11, 2, True), (12, 11, 2, False), (13, 13, 1, True)], key=str)
    kept = exact.dedupe(docs)
    assert kept.columns == docs.columns and sorted(r["doc_id"] or -1 for r in kept.collect()) == [-1, 1, 3, 4, 6, 7, 8, 9, 11, 13]
    assert exact.groups(nothing).count() == 0


def test_mixing(spark, docs, nothing):
    rows = mixing.mix(docs).collect()
    assert sum(r["taken"] for r in rows) == pytest.approx(sum(r["size"] for r in rows), abs=6)
    assert all(0 <= r["taken"] <= 3 * r["size"] for r in rows) and len(rows) == len(TEXTS)
    assert mixing.mix(nothing).count() == 0
    assert mixing.apply_mix(docs).columns == docs.columns
    sized = spark.createDataFrame([("a", 100), ("b", 1000), ("c", 1000)], "source string, source_size long")
    goal = {r["source"]: r["target"] for r in mixing.targets(sized).collect()}
    assert goal["a"] == 300 and goal["b"] == pytest.approx(1200) and goal["c"] == pytest.approx(600)


def test_sharding(spark, docs, nothing, tmp_path):
    big = spark.range(4000).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 3 == 0, F.lit("same text")).otherwise(F.repeat(F.lit("x"), (F.col("id") % 97).cast("int") + 1)).alias("text"))
    rows = sharding.shard(big).collect()
    by = collections.defaultdict(list)
    for r in rows:
        by[r["shard"]].append(r)
    sizes = [sum(r["size"] for r in v) for v in by.values()]
    assert len(rows) == 4000 and sorted(by) == list(range(24)) and max(sizes) - min(sizes) <= 300
    assert all(sorted(r["slot"] for r in v) == list(range(len(v))) for v in by.values())
    odd = sharding.shard(docs).collect()
    assert len(odd) == len(TEXTS) and sharding.shard(nothing).count() == 0
    assert sharding.write_shards(big, str(tmp_path / "s"), shards=4).groupBy("shard").count().count() == 4


def test_pipeline_stages(spark, docs):
    import corpus_pipeline as c

    one = spark.createDataFrame(TEXTS, SCHEMA).withColumn("n_chars", F.length("text"))
    one = one.withColumns({c: F.lit(c) for c in ("score", "lang_pred", "row", "gone_", "key_", "cut", "epochs", "time_", "text_key")})
    for k, (_, stage) in enumerate(c.STAGES):
        out = stage(spark, one, "")
        if k < len(c.STAGES) - 1:
            assert out.columns == one.columns
            one = c.staged(out, "test")
    left = {r["doc_id"] for r in one.select("doc_id").collect()}
    assert not left & {2, 3, 4, 5, 6, 13}
