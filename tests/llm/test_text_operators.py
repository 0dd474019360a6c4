import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from pathmetric.llm import pii
from pathmetric.llm.chat import format_chats, maximal_conversations
from pathmetric.llm.language_id import UNKNOWN, fit_language, identify_language
from pathmetric.llm.pieces import MODEL_FILE, Segmenter, Vocabulary, decode_pieces, encode_pieces
from pathmetric.llm.queries import op3_language_id, op5_toxicity
from pathmetric.llm.textops import IS_SPACE, slices, strings, word_hashes
from pathmetric.llm.toxicity import drop_toxic, fit_ftrl, fit_toxicity, score_toxicity

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
SF = "/root/testdata/sf0.1"


def test_words_and_slices():
    col = pa.array(["Ab  c", None, "", "\tab\n", "é É", "x" * 100])
    raw, off = strings(col)
    h, doc = word_hashes(raw, off, ~IS_SPACE)
    assert doc.tolist() == [0, 0, 3, 4, 4, 5]
    assert h[0] == h[2] and len(set(h.tolist())) == 5
    parts = [(a, b) for a, b, _, _ in slices(col, 4)]
    assert parts[0][0] == 0 and parts[-1][1] == 6 and all(x[1] == y[0] for x, y in zip(parts, parts[1:]))
    assert list(slices(pa.array([], pa.string()))) == []


# Chats


def test_chats_against_brute_force(spark):
    rng = random.Random(2)
    talks = {}
    for k in range(60):
        base = [("user" if i % 2 == 0 else "assistant", f"t{rng.randint(0, 2)}") for i in range(rng.randint(1, 5))]
        talks[k] = base
    talks[100] = [(None, None), ("user", "")]
    talks[101] = [(None, None)]
    rows = [(c, i, r, t) for c, turns in talks.items() for i, (r, t) in enumerate(turns)]
    rng.shuffle(rows)
    df = spark.createDataFrame([*rows, (None, 0, "user", "lost")], "conv_id long, turn long, role string, text string").withColumn("h1", F.lit(1))
    kept = {c for c, t in talks.items() if not any((len(u) > len(t) and u[: len(t)] == t) or (u == t and d < c) for d, u in talks.items())}
    got = {r.conv_id: r.rendered for r in format_chats(df).collect()}
    assert got.keys() == kept
    for c in kept:
        assert got[c] == "".join(f"<|{r or 'unknown'}|>\n{t or ''}\n<|end|>\n" for r, t in talks[c])
    assert format_chats(df.limit(0)).count() == 0
    assert maximal_conversations(df.filter("conv_id is not null")).count() == len(talks)


# Language


def test_language_held_out(spark):
    got = op3_language_id(spark, SF).collect()
    lang = {r.doc_id: r.lang for r in spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "lang").collect()}
    held = [r for r in got if r.held_out]
    assert len(got) == len(lang) and all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1) for r in got)
    assert np.mean([r.lang_pred == lang[r.doc_id] for r in held]) > 0.99
    assert all(0 <= r.score <= 1 for r in got)


def test_language_edges(spark):
    d = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    m = fit_language(d)
    rows = [(1, None), (2, ""), (3, "123 ++"), (4, "the " * 50_000), (5, "é"), (6, "日本")]
    t = spark.createDataFrame(rows, "doc_id long, text string").withColumn("score", F.lit("x")).withColumn("flags", F.lit(1))
    got = {r.doc_id: r for r in identify_language(t, m).collect()}
    assert [got[k].lang_pred for k in (1, 2, 3)] == [UNKNOWN] * 3 and got[4].lang_pred == "en" and got[5].lang_pred in m.langs
    assert identify_language(t.limit(0), m).count() == 0
    assert fit_language(d.limit(0)) is None and {r.lang_pred for r in identify_language(t, None).collect()} == {UNKNOWN}
    same = identify_language(d.limit(20), m).orderBy("doc_id").collect()
    assert same == identify_language(d.limit(20).repartition(3), m).orderBy("doc_id").collect()


# Toxicity


def test_toxicity_held_out(spark):
    got = {r.doc_id: r for r in op5_toxicity(spark, SF).collect()}
    labels = {r.doc_id: r.toxic for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    held = [k for k in labels if k in got and got[k].held_out]
    assert all(r.held_out == (zlib.crc32(str(k).encode()) % 5 == 0) for k, r in got.items())
    tp = sum(got[k].predicted == 1 and labels[k] == 1 for k in held)
    assert tp / sum(labels[k] for k in held) > 0.7
    assert sum(got[k].predicted == 1 and labels[k] == 0 for k in held) <= 0.01 * len(held)
    assert all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.5) for r in got.values())


def test_toxicity_edges(spark):
    d = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    lab = spark.read.parquet("/root/testdata/sf0.001/labels.parquet")
    m = fit_toxicity(d, lab)
    assert 0 < len(m.buckets) < 1 << m.bits
    t = spark.createDataFrame([(1, None), (2, ""), (3, "word " * 100_000), (3, "word " * 100_000)], "doc_id long, text string").withColumn("toxic", F.lit(1))
    r = score_toxicity(t, m).collect()
    assert r[0].toxicity == r[1].toxicity == 1 / (1 + np.exp(-m.bias)) and r[2].toxicity == r[3].toxicity
    assert score_toxicity(t.limit(0), m).count() == 0
    none = fit_toxicity(d, lab.limit(0))
    assert score_toxicity(t, none).filter("toxicity <> 0.5").count() == 0
    kept = drop_toxic(d, lab)
    assert kept.columns == d.columns and kept.count() <= d.count()


def test_toxicity_features_are_bounded(spark):
    d = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    lab = spark.read.parquet("/root/testdata/sf0.001/labels.parquet")
    whole, roomy = fit_toxicity(d, lab), fit_toxicity(d, lab, most_features=10**9)
    assert np.array_equal(whole.buckets, roomy.buckets) and np.array_equal(whole.weights, roomy.weights)
    some = fit_toxicity(d, lab, most_features=5000)
    assert some.bias and not (np.array_equal(whole.buckets, some.buckets) and whole.bias == some.bias)
    none = fit_toxicity(d, lab, most_features=0)
    assert not len(none.buckets) and none.bias == 0


def test_ftrl_finds_the_signal():
    rng = np.random.default_rng(0)
    rows = []
    for _ in range(400):
        y = float(rng.random() < 0.3)
        x = np.unique(rng.integers(10, 1000, 40))
        rows.append((np.unique(np.append(x, 3)) if y else x, y))
    m = fit_ftrl(rows, 10)
    assert m.dense()[3] > 1 and np.count_nonzero(m.dense()) < 500
    assert fit_ftrl([], 10).bias == 0


# PII

_E = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
_I = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
_C = re.compile(r"[0-9]([\x20-]?[0-9])+")
_P = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def luhn(s):
    d = [int(c) for c in s if c.isdigit()]
    return 12 <= len(d) <= 19 and (sum(d[-1::-2]) + sum(sum(divmod(2 * x, 10)) for x in d[-2::-2])) % 10 == 0


def plain_spans(t):
    out = [(m.start(), 0, m.end()) for m in _E.finditer(t)]
    out += [(m.start(), 1, m.end()) for m in _I.finditer(t) if all(int(x) <= 255 for x in m.group().split("."))]
    out += [(m.start(), 2, m.end()) for m in _C.finditer(t) if luhn(m.group())]
    out += [(m.start(), 3, m.end()) for m in _P.finditer(t) if 9 <= sum(c.isdigit() for c in m.group()) <= 15]
    return sorted(out)


def test_plain_spans_against_brute_force():
    rng = random.Random(1)
    texts = ["".join(rng.choice("a@._+1 2.3-45x%") for _ in range(150)) for _ in range(3000)]
    texts += ["card 4111 1111 1111 1111, +1 (555) 010-9999 and a@b.c.d at 1.2.3.4.5.6.7.8", "a@b.co_x@c.de", "@@a@b.c", "+1+22 333 444 55 6"]
    for t in texts:
        assert pii.detect(t) == plain_spans(t), t


@pytest.mark.parametrize(
    "text, kind, part",
    [
        ("mail bob (at) example (dot) com now", "email", "bob (at) example (dot) com"),
        ("bob at example dot com", "email", "bob at example dot com"),
        ("ｂｏｂ＠ｅｘａｍｐｌｅ．ｃｏｍ", "email", "ｂｏｂ＠ｅｘａｍｐｌｅ．ｃｏｍ"),
        ("x: bоb@exаmple.com", "email", "bоb@exаmple.com"),
        ("x&#64;y.com", "email", "x&#64;y.com"),
        ("plus one five five five one two three four five six", "phone", "plus one five five five one two three four five six"),
        ("4111​ 1111 1111 1111", "card", "4111​ 1111 1111 1111"),
        ("one nine two dot one six eight dot one dot one", "ip", "one nine two dot one six eight dot one dot one"),
    ],
)
def test_disguises_map_back(text, kind, part):
    base, added = pii.find_spans(text)
    assert not base and [(pii.KINDS[k], text[a:b]) for a, k, b in added] == [(kind, part)]


def test_pii_edges(spark):
    assert pii.find_spans("she looked at home. dot the i, at noon dot.")[1] == []
    base, added = pii.find_spans("a@b.com and bob [at] x.org")
    assert len(base) == 1 and len(added) == 1
    for long in ("a" * 10**6, "1" * 10**6, "1." * 500_000, "+1" * 500_000, "a@" * 500_000):
        pii.find_spans(long)
    rows = [(1, None), (2, ""), (3, "a@b.co"), (3, "a@b.co"), (4, "é 1.2.3.4 日 +49 30 901820")]
    d = spark.createDataFrame(rows, "doc_id long, text string").withColumn("spans", F.lit(0))
    got = pii.find_pii(d).collect()
    assert got[0].spans == "" == got[1].spans and got[2].spans == "email:0:6" == got[3].spans
    assert got[4].spans == "ip:2:9,phone:12:25"
    assert pii.find_pii(d.limit(0)).count() == 0
    assert [r.text for r in pii.mask_pii(d.select("doc_id", "text")).collect()][2:] == ["<email>"] * 2 + ["é <ip> 日 <phone>"]


# Pieces


@pytest.fixture(scope="module")
def vocab():
    return Vocabulary.load()


ODD = ["", None, " ", "  a", "a  b", "   ", "a    b     c      d", " lead", "\n\nx", "日本語 text 😀", "tab\there", "x" * 50, "a" * 28, "<s> </s>", " " * 54 + "z", "3.14", "é café", "\u0000x"]


def test_pieces_equal_the_library(vocab):
    import sentencepiece

    lib = sentencepiece.SentencePieceProcessor(model_file=MODEL_FILE)
    rng = random.Random(7)
    texts = ODD + ["".join(rng.choice("abcdefgh eiouéñ .\nxß世") for _ in range(rng.randint(1, 60))) for _ in range(2000)] + ["word" * 3000]
    col = pa.array(texts)
    s = Segmenter(vocab)
    got = []
    for at, end, raw, off in slices(col, 1 << 12):
        ids, c = s.encode(col, at, end, raw, off)
        got += [ids[c[i] : c[i + 1]].tolist() for i in range(end - at)]
    want = lib.encode([t or "" for t in texts])
    assert [t for t, a, b in zip(texts, got, want) if a != b] == []


def test_pieces_round_trip(spark, vocab):
    rows = [(k, t) for k, t in enumerate([*ODD, "same", "same", "wörd " * 50_000])]
    d = spark.createDataFrame(rows, "doc_id long, text string").withColumn("piece_ids", F.lit(1))
    coded = encode_pieces(d, vocab, exact_col="ok")
    back = decode_pieces(coded, vocab).collect()
    assert all(r.decoded == (r.text or "") and r.ok for r in back)
    assert encode_pieces(d.limit(0), vocab).count() == 0
    assert decode_pieces(spark.createDataFrame([(None,), ([],)], "piece_ids array<int>"), vocab).filter("decoded <> ''").count() == 0


_SIGNS = [(f"{o}{pad}{w}{pad}{c}", sign) for o, c in ("[]", "()", "{}", "<>") for pad in ("", " ", "\t") for sign, ws in (("@", ("at", "AT", "@", "arroba")), (".", ("dot", ".", "punkt", "Point", "punto"))) for w in ws]
_DISGUISES = [(f"user{s}example.com" if sign == "@" else f"user@example{s}com", "email") for s, sign in _SIGNS]
_DISGUISES += [(f"10.0{s}0{s}1", "ip") for s, sign in _SIGNS if sign == "."]
_DISGUISES += [(f"user{e}example.com", "email") for e in ("&#64;", "&#x40;", "&#X40;", "&commat;", "\tat\t", "\nat ", "  at  ", "_at_", "-AT-")]
_DISGUISES += [(f"user@example{e}com", "email") for e in ("&#46;", "&#x2e;", "&period;", "\tdot\n", "_dot_")]
_DISGUISES += [("plus " + "five " * 9 + "five", "phone")]


@pytest.mark.parametrize("text, kind", _DISGUISES)
def test_every_disguise_is_found_in_any_text(text, kind):
    for around in ("", "someone two eight one "):
        whole = around + text if not around or kind != "phone" else "&amp; " + text
        base, added = pii.find_spans(whole)
        assert any(pii.KINDS[k] == kind and whole[a:b].strip().endswith(text[-3:]) for a, k, b in added), (whole, base, added)


def test_pre_test_rejects_nothing_that_is_rewritten():
    rng = random.Random(6)
    bits = ["a", "b1", " ", "\t", "at", "At", "dot", ".", "@", "[", "]", "(", ")", "_", "-", "&#64;", "&period;", "punkt", "one", "two", "five ", "plus ", "é", "K", "İ"]
    for _ in range(20_000):
        text = "".join(rng.choice(bits) for _ in range(rng.randint(1, 12)))
        n = pii.Normalised(text)
        n.characters(), n.spelled_digits(), n.signs()
        assert n.text == text or pii._disguised(text), text


def test_unbroken_text_equals_the_library_in_bounded_time(vocab):
    import time

    import sentencepiece

    lib = sentencepiece.SentencePieceProcessor(model_file=MODEL_FILE)
    rng = random.Random(9)
    n = 100_000
    draw = lambda chars, k=n: "".join(rng.choice(chars) for _ in range(k))
    texts = [
        draw([chr(c) for c in range(0x4E00, 0x9000)]), draw("abcdefghijklmnopqrstuvwxyz"), draw("ABCDwxyz0189+/"), "a" * n, "=" * n, "ab" * n,
        " " * 10**6, "x" + " " * n + "y", "theinternational" * 5000, "\n".join(" " * rng.randint(0, 70) + f"word{k}" for k in range(5000)),
        " ".join("q" + draw("abc", k) for k in range(1, 400)), " " * 50 + draw("abcde", 5000), "x" * 10**6,
    ]
    s, began = Segmenter(vocab), time.time()
    got = []
    for t in texts:
        for at, end, raw, off in slices(pa.array([t])):
            got.append(s.encode(None, at, end, raw, off)[0].tolist())
    took = time.time() - began
    assert [k for k, (a, t) in enumerate(zip(got, texts)) if a != lib.encode(t)] == []
    assert took < 30, took


@pytest.mark.parametrize("wide", [20, 40])
def test_windows_join_to_the_same_pieces(vocab, monkeypatch, wide):
    import sentencepiece

    from pathmetric.llm import pieces

    monkeypatch.setattr(pieces, "WINDOW", wide)
    monkeypatch.setattr(pieces, "LENGTHS", np.array([4, 8]))
    lib = sentencepiece.SentencePieceProcessor(model_file=MODEL_FILE)
    rng = random.Random(4)
    texts = ["".join(rng.choice(rng.choice(["ab", "aab", "abcdefghij", "tion", "e="])) for _ in range(rng.randint(1, 300))) for _ in range(600)]
    col, s = pa.array(texts), pieces.Segmenter(vocab)
    for at, end, raw, off in slices(col, 1 << 12):
        ids, c = s.encode(col, at, end, raw, off)
        assert [ids[c[i] : c[i + 1]].tolist() for i in range(end - at)] == lib.encode(texts[at:end])


def test_slices_give_each_text_its_own_spans(spark):
    rng = random.Random(12)
    texts = ["".join(rng.choice("a@._+1 2.3-45x%é日") for _ in range(rng.randint(0, 80))) for _ in range(4000)]
    texts += [None, "", "1.2", "3.4", "a", "@b.c", "+", "12345678901", "4111 1111", "1111 1111", "one two", " three four"]
    odd = pii.rewritten_characters()
    col, seen = pa.array(texts), {}
    for at, _, rows in pii.found_spans(col, odd):
        seen |= {at + k: (base, added) for k, base, added in rows}
    for k, t in enumerate(texts):
        assert seen.get(k, ([], []))[0] == plain_spans(t or ""), t
        assert seen.get(k, ([], [])) == (pii.find_spans(t or "")), t
    got = pii.find_pii(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)).orderBy("doc_id").collect()
    for r, t in zip(got, texts):
        assert r.base_spans == pii.written(plain_spans(t or "")) and [r.n_email, r.n_ip, r.n_card, r.n_phone] == [sum(x[1] == k for x in plain_spans(t or "")) for k in range(4)]


@pytest.mark.parametrize(
    "text",
    ["john{@}example.com", "john <@> example.com", "john ( @ ) example.com", "john@example(.)com", "john@example[punkt]com", "john\tat\texample.com"],
)
def test_signs_in_any_brackets(text):
    assert [(k, text[a:b]) for a, k, b in pii.find_spans(text)[1]] == [(0, text)]


def test_added_spans_are_the_planted_ones():
    """Identifiers disguised by rule into plain words: exactly their places are added."""
    rng = random.Random(21)
    words = "the meeting starts near a small house and nobody wrote about it".split()
    digits = "zero one two three four five six seven eight nine".split()
    wide = lambda t: "".join(chr(ord(c) + 0xFEE0) for c in t)
    for _ in range(1500):
        text, want = "", []
        for _ in range(rng.randint(1, 4)):
            text += " ".join(rng.choice(words) for _ in range(rng.randint(1, 6))) + ", "
            user, host = rng.choice(["ann", "bob.lee", "c3po"]), rng.choice(["mail", "example"])
            at = rng.choice([" at ", " (at) ", "[at]", "{@}", "&#64;", "&commat;", "_at_"])
            dot = rng.choice([" dot ", "(dot)", "[.]", "&period;"])
            kind, hidden = rng.choice(
                [
                    (0, user + at + host + dot + "com"),
                    (0, wide(f"{user}@{host}.org")),
                    (0, f"{user}@{host}.org".replace("o", "о").replace("a", "а")),
                    (1, dot.join(str(rng.randint(0, 255)) for _ in range(4))) if "dot " not in dot and "&" not in dot else (1, wide("10.1.2.3")),
                    (1, " dot ".join(" ".join(rng.choice(digits[:2]) for _ in range(rng.randint(1, 2))) for _ in range(4))),
                    (2, "4111​111111111111"),
                    (3, "plus " + " ".join(rng.choice(digits) for _ in range(rng.randint(9, 11)))),
                ]
            )
            want.append((len(text), kind, len(text) + len(hidden)))
            text += hidden + "; "
        assert pii.find_spans(text) == ([], want), (text, want)


# Learned operators against plain versions


def test_language_against_a_plain_kernel_ridge(spark):
    """Explicit n-gram sets, the kernel in full over all pairs, no folding: the same answers."""
    import pathmetric.llm.language_id as m

    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    rows = [r for r in docs.collect() if r.text]
    learned = [r for r in rows if r.lang is not None and zlib.crc32(str(r.doc_id).encode()) % 3 != 1]

    def grams(text):
        b = bytes(c + 32 if 65 <= c < 91 else c for c in text.encode())
        return {b[i : i + n] for n in (1, 2, 3) for i in range(len(b) - n + 1)}

    rank = {r.doc_id: r.k for r in docs.select("doc_id", F.pmod(F.xxhash64(F.lit(3), "doc_id"), F.lit(1 << 30)).alias("k")).collect()}
    learned.sort(key=lambda r: (r.lang, rank[r.doc_id], r.doc_id))
    langs = sorted({r.lang for r in learned})
    sets = [grams(r.text) for r in learned]
    kernel = lambda a, b: len(a & b) / np.sqrt(len(a) * len(b))
    marks = [i for c in langs for i in [k for k, r in enumerate(learned) if r.lang == c][: m.LANDMARKS_PER_LANG]]
    within = np.array([[kernel(sets[i], sets[j]) for j in marks] for i in marks])
    value, vector = np.linalg.eigh(within)
    good = value > 1e-6 * value.max()
    root = vector[:, good] / np.sqrt(value[good])
    near = np.array([[kernel(s, sets[j]) for j in marks] for s in sets]) @ root
    y = np.array([langs.index(r.lang) for r in learned])
    target = np.where(y[:, None] == np.arange(len(langs)), 1.0, -1.0)
    weight = np.array([1 / np.sum(y == c) for c in y])
    solved = np.linalg.solve(near.T @ (weight[:, None] * near) + 1e-3 * len(langs) * np.eye(near.shape[1]), near.T @ (weight[:, None] * target))
    got = {r.doc_id: r for r in identify_language(docs.select("doc_id", "text"), fit_language(docs)).collect()}
    off = 0
    for r in rows:
        if not any(c.isalpha() for c in r.text):
            assert got[r.doc_id].lang_pred == UNKNOWN
            continue
        margin = (np.array([kernel(grams(r.text), sets[j]) for j in marks]) @ root) @ solved
        assert got[r.doc_id].lang_pred == langs[margin.argmax()]
        off = max(off, abs(got[r.doc_id].score - np.clip((margin.max() + 1) / 2, 0, 1)))
    assert off < 0.02  # hashed n-grams may share a flag


def test_many_languages_share_the_bounds(spark, monkeypatch):
    import pathmetric.llm.language_id as m

    monkeypatch.setattr(m, "ROWS", 60)
    monkeypatch.setattr(m, "LANDMARKS", 40)
    rng = random.Random(3)
    alphabets = [[chr(0x3400 + 40 * c + k) for k in range(12)] for c in range(30)]
    rows = [(k, "".join(rng.choice(alphabets[k % 30]) for _ in range(30)), f"l{k % 30:02d}") for k in range(900)]
    d = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    model = fit_language(d)
    assert len(model.langs) == 30
    got = identify_language(d.drop("lang"), model).collect()
    assert np.mean([r.lang_pred == f"l{r.doc_id % 30:02d}" for r in got]) > 0.95


def test_toxicity_against_a_plain_ftrl(spark):
    """Dictionaries over the features themselves, one coordinate at a time: the same scores."""
    import pathmetric.llm.toxicity as m

    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    texts = {r.doc_id: r.text or "" for r in docs.collect()}
    toxic = {r.doc_id: r.toxic for r in labels.collect() if r.toxic in (0, 1)}

    def features(text):
        b = bytes(c + 32 if 65 <= c < 91 else c for c in text.encode())
        w = re.findall(rb"[0-9a-z\x80-\xff]+", b)
        return {(w[i],) for i in range(len(w))} | {(g, w[i], w[i + g]) for g in (1, 2) for i in range(len(w) - g)}

    learned = [k for k in sorted(texts) if k in toxic and zlib.crc32(str(k).encode()) % 5]
    seen = {}
    sets = [features(texts[k]) for k in learned]
    for s in sets:
        for f in s:
            seen[f] = seen.get(f, 0) + 1
    least = min(8, 2 + len(sets) // 1000)
    l1, alpha, beta, l2 = max(1.0, 0.2 * len(sets) ** 0.5), 1.0, 1.0, 0.5
    z, n = {}, {}

    def weight(f):
        over = abs(z.get(f, 0.0)) - (0 if f == "bias" else l1)
        return 0.0 if over <= 0 else -np.sign(z[f]) * over / ((beta + np.sqrt(n[f])) / alpha + l2)

    rng = np.random.default_rng(7)
    for _ in range(12):
        for k in rng.permutation(len(sets)):
            own = [f for f in sets[k] if seen[f] >= least] + ["bias"]
            w = {f: weight(f) for f in own}
            g = 1 / (1 + np.exp(-np.clip(sum(w.values()), -35, 35))) - toxic[learned[k]]
            for f in own:
                old = n.get(f, 0.0)
                z[f] = z.get(f, 0.0) + g - (np.sqrt(old + g * g) - np.sqrt(old)) / alpha * w[f]
                n[f] = old + g * g
    final = {f: weight(f) for f in z}
    got = {r.doc_id: r.score for r in score_toxicity(docs, fit_toxicity(docs, labels, bits=24), score_col="score").collect()}  # few features share a bucket
    want = {k: 1 / (1 + np.exp(-np.clip(final["bias"] + sum(final.get(f, 0.0) for f in features(t)), -35, 35))) for k, t in texts.items()}
    off = np.array([abs(got[k] - want[k]) for k in texts])
    assert (off < 0.02).mean() > 0.99 and all((got[k] >= 0.5) == (want[k] >= 0.5) for k in texts if abs(want[k] - 0.5) > 0.1)
    assert len(got) == len(texts) and m.TRAIN_ROWS >= len(learned)
