"""BPE, language identification, line dedup, personal data, chat: against the library, SQL's brute force, or plain Python."""

import hashlib
import random
import re
import zlib

import pytest
from pyspark.sql import functions as F

from cubeloom.llm import bpe, chat, langid, linededup, pii
from cubeloom.llm.queries import TOKENIZERS, VOCABULARY

VOCAB = f"{TOKENIZERS}/{VOCABULARY}"
sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def documents(spark, texts, **more):
    rows = [(i, t, None, None, None) for i, t in enumerate(texts)]
    df = spark.createDataFrame(rows, DOCS)
    # Names that operators use inside must not clash.
    return df.withColumns({c: F.lit(7) for c in ("key", "lines", "spans", "id", "n", "score", "word", "tid", "lang_pred", "sig", "start", "host")})


ODD = [None, "", " ", "a", "A\n\nB\n", "\n", "<|endoftext|>", "x<|endoftext|><|endoftext|> y", "it's we'll  \t\n end ", "naïve Ünï ñandú 漢字 🙂🙂   z", "1234567 12", "ab" * 4000, " " * 3000, "word " * 5000, "a\x00b", "same", "same"]

# ------------------------------------------------------------------------- BPE


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(VOCAB)
    t.no_truncation()
    t.no_padding()
    return t


def test_bpe_equals_library(spark, sf, library):
    texts = ODD + [r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").select("text").collect()]
    got = {r["doc_id"]: r for r in bpe.encode_corpus(spark, documents(spark, texts), VOCAB, keep_ids=True).collect()}
    assert len(got) == len(texts)
    for i, t in enumerate(texts):
        ids = library.encode(t or "", add_special_tokens=False).ids
        assert got[i]["ids"] == ids and got[i]["n_tokens"] == len(ids), repr(t)
        assert got[i]["ids_sha256"] == sha(",".join(map(str, ids)))
        assert got[i]["decoded"] == library.decode(ids, skip_special_tokens=False)
        assert got[i]["decoded_sha256"] == sha(got[i]["decoded"])


def test_lexicon_changes_nothing_and_is_minimal(tmp_path):
    merges = bpe.MergeTable(VOCAB)
    words = [b"walking", b"talking", b" walking", b" talking", b"walked", b"talked", "naïve".encode(), b"a"]
    path = str(tmp_path / "lexicon.bin")
    bpe.compile_lexicon([(w, merges.merge(w)) for w in words], path)
    lexicon = bpe.Lexicon(path)
    assert lexicon.words == len(words)
    for w in words:
        assert lexicon.get(w) == merges.merge(w)
    for w in (b"walk", b"", b"b", b"walkings", b" "):
        assert lexicon.get(w) is None
    # Equal futures are one state: the distinct right languages of all prefixes.
    prefixes = {w[:k] for w in words for k in range(len(w) + 1)}
    assert lexicon.states == len({frozenset(w[len(p) :] for w in words if w.startswith(p)) for p in prefixes})
    for text in ("walking talked ", " talking naïve a"):
        assert bpe.Encoder(merges, lexicon).encode(text) == bpe.Encoder(merges).encode(text)


def test_long_words_merge_alike():
    merges = bpe.MergeTable(VOCAB)
    draw = random.Random(3)
    for n in (23, 63, 64, 200):
        word = "".join(draw.choice("theringonand") for _ in range(n)).encode()
        short = [merges.first[b] for b in word]
        while len(short) > 1:  # the plain rule: the best pair of all, leftmost first
            ranked = [(merges.pairs[p], i) for i in range(len(short) - 1) if (p := short[i] << 32 | short[i + 1]) in merges.pairs]
            if not ranked:
                break
            packed, i = min(ranked)
            short[i : i + 2] = [packed & 0xFFFFFFFF]
        assert merges.merge(word) == short


def test_bpe_empty_table(spark):
    assert bpe.encode_corpus(spark, documents(spark, []), VOCAB).collect() == []


# ----------------------------------------------------------------- language id


def test_language_accuracy_held_out(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = {r["doc_id"]: r for r in langid.identify(docs).collect()}
    truth = {r["doc_id"]: r["lang"] for r in docs.select("doc_id", "lang").collect()}
    assert all(r["held_out"] == (zlib.crc32(str(i).encode()) % 4 == 2) for i, r in got.items())
    held = [i for i, r in got.items() if r["held_out"]]
    assert sum(got[i]["lang_pred"] == truth[i] for i in held) >= 0.98 * len(held)
    assert all(0 <= r["score"] <= 1 for r in got.values())


def test_language_odd_rows(spark):
    docs = documents(spark, ODD)
    got = {r["doc_id"]: r for r in langid.identify(docs).collect()}
    assert len(got) == len(ODD) and all(r["lang_pred"] == "und" and r["score"] == 0 for r in got.values())  # nothing to learn from
    texts = ["der und die das ist nicht", "the and of that with", None, "", "12 34 !", "the cat", "the cat"]
    taught = spark.createDataFrame([(4 * i + 1, t, l, "s", 1) for i, (t, l) in enumerate(zip(texts, ["de", "en", "en", None, "en", "en", "en"], strict=True))] + [(None, "the", "en", "s", 1)], DOCS)
    rows = langid.identify(taught).collect()
    assert len(rows) == 8
    by = {r["doc_id"]: r["lang_pred"] for r in rows}
    assert by[9] == by[13] == by[17] == "und" and by[1] in ("de", "en")
    assert langid.identify(documents(spark, [])).collect() == []


def test_binding_depends_on_order():
    space = langid.GramSpace()
    a, b = space.bundle("abc"), space.bundle("cba")
    assert abs(langid.unit(a) @ langid.unit(b)) < 0.4 and langid.unit(a) @ langid.unit(space.bundle("ABC")) == pytest.approx(1)


# ------------------------------------------------------------------ line dedup


def plain_line_dedup(texts):
    def chunks(lines):
        h = [int(hashlib.md5(x.encode()).hexdigest()[:7], 16) for x in lines]
        start = 0
        for i in range(len(lines)):
            if i == len(lines) - 1 or ((h[i - 1] if i else 0) * 31 + h[i]) % linededup.EVERY == 0:
                yield start, i + 1
                start = i + 1

    seen, out = set(), []
    for t in texts:
        if t is None:
            out.append((None, 0, 0))
            continue
        lines = t.split("\n")
        left = []
        for a, b in chunks(lines):
            body = tuple(lines[a:b])
            if b - a >= linededup.LEAST_LINES and body in seen:
                continue
            if b - a >= linededup.LEAST_LINES:
                seen.add(body)
            left += lines[a:b]
        out.append(("\n".join(left), len(lines), len(lines) - len(left)))
    return out


def test_line_dedup_against_plain(spark):
    draw = random.Random(5)
    pool = [f"line {i} of the pool" for i in range(40)]
    passage = [f"passage line {i}" for i in range(12)]
    texts = list(ODD)
    for i in range(120):
        own = [f"own {i} {k}" for k in range(draw.randrange(5))]
        texts.append("\n".join(own + (passage if i % 3 == 0 else []) + draw.sample(pool, draw.randrange(4)) + (passage[:7] if i % 11 == 0 else [])))
    got = {r["doc_id"]: (r["text"], r["n_lines"], r["n_removed"]) for r in linededup.remove_repeats(spark, documents(spark, texts)).collect()}
    want = plain_line_dedup(texts)
    assert [got[i] for i in range(len(texts))] == want
    assert sum(w[2] for w in want) > 100


def test_line_dedup_odd_tables(spark):
    assert linededup.remove_repeats(spark, documents(spark, [])).collect() == []
    text = "\n".join(f"l{i}" for i in range(30))
    rows = spark.createDataFrame([(1, text), (1, text), (None, text), (2, text)], "doc_id long, text string")
    got = sorted(((r["doc_id"], r["n_removed"]) for r in linededup.remove_repeats(spark, rows).collect()), key=repr)
    assert [g for g in got if g[0] != 2] == [(1, 0), (1, 0), (None, 0)] and dict(g for g in got if g[0] == 2)[2] > 20


# --------------------------------------------------------------- personal data

# The contract's plain patterns.
PLAIN = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def plain_spans(text):
    def luhn(d):
        return sum(sum(divmod(2 * int(c), 10)) if i % 2 else int(c) for i, c in enumerate(reversed(d))) % 10 == 0

    out = []
    for n, (kind, pattern) in enumerate(PLAIN.items()):
        for m in re.finditer(pattern, text):
            digits = re.sub("[^0-9]", "", m[0])
            if kind == "ip" and any(int(p) > 255 for p in m[0].split(".")) or kind == "card" and not (14 <= len(digits) <= 19 and luhn(digits)) or kind == "phone" and not 10 <= len(digits) <= 15:
                continue
            out.append((m.start(), n, m.end(), kind))
    return sorted(out)


PERSONAL = [
    "write to a.b+c@mail.example.com, or x@y", "a@b.c_d@e.f.g@h.i", "é 🙂 jo@x.de 10.0.0.255 and 256.1.1.1 and 001.002.003.0004 1.2.3.4.5.6.7.8",
    "card 4111 1111 1111 1111 and 4111-1111-1111-1112 or 5500005555555559", "4111111111111111 4111111111111111", "call +49 (30) 123-456-78 9 now, +1 2, +12345678901234567", "++1 234 567 8901+1 234 567 8901",
    "IBAN DE89 3704 0044 0532 0130 00 bank", "DE89370400440532013001", "my social security number is 078-05-1120", "part 078-05-1120 in stock", "1" * 5000, "1-" * 4000 + "1", "a." * 3000 + "@", "@" * 3000, "+" * 2000, "+1" + " " * 5000 + "2", "1.2.3." * 500,
]


def test_personal_data_against_plain(spark, sf):
    draw = random.Random(1)
    noise = ["".join(draw.choice("ab1239.@-+ ()_%") for _ in range(draw.randrange(1, 60))) for _ in range(600)]
    digits = ["".join(draw.choice("0123456789- .") for _ in range(draw.randrange(10, 40))) for _ in range(400)]
    texts = ODD + PERSONAL + noise + digits + [r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").select("text").collect()]
    got = {r["doc_id"]: r for r in pii.find_personal_data(documents(spark, texts)).collect()}
    assert len(got) == len(texts)
    for i, t in enumerate(texts):
        want = plain_spans(t or "")
        r = got[i]
        assert [r[f"n_{k}"] for k in PLAIN] == [sum(w[3] == k for w in want) for k in PLAIN], repr(t[:200])
        joined = [f"{k}:{s}:{e}" for s, _, e, k in want]
        assert r["base_sha256"] == sha(",".join(joined)), repr(t[:200])
        assert set(joined) <= set(filter(None, r["spans"].split(",")))


def test_checksums_and_context_add_spans(spark):
    got = [r["spans"] for r in pii.find_personal_data(documents(spark, PERSONAL)).orderBy("doc_id").collect()]
    assert "iban:5:32" in got[7] and "iban" not in got[8] and "national" in got[9] and "national" not in got[10]
    assert pii.find_personal_data(documents(spark, [])).collect() == []


def test_iban_ends_where_its_country_says(spark):
    de, gb, unlisted = "DE89 3704 0044 0532 0130 00", "GB82WEST12345698765432", "ZZ33 1234 5678 9012 345"
    # Each after the IBAN: a capitalised word, a BIC, a word of capitals, a date, one more IBAN, much more than 34 characters.
    texts = [f"{i}{t}" for i in (de, gb) for t in ("", " Bitte heute", " BIC COBADEFF", " I will", " 2024-01-01", f" {gb}", " ABCDEFGHIJKLMNOP QRSTU 1234567890")]
    texts += [f"GB12 {de} Bitte", f"{unlisted} Danke", "é🙂 " + de + " X", de.replace("00", "01"), de + "1", "x" + de, "DE89 3704 0044 0532", "AA11 " * 500]
    got = [r["spans"] for r in pii.find_personal_data(documents(spark, texts)).orderBy("doc_id").collect()]
    ibans = [[tuple(map(int, s.split(":")[1:])) for s in g.split(",") if s.startswith("iban")] for g in got]
    for text, spans in zip(texts, ibans, strict=True):
        want = [m.span() for i in (de, gb, unlisted) for m in re.finditer(rf"(?<![A-Za-z0-9]){i}(?![A-Za-z0-9])", text)]
        assert spans == sorted(want), text
    assert sum(map(len, ibans)) == 19
    docs = spark.createDataFrame([(0, f"to {de} Bitte heute", "de", "s", 3)], DOCS)
    assert pii.redact(docs).first()["text"] == "to [iban] Bitte heute"


def test_redaction(spark):
    docs = spark.createDataFrame([(0, "mail a@b.cc or +49 30 1234567, ok", "en", "s", 3), (1, None, None, None, None), (2, "clean", "en", None, 5)], DOCS)
    got = {r["doc_id"]: r["text"] for r in pii.redact(docs).collect()}
    assert got == {0: "mail [email] or [phone], ok", 1: None, 2: "clean"} and pii.redact(docs).columns == docs.columns


# ------------------------------------------------------------------------ chat


def turns(spark, rows):
    return spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumns({"valid": F.lit(1), "segments": F.lit("x"), "parts": F.lit(2)})


CHAT = [
    (1, 0, "system", "be <|im_end|> brief"), (1, 1, "user", "hi <|"), (1, 2, "assistant", "<\\|im_start|>assistant\nno <\\\\|x"), (1, 4, "assistant", None), (1, 3, "user", ""),
    (2, 0, "assistant", "first"), (3, 0, "user", None), (4, 0, "odd\n<role>%0A", "x"), (4, 1, None, "y<"), (5, 0, "user", "a"), (5, 0, "user", "a"), (5, 1, "assistant", "|im_end|>"), (None, 0, "user", "z"), (6, None, "user", "q"), (6, 0, "assistant", "🙂" * 3000),
]


def test_chat_reads_back(spark):
    got = {r["conv_id"]: r for r in chat.digest_conversations(turns(spark, CHAT)).collect()}
    by = {}
    for c, t, r, x in CHAT:
        by.setdefault(c, []).append((t is not None, t or 0, r or "", x or ""))
    assert set(got) == set(by)
    for c, rows in by.items():
        rows.sort()
        learnt = "".join(x for _, _, r, x in rows if r == "assistant")
        assert got[c]["n_turns"] == len(rows) and got[c]["turns_sha256"] == sha("".join(f"{r}\n{x}\n" for _, _, r, x in rows)), c
        assert got[c]["loss_chars"] == len(learnt) and got[c]["loss_sha256"] == sha(learnt)


def test_chat_format_and_machine(spark):
    made = {r["conv_id"]: r for r in chat.format_conversations(turns(spark, CHAT)).collect()}
    assert [made[c]["valid"] for c in (1, 2, 3, 4, 5, 6)] == [True, False, False, False, False, True]
    for r in made.values():
        assert "".join(r["text"][s["start"] : s["end"]] for s in r["segments"]) == r["text"]
        assert r["text"].count("<|") == 2 * (len(r["segments"]) // 3)
    got = {r["conv_id"]: r["formatted_chars"] for r in chat.digest_conversations(turns(spark, CHAT)).collect()}
    assert all(got[c] == len(r["text"]) for c, r in made.items())
    assert chat.digest_conversations(turns(spark, [])).collect() == []


def test_profiles_come_from_every_text(spark, monkeypatch):
    """One text among thousands counts, however many its language has; gathering weights in parts changes nothing."""
    import numpy as np

    ids = spark.range(0, 4000, 1, 2)
    docs = ids.select(F.col("id").alias("doc_id"), F.when(F.col("id") == 7, "zyxwv zyxwv qqjqq").otherwise("the small dog ran home").alias("text"), F.lit("en").alias("lang"))
    learnt, _ = langid.learn_profiles(docs, dimensions=1024)
    for only in range(7, 4000, 1331):
        other, _ = langid.learn_profiles(docs.where(F.col("doc_id") != only), dimensions=1024)
        space = langid.GramSpace(1024)
        text = "zyxwv zyxwv qqjqq" if only == 7 else "the small dog ran home"
        assert np.allclose(learnt["en"] - other["en"], space.bundle(text) / np.sqrt(np.square(space.grams(text)[1]).sum() * 1024), atol=1e-4), only
    monkeypatch.setattr(langid, "SUMMED_GRAMS", 3)
    assert np.allclose(langid.learn_profiles(docs, dimensions=1024)[0]["en"], learnt["en"], atol=1e-4)
