"""Extreme texts, deep pages, pruning, and plain twins of what the other tests only sample."""

import random
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from cubeloom.llm import bpe, chat, htmlx, langid, linededup, media, neardup, pii, topk
from cubeloom.llm.queries import TOKENIZERS, VOCABULARY

DOCS = "doc_id long, text string"


def alone(page):
    counts, blocks = htmlx.parse(page)
    tokens = [(p, 1, 0, int(c == 1), n, links, False) for p, c, n, links, _ in htmlx.page_tokens(counts, blocks)]
    return htmlx.article(blocks, htmlx.deduce(1, tokens)["content"], set(), counts)


@pytest.mark.parametrize("depth", [1, 63, 64, 65, 205, 3000])
def test_depth_changes_nothing(depth):
    deep, end = "<div>" * depth, "</div>" * depth
    body = "<article><h2>Head</h2><section><p>Text</p></section><div class=related>Kin</div><p class=search>Sought</p><div class=comments>Nice!</div></article>"
    want = "Head\n\nText\n\nKin\n\nSought"
    assert alone(f"<body>{deep}<nav>MENU</nav>{body}{end}<footer>F</footer></body>") == want
    assert alone(f"<body><nav>{deep}MENU{end}</nav>{body}</body>") == want
    assert alone(f"<body><nav>M</nav><article>{deep}{body[9:]}") == want


def host_pages():
    own = "<p>Own words {n} of this page.</p>" + "<p>Some more {n}.</p>"
    bodies = {
        "teaser.example": '<article><h1>Title {n}</h1>' + own + '<div class="z">Read our other pieces</div></article>',
        "blurb.example": '<div class="content">The same long words about us on every single page</div><div class="x7">' + own + '<div class="z">Subscribe now</div></div>',
    }
    return {h: [f"<html><body>{b.format(n=n)}</body></html>" for n in range(5)] for h, b in bodies.items()}


def plain_extract(pages, vector_of=lambda path, counts: tuple(counts)):
    """All pages of a host at once, with whole occurrence vectors."""
    parsed = [htmlx.parse(p) for p in pages]
    tokens = [htmlx.page_tokens(*p) for p in parsed]
    rows = defaultdict(lambda: [0, 0, 0, 0, set()])
    vectors = defaultdict(lambda: [0] * len(pages))
    for k, page in enumerate(tokens):
        for path, n, chars, linked, text in page:
            vectors[path][k] = n
            row = rows[path]
            row[0] += 1
            row[1] += n == 1
            row[2] += chars
            row[3] += linked
            row[4].add(text)
    stats = [(p, r[0], vector_of(p, vectors[p]), r[1], r[2], r[3], len(r[4]) == 1) for p, r in rows.items()]
    made = htmlx.deduce(len(pages), stats)
    return [htmlx.article(blocks, made["content"], set(made["constant"]), counts) for counts, blocks in parsed]


@pytest.mark.parametrize("sent", [True, False])
def test_pages_against_whole_vectors(spark, monkeypatch, sent):
    if not sent:
        monkeypatch.setattr(htmlx, "BROADCAST_BYTES", 0)
    hosts = host_pages()
    rows = [(f"{h}/{k}", f"http://{h}/{k}", p) for h, pages in hosts.items() for k, p in enumerate(pages)]
    got = {r["page_id"]: r["text"] for r in htmlx.extract_pages(spark.createDataFrame(rows, "page_id string, url string, html string")).collect()}
    assert got == {f"{h}/{k}": t for h, pages in hosts.items() for k, t in enumerate(plain_extract(pages))}


def test_vectors_decide():
    """Where no two tokens share a vector there is no class, no template, and its text stays."""
    for pages in host_pages().values():
        kept = plain_extract(pages)
        assert kept != plain_extract(pages, lambda path, counts: path)
        assert not any("Read our" in t or "Subscribe" in t or "same long words" in t for t in kept)


def test_many_spans_lines_and_turns(spark):
    n = 20_000
    text = " ".join(f"mail u{i}@example.com é" for i in range(n))
    one = spark.createDataFrame([(1, text)], DOCS)
    r = pii.find_personal_data(one).first()
    assert r["n_email"] == r["n_spans"] == n and r["spans"].startswith("email:5:19,")
    assert pii.redact(one).first()["text"] == " ".join(["mail [email] é"] * n)
    lines = "\n".join(f"line {i}" for i in range(n))
    got = {r["doc_id"]: r for r in linededup.remove_repeats(spark, spark.createDataFrame([(1, lines), (2, "head\n" + lines)], DOCS)).collect()}
    assert got[1]["n_removed"] == 0 and got[2]["n_removed"] > n // 2
    turns = spark.range(n).select(F.lit(1).alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") % 2 == 0, "user").when(F.col("id") == 777, "tool").otherwise("assistant").alias("role"), F.lit("x<|").alias("text"))
    r = chat.digest_conversations(turns).first()
    assert (r["n_turns"], r["valid"], r["bad_turn"], r["loss_chars"]) == (n, False, 778, 3 * (n // 2 - 1))


def test_secrets_need_a_word(spark):
    texts = ['token = "04dbebab91ab85687d33eeaaf9ac699e1188f962"', "04dbebab91ab85687d33eeaaf9ac699e1188f962", "key abcdefghijklmnopqrstuvwxyz"]
    got = [r["spans"] for r in pii.find_personal_data(spark.createDataFrame(list(enumerate(texts)), DOCS)).orderBy("doc_id").collect()]
    assert got == ["secret:9:49", "", ""]


def test_only_letters_are_letters():
    space = langid.GramSpace()
    for text in ("½", "²", "①", "Ⅷ", "12", "_", " ", ""):
        assert not len(space.grams(text)[0]), text
    draw = random.Random(0)
    for _ in range(200):
        text = "".join(chr(draw.choice([draw.randrange(32, 0x250), draw.randrange(0x2000, 0x2500), draw.randrange(0x10000, 0x10400)])) for _ in range(20))
        plain = "".join(c if c.isalpha() else " " for c in text).split()
        assert langid.letters_only(text).split() == plain


def test_one_id_with_several_texts(spark):
    a, b = " ".join(f"a{i}" for i in range(50)), " ".join(f"b{i}" for i in range(50))
    rows = [(3, a), (4, b + " x"), (5, a + " y"), (5, b), (7, "z"), (None, a), (8, None), (7, "z")]
    got = sorted(((r["doc_id"], r["n_shingles"], r["component_id"], r["kept"]) for r in neardup.near_duplicates(spark, spark.createDataFrame(rows, DOCS)).collect()), key=repr)
    assert got == sorted([(3, 46, 3, True), (4, 47, 3, False), (5, 47, 3, False), (5, 46, 3, False), (7, 1, 7, True), (7, 1, 7, True), (None, 46, None, True), (8, 0, 8, True)], key=repr)


def test_filters_occur_and_are_undone(spark):
    draw = np.random.Generator(np.random.PCG64(1))
    smooth = np.clip(np.cumsum(draw.integers(-3, 4, (40, 64)), axis=1) + 100, 0, 255).astype(np.uint8)
    stripes = np.repeat(draw.integers(0, 256, (1, 64)), 10, axis=0).astype(np.uint8)
    images = [smooth, stripes, draw.integers(0, 256, (30, 64)).astype(np.uint8), np.zeros((2, 64), np.uint8), np.add.outer(np.arange(30) * 3, np.arange(64) * 2).astype(np.uint8)]
    first = np.cumsum([0, *map(len, images)])[:-1]
    rows = media.filter_rows(np.vstack(images), first=first)
    assert len(Counter(rows[:, 0].tolist())) >= 4
    assert (media.unfilter(rows, first) == np.vstack(images)).all()
    for kind in range(5):
        one = media.filter_rows(smooth, kind)
        assert set(one[:, 0]) == {kind} and (media.unfilter(one) == smooth).all()


def test_top_k_by_bands(spark, monkeypatch):
    """Several bands, parts and blocks; far fewer products than pairs where lengths differ."""
    for name, value in (("BAND_ROWS", 40), ("SEEDS", 16), ("STEP", 16)):
        monkeypatch.setattr(topk, name, value)
    draw = np.random.Generator(np.random.PCG64(5))
    v = np.int64(draw.normal(0, 1, (600, 24)) * np.geomspace(200, 1, 24) * draw.lognormal(0, 1.5, (600, 1)))
    v[7] = v[8] = v[9]
    df = spark.createDataFrame([(i, x.tolist()) for i, x in enumerate(v)], "vec_id long, v array<long>")
    got = sorted(map(tuple, topk.exact_top_k(spark, df, df.where("vec_id % 10 = 0"), query_block=13).collect()))
    want = []
    for q in range(0, 600, 10):
        order = sorted((-int(s), i) for i, s in enumerate(v @ v[q]) if i != q)[:5]
        want += [(q, k + 1, i, -s) for k, (s, i) in enumerate(order)]
    assert got == sorted(want)
    scorer = topk.Scorer(np.arange(0, 600, 10), v[::10], np.linalg.svd(v.T.astype(float) @ v)[0], 5)
    scorer.add(np.arange(600), v)
    assert scorer.tested < 0.3 * 60 * 600


def test_stretches_encode_as_single_texts():
    merges = bpe.MergeTable(f"{TOKENIZERS}/{VOCABULARY}")
    import pyarrow as pa

    draw = random.Random(9)
    texts = ["", "a\x01b  c", "x<|endoftext|> y", "'s 've'll''", "  \n\n a\t b   ", "Ⅷ½ 12a_"] + ["".join(draw.choice("ab é\n\t'1½漢🙂<|.-\x01") for _ in range(draw.randrange(40))) for _ in range(400)]
    encoder = bpe.Encoder(merges)
    ids = encoder.encode_many(pa.array(texts))
    assert ids.to_pylist() == [encoder.encode(t) for t in texts]
    assert encoder.decode_many(ids) == texts
    assert encoder.joined(ids).to_pylist() == [",".join(map(str, encoder.encode(t))) for t in texts]
