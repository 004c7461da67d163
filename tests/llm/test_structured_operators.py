"""Packing, pages, near-duplicates, media, top-k and the pipeline against brute force."""

import random
import zlib
from bisect import insort

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from cubeloom.llm import htmlx, media, neardup, packing, topk

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def documents(spark, texts):
    df = spark.createDataFrame([(i, t, None, None, None) for i, t in enumerate(texts)], DOCS)
    return df.withColumns({c: F.lit(7) for c in ("key", "sig", "id", "n", "set_key", "shard", "length", "media")})


# --------------------------------------------------------------------- packing


def plain_best_fit(rows, capacity):
    """Every bin is looked at; among compatible ones the tightest, then the oldest, wins."""
    pieces = sorted(
        (-min(capacity, n - k * capacity), i is None, i or 0, k, at, i, s, c) for at, (i, n, s, c) in enumerate(rows) for k in range(max(1, -(-n // capacity)))
    )
    bins, out = [], []
    for size, _, _, k, _, i, s, c in pieces:
        fits = [(capacity - sum(x[0] for x in b) + size, at) for at, b in enumerate(bins) if capacity - sum(x[0] for x in b) >= -size and all((s is None or x[1] != s) and (c is None or x[2] != c) for x in b)]
        at = min(fits)[1] if fits else len(bins)
        if not fits:
            bins.append([])
        out.append((i, k, at, sum(x[0] for x in bins[at]), -size))
        bins[at].append((-size, s, c))
    return out


def test_best_fit_against_plain():
    draw = random.Random(2)
    for _ in range(30):
        rows = [(i, draw.choice([0, 1, 5, 30, 70, 100, 101, 250]), draw.choice([None, "hot", "hot", "a", "b", "c", "d"]), draw.choice([None, None, "k", "l"])) for i in range(draw.randrange(1, 80))]
        assert packing.pack_shard(rows, 100) == plain_best_fit(rows, 100)


def test_packing_invariants(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    docs = docs.union(spark.createDataFrame([(None, None, None, None, None), (10**6, "", None, "src1", 0), (10**6 + 1, "é" * 40_000, "en", "src2", 1)], docs.schema))
    lengths = {r["doc_id"]: len((r["text"] or "").encode()) for r in docs.collect()}
    got = packing.pack_documents(docs, 4096).collect()
    total, bins = {}, {}
    for r in got:
        total[r["doc_id"]] = total.get(r["doc_id"], 0) + r["length"]
        bins.setdefault(r["bin_id"], []).append(r)
    assert total == lengths
    source = {r["doc_id"]: r["source"] for r in docs.collect()}
    for rows in bins.values():
        rows.sort(key=lambda r: (r["start"], r["length"]))
        at = 0
        for r in rows:
            assert r["start"] == at
            at += r["length"]
        assert at <= 4096
        named = [source[r["doc_id"]] for r in rows if source[r["doc_id"]] is not None]
        assert len(named) == len(set(named))
    assert packing.pack_documents(documents(spark, [])).collect() == []


# ----------------------------------------------------------------------- pages

PAGE = """<!DOCTYPE html><html lang=en><head><title>T {n}</title><style>p>a{{}}</style><script>if (a<b) x="</p>";</script></head><body class="no-sidebar">
<header class=site-header><a href="/">Home</a></header><nav><ul><li><a href=/a>A{n}</a><li><a href=/b>B</a></ul></nav><div class="cookie-notice">We use cookies</div>
<aside id="sidebar"><p>Side {n}</p></aside><article class="post"><header><h1>Title &amp; {n}</h1></header><p>First&nbsp;<b>bold
 {n}</b> text<br>more<p>Second &lt;tag&gt; {n}<div class="ad">Buy {n}</div><form><input value="x"><button>Send</button></form><ul><li>one<li>two {n}</ul>
<!-- hidden --><section class="comments"><p>Nice {n}!</p></section></article><div class=related>More</div><footer>&copy; us</footer></body></html>"""
WANT = "Title & {n}\n\nFirst bold {n} text more\n\nSecond <tag> {n}\n\none\n\ntwo {n}"


def test_pages(spark):
    rows = [(i, f"http://host.example/{i}", PAGE.format(n=i)) for i in range(6)] + [(9, "https://lone.example/", PAGE.format(n=9))]
    plain = "<html><body><div class=wrap><div class=menu><a href=/>m</a></div><div class=text><p>Long own text {n} of this page, number {n}.</p><p>More {n}</p></div><div class=box>Same words on each page</div></div></body></html>"
    rows += [(20 + i, f"http://plain.example/{i}", plain.format(n=i)) for i in range(4)]
    odd = [(30, None, None), (31, "http://host.example/x", ""), (32, "no url", "just text & more"), (33, "http://host.example/y", "<article><p>cut off <b"), (34, "http://q.example", "<p>" + "<b>" * 5000 + "deep"), (34, "http://q.example", "<p>" + "<b>" * 5000 + "deep"), (35, "u", "a < b <"), (36, "u", "<" * 3000)]
    df = spark.createDataFrame(rows + odd, "page_id long, url string, html string").withColumns({c: F.lit(1) for c in ("host", "content", "text", "path", "tokens")})
    out = htmlx.extract_pages(df).collect()
    assert len(out) == len(rows) + len(odd)
    got = {r["page_id"]: r["text"] for r in out}
    for i in (*range(6), 9):
        assert got[i] == WANT.format(n=i)
    for i in range(4):
        assert got[20 + i] == f"Long own text {i} of this page, number {i}.\n\nMore {i}"
    assert got[30] == got[31] == "" and got[32] == "just text & more" and got[33] == "cut off" and got[34] == "deep"
    assert all(r["n_chars"] == len(r["text"]) for r in out)
    assert htmlx.extract_pages(df.limit(0)).collect() == []


def test_classes_nest():
    counts, blocks = htmlx.parse(PAGE.format(n=1))
    tokens = [(p, 5, 100 + c, 5, n, links, False) for p, c, n, links, _ in htmlx.page_tokens(counts, blocks)]
    made = htmlx.deduce(5, tokens)
    assert made["content"] == [next(p for p in counts if p.endswith("article.post"))]
    sizes = {k: len(m) for k, (_, m) in enumerate(made["classes"])}
    assert max(sizes.values()) > 5 and all(parent != k for k, (parent, _) in enumerate(made["classes"]))


def test_classes_decide(spark):
    """What never changes is the template's, also where its name says article; what varies stays, also without a name."""
    own = "<p>Own words {n} of this page.</p>" + "<p>Some more {n}.</p>"
    bodies = {
        "blurb.example": '<div class="content">The same long words about us on every single page of ours</div><div class="x7">' + own + '<div class="z">Subscribe now</div></div><div class="x8"><p>Another part {n}</p></div><div class="x9"><a href="/">Link {n} to another</a></div>',
        "teaser.example": '<article><h1>Title {n}</h1>' + own + '<div class="z">Read our other pieces</div></article>',
        "misled.example": '<div class="related">' + own + '</div><footer>Foot {n}</footer>',
    }
    rows = [(10 * k + n, f"http://{h}/{n}", f"<html><body>{b.format(n=n)}</body></html>") for k, (h, b) in enumerate(bodies.items()) for n in range(4)]
    got = {r["page_id"]: r["text"] for r in htmlx.extract_pages(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    for n in range(4):
        words = f"Own words {n} of this page.\n\nSome more {n}."
        assert [got[n], got[10 + n], got[20 + n]] == [f"{words}\n\nAnother part {n}", f"Title {n}\n\n{words}", words]


def test_classes_are_tested():
    token = lambda path, vector, once: (path, 4, vector, 4 * once, 9, 0, False)
    rows = [token("#", 1, True), token("#>a", 1, True), token("#>a>p", 2, False), token("#>b>p", 2, False), token("#>c", 3, False), token("#>c>d", 3, False), token("#>e", 4, True)]
    assert sorted(htmlx.valid_classes(rows)) == [["#", "#>a"], ["#>c", "#>c>d"]]


# -------------------------------------------------------------- near-duplicates


def plain_components(texts):
    sets = []
    for t in texts:
        w = (t or "").encode().lower().split()
        sets.append(frozenset(tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))) if w else frozenset())
    up = list(range(len(texts)))

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for i in range(len(texts)):
        for j in range(i):
            if sets[i] and sets[j]:
                both = len(sets[i] & sets[j])
                if 100 * both >= 75 * (len(sets[i]) + len(sets[j]) - both):
                    a, b = find(i), find(j)
                    up[max(a, b)] = min(a, b)
    return [(len(sets[i]), find(i)) for i in range(len(texts))]


@pytest.mark.parametrize("blocks", [False, True])
def test_near_duplicates_against_plain(spark, monkeypatch, blocks):
    if blocks:  # all that the hubs leave open goes through blocks, and those are small
        monkeypatch.setattr(neardup, "SMALL_BUCKET", 1)
        monkeypatch.setattr(neardup, "BLOCK_ROWS", 8)
    draw = random.Random(4)
    vocabulary = [f"w{i}" for i in range(500)]
    texts = [None, "", "  \t", "one", "ONE", "one two", "one two three four five", "One two  three four FIVE", "a b", "É é", "é é"]
    for _ in range(12):
        base = [draw.choice(vocabulary) for _ in range(draw.choice([6, 20, 60, 300]))]
        for _ in range(draw.randrange(1, 12)):
            copy = list(base)
            for _ in range(draw.randrange(0, max(2, len(base) // 12))):
                copy[draw.randrange(len(copy))] = draw.choice(vocabulary)
            texts.append(" ".join(copy))
    # A drifting chain: neighbours are alike, the ends are not.
    chain = [draw.choice(vocabulary) for _ in range(80)]
    for _ in range(25):
        chain = [*chain[3:], *(draw.choice(vocabulary) for _ in range(3))]
        texts.append(" ".join(chain))
    # Many documents that share one long passage and little else.
    passage = [draw.choice(vocabulary) for _ in range(60)]
    texts += [" ".join(passage + [draw.choice(vocabulary) for _ in range(25)]) for _ in range(40)]
    order = list(range(len(texts)))
    draw.shuffle(order)
    texts = [texts[i] for i in order]
    want = plain_components(texts)
    got = {r["doc_id"]: r for r in neardup.near_duplicates(spark, documents(spark, texts)).collect()}
    assert [(got[i]["n_shingles"], got[i]["component_id"]) for i in range(len(texts))] == want
    assert all(r["kept"] == (i == r["component_id"]) for i, r in got.items())


def test_near_duplicates_odd_tables(spark):
    assert neardup.near_duplicates(spark, documents(spark, [])).collect() == []
    rows = spark.createDataFrame([(5, "a b c d e f"), (5, "a b c d e f"), (None, "a b c d e f"), (3, "A b c d e f"), (8, "x " * 60_000)], "doc_id long, text string")
    got = sorted(((r["doc_id"], r["component_id"], r["kept"]) for r in neardup.near_duplicates(spark, rows).collect()), key=repr)
    assert got == sorted([(3, 3, True), (5, 3, False), (5, 3, False), (8, 8, True), (None, None, True)], key=repr)


def test_posterior_bounds():
    least = neardup.least_matches()
    assert least == sorted(least) and len(least) == neardup.BANDS * neardup.ROWS // neardup.BATCH
    # At the threshold itself hardly any pair is ever below a bound.
    draw = np.random.Generator(np.random.PCG64(1))
    hits = (draw.random((20_000, 128)) < 0.75 + 0.25 / 256).reshape(-1, 8, 16).sum(axis=2).cumsum(axis=1)
    assert (hits >= np.array(least)).all()


# ----------------------------------------------------------------------- media


@pytest.mark.parametrize("kind", range(5))
def test_png_filters(kind):
    payload = bytes(random.Random(kind).randrange(256) for _ in range(576 * 7))
    png = media.encode_png(payload, kind=kind)
    assert media.decode_png(png).tobytes() == payload
    for at in (20, len(png) // 2, len(png) - 3):
        broken = bytearray(png)
        broken[at] ^= 1
        with pytest.raises(ValueError):
            media.decode_png(bytes(broken))
    with pytest.raises(ValueError):
        media.decode_png(png[:-5])


def test_media_rows(spark):
    import hashlib

    texts = [None, "", "a", "é" * 288, "x" * 576, "x" * 577, "long " * 50_000, "a"]
    got = {r["doc_id"]: r for r in media.store_documents(documents(spark, texts), keep_media=True).collect()}
    for i, t in enumerate(texts):
        raw = (t or "").encode()
        payload = raw + b"\xff" * (max(1, -(-len(raw) // 576)) * 576 - len(raw))
        r = got[i]
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]))
        assert r["media_bytes"] == len(r["media"]) and r["media_sha256"] == hashlib.sha256(r["media"]).hexdigest() and len(r["feature"]) == 16
    assert got[2]["feature"] == got[7]["feature"] and got[0]["media_sha256"] == got[1]["media_sha256"]
    assert media.store_documents(documents(spark, [])).collect() == []


def test_frequency_hash_is_stable_under_noise():
    draw = np.random.Generator(np.random.PCG64(0))
    image = np.kron(draw.integers(40, 216, (8, 8)), np.ones((12, 12))).astype(np.uint8)
    noisy = np.clip(image + draw.normal(0, 3, image.shape), 0, 255).astype(np.uint8)
    other = draw.integers(0, 256, image.shape).astype(np.uint8)
    apart = lambda a, b: bin(int(media.frequency_hash(a), 16) ^ int(media.frequency_hash(b), 16)).count("1")
    assert apart(image, noisy) <= 12 < apart(image, other)


# ----------------------------------------------------------------------- top-k


def plain_top_k(vectors, k=5):
    ints = [(i, [int(np.floor(256 * float(x))) for x in v]) for i, v in vectors if i is not None and v is not None and all(x is not None and np.isfinite(x) for x in v)]
    out, queries = [], {}
    for i, v in ints:
        if i % 50 == 0:
            queries[i] = min(queries.get(i, v), v)
    for q, v in queries.items():
        best = []
        for i, w in ints:
            if i != q:
                insort(best, (-sum(a * b for a, b in zip(v, w, strict=False)), i))
        out += [(q, n + 1, i, -s) for n, (s, i) in enumerate(best[:k])]
    return sorted(out)


@pytest.mark.parametrize("n", [0, 1, 3, 700])
def test_top_k_against_plain(spark, n):
    draw = np.random.Generator(np.random.PCG64(n))
    vectors = [(i, np.float32(draw.normal(0, 0.1 + (i % 7), 8)).tolist()) for i in range(n)]
    if n > 3:
        vectors += [(n, None), (n + 1, [None] * 8), (n + 2, [float("nan")] * 8), (n + 3, [float("inf")] + [0.0] * 7), (None, [1.0] * 8), (n + 4, [0.0] * 8), (n + 5, []), (n + 6, [1.0, 2.0])]
        vectors += [(5, vectors[5][1]), (50, vectors[50][1]), (800, vectors[4][1]), (801, vectors[4][1])]  # ties and repeats
    df = spark.createDataFrame(vectors, "vec_id long, embedding array<float>").withColumns({"v": F.lit(1), "score": F.lit(2), "rank": F.lit(3)})
    ints = topk.integer_vectors(df)
    for block in (8192, 4):
        got = sorted(map(tuple, topk.exact_top_k(spark, ints, ints.where("vec_id % 50 = 0"), query_block=block).select("query_id", "rank", "vec_id", "score").collect()))
        assert got == plain_top_k(vectors)


def test_bounds_prune():
    draw = np.random.Generator(np.random.PCG64(3))
    v = np.int64(draw.normal(0, 1, (20_000, 32)) * np.geomspace(300, 1, 32))
    q = v[:20]
    scorer = topk.Scorer(np.arange(20), q, np.linalg.svd(v.T.astype(float) @ v)[0], 5)
    scorer.add(np.arange(20_000), v)
    assert scorer.tested < 0.5 * 20 * 20_000
    want = np.sort(np.where(np.arange(20)[:, None] == np.arange(20_000)[None, :], np.iinfo(np.int64).min, q @ v.T), axis=1)[:, :-6:-1]
    assert [[-s for s, _ in b] for b in scorer.best] == want.tolist()


# -------------------------------------------------------------------- pipeline


def test_pipeline_stage_by_stage(spark):
    base = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").where("doc_id < 250")
    extra = [(10_001, None, "en", "s", 0), (10_002, "12345 !!", "en", "s", 8), (10_003, "write to me@example.com about the thing that is in the other and the", "en", "s", 9)]
    docs = base.union(spark.createDataFrame(extra, base.schema)).withColumn("extra", F.lit(1))
    columns = ["doc_id", "text", "lang", "source", "n_chars"]
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language_id", "line_dedup", "minhash_near_dedup", "pii", "best_fit_packing"]
    for name, stage in corpus_pipeline.STAGES:
        before = {r["doc_id"]: r for r in docs.collect()}
        out = stage(spark, docs, "").persist()
        rows = {r["doc_id"]: r for r in out.collect()}
        if name == "language_id":
            assert set(before) - set(rows) == {10_001, 10_002} and {r["lang"] for r in rows.values()} <= {"en", "de", "es", "fr"}
        elif name == "line_dedup":
            from test_text_operators import plain_line_dedup

            ids = sorted(before)
            want = dict(zip(ids, plain_line_dedup([before[i]["text"] for i in ids]), strict=True))
            assert {i: r["text"] for i, r in rows.items()} == {i: w[0] for i, w in want.items() if not w[2] or w[0]}
        elif name == "minhash_near_dedup":
            ids = sorted(before)
            want = plain_components([before[i]["text"] for i in ids])
            assert sorted(rows) == [i for k, i in enumerate(ids) if want[k][1] == k]
        elif name == "pii":
            assert set(rows) == set(before) and "[email]" in rows[10_003]["text"] and "@" not in rows[10_003]["text"]
        else:
            size = {}
            for r in out.collect():
                size[r["doc_id"]] = size.get(r["doc_id"], 0) + r["length"]
            assert size == {i: len(r["text"].encode()) for i, r in before.items()}
            break
        assert out.columns == columns
        docs = out


POLISH = "nie jest się na to że do co jak ale mnie tak mam czy tylko może kiedy jeszcze wszystko dobrze przez który był jego dla przed nasz życie człowiek dzień świat miasto szkoła książka drzewo woda chleb dziecko kobieta zawsze nigdy bardzo trochę między wczoraj jutro dzisiaj"
FINNISH = "on ja ei se että en hän mutta mitä niin kun minä ole kuin sinä tämä kaikki hyvä ihminen päivä kaupunki koulu kirja puu vesi leipä lapsi nainen mies ystävä aina koskaan hyvin vähän välillä eilen huomenna tänään maailma elämä työ kieli talo tie aika vuosi paljon suuri"


def test_pipeline_rejects_languages_not_learnt(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text", "lang", "source", "n_chars")
    draw = random.Random(8)
    made = lambda letters: " ".join("".join(draw.choice(letters) for _ in range(draw.randrange(2, 9))) for _ in range(90))
    words = lambda known: " ".join(draw.choice(known.split()) for _ in range(draw.randrange(80, 101)))
    foreign = [f() for f in (lambda: words(POLISH), lambda: words(FINNISH), lambda: made("abcdefghijklmnopqrstuvwxyz"), lambda: made("абвгдежзийклмнопрстуфхцчшщыэюя")) for _ in range(40)]
    rows = [(10**7 + i, t, None, "s", len(t)) for i, t in enumerate(foreign)]
    kept = {r["doc_id"]: r["lang"] for r in corpus_pipeline.identify_language(spark, docs.union(spark.createDataFrame(rows, docs.schema)), "").collect()}
    own = {r["doc_id"]: r["lang"] for r in docs.collect() if r["text"] and any(c.isalpha() for c in r["text"])}
    assert not set(own) - set(kept)
    assert not [i for i in kept if i >= 10**7]
    assert sum(kept[i] == k for i, k in own.items()) >= 0.98 * len(own)


def test_pipeline_on_an_empty_table(spark, tmp_path):
    spark.createDataFrame([], DOCS).write.parquet(str(tmp_path / "documents.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path)).collect() == []
