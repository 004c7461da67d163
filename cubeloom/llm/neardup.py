"""Near-duplicates: MinHash bands, sequential Bayesian pruning, exact verification.

1. Every text becomes the set of its five-word shingles (64-bit hashes), a
   signature of 128 one-byte minima and 32 band keys of four minima.
2. Texts with equal sets form a class; its smallest id stands for all.
3. Representatives that share a band key are candidates.  In every bucket each
   is first paired with one hub (another in each bucket).  Where what is linked
   so far leaves a bucket in several components, all pairs across them are
   tested, too: small buckets emit them, large ones are dealt out in blocks and
   compared where a block pair's sets lie, so that only links come out.  No
   candidate pair between different components goes untested.
4. A pair's signatures are compared batch by batch.  It is dropped once the
   posterior probability that its similarity reaches the threshold is below
   MISS; the others are verified on their full sets.
5. Links are joined into components by alternating star contractions.

Two texts at the threshold share no band with probability 5e-6; this and MISS
are all that can be lost.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Workspace

WORDS = 5
PERCENT = 75
BANDS, ROWS = 32, 4
BATCH = 16
MISS = 1e-7
#: Larger buckets that stay in several components are compared by blocks of about BLOCK_ROWS documents.
SMALL_BUCKET, BLOCK_ROWS = 32, 256
#: Words whose hashes a worker remembers.
MEMO_WORDS = 300_000

_U = np.uint64
_RNG = np.random.Generator(np.random.PCG64(20240229))
_MULTIPLY = _RNG.integers(1, 2**63, BANDS * ROWS, dtype=np.uint64) * _U(2) + _U(1)
_ADD = _RNG.integers(0, 2**63, BANDS * ROWS, dtype=np.uint64)
_PLACE = _RNG.integers(1, 2**63, WORDS, dtype=np.uint64) * _U(2) + _U(1)
_BAND = _RNG.integers(1, 2**63, BANDS, dtype=np.uint64)


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


class Shingler:
    """Sorted distinct shingle hashes of whole texts."""

    def __init__(self, words: int = WORDS):
        self.words = words
        self.memo: dict[bytes, int] = {}

    def __call__(self, text: str | None) -> np.ndarray:
        tokens = text.encode().lower().split() if text else []
        if not tokens:
            return np.empty(0, np.uint64)
        memo = self.memo
        if len(memo) > MEMO_WORDS:
            memo.clear()
        for w in set(tokens).difference(memo):
            memo[w] = xxhash.xxh3_64_intdigest(w)
        h = np.fromiter(map(memo.__getitem__, tokens), dtype=np.uint64, count=len(tokens))
        k = min(self.words, len(h))
        n = len(h) - k + 1
        total = np.full(n, k, dtype=np.uint64)
        for i in range(k):
            total += h[i : i + n] * _PLACE[i]
        return np.unique(_mixed(total))


def signature(shingles: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """One byte of each minimum, and the band keys."""
    low = np.full(BANDS * ROWS, np.iinfo(np.uint64).max, dtype=np.uint64)
    for s in range(0, len(shingles), 2048):
        part = shingles[s : s + 2048]
        np.minimum(low, (_MULTIPLY[:, None] * part[None, :] + _ADD[:, None]).min(axis=1), out=low)
    low = _mixed(low)
    rows = low.reshape(BANDS, ROWS)
    key = _BAND.copy()
    for r in range(ROWS):
        key = _mixed(key ^ rows[:, r])
    return (low & _U(255)).astype(np.uint8), key.view(np.int64)


def least_matches(percent: int = PERCENT, miss: float = MISS) -> list[int]:
    """For each batch end, the matches below which the posterior is under miss.

    Bytes of minima agree with p = s + (1 - s) / 256 at similarity s.  From a
    uniform prior on p, m of n matches leave p >= p0 the probability that a
    binomial of n + 1 trials at p0 has at most m successes.
    """
    s = percent / 100
    p = s + (1 - s) / 256
    out = []
    for n in range(BATCH, BANDS * ROWS + 1, BATCH):
        tail, m = 0.0, 0
        while m <= n:
            tail += math.comb(n + 1, m) * p**m * (1 - p) ** (n + 1 - m)
            if tail >= miss:
                break
            m += 1
        out.append(m)
    return out


def fingerprints(docs: DataFrame, words: int = WORDS) -> DataFrame:
    """doc_id, n_shingles, set_key, sig, bands per row of docs (doc_id long, text); no key, sig or bands without words or id."""

    def run(batches):
        shingle = Shingler(words)
        for batch in batches:
            n, keys, sigs, bands = [], [], [], []
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                s = shingle(text)
                n.append(len(s))
                if not len(s) or doc_id is None:
                    keys.append(None)
                    sigs.append(None)
                    bands.append(None)
                    continue
                sig, band = signature(s)
                keys.append(xxhash.xxh3_128_hexdigest(s.tobytes()))
                sigs.append(sig.tobytes())
                bands.append(band)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(n, pa.int64()), pa.array(keys, pa.string()), pa.array(sigs, pa.binary()), pa.array(bands, pa.list_(pa.int64()))],
                ["doc_id", "n_shingles", "set_key", "sig", "bands"],
            )

    return docs.mapInArrow(run, "doc_id long, n_shingles long, set_key string, sig binary, bands array<long>")


def shingle_sets(docs: DataFrame, words: int = WORDS) -> DataFrame:
    """id, n, sig, bands, shingles (sorted, 8 bytes each) per row of docs (id, sig, bands, text)."""

    def run(batches):
        shingle = Shingler(words)
        for batch in batches:
            sets = [shingle(t) for t in batch.column(3).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array([len(s) for s in sets], pa.int64()), batch.column(1), batch.column(2), pa.array([s.tobytes() for s in sets], pa.binary())],
                ["id", "n", "sig", "bands", "shingles"],
            )

    return docs.select("id", "sig", "bands", "text").mapInArrow(run, "id long, n long, sig binary, bands array<long>, shingles binary")


def matches(a: np.ndarray, b: np.ndarray, least: list[int]) -> tuple[np.ndarray, np.ndarray]:
    """Rows of two signature tables that no batch rules out, and all rows' matches as far as counted."""
    alive = np.arange(len(a))
    m = np.zeros(len(a), dtype=np.int64)
    for k, need in enumerate(least):
        part = slice(k * BATCH, (k + 1) * BATCH)
        m[alive] += (a[alive, part] == b[alive, part]).sum(axis=1)
        alive = alive[m[alive] >= need]
        if not len(alive):
            break
    return alive, m


def alike(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    """Whether two sorted sets reach the similarity."""
    if len(a) > len(b):
        a, b = b, a
    if not len(a) or 100 * len(a) < percent * len(b):
        return False
    both = int((b[np.minimum(np.searchsorted(b, a), len(b) - 1)] == a).sum())
    return 100 * both >= percent * (len(a) + len(b) - both)


def prune(pairs: DataFrame, percent: int = PERCENT, miss: float = MISS) -> DataFrame:
    """a, b, m (matches of the whole signatures) of pairs (a, b, sig_a, sig_b) that no batch rules out."""
    least = least_matches(percent, miss)

    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            width = BANDS * ROWS
            a = np.frombuffer(b"".join(batch.column(2).to_pylist()), np.uint8).reshape(-1, width)
            b = np.frombuffer(b"".join(batch.column(3).to_pylist()), np.uint8).reshape(-1, width)
            alive, m = matches(a, b, least)
            take = pa.array(alive)
            yield pa.RecordBatch.from_arrays([batch.column(0).take(take), batch.column(1).take(take), pa.array(m[alive])], ["a", "b", "m"])

    return pairs.select("a", "b", "sig_a", "sig_b").mapInArrow(run, "a long, b long, m long")


def verify(pairs: DataFrame, sets: DataFrame, percent: int = PERCENT) -> DataFrame:
    """The pairs (a, b) whose full sets reach the similarity."""
    left = sets.select(F.col("id").alias("a"), F.col("shingles").alias("set_a"))
    right = sets.select(F.col("id").alias("b"), F.col("shingles").alias("set_b"))

    def run(batches):
        for batch in batches:
            sets_of = lambda k: (np.frombuffer(x.as_buffer(), np.uint64) for x in batch.column(k))  # noqa: B023, E731
            keep = [alike(x, y, percent) for x, y in zip(sets_of(2), sets_of(3), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], ["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return pairs.select("a", "b").join(left, "a").join(right, "b").select("a", "b", "set_a", "set_b").mapInArrow(run, "a long, b long")


def links_in_blocks(members: DataFrame, percent: int = PERCENT, miss: float = MISS) -> DataFrame:
    """Links a, b across labels among members (family, parts, id, label, sig, bands, shingles) of a family that share a band.

    A family's members are dealt by hash to `parts` blocks, and every pair of
    blocks is a group: about 2 * BLOCK_ROWS documents, whatever the family's size.
    """
    least = least_matches(percent, miss)
    own = F.pmod(F.xxhash64("id"), F.col("parts"))
    dealt = members.withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    dealt = dealt.withColumns({"low": F.least("own", "other"), "high": F.greatest("own", "other")})

    def links(table: pa.Table) -> pa.Table:
        ids, label, block = (table.column(c).to_numpy() for c in ("id", "label", "own"))
        low, high = table.column("low")[0].as_py(), table.column("high")[0].as_py()
        sig = np.frombuffer(b"".join(table.column("sig").to_pylist()), np.uint8).reshape(len(ids), -1)
        bands = np.asarray(table.column("bands").combine_chunks().flatten()).reshape(len(ids), -1)
        sets = [np.frombuffer(x, np.uint64) for x in table.column("shingles").to_pylist()]
        left, right = np.flatnonzero(block == low), np.flatnonzero(block == high)
        out: list[tuple[int, int]] = []
        for i in left.tolist():
            js = right[right > i] if low == high else right
            js = js[label[js] != label[i]]
            js = js[(bands[js] == bands[i]).any(axis=1)]
            if len(js):
                alive, _ = matches(np.broadcast_to(sig[i], (len(js), sig.shape[1])), sig[js], least)
                out += [(int(ids[i]), int(ids[j])) for j in js[alive].tolist() if alike(sets[i], sets[j], percent)]
        cols = list(zip(*out, strict=True)) or [(), ()]
        return pa.table([pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.int64())], ["a", "b"])

    keep = dealt.select("family", "low", "high", "own", "id", "label", "sig", "bands", "shingles")
    return keep.groupBy("family", "low", "high").applyInArrow(links, "a long, b long")


def components(work: Workspace, links: DataFrame) -> DataFrame:
    """id, label (the smallest id reachable) of every id in links (a, b), by alternating star contractions."""

    def digest(df: DataFrame):
        r = df.agg(F.count("*").alias("n"), F.sum(F.pmod(F.xxhash64("a", "b"), F.lit(1 << 40))).alias("h")).first()
        return r["n"], r["h"]

    def star(df: DataFrame, large: bool) -> DataFrame:
        both = df.select("a", "b").union(df.select(F.col("b").alias("a"), F.col("a").alias("b"))) if large else df.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
        low = work.keep(both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m")))
        met = both.join(low, "a")
        if large:
            out = met.where(F.col("b") > F.col("a")).select(F.col("b").alias("a"), F.col("m").alias("b"))
        else:
            out = met.select(F.col("b").alias("a"), F.col("m").alias("b")).union(low.select("a", F.col("m").alias("b")))
        return out.where(F.col("a") != F.col("b")).distinct()

    edges = work.keep(links.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where(F.col("a") != F.col("b")).distinct())
    seen = digest(edges)
    while seen[0]:
        grown = work.keep(star(star(edges, True), False))
        now = digest(grown)
        work.drop(edges)
        edges = grown
        if now == seen:
            break
        seen = now
    out = edges.select(F.col("a").alias("id"), F.col("b").alias("label"))
    out.cubeloom_path = edges.cubeloom_path
    return out


def near_duplicates(spark: SparkSession, docs: DataFrame, words: int = WORDS, percent: int = PERCENT, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per row of docs: doc_id, n_shingles, component_id, kept.

    Words are split at ASCII white space, A-Z are lower-cased.  Texts that are
    null, empty or without words have no shingle and no link; shorter texts than
    a shingle are one shingle.  Rows of the same id are one document, which is
    linked with all that any of its texts is linked with.  A row without id has
    no link, a null component and is kept.  Other columns are ignored; an empty
    table gives an empty result.
    """
    work = Workspace(spark, "neardup")
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    prints = work.keep(fingerprints(rows, words))
    several = prints.where("doc_id is not null").groupBy("doc_id").agg(F.min("set_key").alias("x"), F.max("set_key").alias("y")).where("x <> y")
    if several.isEmpty():
        return _by_unique_ids(spark, work, rows, prints, words, percent)

    # Ids with several texts: each text gets a number of its own, and numbers of one id are linked afterwards.
    named = rows.withColumn("digest", F.md5(F.coalesce("text", F.lit("")).cast("binary")))
    numbers = work.keep(named.where("doc_id is not null").select("doc_id", "digest").distinct().withColumn("number", F.monotonically_increasing_id()))
    texts = work.keep(named.dropDuplicates(["doc_id", "digest"]).join(numbers, ["doc_id", "digest"]).select(F.col("number").alias("doc_id"), "text"))
    made = work.keep(_by_unique_ids(spark, Workspace(spark, "neardup"), texts, work.keep(fingerprints(texts, words)), words, percent))
    kin = numbers.groupBy("doc_id").agg(F.min("number").alias("b")).join(numbers, "doc_id").select(F.col("number").alias("a"), "b")
    labels = components(work, made.select(F.col("doc_id").alias("a"), F.col("component_id").alias("b")).union(kin))
    label = numbers.join(labels, numbers["number"] == labels["id"], "left").select("doc_id", "digest", "number", F.coalesce("label", "number").alias("label"))
    label = work.keep(label)
    least = label.groupBy("label").agg(F.min("doc_id").alias("component_id"))
    sizes = made.select(F.col("doc_id").alias("number"), "n_shingles")
    found = label.join(least, "label").join(sizes, "number").select("doc_id", "digest", "n_shingles", "component_id")
    out = named.where("doc_id is not null").select("doc_id", "digest").join(found, ["doc_id", "digest"]).select("doc_id", "n_shingles", "component_id", (F.col("doc_id") == F.col("component_id")).alias("kept"))
    return out.union(prints.where("doc_id is null").select("doc_id", "n_shingles", F.lit(None).cast("long").alias("component_id"), F.lit(True).alias("kept")))


def _by_unique_ids(spark: SparkSession, work: Workspace, rows: DataFrame, prints: DataFrame, words: int, percent: int) -> DataFrame:
    """near_duplicates() of rows (doc_id, text) with their fingerprints, in which rows of one id have equal sets."""
    classes = prints.where("set_key is not null").groupBy("set_key").agg(F.min("doc_id").alias("rep"))
    heads = prints.select("set_key", F.col("doc_id").alias("rep"), "sig", "bands").join(classes, ["set_key", "rep"], "left_semi")
    heads = work.keep(heads.select(F.col("rep").alias("id"), "sig", "bands").dropDuplicates(["id"]))

    # Buckets of two or more, each with a hub of its own: the id that is smallest under the bucket's mask.
    placed = heads.select("id", F.explode("bands").alias("key"))
    hubs = placed.groupBy("key").agg(F.count("*").alias("n"), F.min(F.col("id").bitwiseXOR(F.col("key"))).alias("low")).where("n > 1")
    # A table of its own, so that both sides of the join are dealt anew and a hot bucket can be split.
    hubs = work.keep(hubs.select("key", F.col("low").bitwiseXOR(F.col("key")).alias("hub")))
    members = work.keep(placed.join(hubs, "key").select("key", "id", "hub"))

    wanted = members.select("id").distinct()
    near = rows.select(F.col("doc_id").alias("id"), "text").join(heads.join(wanted, "id", "left_semi"), "id")
    sets = work.keep(shingle_sets(near, words).dropDuplicates(["id"]))
    work.drop(heads)

    def with_sigs(pairs: DataFrame) -> DataFrame:
        return pairs.join(sets.select(F.col("id").alias("a"), F.col("sig").alias("sig_a")), "a").join(sets.select(F.col("id").alias("b"), F.col("sig").alias("sig_b")), "b")

    def relabel(pairs: DataFrame, labels: DataFrame) -> DataFrame:
        """Pairs whose ends are in different components."""
        one = labels.select(F.col("id").alias("a"), F.col("label").alias("label_a"))
        two = labels.select(F.col("id").alias("b"), F.col("label").alias("label_b"))
        met = pairs.join(one, "a", "left").join(two, "b", "left")
        return met.where(F.coalesce("label_a", "a") != F.coalesce("label_b", "b")).select("a", "b")

    spokes = members.where("id != hub").select(F.col("id").alias("a"), F.col("hub").alias("b")).distinct()
    likely = work.keep(prune(with_sigs(spokes), percent))
    best = likely.groupBy("a").agg(F.max_by("b", F.struct("m", "b")).alias("b"))
    labels = components(work, verify(best, sets, percent))
    links = labels.select(F.col("id").alias("a"), F.col("label").alias("b"))
    rest = relabel(likely.select("a", "b").join(best, ["a", "b"], "left_anti"), labels)
    labels = components(work, links.union(verify(rest, sets, percent)))

    # Buckets that still hold several components: every pair across them that their sizes allow.
    tagged = members.join(labels, "id", "left").join(sets.select("id", "n"), "id").select("key", "id", "n", F.coalesce("label", "id").alias("label"))
    mixed = tagged.groupBy("key").agg(F.count("*").alias("rows"), F.min("label").alias("x"), F.max("label").alias("y"), F.min("id").alias("head")).where("x != y")
    mixed = work.keep(mixed.select("key", "rows", "head"))
    open_ = work.keep(tagged.join(mixed, "key"))
    small = open_.where(F.col("rows") <= SMALL_BUCKET)
    one = small.select("key", F.col("id").alias("a"), F.col("n").alias("n_a"), F.col("label").alias("label_a"))
    two = small.select("key", F.col("id").alias("b"), F.col("n").alias("n_b"), F.col("label").alias("label_b"))
    fits = (F.col("n_a") * 100 >= F.col("n_b") * percent) & (F.col("n_b") * 100 >= F.col("n_a") * percent)
    across = one.join(two, "key").where((F.col("label_a") < F.col("label_b")) & fits).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
    across = across.join(spokes.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")), ["a", "b"], "left_anti")
    found = verify(prune(with_sigs(across), percent), sets, percent)
    # Large buckets that overlap make a family, so that its members travel once for all of them.
    large = work.keep(open_.where(F.col("rows") > SMALL_BUCKET).select("id", "label", "head").distinct())
    family = work.keep(components(work, large.select(F.col("id").alias("a"), F.col("head").alias("b"))))
    kin = work.keep(large.select("id", "label").distinct().join(family.select("id", F.col("label").alias("family")), "id", "left").select("id", "label", F.coalesce("family", "id").alias("family")))
    parts = work.keep(kin.groupBy("family").agg(F.ceil(F.count("*") / BLOCK_ROWS).cast("int").alias("parts")))
    found = work.keep(found.union(links_in_blocks(kin.join(parts, "family").join(sets, "id"), percent)))
    if not found.isEmpty():
        labels = components(work, labels.select(F.col("id").alias("a"), F.col("label").alias("b")).union(found))

    # A table, so that a set of very many copies can be split.
    moved = classes.join(labels.select(F.col("id").alias("rep"), "label"), "rep", "left").select("set_key", F.coalesce("label", "rep").alias("component"))
    moved = work.keep(moved)
    work.only(prints, moved)
    out = prints.select("doc_id", "n_shingles", "set_key").join(moved, "set_key", "left")
    component = F.coalesce("component", "doc_id")
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))


#: Every pair of texts that share a shingle, by its sets' sizes; then what is reachable.
ORACLE = """
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents
), s AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')]
    ELSE list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i : i + 4], ' ')) END) AS s FROM w
), n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
links AS (
  SELECT p.a, p.b FROM (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS shared FROM s x JOIN s y ON x.s = y.s AND x.doc_id <> y.doc_id GROUP BY 1, 2) p
  JOIN n u ON u.doc_id = p.a JOIN n v ON v.doc_id = p.b WHERE 100 * shared >= 75 * (u.n + v.n - shared)
), reach AS (
  SELECT doc_id AS a, doc_id AS b FROM documents UNION SELECT r.a, l.b FROM reach r JOIN links l ON l.a = r.b
)
SELECT a AS doc_id, CAST(coalesce(any_value(n.n), 0) AS BIGINT) AS n_shingles, min(b) AS component_id, a = min(b) AS kept
FROM reach LEFT JOIN n ON n.doc_id = reach.a GROUP BY a
"""
