"""Language identification with hyperdimensional profiles.

Every letter has a random +-1 vector.  An n-gram's vector binds (multiplies)
its letters' vectors, each permuted (rotated) by its distance from the end; a
text's vector bundles (adds) those of its n-grams, and a language's prototype
those of its training texts.  A text gets the language whose prototype has the
highest cosine with it.

For telling that a text is in no language learnt, vectors must be so long that
their noise is small beside true cosines.  Profiles have WIDE dimensions, keep
each n-gram's products with the prototypes instead of its vector, and take a
text's length from its counts, n-grams' vectors being nearly orthogonal.
"""

from __future__ import annotations

import math
import re
import sys
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

DIMENSIONS = 512
GRAM = 3
#: Training texts per language, about: rows are taken by a hash of their id.
TRAIN_PER_LANGUAGE = 1500
#: n-grams whose vectors a worker keeps before it starts anew.
KEPT_GRAMS = 30_000
UNKNOWN = "und"
#: Dimensions of the profiles that reject: noise has a deviation of 1/sqrt(WIDE) = 0.011.
WIDE = 8192
#: Cosines under so many deviations of noise are no likeness.
NOISE = 2.5
#: A text is rejected below SLACK times the cosine that all but LOWEST of its language's texts of its length reach.
LOWEST, SLACK = 0.01, 0.5
#: Learnt texts from which on a length, or a language, is judged by its own.
LEAST_TEXTS, LEAST_OF_LANGUAGE = 20, 50
#: Texts of fewer n-grams (repeats count little) are too short to tell.
LEAST_GRAMS = 8
#: n-grams whose weights a worker gathers before it adds up their vectors.
SUMMED_GRAMS = 200_000
#: Steps of 1 in which cosines are counted.
COSINE_STEPS = 4096
#: Languages that may be learnt; more are an error, not languages.
MOST_LANGUAGES = 10_000


_NOT_LETTERS = re.compile(r"[\W\d_]+")


@lru_cache(maxsize=1)
def _numbers() -> frozenset[str]:
    """Fractions, superscripts and the like: word characters without decimal value that are no letters."""
    return frozenset(c for c in map(chr, range(sys.maxunicode + 1)) if c.isalnum() and not c.isalpha() and not c.isdecimal())


def letters_only(text: str) -> str:
    """The text with one space for every run of what isn't a letter."""
    if not text.isascii() and (there := _numbers().intersection(text)):
        text = text.translate(dict.fromkeys(map(ord, there), " "))
    return _NOT_LETTERS.sub(" ", text)


class GramSpace:
    """Vectors of letters and n-grams; the same on every machine."""

    def __init__(self, dimensions: int = DIMENSIONS, gram: int = GRAM):
        self.dimensions, self.gram = dimensions, gram
        self.letters: dict[int, np.ndarray] = {}
        self._reset()

    def _reset(self) -> None:
        self.row: dict[int, int] = {}
        self.matrix = np.empty((0, self.width), dtype=np.float32)

    @property
    def width(self) -> int:
        """Numbers kept for an n-gram."""
        return self.dimensions

    def kept(self, key: int) -> np.ndarray:
        return self.gram_vector(key)

    def letter(self, code: int) -> np.ndarray:
        v = self.letters.get(code)
        if v is None:
            bits = np.random.Generator(np.random.PCG64(code + 7919)).integers(0, 2, self.dimensions, dtype=np.int8)
            v = self.letters[code] = bits * 2 - 1
        return v

    def gram_vector(self, key: int) -> np.ndarray:
        out = np.ones(self.dimensions, dtype=np.int8)
        for back in range(self.gram):
            out = out * np.roll(self.letter(key >> (21 * back) & 0x1FFFFF), back)
        return out

    def grams(self, text: str) -> tuple[np.ndarray, np.ndarray]:
        """Distinct n-grams of the text's letters (a space stands for all else), and their counts."""
        words = letters_only(text).strip().lower()
        if not words:
            return np.empty(0, np.int64), np.empty(0, np.int64)
        codes = np.frombuffer(f" {words} ".encode("utf-32-le"), dtype="<u4").astype(np.int64)
        n = len(codes) - self.gram + 1
        if n <= 0:
            return np.empty(0, np.int64), np.empty(0, np.int64)
        key = np.zeros(n, dtype=np.int64)
        for k in range(self.gram):
            key = key << 21 | codes[k : k + n]
        return np.unique(key, return_counts=True)

    def rows(self, keys: np.ndarray) -> np.ndarray:
        if len(self.row) + len(keys) > KEPT_GRAMS and len(self.row):
            self._reset()
        got = list(map(self.row.get, keys.tolist()))
        if None in got:
            fresh = [k for k, r in zip(keys.tolist(), got, strict=True) if r is None]
            base = len(self.row)
            need = base + len(fresh)
            if need > len(self.matrix):
                grown = np.empty((max(need, 2 * len(self.matrix), 1024), self.width), dtype=np.float32)
                grown[:base] = self.matrix[:base]
                self.matrix = grown
            for i, k in enumerate(fresh):
                self.row[k] = base + i
                self.matrix[base + i] = self.kept(k)
            got = list(map(self.row.get, keys.tolist()))
        return np.asarray(got, dtype=np.intp)

    def bundle(self, text: str) -> np.ndarray | None:
        """The text's vector; None if it has no letter."""
        keys, counts = self.grams(text)
        if not len(keys):
            return None
        out = np.zeros(self.dimensions, dtype=np.float32)
        for s in range(0, len(keys), 4096):
            part = keys[s : s + 4096]
            out += counts[s : s + 4096].astype(np.float32) @ self.matrix_for(part)
        return out

    def matrix_for(self, keys: np.ndarray) -> np.ndarray:
        at = self.rows(keys)
        return self.matrix[at]


def unit(v: np.ndarray) -> np.ndarray:
    n = float(np.linalg.norm(v))
    return v / n if n else v


class Profiles(GramSpace):
    """Cosines of texts with prototypes, from the n-grams' products with them."""

    def __init__(self, prototypes: dict[str, np.ndarray], gram: int = GRAM):
        self.names = list(prototypes)
        wide = np.stack([unit(v) for v in prototypes.values()])
        self.weights = (wide / math.sqrt(wide.shape[1])).astype(np.float32)
        super().__init__(wide.shape[1], gram)

    @property
    def width(self) -> int:
        return len(self.names)

    def kept(self, key: int) -> np.ndarray:
        return self.weights @ self.gram_vector(key)

    def cosines(self, text: str) -> tuple[np.ndarray, float] | None:
        """Cosine with each prototype, and the number of n-grams of equal counts that would be as long; None without a letter."""
        keys, counts = self.grams(text)
        if not len(keys):
            return None
        dots = np.zeros(self.width)
        for s in range(0, len(keys), 4096):
            dots += counts[s : s + 4096] @ self.matrix_for(keys[s : s + 4096]).astype(np.float64)
        square = float(np.square(counts, dtype=np.float64).sum())
        return dots / math.sqrt(square), float(counts.sum()) ** 2 / square


def _known(docs: DataFrame) -> tuple[DataFrame, dict[str, int]]:
    """The rows that have a language and a text, and how many each language has."""
    known = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull())
    counts = {r["lang"]: r["n"] for r in known.groupBy("lang").agg(F.count("*").alias("n")).limit(MOST_LANGUAGES + 1).collect()}
    if len(counts) > MOST_LANGUAGES:
        raise ValueError(f"more than {MOST_LANGUAGES} languages")
    return known, counts


def _sample(docs: DataFrame, per_language: int) -> DataFrame | None:
    """lang and text of about per_language rows of each language; None if no row has both."""
    known, counts = _known(docs)
    if not counts:
        return None
    share = F.create_map(*[F.lit(x) for k, n in counts.items() for x in (k, min(1.0, per_language / n))])
    place = F.pmod(F.xxhash64(F.col("doc_id").cast("string")), F.lit(1_000_003)) / F.lit(1_000_003.0)
    return known.where(place < share[F.col("lang")]).select("lang", "text")


def train_prototypes(docs: DataFrame, per_language: int = TRAIN_PER_LANGUAGE, dimensions: int = DIMENSIONS, gram: int = GRAM) -> dict[str, np.ndarray]:
    """Prototypes of the languages in docs (doc_id, text, lang), from about per_language texts of each.

    Rows without a language or a text teach nothing.  Sums of vectors are built
    where the rows are; only languages x dimensions numbers reach the driver.
    """
    sample = _sample(docs, per_language)
    if sample is None:
        return {}

    def sums(batches):
        space = GramSpace(dimensions, gram)
        total: dict[str, np.ndarray] = {}
        for batch in batches:
            for lang, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                v = space.bundle(text)
                if v is not None:
                    total[lang] = total.get(lang, 0) + unit(v).astype(np.float64)
        for lang, v in total.items():
            yield pa.RecordBatch.from_pydict({"lang": pa.array([lang] * dimensions), "i": pa.array(range(dimensions), pa.int32()), "v": pa.array(v)})

    return _added(sample.mapInArrow(sums, "lang string, i int, v double"), dimensions)


def _added(parts: DataFrame, dimensions: int) -> dict[str, np.ndarray]:
    # Sums of doubles differ with the order of adding; steps of 2^-20 make them alike on every run.
    exact = F.sum(F.round(F.col("v") * (1 << 20)).cast("long")).alias("v")
    out = {}
    for r in parts.groupBy("lang", "i").agg(exact).collect():
        out.setdefault(r["lang"], np.zeros(dimensions))[r["i"]] = r["v"] / (1 << 20)
    return {k: v for k, v in sorted(out.items()) if np.any(v)}


def _bits(length: float) -> int:
    return int(length).bit_length()


def learn_profiles(docs: DataFrame, dimensions: int = WIDE, gram: int = GRAM) -> tuple[dict[str, np.ndarray], dict[tuple[str, int], float]]:
    """Prototypes of the languages in docs (doc_id, text, lang), and the least cosine by language and bits of a text's length.

    Every text with a language is learnt.  The least cosines come from the same
    texts, each held against its language's prototype without the text itself.
    """
    known, languages = _known(docs)
    if not languages:
        return {}, {}
    known = known.select("lang", "text")

    def sums(batches):
        space = GramSpace(dimensions, gram)
        weights: dict[int, dict[str, float]] = {}
        total: dict[str, np.ndarray] = {}

        def add_up():
            for key, by in weights.items():
                v = space.gram_vector(key)
                for lang, w in by.items():
                    if lang not in total:
                        total[lang] = np.zeros(dimensions)
                    total[lang] += w * v
            weights.clear()

        for batch in batches:
            seen: dict[str, list] = {}
            for lang, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                keys, counts = space.grams(text)
                shares = counts / math.sqrt(max(1.0, float(np.square(counts, dtype=np.float64).sum())) * dimensions)
                seen.setdefault(lang, []).append((keys, shares))
            for lang, pairs in seen.items():
                keys, at = np.unique(np.concatenate([k for k, _ in pairs]), return_inverse=True)
                for key, w in zip(keys.tolist(), np.bincount(at, np.concatenate([s for _, s in pairs]), len(keys)).tolist(), strict=True):
                    by = weights.setdefault(key, {})
                    by[lang] = by.get(lang, 0.0) + w
            if len(weights) > SUMMED_GRAMS:
                add_up()
        add_up()
        for lang, v in total.items():
            yield pa.RecordBatch.from_pydict({"lang": pa.array([lang] * dimensions), "i": pa.array(range(dimensions), pa.int32()), "v": pa.array(v)})

    prototypes = _added(known.mapInArrow(sums, "lang string, i int, v double"), dimensions)
    if not prototypes:
        return {}, {}
    lengths = {k: float(np.linalg.norm(v)) for k, v in prototypes.items()}

    def likeness(batches):
        profiles = Profiles(prototypes, gram)
        for batch in batches:
            out = []
            for lang, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if lang in lengths and (got := profiles.cosines(text)):
                    cos, n = float(got[0][profiles.names.index(lang)]), lengths[lang]
                    rest = math.sqrt(max(0.0, n * n - 2 * n * cos + 1))
                    out.append((lang, _bits(got[1]), (n * cos - 1) / rest if rest > 1e-6 else 0.0))
            langs, bits, own = zip(*out, strict=True) if out else ((), (), ())
            yield pa.RecordBatch.from_pydict({"lang": pa.array(langs, pa.string()), "bits": pa.array(bits, pa.int32()), "own": pa.array(own, pa.float64())})

    # Rounded, so that what a group's percentile holds doesn't grow with the texts.
    own = F.round(F.col("own") * COSINE_STEPS) / COSINE_STEPS
    seen = known.mapInArrow(likeness, "lang string, bits int, own double").withColumn("own", own).rollup("bits", "lang")
    lowest = {(r["lang"], r["bits"]): (r["n"], r["low"]) for r in seen.agg(F.count("*").alias("n"), F.percentile("own", F.lit(LOWEST)).alias("low")).where("bits is not null").collect()}
    return prototypes, least_cosines(list(prototypes), lowest)


def least_cosines(names: list[str], lowest: dict[tuple[str | None, int], tuple[int, float]]) -> dict[tuple[str, int], float]:
    """Thresholds by language and bits, from (texts, low cosine) by language (None: all) and bits.

    All languages' texts say how cosines rise with length, a language's own how
    far it stays below.  Lengths that few texts have take the next shorter one's
    value; languages of few texts have no threshold.
    """
    out = {}
    for name in names:
        own = {b: v for (k, b), v in lowest.items() if k == name}
        judged = [low / lowest[None, b][1] for b, (n, low) in own.items() if n >= LEAST_TEXTS and lowest[None, b][1] > 0]
        if sum(n for n, _ in own.values()) < LEAST_OF_LANGUAGE or not judged:
            continue
        at = 0.0
        for bits in range(_bits(LEAST_GRAMS), 64):
            n, low = lowest.get((None, bits), (0, 0.0))
            at = low if n >= LEAST_TEXTS else at
            out[name, bits] = SLACK * at * max(0.0, min(1.0, *judged))
    return out


def screen(docs: DataFrame, prototypes: dict[str, np.ndarray], least: dict[tuple[str, int], float], schema: str, gram: int = GRAM) -> DataFrame:
    """docs with lang_pred, score and known: whether the text is in a language learnt, or too short to tell.

    docs must have a column text; schema names the columns that are passed on.
    Texts without a letter, and all if there is no prototype, are `und`.
    """
    passed = [c.split()[0] for c in schema.split(", ")]
    text_at = docs.columns.index("text")

    def run(batches):
        profiles = Profiles(prototypes, gram) if prototypes else None
        for batch in batches:
            out = []
            for value in batch.column(text_at).to_pylist():
                got = profiles.cosines(value) if value and profiles else None
                if got is None:
                    out.append((UNKNOWN, 0.0, False))
                    continue
                k = int(np.argmax(got[0]))
                score = min(1.0, max(0.0, float(got[0][k])))
                bar = max(NOISE / math.sqrt(profiles.dimensions), least.get((profiles.names[k], _bits(got[1])), 0.0))
                out.append((profiles.names[k], score, got[1] < LEAST_GRAMS or score >= bar))
            pred, scores, known = zip(*out, strict=True) if out else ((), (), ())
            cols = [batch.column(batch.schema.get_field_index(c)) for c in passed]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(pred, pa.string()), pa.array(scores, pa.float64()), pa.array(known, pa.bool_())], [*passed, "lang_pred", "score", "known"])

    return docs.mapInArrow(run, f"{schema}, lang_pred string, score double, known boolean")


def predict_language(docs: DataFrame, prototypes: dict[str, np.ndarray], schema: str, gram: int = GRAM) -> DataFrame:
    """docs with lang_pred, score (the cosine with the chosen prototype, 0 at least) and margin over the next one.

    docs must have a column text; schema names the columns that are passed on.
    Null texts and texts without a letter get `und` and 0; so do all texts if
    there is no prototype.  Equal cosines go to the first language by name.
    """
    names = list(prototypes)
    weights = np.stack([unit(prototypes[k]) for k in names]).astype(np.float32) if names else None
    dimensions = weights.shape[1] if names else DIMENSIONS
    passed = [c.split()[0] for c in schema.split(", ")]
    text_at = docs.columns.index("text")

    def run(batches):
        space = GramSpace(dimensions, gram)
        for batch in batches:
            pred, score, margin = [], [], []
            for value in batch.column(text_at).to_pylist():
                v = space.bundle(value) if value and weights is not None else None
                if v is None or not (norm := float(np.linalg.norm(v))):
                    best, top, gap = UNKNOWN, 0.0, 0.0
                else:
                    cos = weights @ v / norm
                    k = int(np.argmax(cos))
                    best, top = names[k], min(1.0, max(0.0, float(cos[k])))
                    gap = float(cos[k] - np.max(np.delete(cos, k))) if len(names) > 1 else top
                pred.append(best)
                score.append(top)
                margin.append(gap)
            cols = [batch.column(batch.schema.get_field_index(c)) for c in passed]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(pred, pa.string()), pa.array(score, pa.float64()), pa.array(margin, pa.float64())], [*passed, "lang_pred", "score", "margin"])

    return docs.mapInArrow(run, f"{schema}, lang_pred string, score double, margin double")


def is_held_out(doc_id: str = "doc_id"):
    return F.crc32(F.col(doc_id).cast("string").cast("binary")) % 4 == 2


def identify(docs: DataFrame, per_language: int = TRAIN_PER_LANGUAGE) -> DataFrame:
    """Learn from the rows that aren't held out, predict every row.

    Returns doc_id, held_out, lang_pred, score, margin per row of docs; ids that
    are null are not held out.
    """
    held = F.coalesce(is_held_out(), F.lit(False))
    prototypes = train_prototypes(docs.where(~held).select("doc_id", "text", "lang"), per_language)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held.alias("held_out"), F.col("text"))
    return predict_language(rows, prototypes, "doc_id long, held_out boolean")
