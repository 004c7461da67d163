"""Byte-level BPE with a memory-mapped lexicon of frequent words.

Frequent words are compiled, with the ids that the merges give them, into a
minimal acyclic transducer: states with equal futures are shared, arcs carry
additive outputs, and their sum along a word is the number under which its ids
are stored.  Every distinct word of a stretch of text is first looked up there;
words that the transducer lacks are merged exactly, many at once, so a text's
ids never depend on which words are in it.  Nothing is remembered between
stretches.
"""

from __future__ import annotations

import hashlib
import heapq
import json
import mmap
import uuid
from array import array
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark import SparkFiles
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Workspace, shared_dir

# Fixed value: how byte-level BPE splits text before merging.
SPLIT_PATTERN = (
    r"'s|'t|'re|'ve|'m|'ll|'d"
    r"| ?\p{L}+| ?\p{N}+| ?[^\p{White_Space}\p{L}\p{N}]+"
    r"|\p{White_Space}+(?!\P{White_Space})|\p{White_Space}+"
)
#: Parts the words of a text while it is split; texts that hold it are split one by one.
MARK = "\x01"
#: Bytes of text that are encoded together, about.
STRETCH = 4 << 20
#: Distinct words that a counting task holds before it hands their counts on.
COUNTED_WORDS = 400_000
#: Words of more bytes are merged one by one.
LONG_WORD = 48
_NEVER, _ID = 1 << 62, (1 << 32) - 1
_NO_TOKEN = 0x7FFFFFFF
#: Words of the lexicon at most; more or fewer change the speed, never the ids.
LEXICON_WORDS = 60_000


def byte_alphabet() -> dict[str, int]:
    """Printable stand-ins of byte-level vocabularies: character -> byte."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    out = {chr(b): b for b in plain}
    out.update({chr(256 + n): b for n, b in enumerate(b for b in range(256) if chr(b) not in out)})
    return out


@lru_cache(maxsize=1)
def _split_rules() -> tuple[str, str]:
    """The splitting rule in two steps without look-ahead, for a matcher in linear time.

    A run of white space before something else gives its last character away, so
    that step one marks the place before it, and step two marks every word's end.
    """
    every = "".join(map(chr, [*range(0xD800), *range(0xE000, 0x110000)]))

    def ranges(category: str) -> str:
        return "".join(rf"\x{{{ord(m[0][0]):x}}}-\x{{{ord(m[0][-1]):x}}}" for m in regex.finditer(rf"\p{{{category}}}+", every))

    letter, number, space = ranges("L"), ranges("N"), ranges("White_Space")
    mark = rf"\x{{{ord(MARK):x}}}"
    words = rf"'(?:[stmd]|re|ve|ll)| ?[{letter}]+| ?[{number}]+| ?[^{space}{letter}{number}{mark}]+|[{space}]+"
    return rf"([{space}]+)([{space}])([^{space}{mark}])", words


def split_texts(texts: pa.Array) -> pa.ListArray:
    """The words of each text, none of which holds MARK; an empty word ends each."""
    gaps, words = _split_rules()
    marked = pc.replace_substring_regex(texts, gaps, rf"\1{MARK}\2\3")
    marked = pc.replace_substring_regex(marked, words, rf"\0{MARK}")
    # Step one's marks stand where a word ends anyway.
    return pc.split_pattern(pc.replace_substring(marked, MARK + MARK, MARK), MARK)


class _PairTable:
    """What pairs of ids merge to (rank << 32 | id, _NEVER if to nothing), for many pairs at once."""

    def __init__(self, pairs: dict[int, int]):
        bits = max(4, (4 * len(pairs)).bit_length())
        self.shift = np.uint64(64 - bits)
        self.keys = np.full(1 << bits, -1, dtype=np.int64)
        self.values = np.full(1 << bits, _NEVER, dtype=np.int64)
        key = np.fromiter(pairs.keys(), np.int64, len(pairs))
        value = np.fromiter(pairs.values(), np.int64, len(pairs))
        at = self._place(key)
        while len(key):  # each round one key takes a free slot, the others move on
            free = self.keys[at] == -1
            slot, first = np.unique(at[free], return_index=True)
            chosen = np.flatnonzero(free)[first]
            self.keys[slot], self.values[slot] = key[chosen], value[chosen]
            left = np.ones(len(key), bool)
            left[chosen] = False
            key, value, at = key[left], value[left], (at[left] + 1) & (len(self.keys) - 1)

    def _place(self, key: np.ndarray) -> np.ndarray:
        return ((key.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> self.shift).astype(np.int64)

    def __call__(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        shape = left.shape
        key = (left.astype(np.int64) << 32 | right.astype(np.int64)).ravel()
        at = self._place(key)
        there = self.keys[at]
        out = np.where(there == key, self.values[at], _NEVER)
        rest = np.flatnonzero((there != key) & (there != -1))
        while len(rest):
            at[rest] = (at[rest] + 1) & (len(self.keys) - 1)
            there = self.keys[at[rest]]
            met = there == key[rest]
            out[rest[met]] = self.values[at[rest[met]]]
            rest = rest[~met & (there != -1)]
        return out.reshape(shape)


class MergeTable:
    """Vocabulary and merges of a tokenizer file, over token ids."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        alphabet = byte_alphabet()
        vocab = spec["model"]["vocab"]
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.bytes_of: dict[int, bytes] = {i: bytes(alphabet[c] for c in t) for t, i in vocab.items() if t not in self.special}
        self.bytes_of.update({i: t.encode() for t, i in self.special.items()})
        self.first = [0] * 256
        for char, byte in alphabet.items():
            self.first[byte] = vocab[char]
        #: left << 32 | right -> rank << 32 | merged id
        self.pairs: dict[int, int] = {}
        for rank, merge in enumerate(spec["model"]["merges"]):
            left, right = merge if isinstance(merge, list) else merge.split(" ")
            self.pairs[vocab[left] << 32 | vocab[right]] = rank << 32 | vocab[left + right]
        self.code_of = _PairTable(self.pairs)
        size = max(self.bytes_of) + 1
        self.token_bytes = pa.array([self.bytes_of.get(i, b"") for i in range(size)], pa.binary())
        self.token_names = pa.array([str(i) for i in range(size)], pa.string())
        self.split = regex.compile(SPLIT_PATTERN).findall
        self.cut = regex.compile("(" + "|".join(map(regex.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None

    def merge(self, word: bytes) -> list[int]:
        """The ids of one word; in O(n log n), so words of any length are safe."""
        first = self.first
        ids = [first[b] for b in word]
        n = len(ids)
        get = self.pairs.get
        if n < 64:
            # What each neighbouring pair would become; only those beside a merge change.
            can = [get(a << 32 | b, _NEVER) for a, b in zip(ids, ids[1:], strict=False)]
            while can and (best := min(can)) != _NEVER:
                i = can.index(best)
                new = ids[i] = best & _ID
                del ids[i + 1], can[i]
                if i:
                    can[i - 1] = get(ids[i - 1] << 32 | new, _NEVER)
                if i < len(can):
                    can[i] = get(new << 32 | ids[i + 1], _NEVER)
            return ids
        after = list(range(1, n + 1))
        before = list(range(-1, n - 1))
        heap = [(found >> 32, i, found & _ID, ids[i], ids[i + 1]) for i in range(n - 1) if (found := get(ids[i] << 32 | ids[i + 1])) is not None]
        heapq.heapify(heap)
        while heap:
            _, i, new, a, b = heapq.heappop(heap)
            j = after[i]
            if ids[i] != a or j >= n or ids[j] != b:
                continue
            ids[i], ids[j] = new, -1
            k = after[i] = after[j]
            if k < n:
                before[k] = i
                if (found := get(new << 32 | ids[k])) is not None:
                    heapq.heappush(heap, (found >> 32, i, found & _ID, new, ids[k]))
            h = before[i]
            if h >= 0 and (found := get(ids[h] << 32 | new)) is not None:
                heapq.heappush(heap, (found >> 32, h, found & _ID, ids[h], new))
        return [x for x in ids if x >= 0]

    def merge_many(self, matrix: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids of many words (a row of bytes each): all ids in order of the words, and how many each has.

        Every round merges the best pair of every word that has one, so that all
        words left have shrunk alike.
        """
        width = matrix.shape[1]
        ids = np.asarray(self.first, np.int64)[matrix]
        ids[np.arange(width) >= sizes[:, None]] = _NO_TOKEN
        can = self.code_of(ids[:, :-1], ids[:, 1:])
        row = np.arange(len(ids))
        out = np.full(ids.shape, _NO_TOKEN, dtype=np.int64)
        while can.shape[1]:
            best = can.argmin(axis=1)
            found = can[np.arange(len(can)), best]
            live = found != _NEVER
            if not live.all():
                out[row[~live], : ids.shape[1]] = ids[~live]
                ids, can, row, best, found = ids[live], can[live], row[live], best[live], found[live]
            if not len(row):
                break
            at = np.arange(len(row))
            ids[at, best] = found & _ID
            column = np.arange(ids.shape[1] - 1)
            ids = np.take_along_axis(ids, column + (column > best[:, None]), axis=1)
            column = column[:-1]
            can = np.take_along_axis(can, column + (column >= best[:, None]), axis=1)
            has = np.flatnonzero(best > 0)
            can[has, best[has] - 1] = self.code_of(ids[has, best[has] - 1], ids[has, best[has]])
            has = np.flatnonzero(best < can.shape[1])
            can[has, best[has]] = self.code_of(ids[has, best[has]], ids[has, best[has] + 1])
        else:
            out[row, : ids.shape[1]] = ids
        real = out != _NO_TOKEN
        return out[real], real.sum(axis=1)

    def pieces(self, text: str) -> list[tuple[str, bool]]:
        """Text between special tokens, and those tokens themselves (True)."""
        if self.cut is None or not any(s in text for s in self.special):
            return [(text, False)]
        return [(x, k % 2 == 1) for k, x in enumerate(self.cut.split(text)) if x]


# ---------------------------------------------------------------- the lexicon


def lexicon_bytes(words: list[tuple[bytes, list[int]]]) -> bytes:
    """The minimal acyclic transducer of words (each with its ids), as Lexicon maps it."""
    words = sorted(dict((w, tuple(ids)) for w, ids in words if w).items())
    arcs: list[dict[int, int]] = [{}]  # of the states on the path of the last word, then of all
    final: list[bool] = [False]
    register: dict[tuple, int] = {}
    unchecked: list[tuple[int, int, int]] = []  # parent, label, child

    def share(down_to: int) -> None:
        for parent, label, child in reversed(unchecked[down_to:]):
            key = (final[child], tuple(sorted(arcs[child].items())))
            arcs[parent][label] = register.setdefault(key, child)
        del unchecked[down_to:]

    last = b""
    for word, _ in words:
        common = 0
        for x, y in zip(word, last, strict=False):
            if x != y:
                break
            common += 1
        share(common)
        at = unchecked[-1][2] if unchecked else 0
        for b in word[common:]:
            arcs.append({})
            final.append(False)
            arcs[at][b] = len(arcs) - 1
            unchecked.append((at, b, len(arcs) - 1))
            at = len(arcs) - 1
        final[at] = True
        last = word
    share(0)

    order, index = [0], {0: 0}
    for s in order:
        for t in arcs[s].values():
            if t not in index:
                index[t] = len(order)
                order.append(t)
    count = {}
    stack = [(0, False)]
    while stack:  # words below each state
        s, ready = stack.pop()
        if ready:
            count[s] = int(final[s]) + sum(count[t] for t in arcs[s].values())
        elif s not in count:
            stack.append((s, True))
            stack.extend((t, False) for t in arcs[s].values() if t not in count)
    first, labels, target, out = array("i"), bytearray(), array("i"), array("i")
    for s in order:
        first.append(len(labels))
        skip = int(final[s])
        for label in sorted(arcs[s]):
            t = arcs[s][label]
            labels.append(label)
            target.append(index[t])
            out.append(skip)
            skip += count[t]
    first.append(len(labels))
    ends, ids = array("i", [0]), array("i")
    for _, got in words:
        ids.extend(got)
        ends.append(len(ids))
    finals = bytes(final[s] for s in order)
    parts = [first.tobytes(), target.tobytes(), out.tobytes(), ends.tobytes(), ids.tobytes(), bytes(labels), finals]
    return b"".join([np.array([len(p) for p in parts], dtype="<i8").tobytes(), *parts])


def compile_lexicon(words: list[tuple[bytes, list[int]]], path: str) -> None:
    with open(path, "wb") as f:
        f.write(lexicon_bytes(words))


class Lexicon:
    """A compiled lexicon, memory-mapped: pages are shared by all workers of a machine."""

    def __init__(self, path: str):
        with open(path, "rb") as f:
            self.map = mmap.mmap(f.fileno(), 0, access=mmap.ACCESS_READ)
        view = memoryview(self.map)
        sizes = np.frombuffer(self.map, dtype="<i8", count=7).tolist()
        starts = np.cumsum([56, *sizes]).tolist()
        self.first, self.target, self.out, self.ends, self.ids = (view[starts[k] : starts[k + 1]].cast("i") for k in range(5))
        self.labels = starts[5]
        self.final = view[starts[6] : starts[7]]
        self.words = len(self.ends) - 1
        self.states = len(self.first) - 1

    def get(self, word: bytes) -> list[int] | None:
        state = number = 0
        for k in range(len(word)):
            low = self.labels + self.first[state]
            at = self.map.find(word[k : k + 1], low, self.labels + self.first[state + 1])
            if at < 0:
                return None
            at -= self.labels
            number += self.out[at]
            state = self.target[at]
        return self.ids[self.ends[number] : self.ends[number + 1]].tolist() if word and self.final[state] else None

    @property
    def _arrays(self) -> tuple[np.ndarray, ...]:
        if not hasattr(self, "_held"):
            first, target, out, ends, ids = (np.frombuffer(x, np.int32) for x in (self.first, self.target, self.out, self.ends, self.ids))
            labels = np.frombuffer(self.map, np.uint8, len(target), self.labels)
            # Arcs stand by state, then label, so that their joint key is in order.
            arcs = np.repeat(np.arange(self.states, dtype=np.int64), np.diff(first)) << 8 | labels
            self._held = (arcs, target, out, ends, ids, np.frombuffer(self.final, np.uint8))
        return self._held

    def numbers(self, matrix: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """The number of each word (a row of bytes), -1 where the transducer has no path that ends in a final state."""
        arcs, target, out, _, _, final = self._arrays
        state, number = np.zeros(len(matrix), np.int64), np.zeros(len(matrix), np.int64)
        going = np.flatnonzero(sizes > 0) if len(arcs) else np.empty(0, np.intp)
        number[sizes == 0] = -1
        for k in range(matrix.shape[1]):
            walk = going[sizes[going] > k]
            if not len(walk):
                break
            key = state[walk] << 8 | matrix[walk, k]
            at = np.minimum(np.searchsorted(arcs, key), len(arcs) - 1)
            met = arcs[at] == key
            number[walk[~met]] = -1
            on = walk[met]
            state[on] = target[at[met]]
            number[on] += out[at[met]]
            going = going[number[going] >= 0]
        number[(number >= 0) & (final[state] == 0)] = -1
        return number

    def ids_of(self, numbers: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """All ids of the numbered words, and how many each has."""
        _, _, _, ends, ids, _ = self._arrays
        count = (ends[numbers + 1] - ends[numbers]).astype(np.int64)
        return ids[_places(ends[numbers].astype(np.int64), count)].astype(np.int64), count


def _places(start: np.ndarray, count: np.ndarray) -> np.ndarray:
    """start[0], start[0] + 1, ... (count[0] of them), start[1], ..."""
    total = np.cumsum(count)
    return np.repeat(start - (total - count), count) + np.arange(total[-1] if len(total) else 0)


class Encoder:
    """Encodes and decodes whole texts, one by one or many at once."""

    def __init__(self, merges: MergeTable, lexicon: Lexicon | None = None):
        self.merges, self.lexicon = merges, lexicon

    def word(self, word: str) -> list[int]:
        raw = word.encode()
        found = self.lexicon.get(raw) if self.lexicon is not None else None
        return self.merges.merge(raw) if found is None else found

    def encode(self, text: str) -> list[int]:
        ids: list[int] = []
        known: dict[str, list[int]] = {}
        for piece, special in self.merges.pieces(text):
            if special:
                ids.append(self.merges.special[piece])
                continue
            words = self.merges.split(piece)
            known |= {w: self.word(w) for w in set(words).difference(known)}
            for w in words:
                ids += known[w]
        return ids

    def words(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Of many distinct words all ids, and where each one's ids begin and how many they are."""
        offsets = np.frombuffer(words.buffers()[1], np.int32, len(words) + 1, words.offset * 4).astype(np.int64)
        data = np.frombuffer(words.buffers()[2] or b"", np.uint8)
        size = np.diff(offsets)
        count = np.zeros(len(words), np.int64)
        parts: list[tuple[np.ndarray, np.ndarray]] = []  # words, their ids
        low = 0
        for high in (8, 16, 32, LONG_WORD):
            some = np.flatnonzero((size > low) & (size <= high))
            low = high
            if not len(some):
                continue
            matrix = data[np.minimum(offsets[some][:, None] + np.arange(high), max(0, len(data) - 1))]
            new = np.ones(len(some), bool)
            if self.lexicon is not None:
                number = self.lexicon.numbers(matrix, size[some])
                new = number < 0
                ids, count[some[~new]] = self.lexicon.ids_of(number[~new])
                parts.append((some[~new], ids))
            ids, count[some[new]] = self.merges.merge_many(matrix[new], size[some[new]])
            parts.append((some[new], ids))
        for k in np.flatnonzero(size > LONG_WORD).tolist():
            ids = self.word(words[k].as_py())
            count[k] = len(ids)
            parts.append((np.array([k]), np.asarray(ids, np.int64)))
        order = np.concatenate([p[0] for p in parts]) if parts else np.empty(0, np.int64)
        start = np.zeros(len(words), np.int64)
        start[order] = np.cumsum(count[order]) - count[order]
        return (np.concatenate([p[1] for p in parts]) if parts else np.empty(0, np.int64)), start, count

    def encode_many(self, texts: pa.Array) -> pa.ListArray:
        """The ids of every text (none null)."""
        odd = pc.match_substring(texts, MARK)
        for s in self.merges.special:
            odd = pc.or_(odd, pc.match_substring(texts, s))
        words = split_texts(pc.if_else(odd, "", texts))
        coded = words.flatten().dictionary_encode()
        ids, start, count = self.words(coded.dictionary)
        code = coded.indices.to_numpy()
        flat = ids[_places(start[code], count[code])]
        # Where each text's ids end, by the words up to and with its last.
        ends = np.concatenate([[0], np.cumsum(count[code])])[words.offsets.to_numpy() - words.offsets[0].as_py()]
        plain = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(flat, pa.int32()))
        if not pc.any(odd).as_py():
            return plain
        one_by_one = pa.array([self.encode(t) if o else None for t, o in zip(texts.to_pylist(), odd.to_pylist(), strict=True)], pa.list_(pa.int32()))
        return pa.concat_arrays([plain, one_by_one]).take(pc.if_else(odd, pa.array(np.arange(len(texts)) + len(texts)), pa.array(np.arange(len(texts)))))

    def joined(self, ids: pa.ListArray) -> pa.Array:
        """Every text's ids in decimal, parted by commas."""
        return pc.binary_join(pa.ListArray.from_arrays(ids.offsets, self.merges.token_names.take(ids.values)), ",")

    def decode_many(self, ids: pa.ListArray) -> list[str]:
        raw = pc.binary_join(pa.ListArray.from_arrays(ids.offsets, self.merges.token_bytes.take(ids.values)), b"")
        return [x.decode("utf-8", errors="replace") for x in raw.to_pylist()]

    def decode(self, ids: list[int]) -> str:
        return b"".join(map(self.merges.bytes_of.__getitem__, ids)).decode("utf-8", errors="replace")


# ------------------------------------------------------------------ on Spark


@lru_cache(maxsize=2)
def merge_table(path: str) -> MergeTable:
    """A vocabulary, parsed once by a worker process."""
    return MergeTable(path)


@lru_cache(maxsize=2)
def shipped_lexicon(name: str) -> Lexicon:
    return Lexicon(SparkFiles.get(name))


def stretches(column: pa.Array):
    """Slices of about STRETCH bytes of a column of texts; a longer text is one of its own.  Nulls become empty."""
    texts = pc.fill_null(column, "")
    size = np.cumsum(pc.binary_length(texts).to_numpy())
    at = 0
    while at < len(texts):
        end = max(at + 1, int(np.searchsorted(size, (size[at - 1] if at else 0) + STRETCH, side="right")))
        yield texts.slice(at, end - at)
        at = end


def word_counts(docs: DataFrame, text: str = "text") -> DataFrame:
    """(word, n) over all texts; counted before the shuffle.  Texts that hold MARK are left to the merges."""

    def count(batches):
        held: list[pa.Table] = []
        rows = 0

        def handed_on(tables):
            return pa.concat_tables(tables).group_by("word").aggregate([("n", "sum")]).rename_columns(["word", "n"])

        for batch in batches:
            for texts in stretches(batch.column(0)):
                words = split_texts(texts.filter(pc.invert(pc.match_substring(texts, MARK)))).flatten()
                word, n = words.value_counts().flatten()
                held.append(pa.table([word, n], ["word", "n"]))
                rows += len(word)
                if rows > 2 * COUNTED_WORDS:
                    held = [handed_on(held)]
                    rows = held[0].num_rows
                    if rows > COUNTED_WORDS:
                        yield from held[0].to_batches()
                        held, rows = [], 0
        if held:
            yield from handed_on(held).to_batches()

    return docs.select(text).mapInArrow(count, "word string, n long").where("word <> ''").groupBy("word").agg(F.sum("n").alias("n"))


def frequent_words(counts: DataFrame, most: int = LEXICON_WORDS) -> list[str]:
    """Words of counts above the smallest count that at most `most` words reach."""
    level = F.floor(F.log2("n") * 8)
    levels = counts.groupBy(level.alias("level")).agg(F.count("*").alias("words")).orderBy(F.desc("level")).collect()
    total, least = 0, None
    for row in levels:
        total += row["words"]
        if total > most:
            break
        least = row["level"]
    if least is None:
        return []
    return [r["word"] for r in counts.where(level >= least).select("word").collect()]


def ship_lexicon(spark: SparkSession, words: list[str], vocab_path: str) -> str:
    """Compile on the driver, hand the file (a few MB) to every executor from the shared folder; returns its name there."""
    merges = merge_table(vocab_path)
    data = lexicon_bytes([(w.encode(), merges.merge(w.encode())) for w in words])
    name = f"lexicon-{uuid.uuid4().hex}.bin"
    jvm, context = spark.sparkContext._jvm, spark.sparkContext
    path = jvm.org.apache.hadoop.fs.Path(f"{shared_dir(spark).rstrip('/')}/{name}")
    files = path.getFileSystem(context._jsc.hadoopConfiguration())
    out = files.create(path)
    out.write(data)
    out.close()
    context.addFile(files.makeQualified(path).toString())
    return name


ENCODED = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


def encode_documents(docs: DataFrame, vocab_path: str, lexicon: str | None, keep_ids: bool = False, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per row of docs: its id, token count and digests (with keep_ids the ids and the decoded text, too).

    Null and empty texts have no token; repeated rows and ids give repeated rows;
    other columns of docs are ignored; an empty table gives an empty result.
    """
    schema = ENCODED + (", ids array<int>, decoded string" if keep_ids else "")
    digest = lambda x: hashlib.sha256(x).hexdigest()

    def run(batches):
        encoder = Encoder(merge_table(vocab_path), shipped_lexicon(lexicon) if lexicon else None)
        for batch in batches:
            at = 0
            for texts in stretches(batch.column(1)):
                ids = encoder.encode_many(texts)
                joined = encoder.joined(ids).cast(pa.binary())
                decoded = encoder.decode_many(ids)
                cols = [
                    batch.column(0).slice(at, len(texts)),
                    pc.list_value_length(ids).cast(pa.int64()),
                    pa.array([digest(x.as_buffer()) for x in joined], pa.string()),
                    pa.array([digest(x.encode()) for x in decoded], pa.string()),
                ]
                at += len(texts)
                names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
                if keep_ids:
                    cols += [ids, pa.array(decoded, pa.string())]
                    names += ["ids", "decoded"]
                yield pa.RecordBatch.from_arrays(cols, names)

    return docs.select(F.col(doc_id).cast("long"), F.col(text)).mapInArrow(run, schema)


def encode_corpus(spark: SparkSession, docs: DataFrame, vocab_path: str, lexicon_words: int = LEXICON_WORDS, **more) -> DataFrame:
    """Count the words of all texts, compile the frequent ones, encode and decode every text."""
    work = Workspace(spark, "bpe")
    counts = work.keep(word_counts(docs, more.get("text", "text")).where("n > 1"))
    words = frequent_words(counts, lexicon_words)
    work.drop(counts)
    name = ship_lexicon(spark, words, vocab_path) if words else None
    return encode_documents(docs, vocab_path, name, **more)
