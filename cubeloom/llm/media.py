"""Payloads as lossless PNG images in a binary column, with cosine-transform hashes.

The codec is written here: chunks with checksums, zlib, and numpy unfiltering.
Images are stored as a table with a binary column, and features come from what
is read back from it.  Every row of an image has the filter under which it
varies least; rows of many images are filtered and unfiltered together.
"""

from __future__ import annotations

import hashlib
import struct
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Workspace

UNIT = 576
WIDTH = 576
#: Fixed value: the first bytes of every PNG file.
SIGNATURE = b"\x89PNG\r\n\x1a\n"
GRID, LOW = 32, 8
#: Bytes of payloads that are coded together, about.
STRETCH = 2 << 20


def payload_of(text: str | None) -> tuple[int, bytes]:
    """Bytes of the text, and those padded with 255 to a positive multiple of UNIT."""
    raw = (text or "").encode()
    return len(raw), raw + b"\xff" * (max(1, -(-len(raw) // UNIT)) * UNIT - len(raw))


def _chunk(kind: bytes, data: bytes) -> bytes:
    return struct.pack(">I", len(data)) + kind + data + struct.pack(">I", zlib.crc32(kind + data))


def filter_rows(pixels: np.ndarray, kind: int | None = None, first: np.ndarray | None = None) -> np.ndarray:
    """Rows of 8-bit grey samples under one of the five PNG filters, each after its filter's byte.

    Without a kind each row takes the one whose differences have the least sum.
    first tells which rows begin an image (if not given, row 0).
    """
    x = pixels.astype(np.int16)
    above = np.zeros_like(x)
    above[1:] = x[:-1]
    if first is not None:
        above[first] = 0
    a, c = np.zeros_like(x), np.zeros_like(x)
    a[:, 1:], c[:, 1:] = x[:, :-1], above[:, :-1]
    best = None
    for k in range(5) if kind is None else (kind,):
        rest = (x - _guess(k, a, above, c)).astype(np.uint8)
        cost = np.abs(rest.view(np.int8).astype(np.int16)).sum(axis=1, dtype=np.int64)
        if best is None:
            best, least, kinds = rest, cost, np.full(len(x), k, np.uint8)
        else:
            less = cost < least
            best[less], least[less], kinds[less] = rest[less], cost[less], k
    return np.hstack([kinds[:, None], best])


def _guess(kind: int, a, b, c):
    """What a filter expects of a sample from those on its left, above, and above on its left."""
    if kind == 4:
        p = a + b - c
        da, db, dc = np.abs(p - a), np.abs(p - b), np.abs(p - c)
        return np.where((da <= db) & (da <= dc), a, np.where(db <= dc, b, c))
    return (0, a, b, (a + b) >> 1)[kind]


def image_bytes(rows: np.ndarray, level: int = 6) -> bytes:
    """A grey 8-bit PNG of filtered rows."""
    head = struct.pack(">IIBBBBB", rows.shape[1] - 1, len(rows), 8, 0, 0, 0, 0)
    return SIGNATURE + _chunk(b"IHDR", head) + _chunk(b"IDAT", zlib.compress(rows.tobytes(), level)) + _chunk(b"IEND", b"")


def encode_png(payload: bytes, width: int = WIDTH, kind: int | None = None, level: int = 6) -> bytes:
    """A grey 8-bit PNG, one row for every `width` bytes."""
    return image_bytes(filter_rows(np.frombuffer(payload, np.uint8).reshape(-1, width), kind), level)


def unfilter(rows: np.ndarray, first: np.ndarray | None = None) -> np.ndarray:
    """Undo the filters of rows (filter byte first) of one or, if first tells where they begin, many images of a width.

    A sample needs those on its left and above, so that all samples on a
    diagonal of any image can be restored together.
    """
    kinds, rest = rows[:, 0], rows[:, 1:]
    if len(rows) and kinds.max() > 4:
        raise ValueError(f"unknown filter {kinds.max()}")
    if not kinds.any():
        return rest.copy()
    n, width = rest.shape
    starts = np.zeros(1, np.int64) if first is None else np.asarray(first, np.int64)
    y = np.arange(n) - np.repeat(starts, np.diff(np.append(starts, n)))
    # Rows in order of their place in their image: those that a diagonal meets are neighbours.
    order = np.argsort(y, kind="stable")
    y = y[order]
    at = np.empty(n, np.int64)
    at[order] = np.arange(n)
    above = np.where(y > 0, at[order - 1], n)  # row n and column 0 are outside: zeros
    step = width + 1
    out = np.zeros((n + 1) * step, dtype=np.int16)
    own, up = np.arange(n) * step, above * step
    part = rest[order].ravel()
    source = np.arange(n) * width
    kind = kinds[order]
    low = np.searchsorted(y, np.arange(-width, n) + 1, side="left")
    high = np.searchsorted(y, np.arange(0, n + width), side="right")
    for d in range(int(y[-1]) + width):
        some = slice(low[d], high[d])
        x = d - y[some]
        left, over = own[some] + x, up[some] + x
        a, b, c = out[left], out[over + 1], out[over]
        k = kind[some]
        guess = np.where(k == 1, a, np.where(k == 2, b, np.where(k == 3, (a + b) >> 1, 0)))
        hard = np.flatnonzero(k == 4)
        if len(hard):
            guess[hard] = _guess(4, a[hard], b[hard], c[hard])
        out[left + 1] = (part[source[some] + x] + guess) & 255
    return out.reshape(n + 1, step)[:-1, 1:].astype(np.uint8)[at]


def filtered_rows(data: bytes) -> np.ndarray:
    """The rows of a grey 8-bit PNG, still filtered; ValueError if its form or a checksum is wrong."""
    if data[:8] != SIGNATURE:
        raise ValueError("not a PNG")
    at, packed, head = 8, [], None
    while True:
        if at + 12 > len(data):
            raise ValueError("cut off")
        n, kind = struct.unpack(">I4s", data[at : at + 8])
        body = data[at + 8 : at + 8 + n]
        if len(body) != n or zlib.crc32(kind + body) != struct.unpack(">I", data[at + 8 + n : at + 12 + n])[0]:
            raise ValueError(f"bad checksum of {kind!r}")
        if kind == b"IHDR":
            head = struct.unpack(">IIBBBBB", body)
        elif kind == b"IDAT":
            packed.append(body)
        elif kind == b"IEND":
            break
        at += 12 + n
    if head is None or head[2:] != (8, 0, 0, 0, 0):
        raise ValueError("not grey, 8 bits, without interlacing")
    width, height = head[:2]
    try:
        rows = np.frombuffer(zlib.decompress(b"".join(packed)), np.uint8)
    except zlib.error as e:
        raise ValueError(str(e)) from e
    if len(rows) != height * (width + 1):
        raise ValueError("wrong number of samples")
    return rows.reshape(height, width + 1)


def decode_png(data: bytes) -> np.ndarray:
    return unfilter(filtered_rows(data))


_COS = np.cos(np.pi / GRID * (np.arange(GRID) + 0.5)[None, :] * np.arange(LOW)[:, None])


def frequency_hash(pixels: np.ndarray) -> str:
    """64 bits: which low frequencies of the shrunk image lie above their median (the constant one aside)."""
    ys = np.arange(GRID) * len(pixels) // GRID
    xs = np.arange(GRID) * pixels.shape[1] // GRID
    tops = np.append(ys, len(pixels))
    if len(pixels) >= GRID:
        rows = np.add.reduceat(pixels, ys, axis=0, dtype=np.float64) / np.diff(tops)[:, None]
    else:
        rows = pixels[ys].astype(np.float64)
    small = np.add.reduceat(rows, xs, axis=1) / np.diff(np.append(xs, pixels.shape[1]))[None, :]
    low = np.round(_COS @ small @ _COS.T, 6).ravel()
    bits = low > np.median(low[1:])
    return f"{int(''.join('1' if b else '0' for b in bits), 2):016x}"


def store_media(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, n_bytes (of the text) and media, a PNG of its padded bytes, per row of docs; null texts are empty."""

    def run(batches):
        for batch in batches:
            for texts, ids in _stretches(pc.fill_null(batch.column(1), ""), batch.column(0)):
                sizes, payloads = zip(*(payload_of(t) for t in texts.to_pylist()), strict=True)
                height = np.array([len(p) // WIDTH for p in payloads])
                first = np.cumsum(height) - height
                rows = filter_rows(np.frombuffer(b"".join(payloads), np.uint8).reshape(-1, WIDTH), first=first)
                media = [image_bytes(rows[a : a + h]) for a, h in zip(first.tolist(), height.tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays([ids, pa.array(sizes, pa.int64()), pa.array(media, pa.binary())], ["doc_id", "n_bytes", "media"])

    return docs.select(F.col(doc_id).cast("long"), F.col(text)).mapInArrow(run, "doc_id long, n_bytes long, media binary")


def _stretches(column: pa.Array, ids: pa.Array):
    """Slices of about STRETCH bytes, a longer value being one of its own."""
    size = np.cumsum(pc.binary_length(column).to_numpy() + UNIT)
    at = 0
    while at < len(column):
        end = max(at + 1, int(np.searchsorted(size, (size[at - 1] if at else 0) + STRETCH, side="right")))
        yield column.slice(at, end - at), ids.slice(at, end - at)
        at = end


STORED = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, filters string"


def read_media(stored: DataFrame, keep_media: bool = False) -> DataFrame:
    """Digests and features of the payloads in stored (doc_id, n_bytes, media), one row for each of its rows.

    filters are the numbers of the filters that the image's rows use.
    """

    def run(batches):
        for batch in batches:
            at = 0
            for media, ids in _stretches(batch.column(2), batch.column(0)):
                filtered = [filtered_rows(m) for m in media.to_pylist()]
                height = np.array([len(f) for f in filtered])
                first = np.cumsum(height) - height
                pixels = unfilter(np.concatenate(filtered), first)
                rows: list[tuple] = []
                for m, f, a in zip(media, filtered, first.tolist(), strict=True):
                    image, m = pixels[a : a + len(f)], m.as_buffer()
                    back = image.tobytes()
                    kinds = "".join(map(str, np.unique(f[:, 0]).tolist()))
                    rows.append((len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-32:]), len(m), hashlib.sha256(m).hexdigest(), frequency_hash(image), kinds))
                types = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string()]
                cols = [pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)]
                names = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "filters"]
                yield pa.RecordBatch.from_arrays([ids, batch.column(1).slice(at, len(media)), *cols, *[media] * keep_media], names + ["media"] * keep_media)
                at += len(media)

    return stored.select("doc_id", "n_bytes", "media").mapInArrow(run, STORED + (", media binary" if keep_media else ""))


def store_documents(docs: DataFrame, keep_media: bool = False) -> DataFrame:
    """Store every text as PNG in a table, read it back; one row per row of docs (keep_media adds the binary column media).

    Null texts are empty texts; other columns of docs are ignored; repeated rows
    are stored each; an empty table gives an empty result.  Values are those of
    the bytes read back.
    """
    return read_media(Workspace(docs.sparkSession, "media").keep(store_media(docs)), keep_media)
