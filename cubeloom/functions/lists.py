"""Block-local tid lists: two-byte offsets where sparse, a 4 KB bitmap where dense."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

#: Tids of a block, as many as Spark's bitmap functions give a bucket.
BLOCK = 32_768
BITMAP_BYTES = BLOCK // 8
#: Above this many tids a bitmap is the smaller form.
DENSE = BITMAP_BYTES // 2
OFFSETS, BITMAP = 0, 1


def block_of(tid: Column) -> Column:
    return F.bitmap_bucket_number(tid)


def offset_of(tid: Column) -> Column:
    return F.bitmap_bit_position(tid).cast("int")


def pack(offsets: np.ndarray, mode: str = "auto") -> tuple[int, bytes]:
    """Form and bytes of ascending offsets."""
    if mode == "bitmap" or mode == "auto" and len(offsets) > DENSE:
        bits = np.zeros(BLOCK, dtype=np.uint8)
        bits[offsets] = 1
        return BITMAP, np.packbits(bits, bitorder="little").tobytes()
    return OFFSETS, offsets.astype("<u2").tobytes()


def unpack(form: int, payload: bytes) -> np.ndarray:
    """Ascending offsets."""
    if form == BITMAP:
        return np.flatnonzero(np.unpackbits(np.frombuffer(payload, np.uint8), bitorder="little"))
    return np.frombuffer(payload, "<u2").astype(np.int64)


def as_bits(form: int, payload: bytes) -> np.ndarray:
    """The list as BITMAP_BYTES bytes."""
    if form == BITMAP:
        return np.frombuffer(payload, np.uint8)
    bits = np.zeros(BLOCK, dtype=np.uint8)
    bits[np.frombuffer(payload, "<u2")] = 1
    return np.packbits(bits, bitorder="little")


def intersect_arrays(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Merge of two ascending lists."""
    return np.intersect1d(a, b, assume_unique=True)
