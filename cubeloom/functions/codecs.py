"""Gap lists and bit codes for ascending id lists.

Sizes are SQL expressions; bits are made in Python.  Codes: unary (g bits),
binary (fixed width), gamma, delta and Golomb with the parameter that suits a
Bernoulli model of the ids.
"""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

LN2 = math.log(2)
CODES = ("unary", "binary", "gamma", "delta", "golomb")


def to_gaps(ids: list[int]) -> list[int]:
    """First value, then differences; ids ascend strictly from 1."""
    gaps = [b - a for a, b in zip([0, *ids], ids, strict=False)]
    if any(g < 1 for g in gaps):
        raise ValueError("ids must ascend strictly and begin at 1 or later")
    return gaps


def from_gaps(gaps: list[int]) -> list[int]:
    out, at = [], 0
    for g in gaps:
        at += g
        out.append(at)
    return out


def _gamma(g: int) -> str:
    b = bin(g)[2:]
    return "0" * (len(b) - 1) + b


def _delta(g: int) -> str:
    b = bin(g)[2:]
    return _gamma(len(b)) + b[1:]


def golomb_parameter(n_ids: int, universe: int) -> int:
    return max(1, round(LN2 * universe / max(1, n_ids)))


def _golomb(g: int, m: int) -> str:
    q, r = divmod(g - 1, m)
    width = (m - 1).bit_length()
    short = (1 << width) - m
    tail = "" if not width else f"{r:0{width - 1}b}" if width > 1 and r < short else "" if width == 1 and r < short else f"{r + short:0{width}b}"
    return "1" * q + "0" + tail


def encode(gaps: list[int], code: str, universe: int = 0) -> tuple[str, dict]:
    """Bits as a string of 0 and 1, and what decoding needs besides."""
    if code == "unary":
        return "".join("1" * (g - 1) + "0" for g in gaps), {}
    if code == "binary":
        width = max(1, math.ceil(math.log2(max(gaps, default=1) + 1)))
        return "".join(f"{g:0{width}b}" for g in gaps), {"width": width}
    if code == "gamma":
        return "".join(map(_gamma, gaps)), {}
    if code == "delta":
        return "".join(map(_delta, gaps)), {}
    if code == "golomb":
        m = golomb_parameter(len(gaps), universe or sum(gaps))
        return "".join(_golomb(g, m) for g in gaps), {"m": m}
    raise ValueError(code)


def decode(bits: str, code: str, width: int = 0, m: int = 1) -> list[int]:
    out, at, n = [], 0, len(bits)

    def run(of: str) -> int:
        nonlocal at
        start = at
        while bits[at] == of:
            at += 1
        return at - start

    def take(k: int) -> int:
        nonlocal at
        at += k
        return int(bits[at - k : at] or "0", 2)

    def gamma() -> int:
        return take(run("0") + 1)

    while at < n:
        if code == "unary":
            g = run("1") + 1
            at += 1
        elif code == "binary":
            g = take(width)
        elif code == "gamma":
            g = gamma()
        elif code == "delta":
            k = gamma()
            g = 1 << (k - 1) | take(k - 1)
        else:
            q = run("1")
            at += 1
            full = (m - 1).bit_length()
            short = (1 << full) - m
            r = take(full - 1) if full else 0
            if full and r >= short:
                r = (r << 1 | take(1)) - short
            g = q * m + r + 1
        out.append(g)
    return out


# ---------------------------------------------------------------- sizes, on the JVM


def floor_log2(x: Column) -> Column:
    """Exact for positive integers."""
    return F.length(F.bin(x)) - 1


def code_bits(gap: Column, code: str) -> Column:
    if code == "unary":
        return gap.cast("long")
    k = floor_log2(gap)
    if code == "gamma":
        return (2 * k + 1).cast("long")
    if code == "delta":
        return (k + 2 * floor_log2(k + 1) + 1).cast("long")
    raise ValueError(code)


def golomb_bits(gap: Column, m: Column) -> Column:
    """Bits of a gap with a parameter."""
    width = F.when(m == 1, F.lit(0)).otherwise(F.length(F.bin(m - 1)))
    short = F.call_function("shiftleft", F.lit(1).cast("long"), width) - m
    q, r = F.floor((gap - 1) / m), (gap - 1) % m
    return (q + 1 + F.when(width == 0, F.lit(0)).when(r < short, width - 1).otherwise(width)).cast("long")
