"""Variable-length coding of neighbour differences in pieces of two bits: whether more digits follow, and one binary digit.

Two bits of neighbour count less one come first; a difference is its digits, low ones first, and, unless it is nought, a sign piece. An element
without neighbours is an empty blob.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def bits_sql(delta: str) -> str:
    """Bits of one difference: two a binary digit of its magnitude, and two for the sign; nought takes one piece and no sign."""
    return f"(CASE WHEN {delta} = 0 THEN 2 ELSE 2 + 2*length(bin(abs({delta}))) END)"


def bits(delta: Column) -> Column:
    return F.when(delta == 0, 2).otherwise(2 + 2 * F.length(F.bin(F.abs(delta))))


def encode(deltas: list[int]) -> bytes:
    """One to four differences: two bits of count less one, then each: its binary digits (low first) as pieces `more|digit`, and a sign piece."""
    if not deltas:
        return b""
    out = [len(deltas) - 1 >> 1 & 1, len(deltas) - 1 & 1]
    for d in deltas:
        digits = [int(c) for c in reversed(bin(abs(d))[2:])] if d else [0]
        for i, c in enumerate(digits):
            out += [int(i + 1 < len(digits)), c]
        if d:
            out += [0, int(d < 0)]
    out += [0] * (-len(out) % 8)
    return bytes(int("".join(map(str, out[i : i + 8])), 2) for i in range(0, len(out), 8))


def decode(blob: bytes) -> list[int]:
    if not blob:
        return []
    pieces = [b >> s & 3 for b in blob for s in (6, 4, 2, 0)]
    at, out = 1, []
    for _ in range(pieces[0] + 1):
        value, place = 0, 0
        while True:
            p = pieces[at]
            at += 1
            value |= (p & 1) << place
            place += 1
            if not p & 2:
                break
        if value:
            value = -value if pieces[at] & 1 else value
            at += 1
        out.append(value)
    return out


def varint_bits(delta: Column) -> Column:
    """Zig-zag bytes of seven bits."""
    zig = F.when(delta >= 0, 2 * delta).otherwise(-2 * delta - 1)
    return 8 * F.greatest(F.lit(1), F.ceil(F.length(F.bin(zig)) / 7))


def gamma_bits(delta: Column) -> Column:
    """Elias gamma of the zig-zag number plus one."""
    zig = F.when(delta >= 0, 2 * delta).otherwise(-2 * delta - 1) + 1
    return 2 * F.length(F.bin(zig)) - 1
