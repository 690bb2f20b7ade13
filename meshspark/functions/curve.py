"""Space-filling curve keys. Hilbert keys come from a numpy kernel over Arrow batches: unrolled into column expressions, the eighteen
rounds make a generated method too large for the JIT. Morton keys are plain expressions."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.types import LongType

#: Bits of a coordinate of a centre times four.
BITS = 18


def hilbert(x: np.ndarray, y: np.ndarray, z: np.ndarray, bits: int = BITS) -> np.ndarray:
    """Key of 3 * bits bits: bits <= 21 fit a LONG."""
    v = [np.array(c, dtype=np.int64) for c in (x, y, z)]
    for b in range(bits - 1, 0, -1):
        low = (1 << b) - 1
        for i in range(3):
            on = (v[i] >> b) & 1 == 1
            swap = np.where(on, 0, (v[0] ^ v[i]) & low)
            v[0] ^= np.where(on, low, swap)
            if i:
                v[i] ^= swap
    v[1] ^= v[0]
    v[2] ^= v[1]
    turn = np.zeros_like(v[0])
    for b in range(bits - 1, 0, -1):
        turn ^= np.where((v[2] >> b) & 1 == 1, (1 << b) - 1, 0)
    v = [c ^ turn for c in v]
    key = np.zeros_like(turn)
    for b in range(bits - 1, -1, -1):
        for c in v:
            key = (key << 1) | ((c >> b) & 1)
    return key


def hilbert_col(x, y, z) -> Column:
    """Hilbert key of coordinates below 2^BITS."""

    def keys(a: pd.Series, b: pd.Series, c: pd.Series) -> pd.Series:
        return pd.Series(hilbert(a.to_numpy(), b.to_numpy(), c.to_numpy()))

    return F.pandas_udf(keys, LongType())(x, y, z)


def hilbert_wide(x: list[int], y: list[int], z: list[int], bits: int = 64) -> list[bytes]:
    """Keys of up to 192 bits as big-endian bytes, which compare like the numbers: for coordinates beyond 21 bits."""
    out = []
    for p in zip(x, y, z):
        v = [int(c) for c in p]
        for b in range(bits - 1, 0, -1):
            low = (1 << b) - 1
            for i in range(3):
                if v[i] >> b & 1:
                    v[0] ^= low
                else:
                    swap = (v[0] ^ v[i]) & low
                    v[0] ^= swap
                    v[i] ^= swap
        v[1] ^= v[0]
        v[2] ^= v[1]
        turn = 0
        for b in range(bits - 1, 0, -1):
            if v[2] >> b & 1:
                turn ^= (1 << b) - 1
        key = 0
        for b in range(bits - 1, -1, -1):
            for c in v:
                key = key << 1 | (c ^ turn) >> b & 1
        out.append(key.to_bytes(-(-3 * bits // 8), "big"))
    return out


def ieee_bits(x: np.ndarray) -> np.ndarray:
    """Unsigned 64-bit numbers in the order of the doubles."""
    b = np.asarray(x, np.float64).view(np.uint64)
    return np.where(b >> np.uint64(63) == 1, ~b, b | np.uint64(1 << 63))


def spread_sql(v: str, div: str = "div") -> str:
    """The low bits of v, two zero bits between each: for BITS <= 20."""
    terms = " + ".join(f"({v} {div} {1 << b}) % 2 * {1 << 3 * b}" for b in range(20))
    return f"({terms})"


def morton_sql(x: str, y: str, z: str, div: str = "div") -> str:
    return f"({spread_sql(x, div)}*4 + {spread_sql(y, div)}*2 + {spread_sql(z, div)})"


def morton_ranges(low: tuple[int, int, int], high: tuple[int, int, int], bits: int, most: int = 64) -> list[tuple[int, int]]:
    """At most `most` ranges of Morton cells (inclusive) that cover the cells from low to high; gaps are filled, smallest first."""
    out: list[list[int]] = []

    def visit(x: int, y: int, z: int, level: int, key: int) -> None:
        size = 1 << level
        lo, hi = (x, y, z), (x + size - 1, y + size - 1, z + size - 1)
        if any(h < a or l > b for l, h, a, b in zip(lo, hi, low, high)):
            return
        if level == 0 or all(a <= l and h <= b for l, h, a, b in zip(lo, hi, low, high)):
            first, last = key << 3 * level, (key + 1 << 3 * level) - 1
            if out and out[-1][1] + 1 == first:
                out[-1][1] = last
            else:
                out.append([first, last])
            return
        half = size >> 1
        for c in range(8):
            visit(x + half * (c >> 2), y + half * (c >> 1 & 1), z + half * (c & 1), level - 1, key << 3 | c)

    visit(0, 0, 0, bits, 0)
    if len(out) > most:
        cut = set(sorted(range(1, len(out)), key=lambda i: out[i - 1][1] - out[i][0])[: most - 1])
        merged = [out[0]]
        for i in range(1, len(out)):
            if i in cut:
                merged.append(out[i])
            else:
                merged[-1][1] = out[i][1]
        out = merged
    return [tuple(r) for r in out]
