"""Linear orders of lattice positions, as Column expressions inside code generation.

The planar Hilbert curve is a machine of four states: a state and one bit of each coordinate give a digit
of the key and the next state. The steps are unrolled over small constant tables that are built from the
curve's rule; other curves are bit arithmetic. Keys of n dimensions take an Arrow function.
"""

from __future__ import annotations

from functools import cache

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def _turn(x: int, y: int, flip: bool, swap: bool) -> tuple[int, int]:
    if flip:
        x, y = 1 - x, 1 - y
    return (y, x) if swap else (x, y)


@cache
def hilbert_tables() -> tuple[list[int], list[int]]:
    """(digit, next state) by state * 4 + 2 * xbit + ybit; a state is flip * 2 + swap."""
    digit, state = [], []
    for s in range(4):
        flip, swap = bool(s & 2), bool(s & 1)
        for q in range(4):
            a, b = _turn(q >> 1, q & 1, flip, swap)
            digit.append(3 * a ^ b)
            # within the quadrants of y = 0 the curve is mirrored on a diagonal
            f, w = (flip, swap)
            if b == 0:
                f, w = (flip ^ (a == 1), not swap)
            state.append(2 * f + w)
    return digit, state


def hilbert2d(x: Column, y: Column, bits: int) -> Column:
    """The key of (x, y) on the Hilbert curve of 2**bits positions a side."""
    digit, state = (F.array(*map(F.lit, t)) for t in hilbert_tables())
    key, now = F.lit(0).cast("long"), F.lit(0)
    for b in range(bits - 1, -1, -1):
        pick = now * 4 + F.shiftright(x, b).bitwiseAND(1).cast("int") * 2 + F.shiftright(y, b).bitwiseAND(1).cast("int") + 1
        key = key * 4 + F.element_at(digit, pick)
        now = F.element_at(state, pick)
    return key


def hilbert2d_inverse(key: Column, bits: int) -> Column:
    """struct(x, y) of a key."""
    digit, state = hilbert_tables()
    back = [next(q for q in range(4) if digit[4 * s + q] == d) for s in range(4) for d in range(4)]
    after = [state[4 * s + back[4 * s + d]] for s in range(4) for d in range(4)]
    quad, turn = F.array(*map(F.lit, back)), F.array(*map(F.lit, after))
    x, y, now = F.lit(0).cast("long"), F.lit(0).cast("long"), F.lit(0)
    for b in range(bits - 1, -1, -1):
        pick = now * 4 + F.shiftright(key, 2 * b).bitwiseAND(3).cast("int") + 1
        q = F.element_at(quad, pick)
        x, y, now = x * 2 + F.shiftright(q, 1), y * 2 + q.bitwiseAND(1), F.element_at(turn, pick)
    return F.struct(x.alias("x"), y.alias("y"))


def zorder(coords: list[Column], bits: int) -> Column:
    """Bits interleaved, the first coordinate's the higher ones."""
    n, key = len(coords), F.lit(0).cast("long")
    for b in range(bits):
        for i, c in enumerate(coords):
            key = key + F.shiftleft(F.shiftright(c, b).bitwiseAND(1).cast("long"), b * n + n - 1 - i)
    return key


def gray(coords: list[Column], bits: int) -> Column:
    """C4: the place of the interleaved code in the reflected Gray sequence (prefix exclusive-or)."""
    key, shift = zorder(coords, bits), 1
    while shift < bits * len(coords):
        key = key.bitwiseXOR(F.shiftright(key, shift))
        shift *= 2
    return key


def rowmajor(x: Column, y: Column, bits: int) -> Column:
    """Row after row."""
    return F.shiftleft(y.cast("long"), bits) + x


def snake(x: Column, y: Column, bits: int) -> Column:
    """Row after row, every second one backwards."""
    return F.shiftleft(y.cast("long"), bits) + F.when(y % 2 == 0, x).otherwise((1 << bits) - 1 - x)


def scattered(x: Column, y: Column, bits: int) -> Column:
    """An order without locality, from a hash."""
    return F.xxhash64(x.cast("long"), y.cast("long")).bitwiseAND((1 << 62) - 1)


def planar(name: str, x: Column, y: Column, bits: int) -> Column:
    """A planar curve by name."""
    if name in ("zorder", "gray"):
        return {"zorder": zorder, "gray": gray}[name]([x, y], bits)
    return {"hilbert": hilbert2d, "rowmajor": rowmajor, "snake": snake, "random": scattered}[name](x, y, bits)


def quantise(value: Column, lo: int, hi: int, bits: int) -> Column:
    """Integer coordinates lo..hi onto 2**bits positions, by whole division."""
    return F.call_function("div", F.shiftleft(value.cast("long") - lo, bits), F.lit(hi - lo + 1).cast("long"))


def hilbert_keys(points: np.ndarray, bits: int) -> np.ndarray:
    """Keys of integer points (rows) in any number of dimensions, bits * dimensions up to 62: undo the
    turns from the highest bit down, take the Gray decoding over dimensions, interleave."""
    x = points.T.astype(np.int64).copy()
    n = len(x)
    for b in range(bits - 1, 0, -1):
        q, low = 1 << b, (1 << b) - 1
        for i in range(n):
            on = (x[i] & q) != 0
            swap = np.where(on, 0, (x[0] ^ x[i]) & low)
            x[0] = np.where(on, x[0] ^ low, x[0] ^ swap)
            x[i] ^= swap
    for i in range(1, n):
        x[i] ^= x[i - 1]
    fix = np.zeros_like(x[0])
    for b in range(bits - 1, 0, -1):
        fix ^= np.where(x[n - 1] & (1 << b), (1 << b) - 1, 0)
    x ^= fix
    key = np.zeros_like(x[0])
    for b in range(bits - 1, -1, -1):
        for i in range(n):
            key = key << 1 | (x[i] >> b & 1)
    return key


def hilbert_nd(coords: list[Column], bits: int) -> Column:
    """Keys of n dimensions, by an Arrow batch function."""
    if bits * len(coords) > 62:
        raise ValueError("a key of 64 bits is too narrow")

    @F.pandas_udf("long")
    def key(*cols):
        import pandas as pd

        return pd.Series(hilbert_keys(np.column_stack([c.to_numpy() for c in cols]), bits))

    return key(*[c.cast("long") for c in coords])
