"""Bit expressions on codes: layers, slot addresses, prefixes, common prefixes,
interleaved keys, and the two masks of a box against a node. Layer z looks at the
z-th bit of every dimension, counted from the most significant of ``w``."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F


def _col(c) -> Column:
    return F.col(c) if isinstance(c, str) else c


def _call(name: str, *args) -> Column:
    return F.call_function(name, *args)


def bit_length(x: Column) -> Column:
    """Number of bits of an unsigned long. The logarithm is taken of 32-bit halves
    plus one half, where rounding cannot reach the next whole number."""
    n = lambda y: (F.floor(F.log2(y.cast("double") + 0.5)) + 1).cast("int")
    # zero: log2(0.5) + 1 = 0
    return F.when(F.shiftrightunsigned(x, 32) != 0, n(F.shiftrightunsigned(x, 32)) + 32).otherwise(n(x.bitwiseAND(F.lit(0xFFFFFFFF))))


def differing(a: list, b: list) -> Column:
    """Bits at which two points differ in any dimension."""
    out = None
    for x, y in zip(a, b):
        d = _col(x).bitwiseXOR(_col(y))
        out = d if out is None else out.bitwiseOR(d)
    return out


def lcp(a: list, b: list, w: int) -> Column:
    """Layers that two points share from the top."""
    return F.lit(w) - bit_length(differing(a, b))


def prefix(code, layer, w: int) -> Column:
    """The first ``layer`` bits of a code."""
    z = F.lit(layer) if isinstance(layer, int) else _col(layer)
    return F.when(z <= 0, F.lit(0).cast("long")).otherwise(_call("shiftrightunsigned", _col(code), (F.lit(w) - z).cast("int")))


def stem(code, layer, w: int) -> Column:
    """The first ``layer`` bits of a code and, before them, whatever bits it has
    above its ``w``: none, if the width holds it."""
    if w == 64:
        return prefix(code, layer, w)
    z = F.lit(layer) if isinstance(layer, int) else _col(layer)
    return _call("shiftrightunsigned", _col(code), (F.lit(w) - z).cast("int"))


def above(codes: list, w: int) -> list[Column]:
    """The bits of codes above their ``w``. Points with other bits there share no layer
    but the root's, so keys order points by these first."""
    return [stem(c, 0, w) for c in codes] if w < 64 else []


def address(codes: list, layer, w: int) -> Column:
    """Slot number in a node at ``layer``: one bit of each dimension, the first
    dimension most significant."""
    z, k = F.lit(layer) if isinstance(layer, int) else _col(layer), len(codes)
    if k > 62:
        raise ValueError("slot numbers of more than 62 bits need binary addresses")
    terms = [F.shiftleft(_call("shiftrightunsigned", _col(c), (F.lit(w - 1) - z).cast("int")).bitwiseAND(F.lit(1).cast("long")), k - 1 - i) for i, c in enumerate(codes)]
    out = terms[0]
    for t in terms[1:]:
        out = out.bitwiseOR(t)
    return out


def zkey_long(codes: list, w: int) -> Column:
    """Interleaved key as a long, for k*w of 62 at most: pure expressions."""
    k = len(codes)
    if k * w > 62:
        raise ValueError("k*w above 62: use zkey_binary")
    out = None
    for i, c in enumerate(codes):
        for b in range(w):
            # bit b of this dimension moves from place b to place b*k + (k-1-i)
            bit, up = _col(c).bitwiseAND(F.lit(1 << b).cast("long")), b * (k - 1) + (k - 1 - i)
            t = F.shiftleft(bit, up) if up else bit
            out = t if out is None else out.bitwiseOR(t)
    return out


def interleave(matrix: np.ndarray, w: int) -> np.ndarray:
    """Rows of k unsigned codes (as int64 bits) to rows of interleaved key bytes."""
    n, k = matrix.shape
    bits = np.unpackbits(np.ascontiguousarray(matrix).astype(">i8").view(np.uint8).reshape(n, k, 8), axis=2)[:, :, 64 - w :]
    return np.packbits(bits.transpose(0, 2, 1).reshape(n, k * w), axis=1)


def deinterleave(keys: np.ndarray, k: int, w: int) -> np.ndarray:
    n = len(keys)
    bits = np.unpackbits(keys, axis=1)[:, : k * w].reshape(n, w, k).transpose(0, 2, 1)
    full = np.zeros((n, k, 64), np.uint8)
    full[:, :, 64 - w :] = bits
    return np.packbits(full, axis=2).reshape(n, k, 8).view(">i8").reshape(n, k).astype(np.int64)


def zkey_binary(codes: list, w: int) -> Column:
    """Interleaved key as bytes of unsigned order, for any k and w: one vectorised
    Arrow call. Signed 64-bit codes have their top bit flipped."""

    @F.pandas_udf("binary")
    def keys(*cols: pd.Series) -> pd.Series:
        m = np.stack([c.to_numpy(np.int64) for c in cols], axis=1) if len(cols[0]) else np.zeros((0, len(cols)), np.int64)
        if w == 64:
            m = m ^ np.int64(-(1 << 63))
        rows = interleave(m, w)
        return pd.Series([r.tobytes() for r in rows])

    return keys(*[_col(c) for c in codes])


def zkey(codes: list, w: int) -> Column:
    return zkey_long(codes, w) if len(codes) * w <= 62 else zkey_binary(codes, w)


def from_zkey_long(key, k: int, w: int) -> list[Column]:
    """Codes of an interleaved long."""
    out = []
    for i in range(k):
        code = None
        for b in range(w):
            t = F.shiftleft(F.shiftright(_col(key), b * k + (k - 1 - i)).bitwiseAND(F.lit(1).cast("long")), b)
            code = t if code is None else code.bitwiseOR(t)
        out.append(code)
    return out


def zkey_string(codes: list, w: int) -> Column:
    """Interleaved bits as text; a slow reference for the other two. All three take
    the low ``w`` bits of a code."""
    padded = [F.substring(F.lpad(F.bin(_col(c)), 64, "0"), 65 - w, w) for c in codes]
    return F.concat(*[F.substring(p, b + 1, 1) for b in range(w) for p in padded])


def masks(prefixes: list, layer, lows: list, highs: list, w: int, form: str = "midpoint") -> tuple[Column, Column]:
    """(m_L, m_U) of a box against nodes of unsigned codes below 2^62. A bit of
    m_L is set where the box begins in the node's upper half, a bit of m_U where
    it reaches into the upper half. ``form='corner'`` compares with the node's own
    corners instead, which loses slots and serves as the counter-example."""
    z, k = F.lit(layer) if isinstance(layer, int) else _col(layer), len(prefixes)
    low_mask = high_mask = F.lit(0).cast("long")
    for i, (p, lo, hi) in enumerate(zip(prefixes, lows, highs)):
        rest = (F.lit(w) - z).cast("int")
        corner = _call("shiftleft", _col(p), rest)
        middle = corner + _call("shiftleft", F.lit(1).cast("long"), rest - 1)
        top = corner + _call("shiftleft", F.lit(1).cast("long"), rest) - 1
        begins, reaches = (lo >= middle, hi >= middle) if form == "midpoint" else (lo > corner, hi >= top)
        low_mask = low_mask.bitwiseOR(F.when(begins, F.lit(1 << (k - 1 - i)).cast("long")).otherwise(F.lit(0).cast("long")))
        high_mask = high_mask.bitwiseOR(F.when(reaches, F.lit(1 << (k - 1 - i)).cast("long")).otherwise(F.lit(0).cast("long")))
    return low_mask, high_mask


def slot_ok(h, m_low, m_high, form: str = "fixed") -> Column:
    """True for slots that may hold points of the box: all bits of m_L, none
    outside m_U. ``form='printed'`` takes both tests as AND, the counter-example."""
    h, lo, hi = _col(h), _col(m_low), _col(m_high)
    first = h.bitwiseOR(lo) == h if form == "fixed" else h.bitwiseAND(lo) == h
    return first & (h.bitwiseAND(hi) == h)


def next_slot(h, m_low, m_high) -> Column:
    """The next slot after ``h`` that :func:`slot_ok` allows."""
    h, lo, hi = _col(h), _col(m_low), _col(m_high)
    return ((h.bitwiseOR(F.bitwise_not(hi)) + 1).bitwiseAND(hi)).bitwiseOR(lo)


def deposit(n, mask, k: int) -> Column:
    """The low bits of ``n`` laid out at the set bits of ``mask`` (``k`` bits), lowest
    first."""
    one = F.lit(1).cast("long")
    step = lambda a, b: F.struct(
        a["out"].bitwiseOR(_call("shiftleft", _call("shiftrightunsigned", _col(mask), b).bitwiseAND(one).bitwiseAND(a["rest"]), b)).alias("out"),
        F.when(_call("shiftrightunsigned", _col(mask), b).bitwiseAND(one) == 1, _call("shiftrightunsigned", a["rest"], F.lit(1))).otherwise(a["rest"]).alias("rest"),
    )
    start = F.struct(F.lit(0).cast("long").alias("out"), _col(n).cast("long").alias("rest"))
    return F.aggregate(F.sequence(F.lit(0), F.lit(k - 1)), start, step)["out"]
