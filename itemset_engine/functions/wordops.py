"""Bit-vector arithmetic on 64-bit words, as Column expressions and as numpy kernels.

Three ways to count ones: ``table`` looks each byte up, ``arith`` adds neighbouring fields with shifts
and masks, ``native`` uses the instruction.  All agree on every word, the sign bit included.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

BYTE_ONES = np.array([bin(b).count("1") for b in range(256)], np.uint8)
_M1, _M2, _M4 = 0x5555555555555555, 0x3333333333333333, 0x0F0F0F0F0F0F0F0F
METHODS = ("table", "arith", "native")


def and_words_np(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.bitwise_and(a, b)


def popcount_np(words: np.ndarray, method: str = "native") -> np.ndarray:
    """Ones per word of an array of np.uint64."""
    if method == "native":
        return np.bitwise_count(words).astype(np.int64)
    if method == "table":
        shape = words.shape
        return BYTE_ONES[np.ascontiguousarray(words).view(np.uint8)].reshape(*shape, 8).sum(-1, dtype=np.int64)
    if method == "arith":
        u = np.uint64
        x = words - ((words >> u(1)) & u(_M1))
        x = (x & u(_M2)) + ((x >> u(2)) & u(_M2))
        x = (x + (x >> u(4))) & u(_M4)
        return ((x * u(0x0101010101010101)) >> u(56)).astype(np.int64)
    raise ValueError(f"popcount method {method!r}")


def pad_words(bits: np.ndarray) -> np.ndarray:
    """0/1 rows packed into little-endian words; the last word is filled up with zeros."""
    width = -(-bits.shape[-1] // 64) * 64
    full = np.zeros((*bits.shape[:-1], width), np.uint8)
    full[..., : bits.shape[-1]] = bits
    return np.packbits(full, axis=-1, bitorder="little").view("<u8").astype(np.uint64)


def and_words(a: Column | str, b: Column | str) -> Column:
    """Word-wise AND of two ARRAY<BIGINT> of equal length."""
    return F.zip_with(a, b, lambda x, y: x.bitwiseAND(y))


def popcount_word(x: Column, method: str = "native") -> Column:
    if method == "native":
        return F.bit_count(x).cast("long")
    if method == "table":
        table = F.lit(BYTE_ONES.tolist())
        byte = lambda k: F.shiftrightunsigned(x, 8 * k).bitwiseAND(F.lit(255)).cast("int")
        out = F.get(table, byte(0))
        for k in range(1, 8):
            out = out + F.get(table, byte(k))
        return out.cast("long")
    if method == "arith":
        # Fields stay small enough that no sum leaves its field, so nothing overflows.
        fields = lambda y, shift, mask: y.bitwiseAND(F.lit(mask)) + F.shiftrightunsigned(y, shift).bitwiseAND(F.lit(mask))
        # The two highest bits are counted apart, so the sums never reach the sign.
        low = fields(x.bitwiseAND(F.lit(0x3FFFFFFFFFFFFFFF)), 1, _M1)
        quads = fields(low, 2, _M2)
        octets = fields(quads, 4, _M4)
        total = sum((F.shiftrightunsigned(octets, 8 * k).bitwiseAND(F.lit(255)) for k in range(1, 8)), octets.bitwiseAND(F.lit(255)))
        return (total + F.shiftrightunsigned(x, 62).bitwiseAND(F.lit(1)) + F.shiftrightunsigned(x, 63)).cast("long")
    raise ValueError(f"popcount method {method!r}")


def popcount(words: Column | str, method: str = "native") -> Column:
    """Ones in an ARRAY<BIGINT>."""
    return F.aggregate(words, F.lit(0).cast("long"), lambda acc, x: acc + popcount_word(x, method))
