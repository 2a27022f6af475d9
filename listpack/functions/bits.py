"""Bit lengths and code lengths as column expressions; all exact, none through floating point."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

# Block lengths that the packed and the bit-length encoder may use, and Simple9's and Simple16's layouts as (count, bits) runs.
PLAIN_LENS = (1, 2, 4, 6, 8, 12, 16, 32)
RESID_LENS = (1, 2, 4, 8, 12, 16, 32, 64)
SIMPLE9 = (((28, 1),), ((14, 2),), ((9, 3),), ((7, 4),), ((5, 5),), ((4, 7),), ((3, 9),), ((2, 14),), ((1, 28),))
SIMPLE16 = (
    ((28, 1),), ((7, 2), (14, 1)), ((7, 1), (7, 2), (7, 1)), ((14, 1), (7, 2)), ((14, 2),), ((1, 4), (8, 3)), ((1, 3), (4, 4), (3, 3)), ((7, 4),),
    ((4, 5), (2, 4)), ((2, 4), (4, 5)), ((3, 6), (2, 5)), ((2, 5), (3, 6)), ((4, 7),), ((1, 10), (2, 9)), ((2, 14),), ((1, 28),),
)


def _col(c) -> Column:
    return F.col(c) if isinstance(c, str) else c


def blen(c) -> Column:
    """Bits of the binary form of an integer of 1 or more."""
    return F.length(F.bin(_col(c))).cast("long")


def clog(c) -> Column:
    """Bits to store any of 1..x less one: 0 for x = 1."""
    c = _col(c)
    return F.when(c == 1, F.lit(0)).otherwise(blen(c - 1)).cast("long")


def minbin_bits(v, r) -> Column:
    """Bits of v in 0..r-1 in truncated binary, short codes for small values."""
    v, r = _col(v), _col(r)
    k = blen(r) - 1
    short = F.call_function("shiftleft", F.lit(1).cast("long"), (k + 1).cast("int")) - r
    return F.when(v < short, k).otherwise(k + 1)


def fixed_bits(c, width: int = 32) -> Column:
    return F.lit(width).cast("long") + _col(c) * 0


def unary_bits(c) -> Column:
    return _col(c).cast("long")


def gamma_bits(c) -> Column:
    return 2 * blen(c) - 1


def delta_bits(c) -> Column:
    n = blen(c)
    return n - 1 + 2 * blen(n) - 1


def zeta_bits(c, k: int = 3) -> Column:
    c = _col(c)
    h = F.floor((blen(c) - 1) / k).cast("long")
    low = F.call_function("shiftleft", F.lit(1).cast("long"), (h * k).cast("int"))
    size = low * (2**k - 1)
    return h + 1 + minbin_bits(c - low, size)


def golomb_bits(c, m) -> Column:
    c, m = _col(c), _col(m)
    q = F.floor((c - 1) / m).cast("long")
    return q + 1 + minbin_bits(c - 1 - q * m, m)


def rice_bits(c, r) -> Column:
    c, r = _col(c), _col(r)
    return F.shiftright(c - 1, 0) * 0 + F.call_function("shiftright", c - 1, r.cast("int")) + 1 + r


def vbyte_bits(c) -> Column:
    n = clog(c)
    return 8 * F.greatest(F.lit(1).cast("long"), F.floor((n + 6) / 7).cast("long"))


def fixed_set_bits(c, lens=PLAIN_LENS) -> Column:
    """3 bits for an allowed length, null for any other."""
    return F.when(_col(c).isin(*lens), F.lit(3).cast("long"))


def field_bits(max_value) -> Column:
    """Width of the field that holds a block's bit width, for values up to max_value."""
    b = clog(max_value)
    return F.when(b == 0, F.lit(0).cast("long")).otherwise(blen(b))


def block_cost(b, k, m1_bits: Column, m2_bits: Column) -> Column:
    """Bits of one block: its width and length fields and k values of b bits."""
    return m1_bits + m2_bits + _col(k) * _col(b)


CODES = {"unary": unary_bits, "gamma": gamma_bits, "delta": delta_bits, "zeta3": zeta_bits, "vbyte": vbyte_bits}
