"""Byte-level codecs, as size expressions on columns and as byte functions.

Zero-byte suppression keeps the non-zero low bytes of an integer and notes how many were removed
(3-bit mask: 0 to 4; 2-bit mask: 0 to 3, the lowest byte always stays). Variable-byte code stores 7
bits a byte, most significant block first; a set high bit says that more follow.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _col(c) -> Column:
    return F.col(c) if isinstance(c, str) else c


def data_bytes(c, width: int = 8) -> Column:
    """Bytes that remain of a non-negative integer without its leading zero bytes (0 for 0)."""
    c, out = _col(c), F.lit(0)
    for k in range(1, width + 1):
        out = F.when(c >= F.lit(1 << (8 * (k - 1))), k).otherwise(out) if k < 8 else F.when(c >= F.lit(1 << 56), 8).otherwise(out)
    return out


def leading_zero_bytes(c, width: int = 4) -> Column:
    return F.lit(width) - data_bytes(c, width)


def zbs_bits(c, mask: int = 3) -> Column:
    """Bits of zero-byte suppression of a 32-bit value, mask included."""
    stay = data_bytes(c, 4)
    return F.lit(mask) + 8 * (stay if mask == 3 else F.greatest(stay, F.lit(1)))


def varbyte_size(c) -> Column:
    """Bytes of variable-byte code."""
    c, out = _col(c), F.lit(1)
    for k in range(1, 9):
        out = F.when(c >= F.lit(1 << (7 * k)), k + 1).otherwise(out)
    return out


def zigzag(c) -> Column:
    """Signed to unsigned: 0, -1, 1, -2, ... become 0, 1, 2, 3, ..."""
    c = _col(c)
    return F.shiftleft(c, 1).bitwiseXOR(F.shiftright(c, 63))


def varbyte_encode(v: int) -> bytes:
    out = [v & 127]
    v >>= 7
    while v:
        out.append(v & 127 | 128)
        v >>= 7
    return bytes(reversed(out))


def varbyte_decode(data, at: int = 0) -> tuple[int, int]:
    """Value at ``at`` and the place after it."""
    v = 0
    while data[at] & 128:
        v = v << 7 | data[at] & 127
        at += 1
    return v << 7 | data[at], at + 1


def zigzag_int(v: int) -> int:
    return v << 1 if v >= 0 else (-v << 1) - 1


def unzigzag_int(v: int) -> int:
    return v >> 1 if not v & 1 else -(v + 1 >> 1)


def zbs_encode(v: int, mask: int = 3) -> str:
    """Bits of a 32-bit value under zero-byte suppression, as text."""
    stay = (v.bit_length() + 7) // 8
    if mask == 2:
        stay = max(stay, 1)
    return f"{4 - stay:0{mask}b}" + (f"{v:0{8 * stay}b}" if stay else "")


def zbs_decode(bits: str, mask: int = 3) -> int:
    stay = 4 - int(bits[:mask], 2)
    return int(bits[mask : mask + 8 * stay] or "0", 2)
