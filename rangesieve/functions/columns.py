"""Column functions: codes of keys, deterministic draws, projection, sizes of codes."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

P = 2_147_483_647  # 2^31 - 1: products of two residues stay below 2^62


def col(x: Column | str) -> Column:
    return F.col(x) if isinstance(x, str) else x


def div(a: Column, b: Column | int) -> Column:
    """Integer quotient, towards zero."""
    return F.call_function("div", a, b if isinstance(b, Column) else F.lit(b).cast("long"))


def once(value: Column) -> Column:
    """``value``, but never copied by the optimizer into filters above it: the condition always
    holds, and as it depends on the task, the column counts as not deterministic."""
    return F.when(F.spark_partition_id() >= 0, value)


def _power(n: int) -> int:
    """A multiplier of its own for each n: powers of a primitive root of P."""
    return pow(16_807, n, P)


def hash_constants(salt: int) -> tuple[int, int, int, int, int]:
    """Multipliers of the low half, the high half and the second round, and what each round adds."""
    return _power(4 * salt + 1), _power(4 * salt + 2), _power(4 * salt + 3), 7_919 * salt + 1, 104_729 * salt + 7


def mix(x: Column | str, salt: int) -> Column:
    """A draw in [0, P) from an integer: both halves of 31 bits under multipliers of the salt, the
    upper bits folded into the lower ones, and a second multiplication."""
    low, high, second, add, more = hash_constants(salt)
    x, p = col(x), F.lit(P).cast("long")
    t = F.pmod(x.bitwiseAND(p) * low + F.call_function("shiftright", x, F.lit(31)).bitwiseAND(p) * high + add, p)
    return F.pmod(t.bitwiseXOR(F.call_function("shiftright", t, F.lit(15))) * second + more, p)


def draw(x: Column | str, salt: int) -> Column:
    """A draw in [0, 2^61) from an integer."""
    return mix(x, 2 * salt).bitwiseAND(F.lit((1 << 30) - 1)) * F.lit(1 << 31) + mix(x, 2 * salt + 1)


def encode(x: Column, kind: str) -> Column:
    """An order-preserving bigint code of a column.

    ``int``, ``date`` and ``timestamp`` (microseconds) are exact, as is ``cents`` (two
    decimals); ``unsigned`` takes a decimal below 2^64 without its two lowest bits and
    ``string`` its first seven bytes: monotone, so a filter over codes has no false negative.
    """
    if kind == "int":
        return x.cast("bigint")
    if kind == "date":
        return F.unix_date(x).cast("bigint")
    if kind == "timestamp":
        return F.unix_micros(x.cast("timestamp"))
    if kind == "cents":
        return F.round(x * 100).cast("bigint")
    if kind == "unsigned":
        return div(x.cast("decimal(20,0)"), F.lit(4).cast("decimal(20,0)")) - F.lit(1 << 61)
    if kind == "string":
        return F.conv(F.rpad(F.hex(F.substring(x.cast("binary"), 1, 7)), 14, "0"), 16, 10).cast("bigint") - F.lit(1 << 55)
    raise ValueError(f"no code for {kind}")


def project(u: Column | str, beg: Column | str, end: Column | str, alpha: Column | str, offset: Column | str) -> Column:
    """Bit of a key: floor(alpha (u - beg) / (end - beg)), kept inside the segment, after ``offset``.

    Multiplies before it divides, in 64 bits where the product surely fits, else in decimals.
    """
    u, beg, end, alpha, offset = map(col, (u, beg, end, alpha, offset))
    span, step = end - beg, u - beg
    wide = div(alpha.cast("decimal(19,0)") * step.cast("decimal(19,0)"), span.cast("decimal(19,0)"))
    small = alpha <= div(F.lit((1 << 62) - 1), F.greatest(span, F.lit(1)))
    at = F.when(small, div(alpha * step, span)).otherwise(wide)
    return offset + F.least(F.greatest(at, F.lit(0)), alpha - 1)


def np_project(u: np.ndarray, beg: np.ndarray, end: np.ndarray, alpha: np.ndarray, offset: np.ndarray) -> np.ndarray:
    """The same for arrays."""
    step, span = u - beg, np.maximum(end - beg, 1)
    fast = (np.abs(step) <= span) & (alpha <= ((1 << 62) - 1) // span)
    at = alpha * np.where(fast, step, 0) // span
    for x in np.flatnonzero(~fast):
        at[x] = min(max(int(alpha[x]) * int(step[x]) // int(span[x]), -1), int(alpha[x]))
    return offset + np.clip(at, 0, alpha - 1)


def ef_universe(bits: Column, n: Column) -> Column:
    """The largest universe whose code for n sorted positions fits into ``bits``; 0 if none does.

    Below 2^61 in any case, which no span of keys exceeds.
    """
    n = F.greatest(n, F.lit(1).cast("long"))
    each, base = div(bits, n), n + F.pmod(bits, n)
    low = F.least(each - 2, F.lit(61) - F.length(F.bin(base)))
    return F.when((bits > 0) & (each >= 2), F.call_function("shiftleft", base, low.cast("int"))).otherwise(F.lit(0)).cast("long")


def ef_universe_of(bits: int, n: int) -> int:
    """The same on the driver, for one pair of numbers."""
    n = max(n, 1)
    each, base = bits // n, n + bits % n
    return base << min(each - 2, 61 - base.bit_length()) if bits > 0 and each >= 2 else 0


def ef_bits(n: Column, universe: Column) -> Column:
    """Bits of an Elias-Fano code: n low parts, and a unary high part of n + (universe >> low)."""
    ratio = div(F.greatest(universe, F.lit(1)), F.greatest(n, F.lit(1)))
    low = F.when(ratio >= 1, F.length(F.bin(ratio)) - 1).otherwise(0)
    return F.when(n > 0, n * low + n + F.call_function("shiftright", universe, low) + 1).otherwise(0).cast("long")


def lcp(a: Column | str, b: Column | str, width: int) -> Column:
    """Common leading bits of two non-negative codes of ``width`` bits."""
    x = col(a).bitwiseXOR(col(b))
    return F.when(x == 0, F.lit(width)).otherwise(F.lit(width) - F.length(F.bin(x)))
