"""Four-wise independent functions over the field of 2^61 - 1 elements, in built-in expressions.

Products of two field elements are formed from 31- and 30-bit limbs, so no intermediate leaves a signed
64-bit integer. A cubic polynomial is evaluated as a chain of projections: as one nested expression it
would repeat its argument at every level.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import SLICE, SketchSpec

PRIME = (1 << 61) - 1
LOW31 = (1 << 31) - 1
LOW30 = (1 << 30) - 1


# --- plain integers (driver, tests) --------------------------------------------------------------


def coefficients(seed: int, purpose: str) -> tuple[int, int, int, int]:
    """Four field elements from a seed, highest degree first; the leading one is not zero."""
    out, i = [], 0
    while len(out) < 4:
        x = int.from_bytes(hashlib.sha256(f"{seed}|{purpose}|{i}".encode()).digest()[:8], "big") >> 3
        i += 1
        if x < PRIME and (out or x):
            out.append(x)
    return tuple(out)


def group_coefficients(spec: SketchSpec) -> tuple[int, ...]:
    return coefficients(spec.seed, "group")


def sign_coefficients(spec: SketchSpec, row: int, part: int) -> tuple[int, ...]:
    return coefficients(spec.seed, f"sign:{row}:{part}")


def poly_int(key: int, coeffs) -> int:
    value = 0
    for c in coeffs:
        value = (value * key + c) % PRIME
    return value


def sign_int(value: int, bit: int) -> int:
    return 1 - 2 * (value >> bit & 1)


# --- columns -------------------------------------------------------------------------------------


def fold_key(*cols, kind: str = "int") -> Column:
    """Any element as a field element, never null (null elements are dropped before).

    A column that could be null would make every join on the group infer a null test, which Catalyst
    pushes to the scan with the whole polynomial written out.

    ``int``: a whole number modulo the prime. ``md5``: 60 bits of md5 of the text (several columns are
    joined by an unprintable separator). ``xx64``: 64-bit xxHash modulo the prime, the fastest for text.
    """
    cols = [F.col(c) if isinstance(c, str) else c for c in cols]
    if kind == "int":
        if len(cols) != 1:
            raise ValueError("an int key has one column")
        return F.coalesce(F.pmod(cols[0].cast("long"), F.lit(PRIME)), F.lit(0).cast("long"))
    if kind == "md5":
        text = cols[0].cast("string") if len(cols) == 1 else F.concat_ws("\x1f", *[c.cast("string") for c in cols])
        return F.coalesce(F.conv(F.substring(F.md5(text.cast("binary")), 1, 15), 16, 10).cast("long"), F.lit(0).cast("long"))
    if kind == "xx64":
        return F.coalesce(F.pmod(F.xxhash64(*cols), F.lit(PRIME)), F.lit(0).cast("long"))
    raise ValueError(f"unknown kind of key: {kind}")


def mulmod_stage(df: DataFrame, a: str, b: str, out: str, add=0) -> DataFrame:
    """``out`` = (a * b + add) mod 2^61-1 for field elements, in three projections."""
    t = [f"_{out}_{x}" for x in ("a1", "a0", "b1", "b0", "hi", "mid", "lo", "sum")]
    a1, a0, b1, b0, hi, mid, lo, total = t
    df = df.withColumns({a1: F.shiftright(a, 31), a0: F.col(a).bitwiseAND(F.lit(LOW31)), b1: F.shiftright(b, 31), b0: F.col(b).bitwiseAND(F.lit(LOW31))})
    df = df.withColumns({hi: F.col(a1) * F.col(b1), mid: F.col(a1) * F.col(b0) + F.col(a0) * F.col(b1), lo: F.col(a0) * F.col(b0)})
    # 2^62 = 2, and the middle term's upper bits come down by 2^61 = 1
    df = df.withColumn(total, F.col(hi) * 2 + F.shiftright(mid, 30) + F.shiftleft(F.col(mid).bitwiseAND(F.lit(LOW30)), 31) + F.col(lo).bitwiseAND(F.lit(PRIME)) + F.shiftright(lo, 61))
    add = add if isinstance(add, Column) else F.lit(add).cast("long")
    return df.withColumn(out, F.pmod(F.col(total).bitwiseAND(F.lit(PRIME)) + F.shiftright(total, 61) + add, F.lit(PRIME))).drop(*t)


def with_poly4(df: DataFrame, key: str, coeffs, out: str) -> DataFrame:
    """``out``: a cubic polynomial of ``key``; coefficients are integers or columns, highest first."""
    lead, *rest = [c if isinstance(c, Column) else F.lit(c).cast("long") for c in coeffs]
    df = df.withColumn(f"_{out}_0", lead)
    last = f"_{out}_0"
    for i, c in enumerate(rest, 1):
        step = out if i == len(rest) else f"_{out}_{i}"
        df = mulmod_stage(df, last, key, step, c).drop(last)
        last = step
    return df


def sign_column(value, bit: int) -> Column:
    """+1 or -1 from one bit of a polynomial value."""
    return (F.lit(1) - F.shiftright(value, bit).bitwiseAND(F.lit(1).cast("long")) * 2).cast("long")


def with_group(df: DataFrame, key: str, spec: SketchSpec, out: str = "grp") -> DataFrame:
    """``out``: the group of a key, never null, for the reason given at ``fold_key``."""
    df = with_poly4(df, key, group_coefficients(spec), "_gv")
    return df.withColumn(out, F.coalesce(F.pmod("_gv", F.lit(spec.groups)).cast("int"), F.lit(0))).drop("_gv")


def with_signs(df: DataFrame, key: str, spec: SketchSpec) -> tuple[DataFrame, list[Column]]:
    """Adds one column a polynomial and returns the sign of every counter as a column over them."""
    signs = []
    for row in range(spec.rows):
        for part in range(spec.slices):
            name = f"_s{row}_{part}"
            df = with_poly4(df, key, sign_coefficients(spec, row, part), name)
            signs += [sign_column(name, bit) for bit in range(min(SLICE, spec.width - part * SLICE))]
    return df, signs
