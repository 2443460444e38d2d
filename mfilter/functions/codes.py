"""Codes of counters: plain binary, Elias codes and the family of steps codes, as expressions and as SQL."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Steps codes of the experiments: bits of payload per bucket.
STEPS = {"steps_0_0": (0, 0), "steps_0_0_1": (0, 0, 1), "steps_0_1_2": (0, 1, 2), "steps_1_2": (1, 2)}


def bit_length(c: Column) -> Column:
    """Bits of the plain binary form; at least one."""
    return F.length(F.bin(c))


def elias(n: Column) -> Column:
    """Delta code of n >= 1: the length of n in gamma code, then n without its leading 1."""
    b = F.bin(n)
    lb = F.bin(F.length(b))
    return F.concat(F.repeat(F.lit("0"), F.length(lb) - 1), lb, F.substr(b, F.lit(2)))


def elias_length(n: Column) -> Column:
    ln = F.length(F.bin(n))
    return 2 * F.length(F.bin(ln)) - 1 + ln - 1


def _buckets(widths: tuple[int, ...]) -> list[tuple[int, int, int]]:
    """(first value, number of ones before, payload bits); the values of the buckets follow each other from 0."""
    out, first = [], 0
    for i, w in enumerate(widths):
        out.append((first, i, w))
        first += 1 << w
    return out


def steps(c: Column, widths: tuple[int, ...], rebased: bool = False) -> Column:
    """Bucket j of 2^w values: j ones, a zero and w bits; beyond the buckets as many ones as there are buckets and the
    Elias code of the number (rebased: of what exceeds the buckets, plus one)."""
    end = sum(1 << w for w in widths)
    out = F.concat(F.lit("1" * len(widths)), elias(c - end + 1 if rebased else c))
    for first, ones, w in reversed(_buckets(widths)):
        code = F.lit("1" * ones + "0")
        if w:
            code = F.concat(code, F.lpad(F.bin(c - first), w, "0"))
        out = F.when(c < first + (1 << w), code).otherwise(out)
    return out


def steps_length(c: Column, widths: tuple[int, ...], rebased: bool = False) -> Column:
    end = sum(1 << w for w in widths)
    out = len(widths) + elias_length(c - end + 1 if rebased else F.greatest(c, F.lit(1)))
    for first, ones, w in reversed(_buckets(widths)):
        out = F.when(c < first + (1 << w), F.lit(ones + 1 + w)).otherwise(out)
    return out


# SQL ------------------------------------------------------------------------------------------------------------------


def bits_sql(c: str) -> str:
    return f"(CASE WHEN {c} = 0 THEN '0' ELSE ltrim(bin({c}), '0') END)"


def elias_sql(n: str) -> str:
    b = bits_sql(n)
    lb = bits_sql(f"length({b})")
    return f"(repeat('0', (length({lb}) - 1)::INT) || {lb} || substr({b}, 2))"


def steps_sql(c: str, widths: tuple[int, ...]) -> str:
    out = f"'{'1' * len(widths)}' || {elias_sql(f'greatest({c}, 1)')}"
    for first, ones, w in reversed(_buckets(widths)):
        code = f"'{'1' * ones}0'" + (f" || lpad({bits_sql(f'greatest({c} - {first}, 0)')}, {w}, '0')" if w else "")
        out = f"CASE WHEN {c} < {first + (1 << w)} THEN {code} ELSE {out} END"
    return f"({out})"


# Python, for packed blocks and tests ------------------------------------------------------------------------------------


def encode_elias(n: int) -> str:
    b = format(n, "b")
    lb = format(len(b), "b")
    return "0" * (len(lb) - 1) + lb + b[1:]


def decode_elias(bits: str, at: int = 0) -> tuple[int, int]:
    """(value, place after it)."""
    zeros = 0
    while bits[at + zeros] == "0":
        zeros += 1
    size = int(bits[at + zeros : at + 2 * zeros + 1], 2)
    at += 2 * zeros + 1
    return int("1" + bits[at : at + size - 1], 2), at + size - 1


def encode_steps(c: int, widths: tuple[int, ...]) -> str:
    for first, ones, w in _buckets(widths):
        if c < first + (1 << w):
            return "1" * ones + "0" + (format(c - first, "b").zfill(w) if w else "")
    return "1" * len(widths) + encode_elias(c)


def decode_steps(bits: str, widths: tuple[int, ...], at: int = 0) -> tuple[int, int]:
    for first, _, w in _buckets(widths):
        if bits[at] == "0":
            return first + (int(bits[at + 1 : at + 1 + w], 2) if w else 0), at + 1 + w
        at += 1
    return decode_elias(bits, at)
