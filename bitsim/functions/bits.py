"""Bit counting over 64-bit word columns."""

from __future__ import annotations

from functools import reduce
from operator import add

from pyspark.sql import Column
from pyspark.sql import functions as F


def _col(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def total(columns: list[Column]) -> Column:
    return reduce(add, columns)


def ones(words: list[Column | str]) -> Column:
    """Number of 1 bits; ``bit_count`` on BIGINT is one CPU instruction."""
    return total([F.bit_count(_col(w)) for w in words]).cast("int")


def common_ones(a: list[Column | str], b: list[Column | str]) -> Column:
    return total([F.bit_count(_col(x).bitwiseAND(_col(y))) for x, y in zip(a, b, strict=True)]).cast("int")


def either_ones(a: list[Column | str], b: list[Column | str]) -> Column:
    return total([F.bit_count(_col(x).bitwiseOR(_col(y))) for x, y in zip(a, b, strict=True)]).cast("int")


def ones_by_table(words: list[Column | str]) -> Column:
    """The same count through a 256-entry table, byte by byte (a check of :func:`ones`)."""
    table = F.array(*(F.lit(bin(b).count("1")) for b in range(256)))
    parts = []
    for w in words:
        for shift in range(0, 64, 8):
            byte = F.shiftrightunsigned(_col(w), shift).bitwiseAND(F.lit(255))
            parts.append(F.element_at(table, (byte + 1).cast("int")))
    return total(parts).cast("int")


def array_ones(words: Column | str) -> Column:
    """Ones of a portable ARRAY<BIGINT>."""
    return F.aggregate(_col(words), F.lit(0), lambda a, w: a + F.bit_count(w))


def array_positions(words: Column | str) -> Column:
    """Sorted positions of the 1 bits of an ARRAY<BIGINT>."""
    w = _col(words)
    every = F.transform(w, lambda x, i: F.transform(F.filter(F.sequence(F.lit(0), F.lit(63)), lambda b: F.getbit(x, b) == 1), lambda b: i * 64 + b))
    return F.flatten(every)
