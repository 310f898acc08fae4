"""Two hash families: `native` (fast, on the JVM) and `portable` (the same in any SQL engine)."""

from __future__ import annotations

import hashlib

from pyspark.sql import Column
from pyspark.sql import functions as F

P31 = (1 << 31) - 1  # prime modulus of the universal family; products of two residues fit in 62 bits


def h60_int(text: str) -> int:
    return int(hashlib.md5(text.encode()).hexdigest()[:15], 16)


def h60(value: Column) -> Column:
    """First 60 bits of md5 as a number."""
    return F.conv(F.substring(F.md5(value.cast("string").cast("binary")), 1, 15), 16, 10).cast("bigint")


def base_hash(value: Column, family: str = "native", seed: int = 0) -> Column:
    """Non-negative hash of a value, below 2^62 (native) or 2^60 (portable)."""
    if family == "portable":
        return h60(value)
    if family == "native":
        return F.shiftrightunsigned(F.xxhash64(value, F.lit(seed)), 2)
    raise ValueError(f"unknown hash family {family}")


def coefficients(k: int, seed: int = 1) -> list[tuple[int, int]]:
    """(a, c) of k members of the universal family."""
    return [(1 + h60_int(f"a:{i}:{seed}") % (P31 - 1), h60_int(f"c:{i}:{seed}") % P31) for i in range(k)]


def join_hash(values: Column, family: str = "native") -> Column:
    """Hash of an array of numbers: what a band or a slice is looked up by."""
    return F.xxhash64(values) if family == "native" else F.md5(F.array_join(values.cast("array<string>"), ",", "null").cast("binary"))
