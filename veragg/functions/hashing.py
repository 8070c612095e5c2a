"""Hashes of records and their levels, as column expressions that DuckDB can restate."""

from __future__ import annotations

import hashlib

from pyspark.sql import Column
from pyspark.sql import functions as F

TOP_LEVEL = 59  # of 60-bit hashes; the hash 0 has no set bit and goes there
PRIME31 = (1 << 31) - 1


def canon(*columns: Column | str) -> Column:
    """Canonical text of a record: parts joined by |. Nulls are \\N; pass money as cents and times as microseconds."""
    parts = [F.col(c) if isinstance(c, str) else c for c in columns]
    return F.concat_ws("|", *[F.coalesce(p.cast("string"), F.lit("\\N")) for p in parts])


def cents(value: Column) -> Column:
    """Fixed-point text of a double, equal in every engine."""
    return F.round(value * 100).cast("long")


def h60(salt: Column | str | int, key: Column) -> Column:
    """The first 60 bits of md5(salt:key)."""
    s = salt if isinstance(salt, Column) else F.lit(str(salt))
    return F.conv(F.substring(F.md5(F.concat(s.cast("string"), F.lit(":"), key)), 1, 15), 16, 10).cast("long")


def level(h: Column, top: int = TOP_LEVEL) -> Column:
    """Position of the lowest set bit; a level l has probability 2^-(l+1)."""
    return F.when(h == 0, F.lit(top)).otherwise(F.bit_count(h.bitwiseAND(-h) - 1)).cast("int")


def hash_text(salt: Column | str | int, key: Column) -> Column:
    """The 15 hex digits that h60 reads as a number."""
    s = salt if isinstance(salt, Column) else F.lit(str(salt))
    return F.substring(F.md5(F.concat(s.cast("string"), F.lit(":"), key)), 1, 15)


def text_level(digits: Column, top: int = TOP_LEVEL) -> Column:
    """level(h60) from the hex digits, without making the number: four for each trailing 0, and what the last other digit
    adds. Parsing the number costs ten times the rest."""
    kept = F.rtrim(digits, F.lit("0"))
    last = F.right(kept, F.lit(1))
    adds = F.when(last.isin("1", "3", "5", "7", "9", "b", "d", "f"), 0).when(last.isin("2", "6", "a", "e"), 1).when(last.isin("4", "c"), 2).otherwise(3)
    return F.when(kept == "", F.lit(top)).otherwise(4 * (15 - F.length(kept)) + adds).cast("int")


def one_bit(at: Column) -> Column:
    """The bitmap with the bit at a place."""
    return F.call_function("shiftleft", F.lit(1).cast("long"), at.cast("int"))


def bit_at(bitmap: Column, at: Column) -> Column:
    return F.call_function("shiftright", bitmap, at.cast("int")).bitwiseAND(F.lit(1).cast("long"))


def lowest_zero(bitmap: Column) -> Column:
    """How many low bits are set before the first clear one."""
    return F.bit_count(F.bitwise_not(bitmap).bitwiseAND(bitmap + 1) - 1).cast("int")


def affine_pair(instance: int) -> tuple[int, int]:
    """The multiplier (not 0) and the offset of one member of the affine family."""
    d = hashlib.md5(f"affine:{instance}".encode()).digest()
    return int.from_bytes(d[:8], "big") % (PRIME31 - 1) + 1, int.from_bytes(d[8:], "big") % PRIME31


def instance_level(instance: Column, key: Column, family: str, instances: int) -> Column:
    """The level of key under the instance's hash function."""
    if family == "md5":
        return text_level(hash_text(instance, key))
    if family == "xx":
        # An exclusive or with a constant keeps 60 bits; the hash is seeded by the instance.
        return level(F.xxhash64(instance.cast("long"), key).bitwiseAND(F.lit((1 << 60) - 1)))
    if family == "affine":
        pairs = [affine_pair(j) for j in range(instances)]
        a, b = F.array(*[F.lit(p[0]).cast("long") for p in pairs]), F.array(*[F.lit(p[1]).cast("long") for p in pairs])
        x = h60("x", key) % PRIME31
        return level((F.get(a, instance) * x + F.get(b, instance)) % PRIME31, 30)
    raise ValueError(f"no hash family {family!r}")
