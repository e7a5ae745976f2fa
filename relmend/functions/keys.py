"""Keys and draws that Spark and SQL compute alike."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

PRIME = 2147483647


def uhash(key: Column, salt: int) -> Column:
    """A whole number in [0, PRIME) drawn by key and salt; 64-bit arithmetic never overflows."""
    p = F.lit(PRIME).cast("long")
    a = F.array((F.pmod(key.cast("long"), p) * 48271 + salt) % p)
    b = F.transform(a, lambda x: (x * x + 31 * x + salt) % p)  # a lambda's variable is worked out once
    return F.transform(b, lambda x: (x * x + 17 * x + 5) % p)[0]


def uhash_int(key: int, salt: int) -> int:
    a = ((key % PRIME) * 48271 + salt) % PRIME
    b = (a * a + 31 * a + salt) % PRIME
    return (b * b + 17 * b + 5) % PRIME


def uhash_sql(key: str, salt: int) -> str:
    a = f"((CAST({key} AS BIGINT) % {PRIME}) * 48271 + {salt}) % {PRIME}"
    return f"(list_transform([{a}], lambda a: (((a * a + 31 * a + {salt}) % {PRIME}) * ((a * a + 31 * a + {salt}) % {PRIME}) + 17 * ((a * a + 31 * a + {salt}) % {PRIME}) + 5) % {PRIME})[1])"


def pack_key(columns: Sequence[str], bits: Sequence[int]) -> Column:
    """One long of several whole-number columns, the first in the highest bits. The widths must hold the values."""
    if sum(bits) > 63 or len(bits) != len(columns):
        raise ValueError("widths do not fit a long")
    out = F.lit(0).cast("long")
    for name, width in zip(columns, bits, strict=True):
        out = F.shiftleft(out, width).bitwiseOR(F.col(name).cast("long"))
    return out


def unpack_key(key: Column, bits: Sequence[int]) -> list[Column]:
    out, shift = [], 0
    for width in reversed(bits):
        out.append(F.shiftright(key, shift).bitwiseAND(F.lit((1 << width) - 1)))
        shift += width
    return out[::-1]


def hash_key(columns: Sequence[str]) -> Column:
    """A long for keys of any type; equal keys agree, others may meet with odds of 2^-64 a pair."""
    return F.xxhash64(*columns)


def map_key(df: DataFrame, columns: Sequence[str], name: str = "nid") -> DataFrame:
    """A table of the distinct keys with dense numbers from 0 in their order. One task orders the distinct keys: use it where they are few."""
    return df.select(*columns).distinct().withColumn(name, F.row_number().over(Window.orderBy(*columns)).cast("long") - 1)
