"""Clearing and corrupting values for experiments, pre-cleaning, and rule checks."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from relmend.functions.keys import PRIME, uhash

CLEAR_SALT, CORRUPT_SALT, VALUE_SALTS = 11, 23, (101, 103)


def clear_values(df: DataFrame, share: float, key: str = "eid", attributes: tuple[str, ...] = ("born", "died"), salt: int = CLEAR_SALT) -> DataFrame:
    """All ``attributes`` of a share of the tuples become null; ``cleared`` marks them."""
    gone = uhash(F.col(key), salt) < share * PRIME
    return df.withColumn("cleared", gone).withColumns({a: F.when(~gone, F.col(a)) for a in attributes})


def wrong_value(value: Column, key: Column, salt: int, domain: int, kind: str = "uniform") -> Column:
    """A wrong value by kind: of the domain, a digit dropped, two digits swapped, or any number from -domain to 2 * domain."""
    digits = F.abs(value).cast("string")
    if kind == "uniform":
        return F.pmod(uhash(key, salt), F.lit(domain)).cast("long")
    if kind == "drop_digit":
        return F.coalesce(F.try_to_number(F.substring(digits, 2, 20), F.lit("9" * 18)).cast("long"), F.lit(0))
    if kind == "swap_digits":
        return F.concat(F.substring(digits, 2, 1), F.substring(digits, 1, 1), F.substring(digits, 3, 20)).cast("long")
    if kind == "arbitrary":
        return F.pmod(uhash(key, salt), F.lit(3 * domain)).cast("long") - domain
    raise ValueError(kind)


def corrupt_values(df: DataFrame, share: float, cleared: float, domain: int, key: str = "eid", attributes: tuple[str, ...] = ("born", "died"), kind: str = "uniform", salt: int = CORRUPT_SALT, salts: tuple[int, ...] = VALUE_SALTS) -> DataFrame:
    """Of a table cleared at ``cleared``, so many tuples get wrong values that ``share`` of all tuples are corrupt; ``corrupt`` marks them.

    Both values of a record change, and a missing one stays missing.
    """
    hit = (uhash(F.col(key), salt) < share / (1 - cleared) * PRIME) & ~F.col("cleared")
    wrong = {a: F.when(hit & F.col(a).isNotNull(), wrong_value(F.col(a), F.col(key), s, domain, kind)).otherwise(F.col(a)) for a, s in zip(attributes, salts, strict=False)}
    return df.withColumn("corrupt", hit).withColumns(wrong)


def truth(original: DataFrame, altered: DataFrame, key: str = "eid", attributes: tuple[str, ...] = ("born", "died")) -> DataFrame:
    """(nid, attr, actual, action) of the values that were known: cleared, corrupt or kept."""
    marks = altered.select(F.col(key).alias("_k"), "cleared", *(["corrupt"] if "corrupt" in altered.columns else []))
    action = F.when(F.col("cleared"), "cleared")
    action = action.when(F.col("corrupt"), "corrupt") if "corrupt" in altered.columns else action
    rows = original.join(marks, original[key] == marks["_k"]).withColumn("action", action.otherwise("kept"))
    each = F.explode(F.array(*[F.struct(F.lit(a).alias("attr"), F.col(a).cast("double").alias("actual")) for a in attributes]))
    return rows.select(F.col(key).alias("nid"), "action", each.alias("x")).select("nid", "x.attr", "x.actual", "action").where("actual is not null")


def plant_impossible(reading: DataFrame, share: float = 0.18, salt: int = 31) -> DataFrame:
    """A share of the readings gets an impossible value in its first or second attribute."""
    u = uhash(F.col("nid"), salt)
    hit = u < share * PRIME
    first = F.pmod(u, F.lit(2)) == 0
    return reading.withColumns({"a1": F.when(hit & first, 1e6).otherwise(F.col("a1")), "a2": F.when(hit & ~first, -4.0).otherwise(F.col("a2")), "planted": hit})


def preclean(df: DataFrame, ranges: Mapping[str, tuple[float, float]], key: tuple[str, ...], order: tuple[str, ...]) -> DataFrame:
    """Values outside their physical range become null, and of the rows of a key the first in ``order`` stays."""
    fixed = df.withColumns({a: F.when(F.col(a).between(*r), F.col(a)) for a, r in ranges.items()})
    return fixed.withColumn("_r", F.row_number().over(Window.partitionBy(*key).orderBy(*order))).where("_r = 1").drop("_r")


def rule_violations(df: DataFrame, rules: Mapping[str, str]) -> DataFrame:
    """(rule, n): rows that break each rule; a rule over a null is not broken."""
    counts = df.agg(*[F.count_if(~F.expr(r)).alias(name) for name, r in rules.items()])
    return counts.select(F.explode(F.create_map(*[x for name in rules for x in (F.lit(name), F.col(f"`{name}`"))])).alias("rule", "n"))


def trusted_subset(variables: DataFrame, n_attributes: int = 2) -> DataFrame:
    """(eid): tuples all of whose values are known and unflagged."""
    return variables.groupBy(F.col("nid").alias("eid")).agg(F.count_if(F.col("initial").isNotNull() & ~F.col("suspect")).alias("fine")).where(F.col("fine") == n_attributes).select("eid")
