"""Cost and accuracy of a run: error, spread, detection, coverage, convergence and size."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _judged(variables: DataFrame, truth: DataFrame) -> DataFrame:
    return truth.join(variables, ["nid", "attr"])


def error(variables: DataFrame, truth: DataFrame, actions: tuple[str, ...] = ("cleared",), rolled: bool = False) -> DataFrame:
    """(attr, mae, sd, n) over altered values with an inferred distribution; ``rolled`` adds a row for all attributes (null)."""
    rows = _judged(variables, truth).where(F.col("action").isin(*actions) & F.col("mean").isNotNull())
    by = rows.rollup("attr") if rolled else rows.groupBy("attr")
    return by.agg(F.avg(F.abs(F.col("mean") - F.col("actual"))).alias("mae"), F.avg("sd").alias("sd"), F.count("*").alias("n"))


def detection(variables: DataFrame, truth: DataFrame) -> DataFrame:
    """One row over known values: tp, fp, fn, tn, accuracy, precision, recall, f1, and the accuracy of flagging nothing."""
    rows = _judged(variables, truth).where("initial is not null").select((F.col("action") == "corrupt").alias("bad"), "suspect")
    c = rows.agg(F.count_if(F.expr("bad and suspect")).alias("tp"), F.count_if(F.expr("not bad and suspect")).alias("fp"), F.count_if(F.expr("bad and not suspect")).alias("fn"), F.count_if(F.expr("not bad and not suspect")).alias("tn"))
    n = F.col("tp") + F.col("fp") + F.col("fn") + F.col("tn")
    ratio = lambda a, b: F.try_divide(a, b)
    return c.select("tp", "fp", "fn", "tn", ratio(F.col("tp") + F.col("tn"), n).alias("accuracy"), ratio(F.col("tp"), F.col("tp") + F.col("fp")).alias("precision"), ratio(F.col("tp"), F.col("tp") + F.col("fn")).alias("recall"), ratio(2 * F.col("tp"), 2 * F.col("tp") + F.col("fp") + F.col("fn")).alias("f1"), ratio(F.col("fp") + F.col("tn"), n).alias("flag_none"))


def flag_none(variables: DataFrame) -> DataFrame:
    return variables.withColumn("suspect", F.lit(False))


def coverage(variables: DataFrame, truth: DataFrame) -> DataFrame:
    """(attr, missing, inferred, covered): cleared values, those with a distribution, and those whose truth lies in the interval."""
    rows = _judged(variables, truth).where("action = 'cleared'")
    return rows.groupBy("attr").agg(F.count("*").alias("missing"), F.count_if(F.col("mean").isNotNull()).alias("inferred"), F.count_if(F.col("actual").between(F.col("low"), F.col("high"))).alias("covered"))


def flagged_share(variables: DataFrame) -> DataFrame:
    known = variables.where("initial is not null")
    return known.groupBy("attr").agg(F.avg(F.col("suspect").cast("int")).alias("share"), F.count("*").alias("n"))


def profile_missing(entity: DataFrame) -> DataFrame:
    """One row: n, n_born, n_died, n_both."""
    return entity.agg(F.count("*").alias("n"), F.count("born").alias("n_born"), F.count("died").alias("n_died"), F.count_if(F.col("born").isNotNull() & F.col("died").isNotNull()).alias("n_both"))


def state_bytes(variables: DataFrame) -> DataFrame:
    """Bytes of the distributions held, in all and at most in one variable."""
    size = F.coalesce(F.size("mass"), F.lit(0)) * 8 + 16
    return variables.agg(F.sum(size).alias("bytes"), F.max(size).alias("largest"))


def history_rows(spark, history: list[dict]) -> DataFrame:
    return spark.createDataFrame([tuple(int(h[k]) for k in ("round", "updates", "flags_set", "flags_cleared", "worked_on")) for h in history], "round int, updates long, flags_set long, flags_cleared long, worked_on long")


def crossover(method: list[tuple[float, float]], mean_imputer: list[tuple[float, float]]) -> float | None:
    """The first level (level, error) at which the mean imputer's error is not larger."""
    other = dict(mean_imputer)
    return next((level for level, e in sorted(method) if other.get(level, float("inf")) <= e), None)
