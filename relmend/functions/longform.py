"""The same algebra on long tables (keys.., bin, mass), with DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

TAIL, DIGITS = 0.005, 9


def emit_points(evidence: DataFrame, hist: DataFrame, value: str, sign: int = 1, keep: tuple[str, ...] = ("nid",)) -> DataFrame:
    """Known values through a difference model: (keep.., bin, mass), bin = value + difference, or value - difference for sign -1.

    The model has a row per bin of the learning range, so it is broadcast; the evidence is not shuffled.
    """
    model = F.broadcast(hist.select(F.col("bin").alias("d"), F.col("p").alias("mass")))
    return evidence.where(F.col(value).isNotNull()).crossJoin(model).select(*keep, (F.col(value) + sign * F.col("d")).alias("bin"), "mass")


def convolve(pdfs: DataFrame, hist: DataFrame, sign: int = 1, keep: tuple[str, ...] = ("nid",)) -> DataFrame:
    """Distributions through a difference model."""
    model = F.broadcast(hist.select(F.col("bin").alias("d"), F.col("p").alias("q")))
    return pdfs.crossJoin(model).groupBy(*keep, (F.col("bin") + sign * F.col("d")).alias("bin")).agg(F.sum(F.col("mass") * F.col("q")).alias("mass"))


def vote(messages: DataFrame, keep: tuple[str, ...] = ("nid",), weight: Column | None = None) -> DataFrame:
    """(keep.., bin, mass): messages added up bin by bin, each with its weight, and normalised by what they add up to."""
    summed = messages.groupBy(*keep, "bin").agg(F.sum(F.col("mass") * (F.lit(1.0) if weight is None else weight)).alias("votes"))
    return summed.withColumn("mass", F.col("votes") / F.sum("votes").over(Window.partitionBy(*keep)))


def regions(pdfs: DataFrame, keep: tuple[str, ...] = ("nid",)) -> DataFrame:
    """``pdfs`` with ``island``, the same for bins between which no zero bin lies."""
    w = Window.partitionBy(*keep).orderBy("bin")
    return pdfs.where("mass > 0").withColumn("island", F.col("bin") - F.row_number().over(w))


def pick_region(pdfs: DataFrame, keep: tuple[str, ...] = ("nid",)) -> DataFrame:
    """(keep.., lo, hi, region_mass): the region of most mass; ties to the smaller variance, then the lower bin."""
    parts = regions(pdfs, keep).groupBy(*keep, "island").agg(
        F.min("bin").alias("lo"), F.max("bin").alias("hi"), F.sum("mass").alias("region_mass"), F.sum(F.col("mass") * F.col("bin")).alias("s1"), F.sum(F.col("mass") * F.col("bin") * F.col("bin")).alias("s2")
    )
    spread = F.round(F.col("s2") / F.col("region_mass") - (F.col("s1") / F.col("region_mass")) * (F.col("s1") / F.col("region_mass")), 6)
    best = Window.partitionBy(*keep).orderBy(F.desc(F.round("region_mass", DIGITS)), spread, "lo")
    return parts.withColumn("rank", F.row_number().over(best)).where("rank = 1").select(*keep, "lo", "hi", "region_mass")


def trimmed(pdfs: DataFrame, elected: DataFrame, keep: tuple[str, ...] = ("nid",), tail: float = TAIL) -> DataFrame:
    """(keep.., bin, mass): the elected region cut to its interval of equal tails and normalised."""
    inside = pdfs.join(elected, list(keep)).where(F.col("bin").between(F.col("lo"), F.col("hi"))).withColumn("mass", F.col("mass") / F.col("region_mass"))
    w = Window.partitionBy(*keep).orderBy("bin").rowsBetween(Window.unboundedPreceding, 0)
    cdf = inside.withColumn("cdf", F.round(F.sum("mass").over(w), DIGITS)).withColumn("before", F.coalesce(F.lag("cdf").over(Window.partitionBy(*keep).orderBy("bin")), F.lit(0.0)))
    cut = cdf.where((F.col("cdf") >= tail) & (F.col("before") < round(1 - tail, DIGITS)))
    return cut.select(*keep, "bin", (F.col("mass") / F.sum("mass").over(Window.partitionBy(*keep))).alias("mass"))


def summary(pdfs: DataFrame, keep: tuple[str, ...] = ("nid",)) -> DataFrame:
    """(keep.., lo, hi, mean, sd)."""
    s = pdfs.groupBy(*keep).agg(F.min("bin").alias("lo"), F.max("bin").alias("hi"), F.sum(F.col("mass") * F.col("bin")).alias("mean"), F.sum(F.col("mass") * F.col("bin") * F.col("bin")).alias("s2"))
    return s.select(*keep, "lo", "hi", "mean", F.sqrt(F.greatest(F.lit(0.0), F.col("s2") - F.col("mean") * F.col("mean"))).alias("sd"))


def js(left: DataFrame, right: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """(keep.., js) of two tables of distributions, to base 2."""
    a, b = left.select(*keep, "bin", F.col("mass").alias("p")), right.select(*keep, "bin", F.col("mass").alias("q"))
    both = a.join(b, [*keep, "bin"], "full_outer").fillna(0.0, ["p", "q"]).withColumn("m", (F.col("p") + F.col("q")) / 2)
    part = lambda c: F.when(F.col(c) > 0, F.col(c) * F.log2(F.col(c) / F.col("m"))).otherwise(0.0)
    return both.groupBy(*keep).agg((F.sum(part("p")) / 2 + F.sum(part("q")) / 2).alias("js"))


def total_variation(left: DataFrame, right: DataFrame) -> DataFrame:
    both = left.select("bin", F.col("mass").alias("p")).join(right.select("bin", F.col("mass").alias("q")), "bin", "full_outer").fillna(0.0, ["p", "q"])
    return both.agg((F.sum(F.abs(F.col("p") - F.col("q"))) / 2).alias("tv"))
