"""The methods as SQL functions and views."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from relmend.functions import pdf

PDF = "struct<lo: bigint, mass: array<double>>"


def _rows(lo: pd.Series, mass: pd.Series, f) -> pd.DataFrame:
    out = [f((int(a), np.asarray(b))) if b is not None and not pd.isna(a) else (None, None) for a, b in zip(lo, mass, strict=True)]
    return pd.DataFrame({"lo": [x for x, _ in out], "mass": [None if m is None else list(m) for _, m in out]})


def register(spark: SparkSession) -> None:
    """pdf_hist (aggregate: shares of the bins from the lowest on), pdf_convolve, pdf_trim, pdf_elect, and the table function pdf_explode."""

    @F.pandas_udf(PDF)
    def pdf_convolve(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        out = [pdf.convolve((int(x), np.asarray(m)), (int(y), np.asarray(n))) for x, m, y, n in zip(a["lo"], a["mass"], b["lo"], b["mass"], strict=True)]
        return pd.DataFrame({"lo": [x for x, _ in out], "mass": [m.tolist() for _, m in out]})

    @F.pandas_udf(PDF)
    def pdf_trim(a: pd.DataFrame) -> pd.DataFrame:
        return _rows(a["lo"], a["mass"], pdf.trim)

    @F.pandas_udf(PDF)
    def pdf_elect(a: pd.DataFrame) -> pd.DataFrame:
        return _rows(a["lo"], a["mass"], lambda p: pdf.normalize(pdf.elect(p)))

    @F.pandas_udf("array<double>")
    def hist_masses(values: pd.Series) -> np.ndarray:
        v = values.dropna().astype(int)
        if v.empty:
            return []
        counts = np.bincount(v - v.min())
        return [float(v.min()), *(counts / counts.sum()).tolist()]

    spark.udf.register("pdf_convolve", pdf_convolve)
    spark.udf.register("pdf_trim", pdf_trim)
    spark.udf.register("pdf_elect", pdf_elect)
    spark.udf.register("pdf_hist", hist_masses)

    @F.udtf(returnType="bin: bigint, mass: double")
    class PdfExplode:
        def eval(self, lo: int, mass: list) -> Iterator[tuple[int, float]]:
            for i, m in enumerate(mass or []):
                yield lo + i, m

    spark.udtf.register("pdf_explode", PdfExplode)


def publish(variables: DataFrame, links: DataFrame | None = None, models: DataFrame | None = None) -> None:
    """Temporary views ``variables``, ``suspects``, ``links`` and ``models``."""
    variables.createOrReplaceTempView("variables")
    variables.where("suspect").createOrReplaceTempView("suspects")
    if links is not None:
        links.createOrReplaceTempView("links")
    if models is not None:
        models.createOrReplaceTempView("models")
