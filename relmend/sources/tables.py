"""Reading and writing tables of a declared schema."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType


def read_table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def read_any(spark: SparkSession, kind: str, path: str, schema: str | StructType, **options) -> DataFrame:
    """Parquet, ORC, CSV or JSON files with a declared schema; ``table`` reads a table of the catalog, ``jdbc`` a database table named by ``dbtable``."""
    if kind == "table":
        return check(spark.table(path), schema)
    if kind == "jdbc":
        return check(spark.read.format("jdbc").options(url=path, **options).load(), schema)
    return spark.read.format(kind).schema(schema).options(**options).load(path)


def check(df: DataFrame, schema: str | StructType) -> DataFrame:
    """``df`` reduced to the declared columns, in their order; a missing column or another type is an error."""
    want = StructType.fromDDL(schema) if isinstance(schema, str) else schema
    have = {f.name: f.dataType for f in df.schema.fields}
    for f in want.fields:
        if f.name not in have:
            raise ValueError(f"column {f.name} is missing")
        if have[f.name].simpleString() != f.dataType.simpleString():
            raise ValueError(f"column {f.name} is {have[f.name].simpleString()}, not {f.dataType.simpleString()}")
    return df.select(*want.fieldNames())


def without_nan(df: DataFrame) -> DataFrame:
    """NaN becomes null in float columns: it means a missing value."""
    floats = [c for c, kind in df.dtypes if kind in ("double", "float")]
    return df.withColumns({c: F.when(~F.isnan(c), F.col(c)) for c in floats}) if floats else df


def write_state(df: DataFrame, path: str, mode: str = "errorifexists", partition_by: tuple[str, ...] = ()) -> None:
    """A new version of a table, or an overwrite in place."""
    df.write.mode(mode).partitionBy(*partition_by).parquet(path)


def write_bucketed(df: DataFrame, table: str, key: str, buckets: int) -> None:
    """A catalog table bucketed and sorted by ``key``: joins of two such tables on it do not shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)
