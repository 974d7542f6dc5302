"""Readers and writers by format, with explicit schemas."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType

FORMATS = ("parquet", "orc", "json", "csv")


def read(spark: SparkSession, path: str, schema: StructType, kind: str = "parquet") -> DataFrame:
    """A file table with the given schema; nothing is inferred."""
    if kind not in FORMATS:
        raise ValueError(kind)
    r = spark.read.schema(schema)
    return r.option("header", True).csv(path) if kind == "csv" else r.format(kind).load(path)


def write(df: DataFrame, path: str, kind: str = "parquet", by: list[str] | None = None, mode: str = "errorifexists") -> None:
    if kind not in FORMATS:
        raise ValueError(kind)
    w = df.write.mode(mode)
    if by:
        w = w.partitionBy(*by)
    w.option("header", True).csv(path) if kind == "csv" else w.format(kind).save(path)
