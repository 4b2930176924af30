"""Readers and writers of view tables in the plain formats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

FORMATS = ("parquet", "orc", "json", "csv")


def save(df: DataFrame, path: str, kind: str = "parquet", partition_by=(), mode: str = "errorifexists") -> None:
    """Write a table; 'overwrite' with partition_by replaces only the partitions that df has."""
    if kind not in FORMATS:
        raise ValueError(kind)
    writer = df.write.mode(mode)
    if kind == "csv":
        writer = writer.option("header", True)
    if partition_by:
        writer = writer.partitionBy(*partition_by).option("partitionOverwriteMode", "dynamic")
    writer.format(kind).save(path)


def load(spark: SparkSession, path: str, schema, kind: str = "parquet") -> DataFrame:
    """Read a table with a given schema (never inferred)."""
    if kind not in FORMATS:
        raise ValueError(kind)
    reader = spark.read.schema(schema)
    return (reader.option("header", True) if kind == "csv" else reader).format(kind).load(path)


def discard(df: DataFrame) -> None:
    """Run a plan to its end without keeping the rows (for timing)."""
    df.write.mode("overwrite").format("noop").save()
