"""Readers: Parquet by default, other formats by name, and small inline rows."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession


def source(spark: SparkSession, path: str, format: str = "parquet", schema: str | None = None, key: Sequence[str] | None = None, **options) -> DataFrame:
    """Any source of spark.read. Sources are sets: without a declared unique key, duplicates go (one shuffle)."""
    reader = spark.read.format(format).options(**options)
    df = (reader.schema(schema) if schema else reader).load(path)
    return df if key is not None else df.distinct()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def source_rows(spark: SparkSession, rows: Sequence[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(list(rows), schema)
