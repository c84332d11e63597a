"""Scans of the given tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scan(spark: SparkSession, sf_dir: str, name: str, columns: list[str], predicate: Column | str | None = None) -> DataFrame:
    """Only ``columns`` are read; the predicate is pushed to the scan where Parquet can use it."""
    df = table(spark, sf_dir, name)
    return (df if predicate is None else df.where(predicate)).select(*columns)
