"""Base tables with declared schemas."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..schema import TABLES


def scan(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A Parquet scan by the declared schema; later selects and filters reach the files."""
    return spark.read.schema(TABLES[name]).parquet(f"{sf_dir}/{name}.parquet")


def register_views(spark: SparkSession, sf_dir: str, names=tuple(TABLES)) -> None:
    """Every base table as a temporary view of its name."""
    for name in names:
        scan(spark, sf_dir, name).createOrReplaceTempView(name)
