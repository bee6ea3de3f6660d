"""Tables of a test or production folder, and materialised intermediate ones."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..sources.pins import materialize, setting, shared_dir

__all__ = ["materialize", "setting", "shared_dir", "table"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
