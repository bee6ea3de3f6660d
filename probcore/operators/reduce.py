"""Searches for the vertex of least k-probability; ties go to the smallest id."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

def _row(df: DataFrame) -> DataFrame:
    return df.select(F.col("m.vertex").alias("vertex"), F.col("m.kprob").alias("kprob")).where("vertex is not null")


def min_single(state: DataFrame) -> DataFrame:
    """All rows to one task, which alone looks for the minimum; a baseline only."""
    return _row(state.select("kprob", "vertex").coalesce(1).agg(F.min(F.struct("kprob", "vertex")).alias("m")))


def min_vertex(state: DataFrame) -> DataFrame:
    """Each task finds its own minimum and sends one row; the last task compares those."""
    return _row(state.agg(F.min(F.struct("kprob", "vertex")).alias("m")))


def min_tree(state: DataFrame, fanout: int = 32, levels: int = 2) -> DataFrame:
    """With explicit middle levels, each joining `fanout` of the groups below; pays only above thousands of tasks."""
    now = state.select(F.struct("kprob", "vertex").alias("m"), F.pmod(F.xxhash64("vertex"), F.lit(fanout ** levels)).alias("g"))
    for level in range(levels, 0, -1):
        now = now.groupBy(F.pmod("g", F.lit(fanout ** level)).alias("g")).agg(F.min("m").alias("m"))
    return _row(now.agg(F.min("m").alias("m")))


def min_bucketed(state: DataFrame, buckets: int = 64) -> DataFrame:
    """The lowest non-empty bucket of k-probability, then the minimum inside it."""
    placed = state.select("kprob", "vertex", F.floor(F.col("kprob") * buckets).alias("b"))
    return _row(placed.groupBy("b").agg(F.min(F.struct("kprob", "vertex")).alias("m")).orderBy("b").limit(1).select("m"))
