"""Measures of cost and accuracy, over run logs and pairs of threshold tables."""

from __future__ import annotations

import threading
import time
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schema import RUN_LOG
from .cores import core_numbers
from .edges import degrees


def equivalence(a: DataFrame, b: DataFrame, tolerance: float = 1e-6, decimals: int = 6) -> DataFrame:
    """(n, emr, tmr, ae, mae) of two tables (k, vertex, eta): equal at `decimals`, within the tolerance, mean and largest difference.

    A row that only one side has differs by its whole value.
    """
    left, right = a.select("k", "vertex", F.col("eta").alias("x")), b.select("k", "vertex", F.col("eta").alias("y"))
    both = left.join(right, ["k", "vertex"], "full").select(F.coalesce("x", F.lit(0.0)).alias("x"), F.coalesce("y", F.lit(0.0)).alias("y"), (F.col("x").isNull() | F.col("y").isNull()).alias("lone"))
    gap = F.abs(F.col("x") - F.col("y"))
    same = (F.round("x", decimals) == F.round("y", decimals)) & ~F.col("lone")
    return both.agg(F.count("*").alias("n"), F.avg(same.cast("double")).alias("emr"), F.avg((gap <= tolerance).cast("double")).alias("tmr"), F.avg(gap).alias("ae"), F.max(gap).alias("mae"))


def limited(spark: SparkSession, run: Callable[[], DataFrame], limit_s: float) -> tuple[str, float]:
    """(status, seconds) of a run read to its end; at the limit its jobs are cancelled, later ones too. The caller's job group is put back."""
    sc, group, over = spark.sparkContext, uuid.uuid4().hex, threading.Event()
    named = {key: sc.getLocalProperty(key) for key in ("spark.jobGroup.id", "spark.job.description", "spark.job.interruptOnCancel")}

    def stop() -> None:
        over.set()
        sc._jsc.sc().cancelJobGroupAndFutureJobs(group)

    timer = threading.Timer(limit_s, stop)
    sc.setJobGroup(group, "workload", interruptOnCancel=True)
    began = time.monotonic()
    timer.start()
    try:
        run().write.format("noop").mode("overwrite").save()
    except Exception:
        if not over.is_set():
            raise
    finally:
        timer.cancel()
        for key, value in named.items():
            sc.setLocalProperty(key, value)
    return "timeout" if over.is_set() else "ok", time.monotonic() - began


def timed(spark: SparkSession, run: Callable[[], DataFrame], repeats: int = 1, limit_s: float = 8 * 3600.0, **named: str) -> DataFrame:
    """A run log of `repeats` runs, each read to its end; a run that is cancelled at the limit has the status timeout and is the last."""
    rows = []
    for repeat in range(repeats):
        status, seconds = limited(spark, run, limit_s)
        rows.append((named.get("workload"), named.get("graph"), named.get("sf"), named.get("method"), repeat, status, seconds, {}))
        if status != "ok":
            break
    return spark.createDataFrame(rows, RUN_LOG)


def run_summary(log: DataFrame) -> DataFrame:
    """(graph, method, mean_s, std_s, status): INF where a run passed the limit."""
    ok = F.col("status") == "ok"
    return log.groupBy("graph", "method").agg(F.avg(F.when(ok, F.col("seconds"))).alias("mean_s"), F.stddev_samp(F.when(ok, F.col("seconds"))).alias("std_s"), F.when(F.bool_and(ok), "ok").otherwise("INF").alias("status"))


def speedup(log: DataFrame, base: str, target: str) -> DataFrame:
    """(average, peak, n_timeouts) of seconds of base over seconds of target, over the graphs that base finished."""
    means = run_summary(log)
    b, t = means.where(F.col("method") == base), means.where(F.col("method") == target)
    both = b.select("graph", F.col("mean_s").alias("b"), F.col("status").alias("sb")).join(t.select("graph", F.col("mean_s").alias("t")), "graph")
    ratio = F.when(F.col("sb") == "ok", F.col("b") / F.col("t"))
    return both.agg(F.avg(ratio).alias("average"), F.max(ratio).alias("peak"), F.sum((F.col("sb") != "ok").cast("bigint")).alias("n_timeouts"))


def kprob_share(log: DataFrame) -> DataFrame:
    """(graph, method, share): seconds in k-probabilities over all seconds, from the counters of a log."""
    return log.groupBy("graph", "method").agg((F.sum(F.element_at("counters", "kprob_s")) / F.sum("seconds")).alias("share"))


def lane_utilisation(ks: DataFrame, width: int = 32) -> DataFrame:
    """(k, used, ...) for rows (k, ...): cells that one group of lanes works on over the lanes that it takes, whole lane sets when k is over the width."""
    k = F.col("k")
    from ..functions.expressions import lane_group_size

    taken = F.when(k <= width, lane_group_size(k, width)).otherwise(F.ceil(k / width) * width)
    return ks.select("k", (k / taken).alias("used"), *[c for c in ks.columns if c != "k"])


def utilisation(log: DataFrame) -> DataFrame:
    """(graph, method, slot_util, rows_per_s, peak_mb) from the counters of a log."""
    c = lambda n: F.element_at("counters", n)
    return log.groupBy("graph", "method").agg((F.sum(c("busy_s")) / F.sum(c("slots") * F.col("seconds"))).alias("slot_util"), (F.sum(c("rows")) / F.sum("seconds")).alias("rows_per_s"), F.max(c("peak_mb")).alias("peak_mb"))


def graph_stats(edges: DataFrame, cores: DataFrame | None = None) -> DataFrame:
    """(v, e, d_max, k_max)."""
    cores = core_numbers(edges) if cores is None else cores
    deg = degrees(edges).agg(F.count("*").alias("v"), (F.sum("deg") / 2).cast("bigint").alias("e"), F.max("deg").alias("d_max"))
    return deg.crossJoin(cores.agg(F.max("core").alias("k_max")))
