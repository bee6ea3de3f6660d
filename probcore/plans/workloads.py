"""Experiment workloads over the derived graphs; each gives a run log or a table of measures."""

from __future__ import annotations

from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import metrics, peel, sampling, schedule
from ..operators.edges import adjacency
from ..operators.fixpoint import fixpoint
from ..operators.metrics import limited
from ..schema import RUN_LOG
from ..sources.pins import materialize
from .graphs import build_graph

COMPARED = ("seq", "task", "bucket", "opt", "vertex_centric", "edge_centric", "fixpoint")
GRAPHS = ("g_csr", "g_cs", "g_ps", "g_pp", "g_ss", "g_uk", "g_uh", "g_em", "g_doc", "g_pg")


def solver(edges: DataFrame, method: str, ks: Iterable[int] | None = None) -> Callable[[], DataFrame]:
    """A run of one compared method, all on the same edges and ks."""
    if method == "fixpoint":
        return lambda: fixpoint(edges, ks)
    return lambda: peel.decompose(edges, ks, method)


def compare(spark: SparkSession, sf: str, graphs: Iterable[str] = GRAPHS, methods: Iterable[str] = COMPARED, ks: Iterable[int] | None = None, repeats: int = 1, limit_s: float = 600.0) -> DataFrame:
    """The full comparison: seconds of every method on every graph, `timeout` where the limit was reached."""
    rows = []
    for graph in graphs:
        edges = materialize(build_graph(spark, sf, graph), graph)
        for method in methods:
            for repeat in range(repeats):
                status, seconds = limited(spark, solver(edges, method, ks), limit_s)
                rows.append(("w3", graph, sf, method, repeat, status, seconds, {}))
                if status != "ok":
                    break
    return spark.createDataFrame(rows, RUN_LOG)


def kprob_time(spark: SparkSession, sf: str, graphs: Iterable[str] = ("g_csr", "g_cs", "g_uk"), method: str = "seq", ks: Iterable[int] | None = None) -> DataFrame:
    """(graph, seconds, share): time in the peeling tasks and the share of it that k-probabilities take."""
    out = None
    for graph in graphs:
        counted = peel.decompose(build_graph(spark, sf, graph), ks, method).where(F.size("counts") > 0)
        us = lambda n: F.sum(F.element_at("counts", n))
        one = counted.agg((us("total_us") / 1e6).alias("seconds"), (us("kprob_us") / us("total_us")).alias("share")).select(F.lit(graph).alias("graph"), "seconds", "share")
        out = one if out is None else out.unionByName(one)
    return out


def scalability(spark: SparkSession, sf: str, graph: str, method: str = "fixpoint", ks: Iterable[int] | None = None, percents: Iterable[int] = (20, 40, 60, 80, 100), limit_s: float = 600.0) -> DataFrame:
    """Seconds on nested vertex samples."""
    edges, rows = materialize(build_graph(spark, sf, graph), graph), []
    for percent in percents:
        part = materialize(sampling.induced_sample(edges, percent), "sample")
        status, seconds = limited(spark, solver(part, method, ks), limit_s)
        rows.append(("w5", f"{graph}@{percent}", sf, method, 0, status, seconds, {"edges": float(part.count())}))
    return spark.createDataFrame(rows, RUN_LOG)


def sensitivity(spark: SparkSession, sf: str, graph: str, k: int, cs: Iterable[int] = (2, 8, 32, 128, 512, 2048)) -> DataFrame:
    """Seconds of all k-probabilities for each run length c * k, with the number of runs."""
    adj, rows = materialize(adjacency(build_graph(spark, sf, graph)), "adjacency"), []
    for c in cs:
        status, seconds = limited(spark, lambda c=c: schedule.chunk_kprob(adj, k, c), 600.0)
        rows.append(("w9", graph, sf, f"c={c}", 0, status, seconds, {"groups": float(schedule.neighbor_groups(adj, k, c).count())}))
    return spark.createDataFrame(rows, RUN_LOG)


def utilisation(spark: SparkSession, sf: str, graph: str, k: int) -> DataFrame:
    """Vertices refreshed in a second by one full evaluation, and the lanes that k fills: stand-ins for hardware counters."""
    adj = materialize(adjacency(build_graph(spark, sf, graph)), "adjacency")
    status, seconds = limited(spark, lambda: schedule.chunk_kprob(adj, k), 600.0)
    used = metrics.lane_utilisation(spark.range(k, k + 1).select(F.col("id").cast("int").alias("k"))).first()["used"]
    return spark.createDataFrame([("w6", graph, sf, "chunks", 0, status, seconds, {"rows": float(adj.count()), "lane_util": float(used)})], RUN_LOG)
