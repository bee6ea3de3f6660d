"""Questions to the table of thresholds (k, vertex, eta), and bounds."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import expressions as X
from ..sources.pins import materialize
from .components import components
from .edges import adjacency, directed, induced


def core_at(table: DataFrame, k: int, eta: float) -> DataFrame:
    """(vertex) of the (k, eta)-core, by lookup."""
    return table.where((F.col("k") == k) & (F.col("eta") >= eta)).select("vertex")


def core_edges(table: DataFrame, edges: DataFrame, k: int, eta: float) -> DataFrame:
    return induced(edges, core_at(table, k, eta))


def core_direct(edges: DataFrame, k: int, eta: float) -> DataFrame:
    """(vertex) of the (k, eta)-core, by removing every vertex under eta until none is left."""
    now = edges
    size = -1
    while True:
        rows = adjacency(now).select("vertex", X.tail(F.transform("nbrs", lambda e: e["p"]), F.lit(k)).alias("kprob"))
        keep = materialize(rows.where(F.col("kprob") >= eta).select("vertex"), "core")
        count = keep.count()
        if count == size or not count:
            return keep
        size, now = count, induced(edges, keep)


def eta_degree(table: DataFrame, eta: float) -> DataFrame:
    """(vertex, eta_degree): the largest k whose threshold is eta or more."""
    return table.where(F.col("eta") >= eta).groupBy("vertex").agg(F.max("k").alias("eta_degree"))


def monotone_violations(table: DataFrame) -> DataFrame:
    """Rows whose threshold exceeds that of the next smaller k, or that have none; always empty for a right table."""
    w = Window.partitionBy("vertex").orderBy("k")
    seen = table.select("k", "vertex", "eta", F.lag("eta").over(w).alias("before"), F.lag("k").over(w).alias("k_before"))
    return seen.where((F.col("eta") > F.col("before") + 1e-9) | (F.coalesce("k_before", F.lit(0)) != F.col("k") - 1)).select("k", "vertex", "eta")


def nesting_violations(table: DataFrame, edges: DataFrame, k: int, low: float, high: float) -> DataFrame:
    """Vertices of the (k, high)-core that the (k, low)-core lacks; always empty for low <= high."""
    return core_direct(edges, k, high).subtract(core_at(table, k, low))


def binomial_bound(adj: DataFrame, k: int) -> DataFrame:
    """(vertex, bound, kprob): all edges as unlikely as the least likely, which bounds the k-probability from below."""
    ps = F.transform("nbrs", lambda e: e["p"])
    return adj.select("vertex", X.binomial_tail(F.size("nbrs"), F.lit(k), F.array_min(ps)).alias("bound"), X.tail(ps, F.lit(k)).alias("kprob"))


def top_vertices(table: DataFrame, n: int) -> DataFrame:
    """(k, vertex, eta, place) of the n strongest vertices of each k; ties go to the smaller id."""
    w = Window.partitionBy("k").orderBy(F.desc(F.round("eta", 9)), "vertex")
    return table.withColumn("place", F.row_number().over(w)).where(F.col("place") <= n).select("k", "vertex", "eta", "place")


def core_components(table: DataFrame, edges: DataFrame, k: int, eta: float) -> DataFrame:
    """(vertex, comp) of the (k, eta)-core: comp is the smallest id of its connected component."""
    inside = core_edges(table, edges, k, eta)
    return components(inside.select(F.col("src").alias("a"), F.col("dst").alias("b"))).select(F.col("v").alias("vertex"), F.col("root").alias("comp"))


def eta_spectrum(table: DataFrame, decimals: int = 6) -> DataFrame:
    """(k, eta, n, core_size): distinct thresholds of each k, the vertices that have them, and the size of the core they begin."""
    levels = table.groupBy("k", F.round("eta", decimals).alias("eta")).agg(F.count("*").alias("n"))
    w = Window.partitionBy("k").orderBy(F.desc("eta")).rowsBetween(Window.unboundedPreceding, 0)
    return levels.withColumn("core_size", F.sum("n").over(w))


def eta_pivot(table: DataFrame, ks: list[int]) -> DataFrame:
    """(vertex, k1, k2, ...): one column for each k, null where there is no threshold."""
    wide = table.groupBy("vertex").pivot("k", ks).agg(F.max("eta"))
    return wide.select("vertex", *[F.col(str(k)).alias(f"k{k}") for k in ks])


def world_logprob(edges: DataFrame, present) -> DataFrame:
    """(n_edges, n_present, logp): log-probability of the world in which the edges that meet the condition exist and no others."""
    chance = F.when(present, F.col("p")).otherwise(F.lit(1.0) - F.col("p"))
    return edges.agg(F.count("*").alias("n_edges"), F.sum(F.when(present, 1).otherwise(0)).cast("bigint").alias("n_present"), F.sum(F.log(chance)).alias("logp"))


def strongest_neighbours(edges: DataFrame, n: int) -> DataFrame:
    """(u, v, p, place): each vertex's n most probable edges."""
    w = Window.partitionBy("u").orderBy(F.desc(F.round("p", 9)), "v")
    return directed(edges).withColumn("place", F.row_number().over(w)).where(F.col("place") <= n)
