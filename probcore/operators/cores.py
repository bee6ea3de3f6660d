"""Cores of the deterministic graph under the edges."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.pins import discard, materialize
from .edges import degrees, directed, induced


#: Vertices up to which their values are sent to every task, so that no edge is shuffled to meet them.
SENT = 1_000_000


def _sent(values: DataFrame, few: bool) -> DataFrame:
    return F.broadcast(values) if few else values


def k_core(edges: DataFrame, k: int) -> DataFrame:
    """(vertex) of the largest subgraph in which every vertex has k neighbours."""
    now, size = edges.select("src", "dst", "p"), -1
    while True:
        keep = materialize(degrees(now).where(F.col("deg") >= k).select("vertex"), "core")
        count = keep.count()
        if count == size or not count:
            return keep
        size, now = count, induced(edges, keep)


def core_numbers(edges: DataFrame, method: str = "hindex") -> DataFrame:
    """(vertex, core). `hindex`: each vertex takes the h-index of its neighbours' values until none changes. `peel`: one k after another.

    Neighbours are counted by value, cut at the vertex's own, before they meet, so
    a hub's row holds a count for each value and not an entry for each neighbour.
    """
    if method == "peel":
        return _by_levels(edges)
    if method != "hindex":
        raise ValueError(f"unknown method {method!r}")
    both = materialize(directed(edges).select("u", "v"), "links")
    now = materialize(both.groupBy(F.col("u").alias("vertex")).agg(F.count("*").cast("int").alias("core")), "core")
    last, few = now, now.count() <= SENT
    while True:
        own = now.select(F.col("vertex").alias("u"), F.col("core").alias("cap"))
        met = both.join(_sent(now.select(F.col("vertex").alias("v"), "core"), few), "v").join(_sent(own, few), "u")
        counts = met.groupBy(F.col("u").alias("vertex"), F.least("core", "cap").alias("x")).agg(F.count("*").alias("c"))
        seen = counts.groupBy("vertex").agg(F.sort_array(F.collect_list(F.struct("x", "c")), asc=False).alias("h"))
        new = materialize(now.join(seen, "vertex").select("vertex", F.col("core").alias("was"), F.least("core", h_index("h")).alias("core")), "core")
        done = new.where("core < was").isEmpty()
        discard(last)
        now, last = new.select("vertex", "core"), new
        if done:
            discard(both)
            return now


def h_index(counts: str) -> Column:
    """The largest t with t or more values of t or more, from counts (x, c) by falling x."""
    zero = F.struct(F.lit(0).cast("bigint").alias("n"), F.lit(0).alias("t"))

    def step(s: Column, e: Column) -> Column:
        n = s["n"] + e["c"]
        return F.struct(n.alias("n"), F.greatest(s["t"], F.least(e["x"].cast("bigint"), n).cast("int")).alias("t"))

    return F.aggregate(counts, zero, step, lambda s: s["t"])


def _by_levels(edges: DataFrame) -> DataFrame:
    out, k, left = None, 1, edges
    while True:
        kept = k_core(left, k)
        if kept.isEmpty():
            break
        level = kept.select("vertex", F.lit(k).alias("core"))
        out = level if out is None else out.unionByName(level)
        left, k = materialize(induced(left, kept), "level"), k + 1
    if out is None:
        return edges.select(F.col("src").alias("vertex"), F.lit(0).alias("core")).limit(0)
    return out.groupBy("vertex").agg(F.max("core").alias("core"))


def k_max(cores: DataFrame) -> DataFrame:
    return cores.agg(F.max("core").alias("k_max"))


def with_edge_core(edges: DataFrame, cores: DataFrame) -> DataFrame:
    """(src, dst, p, ec): an edge lies in the subgraph of every k up to ec, so restricting to a k is a filter."""
    a, b = cores.select(F.col("vertex").alias("src"), F.col("core").alias("ca")), cores.select(F.col("vertex").alias("dst"), F.col("core").alias("cb"))
    few = cores.count() <= SENT
    return edges.join(_sent(a, few), "src").join(_sent(b, few), "dst").select("src", "dst", "p", F.least("ca", "cb").alias("ec"))


def restrict_to_core(edges: DataFrame, cores: DataFrame, k: int) -> DataFrame:
    return with_edge_core(edges, cores).where(F.col("ec") >= k).select("src", "dst", "p")
