"""Choice of solver from the size of the graph and of its components."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.components import components
from ..operators.cores import core_numbers, with_edge_core
from ..operators.fixpoint import fixpoint
from ..operators.peel import PLANS, decompose
from ..sources.pins import materialize

#: Edges that one task may peel; a component of more goes through the fixed point.
TASK_EDGES = 200_000


@dataclass(frozen=True)
class Choice:
    method: str
    edges: int
    largest_component: int
    parts: DataFrame | None = None


def choose(edges: DataFrame, task_edges: int = TASK_EDGES) -> Choice:
    """`opt` where every component fits a task, with components dealt to tasks by a hash of their name, else the fixed point."""
    total = edges.count()
    if total <= task_edges:
        return Choice("opt", total, total)
    roots = components(edges.select(F.col("src").alias("a"), F.col("dst").alias("b")))
    sizes = edges.join(roots.select(F.col("v").alias("src"), "root"), "src").groupBy("root").agg(F.count("*").alias("c"))
    largest = sizes.agg(F.max("c")).first()[0] or 0
    if largest > task_edges:
        return Choice("fixpoint", total, largest)
    tasks = max(1, -(-4 * total // task_edges))
    return Choice("opt", total, largest, roots.select(F.col("v").alias("vertex"), F.pmod(F.xxhash64("root"), F.lit(tasks)).alias("comp")))


def solve(edges: DataFrame, ks=None, method: str = "auto", task_edges: int = TASK_EDGES) -> DataFrame:
    """(k, vertex, eta) by the named method, or by the one that the sizes ask for."""
    parts = None
    if method == "auto":
        choice = choose(edges, task_edges)
        method, parts = choice.method, choice.parts
    if method == "fixpoint":
        return fixpoint(edges, ks)
    if method not in PLANS:
        raise ValueError(f"unknown method {method!r}")
    return decompose(edges, ks, method, parts=parts).select("k", "vertex", "eta")


def residue(edges: DataFrame, ks=None, method: str = "seq") -> DataFrame:
    """(k, vertex, eta) with a task for each k and connected component; components are those of the 1-core, which holds all others."""
    roots = components(edges.select(F.col("src").alias("a"), F.col("dst").alias("b")))
    return decompose(edges, ks, method, parts=roots.select(F.col("v").alias("vertex"), F.col("root").alias("comp"))).select("k", "vertex", "eta")


def solve_in_blocks(edges: DataFrame, block: int = 8) -> DataFrame:
    """The fixed point with `block` values of k at a time, from the smallest on, each on the edges that its k still needs."""
    cores = materialize(core_numbers(edges), "cores")
    rows = materialize(with_edge_core(edges, cores), "edges")
    top = cores.agg(F.max("core")).first()[0] or 0
    out = None
    for low in range(1, top + 1, block):
        own = fixpoint(rows.where(F.col("ec") >= low).select("src", "dst", "p"), range(low, min(low + block, top + 1)), cores.where(F.col("core") >= low))
        out = own if out is None else out.unionByName(own)
    return fixpoint(edges, []) if out is None else out
