"""Edge frames: canonical form, validation, adjacency, degree and compressed rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.expressions import edge_probability

MERGE_RULES = ("error", "max", "noisy_or")


class BadEdges(ValueError):
    """Edges that an uncertain graph can't have."""


def faulty(p: Column, src: Column, dst: Column) -> Column:
    """Why an edge is rejected, or null."""
    return (F.when(src.isNull() | dst.isNull(), "null end").when(src == dst, "self-loop").when(p.isNull(), "null probability")
            .when(F.isnan(p), "not a number").when(p < 0, "below zero").when(p > 1, "above one"))


def split_bad(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(good rows, rejected rows with a reason); edges of probability zero can't exist and belong to neither."""
    named = edges.select("src", "dst", "p").withColumn("reason", faulty(F.col("p"), F.col("src"), F.col("dst")))
    return named.where("reason is null and p > 0").drop("reason"), named.where("reason is not null")


def canonical(edges: DataFrame, rule: str = "error") -> DataFrame:
    """src < dst, one row for each pair; several rows of a pair are merged by `rule`, or are an error when they are read."""
    if rule not in MERGE_RULES:
        raise ValueError(f"unknown merge rule {rule!r}")
    ends = edges.select(F.least("src", "dst").cast("bigint").alias("src"), F.greatest("src", "dst").cast("bigint").alias("dst"), F.col("p").cast("double").alias("p"))
    groups = ends.groupBy("src", "dst")
    if rule == "max":
        return groups.agg(F.max("p").alias("p"))
    if rule == "noisy_or":
        return groups.agg((F.lit(1.0) - F.product(F.lit(1.0) - F.col("p"))).alias("p"))
    once = groups.agg(F.count("*").alias("c"), F.max("p").alias("p"))
    checked = F.when(F.col("c") > 1, F.raise_error(F.lit("an edge is given twice")).cast("double")).otherwise(F.col("p"))
    return once.select("src", "dst", checked.alias("p"))


def validated(edges: DataFrame, rule: str = "error") -> DataFrame:
    """Canonical good edges; raises BadEdges on the driver if any row is rejected."""
    good, bad = split_bad(edges)
    worst = bad.groupBy("reason").agg(F.count("*").alias("n")).collect()
    if worst:
        raise BadEdges(", ".join(f"{r['n']} x {r['reason']}" for r in worst))
    return canonical(good, rule)


def from_weights(weights: DataFrame, rule: str = "exponential") -> DataFrame:
    """Edges from counts w: exponential 1 - exp(-w / 2), minmax w / max w, identity min(w, 1), or exponential rounded to two places."""
    w = F.col("w").cast("double")
    if rule == "minmax":
        top = weights.agg(F.max("w").cast("double").alias("top"))
        return weights.crossJoin(F.broadcast(top)).select("src", "dst", (w / F.col("top")).alias("p"))
    forms = {"exponential": edge_probability(w), "identity": F.least(w, F.lit(1.0)), "rounded": F.round(edge_probability(w), 2)}
    return weights.select("src", "dst", forms[rule].alias("p"))


def directed(edges: DataFrame) -> DataFrame:
    """(u, v, p) both ways, from one scan of the edges."""
    both = F.explode(F.array(F.struct(F.col("src").alias("u"), F.col("dst").alias("v")), F.struct(F.col("dst").alias("u"), F.col("src").alias("v"))))
    return edges.select(both.alias("e"), "p").select("e.u", "e.v", "p")


def degrees(edges: DataFrame) -> DataFrame:
    """(vertex, deg)."""
    return directed(edges).groupBy(F.col("u").alias("vertex")).agg(F.count("*").alias("deg"))


def adjacency(edges: DataFrame) -> DataFrame:
    """(vertex, nbrs sorted by id)."""
    return directed(edges).groupBy(F.col("u").alias("vertex")).agg(F.sort_array(F.collect_list(F.struct("v", "p"))).alias("nbrs"))


def adjacency_chunks(edges: DataFrame, size: int = 1 << 16) -> DataFrame:
    """(vertex, chunk, nbrs): the storage form in which no row grows with a hub; a chunk holds ids that share a hash slice of about `size` neighbours."""
    deg = degrees(edges)
    sliced = directed(edges).join(deg.withColumnRenamed("vertex", "u"), "u").withColumn("chunk", F.pmod(F.xxhash64("v"), F.ceil(F.col("deg") / size)).cast("int"))
    return sliced.groupBy(F.col("u").alias("vertex"), "chunk").agg(F.sort_array(F.collect_list(F.struct("v", "p"))).alias("nbrs"))


def csr_arrays(adj: DataFrame, blocks: int = 64) -> DataFrame:
    """(vertex, off, pos, nbr, p): places of each neighbour in the compressed rows.

    Offsets are running sums in two steps, inside blocks of the id range and over
    the few block totals, so no task sorts all vertices.
    """
    ranged = adj.repartitionByRange(blocks, "vertex").withColumn("block", F.spark_partition_id()).select("vertex", "block", "nbrs")
    size = F.size("nbrs").cast("bigint")
    inside = F.coalesce(F.sum(size).over(Window.partitionBy("block").orderBy("vertex").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    totals = ranged.groupBy("block").agg(F.sum(size).alias("c"), F.min("vertex").alias("first"))
    base = totals.select("block", F.coalesce(F.sum("c").over(Window.orderBy("first").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("base"))
    placed = ranged.withColumn("inside", inside).join(F.broadcast(base), "block")
    off = F.col("base") + F.col("inside")
    return placed.select("vertex", off.alias("off"), F.posexplode("nbrs").alias("i", "e")).select("vertex", "off", (F.col("off") + F.col("i")).alias("pos"), F.col("e.v").alias("nbr"), F.col("e.p").alias("p"))


def csr_offsets(adj: DataFrame) -> DataFrame:
    return csr_arrays(adj).select("vertex", "off").distinct()


def induced(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """Edges with both ends in `vertices` (vertex)."""
    return (edges.join(vertices.select(F.col("vertex").alias("src")), "src", "left_semi")
            .join(vertices.select(F.col("vertex").alias("dst")), "dst", "left_semi").select("src", "dst", "p"))


