"""Nested vertex samples, possible worlds, and Monte-Carlo estimates, the same in every engine."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import expressions as X
from .edges import directed

ENUMERATED = 12


def sample_percent(vertex: Column) -> Column:
    """0..99 by a multiplicative hash of the id; a vertex is in the sample of s percent if this is below s."""
    return F.floor(F.pmod(F.pmod(vertex, F.lit(2147483648)) * F.lit(2654435761), F.lit(4294967296)) * 100 / F.lit(4294967296)).cast("int")


def induced_sample(edges: DataFrame, percent: int) -> DataFrame:
    """Edges between sampled vertices: a filter on both ends, no join."""
    return edges.where((sample_percent(F.col("src")) < percent) & (sample_percent(F.col("dst")) < percent))


def sample_stats(edges: DataFrame, percents=(20, 40, 60, 80, 100)) -> DataFrame:
    """(percent, v, e, d_max) of the nested samples, in one pass."""
    level = F.greatest(sample_percent(F.col("src")), sample_percent(F.col("dst")))
    spread = edges.select("src", "dst", "p", F.explode(F.filter(F.array(*[F.lit(s) for s in percents]), lambda s: level < s)).alias("percent"))
    ends = spread.select("percent", F.explode(F.array("src", "dst")).alias("u")).groupBy("percent", "u").agg(F.count("*").alias("d"))
    return ends.groupBy("percent").agg(F.count("*").alias("v"), (F.sum("d") / 2).cast("bigint").alias("e"), F.max("d").alias("d_max"))


def kprob_worlds(adj: DataFrame, k: int, most: int = ENUMERATED) -> DataFrame:
    """(vertex, kprob) from the definition: the chances of all worlds with k edges, summed.

    Vertices of more than `most` edges have too many worlds and are folded instead.
    """
    ps = F.transform("nbrs", lambda e: e["p"])
    rows = adj.select("vertex", ps.alias("ps"))
    few = rows.where(F.size("ps") <= most).select("vertex", "ps", F.explode(F.sequence(F.lit(0), F.call_function("shiftleft", F.lit(1), F.size("ps")) - 1)).alias("world"))
    chance = F.aggregate(F.arrays_zip(F.col("ps").alias("p"), F.sequence(F.lit(0), F.size("ps") - 1).alias("i")), F.lit(1.0),
                         lambda s, e: s * F.when(F.call_function("getbit", F.col("world"), e["i"]) == 1, e["p"]).otherwise(F.lit(1.0) - e["p"]))
    summed = few.groupBy("vertex").agg(F.coalesce(F.sum(F.when(F.bit_count("world") >= k, chance)), F.lit(0.0)).alias("kprob"))
    return summed.unionByName(rows.where(F.size("ps") > most).select("vertex", X.tail(F.col("ps"), F.lit(k)).alias("kprob")))


def edge_uniform(src: Column, dst: Column, world: Column, seed: int) -> Column:
    """A number in [0, 1) from the MD5 of seed, edge and world."""
    text = F.concat_ws(":", F.lit(str(seed)), src.cast("string"), dst.cast("string"), world.cast("string"))
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)


def kprob_mc(edges: DataFrame, k: int, worlds: int = 64, seed: int = 7) -> DataFrame:
    """(vertex, estimate): share of sampled worlds in which a vertex has k edges. An edge has one state in a world, seen from both ends."""
    drawn = edges.select("src", "dst", "p", F.explode(F.sequence(F.lit(0), F.lit(worlds - 1))).alias("world"))
    live = drawn.where(edge_uniform(F.col("src"), F.col("dst"), F.col("world"), seed) < F.col("p"))
    ends = live.select("world", F.explode(F.array("src", "dst")).alias("vertex")).groupBy("world", "vertex").agg(F.count("*").alias("d"))
    hits = ends.where(F.col("d") >= k).groupBy("vertex").agg(F.count("*").alias("h"))
    everyone = directed(edges).select(F.col("u").alias("vertex")).distinct()
    return everyone.join(hits, "vertex", "left").select("vertex", (F.coalesce("h", F.lit(0)) / F.lit(worlds)).alias("estimate"))
