"""Connected components of a link table, without gathering links anywhere."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.pins import discard, materialize


def components(links: DataFrame) -> DataFrame:
    """(v, root): the smallest id of the component of every end of `links` (a, b).

    Each round every vertex takes the least label among its own, its neighbours'
    and its label's own label; rounds end when no label changes. Neighbour labels
    are reduced by partial aggregates, so a vertex with very many links is no hot spot.
    """
    both = materialize(links.select("a", "b").unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "links")
    labels = materialize(both.groupBy(F.col("a").alias("v")).agg(F.least(F.min("b"), F.first("a")).alias("root")), "labels")
    last = labels
    while True:
        at_b = labels.select(F.col("v").alias("b"), "root")
        near = both.join(at_b, "b").groupBy(F.col("a").alias("v")).agg(F.min("root").alias("near"))
        pulled = materialize(labels.join(near, "v").select("v", F.col("root").alias("was"), F.least("root", "near").alias("root")), "pulled")
        jump = pulled.select(F.col("v").alias("root"), F.col("root").alias("up"))
        moved = materialize(pulled.join(jump, "root").select("v", "was", F.least("root", "up").alias("root")), "labels")
        done = moved.where("root != was").isEmpty()
        discard(pulled)
        discard(last)
        labels, last = moved.select("v", "root"), moved
        if done:
            discard(both)
            return labels
