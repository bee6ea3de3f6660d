"""Peeling as a loop of DataFrame steps on the driver, one vertex a round: the baselines.

A round is a Spark job or two, so these are for tiny graphs; they show what the
batched kernels and the fixed point save.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from ..functions import expressions as X
from ..sources.pins import materialize
from . import states
from .edges import directed
from .peel import _row_tail
from .reduce import min_single

EVALUATORS = ("row_udf", "cells", "gather", "messages")


def _evaluate(rows: DataFrame, k: int, how: str) -> DataFrame:
    """(vertex, kprob) of rows (vertex, ps)."""
    if how == "row_udf":
        one = F.udf(lambda ps: _row_tail(np.array(ps or []), k), "double")
        return rows.select("vertex", one("ps").alias("kprob"))
    if how == "cells":
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                lists = [x.values.to_numpy(zero_copy_only=False) if x.is_valid else np.zeros(0) for x in batch.column("ps")]
                yield pa.RecordBatch.from_arrays([batch.column("vertex"), pa.array(states.tails(lists, k), pa.float64())], ["vertex", "kprob"])

        return rows.mapInArrow(run, "vertex long, kprob double")
    return rows.select("vertex", X.tail(F.coalesce("ps", F.array().cast("array<double>")), F.lit(k)).alias("kprob"))


def driver_peel(edges: DataFrame, k: int, minimum: str = "tree", evaluate: str = "cells", max_vertices: int = 200) -> DataFrame:
    """(k, vertex, eta, peel_rank) of a graph in which every vertex has k neighbours.

    minimum: `cell`, one task looks at all, or `tree`, each task sends its own least.
    evaluate: `row_udf`, a Python call a vertex; `cells`, all cells at once; `gather`,
    every live vertex gathers from its neighbours in each round; `messages`, only the
    removed vertex's edges send, and receivers fold the edges they still have.
    """
    if evaluate not in EVALUATORS or minimum not in ("cell", "tree"):
        raise ValueError(f"unknown variant {minimum!r}, {evaluate!r}")
    spark = edges.sparkSession
    links = materialize(directed(edges), "links")
    n = links.select("u").distinct().count()
    if n > max_vertices:
        raise ValueError(f"a driver loop over {n} vertices; use decompose() or fixpoint()")
    done: list[tuple[int, int, float, int]] = []
    gone: list[int] = []
    top = 0.0

    def live() -> DataFrame:
        return links.where(~F.col("u").isin(gone) & ~F.col("v").isin(gone)) if gone else links

    def lists(of: DataFrame) -> DataFrame:
        own = of.groupBy(F.col("u").alias("vertex")).agg(F.sort_array(F.collect_list(F.struct("v", "p"))).alias("l"))
        return own.select("vertex", F.transform("l", lambda e: e["p"]).alias("ps"))

    def least(state: DataFrame) -> tuple[DataFrame, tuple[float, int] | None]:
        if minimum == "cell":
            kept = materialize(state, "state")
            row = min_single(kept).first()
            return kept, (row["kprob"], row["vertex"]) if row else None
        seen = Observation()
        kept = materialize(state.observe(seen, F.min(F.struct("kprob", "vertex")).alias("m")), "state")
        m = seen.get["m"]
        return kept, (m["kprob"], m["vertex"]) if m else None

    state, best = least(_evaluate(lists(live()), k, evaluate))
    while best is not None:
        value, u = best
        top = max(top, value)
        done.append((k, u, top, len(done)))
        gone.append(u)
        rest = state.where(F.col("vertex") != u)
        if evaluate == "gather":
            fresh = rest.select("vertex").join(lists(live()), "vertex", "left")
            new = _evaluate(fresh, k, evaluate)
        else:
            hit = links.where(F.col("u") == u).select(F.col("v").alias("vertex"))
            due = rest.join(F.broadcast(hit), "vertex", "left_semi").select("vertex")
            fresh = due.join(lists(live()), "vertex", "left")
            new = _evaluate(fresh, k, evaluate).unionByName(rest.join(F.broadcast(hit), "vertex", "left_anti"))
        state, best = least(new)
    return spark.createDataFrame(done, "k int, vertex bigint, eta double, peel_rank bigint")


DRIVER_PLANS = {
    "peel_naive": ("cell", "row_udf"), "peel_kp": ("cell", "cells"), "peel_mr": ("tree", "row_udf"), "peel_basic": ("tree", "cells"),
    "peel_vertex_centric": ("tree", "gather"), "peel_edge_centric": ("tree", "messages"),
}
