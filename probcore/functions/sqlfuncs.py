"""SQL functions, Arrow UDFs, table functions and the SQL facade."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators import states

SQL_FUNCTIONS = {
    "edge_probability": ("w DOUBLE", "DOUBLE", "1D - exp(-w / 2)"),
    "pb_state": ("probs ARRAY<DOUBLE>, k INT", "ARRAY<DOUBLE>",
                 "aggregate(probs, transform(sequence(0, k), j -> IF(j = 0, 1D, 0D)), (st, p) -> transform(st, (x, j) -> IF(j = k, x, x * (1D - p)) + IF(j > 0, get(st, j - 1) * p, 0D)))"),
    "k_prob": ("probs ARRAY<DOUBLE>, k INT", "DOUBLE", "CASE WHEN k <= 0 THEN 1D WHEN size(probs) < k THEN 0D ELSE get(pb_state(probs, k), k) END"),
    "degree_pmf": ("probs ARRAY<DOUBLE>", "ARRAY<DOUBLE>", "slice(pb_state(probs, size(probs) + 1), 1, size(probs) + 1)"),
    "pb_merge": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>, k INT", "ARRAY<DOUBLE>",
                 "transform(sequence(0, k - 1), j -> aggregate(sequence(0, j), 0D, (s, i) -> s + get(a, i) * get(b, j - i)))"),
}


def register(spark: SparkSession) -> None:
    """The readable SQL functions, the Arrow twins and the table functions, for the session."""
    for name, (args, kind, body) in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {kind} RETURN {body}")
    spark.udf.register("k_prob_fast", k_prob_fast)
    spark.udf.register("best_theta", best_theta)
    spark.udf.register("pb_merge_agg", pb_merge_agg)
    spark.udtf.register("neighbor_groups", NeighborGroups)
    spark.udtf.register("worlds", Worlds)


@F.arrow_udf(T.DoubleType())
def k_prob_fast(probs: pa.Array, k: pa.Array) -> pa.Array:
    """k_prob over Arrow batches: rows of one k fold together."""
    lists = [x.values.to_numpy(zero_copy_only=False) if x.is_valid else np.zeros(0) for x in probs]
    ks = k.to_numpy(zero_copy_only=False)
    out = np.zeros(len(lists))
    for one in np.unique(ks):
        at = np.flatnonzero(ks == one)
        out[at] = states.tails([lists[i] for i in at], int(one))
    return pa.array(out)


@F.arrow_udf(T.DoubleType())
def best_theta(nbrs: pa.Array, k: pa.Array) -> pa.Array:
    """The step of the fixed point for an array of (x, p)."""
    out = []
    for pairs, one in zip(nbrs, k, strict=True):
        x, p = (pairs.values.field(c).to_numpy(zero_copy_only=False)[None, :] for c in ("x", "p"))
        out.append(float(states.best_theta(x, p, one.as_py())[0][0]))
    return pa.array(out, pa.float64())


@F.arrow_udf(T.ArrayType(T.DoubleType()))
def pb_merge_agg(parts: pa.Array) -> list[float]:
    """All states of a group merged into one; their cells must be equally many."""
    return states.merge_all([np.array(x)[None, :] for x in parts.to_pylist()])[0].tolist()


@F.udtf(returnType=T.StructType([T.StructField("grp", T.IntegerType()), T.StructField("begin_ix", T.LongType()), T.StructField("end_ix", T.LongType())]))
class NeighborGroups:
    """Runs of c * k places in a list of d neighbours."""

    def eval(self, d: int, k: int, c: int) -> Iterator[tuple[int, int, int]]:
        n = c * k
        for g in range(-(-d // n)):
            yield g, g * n, min((g + 1) * n, d)


@F.udtf(returnType=T.StructType([T.StructField("world", T.LongType()), T.StructField("degree", T.IntegerType()), T.StructField("chance", T.DoubleType())]))
class Worlds:
    """All worlds of a short list of edge probabilities."""

    def eval(self, probs: list[float]) -> Iterator[tuple[int, int, float]]:
        if len(probs) > 16:
            raise ValueError("too many edges to enumerate")
        for world in range(1 << len(probs)):
            chance, degree = 1.0, 0
            for i, p in enumerate(probs):
                on = world >> i & 1
                degree += on
                chance *= p if on else 1 - p
            yield world, degree, chance


def decompose_sql(spark: SparkSession, edges: str, result: str, ks=None, method: str = "fixpoint") -> DataFrame:
    """The thresholds of a table or view of edges (src, dst, p), registered as the view `result`."""
    from ..plans.planner import solve

    out = solve(spark.table(edges), ks, method)
    out.createOrReplaceTempView(result)
    return out


