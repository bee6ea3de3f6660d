"""Registration, and inputs that several queries share."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.components import components
from ..operators.cores import core_numbers
from ..operators.edges import adjacency
from ..operators.fixpoint import fixpoint
from ..plans import graphs
from ..sources.pins import materialize

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
#: The graph and ks that most queries use; its largest core number is 5 at every scale.
MAIN, KS = "g_csr", "range(1, 8)"

_pinned: dict[tuple, DataFrame] = {}


def query(name: str, sql: str | None = None):
    def register(f: Callable[[SparkSession, str], DataFrame]):
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return register


def pinned(spark: SparkSession, sf: str, what: str, make: Callable[[], DataFrame]) -> DataFrame:
    """A table that is computed once for a session and input folder, for queries that only ask about it."""
    key = (spark.sparkContext.applicationId, sf, what)
    if key not in _pinned:
        _pinned[key] = materialize(make(), what)
    return _pinned[key]


def edges_of(spark: SparkSession, sf: str, name: str = MAIN) -> DataFrame:
    return pinned(spark, sf, name, lambda: graphs.build_graph(spark, sf, name))


def cores_of(spark: SparkSession, sf: str, name: str = MAIN) -> DataFrame:
    return pinned(spark, sf, f"cores_{name}", lambda: core_numbers(edges_of(spark, sf, name)))


def parts_of(spark: SparkSession, sf: str, name: str = MAIN) -> DataFrame:
    """(vertex, comp): connected components."""

    def make() -> DataFrame:
        edges = edges_of(spark, sf, name)
        return components(edges.select(F.col("src").alias("a"), F.col("dst").alias("b"))).select(F.col("v").alias("vertex"), F.col("root").alias("comp"))

    return pinned(spark, sf, f"parts_{name}", make)


def adjacency_of(spark: SparkSession, sf: str, name: str = MAIN) -> DataFrame:
    return pinned(spark, sf, f"adj_{name}", lambda: adjacency(edges_of(spark, sf, name)))


def eta_of(spark: SparkSession, sf: str, name: str = MAIN, ks=None) -> DataFrame:
    return pinned(spark, sf, f"eta_{name}_{ks}", lambda: fixpoint(edges_of(spark, sf, name), ks, cores_of(spark, sf, name)))


def probs() -> Column:
    return F.transform("nbrs", lambda e: e["p"])


def rounded(df: DataFrame, *names: str, decimals: int = 6) -> DataFrame:
    """The named columns, or all doubles, at six decimals; a negative zero becomes zero."""
    names = names or tuple(n for n, t in df.dtypes if t == "double")
    return df.withColumns({n: F.round(F.col(n), decimals) + F.lit(0.0) for n in names})
