"""Edge lists in text formats, compressed rows as a data source, and sinks."""

from __future__ import annotations

import json
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..functions.expressions import edge_probability


def read_edge_list(spark: SparkSession, path: str, value: str = "p", sep: str = r"\s+", comment: str = "#") -> tuple[DataFrame, DataFrame]:
    """(edges, rejected lines) of lines `u v value`; value is a probability `p` or a weight `w`. Comments and blank lines are neither."""
    lines = spark.read.text(path).select(F.trim("value").alias("line")).where((F.length("line") > 0) & ~F.col("line").startswith(comment))
    parts = F.split("line", sep)
    read = lambda i, kind: F.expr(f"try_cast(get(parts, {i}) AS {kind})")
    rows = lines.select("line", parts.alias("parts")).select("line", F.size("parts").alias("n"), read(0, "bigint").alias("src"), read(1, "bigint").alias("dst"), read(2, "double").alias("x"))
    good = (F.col("n") == 3) & F.col("src").isNotNull() & F.col("dst").isNotNull() & F.col("x").isNotNull()
    p = F.col("x") if value == "p" else edge_probability(F.col("x"))
    return rows.where(good).select("src", "dst", p.alias("p")), rows.where(~good).select("line")


def read_edges(spark: SparkSession, path: str, kind: str = "parquet", **options: str) -> DataFrame:
    """Edges (src, dst, p) of a Parquet, ORC, JSON or CSV folder by the declared schema."""
    return spark.read.schema("src bigint, dst bigint, p double").options(**options).format(kind).load(path)


def read_json_edges(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    """(edges, corrupt records) of JSON lines."""
    rows = spark.read.schema("src bigint, dst bigint, p double, _corrupt_record string").json(path)
    bad = F.col("_corrupt_record").isNotNull() | F.col("src").isNull() | F.col("dst").isNull() | F.col("p").isNull()
    return rows.where(~bad).drop("_corrupt_record"), rows.where(bad).select(F.coalesce("_corrupt_record", F.to_json(F.struct("src", "dst", "p"))).alias("record"))


def write_edges(edges: DataFrame, path: str, kind: str = "parquet", mode: str = "overwrite") -> None:
    edges.select("src", "dst", "p").write.mode(mode).format(kind).save(path)


def save_bucketed(edges: DataFrame, table: str, buckets: int, path: str | None = None) -> None:
    """A table bucketed and sorted by src, so that joins on src need no exchange."""
    writer = edges.write.mode("overwrite").bucketBy(buckets, "src").sortBy("src").format("parquet")
    (writer.option("path", path) if path else writer).saveAsTable(table)


def write_thresholds(table: DataFrame, path: str) -> None:
    """Partitioned by k; writing some k again replaces those partitions only, so a broken run goes on at its next k."""
    table.repartition("k").write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("k").parquet(path)


def finished_ks(spark: SparkSession, path: str) -> list[int]:
    """The ks that a threshold folder holds already."""
    try:
        return sorted(r["k"] for r in spark.read.parquet(path).select("k").distinct().collect())
    except Exception as e:  # the folder isn't there yet
        if "PATH_NOT_FOUND" in str(e) or "UNABLE_TO_INFER_SCHEMA" in str(e):
            return []
        raise


class CompressedRows(DataSource):
    """Three JSON-lines files off, nbr and prob under `path`: offsets of each vertex, neighbours, probabilities.

    Rows are the directed entries (u, v, p). Partitions are ranges of vertices.
    """

    @classmethod
    def name(cls) -> str:
        return "compressed_rows"

    def schema(self) -> str:
        return "u bigint, v bigint, p double"

    def reader(self, schema) -> DataSourceReader:
        return CompressedReader(self.options)


class Range(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class CompressedReader(DataSourceReader):
    def __init__(self, options):
        self.path, self.parts = options["path"], int(options.get("partitions", "4"))

    def _load(self, name: str) -> list:
        with open(f"{self.path}/{name}.json") as f:
            return json.load(f)

    def partitions(self) -> list[Range]:
        n = len(self._load("off")) - 1
        step = max(1, -(-n // self.parts))
        return [Range(i, min(i + step, n)) for i in range(0, n, step)]

    def read(self, part: Range) -> Iterator[tuple[int, int, float]]:
        off, nbr, prob = self._load("off"), self._load("nbr"), self._load("prob")
        for u in range(part.lo, part.hi):
            for i in range(off[u], off[u + 1]):
                yield u, nbr[i], prob[i]


def write_compressed(edges: list[tuple[int, int, float]], path: str) -> None:
    """A small graph as the three files of CompressedRows, for exchange with other tools."""
    n = max((max(a, b) for a, b, _ in edges), default=-1) + 1
    rows: list[list[tuple[int, float]]] = [[] for _ in range(n)]
    for a, b, p in edges:
        rows[a].append((b, p))
        rows[b].append((a, p))
    off, nbr, prob = [0], [], []
    for r in rows:
        for v, p in sorted(r):
            nbr.append(v)
            prob.append(p)
        off.append(len(nbr))
    for name, data in (("off", off), ("nbr", nbr), ("prob", prob)):
        with open(f"{path}/{name}.json", "w") as f:
            json.dump(data, f)


def read_compressed(spark: SparkSession, path: str, partitions: int = 4) -> DataFrame:
    spark.dataSource.register(CompressedRows)
    return spark.read.format("compressed_rows").option("path", path).option("partitions", str(partitions)).load()
