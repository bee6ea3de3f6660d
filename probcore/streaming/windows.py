"""Edges and thresholds over event streams.

Event times are cast to TIMESTAMP in the session zone UTC, since watermarks do
not take TIMESTAMP_NTZ. Batch answers over the closed windows are the reference
for every query here.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.fixpoint import fixpoint
from ..operators.peel import decompose_groups
from ..plans.graphs import probability
from ..schema import TABLES
from ..sources.pins import shared_dir

DELAY = "1 hour"


def event_stream(spark: SparkSession, sf_dir: str, per_trigger: int = 1) -> DataFrame:
    """The events as a file stream, with `at` as a zoned timestamp."""
    rows = spark.readStream.schema(TABLES["events"]).option("maxFilesPerTrigger", per_trigger).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return with_time(rows)


def with_time(events: DataFrame) -> DataFrame:
    return events.withColumn("at", F.col("ts").cast("timestamp"))


def pair(events: DataFrame, *more: str) -> DataFrame:
    """(at, src, dst): the user and the key of each event as vertices 2 u and 2 k + 1."""
    k = F.get_json_object("props", "$.k").cast("bigint")
    a, b = F.col("user_id") * 2, k * 2 + 1
    return events.select("at", F.least(a, b).alias("src"), F.greatest(a, b).alias("dst"), *more).where("src is not null and dst is not null")


def windowed_edges(events: DataFrame, size: str = "1 day", slide: str | None = None, delay: str = DELAY) -> DataFrame:
    """(win, src, dst, w) of each closed window."""
    w = F.window("at", size, slide) if slide else F.window("at", size)
    counted = pair(events).withWatermark("at", delay).groupBy(w.alias("win"), "src", "dst").agg(F.count("*").alias("w"))
    return counted.select(F.col("win.start").alias("win"), "src", "dst", "w")


def sessions(events: DataFrame, gap: str = "2 hours", delay: str = DELAY) -> DataFrame:
    """(user_id, start, stop, n) of each closed session of a user."""
    grouped = events.withWatermark("at", delay).groupBy("user_id", F.session_window("at", gap).alias("s")).agg(F.count("*").alias("n"))
    return grouped.select("user_id", F.col("s.start").alias("start"), F.col("s.end").alias("stop"), "n")


def near_pairs(events: DataFrame, within: str = "10 minutes", delay: str = DELAY) -> DataFrame:
    """(src, dst, first_at): purchases and views of one key by different users within the time; a stream-stream interval join."""
    k = F.get_json_object("props", "$.k").cast("bigint")
    side = lambda kind, n: events.where(F.col("event_type") == kind).select(F.col("user_id").alias(f"u{n}"), k.alias(f"k{n}"), F.col("at").alias(f"at{n}")).withWatermark(f"at{n}", delay)
    a, b = side("purchase", 1), side("view", 2)
    gap = F.expr(f"at2 BETWEEN at1 - INTERVAL {within} AND at1 + INTERVAL {within}")
    return a.join(b, (F.col("k1") == F.col("k2")) & (F.col("u1") != F.col("u2")) & gap).select(F.least("u1", "u2").alias("src"), F.greatest("u1", "u2").alias("dst"), F.col("at1").alias("at"))


def deduplicated(events: DataFrame, delay: str = DELAY) -> DataFrame:
    """Each event once, exact repeats within the watermark dropped."""
    return events.withWatermark("at", delay).dropDuplicatesWithinWatermark(["event_id"])


#: Groups of edges that one state holds together, so that a batch calls Python once for each group and not for each edge.
BUCKETS = 1024


def grown(held: np.ndarray, ends: np.ndarray, now: int, idle_ms: int) -> tuple[np.ndarray, np.ndarray]:
    """(state, rows): columns src, dst, w, end of life of the edges of a state after the events `ends` (src, dst), and src, dst, w of those that grew. Edges that have no event and whose life has ended are left out."""
    import pandas as pd

    arrived = np.stack([*ends, np.ones(ends.shape[1], np.int64), np.full(ends.shape[1], now + idle_ms, np.int64)])
    both = pd.DataFrame(np.concatenate([held, arrived], axis=1).T, columns=["src", "dst", "w", "until"])
    both["fresh"] = np.arange(len(both)) >= held.shape[1]
    edges = both.groupby(["src", "dst"], as_index=False).agg({"w": "sum", "until": "max", "fresh": "max"})
    edges = edges[edges["fresh"] | (edges["until"] >= now)]
    state = edges[["src", "dst", "w", "until"]].to_numpy(np.int64).T
    return state, state[:3, edges["fresh"].to_numpy(bool)]


def edge_state(events: DataFrame, idle_ms: int = 24 * 3600 * 1000, delay: str = DELAY) -> DataFrame:
    """(src, dst, w, p): the running weight of each edge, sent whenever it grows; edges idle in event time are forgotten."""
    import pandas as pd

    def step(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        now = max(state.getCurrentWatermarkMs(), 0)
        held = np.frombuffer(state.get[0], np.int64).reshape(4, -1) if state.exists else np.zeros((4, 0), np.int64)
        came = [np.zeros((2, 0), np.int64)] if state.hasTimedOut else [f[["src", "dst"]].to_numpy(np.int64).T for f in frames]
        edges, rows = grown(held, np.concatenate(came, axis=1), now, idle_ms)
        if not edges.shape[1]:
            state.remove()
            return
        state.update((np.ascontiguousarray(edges).tobytes(),))
        state.setTimeoutTimestamp(max(int(edges[3].min()), now + 1))
        yield pd.DataFrame(dict(zip(("src", "dst", "w"), rows, strict=True)))

    from pyspark.sql.streaming.state import GroupStateTimeout

    bucket = F.pmod(F.xxhash64("src", "dst"), F.lit(BUCKETS)).cast("int")
    rows = pair(events).withWatermark("at", delay).withColumn("bucket", bucket).groupBy("bucket").applyInPandasWithState(step, "src long, dst long, w long", "edges binary", "update", GroupStateTimeout.EventTimeTimeout)
    return rows.withColumn("p", probability(F.col("w")))


def to_table(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over all that is there and read its sink back. `update` and `complete` keep the rows of each batch with its number."""
    spark = stream.sparkSession
    path, state = (f"{shared_dir(spark)}/{kind}-{uuid.uuid4().hex}" for kind in ("sink", "offsets"))
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", state).trigger(availableNow=True)
    if mode == "append":
        query = writer.format("parquet").option("path", path).start()
        schema = stream.schema
    else:
        query = writer.foreachBatch(lambda batch, n: batch.withColumn("batch", F.lit(n)).write.mode("append").parquet(path)).start()
        schema = T.StructType([*stream.schema.fields, T.StructField("batch", T.IntegerType())])
    query.awaitTermination()
    return spark.read.schema(schema).parquet(path)


def decompose_batches(stream: DataFrame, ks=(1, 2, 3), method: str = "opt") -> DataFrame:
    """(win, k, vertex, eta) of every closed window; a batch peels its windows side by side, a task each."""
    spark = stream.sparkSession
    path, state = (f"{shared_dir(spark)}/{kind}-{uuid.uuid4().hex}" for kind in ("sink", "offsets"))

    def solve(batch: DataFrame, n: int) -> None:
        edges = batch.select("win", "src", "dst", probability(F.col("w")).alias("p"))
        decompose_groups(edges, "win", ks, method).write.mode("append").parquet(path)

    query = stream.writeStream.outputMode("append").option("checkpointLocation", state).trigger(availableNow=True).foreachBatch(solve).start()
    query.awaitTermination()
    return spark.read.schema("win timestamp, k int, vertex bigint, eta double").parquet(path)


class IncrementalThresholds:
    """A table of edges and thresholds that batches of changed probabilities keep right.

    Only components with a changed edge are solved again; `apply` is meant for foreachBatch.
    """

    def __init__(self, edges: DataFrame, eta: DataFrame, ks, save: Callable[[DataFrame], DataFrame]):
        self.edges, self.eta, self.ks, self.save = edges, eta, tuple(ks), save

    def apply(self, changes: DataFrame) -> None:
        """Rows (src, dst, p); p = 0 deletes an edge."""
        from ..operators.components import components

        new = changes.select("src", "dst", F.col("p").alias("q"))
        self.edges = self.save(self.edges.join(new, ["src", "dst"], "full").select("src", "dst", F.coalesce("q", "p").alias("p")).where("p > 0"))
        touched = new.select(F.explode(F.array("src", "dst")).alias("vertex")).distinct()
        roots = self.save(components(self.edges.select(F.col("src").alias("a"), F.col("dst").alias("b"))))
        due = roots.join(touched, roots["v"] == touched["vertex"], "left_semi").select("root").distinct()
        inside = self.save(roots.join(due, "root", "left_semi").select(F.col("v").alias("vertex")))
        part = self.edges.join(inside.withColumnRenamed("vertex", "src"), "src", "left_semi").select("src", "dst", "p")
        fresh = fixpoint(self.save(part), self.ks)
        stale = inside.unionByName(touched).distinct()
        self.eta = self.save(self.eta.join(stale, "vertex", "left_anti").select("k", "vertex", "eta").unionByName(fresh.select("k", "vertex", "eta")))
