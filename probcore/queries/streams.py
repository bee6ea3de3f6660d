"""Streaming queries, each run over all that is there and read back from its sink."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..plans import oracles as O
from ..plans.graphs import SQL as G
from ..plans.graphs import probability
from ..sources.pins import materialize
from ..streaming import windows as S
from .base import edges_of, eta_of, query, rounded

#: The end of the closed windows: what lies an hour before the last event.
_MARK = "(SELECT max(ts) - INTERVAL 1 HOUR FROM events)"
_PAIR = "least(2 * user_id, 2 * (json_extract_string(props, '$.k')::BIGINT) + 1) AS src, greatest(2 * user_id, 2 * (json_extract_string(props, '$.k')::BIGINT) + 1) AS dst"
_DAYS = f"SELECT date_trunc('day', ts) AS win, {_PAIR}, count(*) AS w FROM events WHERE date_trunc('day', ts) + INTERVAL 1 DAY <= {_MARK} GROUP BY ALL"
NAIVE = "timestamp_ntz"


def _shown(df, *times):
    return df.withColumns({t: F.col(t).cast(NAIVE) for t in times})


query("stream_tumbling", _DAYS)(lambda spark, sf: _shown(S.to_table(S.windowed_edges(S.event_stream(spark, sf))), "win"))
query("stream_sliding", f"""SELECT win, src, dst, count(*) AS w FROM (SELECT date_trunc('day', ts) - to_days(d::INTEGER) AS win, {_PAIR} FROM events, (SELECT unnest(range(0, 7)) AS d))
    WHERE win + INTERVAL 7 DAY <= {_MARK} GROUP BY ALL""")(lambda spark, sf: _shown(S.to_table(S.windowed_edges(S.event_stream(spark, sf), "7 days", "1 day")), "win"))
query("stream_session", f"""SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 2 HOUR AS stop, count(*) AS n FROM (
    SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 2 HOUR THEN 0 ELSE 1 END AS fresh FROM events))
    GROUP BY user_id, s HAVING max(ts) + INTERVAL 2 HOUR <= {_MARK}""")(lambda spark, sf: _shown(S.to_table(S.sessions(S.event_stream(spark, sf))), "start", "stop"))
query("stream_interval_join", """SELECT least(a.user_id, b.user_id) AS src, greatest(a.user_id, b.user_id) AS dst, a.ts AS at FROM events a JOIN events b ON a.event_type = 'purchase' AND b.event_type = 'view'
    AND json_extract_string(a.props, '$.k') = json_extract_string(b.props, '$.k') AND a.user_id <> b.user_id AND b.ts BETWEEN a.ts - INTERVAL 10 MINUTE AND a.ts + INTERVAL 10 MINUTE""")(
    lambda spark, sf: _shown(S.to_table(S.near_pairs(S.event_stream(spark, sf))), "at"))


@query("stream_late", "SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
def stream_late(spark, sf):
    """Every event comes twice; repeats within the watermark are dropped."""
    twice = S.event_stream(spark, sf).withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2))))
    return S.to_table(S.deduplicated(twice).select("event_id", "event_type")).groupBy("event_type").agg(F.count("*").alias("n"))


@query("stream_state", f"SELECT src, dst, w, round(1 - exp(-w / 2.0::DOUBLE), 6) AS p FROM (SELECT {_PAIR}, count(*) AS w FROM events GROUP BY ALL)")
def stream_state(spark, sf):
    """The last state sent of each edge."""
    sent = S.to_table(S.edge_state(S.event_stream(spark, sf), idle_ms=60 * 24 * 3600 * 1000), "update")
    return rounded(sent.groupBy("src", "dst").agg(F.max("w").alias("w")).withColumn("p", probability(F.col("w"))))


_SHIFTED = f"SELECT src + epoch(win)::BIGINT * 10000 AS src, dst + epoch(win)::BIGINT * 10000 AS dst, 1 - exp(-w / 2.0::DOUBLE) AS p FROM ({_DAYS})"
query("stream_thresholds", f"WITH RECURSIVE {O.thresholds(_SHIFTED, '[1, 2, 3]')} SELECT make_timestamp((vertex // 10000) * 1000000) AS win, k, vertex % 10000 AS vertex, round(eta, 6) AS eta FROM h")(
    lambda spark, sf: _shown(rounded(S.decompose_batches(S.windowed_edges(S.event_stream(spark, sf)))), "win"))

_CHANGED = f"SELECT src, dst, CASE WHEN (src + dst) % 40 = 1 THEN 0.25::DOUBLE ELSE p END AS p FROM ({G['g_lab']}) WHERE (src + dst) % 40 <> 3"


@query("stream_update", f"WITH RECURSIVE {O.thresholds(_CHANGED, '[1, 2, 3]')} SELECT k, vertex, round(eta, 6) AS eta FROM h")
def stream_update(spark, sf):
    """Lowered and deleted edges in two batches; only the components that they touch are solved again."""
    ks = (1, 2, 3)
    edges = edges_of(spark, sf, "g_lab")
    now = S.IncrementalThresholds(edges, eta_of(spark, sf, "g_lab", ks), ks, materialize)
    total = F.col("src") + F.col("dst")
    now.apply(edges.where(total % 40 == 1).select("src", "dst", F.lit(0.25).alias("p")))
    now.apply(edges.where(total % 40 == 3).select("src", "dst", F.lit(0.0).alias("p")))
    return rounded(now.eta)


_KINDS = "SELECT event_type, count(*) AS n FROM events GROUP BY event_type"


@query("stream_modes", f"SELECT mode, event_type, n FROM ({_KINDS}), (SELECT unnest(['update', 'complete']) AS mode)")
def stream_modes(spark, sf):
    """Counts under two output modes; the last batch of each holds the totals."""
    out = None
    for mode in ("update", "complete"):
        counts = S.event_stream(spark, sf).groupBy("event_type").agg(F.count("*").alias("n"))
        last = S.to_table(counts, mode).groupBy("event_type").agg(F.max_by("n", "batch").alias("n")).select(F.lit(mode).alias("mode"), "event_type", "n")
        out = last if out is None else out.unionByName(last)
    return out
