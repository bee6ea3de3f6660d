"""Scans, sinks, filters, joins, aggregates, windows, sorts, set operations and functions around the methods."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import sqlfuncs
from ..functions.expressions import edge_probability
from ..operators import answers, edges as E
from ..plans import graphs
from ..plans import oracles as O
from ..sources import files
from ..sources.pins import materialize, shared_dir
from ..sources.tables import register_views, scan
from .base import KS, MAIN, adjacency_of, cores_of, edges_of, eta_of, probs, query, rounded

G = graphs.SQL
H = f"WITH RECURSIVE {O.thresholds(G[MAIN], KS)}"
CORES = O.cores_cte(G[MAIN], 7)
SAME_EDGES = f"SELECT src, dst, round(p, 6) AS p FROM ({G[MAIN]})"


def _path(spark, kind: str) -> str:
    return f"{shared_dir(spark)}/{kind}-{uuid.uuid4().hex}"


# Scans, sources and sinks.
query("op_scan", "SELECT l_orderkey, l_suppkey, l_quantity FROM lineitem WHERE l_returnflag = 'R' AND l_quantity >= 49")(
    lambda spark, sf: scan(spark, sf, "lineitem").where("l_returnflag = 'R' and l_quantity >= 49").select("l_orderkey", "l_suppkey", "l_quantity"))


@query("op_edge_list", SAME_EDGES)
def op_edge_list(spark, sf):
    """Written and read again as text lines, with comments and broken lines that are set apart."""
    path = _path(spark, "text")
    lines = edges_of(spark, sf).select(F.concat_ws(" ", "src", "dst", "p").alias("value"))
    extra = spark.createDataFrame([("# a comment",), ("1 2",), ("x y z",), ("",)], "value string")
    lines.unionByName(extra).write.text(path)
    return rounded(files.read_edge_list(spark, path)[0])


@query("op_edge_rejects", "SELECT CASE o_orderkey % 5 WHEN 1 THEN concat(o_orderkey, ' ', o_custkey) ELSE concat(o_orderkey, ' x ', o_orderstatus) END AS line FROM orders WHERE o_orderkey % 5 IN (1, 2)")
def op_edge_rejects(spark, sf):
    """Orders as text lines: comments, lines without a probability or without a number, empty ones, and right ones."""
    path = _path(spark, "text")
    kind = F.col("o_orderkey") % 5
    line = (F.when(kind == 0, F.concat_ws(" ", F.lit("#"), "o_orderkey")).when(kind == 1, F.concat_ws(" ", "o_orderkey", "o_custkey"))
            .when(kind == 2, F.concat_ws(" ", "o_orderkey", F.lit("x"), "o_orderstatus")).when(kind == 3, "").otherwise(F.concat_ws(" ", "o_orderkey", "o_custkey", F.lit("0.5"))))
    scan(spark, sf, "orders").select(line.alias("value")).write.text(path)
    return files.read_edge_list(spark, path)[1]


for _kind in ("csv", "json", "orc", "parquet"):
    def _round_trip(spark, sf, kind=_kind):
        path = _path(spark, kind)
        files.write_edges(edges_of(spark, sf), path, kind)
        return rounded(files.read_edges(spark, path, kind))

    query(f"op_{_kind}_edges", SAME_EDGES)(_round_trip)


@query("op_json_corrupt", "SELECT count(*) FILTER (o_orderkey % 4 < 2) AS good, count(*) FILTER (o_orderkey % 4 >= 2) AS bad FROM orders")
def op_json_corrupt(spark, sf):
    """Orders as JSON lines, a quarter of them broken and a quarter without an end."""
    path = _path(spark, "json")
    kind, src = F.col("o_orderkey") % 4, F.col("o_orderkey").alias("src")
    whole = F.to_json(F.struct(src, F.col("o_custkey").alias("dst"), F.lit(0.5).alias("p")))
    line = F.when(kind < 2, whole).when(kind == 2, F.concat(F.lit("{"), F.col("o_orderkey"))).otherwise(F.to_json(F.struct(src)))
    scan(spark, sf, "orders").select(line.alias("value")).write.text(path)
    good, bad = files.read_json_edges(spark, path)
    return good.agg(F.count("*").alias("good")).crossJoin(bad.agg(F.count("*").alias("bad")))


@query("op_bucketed", f"SELECT src, count(*) AS n FROM ({G[MAIN]}) GROUP BY src")
def op_bucketed(spark, sf):
    name, path = f"edges_{uuid.uuid4().hex}", _path(spark, "bucketed")
    files.save_bucketed(edges_of(spark, sf), name, 4, path)
    return spark.table(name).groupBy("src").agg(F.count("*").alias("n"))


@query("op_partitioned_sink", f"{H} SELECT k, vertex, round(eta, 6) AS eta FROM h")
def op_partitioned_sink(spark, sf):
    """Thresholds by k, k = 2 written twice: only that partition is replaced."""
    path = _path(spark, "eta")
    table = eta_of(spark, sf)
    files.write_thresholds(table, path)
    files.write_thresholds(table.where("k = 2"), path)
    return rounded(spark.read.schema("vertex bigint, eta double, k int").parquet(path).select("k", "vertex", "eta"))


_FAULTY = ("CASE l_orderkey % 8 WHEN 0 THEN NULL ELSE l_partkey END AS src", "CASE l_orderkey % 8 WHEN 1 THEN l_partkey ELSE l_suppkey END AS dst",
           "CASE l_orderkey % 8 WHEN 2 THEN NULL WHEN 3 THEN CAST('NaN' AS DOUBLE) WHEN 4 THEN -l_discount - 0.1 WHEN 5 THEN l_quantity + 1 ELSE l_discount END AS p")
query("op_validate", f"""SELECT reason, count(*)::INTEGER AS n FROM (SELECT CASE WHEN src IS NULL OR dst IS NULL THEN 'null end' WHEN src = dst THEN 'self-loop' WHEN p IS NULL THEN 'null probability' WHEN isnan(p) THEN 'not a number'
    WHEN p < 0 THEN 'below zero' WHEN p > 1 THEN 'above one' END AS reason FROM (SELECT {', '.join(_FAULTY)} FROM lineitem)) WHERE reason IS NOT NULL GROUP BY reason""")(
    lambda spark, sf: E.split_bad(scan(spark, sf, "lineitem").selectExpr(*_FAULTY))[1].groupBy("reason").agg(F.count("*").cast("int").alias("n")))
_BOTH_WAYS = ("CASE WHEN l_linenumber % 2 = 0 THEN 2 * l_suppkey ELSE 2 * CAST(l_quantity AS BIGINT) + 1 END AS src", "CASE WHEN l_linenumber % 2 = 0 THEN 2 * CAST(l_quantity AS BIGINT) + 1 ELSE 2 * l_suppkey END AS dst", "l_discount / 7 + 0.1 AS p")
query("op_merge_rules", f"""WITH e AS (SELECT least(src, dst) AS src, greatest(src, dst) AS dst, p FROM (SELECT {', '.join(_BOTH_WAYS)} FROM lineitem))
    SELECT 'max' AS rule, src, dst, round(max(p), 6) AS p FROM e GROUP BY src, dst UNION ALL SELECT 'noisy_or', src, dst, round(1 - product(1 - p), 6) FROM e GROUP BY src, dst""")(
    lambda spark, sf: rounded(_merged(spark, sf, "max").unionByName(_merged(spark, sf, "noisy_or"))))


def _merged(spark, sf, rule: str) -> DataFrame:
    """Suppliers and quantities of order lines, given in either direction."""
    return E.canonical(scan(spark, sf, "lineitem").selectExpr(*_BOTH_WAYS), rule).select(F.lit(rule).alias("rule"), "src", "dst", "p")


@query("op_views", "SELECT r_name, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM region JOIN nation ON n_regionkey = r_regionkey JOIN customer ON c_nationkey = n_nationkey JOIN orders ON o_custkey = c_custkey GROUP BY r_name")
def op_views(spark, sf):
    register_views(spark, sf, ("region", "nation", "customer", "orders"))
    return spark.sql("SELECT r_name, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM region JOIN nation ON n_regionkey = r_regionkey JOIN customer ON c_nationkey = n_nationkey JOIN orders ON o_custkey = c_custkey GROUP BY r_name")


# Predicates and conditional columns.
query("op_predicates", "SELECT o_orderkey, o_orderpriority FROM orders WHERE year(o_orderdate) = 1995 AND o_orderpriority IN ('1-URGENT', '2-HIGH') AND o_totalprice BETWEEN 1000 AND 200000 AND o_orderstatus IS NOT NULL AND o_orderpriority LIKE '%-%'")(
    lambda spark, sf: scan(spark, sf, "orders").where((F.year("o_orderdate") == 1995) & F.col("o_orderpriority").isin("1-URGENT", "2-HIGH") & F.col("o_totalprice").between(1000, 200000) & F.col("o_orderstatus").isNotNull() & F.col("o_orderpriority").like("%-%")).select("o_orderkey", "o_orderpriority"))
query("op_edge_core_filter", f"WITH RECURSIVE {CORES} SELECT count(*) AS n FROM ({G[MAIN]}) JOIN c a ON a.vertex = src JOIN c b ON b.vertex = dst WHERE least(a.core, b.core) >= 4")(
    lambda spark, sf: _edge_core(spark, sf).where("ec >= 4").agg(F.count("*").alias("n")))
query("op_conditional", f"SELECT src, dst, CASE WHEN p >= 0.8 THEN 'high' WHEN p >= 0.5 THEN 'middle' ELSE 'low' END AS level FROM ({G[MAIN]})")(
    lambda spark, sf: edges_of(spark, sf).select("src", "dst", F.when(F.col("p") >= 0.8, "high").when(F.col("p") >= 0.5, "middle").otherwise("low").alias("level")))


def _edge_core(spark, sf):
    from ..operators.cores import with_edge_core

    return with_edge_core(edges_of(spark, sf), cores_of(spark, sf))


# Joins.
query("op_join_inner", "SELECT o_orderkey, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey")(
    lambda spark, sf: scan(spark, sf, "orders").select("o_orderkey").join(scan(spark, sf, "lineitem").select("l_orderkey"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderkey").agg(F.count("*").alias("n")))
query("op_join_broadcast", "SELECT s_suppkey, n_name, r_name FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")(
    lambda spark, sf: scan(spark, sf, "supplier").join(F.broadcast(scan(spark, sf, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(scan(spark, sf, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("s_suppkey", "n_name", "r_name"))
query("op_join_left_bound", f"{H} SELECT a.k, a.vertex, round(coalesce(b.eta, 0), 6) AS lb FROM h a LEFT JOIN h b ON b.vertex = a.vertex AND b.k = a.k + 1")(
    lambda spark, sf: rounded((lambda t: t.join(t.select("vertex", (F.col("k") - 1).alias("k"), F.col("eta").alias("b")), ["k", "vertex"], "left").select("k", "vertex", F.coalesce("b", F.lit(0.0)).alias("lb")))(eta_of(spark, sf))))
query("op_join_semi", f"{H} SELECT c_custkey FROM customer WHERE 2 * c_custkey IN (SELECT vertex FROM h WHERE k = 3)")(
    lambda spark, sf: scan(spark, sf, "customer").select("c_custkey").join(eta_of(spark, sf).where("k = 3").select((F.col("vertex") / 2).cast("bigint").alias("c_custkey"), "vertex").where("vertex % 2 = 0"), "c_custkey", "left_semi"))
query("op_join_anti", f"{H} SELECT c_custkey FROM customer WHERE 2 * c_custkey NOT IN (SELECT vertex FROM h WHERE k = 3)")(
    lambda spark, sf: scan(spark, sf, "customer").select("c_custkey").join(eta_of(spark, sf).where("k = 3 and vertex % 2 = 0").select((F.col("vertex") / 2).cast("bigint").alias("c_custkey")), "c_custkey", "left_anti"))
query("op_join_full", f"{H}, a AS (SELECT vertex, eta FROM h WHERE k = 3), b AS (SELECT vertex, eta FROM h WHERE k = 2 AND vertex % 3 = 0) SELECT coalesce(a.vertex, b.vertex) AS vertex, round(a.eta, 6) AS e3, round(b.eta, 6) AS e2, (a.eta IS NOT DISTINCT FROM b.eta) AS same FROM a FULL JOIN b ON a.vertex = b.vertex")(
    lambda spark, sf: rounded((lambda t: t.where("k = 3").select("vertex", F.col("eta").alias("e3")).join(t.where("k = 2 and vertex % 3 = 0").select("vertex", F.col("eta").alias("e2")), "vertex", "full").withColumn("same", F.col("e3").eqNullSafe(F.col("e2"))))(eta_of(spark, sf)), "e3", "e2"))
query("op_join_theta", "SELECT count(*) AS n FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey")(
    lambda spark, sf: (lambda a: a.join(a.select(F.col("l_orderkey").alias("o"), F.col("l_partkey").alias("q")), (F.col("l_orderkey") == F.col("o")) & (F.col("l_partkey") < F.col("q"))).agg(F.count("*").alias("n")))(scan(spark, sf, "lineitem").select("l_orderkey", "l_partkey")))
query("op_join_grid", "SELECT k::INTEGER AS k, n_nationkey FROM nation, (SELECT unnest(range(1, 6)) AS k)")(
    lambda spark, sf: scan(spark, sf, "nation").select("n_nationkey").crossJoin(F.broadcast(spark.range(1, 6).select(F.col("id").cast("int").alias("k")))))


@query("op_join_range", "SELECT e.event_id, r.bucket FROM events e JOIN (SELECT i::INTEGER AS bucket, i * 37.5 AS lo, i * 37.5 + 50 AS hi FROM (SELECT unnest(range(0, 8)) AS i)) r ON e.value >= r.lo AND e.value < r.hi")
def op_join_range(spark, sf):
    """Values in overlapping ranges: both sides are cut into cells of the axis, joined on the cell, then checked."""
    width = 50.0
    ranges = spark.range(8).select(F.col("id").cast("int").alias("bucket"), (F.col("id") * 37.5).alias("lo"), (F.col("id") * 37.5 + 50).alias("hi"))
    cells = ranges.withColumn("cell", F.explode(F.sequence(F.floor(F.col("lo") / width), F.floor(F.col("hi") / width))))
    events = scan(spark, sf, "events").select("event_id", "value").withColumn("cell", F.floor(F.col("value") / width))
    return events.join(F.broadcast(cells), "cell").where("value >= lo and value < hi").select("event_id", "bucket")


@query("op_join_asof", "SELECT a.event_id, b.event_id AS before_id FROM (SELECT * FROM events WHERE event_type = 'purchase') a ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') b ON a.user_id = b.user_id AND a.ts >= b.ts")
def op_join_asof(spark, sf):
    """The last view at or before each purchase of a user, by one window over both."""
    rows = scan(spark, sf, "events").where("event_type in ('purchase', 'view')").select("event_id", "user_id", "ts", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts", F.desc("event_type"), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    seen = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(w)
    return rows.withColumn("before_id", seen).where("event_type = 'purchase'").select("event_id", "before_id")


@query("op_join_interval", "SELECT count(*) AS n FROM events a JOIN events b ON a.event_type = b.event_type AND a.user_id < b.user_id AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 600000000")
def op_join_interval(spark, sf):
    """Pairs of users within ten minutes: each event joins its own and the two neighbouring time cells."""
    us = F.unix_micros(F.col("ts").cast("timestamp"))
    rows = scan(spark, sf, "events").select("event_type", "user_id", us.alias("t")).withColumn("cell", F.floor(F.col("t") / 600_000_000))
    other = rows.select(F.col("event_type").alias("e"), F.col("user_id").alias("u"), F.col("t").alias("s"), F.explode(F.array(F.col("cell") - 1, F.col("cell"), F.col("cell") + 1)).alias("c"))
    near = (F.col("event_type") == F.col("e")) & (F.col("cell") == F.col("c")) & (F.col("user_id") < F.col("u")) & (F.abs(F.col("t") - F.col("s")) <= 600_000_000)
    return rows.join(other, near).agg(F.count("*").alias("n"))


query("op_join_lateral", f"SELECT u, v, round(p, 6) AS p, place::INTEGER AS place FROM (SELECT *, row_number() OVER (PARTITION BY u ORDER BY round(p, 9) DESC, v) AS place FROM ({O.both_ways(G[MAIN])})) WHERE place <= 3")(
    lambda spark, sf: rounded(answers.strongest_neighbours(edges_of(spark, sf), 3)))


@query("op_join_salted", f"SELECT u AS vertex, round(sum(p * d), 6) AS s FROM ({O.both_ways(G['g_conv'])}) JOIN (SELECT u AS v, count(*) AS d FROM ({O.both_ways(G['g_conv'])}) GROUP BY u) USING (v) GROUP BY u")
def op_join_salted(spark, sf, salts: int = 8):
    """Edges joined to their neighbour's degree with hub keys spread over salts; the small side is repeated for each."""
    both = E.directed(edges_of(spark, sf, "g_conv"))
    deg = E.degrees(edges_of(spark, sf, "g_conv")).select(F.col("vertex").alias("v"), "deg").withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    salted = both.withColumn("salt", F.pmod(F.xxhash64("u", "v"), F.lit(salts)).cast("int"))
    return rounded(salted.join(deg, ["v", "salt"]).groupBy(F.col("u").alias("vertex")).agg(F.sum(F.col("p") * F.col("deg")).alias("s")))


# Aggregates.
query("op_agg_hash", f"SELECT u AS vertex, count(*) AS deg, round(sum(p), 6) AS expected, round(min(p), 6) AS low FROM ({O.both_ways(G[MAIN])}) GROUP BY u")(
    lambda spark, sf: rounded(E.directed(edges_of(spark, sf)).groupBy(F.col("u").alias("vertex")).agg(F.count("*").alias("deg"), F.sum("p").alias("expected"), F.min("p").alias("low"))))
query("op_agg_collect", f"SELECT u AS vertex, array_to_string(list(v ORDER BY v), ',') AS vs FROM ({O.both_ways(G[MAIN])}) GROUP BY u")(
    lambda spark, sf: E.directed(edges_of(spark, sf)).groupBy(F.col("u").alias("vertex")).agg(F.array_join(F.transform(F.array_sort(F.collect_set("v")), lambda x: x.cast("string")), ",").alias("vs")))
query("op_agg_distinct", "SELECT l_suppkey, count(DISTINCT l_orderkey) AS n_orders, count(DISTINCT l_partkey) AS n_parts FROM lineitem GROUP BY l_suppkey")(
    lambda spark, sf: scan(spark, sf, "lineitem").groupBy("l_suppkey").agg(F.count_distinct("l_orderkey").alias("n_orders"), F.count_distinct("l_partkey").alias("n_parts")))
query("op_agg_approx")(lambda spark, sf: E.directed(edges_of(spark, sf)).agg(
    F.approx_count_distinct("v", 0.02).alias("hll"), F.hll_sketch_estimate(F.hll_sketch_agg("v")).alias("sketch"), F.percentile_approx("p", F.array(F.lit(0.25), F.lit(0.5), F.lit(0.75)), 1000).alias("quartiles")))


def _tied_sql(cols: str, group: str) -> str:
    return f"{H} SELECT {cols} FROM h JOIN customer ON vertex = 2 * c_custkey JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY {group}"


query("op_agg_rollup", _tied_sql(cols="k, r_name, n_name, count(*) AS n, round(avg(eta), 6) AS mean_eta", group="ROLLUP (k, r_name, n_name)"))(lambda spark, sf: rounded(_tied(spark, sf).rollup("k", "r_name", "n_name").agg(F.count("*").alias("n"), F.avg("eta").alias("mean_eta"))))
query("op_agg_cube", _tied_sql(cols="k, c_mktsegment, (grouping(k) * 2 + grouping(c_mktsegment))::INTEGER AS level, count(*) AS n", group="CUBE (k, c_mktsegment)"))(
    lambda spark, sf: _tied(spark, sf).cube("k", "c_mktsegment").agg(F.grouping_id().cast("int").alias("level"), F.count("*").alias("n")))
query("op_agg_sets", _tied_sql(cols="k, r_name, count(*) AS n, round(max(eta), 6) AS top", group="GROUPING SETS ((k), (r_name), ())"))(
    lambda spark, sf: rounded(_tied(spark, sf).groupingSets([["k"], ["r_name"], []], "k", "r_name").agg(F.count("*").alias("n"), F.max("eta").alias("top"))))
query("op_agg_pivot", _tied_sql(cols="r_name, " + ", ".join(f"count(*) FILTER (k = {k}) AS n{k}" for k in (1, 2, 3)), group="r_name"))(
    lambda spark, sf: _tied(spark, sf).groupBy("r_name").pivot("k", [1, 2, 3]).agg(F.count(F.lit(1))).select("r_name", *[F.coalesce(F.col(str(k)), F.lit(0).cast("bigint")).alias(f"n{k}") for k in (1, 2, 3)]))
query("op_agg_stats", f"{H}, d AS (SELECT u, count(*) AS d FROM h_e GROUP BY u) SELECT k, round(avg(eta), 6) AS mean, round(stddev_samp(eta), 6) AS std, round(min(eta), 6) AS low, round(max(eta), 6) AS high, round(corr(eta, d), 6) AS c FROM h JOIN d ON d.u = vertex WHERE k <= 4 GROUP BY k")(
    lambda spark, sf: rounded(eta_of(spark, sf).where("k <= 4").join(E.degrees(edges_of(spark, sf)), "vertex").groupBy("k").agg(F.avg("eta").alias("mean"), F.stddev_samp("eta").alias("std"), F.min("eta").alias("low"), F.max("eta").alias("high"), F.corr("eta", "deg").alias("c"))))
query("op_agg_flags", f"{H} SELECT vertex, bool_and(eta >= 0.01) AS all_over, bool_or(eta >= 0.5) AS any_over, arg_max(k, k)::INTEGER AS top_k, round(arg_min(eta, k), 6) AS first_eta FROM h GROUP BY vertex")(
    lambda spark, sf: rounded(eta_of(spark, sf).groupBy("vertex").agg(F.bool_and(F.col("eta") >= 0.01).alias("all_over"), F.bool_or(F.col("eta") >= 0.5).alias("any_over"), F.max_by("k", "k").alias("top_k"), F.min_by("eta", "k").alias("first_eta")), "first_eta"))
query("op_agg_histogram", f"{H} SELECT k, floor(eta * 10)::INTEGER AS bin, count(*) AS n FROM h GROUP BY ALL")(lambda spark, sf: eta_of(spark, sf).groupBy("k", F.floor(F.col("eta") * 10).cast("int").alias("bin")).agg(F.count("*").alias("n")))


def _tied(spark, sf):
    people = scan(spark, sf, "customer").select((F.col("c_custkey") * 2).alias("vertex"), "c_nationkey", "c_mktsegment")
    places = scan(spark, sf, "nation").join(scan(spark, sf, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return eta_of(spark, sf).join(people, "vertex").join(F.broadcast(places), F.col("c_nationkey") == F.col("n_nationkey"))


@query("op_observe", f"SELECT count(*) AS n, round(max(p), 6) AS top FROM ({G[MAIN]})")
def op_observe(spark, sf):
    """Totals taken while the rows are written, without a second job."""
    from pyspark.sql import Observation

    seen = Observation()
    materialize(edges_of(spark, sf).observe(seen, F.count("*").alias("n"), F.max("p").alias("top")), "observed")
    return rounded(spark.createDataFrame([(seen.get["n"], seen.get["top"])], "n bigint, top double"))


# Windows.
query("op_window_rank", f"{H}, r AS (SELECT k, vertex, round(eta, 9) AS e FROM h) SELECT k, vertex, row_number() OVER (PARTITION BY k ORDER BY e DESC, vertex)::INTEGER AS rn, rank() OVER w::INTEGER AS rk, dense_rank() OVER w::INTEGER AS dr, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd, ntile(4) OVER (PARTITION BY k ORDER BY e DESC, vertex)::INTEGER AS q FROM r WINDOW w AS (PARTITION BY k ORDER BY e DESC)")(
    lambda spark, sf: _ranks(eta_of(spark, sf).select("k", "vertex", F.round("eta", 9).alias("e"))))


def _ranks(t):
    w, o = Window.partitionBy("k").orderBy(F.desc("e")), Window.partitionBy("k").orderBy(F.desc("e"), "vertex")
    return rounded(t.select("k", "vertex", F.row_number().over(o).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.percent_rank().over(w).alias("pr"), F.cume_dist().over(w).alias("cd"), F.ntile(4).over(o).alias("q")))


query("op_window_lag", f"{H} SELECT k, vertex, round(lag(eta) OVER w, 6) AS before, round(lead(eta) OVER w, 6) AS after, round(first_value(eta) OVER w, 6) AS first_eta FROM h WINDOW w AS (PARTITION BY vertex ORDER BY k)")(
    lambda spark, sf: (lambda w: rounded(eta_of(spark, sf).select("k", "vertex", F.lag("eta").over(w).alias("before"), F.lead("eta").over(w).alias("after"), F.first("eta").over(w).alias("first_eta"))))(Window.partitionBy("vertex").orderBy("k")))
query("op_window_frames", "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS last3, round(max(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING), 4) AS so_far, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW) AS day FROM events")(
    lambda spark, sf: _frames(scan(spark, sf, "events").select("event_id", "user_id", "ts", "value", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))))


def _frames(t):
    o = Window.partitionBy("user_id").orderBy("ts", "event_id")
    day = Window.partitionBy("user_id").orderBy("us").rangeBetween(-86_400_000_000, 0)
    return t.select("event_id", F.round(F.sum("value").over(o.rowsBetween(-2, 0)), 4).alias("last3"), F.round(F.max("value").over(o.rowsBetween(Window.unboundedPreceding, 0)), 4).alias("so_far"), F.count("*").over(day).alias("day"))


# Sorts, limits, set operations.
query("op_top_k", f"{H} SELECT k, vertex, round(eta, 6) AS eta FROM h ORDER BY round(h.eta, 9) DESC, k, vertex LIMIT 25")(lambda spark, sf: rounded(eta_of(spark, sf).orderBy(F.desc(F.round("eta", 9)), "k", "vertex").limit(25)))
query("op_offset", f"{H} SELECT k, vertex FROM h ORDER BY k, vertex LIMIT 20 OFFSET 30")(lambda spark, sf: eta_of(spark, sf).select("k", "vertex").orderBy("k", "vertex").offset(30).limit(20))
query("op_sort", f"SELECT src, dst FROM ({G[MAIN]})")(lambda spark, sf: edges_of(spark, sf).select("src", "dst").repartition("src").sortWithinPartitions(F.col("src").asc_nulls_last(), "dst"))
_C2, _C3 = "SELECT vertex FROM h WHERE k = 2 AND eta >= 0.2", "SELECT vertex FROM h WHERE k = 3 AND eta >= 0.1"
for _name, _sql in (("union", f"{_C2} UNION {_C3}"), ("union_all", f"{_C2} UNION ALL {_C3}"), ("intersect", f"{_C2} INTERSECT {_C3}"), ("intersect_all", f"{_C2} INTERSECT ALL {_C3}"), ("except", f"{_C2} EXCEPT {_C3}"), ("except_all", f"{_C2} EXCEPT ALL {_C3}")):
    def _sets(spark, sf, name=_name):
        a, b = answers.core_at(eta_of(spark, sf), 2, 0.2), answers.core_at(eta_of(spark, sf), 3, 0.1)
        return {"union": lambda: a.unionByName(b).distinct(), "union_all": lambda: a.unionByName(b, allowMissingColumns=True), "intersect": lambda: a.intersect(b), "intersect_all": lambda: a.intersectAll(b), "except": lambda: a.subtract(b), "except_all": lambda: a.exceptAll(b)}[name]()

    query(f"op_{_name}", f"{H} SELECT * FROM ({_sql})")(_sets)
query("op_dedup", "SELECT DISTINCT l_orderkey, l_suppkey FROM lineitem")(lambda spark, sf: scan(spark, sf, "lineitem").select("l_orderkey", "l_suppkey").dropDuplicates())

# Scalar functions.
query("op_math", "SELECT l_orderkey, l_linenumber, round(exp(-l_quantity / 2), 6) AS e, floor(log2(l_quantity))::INTEGER AS l2, ceil(l_quantity / 7)::INTEGER AS c, least(l_quantity, 20.0) AS small, abs(l_linenumber - 3)::INTEGER AS a, bit_count(l_orderkey)::INTEGER AS bits FROM lineitem")(
    lambda spark, sf: rounded(scan(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", F.exp(-F.col("l_quantity") / 2).alias("e"), F.floor(F.log2("l_quantity")).cast("int").alias("l2"), F.ceil(F.col("l_quantity") / 7).cast("int").alias("c"), F.least("l_quantity", F.lit(20.0)).alias("small"), F.abs(F.col("l_linenumber") - 3).cast("int").alias("a"), F.bit_count("l_orderkey").cast("int").alias("bits")), "e"))
query("op_arrays", f"WITH {O.adjacency_cte(G[MAIN])} SELECT vertex, len(list_filter(ps, lambda x: x > 0.5)) AS strong, round(list_max(ps), 6) AS top, len(ps[1:2]) AS head, list_contains(vs, 1) AS has_one FROM a")(
    lambda spark, sf: rounded(adjacency_of(spark, sf).select("vertex", F.size(F.filter(probs(), lambda x: x > 0.5)).cast("bigint").alias("strong"), F.array_max(probs()).alias("top"), F.size(F.slice("nbrs", 1, 2)).cast("bigint").alias("head"), F.exists("nbrs", lambda e: e["v"] == 1).alias("has_one")), "top"))
query("op_maps", "SELECT user_id, max(n) FILTER (event_type = 'view') AS views, count(*) AS kinds FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL) GROUP BY user_id")(
    lambda spark, sf: scan(spark, sf, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m")).select("user_id", F.try_element_at("m", F.lit("view")).alias("views"), F.size(F.map_keys("m")).cast("bigint").alias("kinds")))
query("op_strings", "SELECT doc_id, length(text) AS n, md5(text) AS h, substr(trim(text, ' '), 1, 10) AS head, len(regexp_extract_all(lower(text), '[a-z]{8,}')) AS long_words FROM documents")(
    lambda spark, sf: scan(spark, sf, "documents").select("doc_id", F.length("text").cast("bigint").alias("n"), F.md5("text").alias("h"), F.substring(F.trim("text"), 1, 10).alias("head"), F.size(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]{8,}"), F.lit(0))).cast("bigint").alias("long_words")))
query("op_dates", "SELECT event_id, date_trunc('hour', ts) AS h, year(ts)::INTEGER AS y, dayofweek(ts)::INTEGER + 1 AS dow, epoch_us(ts) AS us FROM events")(
    lambda spark, sf: scan(spark, sf, "events").select("event_id", F.date_trunc("hour", "ts").cast("timestamp_ntz").alias("h"), F.year("ts").alias("y"), F.dayofweek("ts").alias("dow"), F.unix_micros(F.col("ts").cast("timestamp")).alias("us")))
query("op_json", "SELECT event_id, json_extract_string(props, '$.k')::BIGINT AS k FROM events")(
    lambda spark, sf: scan(spark, sf, "events").select("event_id", F.try_variant_get(F.parse_json("props"), "$.k", "bigint").alias("k")))
query("op_url", "SELECT page_id, regexp_extract(url, '^[a-z]+', 0) AS scheme, regexp_extract(url, '://([^/?#]*)', 1) AS host FROM pages")(
    lambda spark, sf: scan(spark, sf, "pages").select("page_id", F.parse_url("url", F.lit("PROTOCOL")).alias("scheme"), F.parse_url("url", F.lit("HOST")).alias("host")))
query("op_casts", f"SELECT src, dst, p::DECIMAL(18, 6)::VARCHAR AS p FROM ({G[MAIN]})")(lambda spark, sf: edges_of(spark, sf).select("src", "dst", F.col("p").cast("decimal(18,6)").cast("string").alias("p")))

# SQL functions, table functions, the facade.
_A = O.adjacency_cte(G[MAIN])


def _sql(text: str):
    def run(spark, sf):
        sqlfuncs.register(spark)
        adjacency_of(spark, sf).select("vertex", probs().alias("ps"), F.size("nbrs").alias("d")).createOrReplaceTempView("adj_lists")
        return rounded(spark.sql(text))

    return run


_KPROB2 = f"WITH {_A} SELECT vertex, round({O.state_sql('ps', '2')}[3], 6) AS kprob FROM a"
query("sql_k_prob", _KPROB2)(_sql("SELECT vertex, k_prob(ps, 2) AS kprob FROM adj_lists"))
query("sql_k_prob_fast", _KPROB2)(_sql("SELECT vertex, k_prob_fast(ps, 2) AS kprob FROM adj_lists"))
query("sql_pmf", f"WITH {_A} SELECT vertex, round({O.state_sql('ps', '(len(ps) + 1)')}[1], 6) AS none FROM a")(_sql("SELECT vertex, degree_pmf(ps)[0] AS none FROM adj_lists"))
query("sql_merge", f"WITH {_A} SELECT vertex, round({O.state_sql('ps', '2')}[2], 6) AS one FROM a")(
    _sql("SELECT vertex, pb_merge(pb_state(slice(ps, 1, 1), 2), pb_state(slice(ps, 2, size(ps)), 2), 2)[1] AS one FROM adj_lists"))
query("sql_merge_agg", _KPROB2)(_sql("SELECT vertex, pb_merge_agg(st)[2] AS kprob FROM (SELECT vertex, pb_state(array(p), 2) AS st FROM (SELECT vertex, explode(ps) AS p FROM adj_lists)) GROUP BY vertex"))
query("sql_edge_probability", "SELECT l_orderkey, l_linenumber, round(1 - exp(-l_quantity / 2), 6) AS p FROM lineitem")(
    lambda spark, sf: rounded(scan(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", edge_probability(F.col("l_quantity")).alias("p"))))
query("udtf_groups", f"SELECT vertex, g::INTEGER AS grp, (g * 4)::BIGINT AS begin_ix, least((g + 1) * 4, d)::BIGINT AS end_ix FROM (SELECT u AS vertex, d, unnest(range(0, (d + 3) // 4)) AS g FROM (SELECT u, count(*) AS d FROM ({O.both_ways(G[MAIN])}) GROUP BY u))")(
    _sql("SELECT vertex, g.* FROM adj_lists, LATERAL neighbor_groups(d, 2, 2) g"))
query("udtf_worlds", "SELECT * FROM (VALUES (0, 0.056::DOUBLE), (1, 0.332), (2, 0.468), (3, 0.144)) AS t(degree, chance)")(
    _sql("SELECT degree, sum(chance) AS chance FROM worlds(array(0.8D, 0.3D, 0.6D)) GROUP BY degree"))
query("sql_best_theta", "SELECT 0.6::DOUBLE AS theta")(_sql("SELECT best_theta(array(named_struct('x', 0.9D, 'p', 0.5D), named_struct('x', 0.6D, 'p', 0.8D)), 1) AS theta"))


@query("sql_decompose", f"{H} SELECT k, count(*) AS n, round(max(eta), 6) AS top FROM h GROUP BY k")
def sql_decompose(spark, sf):
    edges_of(spark, sf).createOrReplaceTempView("main_edges")
    sqlfuncs.decompose_sql(spark, "main_edges", "main_eta", method="opt")
    return rounded(spark.sql("SELECT k, count(*) AS n, max(eta) AS top FROM main_eta GROUP BY k"))
