"""Derived graphs, the deterministic layer, degree probabilities, minimum searches and grain."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from ..functions import expressions as X
from ..operators import cores as C
from ..operators import edges as E
from ..operators import metrics, reduce, sampling, schedule, states
from ..plans import graphs
from ..plans import oracles as O
from ..sources.pins import materialize
from ..sources.tables import scan
from .base import KS, MAIN, SQL, adjacency_of, cores_of, edges_of, probs, query, rounded

G = graphs.SQL
A = O.adjacency_cte(G[MAIN])
CORES = O.cores_cte(G[MAIN], 7)

for _name in graphs.BUILDERS:
    query(_name, f"SELECT src, dst, round(p, 6) AS p FROM ({G[_name]})")(lambda spark, sf, n=_name: rounded(graphs.build_graph(spark, sf, n)))

#: Largest k that can occur in each graph at the scale of the correctness check, for reference core numbers.
_TOPS = {"g_csr": 7, "g_nn": 26, "g_em": 12, "g_bm": 4, "g_pg": 8, "g_lab": 24, "g_conv": 5, "g_uk": 60}
for _name in _TOPS:
    query(f"graph_stats_{_name}", f"""WITH RECURSIVE {O.cores_cte(G[_name], _TOPS[_name])}, d AS (SELECT u, count(*) AS d FROM ({O.both_ways(G[_name])}) GROUP BY u)
        SELECT (SELECT count(*) FROM d) AS v, (SELECT sum(d) // 2 FROM d)::BIGINT AS e, (SELECT max(d) FROM d) AS d_max, (SELECT max(core) FROM c) AS k_max""")(
        lambda spark, sf, n=_name: metrics.graph_stats(edges_of(spark, sf, n), cores_of(spark, sf, n)))

_GRAPHS = ("g_csr", "g_nn", "g_em", "g_uk")


@query("w2_stats", " UNION ALL ".join(f"SELECT '{n}' AS graph, count(DISTINCT u) AS v, count(*) // 2 AS e FROM ({O.both_ways(G[n])})" for n in G))
def w2_stats(spark, sf):
    """One graph after the other: each leaves one row, and its shuffle files are dropped before the next begins."""
    out = None
    for n in G:
        one = graphs.degrees(spark, sf, n).agg(F.count("*").alias("v"), F.coalesce((F.sum("deg") / 2).cast("bigint"), F.lit(0)).alias("e")).select(F.lit(n).alias("graph"), "v", "e")
        one = materialize(one, "stats")
        out = one if out is None else out.unionByName(one)
    return out


@query("w12_probability", f"SELECT rule, round(avg(p), 6) AS mean_p, round(max(p), 6) AS max_p FROM (SELECT unnest(['exponential', 'identity', 'minmax', 'rounded']) AS rule, unnest([1 - exp(-w / 2.0::DOUBLE), least(w, 1.0::DOUBLE), w::DOUBLE / max(w) OVER (), round(1 - exp(-w / 2.0::DOUBLE), 2)]) AS p FROM (SELECT count(*) AS w FROM events GROUP BY user_id, json_extract_string(props, '$.k'))) GROUP BY rule")
def w12_probability(spark, sf):
    pairs = graphs.user_key_pairs(scan(spark, sf, "events"))
    w = pairs.groupBy(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst")).agg(F.count("*").alias("w"))
    out = None
    for rule in ("exponential", "identity", "minmax", "rounded"):
        one = E.from_weights(w, rule).agg(F.avg("p").alias("mean_p"), F.max("p").alias("max_p")).select(F.lit(rule).alias("rule"), "mean_p", "max_p")
        out = one if out is None else out.unionByName(one)
    return rounded(out)


# Deterministic layer.
query("degree", f"SELECT u AS vertex, count(*) AS deg FROM ({O.both_ways(G[MAIN])}) GROUP BY u")(lambda spark, sf: E.degrees(edges_of(spark, sf)))
query("k_core_3", f"WITH RECURSIVE {CORES} SELECT vertex FROM c WHERE core >= 3")(lambda spark, sf: C.k_core(edges_of(spark, sf), 3))
query("core_numbers", f"WITH RECURSIVE {CORES} SELECT vertex, core FROM c")(lambda spark, sf: C.core_numbers(edges_of(spark, sf)))
query("core_numbers_by_level", f"WITH RECURSIVE {CORES} SELECT vertex, core FROM c")(lambda spark, sf: C.core_numbers(edges_of(spark, sf), "peel"))
query("k_max", f"WITH RECURSIVE {CORES} SELECT max(core) AS k_max FROM c")(lambda spark, sf: C.k_max(cores_of(spark, sf)))
query("core_subgraph", f"WITH RECURSIVE {CORES} SELECT src, dst, round(p, 6) AS p FROM ({G[MAIN]}) JOIN c a ON a.vertex = src JOIN c b ON b.vertex = dst WHERE a.core >= 3 AND b.core >= 3")(
    lambda spark, sf: rounded(C.restrict_to_core(edges_of(spark, sf), cores_of(spark, sf), 3)))
query("adjacency_sizes", f"WITH {A} SELECT vertex, len(ps) AS deg, vs[1] AS first_nbr, round(ps[1], 6) AS first_p FROM a")(
    lambda spark, sf: rounded(E.adjacency(edges_of(spark, sf)).select("vertex", F.size("nbrs").cast("bigint").alias("deg"), F.get("nbrs", F.lit(0))["v"].alias("first_nbr"), F.get("nbrs", F.lit(0))["p"].alias("first_p"))))
query("csr_offsets", f"WITH {A} SELECT vertex, (sum(len(ps)) OVER (ORDER BY vertex) - len(ps))::BIGINT AS off FROM a")(lambda spark, sf: E.csr_offsets(E.adjacency(edges_of(spark, sf))))
query("csr_arrays", f"SELECT u AS vertex, (row_number() OVER (ORDER BY u, v) - 1)::BIGINT AS pos, v AS nbr, round(p, 6) AS p FROM ({O.both_ways(G[MAIN])})")(
    lambda spark, sf: rounded(E.csr_arrays(E.adjacency(edges_of(spark, sf))).select("vertex", "pos", "nbr", "p")))
query("adjacency_chunks", f"SELECT u AS vertex, count(*) AS deg FROM ({O.both_ways(G['g_conv'])}) GROUP BY u")(
    lambda spark, sf: E.adjacency_chunks(edges_of(spark, sf, "g_conv"), 256).groupBy("vertex").agg(F.sum(F.size("nbrs")).alias("deg")))


# Degree probabilities.
def _kprob(k: int) -> str:
    return f"WITH {A} SELECT vertex, round({O.state_sql('ps', str(k))}[{k + 1}], 6) AS kprob FROM a"


query("kprob_worlds", _kprob(2))(lambda spark, sf: rounded(sampling.kprob_worlds(adjacency_of(spark, sf), 2)))
query("kprob_dp", _kprob(3))(lambda spark, sf: rounded(adjacency_of(spark, sf).select("vertex", X.tail_by_complement(probs(), F.lit(3)).alias("kprob"))))
query("kprob_tail", _kprob(3))(lambda spark, sf: rounded(adjacency_of(spark, sf).select("vertex", X.tail(probs(), F.lit(3)).alias("kprob"))))
query("kprob_profile", f"WITH {A}, s AS (SELECT vertex, {O.state_sql('ps', '4')} AS st FROM a) SELECT vertex, j::INTEGER AS j, round(greatest(0.0, 1 - coalesce(list_sum(st[1:j]), 0)), 6) + 0.0 AS pr FROM s, (SELECT unnest(range(0, 5)) AS j)")(
    lambda spark, sf: rounded(adjacency_of(spark, sf).select("vertex", F.posexplode(X.profile(probs(), F.lit(4))).alias("j", "pr"))))
query("degree_pmf", f"WITH {A}, s AS (SELECT vertex, {O.state_sql('ps', '(len(ps) + 1)')} AS st, len(ps) AS d FROM a) SELECT vertex, j::INTEGER AS j, round(st[j + 1], 6) AS pr FROM (SELECT vertex, st, unnest(range(0, d + 1)) AS j FROM s)")(
    lambda spark, sf: rounded(adjacency_of(spark, sf).select("vertex", F.posexplode(X.pmf(probs())).alias("j", "pr"))))
query("kprob_alive", f"WITH a AS (SELECT u AS vertex, coalesce(list(p ORDER BY v) FILTER (v % 7 <> 0), []) AS ps FROM ({O.both_ways(G[MAIN])}) GROUP BY u) SELECT vertex, round({O.state_sql('ps', '2')}[3], 6) AS kprob FROM a")(
    lambda spark, sf: rounded(adjacency_of(spark, sf).select("vertex", X.tail(F.transform(F.filter("nbrs", lambda e: e["v"] % 7 != 0), lambda e: e["p"]), F.lit(2)).alias("kprob"))))
query("one_prob_closed", f"SELECT u AS vertex, round(1 - product(1 - p), 6) AS kprob FROM ({O.both_ways(G[MAIN])}) GROUP BY u")(
    lambda spark, sf: rounded(adjacency_of(spark, sf).select("vertex", X.one_of_many(probs()).alias("kprob"))))
query("kprob_edge_cases", f"WITH {A} SELECT vertex, k::INTEGER AS k, round(CASE k WHEN 0 THEN 1 WHEN len(ps) THEN list_aggregate(ps, 'product') ELSE 0 END, 6) + 0.0::DOUBLE AS kprob FROM (SELECT vertex, ps, unnest([0, len(ps), len(ps) + 1]) AS k FROM a)")(
    lambda spark, sf: rounded(adjacency_of(spark, sf).select("vertex", probs().alias("ps"), F.explode(F.array(F.lit(0), F.size("nbrs"), F.size("nbrs") + 1)).alias("k")).select("vertex", "k", X.tail(F.col("ps"), F.col("k")).alias("kprob"))))
_U = "('0x' || substr(md5(concat_ws(':', '7', src::VARCHAR, dst::VARCHAR, world::VARCHAR)), 1, 8))::BIGINT / 4294967296.0::DOUBLE"
query("kprob_mc", f"""WITH e AS MATERIALIZED ({G[MAIN]}), d AS (SELECT src, dst, world FROM e, (SELECT unnest(range(0, 64)) AS world) WHERE {_U} < p),
    n AS (SELECT world, u, count(*) AS d FROM (SELECT world, unnest([src, dst]) AS u FROM d) GROUP BY ALL), h AS (SELECT u, count(*) AS h FROM n WHERE d >= 2 GROUP BY u)
    SELECT u AS vertex, coalesce(h, 0) / 64.0::DOUBLE AS estimate FROM (SELECT DISTINCT unnest([src, dst]) AS u FROM e) LEFT JOIN h USING (u)""")(lambda spark, sf: sampling.kprob_mc(edges_of(spark, sf), 2))


@query("kprob_extend", f"WITH RECURSIVE {CORES}, a AS (SELECT u AS vertex, list(p ORDER BY v) AS ps FROM ({O.both_ways(G[MAIN])}) JOIN c x ON x.vertex = u AND x.core >= 2 JOIN c y ON y.vertex = v AND y.core >= 2 GROUP BY u) SELECT vertex, round({O.state_sql('ps', '2')}[3], 6) AS kprob FROM a")
def kprob_extend(spark, sf):
    """States of k = 3 shrunk to k = 2, with only the neighbours of core number 2 folded in."""
    rows = C.with_edge_core(edges_of(spark, sf), cores_of(spark, sf))
    high = E.adjacency(rows.where("ec >= 3")).select("vertex", X.state_of(probs(), F.lit(3)).alias("st"))
    new = E.adjacency(rows.where("ec = 2")).select("vertex", probs().alias("more"))
    both = high.join(new, "vertex", "full")
    start = F.when(F.col("st").isNull(), X.start_state(F.lit(2))).otherwise(X.shrink_state(F.col("st"), F.lit(2)))
    grown = F.aggregate(F.coalesce("more", F.array().cast("array<double>")), start, lambda st, p: X.fold_edge(st, p, F.lit(2)))
    return rounded(both.select("vertex", F.get(grown, F.lit(2)).alias("kprob")))


def _each(adj, one, k):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = [x.values.to_numpy(zero_copy_only=False) for x in batch.column("ps")]
            yield pa.RecordBatch.from_arrays([batch.column("vertex"), pa.array([float(one(x, k)) for x in lists], pa.float64())], ["vertex", "kprob"])

    return adj.select("vertex", probs().alias("ps")).mapInArrow(run, "vertex long, kprob double")


query("kprob_lanes", _kprob(4))(lambda spark, sf: rounded(_each(adjacency_of(spark, sf), states.lane_tail, 4)))
query("kprob_split_lanes", _kprob(3))(lambda spark, sf: rounded(_each(adjacency_of(spark, sf), states.split_tail, 3)))
query("kprob_float32")(lambda spark, sf: _each(adjacency_of(spark, sf), lambda x, k: states.tails([x], k, np.float32)[0], 3))


@query("kprob_units", " UNION ALL ".join(f"SELECT *, '{u}' AS unit FROM ({_kprob(3)})" for u in ("row", "batch", "split")))
def kprob_units(spark, sf):
    """One vertex a call, many vertices a batch, one vertex over many tasks: the same values."""
    from ..operators.driver_peel import _evaluate

    adj = adjacency_of(spark, sf)
    rows = adj.select("vertex", probs().alias("ps"))
    parts = {"row": _evaluate(rows, 3, "row_udf"), "batch": _evaluate(rows, 3, "cells"), "split": schedule.kprob_block(adj, 3, 4)}
    out = None
    for unit, one in parts.items():
        one = one.select("vertex", "kprob", F.lit(unit).alias("unit"))
        out = one if out is None else out.unionByName(one)
    return rounded(out)


@query("lane_sums", f"WITH {A}, s AS (SELECT vertex, {O.state_sql('ps', '5')} AS st FROM a) SELECT vertex, lane::INTEGER AS lane, round(CASE lane WHEN 0 THEN st[1] + st[3] + st[5] ELSE st[2] + st[4] END, 6) AS total FROM s, (SELECT unnest([0, 1]) AS lane)")
def lane_sums(spark, sf):
    """Cells below k dealt round robin to two lanes, each summed apart."""
    st = adjacency_of(spark, sf).select("vertex", X.state_of(probs(), F.lit(5)).alias("st"))
    cells = st.select("vertex", F.posexplode(F.slice("st", 1, 5)).alias("i", "x"))
    return rounded(cells.groupBy("vertex", F.pmod("i", F.lit(2)).alias("lane")).agg(F.sum("x").alias("total")))


# Minimum searches, on the k-probabilities of the 3-core.
_STATE = f"""{CORES}, a AS (SELECT u AS vertex, list(p ORDER BY v) AS ps FROM ({O.both_ways(G[MAIN])}) JOIN c x ON x.vertex = u AND x.core >= 3 JOIN c y ON y.vertex = v AND y.core >= 3 GROUP BY u),
    s AS (SELECT vertex, round({O.state_sql('ps', '3')}[4], 9) AS kprob FROM a)"""


def _state(spark, sf):
    inside = C.restrict_to_core(edges_of(spark, sf), cores_of(spark, sf), 3)
    return E.adjacency(inside).select("vertex", F.round(X.tail(probs(), F.lit(3)), 9).alias("kprob"))


for _name, _f in (("min_global_cell", reduce.min_single), ("min_hierarchical", reduce.min_vertex), ("min_tree", reduce.min_tree), ("min_bucketed", reduce.min_bucketed)):
    query(_name, f"WITH RECURSIVE {_STATE} SELECT vertex, round(kprob, 6) AS kprob FROM s ORDER BY s.kprob, vertex LIMIT 1")(lambda spark, sf, f=_f: rounded(f(_state(spark, sf))))
query("min_ties", f"WITH RECURSIVE {_STATE} SELECT min(vertex) AS vertex, count(*) AS n FROM s WHERE kprob = (SELECT min(kprob) FROM s)")(
    lambda spark, sf: (lambda s: s.groupBy("kprob").agg(F.min("vertex").alias("vertex"), F.count("*").alias("n")).orderBy("kprob").limit(1).select("vertex", "n"))(_state(spark, sf)))

# Grain and balance.
_SIZE = "CASE WHEN k = 1 THEN 1 ELSE 1 << length(bin(k - 1)) END"
query("lane_groups", f"SELECT k, least(32, {_SIZE})::BIGINT AS size, (32 // least(32, {_SIZE}))::BIGINT AS groups, count(*) AS n FROM (SELECT l_quantity::INTEGER AS k FROM lineitem) GROUP BY k")(
    lambda spark, sf: schedule.lane_groups(_quantities(spark, sf)))
query("lane_utilisation", f"SELECT k, round(k / CASE WHEN k > 32 THEN ceil(k / 32.0) * 32 ELSE {_SIZE} END, 6) AS used, count(*) AS n FROM (SELECT l_quantity::INTEGER AS k FROM lineitem) GROUP BY k")(
    lambda spark, sf: rounded(metrics.lane_utilisation(_quantities(spark, sf))))


def _quantities(spark, sf):
    """(k, n): the quantities of order lines as degree requirements, with their numbers of lines."""
    return scan(spark, sf, "lineitem").select(F.col("l_quantity").cast("int").alias("k")).groupBy("k").agg(F.count("*").alias("n"))


query("split_states", f"""WITH r AS (SELECT u, p, v, row_number() OVER (PARTITION BY u ORDER BY v) - 1 AS i FROM ({O.both_ways(G[MAIN])})), a AS (SELECT u AS vertex, (i % 8)::INTEGER AS grp, list(p ORDER BY i) AS ps FROM r GROUP BY ALL),
    s AS (SELECT vertex, grp, {O.state_sql('ps', '3')} AS st FROM a) SELECT vertex, grp, j::INTEGER AS j, round(st[j + 1], 6) AS pr FROM s, (SELECT unnest(range(0, 4)) AS j)""")(
    lambda spark, sf: rounded(schedule.split_states(adjacency_of(spark, sf), 3).select("vertex", "grp", F.posexplode("st").alias("j", "pr"))))
query("merge_tree", _kprob(3))(lambda spark, sf: rounded(schedule.tail_of(schedule.merge_tree(schedule.split_states(adjacency_of(spark, sf), 3), 3), 3)))
query("block_kprob", _kprob(4))(lambda spark, sf: rounded(schedule.kprob_block(adjacency_of(spark, sf), 4)))
query("chunk_kprob", _kprob(2))(lambda spark, sf: rounded(schedule.chunk_kprob(adjacency_of(spark, sf), 2, 4)))
query("adaptive_kprob", _kprob(3))(lambda spark, sf: rounded(schedule.adaptive_kprob(adjacency_of(spark, sf), 3, 8, 200)))
_D = f"(SELECT u AS vertex, count(*) AS deg FROM ({O.both_ways(G[MAIN])}) GROUP BY u)"
query("grain_plan", f"WITH d AS {_D} SELECT vertex, CASE WHEN (SELECT count(*) FROM d) <= 8 THEN 'coarse' WHEN (SELECT count(*) FROM d) > 8 * 200 THEN 'fine' WHEN deg >= (SELECT avg(deg) FROM d) THEN 'coarse' ELSE 'fine' END AS grain FROM d")(
    lambda spark, sf: schedule.grain_split(E.degrees(edges_of(spark, sf)), 8, 200))


@query("grain_boundaries", "SELECT c_nationkey, c_mktsegment, count(*) AS n, CASE WHEN count(*) <= 8 THEN 'coarse' WHEN count(*) > 256 THEN 'fine' ELSE 'mixed' END AS grain FROM customer GROUP BY GROUPING SETS ((c_nationkey, c_mktsegment), (c_nationkey), ())")
def grain_boundaries(spark, sf):
    """The grain for as many vertices as a group of customers has, small groups and large ones."""
    from ..operators.peel import choose_grain

    keys = ("c_nationkey", "c_mktsegment")
    groups = scan(spark, sf, "customer").groupingSets([keys, keys[:1], ()], *keys).agg(F.count("*").alias("n"))
    return groups.withColumn("grain", F.udf(lambda n: choose_grain(n, 8, 32), "string")("n"))


def _runs(c: int, k: int, graph: str = MAIN) -> str:
    n = c * k
    return f"(SELECT vertex, g::INTEGER AS grp, (g * {n})::BIGINT AS begin_ix, least((g + 1) * {n}, d)::BIGINT AS end_ix FROM (SELECT vertex, d, unnest(range(0, ((d + {n - 1}) // {n})::BIGINT)) AS g FROM (SELECT u AS vertex, count(*) AS d FROM ({O.both_ways(G[graph])}) GROUP BY u)))"


query("neighbor_groups", f"SELECT * FROM {_runs(2, 2)}")(lambda spark, sf: schedule.neighbor_groups(adjacency_of(spark, sf), 2, 2))
query("task_balance", f"""WITH r AS (SELECT *, (end_ix - begin_ix) * 2 AS cost, vertex % 64 AS b FROM {_runs(2, 2)}), o AS (SELECT *, sum(cost) OVER (ORDER BY b, vertex, grp) - cost AS before, sum(cost) OVER () AS total FROM r)
    SELECT least(floor(before * 8 / total), 7)::INTEGER AS task, sum(cost)::BIGINT AS cost FROM o GROUP BY 1""")(lambda spark, sf: schedule.balanced_tasks(schedule.neighbor_groups(adjacency_of(spark, sf), 2, 2), 2, 8))
query("task_static", f"SELECT (vertex % 8)::INTEGER AS task, (sum(deg) * 2)::BIGINT AS cost FROM {_D} GROUP BY 1")(lambda spark, sf: schedule.static_tasks(adjacency_of(spark, sf), 2, 8))
query("supernodes", f"SELECT u AS vertex, count(*) AS deg FROM ({O.both_ways(G['g_conv'])}) GROUP BY u HAVING count(*) > 64")(lambda spark, sf: schedule.supernodes(adjacency_of(spark, sf, "g_conv"), 2, 32))
query("chunk_cost", f"SELECT max((end_ix - begin_ix) * 2)::BIGINT AS max_cost FROM {_runs(32, 2, 'g_conv')}")(lambda spark, sf: schedule.max_task_cost(schedule.neighbor_groups(adjacency_of(spark, sf, "g_conv"), 2, 32), 2))


def _sweep(graph: str, k: int) -> str:
    return f"""SELECT c::INTEGER AS c, sum(ceil(d / (c * {k})))::BIGINT AS groups, (max(least(d, c * {k})) * {k})::BIGINT AS max_cost, (sum(ceil(d / (c * {k})) - 1) * {k * k})::BIGINT AS merge_cost
        FROM (SELECT u, count(*) AS d FROM ({O.both_ways(G[graph])}) GROUP BY u), (SELECT unnest([2, 8, 32, 128, 512, 2048]) AS c) GROUP BY c"""


query("sweep_c", _sweep("g_conv", 2))(lambda spark, sf: schedule.sweep_c(adjacency_of(spark, sf, "g_conv"), 2))
query("w9_sweep", " UNION ALL ".join(f"SELECT '{g}' AS graph, * FROM ({_sweep(g, k)})" for g, k in (("g_conv", 2), ("g_uk", 8), ("g_uh", 8))))(
    lambda spark, sf: (lambda f: f("g_conv", 2).unionByName(f("g_uk", 8)).unionByName(f("g_uh", 8)))(lambda g, k: materialize(schedule.sweep_degrees(graphs.degrees(spark, sf, g), k).select(F.lit(g).alias("graph"), "*"), "sweep")))
_PERCENT = "(((({0} % 2147483648) * 2654435761) % 4294967296) * 100) // 4294967296"
_SAMPLE = f"""SELECT percent::INTEGER AS percent, count(*) AS v, (sum(d) // 2)::BIGINT AS e, max(d) AS d_max FROM (SELECT percent, u, count(*) AS d FROM (
    SELECT percent, unnest([src, dst]) AS u FROM ({{}}), (SELECT unnest([20, 40, 60, 80, 100]) AS percent) WHERE {_PERCENT.format('src')} < percent AND {_PERCENT.format('dst')} < percent) GROUP BY ALL) GROUP BY percent"""
query("induced_sample_stats", _SAMPLE.format(G[MAIN]))(lambda spark, sf: sampling.sample_stats(edges_of(spark, sf)))
query("w5_sample", _SAMPLE.format(G["g_cs"]))(lambda spark, sf: sampling.sample_stats(edges_of(spark, sf, "g_cs")))
