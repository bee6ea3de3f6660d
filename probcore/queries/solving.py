"""Solvers and their variants, questions to the thresholds, measures and workloads."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import answers, fixpoint, metrics, peel
from ..operators.driver_peel import DRIVER_PLANS, driver_peel
from ..operators.cores import restrict_to_core
from ..operators.edges import degrees, directed
from ..plans import graphs, planner, workloads
from ..plans import oracles as O
from ..sources.pins import materialize
from ..sources.tables import scan
from .base import KS, MAIN, adjacency_of, cores_of, edges_of, eta_of, parts_of, query, rounded

G = graphs.SQL
ETA = O.eta_query(MAIN, KS)
H = f"WITH RECURSIVE {O.thresholds(G[MAIN], KS)}"
SHOWN = ("k", "vertex", "eta")


def _shown(df):
    return rounded(df.select(*SHOWN))


def _parts(spark, sf, graph, method):
    """Connected components for variants that look at every vertex left in each round, so that a round looks at one component only."""
    plan = peel.PLANS[method]
    return parts_of(spark, sf, graph) if plan.minimum == "scan" and plan.batch == "none" else None


def _peel(name: str, method: str, graph: str = MAIN, ks=None, sql: str | None = ETA) -> None:
    query(name, sql)(lambda spark, sf: _shown(peel.decompose(edges_of(spark, sf, graph), ks, method, cores_of(spark, sf, graph), _parts(spark, sf, graph, method))))


for _m in ("seq", "batch_equal", "batch_below", "batch", "lb", "lb_only", "rc", "ap", "lbal", "opt", "task", "bucket", "naive", "kp", "mr", "basic", "vertex_centric", "edge_centric"):
    _peel(f"peel_{_m}", _m)
_peel("peel_opt_g_uk", "opt", "g_uk", [16, 20], O.eta_query("g_uk", "[16, 20]"))
_peel("peel_opt_g_nn", "opt", "g_nn", None, O.eta_query("g_nn", "range(1, 27)"))
_peel("peel_batch_g_em", "batch", "g_em", None, O.eta_query("g_em", "range(1, 8)"))
_peel("peel_lb_g_lab", "lb", "g_lab", [1, 2, 4], O.eta_query("g_lab", "[1, 2, 4]"))
_peel("single_k", "batch", ks=[3], sql=O.eta_query(MAIN, "[3]"))


def _small(spark, sf):
    """The tiny graph at its largest k, for loops that run a job a round."""
    cores = cores_of(spark, sf, "g_nn")
    k = cores.agg(F.max("core")).first()[0]
    return restrict_to_core(edges_of(spark, sf, "g_nn"), cores, k), k


_SMALL = f"WITH RECURSIVE {O.thresholds(G['g_nn'], 'range(1, 27)')} SELECT k, vertex, round(eta, 6) AS eta FROM h WHERE k = (SELECT max(k) FROM h)"
for _name, (_minimum, _evaluate) in DRIVER_PLANS.items():
    query(_name.replace("peel", "loop"), _SMALL)(lambda spark, sf, m=_minimum, e=_evaluate: _shown(driver_peel(*_small(spark, sf), m, e)))

query("fixpoint", ETA)(lambda spark, sf: _shown(fixpoint.fixpoint(graphs.build_graph(spark, sf, MAIN))))
query("fixpoint_g_nn", O.eta_query("g_nn", "range(1, 27)"))(lambda spark, sf: _shown(fixpoint.fixpoint(edges_of(spark, sf, "g_nn"))))
query("fixpoint_no_frontier", ETA)(lambda spark, sf: _shown(fixpoint.fixpoint(edges_of(spark, sf), cores=cores_of(spark, sf), frontier=False)))
query("fixpoint_blocks", ETA)(lambda spark, sf: _shown(planner.solve_in_blocks(edges_of(spark, sf), 3)))
query("fixpoint_chunked", O.eta_query(MAIN, "[4]"))(lambda spark, sf: _shown(fixpoint.fixpoint_chunked(edges_of(spark, sf), 4)))
query("planned", ETA)(lambda spark, sf: _shown(planner.solve(edges_of(spark, sf))))
query("residue", O.eta_query("g_doc", "range(1, 5)"))(lambda spark, sf: _shown(planner.residue(edges_of(spark, sf, "g_doc"), range(1, 5))))
_NO_PROBLEM = "SELECT 1::INTEGER AS k, 1::BIGINT AS vertex, 0.0::DOUBLE AS eta, 'none' AS problem WHERE false"
query("certify", _NO_PROBLEM)(lambda spark, sf: fixpoint.certify(edges_of(spark, sf), eta_of(spark, sf)))
query("certify_ranked", _NO_PROBLEM)(lambda spark, sf: fixpoint.certify(edges_of(spark, sf), peel.decompose(edges_of(spark, sf), method="batch", cores=cores_of(spark, sf)).select("k", "vertex", "eta", "peel_rank")))


@query("certify_planted", f"""{H}, p AS (SELECT k, vertex, CASE WHEN k = 2 AND vertex % 11 = 4 THEN eta + 0.01 ELSE eta END AS eta, k = 2 AND vertex % 11 = 4 AS bad FROM h)
    SELECT k, vertex, round(eta, 6) AS eta, 'too_high' AS problem FROM p WHERE bad
    UNION ALL SELECT 99, vertex, 0.5, 'extra' FROM h WHERE k = 1 AND vertex % 13 = 2
    UNION ALL SELECT k, vertex, NULL, 'missing' FROM h WHERE k = (SELECT max(k) FROM h)""")
def certify_planted(spark, sf):
    """A table with planted errors: raised values, rows over the core number, and all rows of the largest k missing."""
    eta = eta_of(spark, sf)
    top = eta.agg(F.max("k")).first()[0] or 0
    bad = (F.col("k") == 2) & (F.col("vertex") % 11 == 4)
    wrong = eta.where(F.col("k") < top).withColumn("eta", F.when(bad, F.col("eta") + 0.01).otherwise(F.col("eta")))
    more = eta.where("k = 1 and vertex % 13 = 2").select(F.lit(99).alias("k"), "vertex", F.lit(0.5).alias("eta"))
    found = fixpoint.certify(edges_of(spark, sf), wrong.unionByName(more))
    return rounded(found.where("problem <> 'unstable'"))


_CUT = f"SELECT * FROM ({G[MAIN]}) WHERE (src + dst) % 10 <> 1"
query("fixpoint_update", f"WITH RECURSIVE {O.thresholds(_CUT, 'range(1, 8)')} SELECT k, vertex, round(eta, 6) AS eta FROM h")(
    lambda spark, sf: _shown(fixpoint.update(edges_of(spark, sf).where((F.col("src") + F.col("dst")) % 10 != 1), eta_of(spark, sf), grown=False, ks=range(1, 6))))


@query("fixpoint_update_grown", ETA)
def fixpoint_update_grown(spark, sf):
    """From the answer of the cut graph back to the whole one."""
    cut = (F.col("src") + F.col("dst")) % 10 != 1
    before = fixpoint.fixpoint(edges_of(spark, sf).where(cut))
    return _shown(fixpoint.update(edges_of(spark, sf), before, grown=True, changed=edges_of(spark, sf).where(~cut)))


# Questions.
query("core_lookup", f"{H} SELECT vertex FROM h WHERE k = 2 AND eta >= 0.3")(lambda spark, sf: answers.core_at(eta_of(spark, sf), 2, 0.3))
query("core_direct", f"{H} SELECT vertex FROM h WHERE k = 2 AND eta >= 0.3")(lambda spark, sf: answers.core_direct(edges_of(spark, sf), 2, 0.3))
query("core_edges", f"{H} SELECT src, dst, round(p, 6) AS p FROM ({G[MAIN]}) WHERE src IN (SELECT vertex FROM h WHERE k = 2 AND eta >= 0.3) AND dst IN (SELECT vertex FROM h WHERE k = 2 AND eta >= 0.3)")(
    lambda spark, sf: rounded(answers.core_edges(eta_of(spark, sf), edges_of(spark, sf), 2, 0.3)))
query("eta_degree", f"{H} SELECT vertex, max(k)::INTEGER AS eta_degree FROM h WHERE eta >= 0.1 GROUP BY vertex")(lambda spark, sf: answers.eta_degree(eta_of(spark, sf), 0.1))
query("monotone_in_k", "SELECT 1::INTEGER AS k, 1::BIGINT AS vertex, 0.0::DOUBLE AS eta WHERE false")(lambda spark, sf: answers.monotone_violations(eta_of(spark, sf)))
query("nested_in_eta", "SELECT 1::BIGINT AS vertex WHERE false")(lambda spark, sf: answers.nesting_violations(eta_of(spark, sf), edges_of(spark, sf), 2, 0.2, 0.4))
_A = O.adjacency_cte(G[MAIN])
_CHOOSE = " + ".join(f"(CASE {i} WHEN 0 THEN 1 WHEN 1 THEN n ELSE n * (n - 1) / 2.0 END) * pow(m, {i}) * pow(1 - m, n - {i})" for i in range(3))
query("binomial_lower_bound", f"WITH {_A}, b AS (SELECT vertex, len(ps) AS n, list_min(ps) AS m, ps FROM a) SELECT vertex, round(CASE WHEN n < 3 THEN 0 ELSE greatest(0, 1 - ({_CHOOSE})) END, 6) + 0.0 AS bound, round({O.state_sql('ps', '3')}[4], 6) AS kprob FROM b")(
    lambda spark, sf: rounded(answers.binomial_bound(adjacency_of(spark, sf), 3)))
query("top_vertices", f"{H} SELECT k, vertex, round(eta, 6) AS eta, place::INTEGER AS place FROM (SELECT *, row_number() OVER (PARTITION BY k ORDER BY round(eta, 9) DESC, vertex) AS place FROM h) WHERE place <= 10")(
    lambda spark, sf: rounded(answers.top_vertices(eta_of(spark, sf), 10)))
_COMP = """{h}, i AS (SELECT vertex FROM h WHERE k = {k} AND eta >= {eta}), l AS (SELECT u, v FROM h_e WHERE u IN (SELECT vertex FROM i) AND v IN (SELECT vertex FROM i)),
    r AS (SELECT u AS v, u AS c FROM l UNION SELECT l.v, r.c FROM r JOIN l ON l.u = r.v) SELECT v AS vertex, min(c) AS comp FROM r GROUP BY v"""
query("core_components", _COMP.format(h=H, k=2, eta=0.5))(lambda spark, sf: answers.core_components(eta_of(spark, sf), edges_of(spark, sf), 2, 0.5))
query("eta_spectrum", f"{H}, l AS (SELECT k, round(eta, 6) AS eta, count(*) AS n FROM h GROUP BY ALL) SELECT k, eta, n, sum(n) OVER (PARTITION BY k ORDER BY eta DESC)::BIGINT AS core_size FROM l")(
    lambda spark, sf: answers.eta_spectrum(eta_of(spark, sf)))
query("eta_pivot", f"{H} SELECT vertex, {', '.join(f'round(max(eta) FILTER (k = {k}), 6) AS k{k}' for k in range(1, 6))} FROM h GROUP BY vertex")(
    lambda spark, sf: rounded(answers.eta_pivot(eta_of(spark, sf), [1, 2, 3, 4, 5])))
query("world_logprob", f"SELECT count(*) AS n_edges, count(*) FILTER ((src + dst) % 3 = 0) AS n_present, round(sum(ln(CASE WHEN (src + dst) % 3 = 0 THEN p ELSE 1 - p END)), 6) AS logp FROM ({G[MAIN]})")(
    lambda spark, sf: rounded(answers.world_logprob(edges_of(spark, sf), (F.col("src") + F.col("dst")) % 3 == 0)))

# Measures.
_OTHER = "SELECT k, vertex, eta + CASE vertex % 3 WHEN 1 THEN 4e-7::DOUBLE WHEN 2 THEN 3e-6::DOUBLE ELSE 0 END AS eta FROM h"
query("equivalence", f"{H}, o AS ({_OTHER}) SELECT count(*) AS n, round(avg((round(h.eta, 6) = round(o.eta, 6))::INT), 6) AS emr, round(avg((abs(h.eta - o.eta) <= 1e-6)::INT), 6) AS tmr, round(avg(abs(h.eta - o.eta)) * 1e6, 3) AS ae_millionths, round(max(abs(h.eta - o.eta)) * 1e6, 3) AS mae_millionths FROM h JOIN o USING (k, vertex)")(
    lambda spark, sf: _measured(metrics.equivalence(eta_of(spark, sf), eta_of(spark, sf).withColumn("eta", F.col("eta") + F.when(F.col("vertex") % 3 == 1, 4e-7).when(F.col("vertex") % 3 == 2, 3e-6).otherwise(0.0)))))
query("w4_equivalence")(lambda spark, sf: _w4(spark, sf))


def _measured(df):
    return df.select("n", F.round("emr", 6).alias("emr"), F.round("tmr", 6).alias("tmr"), F.round(F.col("ae") * 1e6, 3).alias("ae_millionths"), F.round(F.col("mae") * 1e6, 3).alias("mae_millionths"))


def _w4(spark, sf):
    """Single and double precision on four graphs, and the fixed point on two, against sequential peeling; all peeling is one job, so that its tasks run side by side."""
    chosen = {"g_csr": [1, 2, 3, 4, 5], "g_nn": [2, 4, 8], "g_uk": [16, 20], "g_em": [1, 2, 3]}
    found, out = None, None
    for method in ("opt", "seq", "float32"):
        for graph, ks in chosen.items():
            one = peel.decompose(edges_of(spark, sf, graph), ks, method, cores_of(spark, sf, graph)).select(F.lit(graph).alias("graph"), F.lit(method).alias("method"), *SHOWN)
            found = one if found is None else found.unionByName(one)
    found = materialize(found, "found")
    for graph, ks in chosen.items():
        of = lambda method: found.where((F.col("graph") == graph) & (F.col("method") == method)).select(*SHOWN)  # noqa: B023, E731
        for method in ("float32", "opt", "fixpoint")[:3 if graph in ("g_csr", "g_nn") else 2]:
            other = eta_of(spark, sf, graph).where(F.col("k").isin(ks)) if method == "fixpoint" else of(method)
            one = metrics.equivalence(of("seq"), other).select(F.lit(graph).alias("graph"), F.lit(method).alias("method"), "*")
            out = one if out is None else out.unionByName(one)
    return out


_LOG = [("g_a", "base", 10.0, "ok"), ("g_a", "base", 14.0, "ok"), ("g_a", "fast", 2.0, "ok"), ("g_b", "base", 90.0, "ok"), ("g_b", "fast", 3.0, "ok"), ("g_c", "base", 28800.0, "timeout"), ("g_c", "fast", 9.0, "ok")]
_VALUES = ", ".join(f"('{g}', '{m}', {s}::DOUBLE, '{o}')" for g, m, s, o in _LOG)


def _log(spark):
    return spark.createDataFrame([("w3", g, "-", m, i, o, s, {"kprob_s": s / 2, "busy_s": s * 6, "slots": 8.0, "rows": s * 100, "peak_mb": s}) for i, (g, m, s, o) in enumerate(_LOG)], metrics.RUN_LOG)


#: Events read as a run log: a user is a graph, a kind of event a method, its value gives the seconds.
_EVENTS = "l AS (SELECT user_id::VARCHAR AS graph, event_type AS method, sqrt(value + 1) AS s, CASE WHEN value >= 200 THEN 'timeout' ELSE 'ok' END AS o, event_id FROM events WHERE user_id IS NOT NULL AND value IS NOT NULL)"


def _event_log(spark, sf):
    s = F.sqrt(F.col("value") + 1)
    share = F.create_map(F.lit("kprob_s"), s / (F.col("event_id") % 4 + 1))
    status = F.when(F.col("value") >= 200, "timeout").otherwise("ok")
    rows = scan(spark, sf, "events").where("user_id is not null and value is not null")
    return rows.select(F.lit("w3").alias("workload"), F.col("user_id").cast("string").alias("graph"), F.lit("-").alias("sf"), F.col("event_type").alias("method"), (F.col("event_id") % 1_000_000).cast("int").alias("repeat"),
                       status.alias("status"), s.alias("seconds"), share.alias("counters"))


query("speedup", f"WITH {_EVENTS}, a AS (SELECT graph, method, avg(s) FILTER (o = 'ok') AS s, bool_and(o = 'ok') AS ok FROM l GROUP BY graph, method) SELECT round(avg(b.s / t.s) FILTER (b.ok), 6) AS average, round(max(b.s / t.s) FILTER (b.ok), 6) AS peak, count(*) FILTER (NOT b.ok) AS n_timeouts FROM a b JOIN a t ON b.graph = t.graph AND b.method = 'view' AND t.method = 'purchase'")(
    lambda spark, sf: rounded(metrics.speedup(_event_log(spark, sf), "view", "purchase")))
query("run_summary", f"WITH {_EVENTS} SELECT graph, method, round(avg(s) FILTER (o = 'ok'), 6) AS mean_s, round(stddev_samp(s) FILTER (o = 'ok'), 6) AS std_s, CASE WHEN bool_and(o = 'ok') THEN 'ok' ELSE 'INF' END AS status FROM l GROUP BY ALL")(
    lambda spark, sf: rounded(metrics.run_summary(_event_log(spark, sf))))
query("kprob_share", f"WITH {_EVENTS} SELECT graph, method, round(sum(s / (event_id % 4 + 1)) / sum(s), 6) AS share FROM l GROUP BY ALL")(lambda spark, sf: rounded(metrics.kprob_share(_event_log(spark, sf))))
query("utilisation", f"WITH l(graph, method, s, o) AS (VALUES {_VALUES}) SELECT graph, method, round(sum(s * 6) / sum(8 * s), 6) AS slot_util, round(sum(s * 100) / sum(s), 6) AS rows_per_s, max(s) AS peak_mb FROM l GROUP BY ALL")(
    lambda spark, sf: rounded(metrics.utilisation(_log(spark))))


def _counters(spark, sf, methods, graph=MAIN, ks=None):
    out = None
    for m in methods:
        one = peel.work_counts(peel.decompose(edges_of(spark, sf, graph), ks, m, cores_of(spark, sf, graph)), m)
        out = one if out is None else out.unionByName(one)
    return out


query("work_counters")(lambda spark, sf: _counters(spark, sf, ("seq", "basic", "batch", "lb", "opt")))
query("w7_ablation")(lambda spark, sf: _counters(spark, sf, ("naive", "kp", "mr", "basic"), "g_nn"))
query("w8_ablation")(lambda spark, sf: _counters(spark, sf, ("basic", "rc", "ap", "lbal", "opt")))
query("w1_share")(lambda spark, sf: _counters(spark, sf, ("seq",), "g_uk", [16, 20]))
query("w1_share_seconds")(lambda spark, sf: workloads.kprob_time(spark, sf, (MAIN, "g_nn")))
query("w5_seconds")(lambda spark, sf: workloads.scalability(spark, sf, MAIN, "opt"))
query("w6_seconds")(lambda spark, sf: workloads.utilisation(spark, sf, MAIN, 3))
query("w9_seconds")(lambda spark, sf: workloads.sensitivity(spark, sf, "g_conv", 2))
_COMPARED = ("seq", "task", "bucket", "opt", "vertex_centric", "edge_centric")


@query("w3_comparison", f"""WITH RECURSIVE {O.thresholds(G[MAIN], KS)} SELECT '{MAIN}' AS graph, method, k, count(*) AS n, round(sum(eta), 4) AS total
    FROM h CROSS JOIN (VALUES {', '.join(f"('{m}')" for m in _COMPARED)}) AS m(method) GROUP BY method, k""")
def w3_comparison(spark, sf):
    """What every compared method finds, all k of one graph; `workloads.compare` has the seconds."""
    out = None
    for m in _COMPARED:
        found = peel.decompose(edges_of(spark, sf), None, m, cores_of(spark, sf)).groupBy("k").agg(F.count("*").alias("n"), F.sum("eta").alias("total"))
        one = rounded(found.select(F.lit(MAIN).alias("graph"), F.lit(m).alias("method"), "k", "n", "total"), decimals=4)
        out = one if out is None else out.unionByName(one)
    return out



# Worked examples, as literal graphs.
LITERAL = {
    "diamond": [(1, 2, .8), (1, 3, .6), (1, 4, .7), (2, 4, .4), (3, 4, .7)],
    "triangle_tail": [(0, 1, .5), (0, 2, .6), (1, 2, .7), (2, 3, .9)],
    "star": [(0, i, .5) for i in range(1, 6)],
    "clique4": [(a, b, .5) for a in range(4) for b in range(a + 1, 4)],
    "certain_square": [(0, 1, 1.0), (1, 2, 1.0), (2, 3, 1.0), (0, 3, 1.0), (0, 2, 1.0)],
    "path5": [(0, 1, .9), (1, 2, .8), (2, 3, .7), (3, 4, .6)],
    "two_parts": [(0, 1, .3), (10, 11, .9), (10, 12, .9), (11, 12, .9)],
    "nine": [(0, 1, .6), (1, 2, .8), (1, 3, .6), (1, 4, .7), (2, 4, .4), (3, 4, .7), (2, 5, .8), (5, 6, .3), (5, 7, .6), (6, 7, .2), (4, 6, .2), (7, 8, .5)],
}
_SHIFT = {name: 100 * (i + 1) for i, name in enumerate(LITERAL)}
_LITERAL_EDGES = "SELECT * FROM (VALUES " + ", ".join(f"({a + _SHIFT[n]}::BIGINT, {b + _SHIFT[n]}::BIGINT, {p}::DOUBLE)" for n, e in LITERAL.items() for a, b, p in e) + ") AS t(src, dst, p)"


@query("w10_examples", f"WITH RECURSIVE {O.thresholds(_LITERAL_EDGES, 'range(1, 5)')} SELECT k, vertex, round(eta, 6) AS eta FROM h")
def w10_examples(spark, sf):
    """All literal graphs side by side, each in an id range of its own."""
    rows = [(a + _SHIFT[n], b + _SHIFT[n], float(p)) for n, e in LITERAL.items() for a, b, p in e]
    return _shown(peel.decompose(spark.createDataFrame(rows, "src bigint, dst bigint, p double"), method="seq"))


# Uses.
query("w11_fraud", _COMP.format(h=H, k=3, eta=0.2))(lambda spark, sf: answers.core_components(eta_of(spark, sf), edges_of(spark, sf), 3, 0.2))
_UK = f"WITH RECURSIVE {O.thresholds(G['g_uk'], '[20]')}"
query("w11_influence", f"{_UK} SELECT vertex // 2 AS user_id, round(eta, 6) AS eta, place::INTEGER AS place FROM (SELECT *, row_number() OVER (ORDER BY round(eta, 9) DESC, vertex) AS place FROM h WHERE vertex % 2 = 0) WHERE place <= 20")(
    lambda spark, sf: rounded(answers.top_vertices(eta_of(spark, sf, "g_uk", (20,)).where("vertex % 2 = 0"), 20).select((F.col("vertex") / 2).cast("bigint").alias("user_id"), "eta", "place")))
_LAB = f"WITH RECURSIVE {O.thresholds(G['g_lab'], '[2]')}"
query("w11_clusters", _COMP.format(h=_LAB, k=2, eta=0.05))(lambda spark, sf: answers.core_components(eta_of(spark, sf, "g_lab", (2,)), edges_of(spark, sf, "g_lab"), 2, 0.05))
