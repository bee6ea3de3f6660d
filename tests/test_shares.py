"""The ks of one graph dealt to tasks."""

import itertools

from pyspark.sql import functions as F

from probcore.operators import cores, peel
from probcore.queries import solving

from .conftest import SMALL


def clique(n):
    return [(a, b, 0.3 + (a * 7 + b * 3) % 10 / 20) for a, b in itertools.combinations(range(n), 2)]


def test_no_edge_is_shuffled_for_each_k(spark, edges):
    graph = edges(clique(16))
    found = peel.decompose(graph, method="batch")
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "Sort" not in plan and "Generate" not in plan
    # 15 ks in 12 tasks, each with at least one k of its own.
    tasks = found.withColumn("task", F.spark_partition_id()).groupBy("task").agg(F.collect_set("k").alias("ks")).collect()
    assert len(tasks) == 12 and sorted(k for t in tasks for k in t["ks"]) == list(range(1, 16))
    # The variant with the bound goes through all ks in one task.
    shown = lambda t: {(r["k"], r["vertex"]): round(r["eta"], 9) for r in t.collect()}
    assert shown(found) == shown(peel.decompose(graph, method="lb"))


def test_given_ks_and_graphs_without_edges(spark, edges):
    graph = edges(clique(6))
    assert {r["k"] for r in peel.decompose(graph, [2, 4, 40], "batch").collect()} == {2, 4}
    assert peel.decompose(graph, [9], "seq").count() == 0
    assert peel.decompose(graph.limit(0), method="batch").count() == 0


def test_core_numbers_by_shuffle_and_by_sending_the_values(spark, edges, monkeypatch):
    graph = edges([*clique(6), (5, 6, 0.5), (6, 7, 0.5)])
    plan = lambda: cores.with_edge_core(graph, sent)._jdf.queryExecution().executedPlan().toString()
    sent = cores.core_numbers(graph)
    assert plan().count("BroadcastHashJoin") == 2
    want = {v: 5 if v < 6 else 1 for v in range(8)}
    assert {r["vertex"]: r["core"] for r in sent.collect()} == want
    monkeypatch.setattr(cores, "SENT", 2)
    assert {r["vertex"]: r["core"] for r in cores.core_numbers(graph).collect()} == want


def test_w4_peels_all_graphs_in_one_job(spark, monkeypatch):
    made, real = [], solving.materialize
    monkeypatch.setattr(solving, "materialize", lambda df, label="t": made.append(label) or real(df, label))
    rows = solving._w4(spark, SMALL).collect()
    assert len(made) == 1
    assert [(r["graph"], r["method"]) for r in rows] == [(g, m) for g, n in (("g_csr", 3), ("g_nn", 3), ("g_uk", 2), ("g_em", 2)) for m in ("float32", "opt", "fixpoint")[:n]]
    # The smallest tables leave some graphs without a core at these ks; they have no row to compare.
    full = [r for r in rows if r["n"]]
    assert {r["graph"] for r in full} >= {"g_csr", "g_nn"}, rows
    assert all(r["emr"] == 1.0 and r["mae"] < 1e-9 for r in full if r["method"] == "opt"), rows
    assert all(r["mae"] < 1e-4 for r in full), rows
