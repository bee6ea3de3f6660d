"""Thresholds: literal graphs, every variant, exhaustive subsets, invariants, updates."""

import itertools
import random
import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from probcore.operators import answers, cores, fixpoint, metrics, peel, states
from probcore.operators.driver_peel import driver_peel
from probcore.operators.edges import BadEdges, canonical, validated
from probcore.plans import planner
from probcore.queries.solving import LITERAL

#: Answers from all vertex subsets in exact fractions, by graph and k.
ANSWERS = {
    "diamond": {1: dict.fromkeys((1, 2, 3, 4), .88), 2: {1: .42, 2: .32, 3: .42, 4: .42}},
    "triangle_tail": {1: {0: .8, 1: .8, 2: .9, 3: .9}, 2: dict.fromkeys((0, 1, 2), .3)},
    "star": {1: dict.fromkeys(range(6), .5)},
    "clique4": {1: dict.fromkeys(range(4), .875), 2: dict.fromkeys(range(4), .5), 3: dict.fromkeys(range(4), .125)},
    "certain_square": {1: dict.fromkeys(range(4), 1.0), 2: dict.fromkeys(range(4), 1.0)},
    "path5": {1: {0: .9, 1: .9, 2: .8, 3: .7, 4: .6}},
    "two_parts": {1: {0: .3, 1: .3, 10: .99, 11: .99, 12: .99}, 2: dict.fromkeys((10, 11, 12), .81)},
    "nine": {1: {0: .6, 1: .88, 2: .88, 3: .88, 4: .88, 5: .8, 6: .552, 7: .6, 8: .5}, 2: {1: .42, 2: .32, 3: .42, 4: .42, 5: .12, 6: .12, 7: .12}},
}


def table(df):
    return {(r["k"], r["vertex"]): r["eta"] for r in df.collect()}


def expected(name):
    return {(k, v): x for k, own in ANSWERS[name].items() for v, x in own.items()}


def subsets(rows, k):
    """Thresholds straight from the definition: the best least k-probability over all vertex sets."""
    vertices = sorted({v for a, b, _ in rows for v in (a, b)})
    best = dict.fromkeys(vertices, 0.0)
    for n in range(1, len(vertices) + 1):
        for own in itertools.combinations(vertices, n):
            inside = set(own)
            near = {u: [p for a, b, p in rows if (a == u and b in inside) or (b == u and a in inside)] for u in own}
            least = min(states.tails([np.array(near[u])], k)[0] for u in own)
            for u in own:
                best[u] = max(best[u], least)
    return {(k, v): x for v, x in best.items() if x > 0}


@pytest.mark.parametrize("name", sorted(LITERAL))
def test_literal_graphs(spark, edges, name):
    frame = edges(LITERAL[name])
    want = expected(name)
    for got in (table(fixpoint.fixpoint(frame)), table(peel.decompose(frame, method="seq")), table(peel.decompose(frame, method="opt"))):
        assert got == pytest.approx(want, abs=1e-9)


@pytest.mark.parametrize("method", sorted(peel.PLANS))
def test_variants_agree(spark, edges, method):
    rows = [(a, b, p) for a, b, p in random_graph(18, 0.4, 3)]
    want = table(peel.decompose(edges(rows), method="seq"))
    got = table(peel.decompose(edges(rows), method=method, c=1, lanes=4, slots=2, per_slot=4))
    assert got == pytest.approx(want, abs=1e-5 if method == "float32" else 1e-12)


def random_graph(n, density, seed):
    r = random.Random(seed)
    return [(a, b, round(r.uniform(0.05, 1.0), 2)) for a in range(n) for b in range(a + 1, n) if r.random() < density]


@pytest.mark.parametrize("seed", [1, 2])
def test_against_all_subsets(spark, edges, seed):
    rows = random_graph(8, 0.6, seed)
    got = table(fixpoint.fixpoint(edges(rows)))
    for k in {k for k, _ in got}:
        assert {x: y for x, y in got.items() if x[0] == k} == pytest.approx(subsets(rows, k), abs=1e-9)


@pytest.mark.parametrize("minimum, evaluate", [("cell", "row_udf"), ("tree", "cells"), ("tree", "gather"), ("tree", "messages")])
def test_driver_loops(spark, edges, minimum, evaluate):
    got = table(driver_peel(edges(LITERAL["diamond"]), 2, minimum, evaluate))
    assert got == pytest.approx({k: v for k, v in expected("diamond").items() if k[0] == 2}, abs=1e-9)


def test_invariants_and_bounds(spark, edges):
    rows = random_graph(20, 0.4, 5)
    frame = edges(rows)
    eta = fixpoint.fixpoint(frame)
    assert fixpoint.certify(frame, eta).count() == 0
    assert answers.monotone_violations(eta).count() == 0
    assert answers.nesting_violations(eta, frame, 2, 0.1, 0.4).count() == 0
    assert {r["vertex"] for r in answers.core_at(eta, 2, 0.3).collect()} == {r["vertex"] for r in answers.core_direct(frame, 2, 0.3).collect()}
    per_k = {r["k"]: r["n"] for r in eta.groupBy("k").agg(F.count("*").alias("n")).collect()}
    numbers = [r["core"] for r in cores.core_numbers(frame).collect()]
    assert per_k == {k: sum(c >= k for c in numbers) for k in per_k}
    assert {(r["vertex"], r["core"]) for r in cores.core_numbers(frame).collect()} == {(r["vertex"], r["core"]) for r in cores.core_numbers(frame, "peel").collect()}


def test_metamorphic(spark, edges):
    rows = random_graph(14, 0.4, 7)
    want = table(fixpoint.fixpoint(edges(rows)))
    moved = table(fixpoint.fixpoint(edges([(b + 100, a + 100, p) for a, b, p in rows])))
    assert {(k, v - 100): x for (k, v), x in moved.items()} == pytest.approx(want)
    fewer = table(fixpoint.fixpoint(edges(rows[1:])))
    assert all(fewer.get(key, 0) <= x + 1e-12 for key, x in want.items())
    sure = table(fixpoint.fixpoint(edges([(a, b, 1.0) for a, b, _ in rows])))
    assert set(sure.values()) == {1.0} and set(sure) == set(want)


def test_updates(spark, edges):
    rows = random_graph(16, 0.4, 9)
    before = fixpoint.fixpoint(edges(rows))
    cut = edges(rows[5:])
    assert table(fixpoint.update(cut, before, grown=False)) == pytest.approx(table(fixpoint.fixpoint(cut)), abs=1e-9)
    assert table(fixpoint.update(edges(rows), fixpoint.fixpoint(cut), grown=True)) == pytest.approx(table(before), abs=1e-9)


def test_planner_chunks_and_blocks(spark, edges):
    rows = random_graph(16, 0.5, 11) + [(100, 101, 0.5)]
    want = table(peel.decompose(edges(rows), method="seq"))
    assert table(planner.solve(edges(rows))) == pytest.approx(want)
    assert table(planner.residue(edges(rows))) == pytest.approx(want)
    assert table(planner.solve_in_blocks(edges(rows), 2)) == pytest.approx(want)
    assert table(fixpoint.fixpoint_chunked(edges(rows), 2, 4)) == pytest.approx({x: y for x, y in want.items() if x[0] == 2})
    assert planner.choose(edges(rows), task_edges=5).method == "fixpoint"
    assert planner.choose(edges(rows)).method == "opt"


def test_components_are_dealt_to_tasks(spark, edges):
    rows = [(2 * i, 2 * i + 1, 0.5) for i in range(300)]
    frame = edges(rows)
    choice = planner.choose(frame, task_edges=20)
    assert choice.method == "opt" and choice.largest_component == 1
    load = [r["n"] for r in frame.join(choice.parts.withColumnRenamed("vertex", "src"), "src").groupBy("comp").agg(F.count("*").alias("n")).collect()]
    assert len(load) > 20 and max(load) <= 20
    assert table(planner.solve(frame, task_edges=20)) == {(1, v): 0.5 for v in range(600)}


def test_hubs_step_by_ranges(spark, edges, monkeypatch):
    monkeypatch.setattr(fixpoint, "HUB", 4)
    rows = random_graph(16, 0.6, 21) + [(100, 101 + i, 0.25 + 0.5 * (i % 2)) for i in range(60)]
    assert table(fixpoint.fixpoint(edges(rows))) == pytest.approx(table(peel.decompose(edges(rows), method="seq")), abs=1e-9)


def test_cores_of_a_star(spark):
    star = spark.range(1, 50_001).select(F.lit(0).cast("bigint").alias("src"), F.col("id").alias("dst"), F.lit(0.5).alias("p"))
    assert cores.core_numbers(star).groupBy("core").count().collect() == [(1, 50_001)]


def test_a_certificate_can_fail(spark, edges):
    frame = edges(random_graph(14, 0.5, 31))
    good = peel.decompose(frame, method="batch").select("k", "vertex", "eta", "peel_rank")
    assert fixpoint.certify(frame, good).count() == 0 and fixpoint.certify(frame, good.drop("peel_rank")).count() == 0
    kinds = lambda t: {r["problem"] for r in fixpoint.certify(frame, t).collect()}
    assert kinds(good.limit(0)) == {"missing"}
    assert "missing" in kinds(good.where("k <> 1")) and "missing" in kinds(good.where("k <> 2"))
    assert "too_high" in kinds(good.withColumn("eta", F.when(F.col("vertex") == 3, F.col("eta") + 0.05).otherwise(F.col("eta"))))
    assert kinds(good.withColumn("eta", F.col("eta") / 2)) >= {"too_low"}
    assert "extra" in kinds(good.unionByName(good.limit(1).withColumn("k", F.lit(50))))


def test_updates_touch_their_components_only(spark, edges):
    rows, far = random_graph(14, 0.4, 9), [(a + 50, b + 50, p) for a, b, p in random_graph(10, 0.5, 2)]
    before = fixpoint.fixpoint(edges(rows[3:] + far))
    grown = fixpoint.update(edges(rows + far), before, grown=True, changed=edges(rows[:3]))
    assert table(grown) == pytest.approx(table(fixpoint.fixpoint(edges(rows + far))), abs=1e-9)
    back = fixpoint.update(edges(rows[3:] + far), grown, grown=False, changed=edges(rows[:3]))
    assert table(back) == pytest.approx(table(before), abs=1e-9)
    marked = before.withColumn("eta", F.when(F.col("vertex") >= 50, F.lit(0.123)).otherwise(F.col("eta")))
    kept = table(fixpoint.update(edges(rows + far), marked, grown=True, changed=edges(rows[:3])))
    assert all(x == 0.123 for (k, v), x in kept.items() if v >= 50)


def test_work_shrinks(spark, edges):
    frame = edges(random_graph(30, 0.3, 13))
    known = cores.core_numbers(frame)
    sums = {m: peel.work_counts(peel.decompose(frame, method=m, cores=known), m).agg(*[F.sum(c).alias(c) for c in peel.COUNTS]).first() for m in ("basic", "batch", "lb", "vertex_centric", "edge_centric")}
    total = lambda m, c: sums[m][c]
    assert total("batch", "rounds") < total("basic", "rounds")
    assert total("batch", "evals") < total("basic", "evals")
    assert total("lb", "evals") <= total("batch", "evals")
    assert total("lb", "reused") > 0 and total("lb", "cells") < total("batch", "cells")
    assert total("vertex_centric", "evals") > total("edge_centric", "evals")


def test_empty_and_bad_input(spark, edges):
    empty = edges([])
    assert fixpoint.fixpoint(empty).count() == 0
    assert peel.decompose(empty).count() == 0
    assert cores.core_numbers(empty).count() == 0
    with pytest.raises(ValueError):
        peel.decompose(edges([(0, 1, .5)]), method="nothing")
    with pytest.raises(ValueError):
        peel.decompose(edges([(0, 1, .5)]), ks=[0])
    with pytest.raises(ValueError):
        peel.decompose(edges([(0, 1, .5)]), c=0)
    with pytest.raises(BadEdges):
        validated(edges([(0, 0, .5)]))
    with pytest.raises(BadEdges):
        validated(edges([(0, 1, 1.5)]))
    with pytest.raises(Exception, match="twice"):
        canonical(edges([(0, 1, .5), (1, 0, .5)])).collect()
    assert validated(edges([(0, 1, 0.0), (1, 2, .5)])).count() == 1


def test_equivalence_measures(spark):
    a = spark.createDataFrame([(1, 1, .5), (1, 2, .25), (1, 3, .1)], "k int, vertex bigint, eta double")
    b = spark.createDataFrame([(1, 1, .5), (1, 2, .2500004), (1, 3, .2)], "k int, vertex bigint, eta double")
    row = metrics.equivalence(a, b).first()
    assert (row["n"], row["emr"], row["tmr"]) == (3, pytest.approx(2 / 3), pytest.approx(2 / 3)) and row["mae"] == pytest.approx(.1)


@pytest.mark.parametrize("minimum, batch", [(m, b) for m in ("scan", "heap", "tree", "buckets", "queues") for b in ("none", "both")])
def test_searches_give_the_same_order(minimum, batch):
    """Every search finds the same least vertices, with ties and over several levels of a tree."""
    from dataclasses import replace

    rows = np.array([(a, b, p) for a, b, p in random_graph(60, 0.1, 4)] + [(100 + a, 101 + a, 0.5) for a in range(50)])
    graph = lambda: peel.Graph(rows[:, 0].astype(int), rows[:, 1].astype(int), rows[:, 2])
    want, _ = peel.peel(graph(), 1, replace(peel.PLANS["seq"], minimum="scan", batch=batch))
    got, count = peel.peel(graph(), 1, replace(peel.PLANS["seq"], minimum=minimum, batch=batch, fanout=4))
    assert got == want and count["edges"] == len(rows)


def test_a_round_of_a_tree_looks_at_a_few_blocks_only():
    """The least of n vertices is found and kept by log n blocks: a million vertices need seconds for a thousand rounds, not minutes."""
    search = peel.Search(peel.PLANS["basic"], 1_000_000)
    search.put(np.arange(1_000_000), np.linspace(0.1, 0.9, 1_000_000))
    began = time.perf_counter()
    for i in range(1000):
        assert search.least()[1] == i
        search.drop(np.array([i]))
    assert time.perf_counter() - began < 5
    assert search.below(0.1009).tolist() == list(range(1000, 1124 + 1))
