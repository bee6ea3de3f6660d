"""Degree probabilities: worked vectors, and agreement of all forms."""

import itertools

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from probcore.functions import expressions as X
from probcore.operators import states

PROBS = st.lists(st.floats(0.0, 1.0), min_size=0, max_size=9)


def brute(probs, k):
    total = 0.0
    for world in itertools.product((0, 1), repeat=len(probs)):
        if sum(world) >= k:
            total += np.prod([p if on else 1 - p for p, on in zip(probs, world, strict=True)])
    return total


@pytest.mark.parametrize("k, want", [(0, 1.0), (1, 0.552), (2, 0.136), (3, 0.012), (4, 0.0)])
def test_worked_vector(k, want):
    assert states.tails([np.array([0.2, 0.3, 0.2])], k)[0] == pytest.approx(want, abs=1e-12)


def test_exact_distribution():
    st_ = states.fold(np.array([[0.8, 0.3, 0.6]]), 4)[0]
    assert st_[:4] == pytest.approx([0.056, 0.332, 0.468, 0.144], abs=1e-12)


@settings(max_examples=60, deadline=None)
@given(PROBS, st.integers(1, 5))
def test_all_forms_agree(probs, k):
    x = np.array(probs)
    want = brute(probs, k)
    assert states.tails([x], k)[0] == pytest.approx(want, abs=1e-12)
    for form in (states.split_tail, states.chunk_tail, states.lane_tail):
        assert form(x, k) == pytest.approx(want, abs=1e-12)
    assert states.split_tails([x, x[:2]], k) == pytest.approx([want, brute(probs[:2], k)], abs=1e-12)
    assert states.chunk_tails([x, x[:2]], k, 1) == pytest.approx([want, brute(probs[:2], k)], abs=1e-12)
    assert states.chunk_tail(x, k, 1) == pytest.approx(want, abs=1e-12)
    assert states.tails([x], k, np.float32)[0] == pytest.approx(want, abs=1e-5)


@settings(max_examples=60, deadline=None)
@given(PROBS, PROBS, st.integers(1, 5))
def test_merge_is_the_state_of_the_union(a, b, k):
    merged = states.merge(states.fold(np.array([a]).reshape(1, -1), k), states.fold(np.array([b]).reshape(1, -1), k))
    assert merged[0] == pytest.approx(states.fold(np.array([a + b]).reshape(1, -1), k)[0], abs=1e-12)


def test_merge_of_the_worked_pair():
    assert states.merge(np.array([[0.2, 0.8, 0.0]]), np.array([[0.7, 0.3, 0.0]]))[0] == pytest.approx([0.14, 0.62, 0.24])


@pytest.mark.parametrize("k, size", [(1, 1), (2, 2), (3, 4), (4, 4), (5, 8), (16, 16), (17, 32), (33, 32)])
def test_group_size(k, size):
    assert states.group_size(k) == size


def test_small_tails_keep_their_digits():
    probs = np.full(30, 1e-3)
    exact = states.tails([probs], 12)[0]
    assert 0 < exact < 1e-25


def test_column_forms_agree(spark):
    rows = spark.createDataFrame([([0.8, 0.3, 0.6],), ([0.5],), ([],), ([1.0, 1.0, 1.0],)], "ps array<double>")
    k = F.lit(2)
    got = rows.select(X.tail("ps" and F.col("ps"), k).alias("t"), X.tail_by_complement(F.col("ps"), k).alias("c"), F.element_at(X.profile(F.col("ps"), k), -1).alias("f")).collect()
    for row, want in zip(got, (0.612, 0.0, 0.0, 1.0), strict=True):
        assert row["t"] == pytest.approx(want) and row["c"] == pytest.approx(want, abs=1e-12)
        assert row["f"] == pytest.approx(want, abs=1e-12)


def test_lane_rules_of_columns(spark):
    got = {r["k"]: (r["s"], r["g"]) for r in spark.range(1, 70).select(F.col("id").alias("k"), X.lane_group_size(F.col("id").cast("int")).alias("s"), X.lane_group_count(F.col("id").cast("int")).alias("g")).collect()}
    assert all(got[k] == (states.group_size(k), 32 // states.group_size(k)) for k in got)


def test_state_shrinks_and_grows(spark):
    ps = F.array(*[F.lit(x) for x in (0.8, 0.3, 0.6, 0.4)])
    shrunk, direct = spark.range(1).select(X.shrink_state(X.state_of(ps, F.lit(3)), F.lit(2)), X.state_of(ps, F.lit(2))).first()
    assert shrunk == pytest.approx(direct)


@pytest.mark.parametrize("k", [1, 3, 16])
@pytest.mark.parametrize("n, high", [(40, 0.9), (700, 0.9), (700, 0.02), (60, 1.0)])
def test_running_sums_equal_the_fold(k, n, high):
    """Lists of any length, near-sure and sure edges, and tiny tails to their last digits."""
    r = np.random.default_rng(n + k)
    lists = [r.uniform(0, high, n), r.uniform(0, high, n // 2), np.full(n, 1e-9), np.full(n, 1 - 1e-13), np.where(r.uniform(size=n) < 0.1, 1.0, r.uniform(0, high, n)), np.zeros(0)]
    want = [states.short_tail(x.tolist(), k) for x in lists]
    assert states.long_states(lists, k)[:, k] == pytest.approx(want, rel=1e-11)
    assert states.tails(lists, k) == pytest.approx(want, rel=1e-11)
    assert states.chunk_tails(lists, k, 2) == pytest.approx(want, rel=1e-11)


def test_a_hub_costs_only_the_edges_that_decide():
    """Once fewer than k edges are as good as impossible, later edges are not read: a broken one among them goes unseen."""
    probs = np.full(4000, 0.4)
    probs[3000:] = np.nan
    assert states.fold(probs[None, :], 16)[0, 16] == pytest.approx(1.0, abs=1e-15)
    assert states.chunk_tail(probs, 16) == pytest.approx(1.0, abs=1e-15)
