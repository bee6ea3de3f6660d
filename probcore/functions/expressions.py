"""Degree probabilities as column expressions, and the integer rules of lane groups.

A state is an array of k + 1 cells: cell j < k holds the chance of exactly j of
the edges folded in so far, the last cell absorbs the chance of k or more. The
absorbing cell makes the tail a sum of products instead of one minus a sum, so
tiny tails keep their digits.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def edge_probability(w: Column) -> Column:
    """1 - exp(-w / 2); by expm1 where w is tiny."""
    return F.when(w < 1e-3, -F.expm1(-w / 2)).otherwise(F.lit(1.0) - F.exp(-w / 2))


def start_state(k: Column) -> Column:
    return F.transform(F.sequence(F.lit(0), k), lambda j: F.when(j == 0, F.lit(1.0)).otherwise(F.lit(0.0)))


def fold_edge(st: Column, p: Column, k: Column) -> Column:
    """The state after one more edge."""
    below = lambda j: F.when(j > 0, F.get(st, j - 1) * p).otherwise(F.lit(0.0))
    return F.transform(st, lambda x, j: F.when(j == k, x + below(j)).otherwise(x * (F.lit(1.0) - p) + below(j)))


def state_of(probs: Column, k: Column) -> Column:
    """The state of all edges of a vertex."""
    return F.aggregate(probs, start_state(k), lambda st, p: fold_edge(st, p, k))


def tail(probs: Column, k: Column) -> Column:
    """The chance that at least k edges exist: 1 for k = 0, 0 where there are fewer than k edges."""
    return F.when(k <= 0, F.lit(1.0)).when(F.size(probs) < k, F.lit(0.0)).otherwise(F.get(state_of(probs, k), k))


def tail_by_complement(probs: Column, k: Column) -> Column:
    """The same as one minus the chances of fewer; loses digits where the tail is tiny."""
    cells = F.slice(state_of(probs, k), F.lit(1), k)
    return F.when(k <= 0, F.lit(1.0)).when(F.size(probs) < k, F.lit(0.0)).otherwise(F.greatest(F.lit(0.0), F.lit(1.0) - F.aggregate(cells, F.lit(0.0), lambda s, x: s + x)))


def pmf(probs: Column) -> Column:
    """Chances of exactly 0..d edges."""
    d = F.size(probs)
    return F.aggregate(probs, start_state(d + 1), lambda st, p: fold_edge(st, p, d + 1), lambda st: F.slice(st, F.lit(1), d + 1))


def profile(probs: Column, k: Column) -> Column:
    """Tails for 0..k by subtracting one exact chance after another from 1."""
    cells = F.slice(state_of(probs, k), F.lit(1), k)
    return F.aggregate(cells, F.array(F.lit(1.0)), lambda out, x: F.concat(out, F.array(F.greatest(F.lit(0.0), F.element_at(out, -1) - x))))


def one_of_many(probs: Column) -> Column:
    """The tail for k = 1: one minus the chance that no edge exists."""
    return F.lit(1.0) - F.aggregate(probs, F.lit(1.0), lambda s, p: s * (F.lit(1.0) - p))


def merge_states(a: Column, b: Column, k: Column) -> Column:
    """The state of two disjoint edge sets: a convolution cut at k, its absorbing cell without a subtraction."""
    cell = lambda j: F.aggregate(F.sequence(F.lit(0), j), F.lit(0.0), lambda s, i: s + F.get(a, i) * F.get(b, j - i))
    high = F.aggregate(F.sequence(F.lit(0), k - 1), F.lit(0.0), lambda s, i: s + F.aggregate(
        F.sequence(F.lit(0), k - 1), F.lit(0.0), lambda t, j: t + F.when(i + j >= k, F.get(a, i) * F.get(b, j)).otherwise(F.lit(0.0))))
    top = F.get(a, k) + F.get(b, k) - F.get(a, k) * F.get(b, k) + high
    return F.concat(F.transform(F.sequence(F.lit(0), k - 1), cell), F.array(top))


def shrink_state(st: Column, k: Column) -> Column:
    """A state for a smaller k: the cells from k on are absorbed."""
    return F.concat(F.slice(st, F.lit(1), k), F.array(F.aggregate(F.slice(st, k + 1, F.size(st)), F.lit(0.0), lambda s, x: s + x)))


def lane_group_size(k: Column, width: int = 32) -> Column:
    """The smallest power of two that is k or more, at most `width`; by bit lengths, no logarithm of floats."""
    bits = F.length(F.conv((k - 1).cast("string"), 10, 2))
    power = F.when(k <= 1, F.lit(1).cast("bigint")).otherwise(F.call_function("shiftleft", F.lit(1).cast("bigint"), bits))
    return F.least(power, F.lit(width).cast("bigint"))


def lane_group_count(k: Column, width: int = 32) -> Column:
    return (F.lit(width) / lane_group_size(k, width)).cast("bigint")


def binomial_tail(n: Column, k: Column, p: Column) -> Column:
    """At least k of n edges of one probability p; terms by a recurrence, p = 1 by hand."""
    step = lambda s, i: F.struct((s["t"] * (n - i) / (i + 1) * p / (F.lit(1.0) - p)).alias("t"), (s["a"] + F.when(i + 1 < k, s["t"] * (n - i) / (i + 1) * p / (F.lit(1.0) - p)).otherwise(F.lit(0.0))).alias("a"))
    zero = F.pow(F.lit(1.0) - p, n)
    low = F.aggregate(F.sequence(F.lit(0), k - 1), F.struct(zero.alias("t"), zero.alias("a")), step, lambda s: s["a"])
    return F.when(n < k, F.lit(0.0)).when(p >= 1, F.lit(1.0)).otherwise(F.greatest(F.lit(0.0), F.lit(1.0) - low))
