"""Reference SQL for DuckDB: thresholds by recursion, degree probabilities by lists, worlds by enumeration."""

from __future__ import annotations

from .graphs import SQL


def both_ways(edges: str) -> str:
    return f"SELECT src AS u, dst AS v, p FROM ({edges}) UNION ALL SELECT dst, src, p FROM ({edges})"


def fold_sql(state: str, p: str, k: str) -> str:
    """A state list (cells 1..k + 1) after one edge."""
    return (f"list_transform(range(1, {k} + 2), lambda i: CASE WHEN i = 1 THEN {state}[1] * (1 - {p}) WHEN i <= {k} THEN {state}[i] * (1 - {p}) + {state}[i - 1] * {p} "
            f"ELSE {state}[i] + {state}[i - 1] * {p} END)")


def thresholds(edges: str, ks: str, name: str = "h") -> str:
    """CTEs (to follow WITH RECURSIVE) that end in `name` (k, vertex, eta) for all ks of a range expression.

    A step folds neighbours from the largest value on and keeps the best of
    min(value, tail so far); recursion ends when no value changes.
    """
    e = f"{name}_e"
    step = ("list_reduce(l, lambda a, y: {'x': y.x, 'p': y.p, 'st': " + fold_sql("a.st", "y.p", "(len(a.st) - 1)") +
            ", 'best': greatest(a.best, least(y.x, a.st[len(a.st)] + a.st[len(a.st) - 1] * y.p))}, init).best")
    empty = "[]::DOUBLE[]"
    return f"""
    {e} AS MATERIALIZED ({both_ways(edges)}),
    {name}_it AS (
        SELECT 0 AS it, k::INTEGER AS k, u, 1.0::DOUBLE AS x, true AS changed FROM (SELECT DISTINCT u FROM {e}), (SELECT unnest({ks}) AS k)
        UNION ALL
        SELECT it + 1, k, u, least(x, nx), nx < x FROM (
            SELECT it, k, u, x, {step} AS nx FROM (
                SELECT s.it, s.k, s.u, any_value(s.x) AS x,
                       list({{'x': n.x, 'p': e.p, 'st': {empty}, 'best': 0.0::DOUBLE}} ORDER BY n.x DESC, e.v) AS l,
                       {{'x': 0.0::DOUBLE, 'p': 0.0::DOUBLE, 'st': list_transform(range(0, any_value(s.k) + 1), lambda j: CASE WHEN j = 0 THEN 1.0::DOUBLE ELSE 0.0::DOUBLE END), 'best': 0.0::DOUBLE}} AS init
                FROM {name}_it s JOIN {e} e ON e.u = s.u JOIN {name}_it n ON n.k = s.k AND n.u = e.v
                WHERE EXISTS (SELECT 1 FROM {name}_it WHERE changed) GROUP BY s.it, s.k, s.u))),
    {name} AS (SELECT k, u AS vertex, x AS eta FROM {name}_it WHERE it = (SELECT max(it) FROM {name}_it) AND x > 0)"""


def eta_query(graph: str, ks: str, select: str = "SELECT k, vertex, round(eta, 6) AS eta FROM h", more: str = "") -> str:
    return f"WITH RECURSIVE {thresholds(SQL[graph], ks)}{more} {select}"


def cores_cte(edges: str, top: int, name: str = "c") -> str:
    """Core numbers: with every probability 1, a threshold is 1 exactly for k up to the core number."""
    sure = f"SELECT src, dst, 1.0::DOUBLE AS p FROM ({edges})"
    return f"{thresholds(sure, f'range(1, {top + 1})', name + 'h')}, {name} AS (SELECT vertex, max(k)::INTEGER AS core FROM {name}h GROUP BY vertex)"


def adjacency_cte(edges: str, name: str = "a") -> str:
    return f"{name} AS (SELECT u AS vertex, list(p ORDER BY v) AS ps, list(v ORDER BY v) AS vs FROM ({both_ways(edges)}) GROUP BY u)"


def state_sql(ps: str, k: str) -> str:
    """The state of a list of probabilities as a list of k + 1 cells."""
    init = f"list_transform(range(0, {k} + 1), lambda j: CASE WHEN j = 0 THEN 1.0::DOUBLE ELSE 0.0::DOUBLE END)"
    return (f"(list_reduce(list_transform({ps}, lambda q: {{'p': q::DOUBLE, 'st': []::DOUBLE[]}}), lambda a, y: {{'p': y.p, 'st': {fold_sql('a.st', 'y.p', '(len(a.st) - 1)')}}}, "
            f"{{'p': 0.0::DOUBLE, 'st': {init}}}).st)")
