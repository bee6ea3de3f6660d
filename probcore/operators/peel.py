"""Exact peeling and its variants, one task for each k and component.

Variants differ in how a k-probability is computed, how many vertices a round
removes, and which refreshes are put off; all give the same thresholds. Each
counts its work: rounds, evaluations, cell updates, rechecks and refreshes put off.
A k-probability that is settled by the first edges of a list stays as it is while
these are left; such a refresh is counted as asked for, and not computed again.
"""

from __future__ import annotations

import heapq
import time
from collections import Counter
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, replace
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.pins import materialize
from . import states
from .cores import core_numbers, with_edge_core


@dataclass(frozen=True)
class Plan:
    """What a variant does.

    evaluate: row (fold alone), cells (all cells of an edge at once), split (groups
    that fit the lanes), chunks (runs of c * k edges), edges (edges send to the
    states of their ends, without lists of neighbours), or adaptive (by the number
    of due vertices and their degree).
    minimum: scan (look at all), heap, tree (blocks of `fanout`, of which only changed
    ones are looked at again), buckets (by value), or queues (a heap for each slot).
    refresh: due (neighbours of what was removed) or all (every vertex left).
    batch: none, equal (all at a new minimum), below (all at or under the running
    maximum), or both.
    bound: put off refreshes of vertices whose threshold for k + 1 exceeds the running maximum.
    """

    evaluate: str = "cells"
    minimum: str = "heap"
    batch: str = "none"
    refresh: str = "due"
    bound: bool = False
    balance: bool = False
    lanes: int = 32
    c: int = 32
    slots: int = 8
    per_slot: int = 32
    fanout: int = 32
    buckets: int = 64
    dtype: str = "float64"


BASIC = Plan(evaluate="cells", minimum="tree")
PLANS = {
    "seq": Plan(evaluate="row", minimum="heap"),
    "naive": Plan(evaluate="row", minimum="scan"),
    "kp": Plan(evaluate="cells", minimum="scan"),
    "mr": Plan(evaluate="row", minimum="tree"),
    "basic": BASIC,
    "batch_equal": replace(BASIC, batch="equal"),
    "batch_below": replace(BASIC, batch="below"),
    "batch": replace(BASIC, batch="both"),
    "lb": replace(BASIC, batch="both", bound=True),
    "lb_only": replace(BASIC, bound=True),
    "rc": replace(BASIC, batch="both", bound=True),
    "ap": replace(BASIC, batch="both", evaluate="adaptive"),
    "lbal": replace(BASIC, batch="both", evaluate="chunks", balance=True),
    "opt": replace(BASIC, batch="both", bound=True, evaluate="adaptive", balance=True),
    "task": Plan(evaluate="cells", minimum="queues", batch="below"),
    "vertex_centric": Plan(evaluate="cells", minimum="scan", batch="both", refresh="all"),
    "edge_centric": Plan(evaluate="edges", minimum="scan", batch="both"),
    "bucket": Plan(evaluate="cells", minimum="buckets", batch="both"),
    "float32": replace(BASIC, batch="both", dtype="float32"),
}


def choose_grain(active: int, slots: int, per_slot: int) -> str:
    """coarse (a vertex for a slot) up to the number of slots, fine (many vertices a slot) beyond slots * per_slot, else mixed by degree."""
    return "coarse" if active <= slots else "fine" if active > slots * per_slot else "mixed"


class Evaluator:
    """k-probabilities for lists of probabilities, with counts of the work."""

    def __init__(self, plan: Plan, k: int, count: Counter, average_degree: float):
        self.plan, self.k, self.count, self.average = plan, k, count, average_degree

    def __call__(self, lists: list[np.ndarray], used: np.ndarray | None = None) -> list[float]:
        """`used`, the lengths of the lists, is lowered where fewer first edges settle the value."""
        began = time.perf_counter_ns()
        out = self._tails(lists, used)
        self.count["kprob_us"] += (time.perf_counter_ns() - began) // 1000
        return out

    def kept(self, edges: np.ndarray) -> None:
        """Count refreshes of lists of so many edges whose values hold."""
        self.count["evals"] += len(edges)
        self.count["cells"] += self.k * int(edges.sum())

    def _tails(self, lists: list[np.ndarray], used: np.ndarray | None) -> list[float]:
        plan, k = self.plan, self.k
        self.count["evals"] += len(lists)
        self.count["cells"] += k * sum(map(len, lists))
        longest = max(map(len, lists), default=0)
        piece = min(longest, plan.c * k) if plan.balance else longest
        self.count["largest_task"] = max(self.count["largest_task"], k * piece)
        mode = plan.evaluate
        if mode == "adaptive":
            grain = choose_grain(len(lists), plan.slots, plan.per_slot)
            big = np.array([grain == "coarse" or grain == "mixed" and len(x) >= self.average for x in lists], bool)
            out = np.zeros(len(lists))
            for own, form in ((big, lambda x, n: states.chunk_tails(x, k, plan.c, n)), (~big, lambda x, n: states.split_tails(x, k, plan.lanes, n))):
                at = np.flatnonzero(own)
                ends = np.array([len(lists[i]) for i in at], np.int64)
                out[at] = form([lists[i] for i in at], ends)
                if used is not None:
                    used[at] = ends
            return out.tolist()
        if mode == "chunks":
            return states.chunk_tails(lists, k, plan.c, used).tolist()
        if mode == "split":
            return states.split_tails(lists, k, plan.lanes, used).tolist()
        if mode == "edges":
            return states.edge_tails(lists, k).tolist()
        if mode == "row":
            return _row_tails(lists, k, used)
        return states.tails(lists, k, np.dtype(plan.dtype), used).tolist()


def _row_tail(probs: np.ndarray, k: int) -> float:
    return _row_tails([probs], k)[0]


def _row_tails(lists: list[np.ndarray], k: int, used: np.ndarray | None = None) -> list[float]:
    """Short lists one by one, cell by cell and edge by edge; long ones by running sums over the edges, one cell after another."""
    out = [states.short_tail(x.tolist(), k) if len(x) * k <= states.SHORT or len(x) < k else 0.0 for x in lists]
    long = [i for i, x in enumerate(lists) if len(x) * k > states.SHORT and len(x) >= k]
    if long:
        ends = np.array([len(lists[i]) for i in long], np.int64)
        for i, x in zip(long, states.long_states([lists[i] for i in long], k, ends)[:, k].tolist(), strict=True):
            out[i] = x
        if used is not None:
            used[long] = ends
    return out


class Search:
    """The least (k-probability, id) among vertices 0..n - 1 with a fresh value; ties go to the smaller id."""

    def __init__(self, plan: Plan, n: int):
        self.plan = plan
        #: Values by id, infinite where there is none; for a tree, the minima of blocks of `fanout` follow, level by level.
        self.value = np.full(n, np.inf)
        self.levels = [self.value]
        while plan.minimum == "tree" and len(self.levels[-1]) > 1:
            size = -(-len(self.levels[-1]) // plan.fanout)
            self.levels[-1] = np.pad(self.levels[-1], (0, size * plan.fanout - len(self.levels[-1])), constant_values=np.inf)
            self.levels.append(np.full(size, np.inf))
        self.value = self.levels[0]
        self.heaps: list[list] = [[] for _ in range(plan.slots if plan.minimum == "queues" else 1)]
        self.groups: dict[int, dict[int, float]] = {}
        self.best: dict[int, tuple[float, int]] = {}

    def put(self, ids: np.ndarray, values: np.ndarray) -> None:
        """Values of `ids`, an infinite one to take it out."""
        if self.plan.minimum == "buckets":
            for u, x in zip(ids.tolist(), values.tolist(), strict=True):
                self._move(u, float(self.value[u]), x)
        self.value[ids] = values
        if self.plan.minimum in ("heap", "queues"):
            for u, x in zip(ids.tolist(), values.tolist(), strict=True):
                if x < np.inf:
                    heapq.heappush(self.heaps[u % len(self.heaps)], (x, u))
        elif self.plan.minimum == "tree":
            fanout = self.plan.fanout
            due = set(ids.tolist()) if len(ids) <= 32 else None  # a plain loop is faster for few
            for low, high in zip(self.levels[:-1], self.levels[1:], strict=True):
                if due is None:
                    ids = np.unique(ids // fanout)
                    high[ids] = low.reshape(-1, fanout)[ids].min(axis=1)
                else:
                    due = {u // fanout for u in due}
                    for g in due:
                        high[g] = low[g * fanout:(g + 1) * fanout].min()

    def drop(self, ids: np.ndarray) -> None:
        self.put(ids, np.full(len(ids), np.inf))

    def _move(self, u: int, before: float, x: float) -> None:
        for value, inside in ((before, False), (x, True)):
            if value < np.inf:
                g = int(value * self.plan.buckets)
                if inside:
                    self.groups.setdefault(g, {})[u] = value
                else:
                    del self.groups[g][u]
                    if not self.groups[g]:
                        del self.groups[g]
                self.best.pop(g, None)

    def least(self) -> tuple[float, int] | None:
        kind, at = self.plan.minimum, 0
        if kind == "buckets":
            if not self.groups:
                return None
            g = min(self.groups)
            if g not in self.best:
                self.best[g] = min((x, u) for u, x in self.groups[g].items())
            return self.best[g]
        if kind in ("heap", "queues"):
            for heap in self.heaps:
                while heap and self.value[heap[0][1]] != heap[0][0]:
                    heapq.heappop(heap)
            return min((heap[0] for heap in self.heaps if heap), default=None)
        if kind == "scan":
            at = int(self.value.argmin())
        else:
            for low in reversed(self.levels[:-1]):
                first = at * self.plan.fanout
                at = first + int(low[first:first + self.plan.fanout].argmin())
        x = float(self.value[at])
        return (x, at) if x < np.inf else None

    def below(self, top: float) -> np.ndarray:
        """All ids of a value of `top` or less, by rising id."""
        if self.plan.minimum != "tree":
            return np.flatnonzero(self.value <= top)
        at = np.flatnonzero(self.levels[-1] <= top)
        for low in reversed(self.levels[:-1]):
            at = (at[:, None] * self.plan.fanout + np.arange(self.plan.fanout)).ravel()
            at = at[low[at] <= top]
        return at


class Graph:
    """A subgraph as compressed rows: sorted ids, and for each place its neighbour, probability and the place of the same edge at the other end."""

    def __init__(self, src: np.ndarray, dst: np.ndarray, p: np.ndarray):
        self.ids = np.unique(np.concatenate([np.unique(src), np.unique(dst)]))
        kind = np.int32 if 2 * len(src) < 1 << 31 else np.int64  # half the memory
        a, b = (np.searchsorted(self.ids, x).astype(kind) for x in (src, dst))
        u, v = np.concatenate([a, b]), np.concatenate([b, a])
        self.off = np.concatenate([[0], np.cumsum(np.bincount(u, minlength=len(self.ids)))])
        order = np.lexsort((v, u)).astype(kind)
        self.nbr, self.p = v[order], np.concatenate([p, p])[order]
        place = np.empty(len(order), kind)
        place[order] = np.arange(len(order), dtype=kind)
        self.back = np.concatenate([place[len(src):], place[:len(src)]])[order]
        self.alive = np.ones(len(order), bool)

    def probs(self, u: int) -> np.ndarray:
        at = slice(self.off[u], self.off[u + 1])
        return self.p[at][self.alive[at]]

    def place(self, u: int, n: int) -> int:
        """The place behind the first n edges that are left to u."""
        first = self.off[u]
        return int(first + np.flatnonzero(self.alive[first:self.off[u + 1]])[n - 1] + 1)

    def remove(self, u: int) -> tuple[np.ndarray, np.ndarray]:
        """The neighbours that lose an edge with u, and its places at them."""
        first = self.off[u]
        at = first + np.flatnonzero(self.alive[first:self.off[u + 1]])
        self.alive[at] = False
        self.alive[self.back[at]] = False
        return self.nbr[at], self.back[at]


def peel(graph: Graph, k: int, plan: Plan, low: dict[int, float] | None = None, initial: dict[int, float] | None = None) -> tuple[list[tuple[int, float, int]], Counter]:
    """[(vertex, threshold, rank)] and work counts of one connected or unconnected subgraph in which every vertex has k neighbours.

    `initial` gives the k-probabilities before anything is removed, where they are known.
    """
    n, ids = len(graph.ids), graph.ids.tolist()
    bound = [(low or {}).get(u, 0.0) for u in ids]
    count: Counter = Counter()
    evaluate = Evaluator(plan, k, count, len(graph.nbr) / max(1, n))
    search = Search(plan, n)
    degree = np.diff(graph.off)
    #: The last values, the places behind the edges that settle them, and whether one of these edges went since.
    value, reach, changed = np.zeros(n), graph.off[1:].copy(), np.zeros(n, bool)

    def compute(own: list[int]) -> None:
        at, used = np.array(own, np.int64), degree[own]
        value[at] = evaluate([graph.probs(u) for u in own], used)
        reach[at], changed[at] = graph.off[at + 1], False
        for i in np.flatnonzero(used < degree[at]).tolist():
            reach[own[i]] = graph.place(own[i], int(used[i]))

    if initial is None:
        compute(list(range(n)))
    else:
        value[:] = [initial[u] for u in ids]
    search.put(np.arange(n), value.copy())
    left = np.ones(n, bool)
    stale = np.zeros(n, bool)
    #: Put-off vertices by their bound; entries that are stale no more are left in and skipped.
    waiting: list[tuple[float, int]] = []
    out, top, size = [], 0.0, n

    def refresh(due: list[int]) -> None:
        at = np.array(due, np.int64)
        new = changed[at]
        evaluate.kept(degree[at[~new]])
        if new.any():
            compute(at[new].tolist())
        at = at[new | stale[at]]
        stale[at] = False
        search.put(at, value[at])

    while size:
        best = search.least()
        while waiting:
            due = set()
            while waiting and (not stale[waiting[0][1]] or best is None or waiting[0][0] <= max(best[0], top)):
                u = heapq.heappop(waiting)[1]
                if stale[u]:
                    due.add(u)
            if not due:
                break
            count["rechecks"] += len(due)
            refresh(sorted(due))
            best = search.least()
        lowest, first = best
        rising = lowest > top
        top = max(top, lowest)
        whole = plan.batch == "both" or plan.batch == ("equal" if rising else "below")
        gone = search.below(top) if whole else np.array([first])
        left[gone] = False
        search.drop(gone)
        size -= len(gone)
        met = []
        for u in gone.tolist():
            out.append((ids[u], top, count["rounds"]))
            met.append(graph.remove(u))
        near, places = (np.concatenate(x) for x in zip(*met, strict=True))
        np.subtract.at(degree, near, 1)
        changed[near[places < reach[near]]] = True
        count["edges"] += len(near)
        due = np.flatnonzero(left) if plan.refresh == "all" else np.unique(near[left[near]])
        if plan.bound and len(due):
            late = np.array([u for u in due.tolist() if bound[u] > top], np.int64)
            count["put_off"] += len(late)
            for u in late[~stale[late]].tolist():
                heapq.heappush(waiting, (bound[u], u))
            stale[late] = True
            search.drop(late)
            due = np.setdiff1d(due, late, assume_unique=True)
        if len(due):
            refresh(due.tolist())
        count["rounds"] += 1
    return out, count


def extended(old: dict[int, np.ndarray], added: dict[int, dict[int, float]], vertices: Iterable[int], k: int) -> dict[int, np.ndarray]:
    """States for k from those for a larger k and the edges that lie in the k-core only."""
    own, lists = list(vertices), []
    st = states.start(len(own), k)
    for row, u in zip(st, own, strict=True):
        if u in old:
            row[:k], row[k] = old[u][:k], old[u][k:].sum()
        lists.append(np.array([p for _, p in sorted(added.get(u, {}).items())]))
    size = np.array([len(x) for x in lists])
    klass = np.ceil(np.log2(np.maximum(size, 1))).astype(int)
    for c in np.unique(klass):
        at = np.flatnonzero((klass == c) & (size > 0))
        probs = states.pad([lists[i] for i in at])
        now = st[at]
        for j in range(probs.shape[1]):
            now = states.step_exact(now, probs[:, j])
        st[at] = now
    return dict(zip(own, st, strict=True))


def _adjacency(src: np.ndarray, dst: np.ndarray, p: np.ndarray) -> dict[int, dict[int, float]]:
    adj: dict[int, dict[int, float]] = {}
    for a, b, x in zip(src.tolist(), dst.tolist(), p.tolist(), strict=True):
        adj.setdefault(a, {})[b] = x
        adj.setdefault(b, {})[a] = x
    return adj


COUNTS = ("rounds", "evals", "cells", "edges", "rechecks", "put_off", "reused", "largest_task")
OUT = "k int, vertex long, eta double, peel_rank long, counts map<string,long>"


def _table(rows: list[tuple], counts: list[dict]) -> pa.Table:
    k, v, e, r = (list(c) for c in zip(*rows, strict=True)) if rows else ([], [], [], [])
    return pa.table({"k": pa.array(k, pa.int32()), "vertex": pa.array(v, pa.int64()), "eta": pa.array(e, pa.float64()), "peel_rank": pa.array(r, pa.int64()),
                     "counts": pa.array([list(c.items()) for c in counts], pa.map_(pa.string(), pa.int64()))})


def _task(plan: Plan, ks: tuple[int, ...] | None):
    """All due k of one group of edges, from the largest down when the bound is used.

    Going down, the states of the larger k before its peeling are kept and only
    extended by the edges that the smaller k adds.
    """

    def run(table: pa.Table) -> pa.Table:
        return pa.concat_tables([_table([], []), *_levels(plan, ks, *(table.column(c).to_numpy() for c in ("src", "dst", "p", "ec")))])

    return run


def _levels(plan: Plan, ks: tuple[int, ...] | None, src: np.ndarray, dst: np.ndarray, p: np.ndarray, ec: np.ndarray) -> Iterator[pa.Table]:
    """The table of each due k, from the largest down."""
    if len(ec):
        own = [k for k in (ks or range(1, int(ec.max()) + 1)) if k <= ec.max()]
        low: dict[int, float] = {}
        held: dict[int, np.ndarray] = {}
        above = int(ec.max()) + 1
        for k in sorted(own, reverse=True):
            at = ec >= k
            began = time.perf_counter_ns()
            graph, initial, new = Graph(src[at], dst[at], p[at]), None, at & (ec < above)
            if plan.bound:
                held = extended(held, _adjacency(src[new], dst[new], p[new]), graph.ids.tolist(), k)
                initial = {u: float(st[k]) for u, st in held.items()}
            spent = (time.perf_counter_ns() - began) // 1000
            done, count = peel(graph, k, plan, low if plan.bound else None, initial)
            if plan.bound:
                count["kprob_us"] += spent
                count["evals"] += len(graph.ids)
                count["cells"] += 2 * k * int(new.sum())
                count["reused"] += 2 * k * int(at.sum() - new.sum())
                above = k
            count["total_us"] = (time.perf_counter_ns() - began) // 1000
            low = {u: eta for u, eta, _ in done}
            tally = {n: count[n] for n in (*COUNTS, "kprob_us", "total_us")}
            yield _table([(k, *row) for row in done], [tally if i == 0 else {} for i in range(len(done))])


#: Tasks that share the ks of a whole graph.
SHARES = 12


def _shared(rows: DataFrame, plan: Plan, ks: tuple[int, ...]) -> DataFrame:
    """The ks dealt to tasks of which each reads the edges of its least k for itself: none is shuffled, sorted or copied for every k."""
    rows = materialize(rows, "edges")

    def part(own: tuple[int, ...], due: DataFrame) -> DataFrame:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held = list(batches)
            if held:
                table = pa.Table.from_batches(held)
                held.clear()
                for done in _levels(plan, own, *(table.column(c).to_numpy() for c in ("src", "dst", "p", "ec"))):
                    yield from done.to_batches()

        return due.mapInArrow(run, OUT)

    shares = [ks[i::SHARES] for i in range(min(SHARES, len(ks)))]
    # Spark runs a union of single partitions as one task, unless one of its inputs has other partitions; here an empty one.
    empty = part(ks, rows.where(F.col("ec") < 0))
    return reduce(DataFrame.unionAll, [part(own, rows.where(F.col("ec") >= own[0]).coalesce(1)) for own in shares], empty)


def decompose(edges: DataFrame, ks=None, method: str = "opt", cores: DataFrame | None = None, parts: DataFrame | None = None, decimals: int | None = None, **changes) -> DataFrame:
    """(k, vertex, eta, peel_rank, counts) by peeling. The first row of each task and k carries its work counts.

    `parts` (vertex, comp) gives connected components, each peeled in a task of its
    own. Variants without the bound also deal the ks to tasks; with it a task goes
    through the ks downwards, since each k needs the one above.
    """
    plan = replace(PLANS[method], **changes) if method in PLANS else None
    if plan is None:
        raise ValueError(f"unknown method {method!r}")
    if ks is not None and any(k < 1 for k in ks):
        raise ValueError("k must be 1 or more")
    if plan.c < 1:
        raise ValueError("c must be 1 or more")
    ks = tuple(sorted(set(ks))) if ks is not None else None
    cores = materialize(core_numbers(edges), "cores") if cores is None else cores
    rows = with_edge_core(edges, cores)
    if ks:
        rows = rows.where(F.col("ec") >= ks[0])
    if parts is None and not plan.bound:
        out = _shared(rows, plan, ks or tuple(range(1, (cores.agg(F.max("core")).first()[0] or 1) + 1)))
        return out.withColumn("eta", F.round("eta", decimals)) if decimals is not None else out
    rows = rows.withColumn("comp", F.lit(0).cast("bigint")) if parts is None else rows.join(parts.select(F.col("vertex").alias("src"), "comp"), "src")
    if plan.bound:
        task = _task(plan, ks)
        out = rows.groupBy("comp").applyInArrow(lambda t: task(t), OUT)
    else:
        listed = F.array(*[F.lit(k) for k in ks]) if ks else F.sequence(F.lit(1), "ec")
        spread = rows.withColumn("k", F.explode(F.filter(listed, lambda k: k <= F.col("ec"))))

        def one(key: tuple, table: pa.Table) -> pa.Table:
            return _task(plan, (key[0].as_py(),))(table)

        out = spread.groupBy("k", "comp").applyInArrow(one, OUT)
    return out.withColumn("eta", F.round("eta", decimals)) if decimals is not None else out


def work_counts(table: DataFrame, method: str) -> DataFrame:
    """(method, k, rounds, evals, cells, edges, rechecks, put_off, largest_task): sums over tasks, the largest task as a maximum."""
    rows = table.where(F.size("counts") > 0)
    total = [(F.max if n == "largest_task" else F.sum)(F.element_at("counts", n)).alias(n) for n in COUNTS]
    return rows.groupBy("k").agg(*total).select(F.lit(method).alias("method"), "k", *COUNTS)


def local_cores(adjacency: dict[int, dict[int, float]]) -> dict[int, int]:
    """Core numbers of one small graph, by removing a vertex of least degree at a time."""
    degree = {u: len(n) for u, n in adjacency.items()}
    heap = [(d, u) for u, d in degree.items()]
    heapq.heapify(heap)
    out, top = {}, 0
    while heap:
        d, u = heapq.heappop(heap)
        if u in out or d != degree[u]:
            continue
        top = max(top, d)
        out[u] = top
        for v in adjacency[u]:
            if v not in out:
                degree[v] -= 1
                heapq.heappush(heap, (degree[v], v))
    return out


def decompose_groups(edges: DataFrame, group: str, ks, method: str = "opt") -> DataFrame:
    """(group, k, vertex, eta) of many independent graphs that each fit a task: rows (group, src, dst, p)."""
    plan, ks = PLANS[method], tuple(sorted(set(ks)))
    kind = dict(edges.dtypes)[group]

    def run(key: tuple, table: pa.Table) -> pa.Table:
        src, dst, p = (table.column(c).to_numpy() for c in ("src", "dst", "p"))
        cores = local_cores(_adjacency(src, dst, p))
        ec = np.array([min(cores[a], cores[b]) for a, b in zip(src.tolist(), dst.tolist(), strict=True)], np.int64)
        done = _task(plan, ks)(table.select(["src", "dst", "p"]).append_column("ec", pa.array(ec)))
        return pa.table({group: pa.array([key[0].as_py()] * len(done), table.schema.field(group).type), "k": done.column("k"), "vertex": done.column("vertex"), "eta": done.column("eta")})

    return edges.select(group, "src", "dst", "p").groupBy(group).applyInArrow(run, f"{group} {kind}, k int, vertex long, eta double")
