"""Thresholds of all vertices and all k at once, by a monotone fixed point.

One step gives a vertex the largest theta for which it has k edges, with chance
theta or more, to neighbours of value theta or more. From any start at or above
the answer the steps decrease to the greatest fixed point, which is the table of
thresholds. A round is one shuffle of the changed values along the edges; there
is no global minimum and no order among vertices, and rounds are few.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.pins import discard, materialize
from . import states
from .components import components
from .cores import core_numbers, with_edge_core
from .edges import directed

STATE = "vertex long, core int, xs array<double>, changed boolean"
#: Neighbours that one row may hold; a vertex of more takes its steps by ranges of their values.
HUB = 1 << 16
#: Ranges of a hub's neighbours by value; what one range holds beyond HUB entries of one value is cut by a hash.
RANGES = 64


def _kernel(ks: tuple[int, ...]):
    """Steps for rows (vertex, core, xs, nbrs of (p, xs)); xs hold a value for each of ks up to the vertex's core."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            own = batch.column("xs").to_pylist()
            near = batch.column("nbrs")
            flat = near.flatten()
            cut = np.concatenate([[0], np.cumsum(np.asarray(near.value_lengths()))]).astype(np.int64)
            p_all = flat.field("p").to_numpy(zero_copy_only=False)
            xs = flat.field("xs")
            x_cut = np.concatenate([[0], np.cumsum(np.asarray(xs.value_lengths()))]).astype(np.int64)
            x_all = xs.flatten().to_numpy(zero_copy_only=False)
            out = [np.array(x) for x in own]
            size = np.diff(cut)
            klass = np.ceil(np.log2(np.maximum(size, 1))).astype(int)
            for i, k in enumerate(ks):
                due = np.array([len(x) > i for x in own], bool)
                for c in np.unique(klass[due]):
                    rows = np.flatnonzero(due & (klass == c))
                    values, probs = [], []
                    for r in rows:
                        at = np.arange(cut[r], cut[r + 1])
                        at = at[x_cut[at + 1] - x_cut[at] > i]
                        values.append(x_all[x_cut[at] + i])
                        probs.append(p_all[at])
                    best, _ = states.best_theta(states.pad(values), states.pad(probs), k)
                    for r, b in zip(rows, best, strict=True):
                        out[r][i] = min(out[r][i], b)
            changed = [bool((new < np.array(old)).any()) for new, old in zip(out, own, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column("vertex"), batch.column("core"), pa.array([x.tolist() for x in out], pa.list_(pa.float64())), pa.array(changed)], ["vertex", "core", "xs", "changed"])

    return run


def fixpoint(edges: DataFrame, ks=None, cores: DataFrame | None = None, frontier: bool = True, start: DataFrame | None = None, max_rounds: int = 10_000, log: list | None = None) -> DataFrame:
    """(k, vertex, eta) for the given ks, or for 1 up to the largest core number.

    `start` gives values at or above the answer (k, vertex, eta) to go on from, as
    after deletions. With `frontier`, a round evaluates only neighbours of what
    changed, and only their links meet the state. Vertices with more than HUB
    neighbours take their steps by `chunked_step`.
    """
    cores = materialize(core_numbers(edges), "cores") if cores is None else cores
    if ks is None:
        top = cores.agg(F.max("core")).first()[0] or 0
        ks = range(1, top + 1)
    ks = tuple(sorted(set(ks)))
    listed = F.array(*[F.lit(k) for k in ks]) if ks else F.array().cast("array<int>")
    links = materialize(directed(with_edge_core(edges, cores).where(F.col("ec") >= (ks[0] if ks else 1))), "links")
    xs = F.transform(F.filter(listed, lambda k: k <= F.col("core")), lambda k: F.lit(1.0))
    now = cores.select("vertex", "core", xs.alias("xs")).where(F.size("xs") > 0)
    if start is not None:
        known = start.groupBy("vertex").agg(F.map_from_entries(F.collect_list(F.struct("k", "eta"))).alias("m"))
        upper = F.transform(F.filter(listed, lambda k: k <= F.col("core")), lambda k: F.coalesce(F.element_at("m", k), F.lit(1.0)))
        now = now.join(known, "vertex", "left").select("vertex", "core", F.when(F.col("m").isNull(), F.col("xs")).otherwise(upper).alias("xs"))
    now = materialize(now.withColumn("changed", F.lit(True)), "state")
    step = _kernel(ks)
    hubs = materialize(links.groupBy("u").agg(F.count("*").alias("deg")).where(F.col("deg") > HUB).select("u"), "hubs")
    some = not hubs.isEmpty()
    plain = materialize(links.join(hubs, "u", "left_anti"), "plain") if some else links
    heavy = materialize(links.join(hubs, "u", "left_semi"), "heavy") if some else None
    for _ in range(max_rounds):
        sent = now.select(F.col("vertex").alias("v"), F.col("xs").alias("vx"))
        moved = now.where("changed").select(F.col("vertex").alias("v"))

        def due(of: DataFrame, moved: DataFrame = moved) -> DataFrame:
            return of.join(of.join(moved, "v", "left_semi").select("u").distinct(), "u", "left_semi") if frontier else of

        near = due(plain).join(sent, "v").groupBy(F.col("u").alias("vertex")).agg(F.collect_list(F.struct("p", F.col("vx").alias("xs"))).alias("nbrs"))
        new = near.join(now.select("vertex", "core", "xs"), "vertex").select("vertex", "core", "xs", "nbrs").mapInArrow(step, STATE)
        if some:
            each = due(heavy).join(sent, "v").select("u", "p", F.posexplode("vx").alias("i", "x"))
            best = chunked_step(each.select("u", F.element_at(listed, F.col("i") + 1).alias("k"), "x", "p")).groupBy(F.col("u").alias("vertex")).agg(F.map_from_entries(F.collect_list(F.struct("k", "best"))).alias("m"))
            fresh = F.transform("xs", lambda x, i: F.least(x, F.coalesce(F.element_at("m", F.element_at(listed, i + 1)), F.lit(0.0))))
            by_range = now.select("vertex", "core", "xs").join(best, "vertex").select("vertex", "core", F.col("xs").alias("was"), fresh.alias("xs"))
            new = new.unionByName(by_range.select("vertex", "core", "xs", (F.col("xs") != F.col("was")).alias("changed")))
        if frontier:
            new = materialize(new, "new")
            rest = now.join(new.select("vertex"), "vertex", "left_anti").select("vertex", "core", "xs", F.lit(False).alias("changed"))
            after = materialize(new.unionByName(rest), "state")
        else:
            after = materialize(new, "state")
        count = after.where("changed").count()
        discard(new)
        discard(now)
        now = after
        if log is not None:
            log.append(count)
        if not count:
            break
    at = now.select("vertex", F.posexplode("xs").alias("i", "eta"))
    return at.select(F.element_at(listed, F.col("i") + 1).alias("k"), "vertex", "eta").where("eta > 0")


def chunked_step(messages: DataFrame, ranges: int = RANGES, hub: int | None = None) -> DataFrame:
    """(u, k, best) for rows (u, k, x, p): one step in which no task holds all neighbours of a hub.

    The neighbours of each (u, k) are cut by rank: quantiles of their values bound
    `ranges` ranges. Equal values may be cut anywhere, so a range of one value is
    spread by a hash of its entries. Each piece is folded apart, the few states are
    merged from the highest range down, and each piece is searched from the state of
    all higher ones.
    """
    hub = hub or HUB
    cuts = messages.groupBy("u", "k").agg(F.percentile_approx("x", [i / ranges for i in range(1, ranges)], 10_000).alias("q"), F.count("*").alias("n"))
    # Values equal to a cut have a range of their own: 2 i for the i-th cut, odd numbers between the cuts.
    above = F.size(F.filter("q", lambda y: y < F.col("x")))
    equal = F.array_contains("q", F.col("x"))
    spread = F.when(equal, F.pmod(F.xxhash64("p", "tag"), F.ceil(F.col("n") / hub))).otherwise(F.lit(0))
    cut = (messages.withColumn("tag", F.monotonically_increasing_id()).join(cuts, ["u", "k"])
           .select("u", "k", "x", "p", (above * 2 + equal.cast("int")).alias("bucket"), spread.cast("int").alias("part")))
    key = ["u", "k", "bucket", "part"]
    pieces = cut.groupBy(*key).agg(F.collect_list(F.struct("x", "p")).alias("l"))

    def by_k(batch: pa.RecordBatch) -> Iterator[tuple[int, np.ndarray]]:
        ks = batch.column("k").to_numpy()
        for k in np.unique(ks):
            yield int(k), np.flatnonzero(ks == k)

    def values(batch: pa.RecordBatch, name: str, rows: np.ndarray) -> list[np.ndarray]:
        lists = batch.column("l")
        flat, size = lists.flatten().field(name).to_numpy(zero_copy_only=False), np.asarray(lists.value_lengths())
        end = np.cumsum(size)
        return [flat[end[r] - size[r]:end[r]] for r in rows]

    def folded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k, rows in by_k(batch):
                st = states.states_of(values(batch, "p", rows), k)
                yield pa.RecordBatch.from_arrays([*(batch.column(c).take(pa.array(rows)) for c in key), _lists(st)], [*key, "st"])

    def above_all(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """The states before each piece, pieces by falling value; all vertices of a batch take their next piece together."""
        for batch in batches:
            pieces, us = batch.column("l").to_pylist(), batch.column("u").to_numpy()
            for k, rows in by_k(batch):
                size = np.array([len(pieces[r]) for r in rows])
                st = states.start(len(rows), k)
                for n in range(size.max(initial=0)):
                    at = np.flatnonzero(size > n)
                    own = [pieces[rows[i]][n] for i in at]
                    yield pa.RecordBatch.from_arrays([pa.array(us[rows[at]]), pa.array(np.full(len(at), k, np.int32)), pa.array([x["bucket"] for x in own], pa.int32()), pa.array([x["part"] for x in own], pa.int32()), _lists(st[at])], [*key, "st"])
                    st[at] = states.merge(st[at], np.array([x["st"] for x in own]))

    def searched(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes = np.ceil(np.log2(np.maximum(np.asarray(batch.column("l").value_lengths()), 1))).astype(int)
            best = np.zeros(batch.num_rows)
            for k, rows in by_k(batch):
                for c in np.unique(sizes[rows]):
                    at = rows[sizes[rows] == c]
                    st = np.array([batch.column("st")[int(r)].values.to_numpy() for r in at])
                    best[at], _ = states.best_theta(states.pad(values(batch, "x", at)), states.pad(values(batch, "p", at)), k, st)
            yield pa.RecordBatch.from_arrays([batch.column("u"), batch.column("k"), pa.array(best)], ["u", "k", "best"])

    schema = "u long, k int, bucket int, part int, st array<double>"
    each = pieces.mapInArrow(folded, schema).groupBy("u", "k").agg(F.sort_array(F.collect_list(F.struct("bucket", "part", "st")), asc=False).alias("l"))
    found = pieces.join(each.mapInArrow(above_all, schema), key).mapInArrow(searched, "u long, k int, best double")
    return found.groupBy("u", "k").agg(F.max("best").alias("best"))


def _lists(rows: np.ndarray) -> pa.Array:
    n, width = rows.shape
    return pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32) * width, pa.int32()), pa.array(rows.ravel()))


def fixpoint_chunked(edges: DataFrame, k: int, ranges: int = 16) -> DataFrame:
    """(k, vertex, eta) of one k, every step by ranges for every vertex."""
    cores = materialize(core_numbers(edges), "cores")
    links = materialize(directed(with_edge_core(edges, cores).where(F.col("ec") >= k)), "links")
    now = last = materialize(cores.where(F.col("core") >= k).select("vertex", F.lit(1.0).alias("x")), "state")
    while True:
        sent = links.join(now.withColumnRenamed("vertex", "v"), "v").select("u", F.lit(k).alias("k"), "x", "p")
        new = chunked_step(sent, ranges).select(F.col("u").alias("vertex"), "best")
        both = materialize(now.join(new, "vertex").select("vertex", F.col("x").alias("was"), F.least("x", "best").alias("x")), "state")
        done = both.where("x < was").isEmpty()
        discard(last)
        now, last = both.select("vertex", "x"), both
        if done:
            return now.where("x > 0").select(F.lit(k).alias("k"), "vertex", F.col("x").alias("eta"))


def update(edges: DataFrame, eta: DataFrame, grown: bool, ks=None, changed: DataFrame | None = None) -> DataFrame:
    """Thresholds after a change, `edges` being the graph as it is now.

    After deletions and lowered probabilities the old values are upper bounds to go
    on from. After insertions and raised ones they are lower bounds only, so values
    start afresh. With `changed` (src, dst), the changed edges, only connected
    components that hold one of their ends are touched; the others keep their rows.
    Vertices that have lost all their edges have no rows.
    """
    start = None if grown else eta
    if changed is None:
        return fixpoint(edges, ks, start=start)
    ends = changed.select(F.explode(F.array("src", "dst")).alias("v")).distinct()
    roots = materialize(components(edges.select(F.col("src").alias("a"), F.col("dst").alias("b"))), "roots")
    hit = roots.join(roots.join(ends, "v", "left_semi").select("root").distinct(), "root", "left_semi").select(F.col("v").alias("vertex"))
    hit = materialize(hit, "touched")
    own = edges.join(hit.withColumnRenamed("vertex", "src"), "src", "left_semi").select("src", "dst", "p")
    fresh = fixpoint(own, ks, start=None if start is None else start.join(hit, "vertex", "left_semi"))
    kept = eta.join(hit, "vertex", "left_anti").join(roots.select(F.col("v").alias("vertex")), "vertex", "left_semi")
    if ks is not None:
        kept = kept.where(F.col("k").isin(list(ks)))
    return fresh.unionByName(kept.select("k", "vertex", "eta"))


TOLERANCE = 1e-9


def certify(edges: DataFrame, eta: DataFrame) -> DataFrame:
    """(k, vertex, eta, problem) of all that is wrong with a table of thresholds; no rows prove the table.

    missing, extra   rows must be there for each vertex and each k up to its core number, and no others
    too_high         the neighbours of value eta or more must give eta, so eta is a lower bound of the answer
    too_low          with a column peel_rank: in rank order values never fall, and the neighbours of the same or a
                     later rank give no more than eta, so no vertex set that holds the vertex does better
    unstable         without ranks: the value must be a fixed value of the step
    """
    ranked = "peel_rank" in eta.columns
    cores = materialize(core_numbers(edges), "cores")
    want = cores.select("vertex", F.explode(F.sequence(F.lit(1), "core")).alias("k"))
    given = eta.select(F.col("k").cast("int").alias("k"), "vertex", "eta", *([F.col("peel_rank").alias("rank")] if ranked else [F.lit(0).cast("bigint").alias("rank")]))
    met = want.withColumn("due", F.lit(True)).join(given, ["k", "vertex"], "full")
    lone = met.where("due is null or eta is null").select("k", "vertex", "eta", F.when(F.col("due").isNull(), "extra").otherwise("missing").alias("problem"))
    at = given.join(want, ["k", "vertex"], "left_semi").select("k", F.col("vertex").alias("u"), F.col("eta").alias("own"), F.col("rank").alias("place"))
    near = directed(edges).join(given.select("k", F.col("vertex").alias("v"), F.col("eta").alias("x"), "rank"), "v")
    rows = near.join(at, ["k", "u"]).groupBy("k", "u", "own", "place").agg(F.collect_list(F.struct("x", "p", "rank")).alias("l"))

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found: list[list[str]] = []
            for k, own, place, pairs in zip(*(batch.column(c).to_pylist() for c in ("k", "own", "place", "l")), strict=True):
                x, p, rank = (np.array([[r[c] for r in pairs]]) for c in ("x", "p", "rank"))
                wrong = []
                if states.fold(p[:, x[0] >= own - 1e-12], k)[0, k] < own - TOLERANCE:
                    wrong.append("too_high")
                if ranked and states.fold(p[:, rank[0] >= place], k)[0, k] > own + TOLERANCE:
                    wrong.append("too_low")
                if not ranked and abs(states.best_theta(x, p, k)[0][0] - own) > TOLERANCE:
                    wrong.append("unstable")
                found.append(wrong)
            yield pa.RecordBatch.from_arrays([batch.column("k"), batch.column("u"), batch.column("own"), pa.array(found, pa.list_(pa.string()))], ["k", "vertex", "eta", "found"])

    checked = rows.mapInArrow(kernel, "k int, vertex long, eta double, found array<string>")
    out = lone.unionByName(checked.select("k", "vertex", "eta", F.explode("found").alias("problem")))
    if not ranked:
        return out
    # The largest value of a rank must not exceed the least of the next rank.
    level = given.groupBy("k", "rank").agg(F.min("eta").alias("lo"), F.max("eta").alias("hi"))
    before = Window.partitionBy("k").orderBy("rank").rowsBetween(Window.unboundedPreceding, -1)
    falling = materialize(level, "ranks").withColumn("top", F.max("hi").over(before)).where(F.col("lo") < F.col("top") - TOLERANCE).select("k", "rank", "top")
    dropped = given.join(falling, ["k", "rank"]).where(F.col("eta") < F.col("top") - TOLERANCE).select("k", "vertex", "eta", F.lit("too_low").alias("problem"))
    return out.unionByName(dropped).distinct()
