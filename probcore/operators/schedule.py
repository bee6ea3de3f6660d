"""Grain of the work: lane groups, edges split over groups, and balanced runs of edges."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import expressions as X
from . import states


def lane_groups(ks: DataFrame, width: int = 32) -> DataFrame:
    """(k, size, groups, ...) for rows (k, ...)."""
    k = F.col("k")
    return ks.select("k", X.lane_group_size(k, width).alias("size"), X.lane_group_count(k, width).alias("groups"), *[c for c in ks.columns if c != "k"])


def split_states(adj: DataFrame, k: int, width: int = 32) -> DataFrame:
    """(vertex, grp, st): the neighbours of each vertex dealt round robin to the groups that fit the width, each folded apart."""
    groups = width // states.group_size(k, width)
    dealt = adj.select("vertex", F.posexplode("nbrs").alias("i", "e")).groupBy("vertex", F.pmod("i", F.lit(groups)).alias("grp"))
    own = dealt.agg(F.transform(F.sort_array(F.collect_list(F.struct("i", "e"))), lambda x: x["e"]["p"]).alias("ps"))
    return own.select("vertex", "grp", X.state_of(F.col("ps"), F.lit(k)).alias("st"))


def merge_tree(parts: DataFrame, k: int) -> DataFrame:
    """(vertex, st) of rows (vertex, grp, st): neighbouring groups merge pairwise, level by level; an odd last one is carried."""
    top = parts.agg(F.max("grp")).first()[0] or 0
    now = parts
    while top > 0:
        paired = now.groupBy("vertex", F.floor(F.col("grp") / 2).cast("int").alias("grp")).agg(F.sort_array(F.collect_list(F.struct("grp", "st"))).alias("l"))
        a, b = F.get("l", F.lit(0))["st"], F.get("l", F.lit(1))["st"]
        now = paired.select("vertex", "grp", F.when(F.size("l") == 2, X.merge_states(a, b, F.lit(k))).otherwise(a).alias("st"))
        top //= 2
    return now.select("vertex", "st")


def tail_of(merged: DataFrame, k: int) -> DataFrame:
    return merged.select("vertex", F.get("st", F.lit(k)).alias("kprob"))


def kprob_block(adj: DataFrame, k: int, parts: int = 8) -> DataFrame:
    """(vertex, kprob): neighbours dealt over `parts` tasks and merged by vertex, for vertices too large for one."""
    dealt = adj.select("vertex", F.posexplode("nbrs").alias("i", "e")).select("vertex", F.pmod("i", F.lit(parts)).alias("part"), F.col("e.p").alias("p"), "i")
    own = dealt.groupBy("vertex", "part").agg(F.transform(F.sort_array(F.collect_list(F.struct("i", "p"))), lambda x: x["p"]).alias("ps"))
    folded = own.select("vertex", F.col("part").alias("grp"), "ps").mapInArrow(_fold(k), "vertex long, grp int, st array<double>")
    return tail_of(merge_grouped(folded, k), k)


def _fold(k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = [x.values.to_numpy(zero_copy_only=False) for x in batch.column("ps")]
            st = states.fold(states.pad(lists), k) if lists else []
            yield pa.RecordBatch.from_arrays([batch.column("vertex"), batch.column("grp"), pa.array([x.tolist() for x in st], pa.list_(pa.float64()))], ["vertex", "grp", "st"])

    return run


def merge_grouped(parts: DataFrame, k: int) -> DataFrame:
    """(vertex, st): all states of a vertex merged in one grouped call."""
    import numpy as np

    def run(key: tuple, table: pa.Table) -> pa.Table:
        order = np.argsort(table.column("grp").to_numpy(), kind="stable")
        rows = table.column("st").to_pylist()
        st = states.merge_all([np.array(rows[i])[None, :] for i in order])[0]
        return pa.table({"vertex": [key[0].as_py()], "st": pa.array([st.tolist()], pa.list_(pa.float64()))})

    return parts.groupBy("vertex").applyInArrow(run, "vertex long, st array<double>")


def neighbor_groups(adj: DataFrame, k: int, c: int = 32) -> DataFrame:
    """(vertex, grp, begin_ix, end_ix): each list cut into runs of c * k places of the compressed rows, the last one shorter."""
    if c < 1 or k < 1:
        raise ValueError("k and c must be 1 or more")
    n = c * k
    size = F.size("nbrs").cast("bigint")
    runs = adj.select("vertex", size.alias("d"), F.explode(F.sequence(F.lit(0), F.ceil(size / n).cast("int") - 1)).alias("grp"))
    return runs.select("vertex", "grp", (F.col("grp") * n).cast("bigint").alias("begin_ix"), F.least((F.col("grp") + 1) * F.lit(n), F.col("d")).cast("bigint").alias("end_ix"))


def chunk_states(adj: DataFrame, k: int, c: int = 32) -> DataFrame:
    """(vertex, grp, st): one folded state for each run of c * k neighbours."""
    n = c * k
    cut = F.explode(F.transform(F.sequence(F.lit(0), F.ceil(F.size("nbrs") / n).cast("int") - 1), lambda g: F.struct(g.alias("grp"), F.transform(F.slice("nbrs", g * n + 1, F.lit(n)), lambda e: e["p"]).alias("ps"))))
    return adj.select("vertex", cut.alias("x")).select("vertex", "x.grp", "x.ps").mapInArrow(_fold(k), "vertex long, grp int, st array<double>")


def chunk_kprob(adj: DataFrame, k: int, c: int = 32) -> DataFrame:
    return tail_of(merge_grouped(chunk_states(adj, k, c), k), k)


def supernodes(adj: DataFrame, k: int, c: int = 32) -> DataFrame:
    """(vertex, deg) of vertices that are cut in more than one run."""
    return adj.select("vertex", F.size("nbrs").cast("bigint").alias("deg")).where(F.col("deg") > c * k)


def balanced_tasks(groups: DataFrame, k: int, slots: int) -> DataFrame:
    """(task, cost): runs dealt to tasks by equal shares of the running cost."""
    cost = (F.col("end_ix") - F.col("begin_ix")) * k
    costed = groups.select("vertex", "grp", cost.alias("cost"))
    # The running sum is taken inside id ranges and over the few range totals, so no task sorts all runs.
    ranged = costed.withColumn("block", F.pmod("vertex", F.lit(64)))
    base = ranged.groupBy("block").agg(F.sum("cost").alias("s")).withColumn("base", F.coalesce(F.sum("s").over(Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    total = base.agg(F.sum("s").alias("total"))
    inside = F.coalesce(F.sum("cost").over(Window.partitionBy("block").orderBy("vertex", "grp").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    placed = ranged.withColumn("inside", inside).join(F.broadcast(base.select("block", "base")), "block").crossJoin(F.broadcast(total))
    task = F.least(F.floor((F.col("base") + F.col("inside")) * slots / F.col("total")), F.lit(slots - 1)).cast("int")
    return placed.groupBy(task.alias("task")).agg(F.sum("cost").alias("cost"))


def static_tasks(adj: DataFrame, k: int, slots: int) -> DataFrame:
    """(task, cost): whole vertices dealt by id, whatever their degree."""
    return adj.groupBy(F.pmod("vertex", F.lit(slots)).cast("int").alias("task")).agg(F.sum(F.size("nbrs").cast("bigint") * k).alias("cost"))


def max_task_cost(groups: DataFrame, k: int) -> DataFrame:
    return groups.agg(F.max((F.col("end_ix") - F.col("begin_ix")) * k).alias("max_cost"))


def sweep_c(adj: DataFrame, k: int, cs=(2, 8, 32, 128, 512, 2048)) -> DataFrame:
    """(c, groups, max_cost, merge_cost): more and smaller runs against the k * k cells of each merge."""
    return sweep_degrees(adj.select(F.size("nbrs").alias("deg")), k, cs)


def sweep_degrees(deg: DataFrame, k: int, cs=(2, 8, 32, 128, 512, 2048)) -> DataFrame:
    """As sweep_c, from degrees alone."""
    rows = deg.select(F.col("deg").cast("bigint").alias("d"), F.explode(F.array(*[F.lit(c) for c in cs])).alias("c"))
    n = F.col("c").cast("bigint") * k
    groups = F.ceil(F.col("d") / n).cast("bigint")
    return rows.groupBy("c").agg(F.sum(groups).alias("groups"), (F.max(F.least("d", n)) * k).alias("max_cost"), (F.sum(groups - 1) * k * k).cast("bigint").alias("merge_cost"))


def grain_split(frontier: DataFrame, slots: int, per_slot: int) -> DataFrame:
    """(vertex, grain) for rows (vertex, deg): coarse or fine by the number of vertices, by the average degree in between."""
    whole = frontier.agg(F.count("*").alias("n"), F.avg("deg").alias("mean"))
    by_degree = F.when(F.col("deg") >= F.col("mean"), "coarse").otherwise("fine")
    grain = F.when(F.col("n") <= slots, "coarse").when(F.col("n") > slots * per_slot, "fine").otherwise(by_degree)
    return frontier.crossJoin(F.broadcast(whole)).select("vertex", grain.alias("grain"))


def adaptive_kprob(adj: DataFrame, k: int, slots: int = 8, per_slot: int = 32, c: int = 32) -> DataFrame:
    """(vertex, kprob): the coarse side cut into runs and merged, the fine side folded whole."""
    grains = grain_split(adj.select("vertex", F.size("nbrs").alias("deg")), slots, per_slot)
    marked = adj.join(grains, "vertex")
    coarse = chunk_kprob(marked.where("grain = 'coarse'").select("vertex", "nbrs"), k, c)
    fine = marked.where("grain = 'fine'").select("vertex", F.transform("nbrs", lambda e: e["p"]).alias("ps"), F.lit(0).alias("grp")).mapInArrow(_fold(k), "vertex long, grp int, st array<double>")
    return coarse.unionByName(tail_of(fine.select("vertex", "st"), k))
