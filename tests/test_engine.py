"""Registered queries against their SQL, plans, files, streams, SQL functions."""

import glob
import os
import re

import duckdb
import pandas as pd
import pytest
from pyspark.sql import functions as F

from probcore import catalog
from probcore.functions import sqlfuncs
from probcore.operators import edges as E
from probcore.operators import peel, reduce
from probcore.plans import graphs
from probcore.sources import files, tables

from .conftest import SMALL


@pytest.fixture(scope="session")
def duck():
    c = duckdb.connect()
    for p in glob.glob(f"{SMALL}/*.parquet"):
        c.execute(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM '{p}'")
    return c


def rows_of(frame):
    cols = sorted(frame.columns)
    plain = lambda x: None if pd.isna(x) else round(float(x), 6) if isinstance(x, (int, float)) and not isinstance(x, bool) else str(x)
    return cols, sorted((tuple(map(plain, r)) for r in frame[cols].astype(object).itertuples(index=False)), key=repr)


#: Many jobs each; the driver's own comparison runs them at its scale.
LONG = re.compile("peel_(naive|kp|mr|basic|vertex|edge|.*_g_)|fixpoint_|graph_stats_g_[^c]|residue|planned|stream_(update|thresholds|state)|w2_|w11_|core_numbers_by|g_(pp|ps|cs|ss|uh)$|op_(union|intersect|except|csv|json_e|orc)|w9_|w5_|certify")


@pytest.mark.parametrize("name", sorted(n for n in catalog.SQL if not LONG.match(n)))
def test_query_equals_sql(spark, duck, name):
    got = rows_of(catalog.QUERIES[name](spark, SMALL).toPandas())
    want = rows_of(duck.execute(catalog.SQL[name]).df())
    assert got == want


def test_every_query_without_sql_is_known():
    assert set(catalog.QUERIES) - set(catalog.SQL) == {"kprob_float32", "op_agg_approx", "w1_share", "w4_equivalence", "w7_ablation", "w8_ablation", "work_counters"}


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_filters_and_columns_reach_the_scan(spark):
    text = plan(graphs.returns_1995(spark, SMALL))
    assert "PushedFilters: [IsNotNull(l_returnflag), EqualTo(l_returnflag,R)" in text
    assert "l_extendedprice" not in text and "l_shipdate" not in text


def test_minimum_is_reduced_before_the_exchange(spark):
    state = spark.range(1000).select((F.col("id") % 7 / 7).alias("kprob"), F.col("id").alias("vertex"))
    text = plan(reduce.min_vertex(state))
    assert "partial_min" in text
    for search in (reduce.min_single, reduce.min_vertex, reduce.min_tree, reduce.min_bucketed):
        assert tuple(search(state).first()) == (0, 0.0)
        assert search(state.limit(0)).count() == 0


def test_edge_lists_and_compressed_rows(spark, edges, tmp_path):
    rows = [(0, 1, .5), (0, 2, .25), (1, 2, 1.0)]
    files.write_compressed(rows, str(tmp_path))
    got = {tuple(r) for r in files.read_compressed(spark, str(tmp_path)).collect()}
    assert got == {x for a, b, p in rows for x in ((a, b, p), (b, a, p))}
    (tmp_path / "w.txt").write_text("# u v w\n0 1 2\n1 2 4\nbad line\n")
    good, bad = files.read_edge_list(spark, str(tmp_path / "w.txt"), "w")
    assert {(r["src"], r["dst"], round(r["p"], 6)) for r in good.collect()} == {(0, 1, 0.632121), (1, 2, 0.864665)}
    assert [r["line"] for r in bad.collect()] == ["bad line"]


def test_restart_of_a_threshold_sink(spark, edges, tmp_path):
    path = str(tmp_path / "eta")
    assert files.finished_ks(spark, path) == []
    table = peel.decompose(edges([(0, 1, .5), (0, 2, .5), (1, 2, .5)]), method="seq").select("vertex", "eta", "k")
    files.write_thresholds(table.where("k = 1"), path)
    assert files.finished_ks(spark, path) == [1]
    files.write_thresholds(table.where("k = 2"), path)
    assert files.finished_ks(spark, path) == [1, 2]


def test_compressed_offsets_cover_all_entries(spark, edges):
    adj = E.adjacency(edges([(0, 1, .5), (0, 2, .25), (1, 2, 1.0), (5, 7, .1)]))
    got = sorted(tuple(r) for r in E.csr_arrays(adj).select("pos", "vertex", "nbr").collect())
    assert [g[0] for g in got] == list(range(8)) and [g[1] for g in got] == sorted(g[1] for g in got)


def test_sql_functions_and_facade(spark, edges):
    sqlfuncs.register(spark)
    assert spark.sql("SELECT k_prob(array(0.8D, 0.3D, 0.6D), 3)").first()[0] == pytest.approx(0.144)
    edges([(0, 1, .5), (0, 2, .5), (1, 2, .5)]).createOrReplaceTempView("little")
    sqlfuncs.decompose_sql(spark, "little", "little_eta", method="auto")
    assert spark.sql("SELECT count(*) FROM little_eta").first()[0] == 6


def test_tables_have_declared_schemas(spark):
    assert tables.scan(spark, SMALL, "events").schema["ts"].dataType.simpleString() == "timestamp_ntz"


def test_numbering_in_ranges_equals_numbering_in_one_task(spark):
    from probcore.plans.graphs import _numbered

    rows = spark.createDataFrame([(x,) for x in ("b", "a", "ß", "z", "é", "a", None)], "t string")
    assert {r["t"]: r["n"] for r in _numbered(rows, "t").collect()} == {"a": 1, "b": 2, "z": 3, "ß": 4, "é": 5}


def test_shared_cells_are_counted_some_columns_at_a_time(monkeypatch):
    import pyarrow as pa

    a, b = pa.array([[1, 5, 9], [], [2], [5, 6, 7]], pa.list_(pa.int64())), pa.array([[5, 9], [2, 7]], pa.list_(pa.int64()))
    monkeypatch.setattr(graphs, "COLUMNS", 2)
    monkeypatch.setattr(graphs, "SLICE", 3)
    assert [(first, w.tolist()) for first, w in graphs._shared(a, b)] == [(0, [[2, 0], [0, 0], [0, 1]]), (3, [[1, 1]])]


def test_pairs_by_blocks_equal_pairs_by_one_block(spark):
    """Many small blocks, some of them empty, give the same edges; degrees come without any pair."""
    want = {tuple(r) for r in graphs.users_same_hour(spark, SMALL).collect()}
    assert {tuple(r) for r in graphs.users_same_hour(spark, SMALL, block=6).collect()} == want
    near = {(a, b): d for a, b, d in ((r["src"], r["dst"], r["p"]) for r in graphs.similar_vectors(spark, SMALL).collect())}
    assert {(r["src"], r["dst"]): r["p"] for r in graphs.similar_vectors(spark, SMALL, block=5).collect()} == pytest.approx(near, abs=1e-12)
    deg = {r["vertex"]: r["deg"] for r in graphs.degrees(spark, SMALL, "g_uh").collect()}
    assert deg == {u: sum(u in e[:2] for e in want) for u in {x for e in want for x in e[:2]}}


def test_no_pair_of_a_block_graph_is_shuffled(spark):
    """The only exchange of rows (src, dst) would be after the blocks; there is none."""
    for make in (graphs.users_same_hour, graphs.similar_vectors):
        text = plan(make(spark, SMALL))
        assert "FlatMapGroupsInArrow" in text and "src" not in text[text.index("FlatMapGroupsInArrow"):].split("\n", 1)[1]


@pytest.mark.parametrize("name", ["grain_boundaries", "kprob_share", "lane_groups", "lane_utilisation", "op_merge_rules", "op_validate", "run_summary", "speedup"])
def test_the_query_scans_a_given_table(spark, name):
    assert any(SMALL in f for f in catalog.QUERIES[name](spark, SMALL).inputFiles())


@pytest.mark.parametrize("name, least", [("op_edge_rejects", 0.3), ("kprob_edge_cases", 0.01)])
def test_rows_come_from_the_orders(spark, name, least):
    assert catalog.QUERIES[name](spark, SMALL).count() > least * tables.scan(spark, SMALL, "orders").count()
    bad = catalog.QUERIES["op_json_corrupt"](spark, SMALL).first()
    assert bad["good"] + bad["bad"] == tables.scan(spark, SMALL, "orders").count()


def test_idle_edges_of_a_state_are_forgotten():
    """Weights add up while an edge lives, an edge whose life has ended starts anew, and only edges with events are sent."""
    import numpy as np

    from probcore.streaming.windows import grown

    ends = lambda *rows: np.array(rows, np.int64).reshape(-1, 2).T
    state, sent = grown(np.zeros((4, 0), np.int64), ends((1, 2), (1, 2), (3, 4)), 0, 100)
    assert sent.T.tolist() == [[1, 2, 2], [3, 4, 1]] and state[3].tolist() == [100, 100]
    state, sent = grown(state, ends((1, 2)), 50, 100)
    assert sent.T.tolist() == [[1, 2, 3]] and state.T.tolist() == [[1, 2, 3, 150], [3, 4, 1, 100]]
    state, sent = grown(state, ends(), 120, 100)
    assert not sent.size and state.T.tolist() == [[1, 2, 3, 150]]


def test_edges_share_a_state(spark):
    """Python is called for groups of edges, whose number does not grow with the edges."""
    from probcore.streaming import windows as S

    text = S.edge_state(S.event_stream(spark, SMALL))._jdf.queryExecution().logical().toString()
    assert "bucket" in text


def test_pieces_of_a_chunked_step_are_not_python_groups(spark):
    from probcore.operators.fixpoint import chunked_step

    rows = spark.createDataFrame([(1, 1, 0.5, 0.5), (1, 1, 0.4, 0.9)], "u long, k int, x double, p double")
    text = plan(chunked_step(rows, 2))
    assert "MapInArrow" in text and "FlatMapGroupsInArrow" not in text
