"""Workloads on the smallest tables."""

import time

from probcore.operators import metrics
from probcore.plans import workloads

from .conftest import SMALL


def test_comparison_and_speedup(spark):
    log = workloads.compare(spark, SMALL, ("g_nn",), ("seq", "batch", "fixpoint", "edge_centric"), [2])
    got = {r["method"]: r["status"] for r in log.collect()}
    assert got == dict.fromkeys(("seq", "batch", "fixpoint", "edge_centric"), "ok")
    assert metrics.speedup(log, "seq", "batch").first()["average"] > 0


def test_a_run_is_cancelled_at_its_limit(spark):
    def slow():
        return spark.range(4, numPartitions=4).mapInPandas(lambda it: (time.sleep(20) or x for x in it), "id long")

    spark.sparkContext.setLocalProperty("spark.jobGroup.id", "outer")
    try:
        status, seconds = metrics.limited(spark, slow, 2.0)
        assert status == "timeout" and seconds < 15
        assert spark.sparkContext.getLocalProperty("spark.jobGroup.id") == "outer"
        assert [r["status"] for r in metrics.timed(spark, slow, 3, 2.0).collect()] == ["timeout"]
    finally:
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)


def test_jobs_that_start_after_the_limit_are_cancelled_too(spark):
    def between():
        time.sleep(3)
        return spark.range(4)

    status, seconds = metrics.limited(spark, between, 1.0)
    assert status == "timeout" and seconds < 15
    assert metrics.limited(spark, lambda: spark.range(4), 60.0)[0] == "ok"


def test_timed_runs_each_repeat(spark):
    log = metrics.timed(spark, lambda: spark.range(4), 2, 60.0, graph="g_nn", method="seq").collect()
    assert [(r["graph"], r["method"], r["status"]) for r in log] == [("g_nn", "seq", "ok")] * 2


def test_share_scalability_and_sensitivity(spark):
    row = workloads.kprob_time(spark, SMALL, ("g_csr",), ks=[2, 3]).first()
    assert 0 < row["share"] < 1
    sizes = [r["counters"]["edges"] for r in workloads.scalability(spark, SMALL, "g_csr", "batch", [2], (40, 100)).collect()]
    assert sizes == sorted(sizes)
    groups = [r["counters"]["groups"] for r in workloads.sensitivity(spark, SMALL, "g_conv", 2, (2, 32)).collect()]
    assert groups[0] > groups[1]
    assert workloads.utilisation(spark, SMALL, "g_csr", 3).first()["counters"]["lane_util"] == 0.75
