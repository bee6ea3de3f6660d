"""Headline queries on the tables of $BENCH_SF_DIR; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F


def session(cpus: str) -> SparkSession:
    spark = (SparkSession.builder.master(f"local[{cpus}]").appName("bench").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "16g")
             .config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate())
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def headline(spark: SparkSession, sf: str) -> dict:
    """Name to a function that runs the query to its end, from the tables on."""
    from probcore.operators import fixpoint, metrics, peel
    from probcore.operators.cores import core_numbers
    from probcore.plans.graphs import build_graph
    from probcore.plans.planner import solve
    from probcore.sources.pins import materialize

    def drain(df) -> None:
        df.write.format("noop").mode("overwrite").save()

    def graph(name: str):
        return materialize(build_graph(spark, sf, name), name)

    return {
        "graph_g_cs": lambda: drain(build_graph(spark, sf, "g_cs")),
        "graph_g_doc": lambda: drain(build_graph(spark, sf, "g_doc")),
        "cores_g_cs": lambda: drain(core_numbers(graph("g_cs"))),
        "stats_g_uk": lambda: drain(metrics.graph_stats(graph("g_uk"))),
        "fixpoint_g_csr": lambda: drain(fixpoint.fixpoint(graph("g_csr"))),
        "peel_seq_g_csr": lambda: drain(peel.decompose(graph("g_csr"), method="seq")),
        "peel_batch_g_csr": lambda: drain(peel.decompose(graph("g_csr"), method="batch")),
        "peel_opt_g_csr": lambda: drain(peel.decompose(graph("g_csr"), method="opt")),
        "fixpoint_g_cs_k2": lambda: drain(fixpoint.fixpoint(graph("g_cs"), [2])),
        "fixpoint_g_uk_k16": lambda: drain(fixpoint.fixpoint(graph("g_uk"), [16])),
        "peel_batch_g_em": lambda: drain(peel.decompose(graph("g_em"), method="batch")),
        "fixpoint_g_doc_k3": lambda: drain(fixpoint.fixpoint(graph("g_doc"), [3])),
        "planned_g_csr": lambda: drain(solve(graph("g_csr"))),
        "top_g_csr": lambda: drain(fixpoint.fixpoint(graph("g_csr"), [1]).orderBy(F.desc("eta")).limit(100)),
    }


def main() -> None:
    sf, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
    os.environ["PYTHONPATH"] = os.pathsep.join([sys.path[0], os.environ.get("PYTHONPATH", "")])
    spark, took = session(cpus), {}
    for name, run in headline(spark, sf).items():
        began = time.monotonic()
        run()
        took[name] = round(time.monotonic() - began, 3)
    spark.stop()
    print(json.dumps({"metric": "headline queries, total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(sf.rstrip("/"))}))


if __name__ == "__main__":
    main()
