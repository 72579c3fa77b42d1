"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Product times leave out partitioning and distribution, as the study does: a layout is frozen once,
then products are timed. ``structure`` holds machine-independent measures beside the seconds.
"""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))


def main() -> None:
    from pyspark.sql import SparkSession

    from gridspan.plans.study import Graph, layout_measures, time_spmv
    from gridspan.workloads import QUERIES

    cpus = int(os.environ.get("BENCH_CPUS", "8"))
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", str(2 * cpus))
        .config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    seconds: dict[str, float] = {}

    def timed(name: str, run) -> None:
        began = time.time()
        run()
        seconds[name] = round(time.time() - began, 3)

    g = Graph.named(spark, sf_dir, "doc_token")
    timed("graph_doc_token", lambda: (g.entries.count(), g.vertices.count()))
    for name in ("part_random", "layout_grid_block", "layout_grid_random", "measure_edge_cut", "pagerank5", "degree_law", "best_grid", "w_strong_measures"):
        timed(name, lambda name=name: QUERIES[name](spark, sf_dir).write.format("noop").mode("overwrite").save())
    timed("part_graph_16", lambda: g.parts("graph", 16).count())
    for rule, method in (("naive", "block"), ("row", "block"), ("row", "random"), ("grid", "block"), ("grid", "random"), ("grid", "graph")):
        seconds[f"spmv_{rule}_{method}"] = round(time_spmv(g, rule, method, 16, 3), 3)
    structure = {r["layout"]: {k: r[k] for k in ("nnz_imbalance", "vector_imbalance", "max_sent", "volume")} for r in layout_measures(g, 16, ("block", "random", "graph")).collect()}
    print(json.dumps({"metric": "headline_seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(sf_dir.rstrip("/")), "structure": structure}))
    spark.stop()


if __name__ == "__main__":
    main()
