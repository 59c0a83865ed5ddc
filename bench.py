"""Headline searches at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from graphsieve.lineage import cut
from graphsieve.operators.index import build_index, build_unit_index
from graphsieve.operators.measures import timed
from graphsieve.sources.graphs import LabeledGraph
from graphsieve.workloads import Bed, default_synthetic, pathways, plant, protein_like, sample_query


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.driver.memory", "6g")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    queries: dict[str, float] = {}
    graph = default_synthetic(spark, sf_dir)
    graph = LabeledGraph(cut(graph.vertices), cut(graph.edges))
    p, where = sample_query(graph, 8, 3.0, 1, 3)
    bed = Bed.of(plant(graph, p, where, 1))  # one edge stays absent, so the query has an answer at theta 1
    queries["index_neighbourhood_synthetic"] = timed(lambda: cut(build_index(bed.graph).rows))[0]
    real = Bed.of(protein_like(spark, sf_dir))
    queries["index_neighbourhood_network"] = timed(lambda: cut(build_index(real.graph).rows))[0]
    queries["index_unit_network"] = timed(lambda: cut(build_unit_index(real.graph).rows))[0]
    for method in ("tree_dfs", "mask", "levelwise", "enumerate_all", "naive", "heuristic"):
        bed.search(method, p, 1).found.count()
        queries[f"synthetic8_t1_{method}"] = timed(lambda: bed.search(method, p, 1).found.count())[0]  # noqa: B023
    q, at = sample_query(graph, 20, 4.0, 1, 3)  # the default size of the synthetic experiments
    wide = Bed.of(plant(graph, q, at, 1), distances=False)
    for method in ("tree_dfs", "mask", "levelwise"):
        queries[f"synthetic20_t1_{method}"] = timed(lambda: wide.search(method, q, 1).found.count())[0]  # noqa: B023
    paths = pathways(real.graph)
    for name in list(paths)[:2]:
        q, _, theta = paths[name]
        for method in ("tree_dfs", "mask", "levelwise", "enumerate_all", "heuristic"):
            queries[f"{name}_{method}"] = timed(lambda: real.search(method, q, theta).found.count())[0]  # noqa: B023
    q, _, theta = paths[list(paths)[-1]]
    for method in ("tree_dfs", "mask", "heuristic"):
        queries[f"{list(paths)[-1]}_{method}"] = timed(lambda: real.search(method, q, theta).found.count())[0]  # noqa: B023
    queries = {k: round(v, 3) for k, v in queries.items()}
    print(json.dumps({"metric": "total_seconds", "value": round(sum(queries.values()), 3), "unit": "sec", "queries": queries, "sf": sf_dir.rsplit("sf", 1)[-1], "at": int(time.time())}))


if __name__ == "__main__":
    main()
