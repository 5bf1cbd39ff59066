"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; one JSON line.

Databases are stored first, and each store is an entry of its own (store_*); the queries then read stored databases, graph
queries and the flat joins that they are compared with alike.
"""

from __future__ import annotations

import json
import os
import re
import sys
import time

from pyspark.sql import SparkSession

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

STORES = ("supply_dag", "event_sequences", "geo_order_tree", "trade_dag")
HEADLINE = (
    "ag_motivating_candidates", "ag_motivating_links", "ag_motivating_count", "base_flat", "ag_seq_funnel_candidates", "ag_seq_funnel_links", "ag_seq_funnel_count",
    "ag_chain_binomial", "ag_tree_tree_candidates", "ag_dag_dag_candidates", "ag_dag_on_seq_candidates", "ag_dag_on_seq_links", "scaling_chain", "search_top", "browse_summary",
)


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.driver.memory", "16g").config("spark.sql.shuffle.partitions", cpus)
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from answergraph import catalog, workloads
    from answergraph.sources import adapters

    found, took = catalog.queries(), {}

    def clocked(name, run) -> None:
        start = time.perf_counter()
        run()
        took[name] = round(time.perf_counter() - start, 3)

    for name in STORES:
        clocked(f"store_{name}", lambda name=name: workloads.database(getattr(adapters, name), spark, sf_dir))
    for name in HEADLINE:
        clocked(name, lambda name=name: found[name](spark, sf_dir).write.format("noop").mode("overwrite").save())
    scale = re.search(r"sf([\d.]+)", sf_dir)
    print(json.dumps({"metric": "answer_graph_total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": float(scale.group(1)) if scale else None}))


if __name__ == "__main__":
    main()
