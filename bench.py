"""Times the headline queries and prints one JSON line.

BENCH_SF_DIR names the tables (default sf0.1), BENCH_CPUS the local threads. Each query's rows are written to a sink that
discards them, so whole results are made and nothing is collected. Loads and replication of the worked example, which do not
depend on the machine, are printed beside the seconds.
"""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

from gridjoin import catalog
from gridjoin.adaptive.skew import top_frequency
from gridjoin.sources import table
from gridjoin.workloads import schemes

HEADLINE = [
    "failing_machines", "failing_machines_hash", "failing_machines_random", "failing_machines_pipeline", "failing_machines_views", "failing_machines_indexed",
    "scheduler_score_machine", "scheduler_score_total", "chain_hash_cube", "chain_random_cube", "chain_mixed_cube", "chain_pipeline", "chain_sequential",
    "ship_before_order", "band_onebucket", "band_mbucket", "band_equiweight", "join_sort_merge", "join_shuffle_hash", "join_broadcast", "join_salted",
    "load_table", "skew_chain_count", "temporal_skew_hash", "temporal_skew_onebucket", "view_to_purchase", "word_join_count", "adaptive_onebucket", "delta_join",
]


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "4")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", str(2 * int(cpus))).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "4g").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    queries, took = catalog.queries(), {}
    queries["failing_machines"](spark, sf_dir).write.format("noop").mode("overwrite").save()  # compile and start workers
    for name in HEADLINE:
        began = time.time()
        queries[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
        took[name] = round(time.time() - began, 3)
    loads = {f"{r.scheme}_{r.data}": {"dims": r.dims, "load_in_h": r.load_in_h, "replication": r.replication, "skew_degree": r.skew_degree} for r in schemes.load_table(spark, sf_dir).collect()}
    rows = table(spark, sf_dir, "lineitem").count()
    n, top = top_frequency(table(spark, sf_dir, "lineitem"), "l_suppkey")
    print(json.dumps({"metric": "headline_queries_total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": sf_dir.rstrip("/").rsplit("sf", 1)[-1], "cpus": int(cpus), "rows_per_second_chain_hash_cube": round(rows / took["chain_hash_cube"]), "loads": loads, "top_share_suppkey": round(top / n, 5)}))


if __name__ == "__main__":
    main()
