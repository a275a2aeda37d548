"""Runs the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS] and prints one JSON line.

``queries``: seconds of one run each after a warm-up of the session. ``shares``: seconds of the query on plain data (B), on reified data (R) and with
provenance (P), and the shares (R-B)/P and (P-R)/P, mean of BENCH_RUNS runs after a warm-up, for templates and schemes.
"""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

from howprov import metrics, queries
from howprov.workloads.wbench import wbench

HEADLINE = [
    "how_l3", "how_s1", "how_s6", "how_f2", "how_f4", "how_f5", "how_c1", "how_c2", "how_c3", "how_o1", "how_o4", "how_o5", "algebra_how_o5", "how_diff_urgent_customers", "how_minus_system_convs", "how_multi_supplies",
    "bag_l3", "boolean_l3", "cost_l3", "trust_l5", "h01", "h03", "h05", "h06", "h09", "h10", "h16", "h19", "h12_lineage_split", "h12_lineage_single_pass", "relational_l3", "molecule_l3", "relational_f2", "molecule_f2", "asof_previous_click", "range_price_bands", "rollup_lineage",
]
SHARED = ["L3", "F2", "C2", "O5"]
SCHEMES = ["quads", "statement", "standard"]


def main() -> None:
    sf_dir, cpus, runs = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8"), int(os.environ.get("BENCH_RUNS", "2"))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "12g").config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    metrics.drain(queries.entry(spark, sf_dir))
    seconds = {}
    for name in HEADLINE:
        began = time.perf_counter()
        metrics.drain(queries.QUERIES[name](spark, sf_dir))
        seconds[name] = round(time.perf_counter() - began, 3)
    shares = {}
    for template in SHARED:
        q = wbench(template)
        for scheme in SCHEMES:
            got = metrics.compare_versions(q, queries.graph_for(q)(spark, sf_dir), scheme, runs, 1)
            shares[f"{template}/{scheme}"] = {k: round(x, 3) for k, x in got.items()}
    print(json.dumps({"metric": "headline_total", "value": round(sum(seconds.values()), 2), "unit": "sec", "queries": seconds, "shares": shares, "sf": sf_dir.rstrip("/").rsplit("sf", 1)[-1], "cpus": int(cpus)}))
    spark.stop()


if __name__ == "__main__":
    main()
