"""Headline queries on $BENCH_SF_DIR with local[$BENCH_CPUS]; prints one JSON line.

Every query runs once on the smallest tables beside it first, so that compiled code and Python
workers are there.  ``others`` holds seconds of the remaining engines and of placing edges
(pre-processing), which are not in the total."""

from __future__ import annotations

import json
import os
import sys
import time

HERE = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, HERE)
os.environ["PYTHONPATH"] = f"{HERE}:{os.environ.get('PYTHONPATH', '')}"

from pyspark.sql import SparkSession  # noqa: E402

HEADLINE = ["pagerank_10", "pagerank_gas", "pagerank_dataflow", "lambda_all_cuts", "cut_hybrid_48", "theta_sweep_48", "cc_jump", "sssp_unit", "als_d5", "coloring_async"]

OTHERS = ["pagerank_bsp", "pagerank_ghost", "w27_amortised"]


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "12g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from skewgraph import registry

    found, small = registry.queries(), os.path.join(os.path.dirname(sf.rstrip("/")), "sf0.001")

    def seconds(name: str, folder: str) -> float:
        began = time.time()
        found[name](spark, folder).write.format("noop").mode("overwrite").save()
        return round(time.time() - began, 3)

    if os.path.isdir(small):
        for name in HEADLINE:
            seconds(name, small)
    took = {name: seconds(name, sf) for name in HEADLINE}
    others = {name: seconds(name, sf) for name in OTHERS}
    others |= {f"placing_{r['cut']}": round(r["t_pre"], 3) for r in found["w27_amortised"](spark, sf).collect()}
    print(json.dumps({"metric": "headline_queries_total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "others": others, "sf": sf}))


if __name__ == "__main__":
    main()
