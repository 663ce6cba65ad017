"""Headline queries, timed; prints one JSON line.

Every cell is one algorithm on one workload: the time is the median of three
runs, the first of which gives the cost figures too.  Sorted access reads ranked
layouts that are written once, before any clock runs.
"""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path
from statistics import median

sys.path.insert(0, str(Path(__file__).resolve().parent))

from pyspark.sql import SparkSession  # noqa: E402

from sieverank import metrics  # noqa: E402
from sieverank import workloads as w  # noqa: E402
from sieverank.plans import top_k_join  # noqa: E402

NAMES = {"w02": "sum_ge", "w03": "min_le", "w04": "sum_le", "w05": "mixed", "w06": "two_monotone", "w08": "exponential"}
FIRST, REPEATS = 8192, 3


def cells() -> dict[str, tuple[str, str, dict]]:
    """Name to workload, plan and options."""
    out = {}
    for workload, kind in NAMES.items():
        out[f"{workload}_{kind}_post_filter"] = (workload, "post_filter", {})
        out[f"{workload}_{kind}_sp"] = (workload, "rounds_sp", {})
        out[f"{workload}_{kind}_pushdown"] = (workload, "pushdown", {})
    out["w03_min_le_asp"] = ("w03", "rounds_asp", {})
    out["w06_two_monotone_filters_only"] = ("w06", "pushdown", {"prune": "promising"})
    out["w07_probabilistic"] = ("w05", "probabilistic", {"eps": 0.05})
    out["w07_probabilistic_w02"] = ("w02", "probabilistic", {"eps": 0.05})
    out["w10_three_way_pushdown"] = ("w10", "pushdown", {})
    return out


def main() -> None:
    sf, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    session = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus)
    for key, value in {"ui.enabled": "false", "ui.showConsoleProgress": "false", "sql.session.timeZone": "UTC", "driver.memory": "12g"}.items():
        session = session.config(f"spark.{key}", value)
    spark = session.getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    top_k_join(w.workload(spark, sf, "w04"), "pushdown").df.collect()
    took, details = {}, {}
    for name, (workload, plan, opts) in cells().items():
        sorted_access = plan != "pushdown"
        q = w.stored(spark, sf, workload, first=FIRST, growth=2.0) if sorted_access else w.workload(spark, sf, workload)
        stats = {}

        def run():
            result = top_k_join(q, plan, **opts)
            stats.update(result.stats)
            return result

        began = time.perf_counter()
        cost = metrics.spark_cost(spark, run)
        times = [time.perf_counter() - began]
        for _ in range(REPEATS - 1):
            began = time.perf_counter()
            run().df.collect()
            times.append(time.perf_counter() - began)
        took[name] = round(median(times), 3)
        details[name] = {"rows": cost["rows"], "jobs": cost["jobs"], "shuffle_bytes": cost["shuffle_bytes"], "spilled_bytes": cost["spilled_bytes"]}
        details[name] |= {k: stats[k] for k in ("rounds", "depths", "retained", "pruned_by") if k in stats}
        if sorted_access:
            details[name]["share_of_rows_read"] = round(sum(stats["depths"]) / sum(r.layout.rows for r in q.relations), 4)
    print(json.dumps({"metric": "total_wall_time", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": Path(sf).name, "details": details}))


if __name__ == "__main__":
    main()
