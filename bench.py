"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Each method's join is timed with its sampling, as the published figures are; `measures` holds the machine-independent
makespans (largest processor's building + probing + output rows, k = 30, exact vectors) beside the published seconds.
"""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
RUNS = int(os.environ.get("BENCH_RUNS", "2"))
# Published seconds for the same joins on 30 processors of the original machine. Fixed values.
PUBLISHED = {
    "build_x1": {"hash": 33.0, "even_range": 43.1, "weighted_range": 41.8, "fine_rr": 43.9, "fine_lpt": 47.7},
    "build_x20k": {"hash": 79.5, "even_range": 58.9, "weighted_range": 51.7, "fine_rr": 44.0, "fine_lpt": 47.5},
    "probe_x20k": {"hash": 55.3, "even_range": 63.7, "weighted_range": 61.7, "fine_rr": 63.0, "fine_lpt": 67.9},
    "product_10k_10": {"hash": 143.6, "weighted_range": 148.2, "fine_rr": 49.7, "fine_lpt": 56.3},
}


def main() -> None:
    scratch = tempfile.mkdtemp(prefix="evenkeel-bench-")
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .appName("bench")
        .config("spark.driver.memory", "16g")
        .config("spark.sql.shuffle.partitions", "32")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.checkpoint.dir", f"{scratch}/shared")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from evenkeel.functions import measures as M
    from evenkeel.operators import sampling
    from evenkeel.operators.routing import route_hash, route_replicate, route_subset
    from evenkeel.operators.splitters import exact_splits
    from evenkeel.plans import workloads as X
    from evenkeel.plans.planner import adaptive_skew_join

    def timed(run, runs=RUNS) -> float:
        took = []
        for _ in range(runs + 1):  # the first is a warm-up
            began = time.perf_counter()
            run()
            took.append(time.perf_counter() - began)
        return round(sum(took[1:]) / runs, 3)

    def loads(b, p, ranges: int):
        """Exact loads of the stored relations; ranges 0 is plain hash."""
        if not ranges:
            return M.loads(route_hash(b, ["bx"], 30, portable=True), route_hash(p, ["px"], 30, portable=True), "bx", "px", 30)
        table = exact_splits(b, "bx", 30 * ranges, "upper", 30)
        return M.loads(route_subset(b, ["bx"], table), route_replicate(p, ["px"], table), "bx", "px", 30)

    def drain(df) -> None:
        df.write.format("noop").mode("overwrite").save()

    queries, ratios, measures, sampling_share = {}, {}, {}, {}
    for name in PUBLISHED:
        sides = [s.repartition(int(CPUS)) for s in X.skewed(spark, SF, *X.SKEWS[name])]
        for i, side in enumerate(sides):  # generated once: the join is timed, not the generator
            side.write.mode("overwrite").parquet(f"{scratch}/{name}{i}")
        b, p = (spark.read.parquet(f"{scratch}/{name}{i}") for i in range(2))
        fine = {"ranges_per_proc": 60, "n_samples": 14_400}
        runs = {
            "hash": lambda b=b, p=p: X.METHODS["hash"](b, p, [("bx", "px")], k=30),
            "even_range": lambda b=b, p=p: X.even_range_join(b, p, [("bx", "px")], k=30, n_samples=14_400),
            "weighted_range": lambda b=b, p=p: X.weighted_range_join(b, p, [("bx", "px")], k=30, n_samples=14_400),
            "fine_rr": lambda b=b, p=p, o=fine: X.fine_range_join(b, p, [("bx", "px")], k=30, **o),
            "fine_lpt": lambda b=b, p=p, o=fine: X.fine_range_join(b, p, [("bx", "px")], k=30, assign="lpt", **o),
            "adaptive": lambda b=b, p=p: adaptive_skew_join(b, p, [("bx", "px")], k=30, n_samples=14_400)[0],
        }
        for method, run in runs.items():
            queries[f"{name}_{method}"] = timed(lambda run=run: drain(run()))
            if method in PUBLISHED[name]:
                ratios[f"{name}_{method}"] = round(PUBLISHED[name][method] / queries[f"{name}_{method}"], 1)
        sample = timed(lambda b=b: sampling.sample_keys(b, ["bx"], 14_400), 1)
        sampling_share[name] = round(sample / queries[f"{name}_hash"], 3)
        for ranges in (0, 1, 60):
            found = loads(b, p, ranges).agg(F.max("cost"), F.max("build_rows"), F.max("output_rows")).first()
            measures[f"{name}_ranges{ranges}"] = {"makespan": found[0], "build_rows": found[1], "output_rows": found[2]}
    for name in ("orders_lineitem", "part_lineitem", "customer_events", "documents_labels"):
        for method in ("hash", "fine_rr", "adaptive"):

            def run(name=name, method=method):
                a, b, on = X.pair(spark, SF, name)
                drain((X.adaptive if method == "adaptive" else X.METHODS[method])(a, b, on, k=30))

            queries[f"join_{name}_{method}"] = timed(run, 1)
        a, b, on = X.pair(spark, SF, name)
        queries[f"join_{name}_spark"] = timed(lambda a=a, b=b, on=on: drain(X.B.spark_join(a, b, on)), 1)
    total = round(sum(queries.values()), 3)
    print(json.dumps({"metric": "headline joins, mean seconds summed", "value": total, "unit": "sec", "queries": queries, "sf": SF, "published_over_measured": ratios, "measures": measures, "sampling_share_of_hash": sampling_share, "cpus": CPUS}))
    spark.stop()


if __name__ == "__main__":
    main()
