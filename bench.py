"""Runs the experiments' joins and prints one JSON line with their seconds.

Each method joins the derived pair at every skew with half the keys kept, and at one skew with none and all kept; the
result is made in full and thrown away; seconds are means of ``BENCH_REPEATS`` runs. For request-reply the large side is
pinned beforehand, as it would be when it is loaded; ``rr_*`` deals it within the join instead. ``details`` holds shuffled
bytes and the balance of tasks at three skews, both by number of fragments, and the rows that each method moves by count.
"""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time
from collections.abc import Callable
from pathlib import Path

HERE = str(Path(__file__).resolve().parent)
sys.path.insert(0, HERE)
os.environ["PYTHONPATH"] = os.pathsep.join(filter(None, [HERE, os.environ.get("PYTHONPATH")]))

SKEWS = ("zipf0", "zipf10", "zipf11", "zipf12", "zipf13")
CELLS = [*((k, 50) for k in SKEWS), ("zipf11", 0), ("zipf11", 100)]
METHODS = ("shuffle", "split_replicate", "split_ids", "rr_pinned")
OTHERS = ["rr_zipf0_sel50", "rr_zipf11_sel50", "rr_zipf13_sel50", "rr_orders_lineitem", "histogram_zipf11_sel50"]


def main() -> None:
    from pyspark.sql import SparkSession

    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = int(os.environ.get("BENCH_CPUS", "8"))
    repeats = int(os.environ.get("BENCH_REPEATS", "3"))
    folder = tempfile.mkdtemp(prefix="bench-")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g"))
        .config("spark.checkpoint.dir", f"{folder}/shared")
        .config("spark.sql.warehouse.dir", f"{folder}/warehouse")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from skewjoin import workloads
    from skewjoin.operators.request_reply import request_reply
    from skewjoin.plans import metrics
    from skewjoin.sources import fragments

    queries = workloads.queries()
    pinned = {}
    for skew in SKEWS:
        pinned[skew] = fragments.pin(workloads.zipf_pair(spark, sf_dir, skew, 50)[1].repartition(cpus), cpus)

    def make(method: str, skew: str, percent: int):
        if method == "rr_pinned":
            return request_reply(workloads.zipf_pair(spark, sf_dir, skew, percent)[0], spark.table(pinned[skew]), workloads.PAIR, None, cpus)
        return queries[f"{method}_{skew}_sel{percent}"](spark, sf_dir)

    def mean_of(run: Callable) -> float:
        took = []
        for _ in range(repeats):
            began = time.perf_counter()
            metrics.noop_sink(run())
            took.append(time.perf_counter() - began)
        return round(sum(took) / len(took), 3)

    for method in METHODS:  # compiles code, reads files once
        metrics.noop_sink(make(method, "zipf11", 50))
    seconds, details = {}, {}
    for skew, percent in CELLS:
        for method in METHODS:
            seconds[f"{method}_{skew}_sel{percent}"] = mean_of(lambda: make(method, skew, percent))  # noqa: B023
    for name in OTHERS:
        seconds[name] = mean_of(lambda: queries[name](spark, sf_dir))  # noqa: B023
    if os.environ.get("BENCH_DETAILS", "1") == "1":
        for skew in ("zipf0", "zipf11", "zipf13"):
            for method in (*METHODS, "rr"):
                details[f"{method}_{skew}_sel50"] = metrics.shuffle_read(make(method, skew, 50)) | {"balance": round(metrics.load_profile(make(method, skew, 50))["ratio"], 2)}
            details[f"rows_moved_{skew}"] = {r.strategy: r.n_rows for r in queries[f"cost_rows_moved_{skew}_sel50_n8"](spark, sf_dir).collect()}
        for method in ("shuffle", "split_ids"):
            details[f"scale_out_{method}"] = metrics.scale_out(spark, lambda n: workloads.scaled(method)(spark, sf_dir, n))  # noqa: B023
        by_workers = {n: fragments.pin(workloads.zipf_pair(spark, sf_dir, "zipf11", 50)[1].repartition(n), n) for n in (4, 8, 16, 32)}
        r = workloads.zipf_pair(spark, sf_dir, "zipf11", 50)[0]
        details["scale_out_rr_pinned"] = metrics.scale_out(spark, lambda n: request_reply(r, spark.table(by_workers[n]), workloads.PAIR, None, n))
    print(json.dumps({"metric": "total seconds of the joins", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": Path(sf_dir).name.removeprefix("sf"), "cpus": cpus, "repeats": repeats, "details": details}))
    spark.stop()


if __name__ == "__main__":
    main()
