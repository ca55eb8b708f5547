"""What a job really did: time, shuffled bytes and records, and how evenly tasks were loaded."""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def noop_sink(df: DataFrame) -> None:
    """All rows with all columns are made and thrown away."""
    df.write.format("noop").mode("overwrite").save()


def count_sink(df: DataFrame) -> int:
    """Counts rows after making all their columns; a bare count would let Catalyst leave the payload out."""
    return df.agg(F.count(F.xxhash64(*df.columns)).alias("n")).first().n


def timed(make: Callable[[], DataFrame], repeats: int = 5, sink: Callable[[DataFrame], object] = noop_sink) -> tuple[float, list[float]]:
    """Mean and all times of running what ``make`` returns; planning counts."""
    every = []
    for _ in range(repeats):
        began = time.perf_counter()
        sink(make())
        every.append(time.perf_counter() - began)
    return sum(every) / len(every), every


def _stages(spark: SparkSession, run: Callable[[], object]) -> list:
    sc = spark.sparkContext
    group = f"measured-{uuid.uuid4().hex}"
    sc.setJobGroup(group, "measured")
    try:
        run()
    finally:
        sc.setLocalProperty("spark.jobGroup.id", None)
    sc._jsc.sc().listenerBus().waitUntilEmpty(30_000)
    store = sc._jsc.sc().statusStore()
    ids = {i for job in sc.statusTracker().getJobIdsForGroup(group) for i in sc.statusTracker().getJobInfo(job).stageIds}
    out = []
    for i in sorted(ids):
        try:
            out.append(store.lastStageAttempt(i))
        except Exception:  # noqa: BLE001  a skipped stage has no attempt
            continue
    return out


def shuffle_read(df: DataFrame) -> dict[str, int]:
    """Bytes and records read from shuffles while ``df`` runs; on one machine none of them is remote."""
    stages = _stages(df.sparkSession, lambda: noop_sink(df))
    return {"bytes": sum(s.shuffleReadBytes() for s in stages), "records": sum(s.shuffleReadRecords() for s in stages), "remote_bytes": sum(s.shuffleRemoteBytesRead() for s in stages)}


def load_profile(df: DataFrame) -> dict[str, float]:
    """Shuffle records per task of the fullest stage: tasks, mean, largest, and their ratio; 1 is perfect balance."""
    spark = df.sparkSession
    stages = _stages(spark, lambda: noop_sink(df))
    best = {"tasks": 0, "mean": 0.0, "most": 0.0, "ratio": 1.0, "total": 0.0}
    store = spark.sparkContext._jsc.sc().statusStore()
    for s in stages:
        if not s.shuffleReadRecords():
            continue
        tasks = store.taskList(s.stageId(), s.attemptId(), 100_000)
        reads = []
        for k in range(tasks.size()):
            m = tasks.apply(k).taskMetrics()
            if m.isDefined():
                reads.append(m.get().shuffleReadMetrics().recordsRead())
        if reads and sum(reads) > best["total"]:
            mean = sum(reads) / len(reads)
            best = {"tasks": len(reads), "mean": mean, "most": max(reads), "ratio": max(reads) / mean if mean else 1.0, "total": float(sum(reads))}
    return best


def at_workers(spark: SparkSession, n: int, run: Callable[[], object]):
    """``run`` with as many shuffle partitions as workers, and no partitions put together, so that tasks are workers."""
    held = {k: spark.conf.get(k) for k in ("spark.sql.shuffle.partitions", "spark.sql.adaptive.coalescePartitions.enabled")}
    spark.conf.set("spark.sql.shuffle.partitions", n)
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    try:
        return run()
    finally:
        for k, v in held.items():
            spark.conf.set(k, v)


def scale_out(spark: SparkSession, make: Callable[[int], DataFrame], workers: tuple[int, ...] = (4, 8, 16, 32), repeats: int = 1) -> list[dict]:
    """Seconds, shuffled bytes and records, in all and per worker, and the speed-up over the fewest workers.

    ``make(n)`` gives the join over n fragments. On one machine the cores stay the same, so seconds tell of overhead and
    balance only; volumes are those of a cluster.
    """
    out: list[dict] = []
    for n in workers:
        seconds = at_workers(spark, n, lambda n=n: timed(lambda: make(n), repeats)[0])
        read = at_workers(spark, n, lambda n=n: shuffle_read(make(n)))
        out.append({"workers": n, "seconds": round(seconds, 3), "bytes": read["bytes"], "bytes_per_worker": read["bytes"] // n, "records": read["records"]})
    for row in out:
        row["speed_up"] = round(out[0]["seconds"] / row["seconds"], 2) if row["seconds"] else None
    return out


def explain_exchanges(df: DataFrame) -> list[str]:
    """The exchanges of a physical plan, as planned before adaptive execution."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return [line.strip(" :+-*|") for line in text.split("\n") if "Exchange" in line]


def has_exchange_above_scan(df: DataFrame, table: str) -> bool:
    """Whether rows of ``table`` are exchanged before the first join above a scan of it.

    Scans whose rows are aggregated first (the distinct keys of the request pass) do not count: what leaves them are
    requests, not rows.
    """
    lines = df._jdf.queryExecution().executedPlan().toString().split("\n")
    depth = lambda x: len(x) - len(x.lstrip(" :+-*|"))
    for i, line in enumerate(lines):
        if "FileScan" not in line or table not in line:
            continue
        d, moved = depth(line), False
        for above in reversed(lines[:i]):
            if depth(above) >= d:
                continue
            d = depth(above)
            if "Aggregate" in above:
                moved = False
                break
            moved |= "Exchange" in above
            if "Join" in above:
                break
        if moved:
            return True
    return False


def outer_eliminated(df: DataFrame) -> bool:
    """Whether the optimiser has turned every outer join of ``df`` into another kind."""
    text = df._jdf.queryExecution().optimizedPlan().toString()
    return "Join" in text and not any(k in text for k in ("LeftOuter", "RightOuter", "FullOuter"))
