"""Measures: time, utilisation, visited counts, skew, and projections to other sizes."""

from __future__ import annotations

import json
import math
import time
from collections.abc import Callable
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def timed_run(fn: Callable[[], object]) -> tuple[object, float]:
    began = time.time()
    return fn(), time.time() - began


def utilisation(event_log: str | Path, cores: int) -> dict[str, float]:
    """Shares of the cores between first and last task, with shuffle and spill bytes, from an event log.

    utilisation is by CPU time, busy by the time that tasks hold a core.
    """
    cpu = run = first = last = shuffled = spilled = 0
    for line in Path(event_log).open():
        e = json.loads(line)
        if e["Event"] != "SparkListenerTaskEnd" or not e.get("Task Metrics"):
            continue
        m, t = e["Task Metrics"], e["Task Info"]
        cpu += m["Executor CPU Time"] / 1e6
        run += m["Executor Run Time"]
        first = min(first or t["Launch Time"], t["Launch Time"])
        last = max(last, t["Finish Time"])
        shuffled += m["Shuffle Write Metrics"]["Shuffle Bytes Written"]
        spilled += m["Disk Bytes Spilled"]
    wall = max(last - first, 1)
    return {"utilisation": cpu / (cores * wall), "busy": run / (cores * wall), "seconds": wall / 1000, "shuffle_bytes": shuffled, "spill_bytes": spilled}


def speed_ratio(seconds: dict[str, float], base: str) -> dict[str, float]:
    return {k: seconds[base] / v for k, v in seconds.items()}


def predict_visited(n: int, degree: float) -> float:
    """Vertices that a two-ended search of a uniform random graph visits.

    Whole levels: as many as the path has arcs, shared between the sides, of degree ** level vertices.
    """
    levels = math.ceil(math.log(n) / math.log(degree) - 1e-9)
    return degree ** (levels // 2) + degree ** (levels - levels // 2)


def partition_skew(df: DataFrame, *keys: str) -> DataFrame:
    """rows, keys, largest: the share of the heaviest key against all rows."""
    counts = df.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"))
    return counts.agg(F.sum("n").alias("total"), F.count(F.lit(1)).alias("keys"), F.max("n").alias("largest")).withColumn("share", F.col("largest") / F.col("total"))


def round_log(spark: SparkSession, log: list[dict]) -> DataFrame:
    names = sorted({k for row in log for k in row})
    return spark.createDataFrame([tuple(row.get(k) for k in names) for row in log] or [], ", ".join(f"{k} long" for k in names) or "round long")


def project_cost(seconds: float, rounds: int, data_bytes: float, target_bytes: float, cores: int, target_cores: int, round_latency: float = 1.0) -> float:
    """Seconds at another size: work scales with bytes over cores, each round pays its latency."""
    work = max(seconds - rounds * round_latency, 0)
    return rounds * round_latency + work * (target_bytes / data_bytes) * (cores / target_cores)
