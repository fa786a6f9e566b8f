"""Time, memory and balance."""

from __future__ import annotations

import math
import resource
import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.runner import RunResult


def time_steps(result: RunResult) -> float:
    """Seconds of supersteps alone: loading and preparing a graph isn't counted."""
    return sum(s.seconds for s in result.steps)


def _t_quantile(conf: float, df: int) -> float:
    """Two-sided quantile of Student's t, from the normal one by its expansion in 1/df."""
    z = statistics.NormalDist().inv_cdf(0.5 + conf / 2)
    return z + (z**3 + z) / (4 * df) + (5 * z**5 + 16 * z**3 + 3 * z) / (96 * df**2) + (3 * z**7 + 19 * z**5 + 17 * z**3 - 15 * z) / (384 * df**3)


def margin_of_error(values: list[float], conf: float = 0.99) -> float:
    return _t_quantile(conf, len(values) - 1) * statistics.stdev(values) / math.sqrt(len(values))


def repeat_until(measure: Callable[[], float], rel: float = 0.01, conf: float = 0.99, min_runs: int = 5, max_runs: int = 50) -> list[float]:
    """Repeats a measurement until its margin of error is under a share of the mean."""
    values: list[float] = []
    while len(values) < max_runs:
        values.append(measure())
        if len(values) >= max(2, min_runs) and margin_of_error(values, conf) < rel * statistics.mean(values):
            break
    return values


def timed(action: Callable[[], object]) -> float:
    began = time.perf_counter()
    action()
    return time.perf_counter() - began


def peak_rss(spark: SparkSession | None = None) -> dict[str, int]:
    """Bytes: the most this process has held, the JVM's heap in use, and what Spark's storage holds."""
    out = {"python": resource.getrusage(resource.RUSAGE_SELF).ru_maxrss * 1024}
    if spark is not None:
        runtime = spark._jvm.java.lang.Runtime.getRuntime()
        out["jvm_used"] = runtime.totalMemory() - runtime.freeMemory()
        out["storage"] = sum(x.memSize() for x in spark._jsc.sc().getRDDStorageInfo())
    return out


def balance(worklist: DataFrame) -> float:
    """Rows of the fullest partition over the mean of all."""
    n = worklist.rdd.getNumPartitions()
    row = worklist.groupBy(F.spark_partition_id().alias("p")).count().agg(F.max("count"), F.sum("count")).first()
    return row[0] * n / row[1] if row[1] else 1.0


def speedup(base: float, other: float) -> float:
    return base / other


def median_speedup(pairs: list[tuple[float, float]]) -> float:
    return statistics.median(speedup(*p) for p in pairs)


def active_ratio(result: RunResult) -> list[float]:
    return [s.ran / max(1, result.graph.meta.n) for s in result.steps]


def unfruitful_checks(result: RunResult) -> int:
    return sum(s.tested - s.ran for s in result.steps)
