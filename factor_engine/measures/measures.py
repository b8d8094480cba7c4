"""Times, speedups, accuracy and stage figures."""

from __future__ import annotations

import time
from collections.abc import Callable
from statistics import median

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def timed(make: Callable[[], DataFrame], repeats: int = 3) -> float:
    """Median seconds of running a DataFrame to a sink that drops its rows."""
    out = []
    for _ in range(repeats):
        began = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        out.append(time.perf_counter() - began)
    return median(out)


def max_abs_diff(a: DataFrame, b: DataFrame, keys: list[str], value: str = "p") -> DataFrame:
    """Largest absolute difference over all keys of either side, and total variation; missing rows count as 0."""
    both = a.select(*keys, F.col(value).alias("x")).join(b.select(*keys, F.col(value).alias("y")), keys, "full")
    gap = F.abs(F.coalesce("x", F.lit(0.0)) - F.coalesce("y", F.lit(0.0)))
    return both.agg(F.max(gap).alias("max_abs_diff"), (F.sum(gap) / 2).alias("total_variation"))


def sensitivity(results: DataFrame, row: str, column: str, values: list, value: str = "speedup") -> DataFrame:
    """Mean of a measure, one row per `row`, one column per value of `column`."""
    return results.groupBy(row).pivot(column, values).agg(F.avg(value))


FIGURES = {
    "tasks": "numCompleteTasks", "failed": "numFailedTasks", "run_ms": "executorRunTime", "cpu_ns": "executorCpuTime", "rows_read": "inputRecords", "rows_written": "outputRecords",
    "shuffle_rows": "shuffleWriteRecords", "shuffle_bytes": "shuffleWriteBytes", "spilled_bytes": "diskBytesSpilled",
}


def stage_metrics(spark: SparkSession, after: int = -1) -> list[dict]:
    """Completed stages with a number above `after`, from the session's own status store: tasks, times, rows, bytes."""
    sc = spark.sparkContext
    quantiles = sc._gateway.new_array(sc._jvm.double, 0)
    found = sc._jsc.sc().statusStore().stageList(None, False, False, quantiles, sc._jvm.java.util.ArrayList())
    out = []
    for i in range(found.size()):
        stage = found.apply(i)
        if stage.stageId() > after and stage.status().toString() == "COMPLETE":
            out.append({"stage": stage.stageId(), "name": stage.name()} | {k: int(getattr(stage, v)()) for k, v in FIGURES.items()})
    return sorted(out, key=lambda r: r["stage"])


def totals(stages: list[dict]) -> dict:
    """Sums of the stages' figures."""
    return {k: sum(s[k] for s in stages) for k in FIGURES}
