"""Event simulation of dynamic task schedulers, one group per experiment; results are model times, never measured ones."""

from __future__ import annotations

import heapq
import random
from collections import deque

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

POLICIES = ("least_loaded", "round_robin", "hash", "random", "steal", "lpt_static")
OUT = "task_id long, worker int, ready_t double, start_t double, finish_t double"


def simulate(ids: list[int], weight: list[float], degree: list[int], successors: list[list[int]], workers: int, policy: str = "least_loaded", overhead: float = 0.0) -> list[tuple]:
    """Rows task_id, worker, ready, start, finish.

    A task is allocated when its last predecessor completes, into a worker's own first-in-first-out queue, and stays
    there. least_loaded: to the worker whose queued and running weight is smallest (lowest number on ties); weights are
    counted from allocation to completion. Tasks freed together go by ascending id, completions by (time, worker).
    steal: one shared queue that idle workers draw from. lpt_static: workers fixed beforehand, heaviest tasks first."""
    place = {t: k for k, t in enumerate(ids)}
    left = list(degree)
    load, free = [0.0] * workers, [0.0] * workers
    events: list[tuple[float, int, int]] = []
    out: dict[int, tuple] = {}
    rng, turn = random.Random(7), 0
    fixed: dict[int, int] = {}
    if policy == "lpt_static":
        totals = [(0.0, w) for w in range(workers)]
        for k in sorted(range(len(ids)), key=lambda k: (-weight[k], ids[k])):
            total, w = heapq.heappop(totals)
            fixed[k] = w
            heapq.heappush(totals, (total + weight[k], w))
    queue: deque[tuple[int, float]] = deque()
    idle = list(range(workers))
    heapq.heapify(idle)

    def begin(k: int, w: int, ready: float, now: float) -> None:
        start = max(now, free[w])
        free[w] = start + weight[k] + overhead
        out[k] = (ids[k], w, ready, start, free[w])
        heapq.heappush(events, (free[w], w, k))

    def allocate(k: int, now: float) -> None:
        nonlocal turn
        if policy == "steal":
            if idle:
                begin(k, heapq.heappop(idle), now, now)
            else:
                queue.append((k, now))
            return
        if policy == "least_loaded":
            w = min(range(workers), key=load.__getitem__)
        elif policy == "round_robin":
            w, turn = turn % workers, turn + 1
        elif policy == "hash":
            w = (ids[k] * 2654435761 % 2**32) % workers
        elif policy == "random":
            w = rng.randrange(workers)
        else:
            w = fixed[k]
        load[w] += weight[k]
        begin(k, w, now, now)

    for k in sorted((k for k in range(len(ids)) if left[k] == 0), key=ids.__getitem__):
        allocate(k, 0.0)
    while events:
        now, w, k = heapq.heappop(events)
        load[w] -= weight[k]
        freed = []
        for s in successors[k]:
            left[place[s]] -= 1
            if left[place[s]] == 0:
                freed.append(s)
        if policy == "steal":
            if queue:
                n, ready = queue.popleft()
                begin(n, w, ready, now)
            else:
                heapq.heappush(idle, w)
        for s in sorted(freed):
            allocate(place[s], now)
    if len(out) < len(ids):
        raise ValueError("the task graph has a cycle")
    return list(out.values())


def schedules(table: DataFrame, grid: DataFrame, *keys: str) -> DataFrame:
    """table (keys, task_id, weight, dep_degree, successors) x grid (workers, policy, overhead) -> simulated schedules.

    The grid is a few rows; each (keys, workers, policy) is one group of one task graph."""
    slim = table.select(*keys, "task_id", F.col("weight").cast("double").alias("weight"), "dep_degree", "successors").crossJoin(F.broadcast(grid))
    by = [*keys, "workers", "policy"]
    types = dict(slim.dtypes)

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        head = pdf.iloc[0]
        rows = simulate(pdf["task_id"].tolist(), pdf["weight"].tolist(), pdf["dep_degree"].tolist(), [list(x) for x in pdf["successors"]], int(head["workers"]), head["policy"], float(head["overhead"]))
        out = pd.DataFrame(rows, columns=["task_id", "worker", "ready_t", "start_t", "finish_t"])
        for c in reversed(by):
            out.insert(0, c, head[c])
        return out

    return slim.groupBy(*by).applyInPandas(run, ", ".join(f"{c} {types[c]}" for c in by) + ", " + OUT)


def span(ids: list[int], weight: list[float], degree: list[int], successors: list[list[int]]) -> tuple[float, float, int]:
    """Work, longest path by weight, and number of levels."""
    place = {t: k for k, t in enumerate(ids)}
    left, finish, level = list(degree), [0.0] * len(ids), [1] * len(ids)
    ready = deque(k for k in range(len(ids)) if left[k] == 0)
    while ready:
        k = ready.popleft()
        finish[k] += weight[k]
        for s in successors[k]:
            j = place[s]
            finish[j] = max(finish[j], finish[k])
            level[j] = max(level[j], level[k] + 1)
            left[j] -= 1
            if left[j] == 0:
                ready.append(j)
    return float(np.sum(weight)), max(finish, default=0.0), max(level, default=0)


def dag_profile(table: DataFrame, *keys: str) -> DataFrame:
    """keys, work, span, parallelism (their ratio), levels per task graph."""
    types = dict(table.dtypes)
    by = list(keys) or ["_one"]
    slim = table.select(*keys, "task_id", F.col("weight").cast("double").alias("weight"), "dep_degree", "successors")
    if not keys:
        slim = slim.withColumn("_one", F.lit(0))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        work, longest, levels = span(pdf["task_id"].tolist(), pdf["weight"].tolist(), pdf["dep_degree"].tolist(), [list(x) for x in pdf["successors"]])
        return pd.DataFrame([[*(pdf.iloc[0][c] for c in by), work, longest, work / longest, levels]], columns=[*by, "work", "span", "parallelism", "levels"])

    out = slim.groupBy(*by).applyInPandas(run, ", ".join(f"{c} {types.get(c, 'int')}" for c in by) + ", work double, span double, parallelism double, levels int")
    return out if keys else out.drop("_one")


def makespans(schedule: DataFrame, *keys: str) -> DataFrame:
    """keys, workers, policy, makespan, busy (sum of run times), idle share, balance (largest by mean worker time), speedup
    against one worker, overhead (worker time beyond one worker's, by that)."""
    by = [*keys, "workers", "policy"]
    per_worker = schedule.groupBy(*by, "worker").agg(F.sum(F.col("finish_t") - F.col("start_t")).alias("busy"), F.max("finish_t").alias("end"))
    out = per_worker.groupBy(*by).agg(F.max("end").alias("makespan"), F.sum("busy").alias("busy"), (F.max("busy") * F.col("workers") / F.sum("busy")).alias("balance"))
    out = out.withColumn("idle", 1 - F.col("busy") / (F.col("makespan") * F.col("workers")))
    one = F.max(F.when(F.col("workers") == 1, F.col("makespan"))).over(Window.partitionBy(*keys, "policy"))
    return out.withColumn("speedup", one / F.col("makespan")).withColumn("overhead", F.col("makespan") * F.col("workers") / one - 1)


def wave_makespans(packed: DataFrame, barrier: float, *keys: str) -> DataFrame:
    """keys, makespan of running packed waves (pack_wave) one after another: the heaviest worker of each, and a barrier after it."""
    heaviest = packed.groupBy(*keys, "wave", "worker").agg(F.sum("weight").alias("load")).groupBy(*keys, "wave").agg(F.max("load").alias("load"))
    return heaviest.groupBy(*keys).agg((F.sum("load") + F.count("*") * F.lit(barrier)).alias("makespan"), F.count("*").alias("waves"))


def pack_wave(tasks: DataFrame, workers: int, exact_rows: int = 1_000_000) -> DataFrame:
    """tasks (wave, task_id, weight) with worker: longest first to the least loaded worker within a wave.

    Waves of more than exact_rows tasks are dealt in snake order of falling weight, which needs no sequential pass; the
    order within such a wave comes from ranges of the weight."""
    sized = tasks.groupBy("wave").agg(F.count("*").alias("n_tasks"))
    joined = tasks.join(sized, "wave")

    def greedy(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["weight", "task_id"], ascending=[False, True])
        heap = [(0.0, w) for w in range(workers)]
        pick = []
        for x in pdf["weight"]:
            total, w = heapq.heappop(heap)
            pick.append(w)
            heapq.heappush(heap, (total + float(x), w))
        return pd.DataFrame({"wave": pdf["wave"], "task_id": pdf["task_id"], "weight": pdf["weight"], "worker": pick})

    types = dict(tasks.dtypes)
    small = joined.where(F.col("n_tasks") <= exact_rows).select("wave", "task_id", F.col("weight").cast("double").alias("weight"))
    out = small.groupBy("wave").applyInPandas(greedy, f"wave {types['wave']}, task_id {types['task_id']}, weight double, worker int")
    big = joined.where(F.col("n_tasks") > exact_rows)
    part = F.floor(F.log2(F.col("weight").cast("double") + 1)).cast("int")
    rank = F.row_number().over(Window.partitionBy("wave", part, F.pmod(F.hash("task_id"), F.lit(256))).orderBy(F.col("weight").desc(), "task_id")) - 1
    turn = (rank + F.pmod(F.hash("task_id"), F.lit(256))) % (2 * workers)
    snake = F.when(turn < workers, turn).otherwise(2 * workers - 1 - turn).cast("int")
    return out.unionByName(big.select("wave", "task_id", F.col("weight").cast("double").alias("weight"), snake.alias("worker")))
