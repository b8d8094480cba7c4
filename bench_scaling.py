"""Measured times on local[1], [2], [4], [8]: the paper's executable sets by each method. Prints one JSON line per run.

python bench_scaling.py [set ...]: sets are grouped, balanced-d10, balanced-r4, slim, baselines; all by default."""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time
from statistics import median

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

CORES = [int(c) for c in os.environ.get("SCALING_CPUS", "1,2,4,8").split(",")]
REPEATS = int(os.environ.get("SCALING_REPEATS", "3"))


def session(cores: int) -> SparkSession:
    spark = (
        SparkSession.builder.master(f"local[{cores}]").appName("scaling").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.checkpoint.dir", tempfile.mkdtemp(prefix="scaling-")).getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def settled(spark: SparkSession, skeleton, d: int, r: int):
    """The graph of a skeleton, written beforehand: times are of inference alone."""
    from factor_engine.model.graph import FactorGraph
    from factor_engine.sources.io import cut
    from factor_engine.workloads.skeletons import small_graph

    g = small_graph(spark, skeleton, d, r)
    return FactorGraph(*(cut(t, "bench-graph") for t in (g.variables, g.factors, g.edges, g.cells)))


def many(g, copies: int):
    """The same tree under many graph numbers."""
    from factor_engine.model.graph import FactorGraph
    from factor_engine.sources.io import cut

    spread = lambda df: cut(df.drop("graph_id").crossJoin(F.broadcast(df.sparkSession.range(copies).withColumnRenamed("id", "graph_id"))), "bench-graphs")
    return FactorGraph(*(spread(t) for t in (g.variables, g.factors, g.edges, g.cells)))


def sets(spark: SparkSession) -> dict:
    """name -> (graph maker, methods by name)."""
    from factor_engine.graph.generate import skeleton_balanced, skeleton_slim
    from factor_engine.infer.baselines import bp_cell_parallel, bp_node_parallel
    from factor_engine.infer.grouped import bp_grouped
    from factor_engine.infer.hybrid import bp_hybrid
    from factor_engine.infer.marginals import variable_marginals
    from factor_engine.infer.wavefront import bp_wavefront

    waves = lambda g: variable_marginals(g, bp_wavefront(g)[0])
    hybrid = lambda g: variable_marginals(g, bp_hybrid(g)[0])
    grouped = lambda g: bp_grouped(g).where("kind = 'V'")
    node = lambda g: variable_marginals(g, bp_node_parallel(g)[0])
    cell = lambda g: variable_marginals(g, bp_cell_parallel(g)[0])
    return {
        "grouped": (lambda: many(settled(spark, skeleton_balanced(spark, 85, 4), 8, 2), 400), {"grouped": grouped}),
        "balanced-d10": (lambda: settled(spark, skeleton_balanced(spark, 2000, 4), 10, 2), {"waves": waves, "hybrid": hybrid, "one worker": grouped}),
        "balanced-r4": (lambda: settled(spark, skeleton_balanced(spark, 2000, 4), 5, 4), {"waves": waves, "hybrid": hybrid, "one worker": grouped}),
        "slim": (lambda: settled(spark, skeleton_slim(spark, 2047, 128), 10, 2), {"hybrid": hybrid, "one worker": grouped}),
        "baselines": (lambda: settled(spark, skeleton_balanced(spark, 21, 4), 5, 2), {"waves": waves, "node-parallel": node, "cell-parallel": cell}),
    }


def main() -> None:
    from factor_engine.measures.measures import stage_metrics, totals

    wanted = sys.argv[1:] or ["grouped", "baselines", "balanced-r4", "balanced-d10", "slim"]
    for cores in CORES:
        spark = session(cores)
        for name in wanted:
            make, methods = sets(spark)[name]
            g = make()
            messages = 2 * g.edges.count()
            for method, run in methods.items():
                run(g).write.format("noop").mode("overwrite").save()  # warm-up
                seconds, shuffled = [], 0
                for _ in range(REPEATS):
                    last = max((s["stage"] for s in stage_metrics(spark)), default=-1)
                    began = time.perf_counter()
                    run(g).write.format("noop").mode("overwrite").save()
                    seconds.append(time.perf_counter() - began)
                    shuffled = totals(stage_metrics(spark, last))["shuffle_bytes"]
                t = median(seconds)
                print(json.dumps({"set": name, "method": method, "cores": cores, "sec": round(t, 2), "messages": messages, "messages_per_sec": round(messages / t), "shuffle_bytes": shuffled}), flush=True)
        spark.stop()


if __name__ == "__main__":
    main()
