"""Waves by level, sources and sinks, streams and measures."""

import json

import numpy as np
import pytest
from pyspark.sql import functions as F

from factor_engine.graph.generate import skeleton_balanced, skeleton_slim
from factor_engine.graph.structure import choose_root, orient
from factor_engine.infer.chain import bp_chain, bp_contract
from factor_engine.infer.grouped import bp_grouped, bp_serial
from factor_engine.infer.kernels import kernel_messages, stacked_messages
from factor_engine.infer.loopy import bp_loopy
from factor_engine.infer.marginals import variable_marginals
from factor_engine.infer.wavefront import Waves, bp_wavefront, posterior
from factor_engine.measures.measures import stage_metrics, timed, totals
from factor_engine.model.graph import build_graph
from factor_engine.schedule.simulate import pack_wave
from factor_engine.sources.io import clustered, cut, read_edge_list, read_graph, read_recipes, write_graph
from factor_engine.streaming.filter import evidence_sessions, filter_stream, run_available
from factor_engine.workloads.skeletons import small_graph
from factor_engine.workloads.toy import toy_graph


def as_dict(df, *keys):
    return {tuple(r[k] for k in keys): r["p"] for r in df.collect()}


def test_a_wave_reads_its_level_only(spark):
    """A slim tree: the plan of a wave has one size at any height, and touches one folder of tables and its neighbours' messages."""
    g = small_graph(spark, skeleton_slim(spark, 19, 2), 3, 2)
    waves = Waves(g, cut(orient(g, cut(choose_root(g), "roots")), "rooted"), "node")
    sizes = {}
    for depth in range(waves.height, 0, -1):
        if (depth, "F") in waves.levels.kinds:
            sent = waves.wave(depth, True, "F")
            folders = {part for f in sent.inputFiles() for part in f.split("/") if part.startswith(("band=", "depth=", "sweep="))}
            assert folders <= {f"band={depth}", "sweep=up", f"depth={depth + 1}"}
            plan = sent._jdf.queryExecution().executedPlan().toString()
            assert "Bucketed: true" in plan
            sizes[depth] = plan.count("\n")
        waves.step(depth, True)
    inner = [n for depth, n in sizes.items() if depth < waves.height - 1]
    assert len(inner) > 2 and max(inner) <= min(inner) + 5
    waves.downward()
    got = as_dict(variable_marginals(g, waves.messages.all()), "var_id", "state")
    want = as_dict(bp_grouped(g).where("kind = 'V'"), "id", "state")
    assert got.keys() == want.keys() and all(np.isclose(got[k], want[k]) for k in want)


def test_serial_equals_grouped(spark):
    g = toy_graph(spark)
    assert as_dict(bp_serial(g), "kind", "id", "state") == as_dict(bp_grouped(g), "kind", "id", "state")


def test_waves_over_a_single_node(spark):
    g = toy_graph(spark)
    lone = type(g)(g.variables.limit(0), g.factors.limit(0), g.edges.limit(0), g.cells.limit(0))
    assert bp_wavefront(lone)[0].count() == 0


def test_stacked_kernel():
    rng = np.random.default_rng(0)
    tables = rng.random((5, 2, 3, 4))
    inbox = {0: rng.random((5, 2)), 2: rng.random((5, 4))}
    got = stacked_messages(tables, inbox, [0, 1])
    for i in range(5):
        one = kernel_messages(tables[i], [inbox[0][i], np.ones(3), inbox[2][i]], [0, 1])
        assert all(np.allclose(got[t][i], one[t]) for t in one)


def test_graph_files(spark, tmp_path):
    g = toy_graph(spark)
    level = spark.createDataFrame([(0, 1, 2), (0, 2, 2), (0, 3, 0)], "graph_id long, factor_id long, level int")
    for how, by in (("plain", None), ("levels", level)):
        write_graph(g, str(tmp_path / how), by)
        back = read_graph(spark, str(tmp_path / how))
        for a, b in ((g.variables, back.variables), (g.edges, back.edges), (g.cells, back.cells)):
            assert sorted(map(tuple, a.collect())) == sorted(map(tuple, b.select(*a.columns).collect()))
    assert (tmp_path / "levels" / "cells" / "level=0").is_dir()


def test_readers_of_trees_and_recipes(spark, tmp_path):
    (tmp_path / "edges.txt").write_text("1 0\n2 0\n\n  3   1\n0\n")
    assert sorted(read_edge_list(spark, str(tmp_path / "edges.txt")).collect(), key=lambda r: r[0]) == [(0, None), (1, 0), (2, 0), (3, 1)]
    (tmp_path / "r.csv").write_text("recipe_id,family,n,c,b,h,c_max,seed,r,d\nx,balanced,10,2,,,,1,2,3\n")
    (tmp_path / "r.json").write_text(json.dumps({"recipe_id": "x", "family": "balanced", "n": 10, "c": 2, "seed": 1, "r": 2, "d": 3}))
    assert read_recipes(spark, str(tmp_path / "r.csv")).collect() == read_recipes(spark, str(tmp_path / "r.json")).collect()


def test_clustered_tables_do_not_move(spark):
    df = clustered(spark.range(100).selectExpr("id as k", "id % 3 as level"), ["k"], "probe", "level")
    plan = df.where("level = 1").groupBy("k").count()._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and df.where("level = 1").count() == 33


def events(spark, rows):
    return spark.createDataFrame(rows, "user_id long, ts string, event_id long, emission array<double>").withColumn("ts", F.to_timestamp("ts"))


def test_late_rows_and_forgotten_keys(spark, tmp_path):
    trans, e = [[0.9, 0.1], [0.2, 0.8]], [0.3, 0.7]
    folder = tmp_path / "events"
    batches = [
        [(1, "2024-01-01 10:00:00", 1, e), (1, "2024-01-01 11:00:00", 2, e)],
        [(1, "2024-01-01 10:30:00", 3, e), (1, "2024-01-01 12:00:00", 4, e), (2, "2024-03-01 00:00:00", 5, e)],
        [(2, "2024-03-01 01:00:00", 6, e)],
        [(1, "2024-03-02 00:00:00", 7, e), (1, "2024-01-05 00:00:00", 8, e)],
    ]
    for rows in batches:
        events(spark, rows).coalesce(1).write.mode("append").parquet(str(folder))
    stream = spark.readStream.schema("user_id long, ts timestamp, event_id long, emission array<double>").option("maxFilesPerTrigger", 1).option("latestFirst", "false").parquet(str(folder))
    got = {r["event_id"]: r["p1"] for r in run_available(filter_stream(stream, trans, late="2 hours", keep="20 days")).collect()}

    def forward(n):
        now = np.ones(2) * e
        for _ in range(n - 1):
            now = (now / now.sum()) @ trans * e
        return (now / now.sum())[1]

    assert got[1] == pytest.approx(forward(1)) and got[2] == pytest.approx(forward(2)) and got[4] == pytest.approx(forward(3))
    assert got[3] is None or np.isnan(got[3])
    assert got[6] == pytest.approx(forward(2)) and got[7] == pytest.approx(forward(1))
    assert 8 not in got


def test_sessions_of_evidence(spark, tmp_path):
    rows = [(1, "2024-01-01 10:00:00", 1, [1.0]), (1, "2024-01-01 10:10:00", 2, [1.0]), (1, "2024-01-01 12:00:00", 3, [1.0]), (2, "2024-01-03 00:00:00", 4, [1.0])]
    events(spark, rows).write.parquet(str(tmp_path / "e"))
    stream = spark.readStream.schema("user_id long, ts timestamp, event_id long, emission array<double>").parquet(str(tmp_path / "e"))
    got = run_available(evidence_sessions(stream)).collect()
    assert sorted((r["user_id"], r["n"]) for r in got) == [(1, 1), (1, 2)]


def test_measures(spark):
    before = max((s["stage"] for s in stage_metrics(spark)), default=-1)
    assert timed(lambda: spark.range(1000).selectExpr("id * 7 as k").groupBy("k").count(), 1) > 0
    done = stage_metrics(spark, before)
    assert done and totals(done)["shuffle_rows"] == 1000 and totals(done)["shuffle_bytes"] > 0


def test_large_waves_are_dealt_in_snake_order(spark):
    tasks = spark.range(4000).selectExpr("id % 2 as wave", "id as task_id", "1 + id % 97 as weight")
    greedy, snake = (pack_wave(tasks, 4, rows) for rows in (1_000_000, 10))
    for packed in (greedy, snake):
        loads = packed.groupBy("wave", "worker").sum("weight").collect()
        assert len(loads) == 8 and packed.count() == 4000
        assert max(r[2] for r in loads) <= 1.1 * sum(r[2] for r in loads) / 8


def test_balanced_tree_of_the_published_shape(spark):
    skel = skeleton_balanced(spark, 2000, 4)
    assert skel.where("kind = 'F'").count() == 908


def test_a_variable_of_many_factors_does_not_underflow(spark):
    """1500 pair factors at one variable: products of their messages lie far below the smallest double."""
    n = 1500
    variables = spark.range(n + 1).selectExpr("0L as graph_id", "id as var_id", "2 as card")
    scopes = spark.range(1, n + 1).selectExpr("0L as graph_id", "id as factor_id", "array(0L, id) as scope")
    cells = spark.range(1, n + 1).selectExpr("0L as graph_id", "id as factor_id", "posexplode(array(2D, 1D + id % 2, 1D, 3D)) as (cell, value)").selectExpr("graph_id", "factor_id", "cast(cell as bigint) as cell", "value")
    g = build_graph(variables, scopes, cells)
    ways = [np.log([2 + 1 + i % 2, 1 + 3]) for i in range(1, n + 1)]
    log = np.sum(ways, axis=0)
    logz = log.max() + np.log(np.exp(log - log.max()).sum())
    want = np.exp(log - logz)
    for rows in (bp_loopy(g, tol=0.0, max_iter=2).marginals, (both := posterior(g))[0], (whole := bp_grouped(g)).where("kind = 'V'").withColumnRenamed("id", "var_id")):
        got = {r["state"]: r["p"] for r in rows.where("var_id = 0").collect()}
        assert np.allclose([got[0], got[1]], want, atol=1e-9)
    assert both[1].first()["logz"] == pytest.approx(logz) and whole.where("kind = 'Z'").first()["p"] == pytest.approx(logz)


def test_contraction_broadcasts_nothing(spark):
    """Chains of lengths 1 to 9 against the pass along each; neither tables nor names are joined by a broadcast."""
    rows = spark.range(45).selectExpr("cast(floor((1 + sqrt(1 + 8 * id)) / 2) as bigint) as key", "id").selectExpr("key", "id - key * (key - 1) div 2 as pos", "id as event_id", "array(1D + id % 3, 2D + id % 5) as emission")
    prior, trans = [1.0, 1.0], [[8.0, 2.0], [3.0, 7.0]]
    step = lambda i: F.array(*[F.when(F.col("pos") == 0, 1.0).otherwise(trans[i][j]) * F.get("emission", F.lit(j)) for j in range(2)])
    out = bp_contract(rows.select("key", "pos", F.array(step(0), step(1)).alias("m"), "event_id"), 2, ("event_id",))
    assert "Join" not in out._jdf.queryExecution().executedPlan().toString()
    got = {r["event_id"]: r["p"] for r in out.collect()}
    want = {r["event_id"]: r["smoothed"] for r in bp_chain(rows, "key", "pos", "emission", prior, trans, "event_id").collect()}
    assert got.keys() == want.keys() and len(got) == 45 and all(np.allclose(got[k], want[k]) for k in want)


MOVED = "baseline_model_times dag_span dag_work edge_task_counts evidence_slice_counts layout_round_trip leaf_nodes level_widths message_costs packed_waves".split()


@pytest.mark.parametrize("name", MOVED)
def test_moved_queries_follow_a_given_table(spark, name):
    """The rows of sf0.001 by the query's SQL, and others on sf0.01; a query that makes its data up gives the same on both."""
    import duckdb

    import __spark_entry__

    query, sql, seen = __spark_entry__.queries()[name], __spark_entry__.oracle_sql()[name], []
    for sf in ("0.001", "0.01"):
        con = duckdb.connect()
        for table in ("customer", "lineitem", "nation", "orders", "supplier"):
            con.execute(f"CREATE VIEW {table} AS SELECT * FROM '/root/testdata/sf{sf}/{table}.parquet'")
        seen.append(sorted(con.execute(sql).fetchall()))
        columns = [d[0] for d in con.description]
    assert seen[0] != seen[1]
    assert sorted(map(tuple, query(spark, "/root/testdata/sf0.001").select(*columns).collect())) == seen[0]
