"""Spark plans against the kernel and against each other."""

import numpy as np

import __spark_entry__
from factor_engine.graph.generate import skeleton_balanced
from factor_engine.graph.structure import is_acyclic, validate
from factor_engine.infer.baselines import bp_node_parallel
from factor_engine.infer.evidence import absorb_evidence, attach_likelihood
from factor_engine.infer.grouped import bp_grouped
from factor_engine.infer.hybrid import bp_hybrid
from factor_engine.infer.loopy import bp_loopy
from factor_engine.infer.marginals import log_partition, variable_marginals
from factor_engine.infer.wavefront import bp_delta, bp_wavefront
from factor_engine.model.graph import build_graph
from factor_engine.plans.rewrites import split_by_component, sum_out_leaves
from factor_engine.sql import register
from factor_engine.workloads.skeletons import small_graph
from factor_engine.workloads.toy import toy_graph

SF = "/root/testdata/sf0.001"


def as_dict(df, *keys):
    return {tuple(r[k] for k in keys): r["p"] for r in df.collect()}


def close(a, b):
    return a.keys() == b.keys() and all(np.isclose(a[k], b[k], atol=1e-9) for k in a)


def test_entry(spark):
    df = __spark_entry__.entry(spark)
    assert df.columns == ["c_custkey", "state", "p"] and df.count() > 0


def test_every_query_has_a_name_and_most_an_oracle():
    queries, oracles = __spark_entry__.queries(), __spark_entry__.oracle_sql()
    assert set(oracles) <= set(queries) and len(oracles) >= 60


def test_wavefront_hybrid_and_grouped_agree(spark):
    g = small_graph(spark, skeleton_balanced(spark, 11, 2), 4, 2)
    assert is_acyclic(g) and validate(g).isEmpty()
    messages, roots = bp_wavefront(g)
    waves = as_dict(variable_marginals(g, messages), "var_id", "state")
    whole = bp_grouped(g)
    assert close(waves, as_dict(whole.where("kind = 'V'"), "id", "state"))
    assert close(waves, as_dict(variable_marginals(g, bp_hybrid(g, 8)[0]), "var_id", "state"))
    assert np.isclose(log_partition(g, messages, roots).first()["logz"], whole.where("kind = 'Z'").first()["p"])


def test_baseline_and_soft_evidence(spark):
    g = toy_graph(spark)
    soft = attach_likelihood(g, spark.createDataFrame([(0, 3, 0, 2.0), (0, 3, 1, 5.0)], "graph_id long, var_id long, state int, value double"), 100)
    want = as_dict(bp_grouped(soft).where("kind = 'V'"), "id", "state")
    assert close(want, as_dict(variable_marginals(soft, bp_node_parallel(soft)[0]), "var_id", "state"))


def test_delta_sends_again_only_what_changed(spark):
    g = toy_graph(spark)
    messages, roots = bp_wavefront(g)
    changed = spark.createDataFrame([(0, 1)], "graph_id long, var_id long")
    other = g.with_cells(g.cells.where("factor_id != 1").unionByName(spark.createDataFrame([(0, 1, 0, 5.0), (0, 1, 1, 2.0)], "graph_id long, factor_id long, cell long, value double")))
    want = as_dict(variable_marginals(other, bp_wavefront(other)[0]), "var_id", "state")
    # the unary table sits below variable 1; its own message changes with it
    edge = spark.createDataFrame([(0, 1, 1, "FV", 0, 5 / 7, 0.0), (0, 1, 1, "FV", 1, 2 / 7, 0.0)], "graph_id long, factor_id long, var_id long, dir string, state long, p double, logz double")
    held = messages.where("not (factor_id = 1 and dir = 'FV')").unionByName(edge)
    assert close(want, as_dict(variable_marginals(other, bp_delta(other, held, changed, spark.createDataFrame([(0, "F", 3)], "graph_id long, kind string, id long"))), "var_id", "state"))


def test_slice_equals_indicator(spark):
    g, seen = toy_graph(spark), spark.createDataFrame([(0, 3, 1)], "graph_id long, var_id long, state int")
    a = as_dict(bp_grouped(absorb_evidence(g, seen)).where("kind = 'V' and id < 3"), "id", "state")
    b = as_dict(bp_grouped(absorb_evidence(g, seen, "slice")).where("kind = 'V'"), "id", "state")
    assert close(a, b)


def test_loop(spark):
    variables = spark.createDataFrame([(0, v, 2) for v in range(4)], "graph_id long, var_id long, card int")
    scopes = spark.createDataFrame([(0, k, [k % 4, (k + 1) % 4]) for k in range(4)], "graph_id long, factor_id long, scope array<bigint>")
    cells = spark.createDataFrame([(0, k, c, float(x)) for k in range(4) for c, x in enumerate((3, 1, 1, 2))], "graph_id long, factor_id long, cell long, value double")
    g = build_graph(variables, scopes, cells)
    assert not is_acyclic(g)
    out = bp_loopy(g, tol=1e-6, max_iter=4)
    assert len(out.trace) == 4 and out.trace[-1][1] < out.trace[0][1]


def test_sql_surface(spark):
    register(spark)
    assert spark.sql("SELECT count(*) FROM skeleton('balanced', 2000, 4) WHERE kind = 'F'").first()[0] == 908
    assert spark.sql("SELECT count(*) FROM skeleton('slim', 2047, 128) WHERE kind = 'F'").first()[0] == 981


def test_rewrites_keep_marginals(spark):
    g = small_graph(spark, skeleton_balanced(spark, 11, 2), 4, 2)
    keep = g.variables.where("var_id < 1048576").select("graph_id", "var_id")
    small = sum_out_leaves(g, keep)
    want = as_dict(bp_grouped(g).where("kind = 'V' and id < 1048576"), "id", "state")
    assert close(want, as_dict(bp_grouped(small).where("kind = 'V'"), "id", "state"))
    observed = spark.createDataFrame([(0, 1, 1)], "graph_id long, var_id long, state int")
    parts = split_by_component(absorb_evidence(toy_graph(spark), observed, "slice"))
    a = as_dict(bp_grouped(parts).where("kind = 'V'"), "id", "state")
    b = as_dict(bp_grouped(absorb_evidence(toy_graph(spark), observed)).where("kind = 'V' and id > 1"), "id", "state")
    assert close(a, b)
