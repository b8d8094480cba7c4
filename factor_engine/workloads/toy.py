"""The three-variable toy graph with its worked numbers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..graph.structure import acyclicity, choose_root, components, orient, skeleton, validate
from ..infer.baselines import bp_cell_parallel, bp_node_parallel
from ..infer.bruteforce import brute_force, joint, naive_join
from ..infer.evidence import absorb_evidence
from ..infer.grouped import bp_grouped, bp_serial
from ..infer.hybrid import bp_hybrid
from ..infer.loopy import bp_loopy
from ..infer.marginals import factor_marginals, variable_marginals
from ..infer.messages import leaf_messages
from ..infer.wavefront import bp_delta, bp_wavefront, marginal_of, message_counts, posterior
from ..model.graph import FactorGraph, build_graph
from ..model.tables import absorb_message, divide_message, marginalise, normalise, table_product
from ..tasks.build import task_weight_exact

TABLES = {1: ([1], [1, 3]), 2: ([2], [2, 1]), 3: ([1, 2, 3], [3, 6, 3, 6, 2, 5, 6, 9])}


def toy_graph(spark: SparkSession) -> FactorGraph:
    variables = spark.createDataFrame([(0, v, 2) for v in (1, 2, 3)], "graph_id long, var_id long, card int")
    scopes = spark.createDataFrame([(0, f, scope) for f, (scope, _) in TABLES.items()], "graph_id long, factor_id long, scope array<bigint>")
    cells = spark.createDataFrame([(0, f, c, float(x)) for f, (_, xs) in TABLES.items() for c, x in enumerate(xs)], "graph_id long, factor_id long, cell long, value double")
    return build_graph(variables, scopes, cells)


def _evidence(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(0, 3, 1)], "graph_id long, var_id long, state int")


def _rows(marginals: DataFrame) -> DataFrame:
    return marginals.select("var_id", "state", F.round("p", 6).alias("p"))


def toy_joint(spark, sf_dir):
    return joint(toy_graph(spark)).select("joint", F.round("value").cast("bigint").alias("value"))


def toy_marginals(spark, sf_dir):
    return _rows(posterior(toy_graph(spark))[0])


def toy_marginals_evidence(spark, sf_dir):
    return _rows(posterior(absorb_evidence(toy_graph(spark), _evidence(spark)))[0])


def toy_marginals_brute(spark, sf_dir):
    return _rows(brute_force(toy_graph(spark)))


def toy_marginals_naive(spark, sf_dir):
    return _rows(naive_join(toy_graph(spark)))


def toy_marginals_flooding(spark, sf_dir):
    """Synchronous flooding on an acyclic graph: exact once information has crossed it."""
    return _rows(bp_loopy(toy_graph(spark), max_iter=10).marginals)


def toy_marginals_grouped(spark, sf_dir):
    return _rows(bp_grouped(toy_graph(spark)).where("kind = 'V'").withColumnRenamed("id", "var_id"))


def toy_single_query(spark, sf_dir):
    query = spark.createDataFrame([(0, 2)], "graph_id long, var_id long")
    return _rows(marginal_of(toy_graph(spark), query))


def toy_factor_marginal(spark, sf_dir):
    g = toy_graph(spark)
    messages, _ = bp_wavefront(g)
    return factor_marginals(g, messages).where("factor_id = 3").select("cell", F.round("p", 6).alias("p"))


def toy_messages(spark, sf_dir):
    messages, _ = bp_wavefront(toy_graph(spark), granularity="edge")
    return messages.where("dir = 'FV'").select("factor_id", "var_id", "state", F.round("p", 6).alias("p"))


def toy_partition(spark, sf_dir):
    return posterior(toy_graph(spark))[1].select(F.round(F.exp("logz"), 4).alias("z"))


def message_counts_toy(spark, sf_dir):
    return message_counts(bp_wavefront(toy_graph(spark))[0]).select("dir", "n_messages")


def skeleton_nodes(spark, sf_dir):
    g = toy_graph(spark)
    rooted = orient(g, spark.createDataFrame([(0, "F", 3)], "graph_id long, kind string, id long"))
    return skeleton(g, rooted).select("kind", "id", "depth", "degree")


def graph_components(spark, sf_dir):
    return components(toy_graph(spark)).groupBy("component").agg(F.count("*").alias("n_nodes")).select("n_nodes")


def acyclicity_check(spark, sf_dir):
    return acyclicity(toy_graph(spark)).select("n_nodes", "n_edges", "n_components", "is_acyclic")


def root_center(spark, sf_dir):
    return choose_root(toy_graph(spark), "center").select("kind", "id")


def toy_marginals_serial(spark, sf_dir):
    return _rows(bp_serial(toy_graph(spark)).where("kind = 'V'").withColumnRenamed("id", "var_id"))


def toy_marginals_nodes(spark, sf_dir):
    """The baseline that is parallel inside a node, really run."""
    g = toy_graph(spark)
    return _rows(variable_marginals(g, bp_node_parallel(g)[0]))


def toy_marginals_cells(spark, sf_dir):
    """The baseline that is parallel over the cells of one table, really run."""
    g = toy_graph(spark)
    return _rows(variable_marginals(g, bp_cell_parallel(g)[0]))


def toy_marginals_hybrid(spark, sf_dir):
    g = toy_graph(spark)
    return _rows(variable_marginals(g, bp_hybrid(g, big_cells=2)[0]))


def toy_marginals_delta(spark, sf_dir):
    """From the messages of another table of factor 3, only those sent again that the change can alter."""
    g = toy_graph(spark)
    other = g.with_cells(g.cells.withColumn("value", F.when(F.col("factor_id") == 3, F.lit(1.0)).otherwise(F.col("value"))))
    messages, roots = bp_wavefront(other)
    changed = spark.createDataFrame([(0, v) for v in (1, 2, 3)], "graph_id long, var_id long")
    return _rows(variable_marginals(g, bp_delta(g, messages, changed, roots)))


def toy_product(spark, sf_dir):
    """Factor 1 times factor 3 over the states they share."""
    one = spark.createDataFrame([(0, a, float(v)) for a, v in enumerate(TABLES[1][1])], "graph_id long, a int, value double")
    three = spark.createDataFrame([(0, k >> 2, k >> 1 & 1, k & 1, float(v)) for k, v in enumerate(TABLES[3][1])], "graph_id long, a int, b int, c int, value double")
    return table_product(three, one, ["a"]).select("a", "b", "c", F.col("value").cast("bigint").alias("value"))


def _edge(g: FactorGraph, var_id: int) -> DataFrame:
    return g.edges.where((F.col("factor_id") == 3) & (F.col("var_id") == var_id)).select("graph_id", "factor_id", "var_id", "stride", "card")


def toy_absorb(spark, sf_dir):
    """Factor 3 times a message (1/4, 3/4) from variable 1."""
    g = toy_graph(spark)
    message = spark.createDataFrame([(0, 1, 0, 0.25), (0, 1, 1, 0.75)], "graph_id long, var_id long, state long, p double")
    return absorb_message(g.cells, _edge(g, 1), message).select("cell", "value")


def toy_marginalise(spark, sf_dir):
    """Factor 3 summed to each of its variables."""
    g = toy_graph(spark)
    return marginalise(g.cells, g.edges.where("factor_id = 3")).select("var_id", "state", F.col("value").cast("bigint").alias("value"))


def toy_leaf_messages(spark, sf_dir):
    return leaf_messages(toy_graph(spark)).select("factor_id", "var_id", "dir", "state", F.round("p", 6).alias("p"))


def toy_divide(spark, sf_dir):
    """Belief of each variable without factor 3's message, by division: what the variable tells factor 3."""
    g = toy_graph(spark)
    messages, _ = bp_wavefront(g)
    own = messages.where("factor_id = 3 and dir = 'FV'").select("var_id", "state", F.col("p").alias("own"))
    beliefs = variable_marginals(g, messages).join(own, ["var_id", "state"]).withColumn("value", divide_message(F.col("p"), F.col("own")))
    return normalise(beliefs.drop("p"), ["var_id"]).select("var_id", "state", F.round("p", 6).alias("p"))


def toy_task_weights_exact(spark, sf_dir):
    """Weights by real degree and cardinalities of the factors' four task kinds."""
    kinds = spark.createDataFrame([(k,) for k in ("UF", "UV", "DF", "DV")], "kind string")
    rows = toy_graph(spark).factors.select("factor_id", "cards").crossJoin(F.broadcast(kinds))
    return rows.select("factor_id", "kind", task_weight_exact(F.col("kind"), F.col("cards")).cast("bigint").alias("weight"))


def toy_validate(spark, sf_dir):
    """Problems of a graph with an unknown and a repeated variable, a negative value and a cell outside its table."""
    g = toy_graph(spark)
    more = spark.createDataFrame([(0, 4, [9], [2], [1], 2), (0, 5, [1, 1], [2, 2], [2, 1], 4)], "graph_id long, factor_id long, scope array<bigint>, cards array<int>, strides array<bigint>, n_cells long")
    cells = spark.createDataFrame([(0, 1, 2, 1.0), (0, 2, 1, -1.0)], "graph_id long, factor_id long, cell long, value double")
    bad = FactorGraph(g.variables, g.factors.unionByName(more.select(*[F.col(c).cast(t).alias(c) for c, t in g.factors.dtypes])), g.edges, g.cells.unionByName(cells))
    return validate(bad).select("factor_id", "problem")


QUERIES = {f.__name__: f for f in (
    toy_marginals_serial, toy_marginals_nodes, toy_marginals_cells, toy_marginals_hybrid, toy_marginals_delta, toy_product, toy_absorb, toy_marginalise, toy_leaf_messages,
    toy_divide, toy_task_weights_exact, toy_validate,
    toy_joint, toy_marginals, toy_marginals_evidence, toy_marginals_brute, toy_marginals_naive, toy_marginals_flooding, toy_marginals_grouped, toy_single_query,
    toy_factor_marginal, toy_messages, toy_partition, message_counts_toy, skeleton_nodes, graph_components, acyclicity_check, root_center,
)}

_JOINT = """WITH f1(a, v) AS (VALUES (0, 1), (1, 3)), f2(b, v) AS (VALUES (0, 2), (1, 1)),
f3(a, b, c, v) AS (VALUES (0,0,0,3), (0,0,1,6), (0,1,0,3), (0,1,1,6), (1,0,0,2), (1,0,1,5), (1,1,0,6), (1,1,1,9)),
j AS (SELECT a, b, c, f1.v * f2.v * f3.v AS v FROM f3 JOIN f1 USING (a) JOIN f2 USING (b))
"""


def _sql(where: str = "true") -> str:
    one = lambda var, col: f"SELECT {var}::BIGINT AS var_id, s::BIGINT AS state, round(coalesce(sum(v) FILTER ({col} = s AND {where}), 0) / sum(v) FILTER ({where}), 6) AS p FROM j, (VALUES (0), (1)) t(s) GROUP BY s"
    return _JOINT + " UNION ALL ".join(one(k, c) for k, c in ((1, "a"), (2, "b"), (3, "c")))


_MARGINALS = _sql()
ORACLES = {
    "toy_joint": _JOINT + "SELECT (a * 4 + b * 2 + c)::BIGINT AS joint, v::BIGINT AS value FROM j",
    **{name: _MARGINALS for name in ("toy_marginals", "toy_marginals_serial", "toy_marginals_nodes", "toy_marginals_cells", "toy_marginals_hybrid", "toy_marginals_delta", "toy_marginals_brute", "toy_marginals_naive", "toy_marginals_flooding", "toy_marginals_grouped")},
    "toy_marginals_evidence": _sql("c = 1"),
    "toy_single_query": f"SELECT * FROM ({_MARGINALS}) WHERE var_id = 2",
    "toy_factor_marginal": _JOINT + "SELECT (a * 4 + b * 2 + c)::BIGINT AS cell, round(v / sum(v) OVER (), 6) AS p FROM j",
    "toy_messages": """SELECT f::BIGINT AS factor_id, x::BIGINT AS var_id, s::BIGINT AS state, round(v / total, 6) AS p FROM (VALUES
(1, 1, 0, 1, 4.0), (1, 1, 1, 3, 4.0), (2, 2, 0, 2, 3.0), (2, 2, 1, 1, 3.0), (3, 1, 0, 27, 56.0), (3, 1, 1, 29, 56.0),
(3, 2, 0, 30, 84.0), (3, 2, 1, 54, 84.0), (3, 3, 0, 39, 114.0), (3, 3, 1, 75, 114.0)) t(f, x, s, v, total)""",
    "toy_product": _JOINT + "SELECT a::INTEGER AS a, b::INTEGER AS b, c::INTEGER AS c, (f1.v * f3.v)::BIGINT AS value FROM f3 JOIN f1 USING (a)",
    "toy_absorb": _JOINT + "SELECT (a * 4 + b * 2 + c)::BIGINT AS cell, (v * CASE a WHEN 0 THEN 0.25 ELSE 0.75 END)::DOUBLE AS value FROM f3",
    "toy_marginalise": _JOINT + " UNION ALL ".join(f"SELECT {k}::BIGINT AS var_id, {x}::BIGINT AS state, sum(v)::BIGINT AS value FROM f3 GROUP BY {x}" for k, x in enumerate("abc", 1)),
    "toy_leaf_messages": """SELECT f::BIGINT AS factor_id, x::BIGINT AS var_id, d AS dir, s::BIGINT AS state, round(p, 6)::DOUBLE AS p
FROM (VALUES (1, 1, 'FV', 0, 0.25), (1, 1, 'FV', 1, 0.75), (2, 2, 'FV', 0, 2 / 3), (2, 2, 'FV', 1, 1 / 3), (3, 3, 'VF', 0, 0.5), (3, 3, 'VF', 1, 0.5)) t(f, x, d, s, p)""",
    "toy_divide": """SELECT x::BIGINT AS var_id, s::BIGINT AS state, round(p, 6)::DOUBLE AS p
FROM (VALUES (1, 0, 0.25), (1, 1, 0.75), (2, 0, 2 / 3), (2, 1, 1 / 3), (3, 0, 0.5), (3, 1, 0.5)) t(x, s, p)""",
    "toy_task_weights_exact": """SELECT f::BIGINT AS factor_id, kind, (CASE WHEN kind LIKE 'U%' THEN d ELSE d * d END * CASE WHEN kind LIKE '%F' THEN 2 ** d ELSE 2 * d END)::BIGINT AS weight
FROM (VALUES (1, 1), (2, 1), (3, 3)) t(f, d), (VALUES ('UF'), ('UV'), ('DF'), ('DV')) k(kind)""",
    "toy_validate": """SELECT f::BIGINT AS factor_id, problem FROM (VALUES (4, 'unknown variable'), (5, 'repeated variable'), (1, 'cell outside table'), (2, 'negative value')) t(f, problem)""",
    "toy_partition": _JOINT + "SELECT round(sum(v)::DOUBLE, 4) AS z FROM j",
    "message_counts_toy": "SELECT d AS dir, 5::BIGINT AS n_messages FROM (VALUES ('FV'), ('VF')) t(d)",
    "skeleton_nodes": "SELECT k AS kind, i::BIGINT AS id, d::INTEGER AS depth, g::BIGINT AS degree FROM (VALUES ('F', 3, 0, 3), ('V', 1, 1, 2), ('V', 2, 1, 2)) t(k, i, d, g)",
    "graph_components": "SELECT 6::BIGINT AS n_nodes",
    "acyclicity_check": "SELECT 6::BIGINT AS n_nodes, 5::BIGINT AS n_edges, 1::BIGINT AS n_components, true AS is_acyclic",
    "root_center": "SELECT 'F' AS kind, 3::BIGINT AS id",
}
