"""Skeleton, task-graph and schedule experiments on trees of the published sizes, and inference on smaller ones."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..graph.generate import assign_kinds, pad_leaves, skeleton_balanced, skeleton_graph, skeleton_random, skeleton_slim, skeleton_stats, tree_depth
from ..graph.structure import depths_by_doubling, wave_levels
from ..infer.baselines import cell_parallel_time, node_parallel_time, speedup
from ..infer.chain import bp_contract_graph
from ..infer.grouped import bp_grouped
from ..infer.hybrid import bp_hybrid
from ..infer.marginals import variable_marginals
from ..infer.wavefront import bp_wavefront, posterior
from ..measures.measures import max_abs_diff, sensitivity
from ..model.graph import FactorGraph, build_graph, fill_potentials, to_blocks, to_cells
from ..model.tables import leave_one_out, logsumexp_agg, logsumexp_udf, normalise
from ..plans.rewrites import sum_out_leaves
from ..schedule.simulate import POLICIES, dag_profile, makespans, pack_wave, schedules, wave_makespans
from ..sources.io import cut, read_table
from ..tasks.build import data_bytes, edge_dependencies, edge_tasks, message_cost, node_dependencies, node_tasks, overall_complexity, split_or_group, task_table, task_weight

SLIM_N = 2047
BALANCED_N = 2000
RANDOM_H, RANDOM_C = 15, 8
SLIM_B = 64
WORKERS = (1, 2, 4, 8, 10, 16, 20, 32, 40)
GRID = ((2, 16), (2, 14), (2, 12), (2, 10), (12, 5), (8, 5), (4, 5))
NATIONS = 1 << 10  # more than there are nations: node numbers of several trees in one column
RANDOM_SETS = ((5, 20), (15, 15), (25, 10))


def _union(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


def balanced_sets(spark, sf_dir):
    n = BALANCED_N
    return _union([skeleton_balanced(spark, n, c).withColumn("c", F.lit(c)) for c in (2, 4, 6)])


def slim_sets(spark, sf_dir):
    return _union([skeleton_slim(spark, SLIM_N, b).withColumn("b", F.lit(b)) for b in (16, 32, 64, 128)])


def skeleton_balanced_m(spark, sf_dir):
    return skeleton_stats(balanced_sets(spark, sf_dir), "c").select("c", "n", "m", "height", "max_width", F.round("mean_children", 6).alias("mean_children"))


def skeleton_slim_m(spark, sf_dir):
    return skeleton_stats(slim_sets(spark, sf_dir), "b").select("b", "n", "m", "height", "max_width", F.round("mean_children", 6).alias("mean_children"))


def skeleton_levels(spark, sf_dir):
    return balanced_sets(spark, sf_dir).groupBy("c", "depth").agg(F.count("*").alias("n_nodes"))


def _sizes(df: DataFrame, d: int, r: int) -> DataFrame:
    mib = data_bytes(F.col("m"), d, r) / F.lit(1048576)
    return df.withColumn("complexity", overall_complexity(F.col("m"), d, r).cast("bigint")).withColumn("mib_floor", F.floor(mib).cast("bigint")).withColumn("mib_rounded", F.round(mib).cast("bigint"))


def table1(spark, sf_dir):
    return _sizes(slim_sets(spark, sf_dir).where("kind = 'F'").groupBy("b").agg(F.count("*").alias("m")), 14, 2)


def table2(spark, sf_dir):
    return _sizes(balanced_sets(spark, sf_dir).where("kind = 'F'").groupBy("c").agg(F.count("*").alias("m")), 14, 2)


def table3(spark, sf_dir):
    m = balanced_sets(spark, sf_dir).where("kind = 'F' and c = 4").agg(F.count("*").alias("m"))
    rows = []
    for r, d in GRID:
        one = _sizes(m, d, r).withColumn("r", F.lit(r)).withColumn("d", F.lit(d))
        for kind in ("UF", "UV", "DF", "DV"):
            one = one.withColumn(kind.lower(), task_weight(F.lit(kind), d, r).cast("bigint"))
        rows.append(one)
    return _union(rows)


def table4(spark, sf_dir):
    """Mean m and mean children over 20 random trees of each shape; this engine's own generator, so only trends compare."""
    stats = random_tree_stats(spark, sf_dir)
    return stats.groupBy("h", "c_max").agg(F.round(F.avg("m"), 1).alias("mean_m"), F.round(F.avg("mean_children"), 2).alias("mean_children"), F.count("*").alias("n_trees"))


def random_recipes(spark, n: int, trees: int) -> DataFrame:
    rows = [(f"{h}-{c}-{s}", n, h, c, s) for h, c in RANDOM_SETS for s in range(trees)]
    return spark.createDataFrame(rows, "recipe_id string, n long, h int, c_max int, seed int")


def random_tree_stats(spark, sf_dir):
    recipes = random_recipes(spark, BALANCED_N, 20)
    return skeleton_stats(skeleton_random(recipes), "recipe_id").join(recipes.select("recipe_id", "h", "c_max", "seed"), "recipe_id")


def _c4(spark, sf_dir, d=14, r=2):
    skel = skeleton_balanced(spark, BALANCED_N, 4)
    return skel, node_tasks(skel, d, r), node_dependencies(skel)


def customer_trees(spark, sf_dir, shape="balanced") -> DataFrame:
    """A tree per nation whose nodes are its customers in the order of their keys: balanced with 4 children, or a crown of
    SLIM_B leaves with a chain below each. Rows nation, node, parent, depth, kind; customers without a nation go to nation -1."""
    rows = read_table(spark, sf_dir, "customer", "c_custkey", "c_nationkey").select(F.coalesce("c_nationkey", F.lit(-1)).cast("bigint").alias("nation"), "c_custkey")
    rows = rows.select("nation", (F.row_number().over(Window.partitionBy("nation").orderBy("c_custkey")) - 1).cast("bigint").alias("node"))
    return shaped_trees(rows, shape)


def shaped_trees(rows: DataFrame, shape: str) -> DataFrame:
    """rows (nation, node: 0, 1, ... per nation) with parent, depth and kind."""
    node, crown = F.col("node"), 2 * SLIM_B - 1
    if shape == "balanced":
        parent, depth = F.call_function("div", node - 1, F.lit(4).cast("bigint")), tree_depth(node, 4)
    else:
        parent = F.when(node < crown, F.call_function("div", node - 1, F.lit(2).cast("bigint"))).otherwise(node - SLIM_B)
        depth = F.when(node < crown, tree_depth(node, 2)).otherwise((F.lit(SLIM_B.bit_length()) + F.call_function("div", node - crown, F.lit(SLIM_B).cast("bigint"))).cast("int"))
    return assign_kinds(rows.select("nation", "node", F.when(node > 0, parent).alias("parent"), depth.alias("depth")))


def task_counts(spark, sf_dir):
    return _c4(spark, sf_dir)[1].groupBy("kind").agg(F.count("*").alias("n_tasks"))


def task_weights(spark, sf_dir):
    return _c4(spark, sf_dir)[1].groupBy("kind").agg(F.max("weight").cast("bigint").alias("weight"), F.sum("weight").cast("bigint").alias("total"))


def task_dependency_degree(spark, sf_dir):
    _, tasks, deps = _c4(spark, sf_dir)
    return task_table(tasks, deps).groupBy("dep_degree").agg(F.count("*").alias("n_tasks"))


def task_successors_count(spark, sf_dir):
    _, tasks, deps = _c4(spark, sf_dir)
    return task_table(tasks, deps).groupBy(F.size("successors").cast("bigint").alias("n_successors")).agg(F.count("*").alias("n_tasks"))


def edge_task_counts(spark, sf_dir):
    """Message tasks with leaf-directed ones, and their dependencies, on the customers' trees of all nations, d=14."""
    skel = customer_trees(spark, sf_dir)
    skel = skel.withColumn("node", F.col("node") * NATIONS + F.col("nation")).withColumn("parent", F.col("parent") * NATIONS + F.col("nation"))
    skel = cut(skel.drop("nation"), "customer-trees")
    tasks = edge_tasks(skel, 14, 2, pad_leaves(skel, 14))
    deps = edge_dependencies(skel).agg(F.count("*").alias("n_dependencies"))
    return tasks.agg(F.count("*").alias("n_tasks"), F.sum("weight").cast("bigint").alias("work")).crossJoin(deps)


def dag_work(spark, sf_dir):
    """Weight of all node tasks of each nation's tree of customers."""
    return node_tasks(customer_trees(spark, sf_dir), 14, 2, "nation").groupBy("nation").agg(F.sum("weight").cast("bigint").alias("work"))


def dag_span(spark, sf_dir):
    """Longest path and levels of each nation's task graph."""
    skel = customer_trees(spark, sf_dir)
    out = dag_profile(task_table(node_tasks(skel, 14, 2, "nation"), node_dependencies(skel, "nation"), "nation"), "nation")
    return out.select("nation", F.col("span").cast("bigint").alias("span"), "levels")


def level_widths(spark, sf_dir):
    """Nodes that can run at once in each upward wave of a nation's tree."""
    skel = customer_trees(spark, sf_dir)
    height = skel.groupBy("nation").agg(F.max("depth").alias("height"))
    return skel.where("parent is not null").join(F.broadcast(height), "nation").groupBy("nation", (F.col("height") - F.col("depth")).alias("wave")).agg(F.count("*").alias("n_tasks"))


def _all_tables(spark, sf_dir, d=14, r=2):
    """Task tables of the balanced and slim sets, keyed by set."""
    sets = balanced_sets(spark, sf_dir).select(F.concat(F.lit("balanced-"), "c").alias("set"), "node", "parent", "depth", "kind")
    sets = sets.unionByName(slim_sets(spark, sf_dir).select(F.concat(F.lit("slim-"), "b").alias("set"), "node", "parent", "depth", "kind"))
    return task_table(node_tasks(sets, d, r, "set"), node_dependencies(sets, "set"), "set")


def _grid(spark, workers=WORKERS, policies=("least_loaded",), overhead=0.0):
    return spark.createDataFrame([(p, policy, overhead) for p in workers for policy in policies], "workers int, policy string, overhead double")


def schedule_speedup(spark, sf_dir):
    """Simulated speedup of the least-loaded scheduler on the balanced and slim sets."""
    return makespans(schedules(_all_tables(spark, sf_dir), _grid(spark), "set"), "set").select("set", "workers", F.round("speedup", 3).alias("speedup"), F.round("idle", 4).alias("idle"), F.round("overhead", 4).alias("overhead"))


def schedule_balance(spark, sf_dir):
    return makespans(schedules(_all_tables(spark, sf_dir), _grid(spark, (8, 40)), "set"), "set").select("set", "workers", F.round("balance", 4).alias("balance"))


def schedule_random(spark, sf_dir):
    """Mean simulated speedup over 20 random trees of each shape."""
    n = BALANCED_N
    recipes = random_recipes(spark, n, 20)
    skel = skeleton_random(recipes)
    table = task_table(node_tasks(skel, 14, 2, "recipe_id"), node_dependencies(skel, "recipe_id"), "recipe_id")
    out = makespans(schedules(table, _grid(spark, (1, 10, 20, 40)), "recipe_id"), "recipe_id").join(recipes, "recipe_id")
    return out.groupBy("h", "c_max", "workers").agg(F.round(F.avg("speedup"), 3).alias("speedup"), F.count("*").alias("n_trees"))


def schedule_task_size(spark, sf_dir):
    """Simulated speedup against the size of tasks, with a fixed overhead per task that small tasks feel more."""
    skel = skeleton_balanced(spark, BALANCED_N, 4)
    tables = [task_table(node_tasks(skel, d, r), node_dependencies(skel)).withColumn("set", F.lit(f"r{r}-d{d}")) for r, d in GRID]
    return makespans(schedules(_union(tables), _grid(spark, (1, 2, 4, 8, 10, 20, 40), overhead=2000.0), "set"), "set").select("set", "workers", F.round("speedup", 3).alias("speedup"))


def policy_ablation(spark, sf_dir):
    """Mean simulated speedup of six policies over the nations' trees of customers, balanced and slim."""
    skel = _union([customer_trees(spark, sf_dir, shape).withColumn("set", F.lit(name)) for shape, name in (("balanced", "balanced-4"), ("slim", f"slim-{SLIM_B}"))])
    table = cut(task_table(node_tasks(skel, 14, 2, "set", "nation"), node_dependencies(skel, "set", "nation"), "set", "nation"), "task-tables")
    rows = makespans(schedules(table, _grid(spark, (1, 8, 40), POLICIES), "set", "nation"), "set", "nation")
    return rows.groupBy("set", "policy", "workers").agg(F.round(F.avg("speedup"), 3).alias("speedup"))


def speedup_cube(spark, sf_dir):
    rows = makespans(schedules(_all_tables(spark, sf_dir), _grid(spark, (1, 10, 40)), "set"), "set")
    return rows.withColumn("family", F.substring_index("set", "-", 1)).cube("family", "workers").agg(F.round(F.avg("speedup"), 3).alias("mean_speedup"))


SIGMA, KAPPA = 20_000.0, 1.0


def baseline_model_times(spark, sf_dir):
    """Modelled times of the two baselines on the nations' trees of customers, d=12, r=2 (our cost models)."""
    return _baseline_times(spark, node_tasks(customer_trees(spark, sf_dir), 12, 2, "nation"))


def _baseline_times(spark, tasks: DataFrame) -> DataFrame:
    sized = tasks.select(F.col("weight").cast("double").alias("weight"), F.lit(12.0).alias("units"), F.lit(2.0).alias("states"))
    workers = spark.createDataFrame([(p,) for p in range(1, 11)], "workers int")
    both = node_parallel_time(sized, workers, SIGMA).join(cell_parallel_time(sized, workers, SIGMA, KAPPA), "workers")
    both = speedup(speedup(both.withColumn("set", F.lit("c4")), "t_node", ["set"]).withColumnRenamed("speedup", "s_node"), "t_cell", ["set"]).withColumnRenamed("speedup", "s_cell")
    return both.select("workers", F.round("t_node", 1).alias("t_node"), F.round("t_cell", 1).alias("t_cell"), F.round("s_node", 4).alias("s_node"), F.round("s_cell", 4).alias("s_cell"))


def random_trees(spark, sf_dir) -> DataFrame:
    """A random tree per nation on 15 levels, with as many nodes as the nation has customers and at most 8 children a node."""
    size = read_table(spark, sf_dir, "customer", "c_nationkey").groupBy(F.coalesce("c_nationkey", F.lit(-1)).cast("bigint").alias("nation")).agg(F.count("*").alias("n"))
    recipes = size.select(F.col("nation").cast("string").alias("recipe_id"), "n", F.lit(RANDOM_H).alias("h"), F.lit(RANDOM_C).alias("c_max"), (F.col("nation") + 1).cast("int").alias("seed"))
    return skeleton_random(recipes).withColumn("nation", F.col("recipe_id").cast("bigint")).drop("recipe_id")


def method_vs_baselines(spark, sf_dir):
    """Mean speedups over the nations on 1 to 10 workers, trees of customers balanced (d=12) and random (d=14): the method's
    simulated schedule, the baselines' models.

    No column is a measured time."""
    sets = [("balanced", customer_trees(spark, sf_dir), 12), ("random", cut(random_trees(spark, sf_dir), "random-trees"), 14)]
    workers = spark.createDataFrame([(p,) for p in range(1, 11)], "workers int")
    tables, models = [], []
    for name, skel, d in sets:
        tasks = node_tasks(skel, d, 2, "nation")
        tables.append(task_table(tasks, node_dependencies(skel, "nation"), "nation").withColumn("set", F.lit(name)))
        sized = tasks.select(F.col("weight").cast("double").alias("weight"), F.lit(float(d)).alias("units"), F.lit(2.0).alias("states"))
        both = node_parallel_time(sized, workers, SIGMA).join(cell_parallel_time(sized, workers, SIGMA, KAPPA), "workers").withColumn("set", F.lit(name))
        both = speedup(speedup(both, "t_node", ["set"]).withColumnRenamed("speedup", "s_node"), "t_cell", ["set"]).withColumnRenamed("speedup", "s_cell")
        models.append(both.select("set", "workers", "s_node", "s_cell"))
    method = makespans(schedules(cut(_union(tables), "task-tables"), _grid(spark, range(1, 11)), "set", "nation"), "set", "nation")
    method = method.groupBy("set", "workers").agg(F.avg("speedup").alias("s_method"))
    return method.join(_union(models), ["set", "workers"]).select("set", "workers", *[F.round(c, 4).alias(c) for c in ("s_method", "s_node", "s_cell")])


def speedup_sensitivity(spark, sf_dir):
    """Modelled speedup of both baselines against workers, one row per baseline."""
    rows = _baseline_times(spark, _c4(spark, sf_dir, 12, 2)[1]).selectExpr("workers", "stack(2, 'node', s_node, 'cell', s_cell) as (baseline, speedup)")
    out = sensitivity(rows, "baseline", "workers", [1, 2, 5, 10])
    return out.select("baseline", *[F.round(F.col(str(p)), 4).alias(f"p{p}") for p in (1, 2, 5, 10)])


def message_costs(spark, sf_dir):
    """Serial cost of one message each way, and of all messages between factors of full degree and their variables, on the
    customers' trees of all nations."""
    m = cut(customer_trees(spark, sf_dir).where("kind = 'F'").agg(F.count("*").alias("m")), "factors")
    rows = []
    for r, d in GRID:
        for way in ("FV", "VF"):
            cost = message_cost(F.lit(way), d, r)
            rows.append(m.select(F.lit(r).alias("r"), F.lit(d).alias("d"), F.lit(way).alias("dir"), cost.cast("bigint").alias("cost"), (F.col("m").cast("decimal(20,0)") * d * cost).cast("bigint").alias("total")))
    return _union(rows)


def wave_levels_asap(spark, sf_dir):
    """Earliest upward wave of each node of the small balanced tree: one after its last child."""
    skel = skeleton_balanced(spark, 85, 3)
    rooted = skel.select(F.lit(0).cast("bigint").alias("graph_id"), "kind", F.col("node").alias("id"), F.col("parent").alias("parent_id"), "depth")
    return wave_levels(rooted, "asap").select("id", "up_wave", "down_wave")


def depths_doubling(spark, sf_dir):
    """Depths of the slim tree with 16 chains, by pointer doubling over its parents."""
    skel = skeleton_slim(spark, SLIM_N, 16)
    return depths_by_doubling(skel.select(F.col("node").alias("node_id"), F.col("parent").alias("parent_id"))).groupBy("depth").agg(F.count("*").alias("n_nodes"))


def exactness(spark, sf_dir):
    """Largest difference of any marginal between waves and the kernel per graph; rounded, so exact means 0."""
    g = small_graph(spark, skeleton_balanced(spark, 21, 4), 5, 2)
    waves = variable_marginals(g, bp_wavefront(g)[0]).select("var_id", "state", "p")
    whole = bp_grouped(g).where("kind = 'V'").select(F.col("id").alias("var_id"), "state", "p")
    return max_abs_diff(waves, whole, ["var_id", "state"]).select(F.round("max_abs_diff", 9).alias("max_abs_diff"), F.round("total_variation", 9).alias("total_variation"))


def logsumexp_quantity(spark, sf_dir):
    """Log of the sum of exponentials, by columns and by the grouped-aggregate function."""
    rows = read_table(spark, sf_dir, "lineitem", "l_returnflag", "l_quantity").withColumn("x", F.col("l_quantity").cast("double"))
    one = logsumexp_agg(rows, ["l_returnflag"], "x")
    other = rows.groupBy("l_returnflag").agg(logsumexp_udf()("x").alias("by_udf"))
    return one.join(other, "l_returnflag").select("l_returnflag", F.round("logsumexp", 6).alias("by_columns"), F.round("by_udf", 6).alias("by_udf"))


def leave_one_out_status(spark, sf_dir):
    """For each order status of a customer segment, the product of the other statuses' shares."""
    order = read_table(spark, sf_dir, "orders", "o_custkey", "o_orderstatus")
    customer = read_table(spark, sf_dir, "customer", "c_custkey", "c_mktsegment")
    counted = order.join(customer, F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment", "o_orderstatus").agg(F.count("*").alias("value"))
    return leave_one_out(normalise(counted, ["c_mktsegment"]), ["c_mktsegment"]).select("c_mktsegment", "o_orderstatus", F.round("others", 6).alias("others"))


def packed_waves(spark, sf_dir):
    """Largest by mean worker weight per upward wave of a nation's tree, packed longest first on 8 workers."""
    tasks = node_tasks(customer_trees(spark, sf_dir), 14, 2, "nation")
    packed = pack_wave(tasks.where("kind like 'U%'").select((F.col("nation") * 64 + F.col("depth")).alias("wave"), "task_id", "weight"), 8)
    per = packed.groupBy("wave", "worker").agg(F.sum("weight").alias("load"), F.count("*").alias("n"))
    out = per.groupBy("wave").agg(F.sum("n").alias("n_tasks"), F.round(F.max("load") * 8 / F.sum("load"), 4).alias("balance"))
    return out.select(F.expr("wave div 64").alias("nation"), (F.col("wave") % 64).alias("wave"), "n_tasks", "balance")


def wave_barriers(spark, sf_dir):
    """The same waves on 1, 8 and 40 workers with barriers of 0 and 1000000 units: makespan and its speedup."""
    _, tasks, _ = _c4(spark, sf_dir)
    waves = tasks.where("kind like 'U%'").select((-F.col("depth")).alias("wave"), "task_id", "weight")
    rows = [wave_makespans(pack_wave(waves, p), b).withColumn("workers", F.lit(p)).withColumn("barrier", F.lit(b)) for p in (1, 8, 40) for b in (0.0, 1e6)]
    return speedup(_union(rows), "makespan", ["barrier"]).select("workers", "barrier", "waves", "makespan", F.round("speedup", 4).alias("speedup"))


def task_routes(spark, sf_dir):
    """Which tasks to split and which to group."""
    _, tasks, _ = _c4(spark, sf_dir)
    return split_or_group(tasks, 1_000_000, 10_000).groupBy("kind", "route").agg(F.count("*").alias("n_tasks"))


def small_graph(spark, skeleton: DataFrame, d: int, r: int) -> FactorGraph:
    variables, scopes = skeleton_graph(pad_leaves(skeleton, d), r)
    empty = spark.createDataFrame([], "graph_id long, factor_id long, cell long, value double")
    g = build_graph(variables, scopes, empty)
    return g.with_cells(fill_potentials(g.factors))


def _sums(g: FactorGraph, messages: DataFrame) -> DataFrame:
    return variable_marginals(g, messages).where("state = 0").select("var_id", F.round("p", 6).alias("p"))


def balanced_bp_small(spark, sf_dir):
    """Node-task waves on the executable balanced tree: 85 nodes, 4 children, degree 5."""
    g = small_graph(spark, skeleton_balanced(spark, 85, 4), 5, 2)
    return _sums(g, bp_wavefront(g)[0])


def balanced_bp_messages(spark, sf_dir):
    """Message-task waves on the same tree."""
    g = small_graph(spark, skeleton_balanced(spark, 85, 4), 5, 2)
    return _sums(g, bp_wavefront(g, granularity="edge")[0])


def balanced_bp_hybrid(spark, sf_dir):
    g = small_graph(spark, skeleton_balanced(spark, 85, 4), 5, 2)
    return _sums(g, bp_hybrid(g, big_cells=16)[0])


def slim_bp_small(spark, sf_dir):
    """Waves on a slim tree: 4 chains, degree 4; log partition constant."""
    g = small_graph(spark, skeleton_slim(spark, 23, 4), 4, 2)
    return posterior(g)[0].where("state = 0").select("var_id", F.round("p", 6).alias("p"))


def chain_contract_small(spark, sf_dir):
    """A chain of 21 nodes with side leaves: the leaves summed out, the rest contracted in logarithmically many rounds."""
    g = small_graph(spark, skeleton_slim(spark, 21, 1), 4, 2)
    inner = sum_out_leaves(g, g.variables.where("var_id < 1048576").select("graph_id", "var_id"))
    return bp_contract_graph(inner).where("state = 0").select("var_id", F.round("p", 6).alias("p"))


def layout_round_trip(spark, sf_dir):
    """Cells to blocks of 8 cells and back: an order is a factor, its lines are cells that hold their quantity."""
    line = read_table(spark, sf_dir, "lineitem", "l_orderkey", "l_linenumber", "l_quantity").where("l_orderkey is not null and l_linenumber is not null")
    cells = line.groupBy(F.lit(0).cast("bigint").alias("graph_id"), F.col("l_orderkey").alias("factor_id"), F.col("l_linenumber").cast("bigint").alias("cell")).agg(F.sum(F.col("l_quantity").cast("double")).alias("value"))
    factors = cells.groupBy("graph_id", "factor_id").agg((F.max("cell") + 1).alias("n_cells"))
    return to_cells(to_blocks(factors, cells.where("value != 0"), 8)).groupBy("factor_id").agg(F.count("*").alias("n_cells"), F.sum("value").cast("bigint").alias("total"))


QUERIES = {f.__name__: f for f in (
    skeleton_balanced_m, skeleton_slim_m, skeleton_levels, table1, table2, table3, table4, random_tree_stats, task_counts, task_weights, task_dependency_degree,
    task_successors_count, edge_task_counts, dag_work, dag_span, level_widths, schedule_speedup, schedule_balance, schedule_random, schedule_task_size, policy_ablation,
    speedup_cube, baseline_model_times, packed_waves, wave_barriers, task_routes, method_vs_baselines, speedup_sensitivity, message_costs,
    wave_levels_asap, depths_doubling, exactness, logsumexp_quantity, leave_one_out_status, balanced_bp_small, balanced_bp_messages, balanced_bp_hybrid, slim_bp_small, chain_contract_small, layout_round_trip,
)}

_BALANCED = """WITH RECURSIVE sized AS (SELECT 2000 AS n), cs(c) AS (VALUES (2), (4), (6)),
t AS (
  SELECT c, 0::BIGINT AS node, NULL::BIGINT AS parent, 0 AS depth FROM cs
  UNION ALL
  SELECT t.c, t.node * t.c + k, t.node, t.depth + 1 FROM t, generate_series(1, 6) g(k), sized WHERE k <= t.c AND t.node * t.c + k < n
)
"""
_SLIM = f"""WITH RECURSIVE bs(b) AS (VALUES (16), (32), (64), (128)), shape AS (SELECT b, 2 * b - 1 AS crown, CAST(ceil(({SLIM_N} - (2 * b - 1)) / b::DOUBLE) AS BIGINT) AS len FROM bs),
t AS (
  SELECT b, crown, len, 0::BIGINT AS node, NULL::BIGINT AS parent, 0 AS depth FROM shape
  UNION ALL
  SELECT b, crown, len, kid, t.node, depth + 1 FROM (
    SELECT t.*, unnest(CASE WHEN node < b - 1 THEN [2 * node + 1, 2 * node + 2] WHEN node + b < crown + b * len THEN [node + b] ELSE [] END) AS kid FROM t) t
)
"""
_STATS = """SELECT {k}, count(*)::BIGINT AS n, count(*) FILTER (depth % 2 = 0)::BIGINT AS m, max(depth)::INTEGER AS height,
(SELECT max(w) FROM (SELECT {k} AS kk, depth, count(*) AS w FROM t GROUP BY ALL) x WHERE kk = t.{k})::BIGINT AS max_width,
round((count(*) - 1) / count(DISTINCT parent)::DOUBLE, 6) AS mean_children FROM t GROUP BY {k}"""
_SIZES = "{k}, m, (m * 196 * 16384)::BIGINT AS complexity, floor(m * 8 * 16384 / 1048576.0)::BIGINT AS mib_floor, round(m * 8 * 16384 / 1048576.0)::BIGINT AS mib_rounded"
_C4 = _BALANCED.replace("cs(c) AS (VALUES (2), (4), (6))", "cs(c) AS (VALUES (4))")
_TASKS = _C4 + """, k AS (SELECT node, parent, depth, CASE WHEN depth % 2 = 0 THEN 'F' ELSE 'V' END AS kind FROM t),
kids AS (SELECT k.node, count(c.node) AS kids FROM k LEFT JOIN k c ON c.parent = k.node GROUP BY k.node),
tasks AS (
  SELECT 2 * node AS task_id, 'U' || kind AS kind, node, CASE kind WHEN 'F' THEN 14 * 16384 ELSE 14 * 2 * 14 END AS weight FROM k WHERE parent IS NOT NULL
  UNION ALL SELECT 2 * node + 1, 'D' || kind, node, CASE kind WHEN 'F' THEN 196 * 16384 ELSE 196 * 2 * 14 END FROM k
)
"""
_TREES = f"""WITH t AS (SELECT *, ({" + ".join(f"(node >= {(4**k - 1) // 3})::INT" for k in range(1, 16))})::INTEGER AS depth,
  CASE WHEN node > 0 THEN (node - 1) // 4 END AS parent FROM (SELECT coalesce(c_nationkey, -1)::BIGINT AS nation, row_number() OVER (PARTITION BY coalesce(c_nationkey, -1) ORDER BY c_custkey) - 1 AS node FROM customer)),
k AS (SELECT *, CASE WHEN depth % 2 = 0 THEN 'F' ELSE 'V' END AS kind FROM t)
"""
_TREE_TASKS = _TREES + """, kids AS (SELECT nation, node, greatest(least(max(node) OVER (PARTITION BY nation) - node * 4, 4), 0) AS kids FROM k),
tasks AS (
  SELECT nation, depth, 'U' || kind AS kind, CASE kind WHEN 'F' THEN 14 * 16384 ELSE 14 * 2 * 14 END AS weight FROM k WHERE parent IS NOT NULL
  UNION ALL SELECT nation, depth, 'D' || kind, CASE kind WHEN 'F' THEN 196 * 16384 ELSE 196 * 2 * 14 END FROM k
)
"""
_GRID_SQL = ", ".join(f"({r}, {d}, {r**d}::HUGEINT)" for r, d in GRID)
_MODEL = _C4 + """, k AS (SELECT node, parent, depth FROM t),
w AS (
  SELECT (CASE WHEN depth % 2 = 0 THEN 12 * 4096 ELSE 12 * 2 * 12 END)::DOUBLE AS weight FROM k WHERE parent IS NOT NULL
  UNION ALL SELECT (CASE WHEN depth % 2 = 0 THEN 144 * 4096 ELSE 144 * 2 * 12 END)::DOUBLE FROM k
)
"""
_TREE_MODEL = _TREES + _MODEL[len(_C4) :].replace(", k AS (SELECT node, parent, depth FROM t)", "")


def tree_posterior_sql(tree: str, d: int, height: int) -> str:
    """Two sweeps over a padded tree of binary variables, a pair of CTEs per level. tree: CTE t(node, parent, depth)."""
    share = "SELECT id, s, p / sum(p) OVER (PARTITION BY id) AS p FROM ({})"
    nothing = "SELECT 0::BIGINT AS id, 0::BIGINT AS s, 1.0::DOUBLE AS p WHERE false"
    parts = [
        tree,
        "kids AS MATERIALIZED (SELECT node, parent, depth, (SELECT count(*) FROM t c WHERE c.parent = t.node) AS kids FROM t)",
        f"""nodes AS MATERIALIZED (SELECT node AS id, parent, depth FROM t UNION ALL SELECT (node + 1) * 1048576 + j, node, depth + 1 FROM kids, generate_series(0, {d - 1}) g(j)
  WHERE j < {d} - kids - CASE WHEN parent IS NULL THEN 0 ELSE 1 END)""",
        """scope AS MATERIALIZED (SELECT *, row_number() OVER (PARTITION BY f ORDER BY v) AS pos, count(*) OVER (PARTITION BY f) AS k FROM (
  SELECT id AS f, parent AS v, true AS parental FROM nodes WHERE depth % 2 = 0 AND parent IS NOT NULL UNION ALL SELECT parent, id, false FROM nodes WHERE depth % 2 = 1))""",
        f"bits AS MATERIALIZED (SELECT f, v, parental, c, (c >> (k - pos)) & 1 AS s, 1 + (f * 7919 + c * 104729 + f * c) % 97 AS value FROM scope, generate_series(0, {2**d - 1}) g(c) WHERE c < 1 << k)",
        "st(s) AS (VALUES (0::BIGINT), (1::BIGINT))",
        f"up{height + 1} AS ({nothing})",
        f"down0 AS ({nothing})",
    ]
    for i in range(height, 0, -1):
        if i % 2 == 0:
            body = f"""SELECT id, s, sum(p) AS p FROM (SELECT n.id, b.c, max(CASE WHEN b.parental THEN b.s END) AS s, max(b.value) * coalesce(product(CASE WHEN NOT b.parental THEN m.p END), 1) AS p
  FROM nodes n JOIN bits b ON b.f = n.id LEFT JOIN up{i + 1} m ON m.id = b.v AND m.s = b.s WHERE n.depth = {i} GROUP BY n.id, b.c) GROUP BY id, s"""
        else:
            body = f"""SELECT n.id, st.s, coalesce(product(m.p), 1) AS p FROM nodes n CROSS JOIN st
  LEFT JOIN (SELECT c.parent, u.s, u.p FROM up{i + 1} u JOIN nodes c ON c.id = u.id) m ON m.parent = n.id AND m.s = st.s WHERE n.depth = {i} GROUP BY n.id, st.s"""
        parts.append(f"up{i} AS MATERIALIZED ({share.format(body)})")
    for i in range(1, height + 1):
        if i % 2 == 1:
            body = f"""SELECT id, s, sum(p) AS p FROM (SELECT n.id, b.c, max(CASE WHEN b.v = n.id THEN b.s END) AS s,
  max(b.value) * coalesce(product(CASE WHEN b.v != n.id THEN coalesce(q.p, m.p) END), 1) AS p FROM nodes n JOIN bits b ON b.f = n.parent
  LEFT JOIN up{i} m ON m.id = b.v AND m.s = b.s AND NOT b.parental LEFT JOIN down{i - 1} q ON q.id = b.f AND q.s = b.s AND b.parental WHERE n.depth = {i} GROUP BY n.id, b.c) GROUP BY id, s"""
        else:
            body = f"""SELECT n.id, st.s, coalesce(product(m.p), 1) * coalesce(max(q.p), 1) AS p FROM nodes n CROSS JOIN st
  LEFT JOIN (SELECT c.parent, c.id, u.s, u.p FROM up{i} u JOIN nodes c ON c.id = u.id) m ON m.parent = n.parent AND m.id != n.id AND m.s = st.s
  LEFT JOIN down{i - 1} q ON q.id = n.parent AND q.s = st.s WHERE n.depth = {i} GROUP BY n.id, st.s"""
        parts.append(f"down{i} AS MATERIALIZED ({share.format(body)})")
    both = " UNION ALL ".join(f"SELECT id, s, p FROM down{i} UNION ALL SELECT c.parent, u.s, u.p FROM up{i + 1} u JOIN nodes c ON c.id = u.id" for i in range(1, height + 1, 2))
    final = share.format(f"SELECT id, s, product(p) AS p FROM ({both}) GROUP BY id, s")
    return ",\n".join(parts) + f"\nSELECT id::BIGINT AS var_id, round(p, 6) AS p FROM ({final}) WHERE s = 0"


_TREE85 = "WITH RECURSIVE t AS (SELECT 0::BIGINT AS node, NULL::BIGINT AS parent, 0 AS depth UNION ALL SELECT t.node * 4 + k, t.node, t.depth + 1 FROM t, generate_series(1, 4) g(k) WHERE t.node * 4 + k < 85)"
_TREE23 = """WITH RECURSIVE t AS (SELECT 0::BIGINT AS node, NULL::BIGINT AS parent, 0 AS depth
  UNION ALL SELECT kid, node, depth + 1 FROM (SELECT *, unnest(CASE WHEN node < 3 THEN [2 * node + 1, 2 * node + 2] WHEN node + 4 < 23 THEN [node + 4] ELSE [] END) AS kid FROM t))"""
_BALANCED_POSTERIOR = tree_posterior_sql(_TREE85, 5, 4)
ORACLES = {
    "skeleton_balanced_m": _BALANCED + _STATS.format(k="c"),
    "skeleton_slim_m": _SLIM + _STATS.format(k="b"),
    "skeleton_levels": _BALANCED + "SELECT c, depth, count(*)::BIGINT AS n_nodes FROM t GROUP BY c, depth",
    "table1": _SLIM + f"SELECT {_SIZES.format(k='b')} FROM (SELECT b, count(*)::BIGINT AS m FROM t WHERE depth % 2 = 0 GROUP BY b)",
    "table2": _BALANCED + f"SELECT {_SIZES.format(k='c')} FROM (SELECT c, count(*)::BIGINT AS m FROM t WHERE depth % 2 = 0 GROUP BY c)",
    "table3": _C4 + f"""SELECT m, (m * d * d * cells)::BIGINT AS complexity, (m * 8 * cells // 1048576)::BIGINT AS mib_floor, round(m * 8 * cells / 1048576.0)::BIGINT AS mib_rounded, r, d,
(d * cells)::BIGINT AS uf, (d * r * d)::BIGINT AS uv, (d * d * cells)::BIGINT AS df, (d * d * r * d)::BIGINT AS dv
FROM (SELECT count(*)::BIGINT AS m FROM t WHERE depth % 2 = 0), (VALUES {_GRID_SQL}) g(r, d, cells)""",
    "task_counts": _TASKS + "SELECT kind, count(*)::BIGINT AS n_tasks FROM tasks GROUP BY kind",
    "task_weights": _TASKS + "SELECT kind, max(weight)::BIGINT AS weight, sum(weight)::BIGINT AS total FROM tasks GROUP BY kind",
    "task_dependency_degree": _TASKS + """SELECT dep_degree::BIGINT AS dep_degree, count(*)::BIGINT AS n_tasks FROM (
  SELECT kids AS dep_degree FROM kids WHERE node > 0 UNION ALL SELECT CASE WHEN node = 0 THEN kids ELSE 1 END FROM kids) GROUP BY dep_degree""",
    "task_successors_count": _TASKS + """SELECT n_successors::BIGINT AS n_successors, count(*)::BIGINT AS n_tasks FROM (
  SELECT 1 AS n_successors FROM kids WHERE node > 0 UNION ALL SELECT kids FROM kids) GROUP BY n_successors""",
    "edge_task_counts": _TREE_TASKS + """SELECT (sum(CASE WHEN node > 0 THEN 2 ELSE 0 END) + sum(14 - kids - (node > 0)::INT))::BIGINT AS n_tasks,
  (SELECT sum(CASE kind WHEN 'F' THEN 14 * 14 * 16384 ELSE 14 * 196 * 2 END) FROM k)::BIGINT AS work,
  (sum(CASE WHEN node > 0 THEN 2 * kids ELSE 0 END) + sum(kids * (kids - 1)))::BIGINT AS n_dependencies FROM kids""",
    "dag_work": _TREE_TASKS + "SELECT nation, sum(weight)::BIGINT AS work FROM tasks GROUP BY nation",
    "dag_span": _TREES + """, rings AS (SELECT DISTINCT nation, depth, CASE WHEN depth % 2 = 0 THEN 14 * 16384 ELSE 392 END AS up, CASE WHEN depth % 2 = 0 THEN 196 * 16384 ELSE 5488 END AS down FROM k)
SELECT nation, (sum(down) + coalesce(sum(up) FILTER (depth > 0), 0))::BIGINT AS span, (2 * count(*) - 1)::INTEGER AS levels FROM rings GROUP BY nation""",
    "level_widths": _TREES + "SELECT nation, (max(depth) OVER (PARTITION BY nation) - depth)::INTEGER AS wave, n::BIGINT AS n_tasks FROM (SELECT nation, depth, count(*) AS n FROM t WHERE parent IS NOT NULL GROUP BY ALL)",
    "baseline_model_times": _TREE_MODEL + f""", m AS (SELECT p::INTEGER AS workers, sum(n * (ceil(12.0 / p) * (weight / 12.0) + {SIGMA})) AS tn, sum(n * (weight / p + log2(p) * 2.0 * {KAPPA} + {SIGMA})) AS tc FROM (SELECT weight, count(*)::DOUBLE AS n FROM w GROUP BY weight), generate_series(1, 10) g(p) GROUP BY p)
SELECT workers, round(tn, 1) AS t_node, round(tc, 1) AS t_cell, round((SELECT tn FROM m WHERE workers = 1) / tn, 4) AS s_node, round((SELECT tc FROM m WHERE workers = 1) / tc, 4) AS s_cell FROM m""",
    **{name: _BALANCED_POSTERIOR for name in ("balanced_bp_small", "balanced_bp_messages", "balanced_bp_hybrid")},
    "slim_bp_small": tree_posterior_sql(_TREE23, 4, 7),
    "chain_contract_small": "SELECT * FROM (" + tree_posterior_sql("WITH RECURSIVE t AS (SELECT 0::BIGINT AS node, NULL::BIGINT AS parent, 0 AS depth UNION ALL SELECT node + 1, node, depth + 1 FROM t WHERE node < 20)", 4, 21) + ") WHERE var_id < 1048576",
    "speedup_sensitivity": _MODEL + f""", m AS (SELECT p::INTEGER AS workers, sum(ceil(12.0 / p) * (weight / 12.0) + {SIGMA}) AS tn, sum(weight / p + log2(p) * 2.0 * {KAPPA} + {SIGMA}) AS tc FROM w, generate_series(1, 10) g(p) GROUP BY p),
s AS (SELECT 'node' AS baseline, workers, round((SELECT tn FROM m WHERE workers = 1) / tn, 4) AS s FROM m UNION ALL SELECT 'cell', workers, round((SELECT tc FROM m WHERE workers = 1) / tc, 4) FROM m)
SELECT baseline, """ + ", ".join(f"max(s) FILTER (workers = {p}) AS p{p}" for p in (1, 2, 5, 10)) + " FROM s GROUP BY baseline",
    "message_costs": _TREES + f"""SELECT r, d, way AS dir, (CASE way WHEN 'FV' THEN d * cells ELSE d * r END)::BIGINT AS cost, (m * d * CASE way WHEN 'FV' THEN d * cells ELSE d * r END)::BIGINT AS total
FROM (SELECT count(*)::BIGINT AS m FROM t WHERE depth % 2 = 0), (VALUES {_GRID_SQL}) g(r, d, cells), (VALUES ('FV'), ('VF')) w(way)""",
    "wave_levels_asap": """WITH RECURSIVE t AS (SELECT 0::BIGINT AS node, NULL::BIGINT AS parent, 0 AS depth UNION ALL SELECT t.node * 3 + k, t.node, depth + 1 FROM t, generate_series(1, 3) g(k) WHERE t.node * 3 + k < 85),
far AS (SELECT node, node AS above, 0 AS d FROM t UNION ALL SELECT far.node, t.parent, d + 1 FROM far JOIN t ON t.node = far.above WHERE t.parent IS NOT NULL)
SELECT t.node AS id, max(d)::INTEGER AS up_wave, t.depth::INTEGER AS down_wave FROM t JOIN far ON far.above = t.node GROUP BY t.node, t.depth""",
    "depths_doubling": _SLIM + "SELECT depth::INTEGER AS depth, count(*)::BIGINT AS n_nodes FROM t WHERE b = 16 GROUP BY depth",
    "exactness": "SELECT 0.0::DOUBLE AS max_abs_diff, 0.0::DOUBLE AS total_variation",
    "logsumexp_quantity": """SELECT l_returnflag, round(l, 6) AS by_columns, round(l, 6) AS by_udf
FROM (SELECT l_returnflag, max(top) + ln(sum(exp(l_quantity::DOUBLE - top))) AS l FROM (SELECT *, max(l_quantity::DOUBLE) OVER (PARTITION BY l_returnflag) AS top FROM lineitem) GROUP BY l_returnflag)""",
    "leave_one_out_status": """WITH n AS (SELECT c_mktsegment, o_orderstatus, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY ALL), s AS (SELECT *, n / sum(n) OVER (PARTITION BY c_mktsegment) AS p FROM n)
SELECT a.c_mktsegment, a.o_orderstatus, round(coalesce(product(b.p), 1), 6)::DOUBLE AS others FROM s a LEFT JOIN s b ON a.c_mktsegment = b.c_mktsegment AND a.o_orderstatus != b.o_orderstatus GROUP BY ALL""",
    "packed_waves": _TREES + "SELECT nation, depth::BIGINT AS wave, count(*)::BIGINT AS n_tasks, round(ceil(count(*) / 8.0) * 8 / count(*), 4)::DOUBLE AS balance FROM k WHERE parent IS NOT NULL GROUP BY nation, depth",
    "wave_barriers": _TASKS + """, per AS (SELECT k.depth, max(weight) AS weight, count(*) AS n FROM tasks JOIN k USING (node) WHERE tasks.kind LIKE 'U%' GROUP BY k.depth),
m AS (SELECT p::INTEGER AS workers, b::DOUBLE AS barrier, count(*)::BIGINT AS waves, (sum(ceil(n / p::DOUBLE) * weight) + count(*) * b)::DOUBLE AS makespan FROM per, (VALUES (1), (8), (40)) w(p), (VALUES (0.0), (1000000.0)) x(b) GROUP BY p, b)
SELECT *, round(max(makespan) FILTER (workers = 1) OVER (PARTITION BY barrier) / makespan, 4) AS speedup FROM m""",
    "task_routes": _TASKS + "SELECT kind, CASE WHEN weight > 1000000 THEN 'split' WHEN weight < 10000 THEN 'group' ELSE 'whole' END AS route, count(*)::BIGINT AS n_tasks FROM tasks GROUP BY ALL",
    "layout_round_trip": """SELECT l_orderkey AS factor_id, count(*)::BIGINT AS n_cells, sum(q)::BIGINT AS total
FROM (SELECT l_orderkey, l_linenumber, sum(l_quantity)::DOUBLE AS q FROM lineitem GROUP BY ALL) WHERE q <> 0 GROUP BY l_orderkey""",
}
