"""Checks, components, roots, orientation, skeletons and levels of factor graphs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model.graph import FactorGraph
from ..sources.io import cut

NODE = ["graph_id", "kind", "id"]


def node_edges(g: FactorGraph) -> DataFrame:
    """Undirected edges between nodes: a and b are structs of kind ('F', 'V') and id."""
    return g.edges.select("graph_id", F.struct(F.lit("F").alias("kind"), F.col("factor_id").alias("id")).alias("a"), F.struct(F.lit("V").alias("kind"), F.col("var_id").alias("id")).alias("b"))


def nodes(g: FactorGraph) -> DataFrame:
    return g.factors.select("graph_id", F.lit("F").alias("kind"), F.col("factor_id").alias("id")).unionByName(g.variables.select("graph_id", F.lit("V").alias("kind"), F.col("var_id").alias("id")))


def validate(g: FactorGraph) -> DataFrame:
    """Problems found: graph_id, factor_id, problem. No row: the graph is well formed."""
    unknown = g.factors.select("graph_id", "factor_id", F.explode("scope").alias("var_id")).join(g.variables, ["graph_id", "var_id"], "left_anti").select("graph_id", "factor_id", F.lit("unknown variable").alias("problem"))
    twice = g.factors.where(F.size("scope") != F.size(F.array_distinct("scope"))).select("graph_id", "factor_id", F.lit("repeated variable").alias("problem"))
    outside = g.cells.join(g.factors.select("graph_id", "factor_id", "n_cells"), ["graph_id", "factor_id"], "left").where("n_cells is null or cell < 0 or cell >= n_cells").select("graph_id", "factor_id", F.lit("cell outside table").alias("problem"))
    negative = g.cells.where("value < 0").select("graph_id", "factor_id", F.lit("negative value").alias("problem"))
    same = g.factors.groupBy("graph_id", "factor_id").count().where("count > 1").select("graph_id", "factor_id", F.lit("repeated factor").alias("problem"))
    return unknown.unionByName(twice).unionByName(outside).unionByName(negative).unionByName(same).distinct()


def component_labels(edges: DataFrame, all_nodes: DataFrame | None = None) -> DataFrame:
    """edges (graph_id, a, b) of orderable nodes -> graph_id, node, component (the smallest node).

    Each round takes the smallest neighbour label and then jumps to that label's own, so paths halve."""
    both = edges.select("graph_id", F.col("a").alias("node"), F.col("b").alias("other")).unionByName(edges.select("graph_id", F.col("b").alias("node"), F.col("a").alias("other")))
    both = cut(both.distinct(), "edges")
    start = both.select("graph_id", "node") if all_nodes is None else all_nodes.select("graph_id", "node").unionByName(both.select("graph_id", "node"))
    labels = cut(start.distinct().withColumn("component", F.col("node")), "labels")
    while True:
        seen = both.join(labels.select("graph_id", F.col("node").alias("other"), F.col("component").alias("theirs")), ["graph_id", "other"]).groupBy("graph_id", "node").agg(F.min("theirs").alias("theirs"))
        least = labels.join(seen, ["graph_id", "node"], "left").select("graph_id", "node", F.least("component", "theirs").alias("component"), F.col("component").alias("old"))
        jump = least.select("graph_id", F.col("node").alias("component"), F.col("component").alias("further"))
        now = cut(least.join(jump, ["graph_id", "component"]).select("graph_id", "node", F.least("component", "further").alias("component"), "old"), "labels")
        labels = now.drop("old")
        if now.where(F.col("component") != F.col("old")).isEmpty():
            return labels


def components(g: FactorGraph) -> DataFrame:
    everything = nodes(g).select("graph_id", F.struct("kind", "id").alias("node"))
    return component_labels(node_edges(g), everything)


def acyclicity(g: FactorGraph) -> DataFrame:
    """graph_id, n_nodes, n_edges, n_components, is_acyclic: a forest has as many edges as nodes less components."""
    labels = components(g)
    counted = labels.groupBy("graph_id").agg(F.count("*").alias("n_nodes"), F.count_distinct("component").alias("n_components"))
    edges = g.edges.groupBy("graph_id").agg(F.count("*").alias("n_edges"))
    out = counted.join(edges, "graph_id", "left").withColumn("n_edges", F.coalesce("n_edges", F.lit(0).cast("bigint")))
    return out.withColumn("is_acyclic", F.col("n_edges") == F.col("n_nodes") - F.col("n_components"))


def is_acyclic(g: FactorGraph) -> bool:
    return acyclicity(g).where("not is_acyclic").isEmpty()


def choose_root(g: FactorGraph, rule: str = "factor_min_id", query: DataFrame | None = None) -> DataFrame:
    """One root per component: graph_id, kind, id. Rules: factor_min_id (a lone variable is its own root), center, query.

    center peels leaves until two nodes or fewer of a component are left. query takes (graph_id, kind, id) rows and
    gives roots of the other components by factor_min_id."""
    labels = components(g)
    least = labels.groupBy("graph_id", "component").agg(F.min("node").alias("node"))
    if rule == "center":
        edges = cut(node_edges(g), "peel")
        inside = cut(labels, "peel-nodes")
        while True:
            ends = edges.select("graph_id", F.col("a").alias("node")).unionByName(edges.select("graph_id", F.col("b").alias("node")))
            degree = ends.groupBy("graph_id", "node").count()
            size = inside.groupBy("graph_id", "component").agg(F.count("*").alias("n"))
            leaves = inside.join(size.where("n > 2"), ["graph_id", "component"]).join(degree, ["graph_id", "node"], "left").where("coalesce(count, 0) <= 1").select("graph_id", "node")
            leaves = cut(leaves, "leaves")
            if leaves.isEmpty():
                break
            inside = cut(inside.join(leaves, ["graph_id", "node"], "left_anti"), "peel-nodes")
            for end in ("a", "b"):
                edges = edges.join(leaves.withColumnRenamed("node", end), ["graph_id", end], "left_anti").select("graph_id", "a", "b")
            edges = cut(edges, "peel")
        least = inside.groupBy("graph_id", "component").agg(F.min("node").alias("node"))
    if query is not None:
        wanted = query.select("graph_id", F.struct("kind", "id").alias("node")).join(labels, ["graph_id", "node"]).select("graph_id", "component", F.col("node").alias("asked"))
        least = least.join(wanted, ["graph_id", "component"], "left").withColumn("node", F.coalesce("asked", "node"))
    return least.select("graph_id", "node.kind", "node.id")


def orient(g: FactorGraph, roots: DataFrame) -> DataFrame:
    """Rooted nodes by breadth-first rounds: graph_id, kind, id, parent_id, depth; parents are of the other kind.

    One round per level; the driver only learns whether the frontier is empty."""
    pairs = g.edges.select("graph_id", F.col("factor_id"), F.col("var_id"))
    steps = cut(
        pairs.select("graph_id", F.lit("F").alias("kind"), F.col("factor_id").alias("id"), F.lit("V").alias("next_kind"), F.col("var_id").alias("next_id")).unionByName(
            pairs.select("graph_id", F.lit("V").alias("kind"), F.col("var_id").alias("id"), F.lit("F").alias("next_kind"), F.col("factor_id").alias("next_id"))
        ),
        "steps",
    )
    frontier = cut(roots.select("graph_id", "kind", "id", F.lit(None).cast("bigint").alias("parent_id"), F.lit(0).alias("depth")), "frontier")
    found, depth = frontier, 0
    while True:
        depth += 1
        ahead = steps.join(frontier.select("graph_id", "kind", "id", "parent_id"), NODE).where("parent_id is null or next_id != parent_id")
        frontier = cut(ahead.select("graph_id", F.col("next_kind").alias("kind"), F.col("next_id").alias("id"), F.col("id").alias("parent_id"), F.lit(depth).alias("depth")), "frontier")
        if frontier.isEmpty():
            return found
        found = found.unionByName(frontier)


def depths_by_doubling(parents: DataFrame) -> DataFrame:
    """node_id, depth of trees given as (node_id, parent_id): pointer doubling, a round per power of two of the height."""
    now = parents.select("node_id", F.col("parent_id").alias("anc"), F.when(F.col("parent_id").isNull(), 0).otherwise(1).alias("depth"))
    now = cut(now, "doubling")
    while not now.where("anc is not null").isEmpty():
        up = now.select(F.col("node_id").alias("anc"), F.col("anc").alias("further"), F.col("depth").alias("more"))
        now = cut(now.join(up, "anc", "left").select("node_id", F.col("further").alias("anc"), (F.col("depth") + F.coalesce("more", F.lit(0))).alias("depth")), "doubling")
    return now.select("node_id", "depth")


def degrees(g: FactorGraph) -> DataFrame:
    f = g.edges.groupBy("graph_id", F.lit("F").alias("kind"), F.col("factor_id").alias("id")).count()
    v = g.edges.groupBy("graph_id", F.lit("V").alias("kind"), F.col("var_id").alias("id")).count()
    return f.unionByName(v).withColumnRenamed("count", "degree")


def leaves(g: FactorGraph) -> DataFrame:
    return degrees(g).where("degree = 1").select(*NODE)


def skeleton(g: FactorGraph, rooted: DataFrame) -> DataFrame:
    """Nodes with more than one neighbour, with their place in the rooted tree."""
    return rooted.join(degrees(g), NODE).where("degree > 1")


def wave_levels(rooted: DataFrame, rule: str = "depth") -> DataFrame:
    """rooted with up_wave and down_wave. depth: as late as the deepest node of the graph asks; asap: one after the last child."""
    if rule == "depth":
        deepest = rooted.groupBy("graph_id").agg(F.max("depth").alias("height"))
        return rooted.join(deepest, "graph_id").withColumn("up_wave", F.col("height") - F.col("depth")).withColumn("down_wave", F.col("depth")).drop("height")
    now = cut(rooted.withColumn("up_wave", F.lit(0)), "asap")
    while True:
        child = now.where("parent_id is not null").groupBy("graph_id", F.when(F.col("kind") == "F", "V").otherwise("F").alias("kind"), F.col("parent_id").alias("id")).agg((F.max("up_wave") + 1).alias("wave"))
        after = cut(now.withColumnRenamed("up_wave", "old").join(child, NODE, "left").withColumn("up_wave", F.coalesce("wave", F.lit(0))).drop("wave"), "asap")
        if after.where("up_wave != old").isEmpty():
            return after.drop("old").withColumn("down_wave", F.col("depth"))
        now = after.drop("old")
