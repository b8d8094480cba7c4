"""Propagation on large trees in waves: all ready nodes of a level at once, up to the roots and down again.

Before the first wave the graph is written by level: the edges and tables of factors at one depth share a folder, and
cells are bucketed by factor. A wave reads the folder of its level and the messages of the neighbouring levels, no
others, so every table is read once on the way up and once on the way down, and the plan of a wave has the same size
whatever the height of the tree.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..graph.structure import choose_root, orient
from ..model.graph import FactorGraph
from ..sources.io import clustered, cut, new_path
from .marginals import log_partition, variable_marginals
from .messages import EDGE, factor_wave, variable_wave

CUT_EVERY = 4
MOST_FOLDERS = 1000
FACTOR = ["graph_id", "factor_id"]
MESSAGES = "graph_id long, factor_id long, var_id long, dir string, state long, p double, logz double"


def tree_edges(rooted: DataFrame) -> DataFrame:
    """EDGE columns, child ('F' or 'V': the end away from the root), depth of the child."""
    f = rooted.where("kind = 'F' and parent_id is not null").select("graph_id", F.col("id").alias("factor_id"), F.col("parent_id").alias("var_id"), F.lit("F").alias("child"), "depth")
    v = rooted.where("kind = 'V' and parent_id is not null").select("graph_id", F.col("parent_id").alias("factor_id"), F.col("id").alias("var_id"), F.lit("V").alias("child"), "depth")
    return f.unionByName(v)


class Levels:
    """A rooted graph written by the depth of its factors; `band` counts folders, several depths each in very high trees."""

    def __init__(self, g: FactorGraph, rooted: DataFrame):
        self.variables = g.variables
        self.spark: SparkSession = g.edges.sparkSession
        placed = tree_edges(rooted).withColumn("level", F.col("depth") - F.when(F.col("child") == "V", 1).otherwise(0))
        placed = cut(placed.join(g.edges, EDGE), "tree-edges")
        # One row per level and kind of child comes to the driver.
        self.kinds = {(r["depth"], r["child"]) for r in placed.select("depth", "child").distinct().collect()}
        self.height = max((depth for depth, _ in self.kinds), default=0)
        self.per_folder = -(-(self.height + 1) // MOST_FOLDERS)
        at = rooted.where("kind = 'F'").select("graph_id", F.col("id").alias("factor_id"), F.col("depth").alias("level"))
        self.edges = clustered(self._banded(placed), FACTOR, "edges", "band")
        self.factors = clustered(self._banded(g.factors.join(at, FACTOR)), FACTOR, "factors", "band")
        self.cells = clustered(self._banded(g.cells.join(at, FACTOR)), FACTOR, "cells", "band")

    def _banded(self, df: DataFrame) -> DataFrame:
        return df.withColumn("band", F.expr(f"level div {self.per_folder}").cast("int"))

    def only(self, df: DataFrame, level: int) -> DataFrame:
        """The rows of one level: a folder, and within it the level where folders hold several."""
        rows = df.where(F.col("band") == level // self.per_folder)
        return (rows if self.per_folder == 1 else rows.where(F.col("level") == level)).drop("band", "level")

    def view(self, level: int) -> FactorGraph:
        """The factors of one level with all their edges and cells."""
        return FactorGraph(self.variables, self.only(self.factors, level), self.only(self.edges, level), self.only(self.cells, level))


class Messages:
    """Messages in folders by sweep (up, down) and depth of the edge's child; each is written once."""

    def __init__(self, spark: SparkSession):
        self.spark, self.path = spark, new_path(spark, "messages")
        self.held: set[tuple[str, int]] = set()

    def add(self, rows: DataFrame, sweep: str, depth: int) -> None:
        rows.write.mode("append").parquet(f"{self.path}/sweep={sweep}/depth={depth}")
        self.held.add((sweep, depth))

    def at(self, *places: tuple[str, int]) -> DataFrame:
        paths = [f"{self.path}/sweep={sweep}/depth={depth}" for sweep, depth in places if (sweep, depth) in self.held]
        return self.spark.read.schema(MESSAGES).parquet(*paths) if paths else self.spark.createDataFrame([], MESSAGES)

    def all(self) -> DataFrame:
        if not self.held:
            return self.spark.createDataFrame([], MESSAGES)
        columns = [f.split()[0] for f in MESSAGES.split(", ")]
        return self.spark.read.schema(f"{MESSAGES}, sweep string, depth int").parquet(self.path).select(*columns)


class Waves:
    """The two sweeps, wave by wave."""

    def __init__(self, g: FactorGraph, rooted: DataFrame, granularity: str):
        self.levels, self.granularity = Levels(g, rooted), granularity
        self.messages, self.height = Messages(self.levels.spark), self.levels.height

    def targets(self, depth: int, child: str) -> DataFrame:
        """Edges whose child is of the given kind, at the given depth."""
        level = depth - (child == "V")
        return self.levels.only(self.levels.edges, level).where((F.col("depth") == depth) & (F.col("child") == child)).select(*EDGE, "pos", "card")

    def inbox(self, depth: int, upward: bool, direction: str) -> DataFrame:
        """All that the senders of a wave have received in one direction: from the levels next to theirs."""
        places = [("up", depth + 1)] if upward else [("up", depth), ("down", depth - 1)]
        return self.messages.at(*places).where(F.col("dir") == direction)

    def from_factors(self, level: int, targets: DataFrame, inbox: DataFrame) -> DataFrame:
        return factor_wave(self.levels.view(level), targets, inbox, self.granularity)

    def wave(self, depth: int, upward: bool, sender: str, targets: DataFrame | None = None) -> DataFrame | None:
        """Messages of the senders of one kind along the edges whose child is at `depth`: the child sends, or its parent."""
        child = sender if upward else ("V" if sender == "F" else "F")
        if (depth, child) not in self.levels.kinds:
            return None
        targets = self.targets(depth, child) if targets is None else targets
        level = depth - (child == "V")  # of the factors at these edges
        if sender == "F":
            return self.from_factors(level, targets, self.inbox(depth, upward, "VF"))
        return variable_wave(self.levels.view(level), targets, self.inbox(depth, upward, "FV"))

    def step(self, depth: int, upward: bool) -> None:
        sent = [w for w in (self.wave(depth, upward, "F"), self.wave(depth, upward, "V")) if w is not None]
        if sent:
            self.messages.add(sent[0] if len(sent) == 1 else sent[0].unionByName(sent[1]), "up" if upward else "down", depth)

    def upward(self) -> None:
        for depth in range(self.height, 0, -1):
            self.step(depth, True)

    def downward(self) -> None:
        for depth in range(1, self.height + 1):
            self.step(depth, False)


def bp_wavefront(g: FactorGraph, roots: DataFrame | None = None, granularity: str = "node") -> tuple[DataFrame, DataFrame]:
    """All messages of a forest, two per edge, and the roots used. granularity: node or edge (one target per row)."""
    roots = cut(choose_root(g) if roots is None else roots, "roots")
    waves = Waves(g, cut(orient(g, roots), "rooted"), granularity)
    waves.upward()
    waves.downward()
    return waves.messages.all(), roots


def posterior(g: FactorGraph, granularity: str = "node") -> tuple[DataFrame, DataFrame]:
    """Variable marginals and log partition constants."""
    messages, roots = bp_wavefront(g, granularity=granularity)
    return variable_marginals(g, messages), log_partition(g, messages, roots)


def marginal_of(g: FactorGraph, query: DataFrame) -> DataFrame:
    """Marginals of the queried variables (graph_id, var_id), at most one per component: only messages towards them."""
    roots = cut(choose_root(g, query=query.select("graph_id", F.lit("V").alias("kind"), F.col("var_id").alias("id"))), "roots")
    waves = Waves(g, cut(orient(g, roots), "rooted"), "edge")
    waves.upward()
    messages = waves.messages.all()
    return variable_marginals(g, messages).join(query.select("graph_id", "var_id"), ["graph_id", "var_id"], "left_semi")


def message_counts(messages: DataFrame) -> DataFrame:
    return messages.select(*EDGE, "dir").distinct().groupBy("graph_id", "dir").agg(F.count("*").alias("n_messages"))


def affected_by(rooted: DataFrame, changed: DataFrame) -> DataFrame:
    """Messages that a change at variables (graph_id, var_id) can alter: those that lead away from some changed one.

    With the tree rooted: upward messages from ancestors-or-self of a change, and all downward messages whose sender sees
    a change above or beside. Counts per subtree decide both."""
    edges = tree_edges(rooted)
    now = changed.select("graph_id", F.lit("V").alias("kind"), F.col("var_id").alias("id")).distinct()
    total = now.groupBy("graph_id").agg(F.count("*").alias("total"))
    below = rooted.join(now.withColumn("one", F.lit(1)), ["graph_id", "kind", "id"], "left").select("graph_id", "kind", "id", "parent_id", "depth", F.coalesce("one", F.lit(0)).alias("inside"))
    below = cut(below, "subtree-counts")
    height = below.agg(F.max("depth")).first()[0] or 0
    for depth in range(height, 0, -1):
        gain = below.where(F.col("depth") == depth).groupBy("graph_id", F.when(F.col("kind") == "F", "V").otherwise("F").alias("kind"), F.col("parent_id").alias("id")).agg(F.sum("inside").alias("gain"))
        below = below.join(gain.withColumn("depth", F.lit(depth - 1)), ["graph_id", "kind", "id", "depth"], "left").select("graph_id", "kind", "id", "parent_id", "depth", (F.col("inside") + F.coalesce("gain", F.lit(0))).alias("inside"))
        if depth % CUT_EVERY == 0:
            below = cut(below, "subtree-counts")
    child = below.select("graph_id", F.col("kind").alias("child"), F.when(F.col("kind") == "F", F.col("id")).otherwise(F.col("parent_id")).alias("factor_id"), F.when(F.col("kind") == "F", F.col("parent_id")).otherwise(F.col("id")).alias("var_id"), "inside")
    counted = edges.join(child, [*EDGE, "child"]).join(total, "graph_id")
    up = counted.where("inside > 0").select(*EDGE, F.when(F.col("child") == "F", "FV").otherwise("VF").alias("dir"))
    down = counted.where("inside < total").select(*EDGE, F.when(F.col("child") == "F", "VF").otherwise("FV").alias("dir"))
    return up.unionByName(down)


def bp_delta(g: FactorGraph, messages: DataFrame, changed: DataFrame, roots: DataFrame) -> DataFrame:
    """Messages after a change of evidence or unary tables at `changed` variables; g holds the new tables.

    Messages that no change can reach stay as they are; the others are sent again, wave by wave."""
    rooted = cut(orient(g, roots), "rooted")
    stale = cut(affected_by(rooted, changed), "stale")
    waves = Waves(g, rooted, "edge")
    placed = tree_edges(rooted).withColumn("dir", F.explode(F.array(F.lit("FV"), F.lit("VF"))))
    placed = placed.withColumn("sweep", F.when((F.col("child") == "F") == (F.col("dir") == "FV"), "up").otherwise("down"))
    kept = messages.join(stale, [*EDGE, "dir"], "left_anti").join(placed.select(*EDGE, "dir", "sweep", "depth"), [*EDGE, "dir"])
    kept.select(*EDGE, "dir", "state", "p", "logz", "sweep", "depth").write.partitionBy("sweep", "depth").parquet(waves.messages.path)
    waves.messages.held = {(r["sweep"], r["depth"]) for r in kept.select("sweep", "depth").distinct().collect()}
    due = {(r["sweep"], r["depth"], r["child"]) for r in placed.join(stale, [*EDGE, "dir"], "left_semi").select("sweep", "depth", "child").distinct().collect()}
    for upward in (True, False):
        sweep = "up" if upward else "down"
        for depth in range(waves.height, 0, -1) if upward else range(1, waves.height + 1):
            for sender in "FV":
                child = sender if upward else ("V" if sender == "F" else "F")
                if (sweep, depth, child) in due:
                    direction = "FV" if sender == "F" else "VF"
                    targets = waves.targets(depth, child).join(stale.where(F.col("dir") == direction), EDGE, "left_semi")
                    waves.messages.add(waves.wave(depth, upward, sender, targets), sweep, depth)
    return waves.messages.all()
