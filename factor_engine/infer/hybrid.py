"""Task waves with two routes: large tables spread cell by cell, small ones as whole arrays in vectorised batches."""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph.structure import choose_root, orient
from ..model.graph import FactorGraph, whole_tables
from ..sources.io import clustered, cut
from .kernels import stacked_messages
from .messages import EDGE, box_of, factor_wave, inbox_by_factor, with_columns_of
from .wavefront import FACTOR, Waves

BIG_CELLS = 1 << 16


SENT = "graph_id long, factor_id long, var_id long, state long, p double, logz double"


def _kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Factors of one shape, with messages at the same positions and the same targets, are one stacked array."""
    for batch in batches:
        alike: dict[tuple, list[int]] = defaultdict(list)
        rows = batch.select(["cards", "targets", "box"]).to_pylist()
        for i, r in enumerate(rows):
            alike[tuple(r["cards"]), tuple(sorted(t["pos"] for t in r["targets"])), tuple(sorted(k for k, _ in r["box"] or ()))].append(i)
        ids = {n: batch.column(n).to_numpy(zero_copy_only=False) for n in ("graph_id", "factor_id", "logz")}
        vals = batch.column("vals")
        out: dict[str, list[np.ndarray]] = defaultdict(list)
        for (cards, targets, held), at in alike.items():
            table = vals.take(pa.array(at)).flatten().to_numpy().reshape(len(at), *cards)
            boxes = [dict(rows[i]["box"] or ()) for i in at]
            inbox = {k: np.array([b[k] for b in boxes]) for k in held}
            to = [{t["pos"]: t["var_id"] for t in rows[i]["targets"]} for i in at]
            for pos, x in stacked_messages(table, inbox, list(targets)).items():
                total = x.sum(axis=1, keepdims=True)
                with np.errstate(divide="ignore", invalid="ignore"):
                    p, z = x / total, np.log(total[:, 0]) + ids["logz"][at]
                states = cards[pos]
                out["graph_id"].append(np.repeat(ids["graph_id"][at], states))
                out["factor_id"].append(np.repeat(ids["factor_id"][at], states))
                out["var_id"].append(np.repeat(np.array([t[pos] for t in to], np.int64), states))
                out["state"].append(np.tile(np.arange(states), len(at)))
                out["p"].append(p.ravel())
                out["logz"].append(np.repeat(np.where(total[:, 0] > 0, z, np.nan), states))
        if out:
            whole = {n: np.concatenate(v) for n, v in out.items()}
            yield pa.RecordBatch.from_arrays([pa.array(whole[n], from_pandas=n in ("p", "logz")) for n in ("graph_id", "factor_id", "var_id", "state", "p", "logz")], names=["graph_id", "factor_id", "var_id", "state", "p", "logz"])


def kernel_wave(g: FactorGraph, tables: DataFrame, targets: DataFrame, inbox: DataFrame) -> DataFrame:
    """factor_wave for small tables: each factor is one row with its whole array."""
    t = with_columns_of(targets, g.edges, "pos").groupBy("graph_id", "factor_id").agg(F.collect_list(F.struct("var_id", "pos")).alias("targets"))
    work = tables.join(t, ["graph_id", "factor_id"]).join(inbox_by_factor(inbox), ["graph_id", "factor_id"], "left")
    work = work.withColumn("box", box_of(F.col("by_var"), F.col("scope"))).withColumn("logz", F.coalesce("logz", F.lit(0.0)))
    out = work.select("graph_id", "factor_id", "cards", "vals", "targets", "box", "logz").mapInArrow(_kernel, SENT)
    return out.select(*EDGE, F.lit("FV").alias("dir"), "state", "p", "logz")


def routes(g: FactorGraph, big_cells: int = BIG_CELLS) -> DataFrame:
    """graph_id, factor_id, route: cells or block."""
    return g.factors.select("graph_id", "factor_id", F.when(F.col("n_cells") > big_cells, "cells").otherwise("block").alias("route"))


class HybridWaves(Waves):
    def __init__(self, g: FactorGraph, rooted: DataFrame, big_cells: int):
        super().__init__(g, rooted, "node")
        self.big_cells, levels = big_cells, self.levels
        sizes = levels.factors.select("n_cells", "level").groupBy("level").agg(F.max("n_cells").alias("most"), F.min("n_cells").alias("least"))
        self.sizes = {r["level"]: (r["least"], r["most"]) for r in sizes.collect()}  # one row per level
        small = levels.factors.where(F.col("n_cells") <= big_cells)
        part = FactorGraph(levels.variables, small, levels.edges, levels.cells.join(small.select(*FACTOR), FACTOR, "left_semi"))
        self.tables = clustered(whole_tables(part).join(small.select(*FACTOR, "level", "band"), FACTOR), FACTOR, "tables", "band")

    def from_factors(self, level: int, targets: DataFrame, inbox: DataFrame) -> DataFrame:
        """Large tables cell by cell, small ones as whole arrays; a level with tables of one kind takes one route."""
        least, most = self.sizes[level]
        g, sent = self.levels.view(level), []
        if most > self.big_cells:
            big = g.factors.where(F.col("n_cells") > self.big_cells).select(*FACTOR)
            sent.append(factor_wave(g, targets.join(big, FACTOR, "left_semi"), inbox.join(big, FACTOR, "left_semi"), "node"))
        if least <= self.big_cells:
            sent.append(kernel_wave(g, self.levels.only(self.tables, level), targets, inbox))
        return sent[0] if len(sent) == 1 else sent[0].unionByName(sent[1])


def bp_hybrid(g: FactorGraph, big_cells: int = BIG_CELLS) -> tuple[DataFrame, DataFrame]:
    """Messages and roots as bp_wavefront gives them."""
    roots = cut(choose_root(g), "roots")
    waves = HybridWaves(g, cut(orient(g, roots), "rooted"), big_cells)
    waves.upward()
    waves.downward()
    return waves.messages.all(), roots
