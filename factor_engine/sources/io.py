"""Readers and writers: given tables, factor graphs, edge lists, recipes."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model.graph import FactorGraph, build_graph


def read_table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """One of the given tables; only the named columns are read."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def shared_folder(spark: SparkSession) -> str:
    """The folder all executors share, from spark.checkpoint.dir. In local mode one is made if none is named."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        named = tempfile.mkdtemp(prefix="factor-engine-")
        spark.conf.set("spark.checkpoint.dir", named)
    return named.rstrip("/")


def new_path(spark: SparkSession, label: str) -> str:
    return f"{shared_folder(spark)}/tables/{label}-{uuid.uuid4().hex}"


def cut(df: DataFrame, label: str = "cut") -> DataFrame:
    """df written to the shared checkpoint folder and read again: short lineage that survives lost executors."""
    path = new_path(df.sparkSession, label)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def clustered(df: DataFrame, keys: list[str], label: str, by: str | None = None) -> DataFrame:
    """df written once, bucketed by keys and in a folder per value of `by`: later joins and aggregates on the keys don't
    move it, and a filter on `by` reads that folder only."""
    spark = df.sparkSession
    path = new_path(spark, label)
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    writer = df.repartition(parts, *keys).write.format("parquet").option("path", path).bucketBy(parts, *keys)
    name = f"{label}_{uuid.uuid4().hex}".replace("-", "_")
    (writer.partitionBy(by) if by else writer).saveAsTable(name)
    return spark.table(name)


def write_graph(g: FactorGraph, path: str, level: DataFrame | None = None) -> None:
    """The graph's tables as Parquet; cells partitioned by `level` (graph_id, factor_id, level) if given."""
    g.variables.write.mode("overwrite").parquet(f"{path}/variables")
    g.factors.select("graph_id", "factor_id", "scope").write.mode("overwrite").parquet(f"{path}/factors")
    if level is None:
        g.cells.write.mode("overwrite").parquet(f"{path}/cells")
    else:
        g.cells.join(level, ["graph_id", "factor_id"]).write.mode("overwrite").partitionBy("level").parquet(f"{path}/cells")


def read_graph(spark: SparkSession, path: str) -> FactorGraph:
    cells = spark.read.parquet(f"{path}/cells").select("graph_id", "factor_id", "cell", "value")
    return build_graph(spark.read.parquet(f"{path}/variables"), spark.read.parquet(f"{path}/factors"), cells)


def read_edge_list(spark: SparkSession, path: str) -> DataFrame:
    """Text lines `child parent` -> rooted rows (node_id, parent_id); an empty parent is the root."""
    parts = F.split(F.trim("value"), r"\s+")
    rows = spark.read.text(path).where(F.length(F.trim("value")) > 0)
    return rows.select(F.get(parts, F.lit(0)).cast("bigint").alias("node_id"), F.get(parts, F.lit(1)).cast("bigint").alias("parent_id"))


RECIPE = "recipe_id string, family string, n long, c int, b int, h int, c_max int, seed int, r int, d int"


def read_recipes(spark: SparkSession, path: str) -> DataFrame:
    """Skeleton recipes from CSV with a header, or from JSON lines."""
    if os.path.splitext(path)[1] == ".json":
        return spark.read.schema(RECIPE).json(path)
    return spark.read.schema(RECIPE).csv(path, header=True)
