"""What the operators share: written intermediates, sorted pieces and null-safe joins."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share; a temporary one only in local mode where the session names none."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        named = tempfile.mkdtemp(prefix="factor-engine-")
        spark.conf.set("spark.checkpoint.dir", named)
    return named.rstrip("/")


def materialise(df: DataFrame, label: str) -> DataFrame:
    """Write df as Parquet to the shared folder and read it again: cuts the lineage, survives lost executors.

    The folder is the cluster's checkpoint folder and is cleaned with it."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/tables/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def documents_of(spark: SparkSession, sf_dir: str, *columns: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet").select(*columns)


def whole_text(name: str = "text") -> Column:
    return F.coalesce(F.col(name), F.lit(""))


def row_mark(name: str = "text") -> Column:
    """Tells rows of one doc_id but of different texts apart."""
    return F.xxhash64(whole_text(name))


def same(left: Column, right: Column) -> Column:
    return left.eqNullSafe(right)


def same_row(a: DataFrame, b: DataFrame, *names: str) -> Column:
    cond = None
    for n in names:
        c = same(a[n], b[n])
        cond = c if cond is None else cond & c
    return cond


def sorted_pieces(df: DataFrame, *order: Column, label: str) -> DataFrame:
    """df dealt by ranges of the order into pieces, written with the piece's number in `piece`.

    Equal sort keys share a piece. The number is stored, so a recomputed task can't renumber rows."""
    return materialise(df.repartitionByRange(*order).withColumn("piece", F.spark_partition_id()), label)


def chosen(values: list, index: Column, kind: str) -> Column:
    """values[index] for a short driver-side list, as an expression."""
    return F.element_at(F.array(*[F.lit(v).cast(kind) for v in values]), (index + 1).cast("int"))


HOT_ROWS, HOT_KEYS = 10_000, 10_000


def spread_join(big: DataFrame, small: DataFrame, keys: list[str], by: tuple[str, ...], n: str = "n", counted: tuple[int, int] | None = None) -> DataFrame:
    """big joined with small (materialised, one row per key; n counts the key's rows in big), without hot tasks.

    A key of more than HOT_ROWS rows, and of more than a part in HOT_KEYS of all rows, is dealt over several tasks by a
    hash of the columns `by`; at most HOT_KEYS keys can be so large, so their list is broadcast. counted: the sum and
    the maximum of n, if known."""
    total, most = counted or small.agg(F.sum(n), F.max(n)).first()
    limit = max(HOT_ROWS, -(-(total or 0) // HOT_KEYS))
    if (most or 0) <= limit:
        return big.join(small.drop(n), keys)
    parts = F.ceil(F.col(n) / limit).cast("int")
    hot = small.where(F.col(n) > limit).select(*keys, parts.alias("_parts"))
    dealt = big.join(F.broadcast(hot), keys, "left")
    dealt = dealt.withColumn("_part", F.when(F.col("_parts").isNull(), 0).otherwise(F.pmod(F.xxhash64(*by), F.col("_parts")).cast("int"))).drop("_parts")
    copies = small.withColumn("_part", F.explode(F.sequence(F.lit(0), F.when(F.col(n) > limit, parts - 1).otherwise(0)))).drop(n)
    return dealt.join(copies, [*keys, "_part"]).drop("_part")
