"""Bounded training samples and models fitted in one task."""

from __future__ import annotations

import pickle
from collections.abc import Callable, Iterator
from typing import Any

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .base import row_mark

FIT_BYTES = 128 << 20  # text that one fitting task may hold


def fold(modulus: int) -> Column:
    """The fold of a row: CRC-32 of its doc_id as text, modulo `modulus`. A null doc_id counts as empty text."""
    return F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))) % modulus


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, modulus: int, held_out: int, rows: int, most_bytes: int = FIT_BYTES) -> DataFrame:
    """Up to `rows` labelled rows, and `most_bytes` bytes of text, outside the held-out fold: label, rank, text.

    Chosen in order of a hash of doc_id. Ids and lengths are chosen first, so only the chosen texts move. Rows with a null
    label or text, and texts longer than a 64th of `most_bytes`, are left out; of several labels of one doc_id the largest
    counts, of several texts the one of the smallest hash."""
    marked = labels.select("doc_id", F.col(label).cast("int").alias("label")).where("label is not null and doc_id is not null").groupBy("doc_id").agg(F.max("label").alias("label"))
    marked = marked.where(fold(modulus) != held_out).withColumn("rank", F.xxhash64(F.col("doc_id"), F.lit(11)))
    known = docs.where("text is not null").groupBy("doc_id").agg(F.min(F.struct(F.xxhash64("text").alias("mark"), F.octet_length("text").cast("long").alias("bytes"))).alias("one"))
    first = marked.join(known, "doc_id").where(F.col("one.bytes") <= most_bytes // 64).orderBy("rank", "doc_id").limit(rows)
    # At most `rows` rows stand in this one window.
    so_far = F.sum("one.bytes").over(Window.partitionBy(F.lit(0)).orderBy("rank", "doc_id"))
    chosen = first.withColumn("so_far", so_far).where(F.col("so_far") <= most_bytes).select("doc_id", "label", "rank", F.col("one.mark").alias("mark"))
    texts = docs.where("text is not null").select("doc_id", "text", row_mark().alias("mark"))
    return texts.join(F.broadcast(chosen), ["doc_id", "mark"]).groupBy("doc_id", "label", "rank").agg(F.min("text").alias("text")).select("label", "rank", "text")


def fit_in_one_task(sample: DataFrame, fit: Callable[[pa.Table], Any]) -> Any:
    """fit(table of the whole sample in rank order) run on an executor; its result comes back to the driver."""

    none = pa.schema([("label", pa.int32()), ("rank", pa.int64()), ("text", pa.string())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = list(batches)
        model = fit(pa.Table.from_batches(held, held[0].schema if held else none).sort_by("rank"))
        yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(model)], pa.binary())], names=["model"])

    made = sample.repartition(1).mapInArrow(run, "model binary").first()
    return pickle.loads(made["model"]) if made else fit(none.empty_table())  # an empty sample may have no task
