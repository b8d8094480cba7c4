"""Quality classifier: logistic regression on hashed word 1- and 2-grams, fitted by follow-the-regularised-leader.

Tokens are runs of letters and digits and runs of one repeated sign, with A-Z folded. A feature's value is its share of
the document's grams times SCALE, so a score is a mean of weights: one sparse dot product per document.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .base import whole_text
from .tokens import U64, Spans, expand, grams, mix, pieces, tokens
from .training import fit_in_one_task, fold, labelled_sample

BITS = 18
SCALE = 30.0
TRAIN_ROWS = 10_000
EPOCHS = 4
ALPHA, BETA, L1, L2 = 0.3, 1.0, 1e-4, 1e-3
FOLDS, HELD_OUT = 4, 2
THRESHOLD = 0.7


def features(t: Spans) -> tuple[np.ndarray, np.ndarray]:
    """Feature numbers of all rows, and where each row's begin."""
    h, n = t.hashes(), t.counts
    pairs = grams(h, 2)
    many = np.maximum(n - 1, 0)
    where = expand(t.first[:-1], many)
    row = np.concatenate([np.repeat(np.arange(len(n)), n), np.repeat(np.arange(len(n)), many)])
    code = np.concatenate([mix(h + U64(21)), mix(pairs[where] + U64(22)) if len(where) else np.zeros(0, U64)])
    order = np.argsort(row, kind="stable")
    count = n + many
    return (code[order] >> U64(64 - BITS)).astype(np.int32), np.cumsum(count) - count


def fit_ftrl(table: pa.Table) -> dict:
    """Weights and bias; without both labels in the sample the bias is the prior's and all weights are 0."""
    size = 1 << BITS
    z, n, weight = np.zeros(size + 1), np.zeros(size + 1), np.zeros(size + 1)
    label = table.column("label").to_numpy()
    examples = []
    for batch in pieces(table.select(["text"]).to_batches()):
        idx, start = features(tokens(batch.column("text")))
        for a, b in zip(start, np.append(start[1:], len(idx)), strict=True):
            f, c = np.unique(idx[a:b], return_counts=True)
            examples.append((np.append(f, size), np.append(c * (SCALE / max(1, b - a)), 1.0)))
    if len(label) == 0 or label.min() == label.max():
        prior = (label.sum() + 1) / (len(label) + 2)
        return {"weight": weight[:size].astype(np.float32), "bias": float(np.log(prior / (1 - prior)))}
    for _ in range(EPOCHS):
        for (f, x), y in zip(examples, label, strict=True):
            zf, nf = z[f], n[f]
            root = np.sqrt(nf)
            w = np.where(np.abs(zf) <= L1, 0.0, -(zf - np.sign(zf) * L1) / ((BETA + root) / ALPHA + L2))
            g = (1 / (1 + np.exp(-np.clip(w @ x, -35, 35))) - y) * x
            grown = nf + g * g
            z[f] = zf + g - (np.sqrt(grown) - root) / ALPHA * w
            n[f] = grown
    weight = np.where(np.abs(z) <= L1, 0.0, -(z - np.sign(z) * L1) / ((BETA + np.sqrt(n)) / ALPHA + L2))
    return {"weight": weight[:size].astype(np.float32), "bias": float(weight[size])}


def row_sums(values: np.ndarray, start: np.ndarray) -> np.ndarray:
    total = np.concatenate([[0.0], np.cumsum(values, dtype=np.float64)])
    return total[np.append(start[1:], len(values))] - total[start]


def _score(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        for batch in pieces(batches):
            idx, start = features(tokens(batch.column("text")))
            count = np.diff(np.append(start, len(idx)))
            logit = model["bias"] + row_sums(model["weight"][idx], start) * SCALE / np.maximum(1, count)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(1 / (1 + np.exp(-np.clip(logit, -35, 35))))], names=["doc_id", "score"])

    return run


def score_quality(docs: DataFrame, labels: DataFrame, train_rows: int = TRAIN_ROWS) -> DataFrame:
    """One row per row of docs: doc_id, held_out, score (0 to 1; higher: quality 1 likelier), predicted (1 from 0.7 on).

    Fitted on at most train_rows labelled rows outside the held-out fold, chosen by a hash of doc_id, each with its
    whole text. Only the text is an input of the score. Empty or null text scores the bias. Without usable labels the
    score is the prior of one half."""
    model = fit_in_one_task(labelled_sample(docs, labels, "quality", FOLDS, HELD_OUT, train_rows), fit_ftrl)
    shared = docs.sparkSession.sparkContext.broadcast(model)
    scored = docs.select("doc_id", whole_text().alias("text")).mapInArrow(_score(shared), "doc_id long, score double")
    return scored.select("doc_id", (fold(FOLDS) == HELD_OUT).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
