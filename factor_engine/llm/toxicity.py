"""Toxic spans by a linear-chain conditional random field.

A chain is a line; its tokens are plain or toxic. A token's features are its word and its first 4, 5 and 6 bytes. The field is
fitted on tokens labelled by the documents' labels: a word or beginning is a marker if it is far more frequent in toxic
than in other training documents, and tokens with a marker in toxic documents are the toxic ones. Forward and backward passes give each token's
marginal; a document's score is a logistic function of the expected number of toxic tokens.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .base import whole_text
from .tokens import U64, FOLD, KIND, Spans, _bounded, mix, pieces, text_bytes
from .training import fit_in_one_task, fold, labelled_sample

BITS = 18
HEADS = (4, 5, 6)
TRAIN_ROWS = 8_000
EPOCHS, LINES_PER_STEP, RATE = 3, 4096, 0.5
MARKER_ODDS, MARKER_TEST = 3.5, 16.0
FOLDS, HELD_OUT = 5, 0
THRESHOLD = 0.5
DOUBT = 0.3  # tokens with a smaller marginal don't count towards a document
FIELDS = ("word", *(f"head{n}" for n in HEADS))


def chains(column: pa.Array) -> tuple[Spans, np.ndarray]:
    """Words (letters and digits, A-Z folded) of all rows, and the number of each word's line over all rows."""
    data, offs = text_bytes(column)
    data = FOLD[data]
    w = Spans(data, offs, *_bounded(offs, KIND[data] == 1, np.zeros(len(data), bool)))
    breaks = np.zeros(len(data) + 1, np.int64)
    breaks[1:] = np.cumsum(data == 10)
    return w, breaks[w.starts] + w.rows()


def token_features(w: Spans) -> dict[str, np.ndarray]:
    """64-bit hash of each token for each field."""
    out = {"word": mix(w.hashes() + U64(31))}
    for n in HEADS:
        out[f"head{n}"] = mix(Spans(w.data, w.offs, w.starts, np.minimum(w.ends, w.starts + n)).hashes() + U64(32 + n))
    return out


def slots(hashes: np.ndarray) -> np.ndarray:
    return (hashes >> U64(64 - BITS)).astype(np.int32)


class Layout:
    """Tokens of chains by step: chains by falling length, step t holds the t-th token of those that have one."""

    def __init__(self, line: np.ndarray):
        n = len(line)
        fresh = np.ones(n, bool)
        fresh[1:] = line[1:] != line[:-1]
        start = np.flatnonzero(fresh)
        length = np.diff(np.append(start, n))
        order = np.argsort(-length, kind="stable")
        self.start, self.length = start[order], length[order]
        steps = int(length.max()) if n else 0
        self.active = np.searchsorted(-self.length, -np.arange(steps), "left")  # chains longer than t
        self.first = fresh


def marginals(odds: np.ndarray, lay: Layout, trans: np.ndarray, opening: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Per token: probability of toxic, and the forward and backward ratios (toxic to plain)."""
    gain = np.exp(np.clip(odds, -30, 30))
    t = np.exp(trans)
    ahead, back = np.empty(len(odds)), np.empty(len(odds))
    for step, k in enumerate(lay.active):
        at = lay.start[:k] + step
        if step == 0:
            now = gain[at] * np.exp(opening)
        else:
            now = now[:k]
            now = gain[at] * (t[0, 1] + t[1, 1] * now) / (t[0, 0] + t[1, 0] * now)
        ahead[at] = now
    after = np.zeros(0)
    for step in range(len(lay.active) - 1, -1, -1):
        k = lay.active[step]
        at = lay.start[:k] + step
        now = np.ones(k)
        if len(after):
            m = len(after)
            follow = after * gain[lay.start[:m] + step + 1]
            now[:m] = (t[1, 0] + t[1, 1] * follow) / (t[0, 0] + t[0, 1] * follow)
        back[at] = after = now
    ratio = ahead * back
    return ratio / (1 + ratio), ahead, back


def evidence(p: np.ndarray, row: np.ndarray, rows: int) -> np.ndarray:
    """Log of the expected number of toxic tokens of each row, doubtful ones left out."""
    return np.log(np.bincount(row, weights=np.where(p >= DOUBT, p, 0.0), minlength=rows) + 0.05)


def emission(model: dict, f: dict[str, np.ndarray]) -> np.ndarray:
    return model["bias"] + sum(model[name][f[name]] for name in FIELDS)


def pair_marginals(odds: np.ndarray, lay: Layout, trans: np.ndarray, ahead: np.ndarray, back: np.ndarray) -> np.ndarray:
    """Expected transitions over all neighbours in chains: 2 x 2."""
    right = np.flatnonzero(~lay.first)
    gain = np.exp(np.clip(odds[right], -30, 30)) * back[right]
    t = np.exp(trans)
    table = np.stack([np.full(len(right), t[0, 0]), t[0, 1] * gain, ahead[right - 1] * t[1, 0], ahead[right - 1] * t[1, 1] * gain])
    return (table / table.sum(axis=0)).sum(axis=1).reshape(2, 2)


def markers(word: np.ndarray, row: np.ndarray, label: np.ndarray) -> np.ndarray:
    """Hashes of words that stand in toxic documents far more often than in others; counts are of documents.

    Both the log odds and a likelihood-ratio test against the sample's share of toxic documents must be high."""
    _, once = np.unique(mix(word ^ mix(row.astype(U64))), return_index=True)
    toxic = label[row[once]] == 1
    codes, inverse = np.unique(word[once], return_inverse=True)
    bad = np.bincount(inverse, weights=toxic, minlength=len(codes))
    good = np.bincount(inverse, minlength=len(codes)) - bad
    n_bad, n_good = max(1, (label == 1).sum()), max(1, (label != 1).sum())
    odds = np.log((bad + 0.5) / n_bad) - np.log((good + 0.5) / n_good)
    share = (label == 1).mean()
    all_ = bad + good
    test = 2 * (bad * np.log(np.maximum(bad, 1e-9) / (all_ * share)) + good * np.log(np.maximum(good, 1e-9) / (all_ * (1 - share))))
    return codes[(odds >= MARKER_ODDS) & (test >= MARKER_TEST)]


def fit_field(table: pa.Table) -> dict:
    label = table.column("label").to_numpy()
    size = 1 << BITS
    model = {name: np.zeros(size, np.float32) for name in FIELDS} | {"bias": -2.0, "trans": np.zeros((2, 2)), "opening": -1.0, "slope": 1.0, "shift": 0.0}
    parts, done, lines = [], 0, 0
    for batch in pieces(table.select(["text"]).to_batches()):
        w, line = chains(batch.column("text"))
        f = token_features(w)
        parts.append([w.rows() + done, line + lines, *f.values()])
        done, lines = done + batch.num_rows, lines + (1 + int(line.max()) if len(line) else 0)
    prior = (label.sum() + 1) / (len(label) + 2)
    if not parts or label.min() == label.max():
        return model | {"slope": 0.0, "shift": float(np.log(prior / (1 - prior)))}
    row, line, *fields = (np.concatenate([p.pop(0) for p in parts]) for _ in range(2 + len(FIELDS)))
    marked = np.zeros(len(row), bool)
    seen = {}
    for name, codes in zip(FIELDS, fields, strict=True):
        marked |= np.isin(codes, markers(codes, row, label))
        seen[name] = slots(codes)
    truth = marked & (label[row] == 1)
    bounds = np.flatnonzero(np.append(True, line[1:] != line[:-1]))
    lengths = np.diff(np.append(bounds, len(line)))
    useful = np.arange(len(bounds))
    rng = np.random.default_rng(5)
    grown = {name: np.full(size, 1e-2, np.float32) for name in FIELDS} | {"bias": 1e-2, "trans": np.full((2, 2), 1e-2), "opening": 1e-2}

    def climb(name: str, gradient) -> None:
        grown[name] = grown[name] + gradient * gradient
        model[name] = model[name] + RATE * gradient / np.sqrt(grown[name])

    for _ in range(EPOCHS):
        rng.shuffle(useful)
        for a in range(0, len(useful), LINES_PER_STEP):
            pick = np.sort(useful[a : a + LINES_PER_STEP])
            n = lengths[pick]
            at = np.arange(n.sum()) + np.repeat(bounds[pick] - (np.cumsum(n) - n), n)
            lay = Layout(line[at])
            f = {name: codes[at] for name, codes in seen.items()}
            odds = emission(model, f)
            p, ahead, back = marginals(odds, lay, model["trans"], model["opening"])
            y = truth[at].astype(np.float64)
            miss = y - p
            right = np.flatnonzero(~lay.first)
            want = np.bincount((2 * y[right - 1] + y[right]).astype(int), minlength=4).reshape(2, 2)
            for name in FIELDS:
                climb(name, (np.bincount(f[name], weights=miss, minlength=size) - 1e-3 * model[name]).astype(np.float32))
            climb("bias", miss.sum())
            climb("opening", miss[lay.first].sum())
            climb("trans", want - pair_marginals(odds, lay, model["trans"], ahead, back))
    p, _, _ = marginals(emission(model, seen), Layout(line), model["trans"], model["opening"])
    expected = evidence(p, row, len(label))
    slope, shift = 1.0, 0.0
    for _ in range(50):  # Newton steps of a ridge logistic fit in one variable
        q = 1 / (1 + np.exp(-np.clip(slope * expected + shift, -35, 35)))
        g = np.array([((label - q) * expected).sum() - 0.01 * slope, (label - q).sum()])
        v = np.maximum(q * (1 - q), 1e-6)
        hess = np.array([[(v * expected * expected).sum() + 0.01, (v * expected).sum()], [(v * expected).sum(), v.sum()]])
        step = np.linalg.solve(hess, g)
        slope, shift = slope + np.clip(step[0], -1, 1), shift + np.clip(step[1], -1, 1)
    return model | {"slope": float(slope), "shift": float(shift)}


SCORED = "doc_id long, score double, n_toxic int, spans array<struct<from:int,to:int>>"


def tagged(model: dict, column: pa.Array) -> tuple[Spans, np.ndarray, np.ndarray]:
    """Tokens of a text column, their marginals, and the rows' scores."""
    w, line = chains(column)
    seen = {name: slots(codes) for name, codes in token_features(w).items()}
    p, _, _ = marginals(emission(model, seen), Layout(line), model["trans"], model["opening"])
    logit = model["slope"] * evidence(p, w.rows(), len(column)) + model["shift"]
    return w, p, 1 / (1 + np.exp(-np.clip(logit, -35, 35)))


def _tag(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            w, p, score = tagged(shared.value, batch.column("text"))
            row = w.rows()
            bad = np.flatnonzero(p >= 0.5)
            point = np.zeros(len(w.data) + 1, np.int64)
            point[1:] = np.cumsum((w.data & 0xC0) != 0x80)
            origin = point[w.offs[row[bad]]]
            counts = np.bincount(row[bad], minlength=batch.num_rows)
            ends = [pa.array((point[x[bad]] - origin).astype(np.int32)) for x in (w.starts, w.ends)]
            spans = pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(counts)).astype(np.int32)), pa.StructArray.from_arrays(ends, ["from", "to"]))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(score), pa.array(counts.astype(np.int32)), spans], names=["doc_id", "score", "n_toxic", "spans"])

    return run


def _reject(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            _, _, score = tagged(shared.value, batch.column("text"))
            yield batch.filter(pa.array(score < THRESHOLD))

    return run


def fitted(docs: DataFrame, labels: DataFrame, train_rows: int):
    model = fit_in_one_task(labelled_sample(docs, labels, "toxic", FOLDS, HELD_OUT, train_rows), fit_field)
    return docs.sparkSession.sparkContext.broadcast(model)


def score_toxicity(docs: DataFrame, labels: DataFrame, train_rows: int = TRAIN_ROWS) -> DataFrame:
    """One row per row of docs: doc_id, held_out, score (0 to 1; higher: toxic likelier), predicted (1 from 0.5 on), n_toxic, spans.

    spans lists the code-point offsets of tokens whose marginal is a half or more. Fitted on at most train_rows
    labelled rows outside the held-out fold, chosen by a hash of doc_id, each with its whole text. Only the text is an
    input of the score. Empty or null text has no spans and the score of no toxic token. Without usable labels the
    score is the prior of one half for all."""
    scored = docs.select("doc_id", whole_text().alias("text")).mapInArrow(_tag(fitted(docs, labels, train_rows)), SCORED)
    return scored.select("doc_id", (fold(FOLDS) == HELD_OUT).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"), "n_toxic", "spans")


def without_toxic(docs: DataFrame, labels: DataFrame, train_rows: int = TRAIN_ROWS) -> DataFrame:
    """The rows of docs whose score is below 0.5, all columns unchanged; texts don't move. See score_toxicity."""
    return docs.mapInArrow(_reject(fitted(docs, labels, train_rows)), docs.schema)
