"""Substring deduplication with prefix-partitioned suffix trees.

Suffixes begin at words. Of a text only sampled suffixes are looked at: those whose first 8 words have the smallest
hash of some 43 neighbouring suffixes, so that two equal windows of 50 words sample the same suffix (their anchor) at
the same place in them. Suffixes are grouped by the anchor's first 8 words; a group that only one document has cannot
hold a repeat and ends there. What is left carries its context, all words of any window around the anchor. Equal
contexts collapse to their smallest document before anything is dealt out.

Groups share a task as long as they fit a budget of rows. There the words are numbered exactly, and the suffixes are
sorted twice: by the words from the anchor on, and by the words before it, backwards. The longest common prefixes of
neighbours give the internal nodes of both trees as intervals. A window with k words before the anchor is an interval of
depth 50 - k in the first tree met with one of depth k in the second; the smallest document of what they share keeps the
passage. Groups with more contexts than the budget are split by longer prefixes, step by step: the range of k is halved,
and the words that all windows of a half have in common are its prefix, up to the whole window.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .base import materialise, row_mark, same_row, spread_join, whole_text
from .tokens import U64, Spans, expand, grams, mix, pieces, words

WINDOW = 50
PREFIX = 8
GROUP_ROWS = 50_000
MISSING = -(2**63)  # stands for a null doc_id in comparisons: smaller than any other
NOBODY = 2**63 - 1
SLICE_BYTES = 16 << 20


def sliding(values: np.ndarray, n: int, op: np.ufunc) -> np.ndarray:
    """op over each n neighbours, by doubling."""
    span = 1
    while span * 2 <= n:
        values = op(values[:-span], values[span:])
        span *= 2
    return op(values[: len(values) - (n - span)], values[n - span :]) if span < n else values


def sampled(first: np.ndarray, prefix: np.ndarray, window: int) -> np.ndarray:
    """Word positions whose suffixes are looked at. prefix: hash of the first PREFIX words from each position."""
    near = window - PREFIX + 1
    if len(prefix) < near:
        return np.zeros(0, np.int64)
    low = U64((1 << 26) - 1)
    order = (prefix & ~low) | (np.arange(len(prefix), dtype=U64) & low)
    least = sliding(order, near, np.minimum)
    starts = np.arange(len(least))
    row_end = np.repeat(first[1:], np.diff(first))[: len(least)]
    least[starts + window > row_end] = 0  # runs over the end of its row
    spread = np.concatenate([np.zeros(near - 1, U64), least, np.zeros(near - 1, U64)])
    return np.flatnonzero(sliding(spread, near, np.maximum)[: len(prefix)] == order)


def contexts(hashes: np.ndarray, first: np.ndarray, at: np.ndarray, row: np.ndarray, window: int) -> np.ndarray:
    """Word hashes from window - PREFIX words before each position to window words after it; 0 outside the row."""
    place = at[:, None] + np.arange(PREFIX - window, window)[None, :]
    inside = (place >= first[row][:, None]) & (place < first[row + 1][:, None])
    return np.where(inside, hashes[np.where(inside, place, 0)], U64(0))


def context_hash(ctx: np.ndarray, seed: int = 0) -> np.ndarray:
    out = np.full(len(ctx), seed, U64)
    for k in range(ctx.shape[1]):
        out = mix(out * U64(0x9E3779B97F4A7C15) + ctx[:, k] + U64(k))
    return out


def _sample(window: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            w = words(batch.column("text"))
            h = w.hashes()
            prefix = grams(h, PREFIX)
            at = sampled(w.first, prefix, window)
            row = np.searchsorted(w.first, at, "right") - 1
            for a in range(0, len(at), 10_000):
                p, r = at[a : a + 10_000], row[a : a + 10_000]
                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column("doc_id").take(pa.array(r)),
                        batch.column("mark").take(pa.array(r)),
                        pa.array((p - w.first[r]).astype(np.int32)),
                        pa.array(prefix[p].view(np.int64)),
                        pa.array(context_hash(contexts(h, w.first, p, r, window)).view(np.int64)),
                    ],
                    names=["doc_id", "mark", "place", "prefix", "context"],
                )

    return run


def cut_out(w: Spans, lo: np.ndarray, hi: np.ndarray) -> pa.Array:
    """The bytes from word lo[i] to before word hi[i], as strings."""
    a, n = w.starts[lo], w.ends[hi - 1] - w.starts[lo]
    offsets = np.zeros(len(n) + 1, np.int64)
    offsets[1:] = np.cumsum(n)
    return pa.Array.from_buffers(pa.large_string(), len(n), [None, pa.py_buffer(offsets.tobytes()), pa.py_buffer(w.data[expand(a, n)].tobytes())]).cast(pa.string())


CONTEXT = "prefix long, context long, low long, wide boolean, before int, slice string"


def _fetch(window: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            w = words(batch.column("text"))
            wanted = batch.column("wanted")
            row = np.repeat(np.arange(batch.num_rows), pc.list_value_length(wanted).to_numpy())
            asked = wanted.flatten()
            place, prefix, context, low, wide = (asked.field(n) for n in ("place", "prefix", "context", "low", "wide"))
            at = w.first[row] + place.to_numpy()
            lo, hi = np.maximum(at - (window - PREFIX), w.first[row]), np.minimum(at + window, w.first[row + 1])
            step = np.cumsum(w.ends[hi - 1] - w.starts[lo]) // SLICE_BYTES + np.arange(len(at)) // 20_000
            for part in np.split(np.arange(len(at)), np.flatnonzero(np.diff(step)) + 1):
                if len(part):
                    a, n = int(part[0]), len(part)
                    cols = [x.slice(a, n) for x in (prefix, context, low, wide)]
                    yield pa.RecordBatch.from_arrays([*cols, pa.array((at[part] - lo[part]).astype(np.int32)), cut_out(w, lo[part], hi[part])], names=["prefix", "context", "low", "wide", "before", "slice"])

    return run


def word_numbers(column: pa.Array, before: np.ndarray, window: int) -> np.ndarray:
    """Numbers of the words of each slice around its anchor, 0 where there is none; equal words, and only they, are equal."""
    w = words(column)
    n = w.ends - w.starts
    offsets = np.zeros(len(n) + 1, np.int64)
    offsets[1:] = np.cumsum(n)
    whole = pa.Array.from_buffers(pa.large_binary(), len(n), [None, pa.py_buffer(offsets.tobytes()), pa.py_buffer(w.data[expand(w.starts, n)].tobytes())])
    number = whole.dictionary_encode().indices.to_numpy().astype(np.uint32) + np.uint32(1)
    out = np.zeros((len(column), 2 * window - PREFIX), np.uint32)
    row = w.rows()
    out[row, window - PREFIX - before[row] + np.arange(len(n)) - w.first[row]] = number
    return out


def suffix_array(group: np.ndarray, part: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The order of the rows by (group, words), and the common prefix of each with the one before; -1 in another group."""
    keyed = np.empty((len(group), part.shape[1] + 2), np.uint32)
    keyed[:, :2] = group.view(np.uint32).reshape(-1, 2)
    keyed[:, 2:] = part
    order = np.argsort(keyed.view(f"S{4 * keyed.shape[1]}").ravel(), kind="stable")
    ranked = keyed[order]
    differs = ranked[1:] != ranked[:-1]
    common = np.full(len(order), -1)
    common[1:] = np.where(differs[:, :2].any(axis=1), -1, np.where(differs[:, 2:].any(axis=1), differs[:, 2:].argmax(axis=1), part.shape[1]))
    return order, common


def intervals(order: np.ndarray, common: np.ndarray, depth: int) -> np.ndarray:
    """The number of each row's node: rows between neighbours that share `depth` words or more."""
    out = np.empty(len(order), np.int64)
    out[order] = np.cumsum(common < depth)
    return out


def deep_nodes(group: np.ndarray, low: np.ndarray, numbers: np.ndarray, from_k: np.ndarray, to_k: np.ndarray, window: int) -> np.ndarray:
    """Smallest document that has the window with k words before the anchor: rows x k, NOBODY where the row's range of k
    has no such column. Windows that run over the row's ends count as the row's own."""
    near = window - PREFIX
    ahead, back = numbers[:, near:], np.ascontiguousarray(numbers[:, :near][:, ::-1])
    many, held = (ahead != 0).sum(axis=1), (back != 0).sum(axis=1)
    right, left = suffix_array(group, ahead), suffix_array(group, back)
    out = np.full((len(group), near + 1), NOBODY)
    for k in range(near + 1):
        mine = (from_k <= k) & (k <= to_k)
        out[mine, k] = low[mine]
        whole = np.flatnonzero(mine & (many >= window - k) & (held >= k))
        if len(whole) < 2:
            continue
        node = intervals(*right, window - k)[whole] * np.int64(len(group) + 1) + intervals(*left, k)[whole]
        order = np.argsort(node, kind="stable")
        fresh = np.ones(len(order), bool)
        fresh[1:] = node[order][1:] != node[order][:-1]
        least = np.minimum.reduceat(low[whole][order], np.flatnonzero(fresh))
        out[whole[order], k] = least[np.cumsum(fresh) - 1]
    return out


def stretches(least: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Runs of equal values along each row: row, first column, last column, value; runs of NOBODY are left out."""
    change = np.ones(least.shape, bool)
    change[:, 1:] = least[:, 1:] != least[:, :-1]
    row, start = np.nonzero(change)
    end = np.empty_like(start)
    end[:-1] = np.where(row[1:] == row[:-1], start[1:], least.shape[1]) - 1
    end[-1:] = least.shape[1] - 1
    real = least[row, start] != NOBODY
    return row[real], start[real], end[real], least[row, start][real]


SEGMENTS = "prefix long, context long, from_k int, to_k int, least long"


def _subtrees(window: int, budget: int):
    def solve(held: list[pa.RecordBatch]) -> pa.RecordBatch:
        t = pa.Table.from_batches(held).combine_chunks()
        group, low, before, a, b = (t.column(n).to_numpy() for n in ("group", "low", "before", "from_k", "to_k"))
        numbers = word_numbers(t.column("slice").combine_chunks(), before, window)
        row, start, end, least = stretches(deep_nodes(group, low, numbers, a, b, window))
        return pa.RecordBatch.from_arrays(
            [t.column(n).combine_chunks().take(pa.array(row)) for n in ("prefix", "context")] + [pa.array(start.astype(np.int32)), pa.array(end.astype(np.int32)), pa.array(least)],
            names=["prefix", "context", "from_k", "to_k", "least"],
        )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        rows = 0
        for batch in batches:
            if not batch.num_rows:
                continue
            keys = batch.column("group").to_numpy()
            cut = int(np.searchsorted(keys, keys[-1]))  # the last group may go on
            if rows + cut >= budget and (cut or keys[0] != held[-1].column("group")[-1].as_py()):
                yield solve([*held, batch.slice(0, cut)])
                held, rows = [batch.slice(cut)], batch.num_rows - cut
            else:
                held.append(batch)
                rows += batch.num_rows
        if rows:
            yield solve(held)

    return run


PART = "prefix long, context long, low long, before int, slice string, from_k int, to_k int, g1 long, g2 long"


def _halve(window: int):
    """Each row twice, once for either half of its range of k, with the hash of the words that windows of the half share."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        near = window - PREFIX
        for batch in pieces(batches, "slice"):
            w = words(batch.column("slice"))
            row = np.arange(batch.num_rows)
            ctx = contexts(w.hashes(), w.first, w.first[:-1] + batch.column("before").to_numpy(), row, window)
            bounds = np.stack([batch.column(n).to_numpy() for n in ("from_k", "to_k")], axis=1)
            for a, b in np.unique(bounds, axis=0):
                here = np.flatnonzero((bounds == (a, b)).all(axis=1))
                m = (a + b) // 2
                for x, y in ((a, m), (m + 1, b)):
                    shared = ctx[here, near - x : near + window - y]
                    whole = (shared[:, 0] != 0) & (shared[:, -1] != 0)
                    at, shared = here[whole], shared[whole]
                    ks = [pa.array(np.full(len(at), v, np.int32)) for v in (x, y)]
                    keep = [batch.column(n).take(pa.array(at)) for n in ("prefix", "context", "low", "before", "slice")]
                    yield pa.RecordBatch.from_arrays([*keep, *ks, *(pa.array(context_hash(shared, seed).view(np.int64)) for seed in (1, 2))], names=[f.split()[0] for f in PART.split(", ")])

    return run


GROUP = ["from_k", "to_k", "g1", "g2"]


def split_groups(wide: DataFrame, window: int, group_rows: int) -> tuple[DataFrame, DataFrame | None]:
    """Crowded groups under longer prefixes: rows for the trees, and segments that need none (SEGMENTS).

    Each round halves the range of k. A prefix with one context ends there; one that fits the budget goes to a tree; one
    that is a whole window is a node by itself, whose smallest document an aggregate finds."""
    open_, trees, done = wide, None, None
    while not open_.isEmpty():
        parts = materialise(open_.select(*[f.split()[0] for f in PART.split(", ")[:-2]]).mapInArrow(_halve(window), PART), "longer-prefixes")
        sizes = materialise(parts.groupBy(*GROUP).agg(F.count("*").alias("n"), F.min("low").alias("least")).withColumn("many", F.col("n")), "longer-prefix-sizes")
        grown = spread_join(parts, sizes, GROUP, ("context",))
        end = (F.col("many") == 1) | (F.col("from_k") == F.col("to_k"))
        ended = grown.where(end).select("prefix", "context", "from_k", "to_k", "least")
        small = grown.where(~end & (F.col("many") <= group_rows)).select(F.xxhash64(*GROUP).alias("group"), "prefix", "context", "low", "before", "slice", "from_k", "to_k")
        done = ended if done is None else done.unionByName(ended)
        trees = small if trees is None else trees.unionByName(small)
        open_ = grown.where(~end & (F.col("many") > group_rows)).drop("g1", "g2", "least", "many")
    return trees, done


def repeated_spans(docs: DataFrame, window: int = WINDOW, group_rows: int = GROUP_ROWS) -> DataFrame:
    """Word spans whose windows also start in a document with a smaller doc_id: doc_id, mark, spans (array of from, to).

    A span may stick out of its row; what is inside counts if it is a window or longer."""
    near = window - PREFIX
    rows = docs.select(F.coalesce("doc_id", F.lit(MISSING)).alias("doc_id"), row_mark().alias("mark"), whole_text().alias("text"))
    sampled_rows = materialise(rows.mapInArrow(_sample(window), "doc_id long, mark long, place int, prefix long, context long"), "suffixes")
    repeated = sampled_rows.groupBy("prefix").agg(F.min("doc_id").alias("a"), F.max("doc_id").alias("b"), F.count("*").alias("n")).where("a < b").select("prefix", "n")
    suffixes = materialise(spread_join(sampled_rows, materialise(repeated, "repeated-prefixes"), ["prefix"], ("doc_id", "place")), "repeated-suffixes")

    # Equal contexts collapse; the smallest document's place stands for them.
    leaves = materialise(suffixes.groupBy("prefix", "context").agg(F.min(F.struct("doc_id", "mark", "place")).alias("low"), F.count("*").alias("copies")), "leaves")
    sizes = materialise(leaves.groupBy("prefix").agg(F.count("*").alias("n")).withColumn("many", F.col("n")), "prefix-sizes")
    grown = spread_join(leaves, sizes, ["prefix"], ("context",))
    alone = grown.where("many = 1").select("prefix", "context", F.lit(0).alias("from_k"), F.lit(near).alias("to_k"), F.col("low.doc_id").alias("least"))
    asked = grown.where("many > 1").select(
        "low.doc_id", "low.mark", F.struct(F.col("low.place").alias("place"), "prefix", "context", F.col("low.doc_id").alias("low"), (F.col("many") > group_rows).alias("wide")).alias("one")
    )
    asked = asked.groupBy("doc_id", "mark").agg(F.collect_list("one").alias("wanted"))
    fetched = rows.join(asked, ["doc_id", "mark"]).select("text", "wanted").mapInArrow(_fetch(window), CONTEXT)
    ranged = fetched.withColumn("from_k", F.lit(0)).withColumn("to_k", F.lit(near))
    trees, ready = ranged.where("not wide").select(F.col("prefix").alias("group"), "prefix", "context", "low", "before", "slice", "from_k", "to_k"), alone
    if not sizes.where(F.col("n") > group_rows).isEmpty():
        more, done = split_groups(materialise(ranged.where("wide").drop("wide"), "wide-groups"), window, group_rows)
        trees, ready = trees.unionByName(more), ready.unionByName(done)
    solved = trees.repartition("group").sortWithinPartitions("group").mapInArrow(_subtrees(window, group_rows), SEGMENTS)
    segments = ready.unionByName(solved).groupBy("prefix", "context").agg(F.collect_list(F.struct("from_k", "to_k", "least")).alias("nodes"))
    named = materialise(segments.join(leaves.select("prefix", "context", F.col("copies").alias("n")), ["prefix", "context"]), "nodes")
    hits = spread_join(suffixes, named, ["prefix", "context"], ("doc_id", "place")).withColumn("node", F.explode("nodes")).where("node.least < doc_id")
    # k words stand before the anchor: the window of the largest k starts first.
    span = F.struct((F.col("place") - F.col("node.to_k")).alias("from"), (F.col("place") - F.col("node.from_k") + window).alias("to"))
    return hits.groupBy("doc_id", "mark").agg(F.collect_set(span).alias("spans"))


def maximal(w: Spans, gone: np.ndarray) -> pa.Array:
    """The longest stretches of removed words of each row: lists of the first word and the word after the last."""
    edge = np.zeros(len(gone) + 1, bool)
    edge[w.first] = True
    opens, closes = gone.copy(), gone.copy()
    opens[1:] &= ~gone[:-1] | edge[1:-1]
    closes[:-1] &= ~gone[1:] | edge[1:-1]
    a, b = np.flatnonzero(opens), np.flatnonzero(closes) + 1
    row = np.searchsorted(w.first, a, "right") - 1
    offsets = np.searchsorted(row, np.arange(len(w.first)))
    both = pa.StructArray.from_arrays([pa.array((x - w.first[row]).astype(np.int64)) for x in (a, b)], names=["from", "to"])
    return pa.ListArray.from_arrays(pa.array(offsets.astype(np.int32)), both)


def _cut(window: int, digest: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            w = words(batch.column("text"))
            spans = batch.column("spans")
            counts = pc.list_value_length(spans).fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
            row = np.repeat(np.arange(batch.num_rows), counts)
            flat = spans.flatten()
            step = np.zeros(len(w.starts) + 1, np.int32)
            if len(flat):
                # Suffixes near a row's ends also name windows that would run over them.
                a = np.maximum(flat.field("from").to_numpy(), 0)
                b = np.minimum(flat.field("to").to_numpy(), w.counts[row])
                real = b - a >= window
                np.add.at(step, (w.first[row] + a)[real], 1)
                np.add.at(step, (w.first[row] + b)[real], -1)
            gone = np.cumsum(step[:-1]) > 0
            kept = np.flatnonzero(~gone)
            first = np.searchsorted(kept, w.first)
            size = w.ends[kept] - w.starts[kept] + 1  # with the space after it
            flat_bytes = np.full(int(size.sum()), 32, np.uint8)
            place = np.cumsum(size) - size
            flat_bytes[expand(place, size - 1)] = w.data[expand(w.starts[kept], size - 1)]
            edges = np.append(place, len(flat_bytes))
            raw = flat_bytes.tobytes()
            texts = [raw[edges[a] : max(edges[a], edges[b] - 1)] for a, b in zip(first[:-1], first[1:], strict=True)]
            removed = w.counts - np.diff(first)
            out = pa.array([hashlib.sha256(x).hexdigest() for x in texts]) if digest else pa.array([x.decode() for x in texts], pa.string())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(w.counts), pa.array(removed.astype(np.int64)), out, maximal(w, gone)], names=["doc_id", "n_words", "n_removed", "kept", "passages"])

    return run


def dedup_substrings(docs: DataFrame, window: int = WINDOW, digest: bool = False, group_rows: int = GROUP_ROWS) -> DataFrame:
    """Each row's words without those covered by a window whose words also start in a document with a smaller doc_id.

    Words are runs of characters other than ASCII white space, unchanged; windows are `window` of them in a row and are
    judged on the input. Returns doc_id, n_words, n_removed, kept (the kept words joined by one space; with `digest`
    their SHA-256) and passages (the maximal removed stretches: first word, word after the last). Null or empty text has no words. Rows with equal doc_id don't count as earlier than one another; a
    null doc_id counts as the smallest. Repeated rows each give a row. Other columns are dropped."""
    rows = docs.select(F.coalesce("doc_id", F.lit(MISSING)).alias("doc_id"), row_mark().alias("mark"), whole_text().alias("text"))
    spans = repeated_spans(docs, window, group_rows)
    joined = rows.join(spans, same_row(rows, spans, "doc_id", "mark"), "left").select(rows["doc_id"], rows["text"], spans["spans"])
    out = joined.mapInArrow(_cut(window, digest), "doc_id long, n_words long, n_removed long, kept string, passages array<struct<from:long,to:long>>")
    return out.withColumn("doc_id", F.nullif("doc_id", F.lit(MISSING)))
