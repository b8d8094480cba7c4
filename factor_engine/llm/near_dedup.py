"""Near-duplicate classes by BagMinHash over word 5-grams, banding, and an exact check of multiset overlap.

A shingle of weight w (its count in the text) owns the levels [0, w). Levels are cut into the blocks [0,1), [1,2), [2,4),
[4,8), ... Each block of each shingle carries a Poisson process of points whose rate is the number of registers times
the block's width; a point has a time, a register, and a level in its block, all from hashes of the shingle. A point
counts for a text if its level lies below the text's weight, which splits a block's process between the weights. A
register keeps its earliest point: two texts agree in one with the probability of their weighted Jaccard similarity.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .base import materialise, row_mark, spread_join, whole_text
from .components import components
from .tokens import U64, Spans, expand, grams, mix, pieces, words

SHINGLE = 5
SIMILARITY = 0.8
BANDS, BAND_ROWS = 24, 4
STAR_ROUNDS = 2
SLACK = 1e-9  # of similarities, for rounding
SMALL_BUCKET, BLOCK = 16, 512
MISSING = -(2**63)
GOLD = U64(0x9E3779B97F4A7C15)


def shingles(w: Spans, size: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """Rows and hashes of all runs of `size` words; a shorter text has one shingle of all its words, if any."""
    h, n = w.hashes(), w.counts
    many = np.maximum(n - size + 1, 0)
    whole = grams(h, size)
    row, out = np.repeat(np.arange(len(n)), many), whole[expand(w.first[:-1], many)] if len(whole) else np.zeros(0, U64)
    short = np.flatnonzero((n > 0) & (n < size))
    if len(short):
        lone = np.array([grams(h[w.first[i] : w.first[i + 1]], int(n[i]))[0] for i in short], U64)
        row, out = np.concatenate([row, short]), np.concatenate([out, mix(lone + U64(7))])
        order = np.argsort(row, kind="stable")
        row, out = row[order], out[order]
    return row, out


def weighted(row: np.ndarray, code: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct shingles of each row with their counts."""
    order = np.lexsort((code, row))
    row, code = row[order], code[order]
    fresh = np.ones(len(row), bool)
    fresh[1:] = (row[1:] != row[:-1]) | (code[1:] != code[:-1])
    heads = np.flatnonzero(fresh)
    return row[heads], code[heads], np.diff(np.append(heads, len(row)))


def bag_signatures(row: np.ndarray, code: np.ndarray, weight: np.ndarray, rows: int, registers: int) -> np.ndarray:
    """Times of each register's earliest point, rows x registers; infinity in rows without shingles."""
    times = np.full((rows, registers), np.inf)
    total = np.bincount(row, weights=weight, minlength=rows)
    todo = total > 0
    horizon = np.zeros(rows)
    horizon[todo] = (np.log(registers) + 2) / total[todo]
    while todo.any():
        pick = todo[row]
        r, c, w = row[pick], code[pick], weight[pick]
        block = 0
        while len(r):
            low, width = (0, 1) if block == 0 else (1 << (block - 1), 1 << (block - 1))
            if block:
                more = w > low
                r, c, w = r[more], c[more], w[more]
            _scatter(times, r, mix(c + U64(block * int(GOLD) & (2**64 - 1))), w, low, width, horizon)
            block += 1
        times[todo] = np.where(times[todo] <= horizon[todo][:, None], times[todo], np.inf)
        todo &= np.isinf(times).any(axis=1)
        horizon[todo] *= 2
    return times


def _scatter(times: np.ndarray, r: np.ndarray, state: np.ndarray, w: np.ndarray, low: int, width: int, horizon: np.ndarray) -> None:
    registers = times.shape[1]
    flat = times.ravel()
    now = np.zeros(len(r))
    limit = horizon[r]
    while len(r):
        state = mix(state + GOLD)
        now = now - np.log(((state >> U64(11)).astype(np.float64) + 0.5) * 2.0**-53) / (registers * width)
        near = now <= limit
        r, state, w, now, limit = r[near], state[near], w[near], now[near], limit[near]
        place = mix(state ^ U64(0xD6E8FEB86659FD93))
        at = r * registers + (place % U64(registers)).astype(np.int64)
        if width == 1:
            np.minimum.at(flat, at, now)
        else:
            below = low + (place >> U64(32)).astype(np.float64) * 2.0**-32 * width < w
            np.minimum.at(flat, at[below], now[below])


def band_keys(times: np.ndarray, bands: int, band_rows: int) -> np.ndarray:
    bits = times.view(U64).reshape(len(times), bands, band_rows)
    out = np.broadcast_to(np.arange(1, bands + 1, dtype=U64) * GOLD, (len(times), bands)).copy()
    for k in range(band_rows):
        out = mix(out * GOLD + bits[:, :, k])
    return out.view(np.int64)


def _sign(bands: int, band_rows: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            row, code, weight = weighted(*shingles(words(batch.column("text"))))
            size = np.bincount(row, weights=weight, minlength=batch.num_rows).astype(np.int64)
            keys = band_keys(bag_signatures(row, code, weight, batch.num_rows, bands * band_rows), bands, band_rows)
            real = np.flatnonzero(size)
            offsets = np.zeros(batch.num_rows + 1, np.int32)
            offsets[1:] = np.cumsum(np.where(size > 0, bands, 0))
            listed = pa.ListArray.from_arrays(pa.array(offsets), pa.array(keys[real].ravel()))
            yield pa.RecordBatch.from_arrays([*(batch.column(n) for n in ("doc_id", "k1", "k2")), pa.array(size), listed], names=["doc_id", "k1", "k2", "size", "bands"])

    return run


def overlap(a: pa.Array, b: pa.Array) -> np.ndarray:
    """Weighted Jaccard similarity of the shingle counts of a[i] and b[i]."""
    (ra, ca), (rb, cb) = shingles(words(a)), shingles(words(b))
    row, code = np.concatenate([ra, rb]), np.concatenate([ca, cb])
    side = np.concatenate([np.ones(len(ra), np.int64), np.zeros(len(rb), np.int64)])
    order = np.lexsort((code, row))
    row, code, side = row[order], code[order], side[order]
    if not len(row):
        return np.ones(len(a))
    fresh = np.ones(len(row), bool)
    fresh[1:] = (row[1:] != row[:-1]) | (code[1:] != code[:-1])
    heads = np.flatnonzero(fresh)
    in_a = np.add.reduceat(side, heads)
    in_b = np.diff(np.append(heads, len(row))) - in_a
    low = np.bincount(row[heads], weights=np.minimum(in_a, in_b), minlength=len(a))
    high = np.bincount(row[heads], weights=np.maximum(in_a, in_b), minlength=len(a))
    return np.where(high > 0, low / np.maximum(high, 1), 1.0)


def _verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in pieces(batches, "text_a"):
        near = pa.array(overlap(batch.column("text_a"), batch.column("text_b")))
        yield pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b"), near], names=["a", "b", "similarity"])


def with_text(df: DataFrame, node: str, text: str, heads: DataFrame, texts: DataFrame) -> DataFrame:
    """df with the text of each node, read from the row that stands for it: heads has node and doc_id, texts also text."""
    named = df.join(heads.select(F.col("node").alias(node), F.col("doc_id").alias("head")), node)
    return named.join(texts.select(F.col("node").alias(node), F.col("doc_id").alias("head"), F.col("text").alias(text)), [node, "head"]).drop("head")


def verified(pairs: DataFrame, heads: DataFrame, texts: DataFrame, similarity: float) -> DataFrame:
    """Of the pairs (a, b), those whose texts overlap enough, with their similarity. Both texts are read whole."""
    two = with_text(with_text(pairs, "a", "text_a", heads, texts), "b", "text_b", heads, texts)
    return two.select("a", "b", "text_a", "text_b").mapInArrow(_verify, "a long, b long, similarity double").where(F.col("similarity") >= similarity - SLACK)


def block_links(docs: pa.Array, label: np.ndarray, text: pa.Array, left: np.ndarray, right: np.ndarray, similarity: float) -> list[tuple[int, int, float]]:
    """One link for each two classes that some pair of left x right links. left, right: row numbers (may be equal).

    A shingle of weight w counts as w columns, so overlaps are products of two 0/1 matrices, taken a few thousand
    columns at a time; only columns that both sides have are looked at."""
    row, code, weight = weighted(*shingles(words(text)))
    size = np.bincount(row, weights=weight, minlength=len(label))
    level = expand(np.zeros(len(weight), np.int64), weight)
    row, code = np.repeat(row, weight), mix(np.repeat(code, weight) + level.astype(U64) * GOLD)
    at_left, at_right = np.full(len(label), -1), np.full(len(label), -1)
    at_left[left], at_right[right] = np.arange(len(left)), np.arange(len(right))
    in_left, in_right = at_left[row] >= 0, at_right[row] >= 0
    both = np.intersect1d(code[in_left], code[in_right])
    shared = np.zeros((len(left), len(right)))
    column = np.searchsorted(both, code)
    known = (column < len(both)) & (both[np.minimum(column, max(0, len(both) - 1))] == code) if len(both) else np.zeros(len(code), bool)
    order = np.argsort(column[known], kind="stable")
    column, row = column[known][order], row[known][order]
    for a in range(0, len(both), 4096):
        lo, hi = np.searchsorted(column, [a, a + 4096])
        c, r = column[lo:hi] - a, row[lo:hi]
        x, y = np.zeros((len(left), 4096), np.float32), np.zeros((len(right), 4096), np.float32)
        x[at_left[r][at_left[r] >= 0], c[at_left[r] >= 0]] = 1
        y[at_right[r][at_right[r] >= 0], c[at_right[r] >= 0]] = 1
        shared += x @ y.T
    near = shared / np.maximum(size[left][:, None] + size[right][None, :] - shared, 1)
    i, j = np.nonzero((near >= similarity - SLACK) & (label[left][:, None] != label[right][None, :]))
    ids = docs.to_numpy()
    found = {}
    for k, m in zip(i.tolist(), j.tolist(), strict=True):
        pair = (min(label[left[k]], label[right[m]]), max(label[left[k]], label[right[m]]))
        if pair not in found:
            found[pair] = (int(ids[left[k]]), int(ids[right[m]]), float(near[k, m]))
    return list(found.values())


def crowded_links(open_: DataFrame, sizes: DataFrame, heads: DataFrame, texts: DataFrame, similarity: float) -> DataFrame | None:
    """Links across classes in large buckets. Buckets that share members form one crowd, so a pair is looked at once and
    not in each of its buckets; a crowd's members are dealt to blocks, each pair of blocks is a task of bounded size.

    No pair is written out but those that link two classes, one per pair of classes and blocks. None without large buckets."""
    large = materialise(open_.join(sizes.where(F.col("n") > SMALL_BUCKET), "band"), "large-buckets")
    if large.isEmpty():
        return None
    anchors = large.groupBy("band").agg(F.min("node").alias("anchor"))
    crowds = components(large.join(anchors, "band").select(F.col("node").alias("a"), F.col("anchor").alias("b")))
    members = large.select("node", "component").distinct().join(crowds.select("node", F.col("component").alias("crowd")), "node")
    count = members.groupBy("crowd").agg(F.count("*").alias("n"), F.min("component").alias("low"), F.max("component").alias("high")).where("low < high")
    many = members.join(count.select("crowd", F.ceil(F.col("n") / BLOCK).cast("int").alias("blocks")), "crowd")
    mine = F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int")
    dealt = many.withColumn("mine", mine).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    dealt = dealt.select("crowd", F.least("mine", "other").alias("i"), F.greatest("mine", "other").alias("j"), "mine", "node", "component")
    dealt = with_text(dealt, "node", "text", heads, texts)

    def solve(table: pa.Table) -> pa.Table:
        side = table.column("mine").to_numpy()
        i, j = table.column("i")[0].as_py(), table.column("j")[0].as_py()
        label = table.column("component").to_numpy()
        left, right = np.flatnonzero(side == i), np.flatnonzero(side == j)
        found = []
        if len(left) and len(right) and len(np.unique(label)) > 1:
            found = block_links(table.column("node").combine_chunks(), label, table.column("text").combine_chunks(), left, right, similarity)
        a, b, near = ([x[k] for x in found] for k in range(3))
        return pa.table({"a": pa.array(np.minimum(a, b) if found else [], pa.int64()), "b": pa.array(np.maximum(a, b) if found else [], pa.int64()), "similarity": pa.array(near, pa.float64())})

    return dealt.groupBy("crowd", "i", "j").applyInArrow(solve, "a long, b long, similarity double")


def near_duplicates(docs: DataFrame, similarity: float = SIMILARITY, bands: int = BANDS, band_rows: int = BAND_ROWS) -> DataFrame:
    """One row per row of docs: doc_id, class_id (smallest doc_id of its class), copy_of (smallest doc_id with an equal text),
    mark and class_mark (text marks of the row and of its class's first text; (class_id, class_mark) names a class).

    Texts are linked if their multisets of word 5-grams overlap by `similarity` or more; classes are the links'
    components. With 24 bands of 4 registers a pair of similarity 0.8 meets in some band but for 3 in a million.
    Members of a band's bucket are checked against its smallest member; classes are formed; buckets that still hold
    several classes are starred again, and what then remains is checked across classes only: pair by pair in small buckets,
    by blocks of 512 members in large ones. Texts without words link only to equal texts. A null
    doc_id counts as the smallest. Texts are told apart by their hashes, so rows that only share a doc_id stay apart."""
    rows = docs.select(F.coalesce("doc_id", F.lit(MISSING)).alias("doc_id"), whole_text().alias("text"), row_mark().alias("k1"), F.xxhash64(whole_text(), F.lit(1)).alias("k2"))
    signed = materialise(rows.mapInArrow(_sign(bands, band_rows), "doc_id long, k1 long, k2 long, size long, bands array<long>"), "signatures")
    copies = materialise(signed.groupBy("k1", "k2").agg(F.min("doc_id").alias("copy_of"), F.count("*").alias("n")), "copies")
    counted = tuple(copies.agg(F.sum("n"), F.max("n")).first())
    firsts = spread_join(signed, copies, ["k1", "k2"], ("doc_id",), counted=counted).where("doc_id = copy_of").withColumnRenamed("k1", "node")
    members = firsts.select(F.explode("bands").alias("band"), "node", "size").distinct()
    crowded = members.groupBy("band").agg(F.min("node").alias("a"), F.max("node").alias("b"), F.min(F.struct("node", "size")).alias("center"), F.count("*").alias("n")).where("a < b")
    crowded = materialise(crowded.select("band", "center", "n"), "bucket-sizes")
    sizes = tuple(crowded.agg(F.sum("n"), F.max("n")).first())
    members = materialise(spread_join(members, crowded, ["band"], ("node",), counted=sizes), "buckets")
    heads = copies.select(F.col("k1").alias("node"), F.col("copy_of").alias("doc_id"))
    texts = rows.select("doc_id", F.col("k1").alias("node"), "text")
    if not signed.groupBy("doc_id", "k1").count().where("count > 1").isEmpty():
        texts = texts.dropDuplicates(["doc_id", "node"])
    alike = F.least("size", "center_size") >= similarity * F.greatest("size", "center_size") - 1e-9

    # Each member with the smallest member of each bucket.
    starred = members.select("node", "size", F.col("center.node").alias("center"), F.col("center.size").alias("center_size")).where("node != center").where(alike)
    starred = starred.select(F.least("node", "center").alias("a"), F.greatest("node", "center").alias("b")).distinct()
    members = members.drop("center")
    links = materialise(verified(starred, heads, texts, similarity).select("a", "b", "similarity"), "links")
    classes = None
    for round_ in range(1, STAR_ROUNDS + 1):
        classes = components(links.select("a", "b"))
        labelled = members.join(classes, "node", "left").withColumn("component", F.coalesce("component", "node"))
        mixed = labelled.groupBy("band").agg(F.min("component").alias("low"), F.max("component").alias("high"), F.count("*").alias("n")).where("low < high").select("band", "high", "n")
        open_ = materialise(spread_join(labelled, mixed, ["band"], ("node",), counted=sizes), "open-buckets")
        if open_.isEmpty():
            break
        if round_ < STAR_ROUNDS:
            # Another star: from the smallest member of the bucket's last class to the members of other classes.
            center = open_.groupBy("band").agg(F.min(F.when(F.col("component") == F.col("high"), F.struct("node", "size"))).alias("center"), F.count("*").alias("n"))
            pairs = spread_join(open_.where("component != high"), center, ["band"], ("node",), counted=sizes).select("node", "size", F.col("center.node").alias("center"), F.col("center.size").alias("center_size")).where(alike)
            more = None
        else:
            held = open_.groupBy("band").agg(F.count("*").alias("n"))
            few = open_.join(held.where(F.col("n") <= SMALL_BUCKET), "band")
            other = few.select("band", F.col("node").alias("center"), F.col("size").alias("center_size"), F.col("component").alias("other"))
            pairs = few.join(other, "band").where("component < other").where(alike)
            more = crowded_links(open_, held, heads, texts, similarity)
        pairs = pairs.select(F.least("node", "center").alias("a"), F.greatest("node", "center").alias("b")).distinct()
        found = verified(pairs, heads, texts, similarity).select("a", "b", "similarity")
        links = materialise(links.unionByName(found if more is None else found.unionByName(more)), "links")
    else:
        classes = components(links.select("a", "b"))
    linked = copies.join(classes.withColumnRenamed("node", "k1"), "k1")
    first = linked.groupBy("component").agg(F.min(F.struct("copy_of", "k1")).alias("first"))
    linked = linked.join(first, "component").select("k1", F.col("first.copy_of").alias("class_id"), F.col("first.k1").alias("class_mark")).distinct()
    named = copies.join(linked, "k1", "left").select("k1", "k2", "n", "copy_of", F.coalesce("class_id", "copy_of").alias("class_id"), F.coalesce("class_mark", "k1").alias("class_mark"))
    out = spread_join(signed.select("doc_id", "k1", "k2"), named, ["k1", "k2"], ("doc_id",), counted=counted)
    return out.select(*[F.nullif(c, F.lit(MISSING)).alias(c) for c in ("doc_id", "class_id", "copy_of")], F.col("k1").alias("mark"), "class_mark")


def keep_one(docs: DataFrame, classes: DataFrame) -> DataFrame:
    """docs without all but the first (doc_id, text mark) of each class; of several rows equal in both, the one whose
    columns have the smallest digest stays. classes has a row for each row of docs. All columns pass through, whatever
    their names; an empty table gives no rows."""
    heads = classes.where(F.col("doc_id").eqNullSafe(F.col("class_id")) & (F.col("mark") == F.col("class_mark")))
    heads = heads.groupBy(F.col("doc_id").alias("_head_id"), F.col("mark").alias("_head_mark")).agg(F.count("*").alias("_many"))
    heads = materialise(heads, "class-heads")  # else the classes are worked out twice
    marked = docs.select(F.struct("*").alias("_row"), F.col("doc_id").alias("_id"), row_mark().alias("_mark"))
    kept = marked.join(heads, marked["_id"].eqNullSafe(heads["_head_id"]) & (marked["_mark"] == heads["_head_mark"])).select("_id", "_mark", "_row")
    if not heads.where("_many > 1").isEmpty():
        digest = F.struct(F.xxhash64(F.to_json("_row")), F.xxhash64(F.to_json("_row"), F.lit(1)))
        kept = kept.groupBy("_id", "_mark").agg(F.min_by("_row", digest).alias("_row"))
    return kept.select("_row.*")
