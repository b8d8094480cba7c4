"""Benchmark decontamination by template canonicalisation.

Words become a template: numbers, names (capitalised words inside a sentence) and units after numbers turn into typed
placeholders, other words are case-folded. Windows of a template are hash-joined with those of the benchmark items;
matches on one diagonal (document place minus item place) belong together. Along a diagonal each value of a placeholder
in the item must stand for one value in the document, and each value in the document for one in the item; so a question
with other numbers or names is caught, and a chance likeness of shape is not.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .base import row_mark, whole_text
from .tokens import BYTE_CODE, FOLD, KIND, U64, Spans, _bounded, grams, mix, pieces, place_codes, text_bytes

WINDOW = 8
PLAIN_WORDS = 4  # a window with fewer words other than placeholders says nothing
COVERED, SHARE = 13, 0.5
CONFLICTS = 0.2
BROADCAST_WINDOWS = 2_000_000

# Words that count as units after a number.
UNITS = "mm cm m km inch inches foot feet yard yards mile miles mg g kg lb pound pounds ounce ounces ml l liter liters litre litres second seconds minute minutes hour hours day days week weeks month months year years percent dollar dollars euro euros cent cents degree degrees"
NUMBER, NAME, UNIT = (mix(np.array([41 + k], U64))[0] for k in range(3))


def _code(word: bytes) -> np.uint64:
    b = np.frombuffer(word, np.uint8)
    return mix(np.array([(BYTE_CODE[b] * place_codes(len(b))[: len(b)]).sum() + U64(len(b))], U64))[0]


UNIT_CODES = np.sort(np.array([_code(u.encode()) for u in UNITS.split()], U64))


def template(column: pa.Array) -> tuple[Spans, np.ndarray, np.ndarray]:
    """Words of all rows, their template codes, and the code of what a placeholder stands for (0 for plain words)."""
    raw, offs = text_bytes(column)
    digit = (raw >= 48) & (raw <= 57)
    inside = KIND[raw] == 1
    if len(raw) > 2:
        inside[1:-1] |= ((raw[1:-1] == 44) | (raw[1:-1] == 46)) & digit[:-2] & digit[2:]
    w = Spans(FOLD[raw], offs, *_bounded(offs, inside, np.zeros(len(raw), bool)))
    own = w.hashes()
    n = len(own)
    if not n:
        return w, own, own
    head = raw[w.starts]
    second = raw[np.minimum(w.starts + 1, len(raw) - 1)]
    number = (head >= 48) & (head <= 57)
    capital = ((head >= 65) & (head <= 90)) | ((head == 0xC3) & (second >= 0x80) & (second <= 0x9E))
    stops = np.zeros(len(raw) + 1, np.int64)
    stops[1:] = np.cumsum((raw == 46) | (raw == 33) | (raw == 63) | (raw == 10))
    opens = np.ones(n, bool)
    opens[1:] = stops[w.starts[1:]] > stops[w.ends[:-1]]
    opens[w.first[:-1][w.counts > 0]] = True
    name = capital & ~opens
    unit = np.zeros(n, bool)
    unit[1:] = number[:-1] & (UNIT_CODES[np.minimum(np.searchsorted(UNIT_CODES, own[1:]), len(UNIT_CODES) - 1)] == own[1:])
    unit[w.first[:-1][w.counts > 0]] = False
    code = np.where(number, NUMBER, np.where(unit, UNIT, np.where(name, NAME, own)))
    return w, code, np.where(number | unit | name, own, U64(0))


def windows(column: pa.Array, size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Row, place and hash of each window that has enough plain words, and all words' placeholder values (rows x size)."""
    w, code, value = template(column)
    whole = grams(code, size)
    plain = np.convolve(value == 0, np.ones(size, int), "valid") if len(value) >= size else np.zeros(0, int)
    at = np.flatnonzero(plain >= PLAIN_WORDS)
    row = np.searchsorted(w.first, at, "right") - 1
    fits = at + size <= w.first[row + 1]
    at, row = at[fits], row[fits]
    return row, at - w.first[row], whole[at], np.lib.stride_tricks.sliding_window_view(value, size)[at] if len(at) else np.zeros((0, size), U64)


WINDOWS = "doc_id long, mark long, place int, code long, filled array<long>, n_words int"


def _windows(size: int, known):
    """known: broadcast sorted codes; other windows are not emitted. None: all are."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            row, place, code, filled = windows(batch.column("text"), size)
            counts = template(batch.column("text"))[0].counts if known is None else np.zeros(batch.num_rows, np.int64)
            if known is not None:
                codes = known.value
                if not len(codes):
                    continue
                hit = codes[np.minimum(np.searchsorted(codes, code), len(codes) - 1)] == code
                row, place, code, filled = row[hit], place[hit], code[hit], filled[hit]
            for a in range(0, len(row), 50_000):
                r, f = row[a : a + 50_000], filled[a : a + 50_000]
                lists = pa.ListArray.from_arrays(pa.array(np.arange(len(f) + 1, dtype=np.int32) * size), pa.array(np.ascontiguousarray(f).ravel().view(np.int64)))
                yield pa.RecordBatch.from_arrays(
                    [batch.column("doc_id").take(pa.array(r)), batch.column("mark").take(pa.array(r)), pa.array(place[a : a + 50_000].astype(np.int32)), pa.array(code[a : a + 50_000].view(np.int64)), lists, pa.array(counts[r].astype(np.int32))],
                    names=["doc_id", "mark", "place", "code", "filled", "n_words"],
                )

    return run


def leaks(docs: DataFrame, benchmark: DataFrame, size: int = WINDOW, most: int = BROADCAST_WINDOWS) -> DataFrame:
    """Matches: doc_id, mark, item_id, offset, covered (item words in matched windows), n_words of the item, conflicts.

    The benchmark's windows go to each task as a sorted array if they number at most `most`; otherwise all windows of
    both sides are joined by hash in Spark."""
    spark = docs.sparkSession
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), row_mark().alias("mark"), whole_text().alias("text"))
    items = benchmark.where("item_id is not null").select(F.col("item_id").cast("long").alias("doc_id"), F.lit(0).cast("long").alias("mark"), whole_text().alias("text"))
    item_windows = items.mapInArrow(_windows(size, None), WINDOWS)
    codes = item_windows.select("code").distinct().limit(most + 1).toPandas()["code"].to_numpy().view(np.uint64)
    known = spark.sparkContext.broadcast(np.sort(codes)) if len(codes) <= most else None
    item_side = item_windows.select(F.col("doc_id").alias("item_id"), F.col("place").alias("item_place"), "code", F.col("filled").alias("item_filled"), "n_words")
    hits = rows.mapInArrow(_windows(size, known), WINDOWS).drop("n_words").join(item_side, "code")
    pairs = F.filter(F.arrays_zip("item_filled", "filled"), lambda p: p["item_filled"] != 0)
    lines = hits.groupBy("doc_id", "mark", "item_id", (F.col("place") - F.col("item_place")).alias("offset")).agg(
        F.array_distinct(F.flatten(F.collect_list(F.sequence(F.col("item_place"), F.col("item_place") + (size - 1))))).alias("words"),
        F.array_distinct(F.flatten(F.collect_list(pairs))).alias("pairs"),
        F.max("n_words").alias("n_words"),
    )
    # One value of the item must stand for one value of the text and the other way round: of the distinct pairs, those
    # beyond the number of distinct values on either side are conflicts.
    one_sided = lambda side: F.size(F.array_distinct(F.transform("pairs", lambda p: p[side])))
    consistent = F.least(one_sided("item_filled"), one_sided("filled"))
    return lines.select("doc_id", "mark", "item_id", "offset", F.size("words").alias("covered"), "n_words", ((F.size("pairs") - consistent) / F.greatest(F.size("pairs"), F.lit(1))).alias("conflicts"))


def whole_items(batches: Iterator[pa.RecordBatch], size: int) -> Iterator[pa.RecordBatch]:
    """Items with words but without an admitted window: item_id, n_words, and the code of all their words."""
    for batch in pieces(batches):
        w = template(batch.column("text"))[0]
        own, n = w.hashes(), w.counts
        found = np.bincount(windows(batch.column("text"), size)[0], minlength=batch.num_rows)
        at = np.flatnonzero((n > 0) & (found == 0))
        code = np.array([mix(grams(own[w.first[i] : w.first[i + 1]], int(n[i])) + U64(n[i]))[0] for i in at], U64)
        yield pa.RecordBatch.from_arrays([batch.column("doc_id").take(pa.array(at)), pa.array(n[at].astype(np.int32)), pa.array(code.view(np.int64))], names=["item_id", "n_words", "code"])


def _exact(lengths: list[int], known):
    """Codes of runs of words of these lengths, once a row; known: broadcast sorted codes, other runs are not emitted. None: all are."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            w = template(batch.column("text"))[0]
            own = w.hashes()
            for size in lengths:
                code = grams(own, size)
                if not len(code):
                    continue
                code = mix(code + U64(size))
                at = np.arange(len(code))
                if known is not None:
                    codes = known.value
                    at = np.flatnonzero(codes[np.minimum(np.searchsorted(codes, code), len(codes) - 1)] == code)
                row = np.searchsorted(w.first, at, "right") - 1
                fits = at + size <= w.first[row + 1]
                row, code = row[fits], code[at[fits]]
                order = np.lexsort((code, row))
                row, code = row[order], code[order]
                fresh = np.ones(len(row), bool)
                fresh[1:] = (row[1:] != row[:-1]) | (code[1:] != code[:-1])
                row, code = row[fresh], code[fresh]
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").take(pa.array(row)), batch.column("mark").take(pa.array(row)), pa.array(code.view(np.int64))], names=["doc_id", "mark", "code"])

    return run


def exact_leaks(docs: DataFrame, benchmark: DataFrame, size: int = WINDOW, most: int = BROADCAST_WINDOWS) -> DataFrame | None:
    """doc_id, mark, item_id, covered of items without an admitted window whose case-folded words stand in the text in a
    row, all of them; None if there are no such items. There is no least length: an item of one word is found wherever
    that word stands."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), row_mark().alias("mark"), whole_text().alias("text"))
    items = benchmark.where("item_id is not null").select(F.col("item_id").cast("long").alias("doc_id"), whole_text().alias("text"))
    whole = items.mapInArrow(lambda batches: whole_items(batches, size), "item_id long, n_words int, code long")
    lengths = sorted(r["n_words"] for r in whole.select("n_words").distinct().collect())
    if not lengths:
        return None
    codes = whole.select("code").distinct().limit(most + 1).toPandas()["code"].to_numpy().view(np.uint64)
    known = docs.sparkSession.sparkContext.broadcast(np.sort(codes)) if len(codes) <= most else None
    hits = rows.mapInArrow(_exact(lengths, known), "doc_id long, mark long, code long").join(whole, "code")
    return hits.select("doc_id", "mark", "item_id", F.col("n_words").cast("long").alias("covered")).distinct()


def contaminated(docs: DataFrame, benchmark: DataFrame, size: int = WINDOW, most: int = BROADCAST_WINDOWS) -> DataFrame:
    """Documents that hold benchmark items: doc_id, mark, items (sorted ids), covered (most words of one item).

    An item counts as leaked if consistent diagonals (conflicting placeholder values at most a fifth) cover 13 of its
    words or half of them, at least one window. Items without an admitted window (shorter ones, and those of numbers and
    names) count if all their words stand in the text in a row. Null texts, and those without words, match nothing."""
    good = leaks(docs, benchmark, size, most).where(F.col("conflicts") <= CONFLICTS)
    items = good.groupBy("doc_id", "mark", "item_id").agg(F.sum("covered").alias("covered"), F.max("n_words").alias("n_words"))
    leaked = items.where((F.col("covered") >= COVERED) | (F.col("covered") >= SHARE * F.col("n_words")))
    leaked = leaked.select("doc_id", "mark", "item_id", F.col("covered").cast("long").alias("covered"))
    exact = exact_leaks(docs, benchmark, size, most)
    leaked = leaked if exact is None else leaked.unionByName(exact)
    return leaked.groupBy("doc_id", "mark").agg(F.array_sort(F.collect_set("item_id")).alias("items"), F.max("covered").alias("covered"))


def mark_documents(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """docs with leaked_items (array, empty if clean); a column of that name is replaced, all others pass through.
    Repeated rows each stay; null and empty texts are clean; an empty table gives no rows."""
    base = docs.drop("leaked_items").withColumn("_leak_mark", row_mark())
    found = contaminated(docs.select("doc_id", "text"), benchmark).select(F.col("doc_id").alias("_leak_id"), F.col("mark").alias("_found_mark"), F.col("items").alias("_leaked"))
    joined = base.join(found, base["doc_id"].eqNullSafe(found["_leak_id"]) & (base["_leak_mark"] == found["_found_mark"]), "left")
    return joined.select(*[base[c] for c in base.columns if c != "_leak_mark"], F.coalesce("_leaked", F.array().cast("array<long>")).alias("leaked_items"))
