"""Sharding by histogram sort.

Rows are ordered by a 63-bit key whose upper bits hash the text and whose lower bits hash doc_id, so equal texts are
neighbours and a huge group of copies can still be cut. Rounds of exact byte counts between probe keys narrow each
splitter's bracket until it is within tolerance; only then are the rows exchanged, once.
"""

from __future__ import annotations

from bisect import bisect_right
from collections import defaultdict

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .base import materialise, sorted_pieces, whole_text

KEY_BITS = 63


def text_order_key() -> Column:
    upper = F.shiftrightunsigned(F.xxhash64(whole_text()), 33)
    lower = F.shiftrightunsigned(F.xxhash64("doc_id"), 32)
    return F.shiftleft(upper, 32).bitwiseOR(lower)


def histogram_splitters(keys: DataFrame, parts: int, tolerance: float = 0.005, probe_bits: int = 10) -> list[int]:
    """Ascending splitters s: part i holds the keys k with s[i-1] <= k < s[i].

    keys has `key` (0 <= key < 2^63) and `weight`. The weight below each splitter is an exact count over all rows; it
    differs from its share by at most `tolerance` of a part, or else by less than the weight of one key. A round
    counts only rows inside open brackets and returns at most open brackets x 2^probe_bits sums, all bounded by
    `parts`. An empty table gives splitters above every key."""
    top = 1 << KEY_BITS
    splitters: dict[int, int] = {}
    open_at: dict[int, tuple[int, int]] = {j: (0, 0) for j in range(1, parts)}  # splitter -> prefix, weight below it
    used, total = 0, None
    while open_at:
        bits = min(probe_bits, KEY_BITS - used)
        rest = KEY_BITS - used - bits
        rows = keys
        if used:
            rows = keys.where(F.shiftright("key", KEY_BITS - used).isin(sorted({p for p, _ in open_at.values()})))
        counted = rows.groupBy(F.shiftright("key", rest).alias("cell")).agg(F.sum("weight").alias("weight")).collect()
        cells: dict[int, list[tuple[int, int]]] = defaultdict(list)
        for r in sorted(counted, key=lambda r: r["cell"]):
            cells[r["cell"] >> bits].append((r["cell"], r["weight"]))
        if total is None:
            total = sum(r["weight"] for r in counted)
            if not total:
                return [top - 1] * (parts - 1)
        slack, still = tolerance * total / parts, {}
        for j, (prefix, below) in open_at.items():
            goal = total * j / parts
            for cell, weight in cells[prefix]:
                if below + weight >= goal or cell == cells[prefix][-1][0]:
                    left, right = goal - below, below + weight - goal
                    if min(left, right) <= slack or not rest:
                        splitters[j] = min((cell if left <= right else cell + 1) << rest, top - 1)
                    else:
                        still[j] = (cell, below)
                    break
                below += weight
        open_at, used = still, used + bits
    return [splitters[j] for j in range(1, parts)]


def part_of(key: Column, splitters: list[int]) -> Column:
    part = F.lit(0)
    for s in splitters:
        part = part + (key >= F.lit(s)).cast("int")
    return part


def shard_documents(docs: DataFrame, shards: int = 40, tolerance: float = 0.005) -> DataFrame:
    """All rows of docs in `shards` shards of nearly equal bytes: doc_id, size, text_crc32, shard, slot.

    size is the UTF-8 length of the text (null: none) plus 16. Slots count 0, 1, ... in a shard, in key order; ties on
    the key follow doc_id. Rows that agree in doc_id and text are never cut apart. Other columns are left out. An empty
    table gives no rows. The driver holds `shards` splitters and a row count per sorted piece and shard, as many as
    there are shuffle partitions and shards together."""
    slim = materialise(
        docs.select(
            "doc_id", (F.octet_length(whole_text()) + 16).cast("long").alias("size"), F.crc32(whole_text()).alias("text_crc32"), text_order_key().alias("key")
        ),
        "shard-keys",
    )
    cuts = histogram_splitters(slim.select("key", F.col("size").alias("weight")), shards, tolerance)
    # The one exchange: ranges of the key are sorted pieces, each within a shard or over the edge of some.
    pieces = sorted_pieces(slim.withColumn("shard", part_of(F.col("key"), cuts)), F.col("key"), F.col("doc_id"), F.col("size"), F.col("text_crc32"), label="shard-pieces")
    counts = sorted((r["shard"], r["piece"], r["count"]) for r in pieces.groupBy("shard", "piece").count().collect())
    starts: dict[int, int] = {}
    held = []
    for shard, piece, many in counts:
        held.append((shard, piece, starts.get(shard, 0)))
        starts[shard] = starts.get(shard, 0) + many
    start = docs.sparkSession.createDataFrame(held, "shard int, piece int, start long")
    order = Window.partitionBy("piece", "shard").orderBy("key", "doc_id", "size", "text_crc32")
    numbered = pieces.withColumn("place", F.row_number().over(order)).join(F.broadcast(start), ["piece", "shard"])
    return numbered.select("doc_id", "size", "text_crc32", "shard", (F.col("start") + F.col("place") - 1).alias("slot"))


def balance(sharded: DataFrame) -> DataFrame:
    """Rows and bytes per shard."""
    return sharded.groupBy("shard").agg(F.count("*").alias("n_rows"), F.sum("size").alias("n_bytes"))


def shard_of_key(key: int, splitters: list[int]) -> int:
    """The driver-side counterpart of part_of, for readers of single rows."""
    return bisect_right(splitters, key)
