"""Byte-level BPE encoding and decoding with a pair occurrence index.

Texts are cut into words as the tokenizer's pattern cuts them; the distinct words of a batch of texts lie one after
another as linked symbols. An index maps each adjacent pair with a rank to all its places. The active rank that is
smallest is applied at all its places, left to right, and the pairs that it makes or breaks are updated, until no rank
is active: for every word that is the order in which BPE merges. Decoding joins the tokens' bytes.
"""

from __future__ import annotations

import hashlib
import heapq
import json
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .base import whole_text
from .tokens import Spans, expand, pieces, text_bytes

BATCH_BYTES = 8 << 20
WHITE, LETTER, NUMBER, OTHER = range(4)


@lru_cache(maxsize=1)
def classes() -> np.ndarray:
    """Class of every code point, as the pattern's \\s, \\p{L} and \\p{N} have them."""
    out = np.full(0x110000, OTHER, np.uint8)
    whole = "".join(map(chr, range(0x110000)))
    for kind, pattern in ((LETTER, r"\p{L}"), (NUMBER, r"\p{N}"), (WHITE, r"\s")):
        for m in regex.finditer(pattern + "+", whole):
            out[m.start() : m.end()] = kind
    return out


def byte_signs() -> dict[str, int]:
    """The vocabulary's printable sign of each byte: itself if printable in Latin-1, else the next free from U+0100."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in set(shown)]
    return {chr(b): b for b in shown} | {chr(256 + k): b for k, b in enumerate(hidden)}


class Vocabulary:
    """Tables of a byte-level BPE file in the tokenizers library's JSON format."""

    def __init__(self, text: str):
        spec = json.loads(text)
        signs, ids = byte_signs(), spec["model"]["vocab"]
        self.special = {t["content"].encode(): t["id"] for t in spec["added_tokens"]}
        raw = [b""] * (1 + max([*ids.values(), *self.special.values()]))
        for token, i in ids.items():
            raw[i] = bytes(signs[ch] for ch in token)
        for content, i in self.special.items():
            raw[i] = content
        self.length = np.array([len(x) for x in raw], np.int64)
        self.start = np.cumsum(self.length) - self.length
        self.raw = np.frombuffer(b"".join(raw), np.uint8)
        self.of_byte = np.zeros(256, np.int32)
        for sign, b in signs.items():
            self.of_byte[b] = ids[sign]
        merges = [m.split(" ") if isinstance(m, str) else m for m in spec["model"]["merges"]]
        self.left = np.array([ids[a] for a, _ in merges], np.int64)
        self.right = np.array([ids[b] for _, b in merges], np.int64)
        self.merged = np.array([ids[a + b] for a, b in merges], np.int32)
        pair = (self.left << 20) | self.right
        self.order = np.argsort(pair)
        self.pairs = pair[self.order]

    def ranks(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Rank of each pair of symbols; -1 without one."""
        pair = (left.astype(np.int64) << 20) | right
        at = np.minimum(np.searchsorted(self.pairs, pair), len(self.pairs) - 1)
        return np.where(self.pairs[at] == pair, self.order[at], -1)


@lru_cache(maxsize=2)
def vocabulary(text: str) -> Vocabulary:
    return Vocabulary(text)


def cut_words(data: np.ndarray, offs: np.ndarray, special: list[bytes]) -> Spans:
    """Byte spans of the words of all rows: letters, numbers or other signs with at most one space before them,
    contractions ('s 't 're 've 'm 'll 'd), and white space; special strings are words of their own."""
    raw = data.tobytes()
    edges, alone = [offs], []
    for content in special:
        at = raw.find(content)
        while at >= 0:
            row = int(np.searchsorted(offs, at, "right")) - 1
            if at + len(content) <= offs[row + 1]:
                alone.append((at, at + len(content)))
                at = raw.find(content, at + len(content))
            else:
                at = raw.find(content, at + 1)
    if alone:
        edges.append(np.array(alone).ravel())
    edge_bytes = np.unique(np.concatenate(edges))
    points = np.frombuffer(raw.decode("utf-8").encode("utf-32-le"), np.uint32)
    n = len(points)
    if not n:
        return Spans(data, offs, np.zeros(0, np.int64), np.zeros(0, np.int64))
    first_byte = np.flatnonzero((data & 0xC0) != 0x80)
    kind = classes()[points]
    edge = np.zeros(n + 1, bool)
    edge[np.searchsorted(first_byte, edge_bytes)] = True
    start = np.ones(n, bool)
    start[1:] = (kind[1:] != kind[:-1]) | edge[1:-1]
    # The last white space before a word: a space joins the word, anything else stands alone.
    last = np.flatnonzero((kind[:-1] == WHITE) & (kind[1:] != WHITE) & ~edge[1:-1])
    start[last] = True
    start[last[points[last] == 32] + 1] = False
    # Contractions begin at an apostrophe that begins a word.
    mark = np.flatnonzero(start[:-1] & (points[:-1] == 39) & (kind[1:] == LETTER) & ~edge[1:-1])
    if len(mark):
        one = points[mark + 1]
        two = np.where((mark + 2 < n), points[np.minimum(mark + 2, n - 1)], 0)
        two = np.where(edge[np.minimum(mark + 2, n)], 0, two)
        short = np.isin(one, [ord(c) for c in "stmd"])
        long = ((one == ord("r")) & (two == ord("e"))) | ((one == ord("v")) & (two == ord("e"))) | ((one == ord("l")) & (two == ord("l")))
        hit = mark[short | long]
        end = hit + np.where(short[short | long], 2, 3)
        start[hit + 1] = False
        start[end[end < n]] = True
    for a, b in alone:
        i, j = np.searchsorted(first_byte, [a, b])
        start[i:j] = False
        start[i] = True
        if j < n:
            start[j] = True
    begin = first_byte[start]
    return Spans(data, offs, begin, np.append(begin[1:], len(data)))


def distinct(w: Spans) -> tuple[np.ndarray, np.ndarray]:
    """A representative of each distinct word, and each word's number among them; compared byte by byte."""
    _, where, number = np.unique(w.hashes(), return_index=True, return_inverse=True)
    size = w.ends - w.starts
    same = size == size[where[number]]
    at = np.flatnonzero(same)
    step = 1 << 18
    for a in range(0, len(at), step):
        mine = at[a : a + step]
        theirs = where[number[mine]]
        differs = w.data[expand(w.starts[mine], size[mine])] != w.data[expand(w.starts[theirs], size[mine])]
        if differs.any():
            same[np.repeat(mine, size[mine])[differs]] = False
    odd = np.flatnonzero(~same)  # a hash that two words share
    number[odd] = len(where) + np.arange(len(odd))
    return np.append(where, odd), number


def merge_words(v: Vocabulary, symbol: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Tokens of words given as byte symbols; first[i] is where word i begins. Returns tokens and where each word's begin."""
    n = len(symbol)
    symbol = symbol.copy()
    after = np.arange(1, n + 1, dtype=np.int32)
    after[first[1:] - 1] = n  # n: none
    before = np.arange(-1, n - 1, dtype=np.int32)
    before[first[:-1][first[:-1] < n]] = -1
    after = np.append(after, n)
    alive = np.ones(n + 1, bool)
    alive[n] = False
    symbol = np.append(symbol, -1)
    index: dict[int, list[np.ndarray]] = {}
    heap: list[int] = []

    def note(places: np.ndarray) -> None:
        """Enter the pairs that start at these places."""
        rank = v.ranks(symbol[places], symbol[after[places]])
        real = rank >= 0
        places, rank = places[real], rank[real]
        if not len(places):
            return
        order = np.argsort(rank, kind="stable")
        places, rank = places[order], rank[order]
        cuts = np.flatnonzero(rank[1:] != rank[:-1]) + 1
        for r, group in zip(rank[np.append(0, cuts)].tolist(), np.split(places, cuts), strict=True):
            if r in index:
                index[r].append(group)
            else:
                index[r] = [group]
                heapq.heappush(heap, r)

    note(np.flatnonzero(after[:-1] < n).astype(np.int32))
    while heap:
        rank = heapq.heappop(heap)
        held = index.pop(rank)
        places = held[0] if len(held) == 1 else np.unique(np.concatenate(held))
        a, b = v.left[rank], v.right[rank]
        follow = after[places]
        good = (symbol[places] == a) & (symbol[follow] == b) & alive[places]
        places, follow = places[good], follow[good]
        if a == b and len(places) > 1:  # in a run of one symbol every second place merges
            fresh = np.ones(len(places), bool)
            fresh[1:] = follow[:-1] != places[1:]
            head = np.flatnonzero(fresh)
            nth = np.arange(len(places)) - np.repeat(head, np.diff(np.append(head, len(places))))
            places, follow = places[nth % 2 == 0], follow[nth % 2 == 0]
        if not len(places):
            continue
        symbol[places] = v.merged[rank]
        alive[follow] = False
        symbol[follow] = -1
        beyond = after[follow]
        after[places] = beyond
        inner = beyond < n
        before[beyond[inner]] = places[inner]
        ahead = before[places]
        touched = np.concatenate([places[inner], ahead[ahead >= 0]])
        note(np.unique(touched) if a == b else touched)
    kept = np.flatnonzero(alive[:n])
    return symbol[kept], np.searchsorted(kept, first)


def encode(v: Vocabulary, column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Ids of all rows one after another, and where each row's begin (one more entry than rows)."""
    data, offs = text_bytes(column)
    w = cut_words(data, offs, list(v.special))
    if not len(w.starts):
        return np.zeros(0, np.int32), np.zeros(len(offs), np.int64)
    where, number = distinct(w)
    size = w.ends[where] - w.starts[where]
    symbol = v.of_byte[data[expand(w.starts[where], size)]]
    tokens, first = merge_words(v, symbol, np.append(0, np.cumsum(size)))
    count = np.diff(first)
    for content, i in v.special.items():
        for k in np.flatnonzero(size == len(content)):
            if data[w.starts[where[k]] : w.ends[where[k]]].tobytes() == content:
                first[k] = len(tokens)
                count[k] = 1
                tokens = np.append(tokens, np.int32(i))
    first = first[: len(where)]
    per_word = count[number]
    ends = np.append(0, np.cumsum(per_word))
    return tokens[expand(first[number], per_word)], ends[w.first]


def decode(v: Vocabulary, ids: np.ndarray, first: np.ndarray) -> list[str]:
    size = v.length[ids]
    raw = v.raw[expand(v.start[ids], size)].tobytes() if len(ids) else b""
    ends = np.append(0, np.cumsum(size))[first]
    return [raw[a:b].decode("utf-8", "replace") for a, b in zip(ends[:-1], ends[1:], strict=True)]


def _digest(shared, with_ids: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = vocabulary(shared.value)
        for batch in gathered(batches, BATCH_BYTES):
            ids, first = encode(v, batch.column("text"))
            flat = ids.astype("<u4").tobytes()
            out = [hashlib.sha256(flat[4 * a : 4 * b]).hexdigest() for a, b in zip(first[:-1], first[1:], strict=True)]
            back = [hashlib.sha256(x.encode()).hexdigest() for x in decode(v, ids, first)]
            columns = {"doc_id": batch.column("doc_id"), "n_tokens": pa.array(np.diff(first)), "ids_sha256": pa.array(out), "decoded_sha256": pa.array(back)}
            if with_ids:
                columns["ids"] = pa.ListArray.from_arrays(pa.array(first.astype(np.int32)), pa.array(ids, pa.int32()))
            yield pa.RecordBatch.from_pydict(columns)

    return run


def gathered(batches: Iterator[pa.RecordBatch], most: int) -> Iterator[pa.RecordBatch]:
    """Small batches joined, and large ones cut, to about `most` text bytes."""
    held, size = [], 0
    for batch in pieces(batches, most=most):
        held.append(batch)
        size += batch.column("text").nbytes
        if size >= most:
            yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]
            held, size = [], 0
    if held:
        yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]


def _ids(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = vocabulary(shared.value)
        for batch in gathered(batches, BATCH_BYTES):
            ids, first = encode(v, batch.column("text"))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.ListArray.from_arrays(pa.array(first.astype(np.int32)), pa.array(ids, pa.int32()))], names=["doc_id", "ids"])

    return run


def _texts(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = vocabulary(shared.value)
        for batch in batches:
            lists = batch.column("ids").fill_null([]) if batch.column("ids").null_count else batch.column("ids")
            first = np.append(0, np.cumsum(pc.list_value_length(lists).to_numpy()))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(decode(v, lists.flatten().to_numpy(), first), pa.string())], names=["doc_id", "text"])

    return run


def _shared(docs: DataFrame, path: str):
    """The vocabulary file, a few MB, sent once to each executor."""
    with open(path, encoding="utf-8") as f:
        return docs.sparkSession.sparkContext.broadcast(f.read())


def encode_documents(docs: DataFrame, path: str) -> DataFrame:
    """doc_id and ids (array of int) of each row's whole text; null or empty text has none. path: a byte-level BPE file."""
    return docs.select("doc_id", whole_text().alias("text")).mapInArrow(_ids(_shared(docs, path)), "doc_id long, ids array<int>")


def decode_documents(encoded: DataFrame, path: str) -> DataFrame:
    """doc_id and text of each row's ids; null ids count as none."""
    return encoded.select("doc_id", F.coalesce("ids", F.array().cast("array<int>")).alias("ids")).mapInArrow(_texts(_shared(encoded, path)), "doc_id long, text string")


def round_trip(docs: DataFrame, path: str, with_ids: bool = False) -> DataFrame:
    """doc_id, n_tokens, ids_sha256 (ids as little-endian 32-bit integers) and decoded_sha256 of each row's whole text; ids too if wanted."""
    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * with_ids
    return docs.select("doc_id", whole_text().alias("text")).mapInArrow(_digest(_shared(docs, path), with_ids), schema)
