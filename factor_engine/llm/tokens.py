"""Words of Arrow text columns as NumPy arrays of byte spans and 64-bit hashes; no Python object per word."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

U64 = np.uint64
CHUNK_BYTES = 2 << 20
BLOCK_WORDS = 1 << 17


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = (x ^ (x >> U64(30))) * U64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U64(27))) * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(31))


def seeded(seed: int, n: int) -> np.ndarray:
    return mix((np.arange(1, n + 1, dtype=U64) + U64(seed)) * U64(0x9E3779B97F4A7C15))


BYTE_CODE = seeded(1, 256)
_PLACES = seeded(2, 4096) | U64(1)


def place_codes(n: int) -> np.ndarray:
    global _PLACES
    if n > len(_PLACES):
        _PLACES = seeded(2, 2 * n) | U64(1)
    return _PLACES


def pieces(batches: Iterator[pa.RecordBatch], column: str = "text", most: int = CHUNK_BYTES) -> Iterator[pa.RecordBatch]:
    """The batches cut into slices of about `most` text bytes, one row at least: bounds what a kernel holds at once."""
    for batch in batches:
        if not batch.num_rows:
            continue
        lengths = pc.binary_length(batch.column(column)).fill_null(0).to_numpy(zero_copy_only=False)
        groups = np.cumsum(lengths) // most
        cuts = [0, *(np.flatnonzero(np.diff(groups)) + 1).tolist(), batch.num_rows]
        for a, b in zip(cuts, cuts[1:], strict=False):
            if b > a:
                yield batch.slice(a, b - a)


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of all rows, one after another, and the rows' offsets in them; null counts as empty."""
    column = column.cast(pa.large_string()).fill_null("")
    _, offsets, data = column.buffers()
    offs = np.frombuffer(offsets, dtype=np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, dtype=np.uint8)[offs[0] : offs[-1]] if data is not None and data.size else np.zeros(0, np.uint8)
    return raw, offs - offs[0]


SPACE = np.zeros(256, bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True


class Spans:
    """Words of several rows: byte starts and ends, and first[i] = index of the first word of row i."""

    def __init__(self, data: np.ndarray, offs: np.ndarray, starts: np.ndarray, ends: np.ndarray):
        self.data, self.offs, self.starts, self.ends = data, offs, starts, ends
        self.first = np.searchsorted(starts, offs)

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.first)

    def rows(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.offs) - 1), self.counts)

    def hashes(self) -> np.ndarray:
        out = np.empty(len(self.starts), U64)
        for a in range(0, len(out), BLOCK_WORDS):
            s, e = self.starts[a : a + BLOCK_WORDS], self.ends[a : a + BLOCK_WORDS]
            n = e - s
            at = np.cumsum(n) - n
            within = np.arange(at[-1] + n[-1]) - np.repeat(at, n)
            codes = BYTE_CODE[self.data[within + np.repeat(s, n)]] * place_codes(int(n.max()))[within]
            out[a : a + BLOCK_WORDS] = mix(np.add.reduceat(codes, at) + n.astype(U64))
        return out


def _bounded(offs: np.ndarray, inside: np.ndarray, fresh: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of runs: inside marks bytes of words, fresh those that begin a word even after another one."""
    n = len(inside)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    edge = np.zeros(n + 1, bool)
    edge[offs] = True
    start = inside.copy()
    start[1:] &= ~inside[:-1] | fresh[1:]
    start |= inside & edge[:-1]
    stop = np.zeros(n, bool)
    stop[:-1] = inside[:-1] & (~inside[1:] | start[1:])
    stop[-1] = inside[-1]
    return np.flatnonzero(start), np.flatnonzero(stop) + 1


def words(column: pa.Array) -> Spans:
    """Runs of bytes other than ASCII white space."""
    data, offs = text_bytes(column)
    inside = ~SPACE[data]
    return Spans(data, offs, *_bounded(offs, inside, np.zeros(len(data), bool)))


KIND = np.full(256, 2, np.uint8)  # 0 white space, 1 letters and digits, 2 other signs
KIND[SPACE] = 0
KIND[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = 1
FOLD = np.arange(256, dtype=np.uint8)
FOLD[65:91] += 32


def tokens(column: pa.Array) -> Spans:
    """Runs of letters and digits, and runs of one repeated sign; A-Z count as a-z."""
    data, offs = text_bytes(column)
    data = FOLD[data]
    kind = KIND[data]
    fresh = np.zeros(len(data), bool)
    if len(data):
        fresh[1:] = (kind[1:] != kind[:-1]) | ((kind[1:] == 2) & (data[1:] != data[:-1]))
    return Spans(data, offs, *_bounded(offs, kind > 0, fresh))


def grams(hashes: np.ndarray, n: int) -> np.ndarray:
    """Order-aware hashes of n words in a row, one per start; those that run over a row's end are the caller's to drop."""
    if len(hashes) < n:
        return np.zeros(0, U64)
    out = np.zeros(len(hashes) - n + 1, U64)
    for k in range(n):
        out = mix(out * U64(0x9E3779B97F4A7C15) + hashes[k : len(hashes) - n + 1 + k])
    return out


def expand(starts: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """starts[i], starts[i] + 1, ... counts[i] times, for all i."""
    return np.arange(int(counts.sum())) + np.repeat(starts - (np.cumsum(counts) - counts), counts)
