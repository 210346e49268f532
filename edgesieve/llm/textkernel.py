"""Vectorised text kernels over Arrow batches: words, their hashes, and open-addressed tables.

Texts are handled as one byte buffer with offsets, in pieces of bounded size, so
that memory follows the piece and not the batch. Whole texts are always used.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Bytes of text worked on at once; one longer text is a piece of its own.
PIECE_BYTES = 500_000
U64 = np.uint64

_BLANK = np.zeros(256, dtype=bool)
_BLANK[[0x20, *range(0x09, 0x0E)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_RANDOM = np.random.Generator(np.random.PCG64(20240229)).integers(1, 1 << 63, size=258, dtype=np.uint64)
_BYTE_VALUE = _RANDOM[:256] * U64(2) + U64(1)
_BASE = int(_RANDOM[256]) | 5
_INVERSE = pow(_BASE, -1, 1 << 64)
_powers: dict[int, np.ndarray] = {}


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser on unsigned 64-bit values."""
    x = x ^ (x >> U64(30))
    x = x * U64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U64(27))
    x = x * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(31))


def _power(base: int, n: int) -> np.ndarray:
    have = _powers.get(base)
    if have is None or len(have) < n:
        grown = np.full(max(n, PIECE_BYTES + 1), base, dtype=np.uint64)
        grown[0] = 1
        have = _powers[base] = np.multiply.accumulate(grown)
    return have[:n]


def flat(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a string column and the offsets of its rows; nulls are empty texts."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column, "")
    wide = pa.types.is_large_string(column.type)
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, dtype=np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    if data is None or not len(column) or at[-1] == at[0]:
        return np.zeros(0, dtype=np.uint8), np.zeros(len(column) + 1, dtype=np.int64)
    return np.frombuffer(data, dtype=np.uint8)[at[0] : at[-1]], at - at[0]


def pieces(data: np.ndarray, at: np.ndarray, most: int = PIECE_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Runs of rows of about ``most`` bytes: first row, end row, bytes, offsets."""
    rows, row = len(at) - 1, 0
    while row < rows:
        end = max(row + 1, int(np.searchsorted(at, at[row] + most, side="right")) - 1)
        yield row, end, data[at[row] : at[end]], at[row : end + 1] - at[row]
        row = end


def prefix_hash(data: np.ndarray, lower: bool = False) -> np.ndarray:
    """Running polynomial sums, one longer than the data; see :func:`hash_between`."""
    out = np.zeros(len(data) + 1, dtype=np.uint64)
    values = _BYTE_VALUE[_LOWER[data] if lower else data]
    values *= _power(_BASE, len(data))
    np.cumsum(values, out=out[1:])
    return out


def hash_between(sums: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hashes of the byte runs [start, end), equal for equal runs wherever they stand."""
    return mix((sums[end] - sums[start]) * _power(_INVERSE, len(sums))[start])


#: Bytes that are no part of a term: ASCII but for letters, digits and the apostrophe.
NOT_TERM = np.ones(256, dtype=bool)
NOT_TERM[[*range(48, 58), *range(65, 91), *range(97, 123), 39, *range(128, 256)]] = False


def word_bounds(data: np.ndarray, at: np.ndarray, blank: np.ndarray = _BLANK) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the runs without blanks, and for each row the first word's number (one longer)."""
    if not len(data):
        none = np.zeros(0, dtype=np.int64)
        return none, none, np.zeros(len(at), dtype=np.int64)
    word = ~blank[data]
    edge = np.zeros(len(data), dtype=bool)
    edge[at[:-1][at[:-1] < len(data)]] = True
    start = word.copy()
    start[1:] &= ~word[:-1] | edge[1:]
    last = word.copy()
    last[:-1] &= ~word[1:] | edge[1:]
    starts, ends = np.flatnonzero(start), np.flatnonzero(last) + 1
    return starts, ends, np.searchsorted(starts, at)


def word_hashes(data: np.ndarray, at: np.ndarray, lower: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """A hash for each word, and for each row its first word's number (one longer)."""
    starts, ends, first = word_bounds(data, at)
    return hash_between(prefix_hash(data, lower), starts, ends), first


def run_hashes(words: np.ndarray, size: int) -> np.ndarray:
    """For each start a hash of ``size`` words in a row, over the whole array."""
    n = len(words) - size + 1
    if n <= 0:
        return np.zeros(0, dtype=np.uint64)
    out = words[:n].copy()
    for j in range(1, size):
        out = mix(out * U64(0x9E3779B97F4A7C15) + words[j : j + n])
    return out


def shingle_sets(data: np.ndarray, at: np.ndarray, size: int) -> list[np.ndarray]:
    """For each row the sorted distinct hashes of its runs of ``size`` lower-cased words.

    A text with fewer words has its whole sequence as its one run; without words, none.
    """
    words, first = word_hashes(data, at)
    runs = run_hashes(words, size)
    out = []
    for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True):
        if b - a >= size:
            out.append(np.unique(runs[a : b - size + 1]))
        elif b > a:
            part = words[a:b]
            out.append(run_hashes(part, b - a) ^ U64(b - a))
        else:
            out.append(words[:0])
    return out


class HashTable:
    """Vectorised open addressing from unsigned 64-bit keys to row numbers of the key array."""

    def __init__(self, keys: np.ndarray):
        bits = max(4, int(len(keys) * 2).bit_length())
        self.shift, self.mask = U64(64 - bits), (1 << bits) - 1
        self.rows = np.full(1 << bits, -1, dtype=np.int32)
        self.keys = keys
        left = np.arange(len(keys), dtype=np.int32)
        place = self._home(keys)
        self.reach = 0
        while len(left):
            self.reach += 1
            free = self.rows[place] < 0
            self.rows[place[free]] = left[free]  # of several for one place the last stays
            lost = self.rows[place] != left
            left, place = left[lost], (place[lost] + 1) & self.mask

    def _home(self, keys: np.ndarray) -> np.ndarray:
        return ((keys * U64(0x9E3779B97F4A7C15)) >> self.shift).astype(np.int64)

    def find(self, keys: np.ndarray) -> np.ndarray:
        """Row number of each key, or -1."""
        place = self._home(keys)
        out = self.rows[place]
        if not len(self.keys):
            return out
        wrong = np.flatnonzero((out >= 0) & (self.keys[out] != keys))
        place = place[wrong]
        for _ in range(self.reach):
            if not len(wrong):
                break
            place = (place + 1) & self.mask
            row = self.rows[place]
            out[wrong] = row
            go = (row >= 0) & (self.keys[row] != keys[wrong])
            wrong, place = wrong[go], place[go]
        out[wrong] = -1  # no key is further from its home than ``reach``
        return out


def batches_of(batch: pa.RecordBatch, rows: int) -> Iterator[pa.RecordBatch]:
    for i in range(0, batch.num_rows, rows):
        yield batch.slice(i, rows)
