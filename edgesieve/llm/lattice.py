"""Sampled segmentation over a piece lattice: forward filtering, backward sampling.

The lattice of a text falls apart where no piece can cross: before each run of
blanks and around line ends. Distinct segments of a batch are filtered forwards
once; each occurrence is then sampled backwards with random numbers that depend
on the row's key and the place in its text alone, so any layout of the rows
gives the same pieces. Pieces are byte strings with a blank for the mark of a
word's start, and unknown characters fall back to byte pieces, so the pieces of
a text always join to its bytes.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from edgesieve.llm.textkernel import U64, HashTable, flat, hash_between, mix, pieces, prefix_hash

#: Text bytes whose lattices are held at once.
PIECE_BYTES = 1_200_000
#: Bytes from which a segment, such as a text without blanks, is worked on by itself and not in step with others.
LONG = 2_000


class Pieces:
    """The pieces of a SentencePiece model with byte fallback, as bytes with log probabilities.

    The model's ranks stand for frequencies by Zipf's law, as merge ranks are no
    probabilities; ``sharpness`` above 1 favours frequent pieces. Byte pieces
    are edges only where no other piece has that single byte.
    """

    def __init__(self, path: str, sharpness: float = 1.0):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        n = model.get_piece_size()
        text, use, self.bytes_of = [], [], {}
        for i in range(n):
            name = model.id_to_piece(i)
            if model.is_byte(i):
                self.bytes_of[int(name[1:-1], 16)] = i
                text.append(bytes([int(name[1:-1], 16)]))
            elif model.is_control(i) or model.is_unknown(i) or model.is_unused(i):
                text.append(b"")
            else:
                text.append(name.replace("▁", " ").encode())
                use.append(i)
        if len(self.bytes_of) < 256:
            raise ValueError("the model has no piece for each byte, so decoding would lose text")
        order = sorted(use, key=lambda i: (-model.get_score(i), i))
        score = np.full(n, -np.inf)
        score[order] = -np.log(np.arange(len(order)) + 2.7) * sharpness
        single = {text[i][0] for i in use if len(text[i]) == 1}
        low = -np.log(n) * sharpness - 4
        for b, i in self.bytes_of.items():
            if b not in single:
                score[i] = low
                use.append(i)
        self.score = score.astype(np.float32)
        self.length = np.array([len(t) for t in text], dtype=np.int64)
        self.data = np.frombuffer(b"".join(text), dtype=np.uint8)
        self.start = np.concatenate(([0], np.cumsum(self.length)[:-1]))
        self.lengths = sorted({len(text[i]) for i in use})
        self.ids = np.array(use, dtype=np.int32)
        sums = prefix_hash(self.data)
        self.table = HashTable(self._key(hash_between(sums, self.start[use], self.start[use] + self.length[use]), self.length[use]))

    @staticmethod
    def _key(h: np.ndarray, length) -> np.ndarray:
        return h ^ (np.asarray(length, dtype=np.uint64) << U64(57))

    def find(self, sums: np.ndarray, start: np.ndarray, length: int) -> np.ndarray:
        row = self.table.find(self._key(hash_between(sums, start, start + length), length))
        return np.where(row >= 0, self.ids[row], -1)

    def join(self, ids: np.ndarray) -> np.ndarray:
        """The bytes of pieces one after the other."""
        length = self.length[ids]
        ends = np.cumsum(length)
        at = np.repeat(self.start[ids] - (ends - length), length) + np.arange(int(ends[-1]) if len(ends) else 0)
        return self.data[at]


@lru_cache(maxsize=2)
def pieces_of(path: str, sharpness: float) -> Pieces:
    return Pieces(path, sharpness)


def _segments(data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    blank, line = data == 32, data == 10
    cut = np.zeros(len(data), dtype=bool)
    cut[at[:-1][at[:-1] < len(data)]] = True
    cut[1:] |= (blank[1:] & ~blank[:-1]) | line[1:] | line[:-1]
    starts = np.flatnonzero(cut)
    return starts, np.append(starts[1:], len(data))


def _filter_alone(score: np.ndarray, lengths: list[int]) -> None:
    """The same for one long segment, in place: a walk over the pieces that end at each byte, then whole columns at once."""
    rows, columns = np.nonzero(np.isfinite(score))
    sizes, values = np.array(lengths)[columns].tolist(), score[rows, columns].tolist()
    heads = np.searchsorted(rows, np.arange(len(score) + 1)).tolist()
    alpha = [0.0] + [-math.inf] * len(score)
    for end in range(len(score)):
        ways = [v + alpha[end + 1 - size] for v, size in zip(values[heads[end] : heads[end + 1]], sizes[heads[end] : heads[end + 1]], strict=True) if size <= end + 1]
        top = max(ways, default=-math.inf)
        if top > -math.inf:
            alpha[end + 1] = top + math.log(sum(math.exp(w - top) for w in ways))
    reach = np.array(alpha)
    for a in range(0, len(score), 100_000):
        part = score[a : a + 100_000]
        for j, size in enumerate(lengths):
            from_ = np.arange(a, a + len(part)) + 1 - size
            part[:, j] += np.where(from_ >= 0, reach[np.maximum(from_, 0)] - reach[a + 1 : a + 1 + len(part)], -np.inf)
        part[:] = np.cumsum(np.exp(np.where(np.isnan(part), -np.inf, part)), axis=1)


def _filter(model: Pieces, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For each byte place of the segments (longest first): cumulative weights and ids of the pieces that end there."""
    length = ends - starts
    at = np.concatenate(([0], np.cumsum(length)))
    flat_data = data[np.repeat(starts - at[:-1], length) + np.arange(at[-1])]
    sums, left = prefix_hash(flat_data), np.repeat(at[1:], length) - np.arange(at[-1])
    ids = np.full((len(flat_data), len(model.lengths)), -1, dtype=np.int32)
    for j, size in enumerate(model.lengths):
        here = np.flatnonzero(left >= size)
        if not len(here):
            break
        ids[here + size - 1, j] = model.find(sums, here, size)
    found = np.flatnonzero((ids >= 0).any(axis=0))  # lengths that no piece here has would only be empty columns
    ids, lengths = ids[:, found], [model.lengths[j] for j in found]
    score = np.where(ids >= 0, model.score[ids], -np.inf).astype(np.float32)
    alpha = np.full(len(flat_data) + len(starts), -np.inf, dtype=np.float32)
    first = at[:-1] + np.arange(len(starts))
    alpha[first] = 0
    # which way a segment goes depends on its own length only, so its numbers don't depend on its neighbours
    alone = int(np.searchsorted(-length, -LONG, side="left"))
    for i in range(alone):
        _filter_alone(score[at[i] : at[i + 1]], lengths)
    for q in range(1, int(length[alone]) + 1 if len(length) > alone else 1):
        k = int(np.searchsorted(-length, -q, side="right"))  # those with q bytes or more come first
        end = at[alone:k] + q - 1
        value = score[end]
        for j, size in enumerate(lengths):
            if size > q:
                value[:, j:] = -np.inf
                break
            value[:, j] += alpha[first[alone:k] + q - size]
        top = value.max(axis=1, keepdims=True)
        # a place inside a character may end no piece
        weight = np.exp(value - np.where(np.isfinite(top), top, 0))
        total = np.cumsum(weight, axis=1)
        score[end] = total
        with np.errstate(divide="ignore"):
            alpha[first[alone:k] + q] = np.log(total[:, -1]) + np.where(np.isfinite(top[:, 0]), top[:, 0], -np.inf)
    return score, ids, at


def sample(model: Pieces, data: np.ndarray, at: np.ndarray, keys: np.ndarray, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """Piece ids of all rows one after the other, and each row's first (one longer)."""
    if not len(data):
        return np.zeros(0, dtype=np.int32), np.zeros(len(at), dtype=np.int64)
    starts, ends = _segments(data, at)
    name = hash_between(prefix_hash(data), starts, ends) ^ ((ends - starts).astype(np.uint64) << U64(40))
    _, first, which = np.unique(name, return_index=True, return_inverse=True)
    order = np.argsort(-(ends - starts)[first], kind="stable")
    place = np.empty_like(order)
    place[order] = np.arange(len(order))
    weights, ids, offset = _filter(model, data, starts[first[order]], ends[first[order]])
    base = offset[place[which]]
    row = np.searchsorted(at, starts, side="right") - 1
    stream = mix(mix(keys.view(np.uint64) ^ U64(seed * 2 + 1)))[row]
    found = np.full(len(data), -1, dtype=np.int32)
    long = ends - starts > LONG
    for i in np.flatnonzero(long).tolist():
        spots = np.arange(starts[i], ends[i] + 1) - at[row[i]]
        u = (mix(stream[i] + spots.astype(np.uint64) * U64(0x9E3779B97F4A7C15)) >> U64(40)).astype(np.float32) * np.float32(2.0**-24)
        q = int(ends[i] - starts[i])
        while q:
            line = weights[base[i] + q - 1]
            pick = min(int((line <= u[q] * line[-1]).sum()), len(line) - 1)
            chosen = ids[base[i] + q - 1, pick]
            q -= int(model.length[chosen])
            found[starts[i] + q] = chosen
    live = np.flatnonzero(~long)
    q = (ends - starts)[live]
    while len(live):
        end = base[live] + q - 1
        spot = (starts[live] + q - at[row[live]]).astype(np.uint64)
        u = (mix(stream[live] + spot * U64(0x9E3779B97F4A7C15)) >> U64(40)).astype(np.float32) * np.float32(2.0**-24)
        line = weights[end]
        pick = np.minimum((line <= (u * line[:, -1])[:, None]).sum(axis=1), line.shape[1] - 1)
        chosen = ids[end, pick]
        q = q - model.length[chosen]
        found[starts[live] + q] = chosen
        more = q > 0
        live, q = live[more], q[more]
    hits = np.flatnonzero(found >= 0)
    return found[hits], np.searchsorted(hits, at)


def sample_pieces(docs: DataFrame, path: str, seed: int = 1, sharpness: float = 1.0, with_ids: bool = True) -> DataFrame:
    """(doc_id, n_pieces, ids_crc32, decoded_crc32, lossless[, ids]) for each row.

    ``lossless`` tells that the pieces join to the text's bytes. Null and empty
    texts have no pieces and are lossless; equal rows get equal pieces, equal
    texts of different ids their own samples; a null id draws as id 0.
    """
    names = ["doc_id", "n_pieces", "ids_crc32", "decoded_crc32", "lossless", *["ids"] * with_ids]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = pieces_of(path, sharpness)
        for batch in batches:
            keys = batch.column(0).fill_null(0).to_numpy().astype(np.int64)
            for a, b, data, at in pieces(*flat(batch.column(1)), PIECE_BYTES):
                ids, first = sample(model, data, at, keys[a:b], seed)
                decoded = model.join(ids)
                n = np.diff(first)
                out = [ids[i:j] for i, j in zip(first[:-1].tolist(), first[1:].tolist(), strict=True)]
                size = np.concatenate(([0], np.cumsum(model.length[ids])))[first]
                texts = [decoded[i:j] for i, j in zip(size[:-1].tolist(), size[1:].tolist(), strict=True)]
                good = [bool(np.array_equal(t, data[i:j])) for t, i, j in zip(texts, at[:-1].tolist(), at[1:].tolist(), strict=True)]
                columns = [batch.column(0).slice(a, b - a), pa.array(n.astype(np.int32)), pa.array([zlib.crc32(x.astype("<u4")) for x in out], pa.int64()), pa.array([zlib.crc32(np.ascontiguousarray(t)) for t in texts], pa.int64()), pa.array(good)]
                if with_ids:
                    columns.append(pa.ListArray.from_arrays(pa.array(first.astype(np.int32)), pa.array(ids)))
                yield pa.RecordBatch.from_arrays(columns, names=names)

    schema = "doc_id long, n_pieces int, ids_crc32 long, decoded_crc32 long, lossless boolean" + ", ids array<int>" * with_ids
    return docs.select("doc_id", "text").mapInArrow(run, schema)


def decode_pieces(encoded: DataFrame, path: str) -> DataFrame:
    """(doc_id, text) from (doc_id, ids): the bytes of the pieces joined."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = pieces_of(path, 1.0)
        for batch in batches:
            texts = [model.join(np.asarray(x.values if x.is_valid else [], dtype=np.int64)).tobytes().decode("utf-8", "replace") for x in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, text string")
