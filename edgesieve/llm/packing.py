"""Packing along a Hilbert curve: neighbouring documents share training sequences.

A document's hashed bag of terms is projected to a few dimensions by random
signs, the projections are quantised, and rows are ordered by the Hilbert index
of their cell. The curve is cut into ranges of about equal bytes, one for each
partition; tokens are laid along it in each and cut into sequences.
"""

from __future__ import annotations

import json
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgesieve.llm.hilbert import index_array
from edgesieve.llm.textkernel import U64, batches_of, flat, mix, pieces, word_hashes
from edgesieve.runtime import stage, unstage

DIMS, BITS = 4, 8
KEY_BITS = DIMS * BITS
#: Text bytes in a range of the curve, and the most ranges.
RANGE_BYTES, MOST_RANGES = 16_000_000, 1 << 18
#: Bits of the cells that are counted first to find the ranges: about four cells a range.
LEAST_CELL_BITS, MOST_CELL_BITS = 16, 20
PIECE = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, padded_length long"


def curve_keys(data: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Hilbert index of each row's projected term vector; texts without words lie at the centre's cell."""
    words, first = word_hashes(data, at)
    rows = len(at) - 1
    coords = np.full((rows, DIMS), 1 << (BITS - 1), dtype=np.int64)
    count = np.diff(first)
    some = np.flatnonzero(count > 0)
    if len(some):
        heads = first[:-1][some]
        for j in range(DIMS):
            signs = 1.0 - 2.0 * ((words >> U64(7 * j + 3)) & U64(1)).astype(np.float32)
            value = np.add.reduceat(signs, heads) / np.sqrt(count[some])
            # a logistic curve spreads the normal law of the projections over the cells
            coords[some, j] = np.minimum((1 << BITS) / (1 + np.exp(-1.702 * np.clip(value / 2, -8, 8))), (1 << BITS) - 1).astype(np.int64)
    return index_array(coords, BITS)


class Encoder:
    """Token ids of a byte-level BPE file of the ``tokenizers`` library.

    The same ranks run in a faster engine; texts that hold a special token's
    string go through ``tokenizers`` itself, as does any text that engine refuses.
    """

    def __init__(self, path: str):
        import tiktoken
        from tokenizers import Tokenizer

        self.exact = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.special = [t["content"] for t in spec.get("added_tokens", [])]
        letters = _byte_letters()
        ranks = {bytes(letters[c] for c in token): i for token, i in spec["model"]["vocab"].items() if token not in self.special}
        self.width = np.dtype("<u2") if max(ranks.values()) < 65_536 and all(i < 65_536 for i in (t["id"] for t in spec.get("added_tokens", []))) else np.dtype("<u4")
        self.fast = tiktoken.Encoding("ranks", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})

    def encode(self, text: str) -> np.ndarray:
        if not any(s in text for s in self.special):
            try:
                return np.array(self.fast.encode_ordinary(text), dtype=self.width)
            except BaseException as error:  # the engine's own panics aren't Exceptions
                if isinstance(error, (KeyboardInterrupt, SystemExit, MemoryError)):
                    raise
        return np.array(self.exact.encode(text, add_special_tokens=False).ids, dtype=self.width)


#: Fixed value: how byte-level BPE cuts a text before merging.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


def _byte_letters() -> dict[str, int]:
    """The letter that stands for each byte in a byte-level vocabulary."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    other = [b for b in range(256) if b not in plain]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(other)}


@lru_cache(maxsize=2)
def encoder(path: str) -> Encoder:
    return Encoder(path)


def _key_bytes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for _, _, part, offsets in pieces(*flat(batch.column(0))):
            key, which = np.unique(curve_keys(part, offsets), return_inverse=True)
            yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(np.bincount(which, weights=np.diff(offsets) + 64).astype(np.int64))], names=["key", "bytes"])


class Ranges:
    """The cut of the curve: which range, or which of several, a key's rows go to.

    ``cells`` are (first key, bytes) without the hot keys' bytes, and neighbours
    share a range while they fit. A hot key, one text or rows that look alike, has
    ranges of its own behind its cell's, over which its rows are dealt by id.
    """

    def __init__(self, cells: dict[int, int], hot: list[tuple[int, int]], size: int):
        # a hot key ends the cell that it stands in
        weight = {0: 0} | cells | {k + 1: 0 for k, _ in hot}
        starts = np.array(sorted(weight), dtype=np.int64)
        hot = sorted(hot)
        self.hot = np.array([k for k, _ in hot], dtype=np.int64)
        self.hot_first, self.hot_parts = np.zeros(len(hot), dtype=np.int64), np.ones(len(hot), dtype=np.int64)
        first, at, filled, i = np.zeros(len(starts), dtype=np.int64), 0, 0, 0
        for j, start in enumerate(starts.tolist()):
            while i < len(hot) and hot[i][0] < start:
                at, filled = at + (filled > 0), 0
                self.hot_first[i], self.hot_parts[i] = at, -(-hot[i][1] // size)
                at, i = at + int(self.hot_parts[i]), i + 1
            if filled and filled + weight[start] > size:
                at, filled = at + 1, 0
            first[j] = at
            filled += weight[start]
        self.starts, self.first, self.count = starts, first, max(1, at + (filled > 0))

    def of(self, key: np.ndarray, salt: np.ndarray) -> np.ndarray:
        out = self.first[np.searchsorted(self.starts, key, side="right") - 1]
        if len(self.hot):
            i = np.minimum(np.searchsorted(self.hot, key), len(self.hot) - 1)
            own = self.hot[i] == key
            out[own] = self.hot_first[i[own]] + (salt[own] % self.hot_parts[i[own]].astype(np.uint64)).astype(np.int64)
        return out


def cut_curve(docs: DataFrame) -> Ranges:
    """The ranges of the curve for all rows' texts.

    Cells with more bytes than a range are counted again in finer cells, down to
    single keys. The driver gets 2**20 cells, as many hot keys and heavy cells as
    ranges at most, and 16 finer cells for each heavy one at a time.
    """
    keys = stage(docs.select("text").mapInArrow(_key_bytes, "key long, bytes long").groupBy("key").agg(F.sum("bytes").alias("bytes")), "curve")
    total = keys.agg(F.sum("bytes")).first()[0] or 0
    size = max(RANGE_BYTES, total // MOST_RANGES + 1)
    hot = [(r["key"], r["bytes"]) for r in keys.where(F.col("bytes") > size).collect()]
    rest = keys.where(F.col("bytes") <= size)
    shift = KEY_BITS - min(KEY_BITS, MOST_CELL_BITS, max(LEAST_CELL_BITS, (4 * total // size).bit_length()))
    cells, within = {}, rest
    while True:
        found = {r["cell"]: r["bytes"] for r in within.groupBy(F.shiftright("key", shift).alias("cell")).agg(F.sum("bytes").alias("bytes")).collect()}
        heavy = [c for c, n in found.items() if n > size]
        cells |= {c << shift: n for c, n in found.items() if n <= size}
        if not heavy:
            break
        chosen = docs.sparkSession.createDataFrame([(c,) for c in heavy], "cell long")
        within = rest.join(F.broadcast(chosen), F.shiftright("key", shift) == F.col("cell")).drop("cell")
        shift = max(0, shift - 4)
    unstage(keys)
    return Ranges(cells, hot, size)


def tokenise(docs: DataFrame, path: str, ranges: Ranges, end_id: int = 1) -> DataFrame:
    """(doc_id, range, key, width, ids): ids as little-endian bytes, with ``end_id`` at the end.

    Null and empty texts have that one id.
    """
    shared = docs.sparkSession.sparkContext.broadcast(ranges)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        code, seen = encoder(path), 0
        tail = np.array([end_id], dtype=code.width)
        for batch in batches:
            data, at = flat(batch.column(1))
            # rows without an id are dealt by their place
            own = batch.column(0).fill_null(0).to_numpy().astype(np.int64) + np.where(batch.column(0).is_null(), np.arange(seen, seen + batch.num_rows), 0)
            seen += batch.num_rows
            for a, b, part, offsets in pieces(data, at):
                keys = curve_keys(part, offsets)
                to = shared.value.of(keys, mix(own[a:b].view(np.uint64) ^ U64(0x2545F491)))
                raw = part.tobytes()
                texts = [raw[i:j].decode("utf-8", "replace") for i, j in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True)]
                ids = [np.concatenate((code.encode(t), tail)).tobytes() for t in texts]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), pa.array(to.astype(np.int32)), pa.array(keys), pa.array([code.width.itemsize] * (b - a), pa.int32()), pa.array(ids, pa.binary())], names=["doc_id", "range", "key", "width", "ids"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, range int, key long, width int, ids binary")


def _lay(length: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sequence, used = TaskContext.get().partitionId() << 33, 0
        held: list[tuple] = []  # pieces of the open sequence

        def close() -> Iterator[tuple]:
            nonlocal sequence, used, held
            padded = length if used == length else 1 << (used - 1).bit_length()
            out, held = [(*x, padded) for x in held], []
            sequence, used = sequence + 1, 0
            return out

        def table(rows: list[tuple]) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], names=[x.split()[0] for x in PIECE.split(", ")])

        for batch in (b for whole in batches for b in batches_of(whole, 1024)):
            rows: list[tuple] = []
            for doc_id, width, ids in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                tokens = np.frombuffer(ids, dtype=f"<u{width}").astype("<u4")
                start, n = 0, len(tokens)
                while start < n:
                    take = min(n - start, length - used)
                    held.append((doc_id, start, take, zlib.crc32(tokens[start : start + take]), n, sequence, used))
                    start, used = start + take, used + take
                    if used == length:
                        rows += close()
            if rows:
                yield table(rows)
        if held:
            yield table(close())

    return run


def pack(docs: DataFrame, path: str, length: int = 2048, end_id: int = 1) -> DataFrame:
    """Lay all tokens along the curve and cut them into sequences of ``length``.

    One row for each piece: where it stands in its document and in its sequence,
    the checksum of its ids, and the sequence's padded length (``length``, or a
    power of two for the last sequence of a range, the only one not full).
    ``length`` is a power of two. Sequences are numbered along the curve, and a
    partition is one range of it; rows stream through, so no range is held in
    memory. Repeated rows are packed each; no rows give no rows.
    """
    ranges = cut_curve(docs)
    dealt = tokenise(docs, path, ranges, end_id).repartitionById(ranges.count, "range").sortWithinPartitions("key", "doc_id", F.crc32("ids"))
    return dealt.select("doc_id", "width", "ids").mapInArrow(_lay(length), PIECE)
