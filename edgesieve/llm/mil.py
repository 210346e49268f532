"""Toxicity by multiple-instance learning: sentences are scored, labels belong to documents.

A sentence's probability is a logistic model over its terms; a document's is the
noisy-or of its sentences, so the likelihood of document labels trains the
sentence model, which then points at the sentences that offend.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from edgesieve.llm.textkernel import NOT_TERM, U64, flat, hash_between, pieces, prefix_hash, word_bounds
from edgesieve.runtime import release

TERM_BITS = 20
#: Byte lengths of the word beginnings that are terms beside the word; they carry what inflected forms share.
HEADS = (3, 4, 5, 6, 7, 8, 9, 10)
_ENDS = np.zeros(256, dtype=bool)
_ENDS[[10, 33, 46, 63]] = True  # \n ! . ?


def _terms(data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Table places of each word and its beginnings (a row of the result a length), the words'
    sentences (numbered over the piece), each row's first sentence, and word starts and ends.

    A beginning as long as the word or longer has the place after the table's last.
    """
    starts, ends, first = word_bounds(data, at, NOT_TERM)
    place = np.full((1 + len(HEADS), len(starts)), 1 << TERM_BITS, dtype=np.int32)
    if not len(starts):
        return place, np.zeros(0, dtype=np.int32), np.zeros(len(at), dtype=np.int64), starts, ends
    sums = prefix_hash(data, lower=True)
    place[0] = (hash_between(sums, starts, ends) >> U64(64 - TERM_BITS)).astype(np.int32)
    for j, length in enumerate(HEADS, 1):
        longer = np.flatnonzero(ends - starts > length)
        here = starts[longer]
        place[j, longer] = ((hash_between(sums, here, here + length) ^ U64(j << 56 | 0x5A5A)) * U64(0xD6E8FEB86659FD93) >> U64(64 - TERM_BITS)).astype(np.int32)
    marks = np.cumsum(_ENDS[data], dtype=np.int32)[starts]
    fresh = np.ones(len(starts), dtype=bool)
    fresh[1:] = marks[1:] != marks[:-1]
    fresh[first[:-1][first[:-1] < len(starts)]] = True
    sentence = np.cumsum(fresh, dtype=np.int32) - 1
    per_row = np.concatenate((sentence, [sentence[-1] + 1]))[first]
    return place, sentence, per_row, starts, ends


@dataclass
class ToxicModel:
    weights: np.ndarray
    bias: float


def fit(texts: pa.Array, labels: np.ndarray, weights: np.ndarray, steps: int = 100, spread: float = 5.0, least_z: float = 3.0, rare: int = 4) -> ToxicModel:
    """Maximum likelihood of document labels under the noisy-or, by Adam over the whole sample.

    Terms have a normal prior of variance ``spread``; those in fewer than ``rare``
    sampled documents, or whose share among documents of the two labels differs by
    less than ``least_z`` standard errors, have no weight.
    """
    size = 1 << TERM_BITS
    seen = np.zeros((2, size + 1))
    whole, starts_of = flat(texts)
    for a, b, data, offsets in pieces(whole, starts_of):
        place, sentence, per_row, _, _ = _terms(data, offsets)
        cuts = np.searchsorted(sentence, per_row)
        for i in range(b - a):
            seen[int(labels[a + i]), np.unique(place[:, cuts[i] : cuts[i + 1]])] += 1
    docs = np.array([[np.sum(labels == 0)], [np.sum(labels == 1)]])
    share = seen.sum(axis=0) / docs.sum()
    error = np.sqrt(np.maximum(share * (1 - share), 1e-12) * (1 / docs).sum())
    kept = (np.abs(seen[1] / docs[1] - seen[0] / docs[0]) >= least_z * error) & (seen.sum(axis=0) >= rare)
    kept[size] = False
    # terms are found again rather than held: only those with a weight stay
    terms, sentences, doc, at = [], [], [], 0
    for a, b, data, offsets in pieces(whole, starts_of):
        place, sentence, per_row, _, _ = _terms(data, offsets)
        hits = np.flatnonzero(kept[place].ravel())
        terms.append(place.ravel()[hits])
        sentences.append(sentence[hits % max(len(sentence), 1)] + at)
        doc.append(np.repeat(np.arange(a, b, dtype=np.int32), np.diff(per_row)))
        at += int(per_row[-1])
    flat_terms, sentence, doc = np.concatenate(terms), np.concatenate(sentences), np.concatenate(doc)
    names, compact = np.unique(flat_terms, return_inverse=True)
    w, bias = np.zeros(len(names)), -6.0
    total = weights.sum()
    m, v = np.zeros(len(names) + 1), np.zeros(len(names) + 1)
    for step in range(1, steps + 1):
        z = np.clip(bias + np.bincount(sentence, weights=w[compact], minlength=at), -30, 30)
        risk = np.bincount(doc, weights=np.logaddexp(0, z), minlength=len(labels))
        gone = np.exp(-np.maximum(risk, 1e-9))
        slope = weights * np.where(labels == 1, -gone / (1 - gone), 1.0) / total
        back = slope[doc] / (1 + np.exp(-z))
        grad = np.append(np.bincount(compact, weights=back[sentence], minlength=len(names)) + w / (spread * total), back.sum())
        m, v = 0.9 * m + 0.1 * grad, 0.99 * v + 0.01 * grad * grad
        move = 0.3 * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-8)
        w, bias = w - move[:-1], bias - move[-1]
    out = np.zeros(size + 1, dtype=np.float32)
    out[names] = w
    return ToxicModel(out, float(bias))


def is_held_out(doc_id: Column) -> Column:
    """crc32 of the id as text leaves 0 when divided by 5; a null id counts as the empty text."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % 5 == 0


def train_toxicity(docs: DataFrame, labels: DataFrame, most_each: int = 3000, most_bytes: int = 32_000_000) -> ToxicModel:
    """Fit on at most ``most_each`` labelled rows and ``most_bytes`` of text of each label outside the held-out fifth.

    The bounds are those of the documented sample of labelled rows: rows in the
    order of their ids' hashes, each whole, while the bytes last. A label's rows
    are weighted to its share of all labelled rows. Ids labelled twice count as
    toxic if one label says so. Without rows of both labels every term weighs nothing.
    """
    known = labels.where(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull() & ~is_held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    counts = {r["toxic"]: r["n"] for r in known.groupBy("toxic").agg(F.count(F.lit(1)).alias("n")).collect()}
    if len(counts) < 2:
        return ToxicModel(np.zeros((1 << TERM_BITS) + 1, dtype=np.float32), -12.0 if not counts.get(1) else 12.0)
    place = F.xxhash64("doc_id")
    parts = [known.where(F.col("toxic") == y).orderBy(place, "doc_id").limit(most_each) for y in counts]
    # 2 * most_each rows of two numbers
    chosen = F.broadcast(parts[0].unionByName(parts[1]).withColumnRenamed("doc_id", "__id"))
    labelled = docs.select("doc_id", "text").join(chosen, F.col("doc_id") == F.col("__id")).select("doc_id", F.coalesce("text", F.lit("")).alias("text"), "toxic")
    # a row of numbers for each sampled id: the largest text stands for a repeated id
    sizes = labelled.groupBy("doc_id", "toxic").agg(F.max(F.octet_length("text")).alias("size"), F.count(F.lit(1)).alias("rows"), place.alias("place")).orderBy("place", "doc_id").collect()
    kept, filled = {0: [], 1: []}, {0: 0, 1: 0}
    for r in sizes:
        filled[r["toxic"]] += r["size"]
        if filled[r["toxic"]] <= most_bytes:
            kept[r["toxic"]].append(r["doc_id"])
    if not kept[0] or not kept[1]:
        return ToxicModel(np.zeros((1 << TERM_BITS) + 1, dtype=np.float32), -12.0)
    weight = {y: counts[y] / len(ids) for y, ids in kept.items()}
    rows = docs.sparkSession.createDataFrame([(i, y) for y, ids in kept.items() for i in ids], "__id long, toxic int")
    sample = docs.select("doc_id", "text").join(F.broadcast(rows), F.col("doc_id") == F.col("__id")).groupBy("doc_id", "toxic").agg(F.max(F.coalesce("text", F.lit(""))).alias("text"))
    release(docs.sparkSession)
    got = sample.toArrow().combine_chunks().sort_by("doc_id")
    labels_of = np.asarray(got.column("toxic"))
    return fit(got.column("text"), labels_of, np.array([weight[y] for y in labels_of.tolist()]))


def _chars_before(data: np.ndarray, at: np.ndarray) -> np.ndarray:
    return np.concatenate(([0], np.cumsum((data & 0xC0) != 0x80)))[at]


def score_toxicity(docs: DataFrame, model: ToxicModel) -> DataFrame:
    """Add score, n_sentences and the worst sentence (start and end in code points, its probability) to ``docs``.

    Every sentence of the whole text counts. Texts without terms (null, empty,
    blanks, marks only) score 0 and have no worst sentence; equal texts score
    alike; columns of ``docs`` with these names are replaced.
    """
    added = ("score", "n_sentences", "worst_start", "worst_end", "worst_score")
    docs = docs.drop(*added)
    at_text = docs.columns.index("text")
    schema = T.StructType([*docs.schema.fields, *(T.StructField(n, k) for n, k in zip(added, (T.DoubleType(), T.IntegerType(), T.IntegerType(), T.IntegerType(), T.DoubleType()), strict=True))])
    shared = docs.sparkSession.sparkContext.broadcast((model.weights, model.bias))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        weights, bias = shared.value
        for batch in batches:
            data, at = flat(batch.column(at_text))
            for a, b, part, offsets in pieces(data, at):
                place, sentence, per_row, starts, ends = _terms(part, offsets)
                n = int(per_row[-1])
                of_word = weights[place[0]].astype(np.float64)
                for row in place[1:]:
                    of_word += weights[row]
                z = np.clip(bias + np.bincount(sentence, weights=of_word, minlength=n), -30, 30)
                risk = np.concatenate(([0.0], np.cumsum(np.logaddexp(0, z))))
                count = np.diff(per_row)
                score = -np.expm1(-(risk[per_row[1:]] - risk[per_row[:-1]]))
                some = np.flatnonzero(count > 0)
                worst = np.zeros(len(count), dtype=np.int64)
                top = np.maximum.reduceat(z, per_row[:-1][some]) if len(some) else z
                row_of = np.repeat(np.arange(len(some)), count[some])
                hits = np.flatnonzero(z == top[row_of]) if len(some) else np.zeros(0, dtype=np.int64)
                rows, firsts = np.unique(row_of[hits], return_index=True)
                worst[some[rows]] = hits[firsts]
                heads = np.searchsorted(sentence, worst)
                tails = np.searchsorted(sentence, worst, side="right") - 1
                chars = lambda x: _chars_before(part, x)  # noqa: E731, B023
                none = count == 0
                clip = lambda v, most: np.minimum(v, max(most - 1, 0))
                if len(starts):
                    base = chars(offsets[:-1])
                    first, last = chars(starts[clip(heads, len(starts))]) - base, chars(ends[clip(tails, len(ends))]) - base
                    best = 1 / (1 + np.exp(-z[clip(worst, n)]))
                else:
                    first = last = np.zeros(len(count), dtype=np.int64)
                    best = np.zeros(len(count))
                columns = [batch.column(c).slice(a, b - a) for c in range(batch.num_columns)]
                columns += [pa.array(np.clip(score, 0, 1)), pa.array(count.astype(np.int32)), pa.array(first.astype(np.int32), mask=none), pa.array(last.astype(np.int32), mask=none), pa.array(best, mask=none)]
                yield pa.RecordBatch.from_arrays(columns, names=[*batch.schema.names, *added])

    return docs.mapInArrow(run, schema)
