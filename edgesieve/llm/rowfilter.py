"""Texts of a set of documents, without a shuffle of all texts."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Bits of the filter that keeps other texts out of the shuffle: 16 MB at most.
MOST_FILTER_BITS = 1 << 27


def _filter_bits(n: int) -> int:
    return min(MOST_FILTER_BITS, max(1 << 16, 1 << (8 * max(n, 1)).bit_length()))


def near_rows(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """(doc_id, text) of all rows of ``docs`` whose id is in ``ids``, and of some others.

    A bit filter of bounded size drops most others where they are read; a full
    filter costs time and never rows. Rows with a null id have no place in it.
    """
    bits = _filter_bits(ids.count())
    place = F.pmod(F.xxhash64("doc_id"), F.lit(bits))
    words = ids.select(place.alias("__p")).groupBy(F.floor(F.col("__p") / 32).cast("int").alias("w")).agg(F.bit_or(F.expr("shiftleft(1L, cast(__p % 32 AS int))")).alias("b"))
    table = np.zeros(bits // 32, dtype=np.uint32)
    got = words.toArrow()
    table[np.asarray(got.column("w"))] = np.asarray(got.column("b")).astype(np.uint32)
    shared = docs.sparkSession.sparkContext.broadcast(table)

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = batch.column(2).to_numpy()
            mask = (shared.value[at >> 5] >> (at & 31).astype(np.uint32)) & 1
            yield batch.select([0, 1]).filter(pa.array(mask.astype(bool)))

    return docs.where("doc_id IS NOT NULL").select("doc_id", "text", place.alias("__p")).mapInArrow(keep, "doc_id long, text string")


def rows_of(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """(doc_id, text) of the rows of ``docs`` whose id is in ``ids``, without a shuffle of most other texts."""
    # never a broadcast join: nothing bounds the ids
    return near_rows(docs, ids).join(ids.hint("merge"), "doc_id", "left_semi")
