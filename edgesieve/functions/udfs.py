"""Arrow-batched functions for use from SQL: weight classes, forests' weights, and the methods as table functions.

A table function works on one partition of its table: ``PARTITION BY`` deals the
edges to parts, ``WITH SINGLE PARTITION`` solves the rest in one task. Rows are
gathered batch by batch as arrays.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql.functions import arrow_udtf, pandas_udf
from pyspark.sql.types import IntegerType, LongType, StructField, StructType

from edgesieve.kernels import exact_min_cut, greedy_matching, local_forest

# types, not strings: parsing those needs a session, and this module is imported before one


def _longs(*names: str) -> StructType:
    return StructType([StructField(c, LongType()) for c in names])


@pandas_udf(IntegerType())
def weight_class_udf(w: pd.Series) -> pd.Series:
    """The doubling class of an integer weight whose unit is 1."""
    bits = np.frexp(np.maximum(w.to_numpy(dtype=np.float64) - 1, 0.5))[1]
    return pd.Series(np.maximum(bits, 1).astype(np.int32))


@pandas_udf(LongType())
def forest_weight(src: pd.Series, dst: pd.Series, w: pd.Series) -> int:
    order = np.lexsort((dst.to_numpy(), src.to_numpy(), w.to_numpy()))
    picked = local_forest(src.to_numpy()[order], dst.to_numpy()[order])[0]
    return int(w.to_numpy()[order][picked].sum())


@pandas_udf(LongType())
def matching_size(src: pd.Series, dst: pd.Series, rank: pd.Series) -> int:
    """Edges that a pass in rank order takes."""
    order = np.lexsort((dst.to_numpy(), src.to_numpy(), rank.to_numpy()))
    return len(greedy_matching(src.to_numpy()[order], dst.to_numpy()[order]))


class _Gathered:
    """The named columns of all rows of one partition, as arrays."""

    columns = ("src", "dst", "w")

    def __init__(self):
        self.held: list[list[np.ndarray]] = []

    def eval(self, table: pa.RecordBatch) -> Iterator[pa.Table]:
        batch = table if isinstance(table, pa.RecordBatch) else table.combine_chunks()
        names = [f.name for f in batch.schema]
        self.held.append([np.asarray(batch.column(names.index(c))) for c in self.columns])
        return iter(())

    def arrays(self) -> list[np.ndarray]:
        return [np.concatenate(parts) for parts in zip(*self.held, strict=True)] if self.held else [np.zeros(0, dtype=np.int64) for _ in self.columns]


def _table(**columns: np.ndarray) -> pa.Table:
    return pa.table({k: pa.array(np.asarray(v, dtype=np.int64)) for k, v in columns.items()})


@arrow_udtf(returnType=_longs("src", "dst", "w"))
class PartitionForest(_Gathered):
    """The forest of the rows (src, dst, w) of one partition; what is gathered is reduced to its forest on the way."""

    most, kept = 1_000_000, 0

    def eval(self, table: pa.RecordBatch) -> Iterator[pa.Table]:
        super().eval(table)
        if sum(len(part[0]) for part in self.held) > self.kept + self.most:
            self.held = [list(self.forest())]
            self.kept = len(self.held[0][0])
        return iter(())

    def forest(self) -> tuple[np.ndarray, ...]:
        src, dst, w = self.arrays()
        order = np.lexsort((dst, src, w))
        picked = order[local_forest(src[order], dst[order])[0]]
        return src[picked], dst[picked], w[picked]

    def terminate(self) -> Iterator[pa.Table]:
        src, dst, w = self.forest()
        yield _table(src=src, dst=dst, w=w)


@arrow_udtf(returnType=_longs("id", "component"))
class PartitionComponents(_Gathered):
    """(id, component) of the rows (src, dst) of one partition."""

    columns = ("src", "dst")

    def terminate(self) -> Iterator[pa.Table]:
        _, names, least = local_forest(*self.arrays())
        yield _table(id=names, component=least)


@arrow_udtf(returnType=_longs("src", "dst", "rank"))
class GreedyMatch(_Gathered):
    """The greedy matching of the rows (src, dst, rank) of one partition, in rank order."""

    columns = ("src", "dst", "rank")

    def terminate(self) -> Iterator[pa.Table]:
        src, dst, rank = self.arrays()
        order = np.lexsort((dst, src, rank))
        picked = order[greedy_matching(src[order], dst[order])]
        yield _table(src=src[picked], dst=dst[picked], rank=rank[picked])


@arrow_udtf(returnType=_longs("value", "id"))
class ExactCut(_Gathered):
    """(value, id): a minimum cut of the rows (src, dst, w) of one partition and the vertices of one side."""

    def terminate(self) -> Iterator[pa.Table]:
        src, dst, w = self.arrays()
        if len(src):
            value, side = exact_min_cut(src, dst, w)
            yield _table(value=np.full(len(side), value), id=side)


def register(spark: SparkSession) -> None:
    """Make the functions known to SQL by their names."""
    spark.udf.register("weight_class", weight_class_udf)
    spark.udf.register("forest_weight", forest_weight)
    spark.udf.register("matching_size", matching_size)
    for name, function in (("partition_forest", PartitionForest), ("partition_components", PartitionComponents), ("greedy_match", GreedyMatch), ("exact_cut", ExactCut)):
        spark.udtf.register(name, function)
