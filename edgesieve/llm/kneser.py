"""Interpolated modified Kneser-Ney model over bytes, and perplexity of each document.

The n-grams of trusted texts are counted in tables; discounts, continuation
counts and interpolation are joins of those tables. The finished table is cut
into shards of bounded size that hold all that the scoring of an n-gram needs.
Texts are read once: a block of them is joined with one shard after the other,
and each shard adds its part of every document's log probability.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from edgesieve.llm.rowfilter import rows_of
from edgesieve.llm.textkernel import HashTable, flat, pieces
from edgesieve.runtime import release, stage, unstage

ORDER = 5
#: Entries of the model that a scoring task holds at once (16 bytes each, and as much for their index).
SHARD_ENTRIES = 4_000_000
PIECE_BYTES = 1_000_000
#: Text bytes of a block that is joined with each shard in turn, where there are several.
BLOCK_BYTES = 16_000_000
PAIRS = 1 << 16


def _grams(data: np.ndarray, at: np.ndarray, order: int) -> np.ndarray:
    """For each byte the packed n-gram that ends there; zero bytes stand before a text's start."""
    since = np.arange(len(data)) - np.repeat(at[:-1], np.diff(at))
    out = data.astype(np.int64)
    for j in range(1, order):
        out[j:] |= np.where(since[j:] >= j, data[:-j].astype(np.int64), 0) << (8 * j)
    return out


def _count(order: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, _, data, at in pieces(*flat(batch.column(0)), 4_000_000):
                gram, n = np.unique(_grams(data, at, order), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(gram), pa.array(n)], names=["gram", "n"])

    return run


def _discount(counts: DataFrame) -> Column:
    """What modified smoothing takes from a count, from the counts of counts."""
    of = counts.agg(*[F.sum((F.col("n") == k).cast("long")).alias(f"n{k}") for k in (1, 2, 3, 4)]).first()
    n1, n2, n3, n4 = (max(of[f"n{k}"] or 0, 1) for k in (1, 2, 3, 4))
    y = n1 / (n1 + 2 * n2)
    cuts = [min(max(k - (k + 1) * y * up / now, 0.05), k - 0.05) for k, now, up in ((1, n1, n2), (2, n2, n3), (3, n3, n4))]
    return F.when(F.col("n") == 1, cuts[0]).when(F.col("n") == 2, cuts[1]).otherwise(cuts[2])


def train(trusted: DataFrame, order: int = ORDER) -> DataFrame:
    """The model's entries (level, code, value) from all of the trusted rows' texts.

    Level n holds log probabilities of n-grams, level -n the log weight that an
    n-byte context leaves to the next shorter one.
    """
    raw = trusted.select("text").mapInArrow(_count(order), "gram long, n long")
    counts = {order: stage(raw.groupBy("gram").agg(F.sum("n").alias("n")), "grams")}
    for n in range(order - 1, 0, -1):
        # how many different bytes stand before it
        counts[n] = stage(counts[n + 1].groupBy(F.col("gram").bitwiseAND(F.lit((1 << 8 * n) - 1)).alias("gram")).agg(F.count(F.lit(1)).alias("n")), "grams")
    lower, parts, levels = None, None, []
    for n in range(1, order + 1):
        table = counts[n].withColumn("cut", _discount(counts[n])).withColumn("context", F.shiftright("gram", 8))
        context = table.groupBy("context").agg(F.sum("n").alias("total"), F.sum("cut").alias("freed")).select("context", "total", (F.col("freed") / F.col("total")).alias("left"))
        table = table.join(context, "context")
        kept = F.greatest(F.col("n") - F.col("cut"), F.lit(0.0)) / F.col("total")
        if lower is None:
            p = table.select("gram", (kept + F.col("left") / 256).alias("p"))
        else:
            table = table.withColumn("suffix", F.col("gram").bitwiseAND(F.lit((1 << 8 * (n - 1)) - 1)))
            p = table.join(lower.select(F.col("gram").alias("suffix"), "p"), "suffix").select("gram", (kept + F.col("left") * F.col("p")).alias("p"))
        lower = p = stage(p, "level")
        levels.append(p)
        rows = p.select(F.lit(n).alias("level"), F.col("gram").alias("code"), F.log("p").alias("value"))
        rows = rows.unionByName(context.select(F.lit(1 - n).alias("level"), F.col("context").alias("code"), F.log("left").alias("value")))
        parts = rows if parts is None else parts.unionByName(rows)
    model = stage(parts.withColumn("value", F.col("value").cast("float")), "model")
    unstage(*counts.values(), *levels)
    release(trusted.sparkSession)
    return model


def _keys(level, code: np.ndarray) -> np.ndarray:
    return (code | ((level + 16) << 48)).view(np.uint64)


def _deal(sizes: dict[int, int]) -> tuple[np.ndarray, np.ndarray, int]:
    """For each byte pair its first shard and over how many shards it goes, and the number of shards.

    Pairs share a shard up to SHARD_ENTRIES; a pair with more is cut by the last byte.
    """
    first, over = np.zeros(PAIRS, dtype=np.int64), np.ones(PAIRS, dtype=np.int64)
    shard, filled = 0, 0
    for pair, n in sorted(sizes.items()):
        if filled and filled + n > SHARD_ENTRIES:
            shard, filled = shard + 1, 0
        first[pair] = shard
        if n > SHARD_ENTRIES:
            over[pair] = min(256, -(-n // SHARD_ENTRIES))
            shard, filled = shard + int(over[pair]), 0
        else:
            filled += n
    return first, over, shard + (filled > 0) if sizes else 1


def log_probability(docs: DataFrame, model: DataFrame, order: int = ORDER) -> DataFrame:
    """``docs`` with log_p and n_bytes of each row's whole text; the text is not handed on.

    Entries are dealt to shards by the two bytes before the last, which all levels
    but the lowest share; levels 2 and lower are in every shard (256 * 257 entries
    at most). The shards are broadcast, each bounded by SHARD_ENTRIES, and a task
    holds one at a time. A model without entries gives log_p 0.
    """
    level, code = F.col("level"), F.col("code")
    pair = F.when(level > 0, F.shiftright("code", 8)).otherwise(code).bitwiseAND(F.lit(PAIRS - 1))
    everywhere = level.between(-1, 2)
    # 65,536 rows at most
    sizes = {r["pair"]: r["n"] for r in model.where(~everywhere).groupBy(pair.alias("pair")).agg(F.count(F.lit(1)).alias("n")).collect()}
    first, over, shards = _deal(sizes)
    spark = docs.sparkSession
    if shards == 1:
        parts = [model]
    else:
        dealt = spark.createDataFrame([(p, int(first[p]), int(over[p])) for p in sizes], "pair long, first int, over int")
        own = model.where(~everywhere).withColumn("pair", pair).join(F.broadcast(dealt), "pair")
        # a context serves every last byte
        of_pair = F.when(level > 0, F.array(F.col("first") + F.pmod(code.bitwiseAND(F.lit(255)), F.col("over")).cast("int"))).otherwise(F.sequence(F.col("first"), F.col("first") + F.col("over") - 1))
        own = stage(own.select("level", "code", "value", F.explode(of_pair).alias("shard")), "shards")
        parts = [own.where(F.col("shard") == s).select("level", "code", "value").unionByName(model.where(everywhere)) for s in range(shards)]
    shared = []
    for part in parts:
        got = part.toArrow()
        level_of = np.asarray(got.column("level")).astype(np.int64)
        keys = _keys(level_of, np.asarray(got.column("code")))
        shared.append(spark.sparkContext.broadcast((HashTable(keys), np.asarray(got.column("value")))))
    if shards > 1:
        unstage(own)
    at_text = docs.columns.index("text")
    rest = [c for c in docs.columns if c != "text"]
    schema = T.StructType([*(docs.schema[c] for c in rest), T.StructField("log_p", T.DoubleType()), T.StructField("n_bytes", T.LongType())])
    floor = -math.log(256)

    def add(table: HashTable, value: np.ndarray, gram: np.ndarray, total: np.ndarray, mine: np.ndarray) -> None:
        left = mine
        for n in range(order, 0, -1):
            low = gram[left] & ((1 << 8 * n) - 1)
            row = table.find(_keys(n, low))
            hit = row >= 0
            total[left[hit]] += value[row[hit]]
            left, low = left[~hit], low[~hit]
            if not len(left):
                return
            row = table.find(_keys(1 - n, low >> 8))
            total[left] += np.where(row >= 0, value[row], 0.0)
        total[left] += floor

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def scored(held: list[tuple]) -> Iterator[pa.RecordBatch]:
            sums = [np.zeros(len(at) - 1) for _, _, at in held]
            for s in range(shards if len(shared[0].value[0].keys) else 0):
                table, value = shared[s].value
                for (_, data, at), of_row in zip(held, sums, strict=True):
                    for a, b, part, offsets in pieces(data, at, PIECE_BYTES):
                        gram = _grams(part, offsets, order)
                        mine = np.arange(len(gram))
                        if shards > 1:
                            of = (gram >> 8) & (PAIRS - 1)
                            mine = np.flatnonzero(first[of] + (gram & 255) % over[of] == s)
                        total = np.zeros(len(gram) + 1)
                        add(table, value, gram, total[1:], mine)
                        of_row[a:b] += np.diff(np.cumsum(total)[offsets])
                if shards > 1:
                    del shared[s]._value  # read again from the executor's own copy when the next block comes
            for (columns, _, at), of_row in zip(held, sums, strict=True):
                yield pa.RecordBatch.from_arrays([*columns, pa.array(of_row), pa.array(np.diff(at))], names=[*rest, "log_p", "n_bytes"])

        held, size = [], 0
        for batch in batches:
            data, at = flat(batch.column(at_text))
            held.append(([batch.column(c) for c in range(batch.num_columns) if c != at_text], data, at))
            size += len(data)
            if shards == 1 or size >= BLOCK_BYTES:
                yield from scored(held)
                held, size = [], 0
        if held:
            yield from scored(held)

    return docs.mapInArrow(run, schema)


def perplexity_filter(docs: DataFrame, labels: DataFrame, quantile: float = 0.99, slack: float = 1.1, least: int = 30, order: int = ORDER) -> DataFrame:
    """(doc_id, lang, n_bytes, perplexity, threshold, trusted, kept) for each row.

    Trusted rows are those whose quality label is 1; seven of eight train the
    model, the others set each language's threshold: the ``quantile`` of their
    perplexities times ``slack``. A language with fewer than ``least`` of them
    takes the threshold of all. Null and empty texts have no perplexity and are not
    kept; a null language is a language of its own; without trusted rows to train
    on no text has a perplexity, and without rows for a threshold there is none:
    then all texts with a byte are kept. Repeated rows are scored each.
    """
    good = labels.where("quality = 1 AND doc_id IS NOT NULL").select("doc_id").distinct()
    good = stage(good.withColumn("__test", F.pmod(F.xxhash64("doc_id"), F.lit(8)) == 0), "trusted")
    model = train(rows_of(docs, good.where("NOT __test").select("doc_id")), order)
    known = model.limit(1).count() > 0
    scored = log_probability(docs.select("doc_id", "lang", "text"), model, order)
    scored = scored.withColumn("perplexity", F.when((F.col("n_bytes") > 0) & F.lit(known), F.exp(-F.col("log_p") / F.col("n_bytes"))))
    scored = scored.select("doc_id", "lang", "n_bytes", "perplexity").join(good, "doc_id", "left").withColumn("trusted", F.col("__test").isNotNull())
    scored = stage(scored, "scored")
    unstage(model, good)
    test = scored.where("trusted AND __test AND perplexity IS NOT NULL")
    cut = F.percentile_approx("perplexity", F.lit(quantile), F.lit(10_000))
    every = test.agg(cut.alias("__all"))
    by_lang = test.groupBy(F.coalesce("lang", F.lit("")).alias("__lang")).agg(cut.alias("__own"), F.count(F.lit(1)).alias("__n")).where(F.col("__n") >= least)
    out = scored.withColumn("__lang", F.coalesce("lang", F.lit(""))).join(F.broadcast(every)).join(by_lang, "__lang", "left")
    threshold = F.coalesce("__own", "__all") * slack
    return out.select("doc_id", "lang", "n_bytes", "perplexity", threshold.alias("threshold"), "trusted", F.coalesce(F.col("perplexity") <= threshold, F.col("n_bytes") > 0).alias("kept"))
