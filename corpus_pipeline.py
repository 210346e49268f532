"""From raw documents to packed training sequences, stage by stage.

Each stage takes (spark, docs, sf_dir), works on all rows its predecessor kept
and returns a DataFrame; all but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgesieve.llm import lineclean, mil, packing, partenum, pii
from edgesieve.llm.queries import BPE_FILE, vocabulary
from edgesieve.runtime import arrow_batches, read_table, stage

#: Rows handed to Python at once in the stages that are written.
BATCH_ROWS = 2_000


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that fail a rule are removed; documents that fail, or lose too much, go."""
    # the id keeps the filter above the measures, whose expressions it would copy on its way down
    judged = lineclean.clean_lines(docs).withColumn("__row", F.monotonically_increasing_id())
    cleaned = judged.where("kept AND __row >= 0")
    return _as_documents(cleaned.withColumn("text", F.col("clean_text")), docs)


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the model, trained on this stage's own rows, finds toxic go."""
    model = mil.train_toxicity(docs, read_table(spark, sf_dir, "labels"))
    return mil.score_toxicity(docs, model).where("score < 0.5").select(*docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays: the smallest id. Five words, similarity 0.8."""
    return partenum.keep_one_of_each(docs, size=5, percent=80)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every found span is replaced by the name of its kind."""
    found = pii.find_personal_data(docs)
    return _as_documents(found.withColumn("text", pii.redact(F.col("text"), F.col("spans"))), docs)


def packed_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs, vocabulary(BPE_FILE))


def _as_documents(changed: DataFrame, docs: DataFrame) -> DataFrame:
    return changed.withColumn("n_chars", F.length("text").cast("long")).select(*docs.columns)


STAGES = [
    ("quality rules", quality_rules),
    ("toxicity", toxicity),
    ("near duplicates", near_duplicates),
    ("personal data", personal_data),
    ("packing", packed_sequences),
]

#: SQL can express neither the trained stages nor the tokenizer; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; each result but the last is written and read again."""
    docs = read_table(spark, sf_dir, "documents")
    with arrow_batches(spark, BATCH_ROWS):
        for name, step in STAGES[:-1]:
            docs = stage(step(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
