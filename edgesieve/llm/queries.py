"""The thin queries of the operators and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgesieve.llm import kneser, lattice, lineclean, mil, packing, partenum, pii, sharding, syncmers, turns
from edgesieve.runtime import read_table

#: Name of the tokenizer file of op10; its folder is that of the installed package.
BPE_FILE = "byte_bpe_50k.json"
#: Name of the piece model of op2.
PIECE_FILE = "piece_bpe_32k.model"


def vocabulary(name: str) -> str:
    from edgesieve import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def op1_hilbert_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = sharding.hilbert_shards(read_table(spark, sf_dir, "documents"), 24)
    return out.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "curve")


def op2_sampled_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lattice.sample_pieces(read_table(spark, sf_dir, "documents"), vocabulary(PIECE_FILE), with_ids=False)


def op3_line_cleaning(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = lineclean.clean_lines(read_table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "n_lines_removed")


def op4_partenum_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return partenum.jaccard_components(read_table(spark, sf_dir, "documents"), size=4, percent=85).select("doc_id", "n_shingles", "component_id", "class_id", "n_links")


def op5_closed_syncmers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return syncmers.fingerprint_documents(read_table(spark, sf_dir, "documents"))


def op6_kneser_ney_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return kneser.perplexity_filter(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "labels"))


def op7_mil_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    model = mil.train_toxicity(docs, read_table(spark, sf_dir, "labels"))
    out = mil.score_toxicity(docs, model).withColumn("held_out", mil.is_held_out(F.col("doc_id")))
    return out.select("doc_id", "held_out", "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), "n_sentences", "worst_start", "worst_end", "worst_score")


def op8_role_repair(spark: SparkSession, sf_dir: str) -> DataFrame:
    return turns.repair_conversations(read_table(spark, sf_dir, "conversations"))


def op9_boosted_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = pii.find_personal_data(read_table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "n_email", "n_ip", "n_card", "n_phone", F.sha2(pii.span_text(F.col("base_spans")), 256).alias("base_sha256"), pii.span_text(F.col("spans")).alias("spans"), F.size("spans").alias("n_spans"))


def op10_curve_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(read_table(spark, sf_dir, "documents"), vocabulary(BPE_FILE))


def components_near_copy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The graph of near copies: components of documents whose sets of five-word runs have a similarity of 0.8 or more."""
    found = partenum.components_of(read_table(spark, sf_dir, "documents")).where("doc_id IS NOT NULL")
    return found.select(F.col("doc_id").alias("id"), F.col("component_id").alias("component")).distinct()


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict:
    named = (op1_hilbert_shards, op2_sampled_pieces, op3_line_cleaning, op4_partenum_join, op5_closed_syncmers, op6_kneser_ney_quality, op7_mil_toxicity, op8_role_repair, op9_boosted_pii, op10_curve_packing, components_near_copy, pipeline)
    return {f.__name__: f for f in named}


def _op3_sql() -> str:
    """The measures and both verdicts, from the same rules."""
    phrases = lineclean.BOILERPLATE.replace("'", "''")
    ends, has = (x.replace("'", "''") for x in (lineclean.ENDS_SENTENCE, lineclean.HAS_SENTENCE))
    return rf"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS text FROM documents),
w AS (SELECT r, doc_id, text, list_filter(regexp_split_to_array(text, '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws, string_split(text, chr(10)) AS ls FROM d),
win AS (SELECT r, i, list_slice(ws, i, i + 7) AS g FROM (SELECT r, ws, unnest(range(1, len(ws) - 6)) AS i FROM w)),
rep AS (SELECT r, i FROM (SELECT r, i, count(*) OVER (PARTITION BY r, g) AS n FROM win) WHERE n > 1),
cov AS (SELECT r, sum(least(8, coalesce(nxt - i, 8))) AS n FROM (SELECT r, i, lead(i) OVER (PARTITION BY r ORDER BY i) AS nxt FROM rep) GROUP BY r),
line AS (SELECT r, unnest(ls) AS l FROM w),
judged AS (SELECT r, l, trim(l, ' ') AS t, length(trim(l, ' ')) - length(replace(trim(l, ' '), ' ', '')) + 1 AS n FROM line),
failing AS (SELECT r, l, t <> '' AND (
  (NOT regexp_matches(t, '{ends}') AND (n < 10 OR NOT regexp_matches(t, '{has}')))
  OR (length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g'))) * 2 >= n
  OR length(t) - length(replace(t, '!!', '')) >= n
  OR length(t) - length(regexp_replace(t, '[|»›·•]', '', 'g')) >= 3
  OR (n < 20 AND regexp_matches(t, '{phrases}'))) AS bad FROM judged),
clean AS (SELECT r, sum(CASE WHEN bad THEN 0 ELSE length(regexp_replace(l, '[\x20\x09-\x0D]+', '', 'g')) END) AS stays, sum(bad::INT) AS gone FROM failing GROUP BY r),
m AS (SELECT w.doc_id, len(ws)::BIGINT AS n_words, length(regexp_replace(text, '[\x20\x09-\x0D]+', '', 'g'))::BIGINT AS word_chars,
  (length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')))::BIGINT AS n_symbols,
  (len(list_filter(ls, lambda x: regexp_matches(x, '[^\x20\x09-\x0D]'))) - len(list_distinct(list_filter(ls, lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')))))::BIGINT AS n_dup_lines,
  coalesce(cov.n, 0)::BIGINT AS n_repeat_words, stays, gone
  FROM w LEFT JOIN cov USING (r) JOIN clean USING (r))
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
  n_words < 20 OR 100 * n_repeat_words > 30 * n_words AS base_failed,
  NOT (n_words < 20 OR 100 * n_repeat_words > 30 * n_words) AND (word_chars - stays) * 100 <= word_chars * 50 AS kept,
  gone::BIGINT AS n_lines_removed
FROM m"""


def _join_sql(size: int, percent: int) -> str:
    """Sets, classes of equal sets, links of classes by shared runs of words, and what links reach."""
    letters = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
    return f"""
WITH RECURSIVE w AS (SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), '{letters}', '{letters.lower()}'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws FROM documents),
s AS MATERIALIZED (SELECT doc_id, CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < {size} THEN [array_to_string(ws, ' ')]
  ELSE list_sort(list_distinct(list_transform(range(1, len(ws) - {size - 2}), lambda i: array_to_string(list_slice(ws, i, i + {size - 1}), ' ')))) END AS g FROM w),
c AS MATERIALIZED (SELECT doc_id, len(g)::BIGINT AS n, CASE WHEN len(g) = 0 THEN doc_id ELSE min(doc_id) OVER (PARTITION BY g) END AS class_id, g FROM s),
t AS MATERIALIZED (SELECT class_id, n, unnest(g) AS x FROM c WHERE class_id = doc_id),
link AS MATERIALIZED (SELECT a.class_id AS u, b.class_id AS v FROM t a JOIN t b ON a.x = b.x AND a.class_id <> b.class_id GROUP BY a.class_id, b.class_id, a.n, b.n HAVING 100 * count(*) >= {percent} * (a.n + b.n - count(*))),
reach AS (SELECT DISTINCT class_id AS id, class_id AS component FROM c UNION SELECT v, component FROM reach JOIN link ON id = u WHERE component < v),
lowest AS (SELECT id, min(component) AS component FROM reach GROUP BY id),
degree AS (SELECT u, count(*) AS k FROM link GROUP BY u)
SELECT doc_id, n AS n_shingles, component AS component_id, class_id, coalesce(k, 0)::BIGINT AS n_links FROM c JOIN lowest ON class_id = id LEFT JOIN degree ON class_id = u"""


def oracle_sql() -> dict[str, str]:
    near = f"SELECT doc_id AS id, component_id AS component FROM ({_join_sql(5, 80)})"
    return {"op3_line_cleaning": _op3_sql(), "op4_partenum_join": _join_sql(4, 85), "components_near_copy": near}
