import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from edgesieve.llm import lineclean, mil, pii
from edgesieve.llm.queries import BPE_FILE, components_near_copy, vocabulary
from edgesieve.runtime import stage
from tests.llm.test_operators import brute_base, brute_components

SF = "/root/testdata/sf0.001"
STEPS = dict(corpus_pipeline.STAGES)


@pytest.fixture(scope="module")
def documents(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


def texts_of(df):
    return {r["doc_id"]: r["text"] for r in df.collect()}


def brute_line_fails(line):
    t = line.strip(" ")
    if not t:
        return False
    n = t.count(" ") + 1
    separators = len(re.findall("[|»›·•]", t))
    symbols = len(re.findall("[#*$%&|<>]", t))
    unended = not re.search(lineclean.ENDS_SENTENCE.replace(r"\s*$", r"\s*\Z"), t) and (n < 10 or not re.search(lineclean.HAS_SENTENCE, t))
    shouted = "!!" in t and 2 * t.count("!!") >= n
    return unended or (symbols and 2 * symbols >= n) or shouted or separators >= 3 or (n < 20 and bool(re.search(lineclean.BOILERPLATE, t, re.ASCII)))


def brute_clean(text):
    """The cleaned text, or None for a rejected document."""
    text = text or ""
    words = re.findall(r"[^\x20\x09-\x0D]+", text)
    grams = [tuple(words[i : i + 8]) for i in range(len(words) - 7)]
    seen, again = {}, set()
    for i, g in enumerate(grams):
        seen.setdefault(g, []).append(i)
    for places in seen.values():
        if len(places) > 1:
            again.update(j for i in places for j in range(i, i + 8))
    clean = "\n".join(x for x in text.split("\n") if not brute_line_fails(x))
    size = lambda t: sum(map(len, re.findall(r"[^\x20\x09-\x0D]+", t)))
    good = len(words) >= 20 and 100 * len(again) <= 30 * len(words) and 2 * (size(text) - size(clean)) <= size(text)
    return clean if good else None


def test_quality_rules_follow_the_definition(spark, documents):
    want = {i: c for i, t in texts_of(documents).items() if (c := brute_clean(t)) is not None}
    got = stage(STEPS["quality rules"](spark, documents, SF), "quality")
    assert got.columns == documents.columns and texts_of(got) == want
    assert all(r["n_chars"] == len(r["text"]) for r in got.collect())


def test_toxic_documents_go_and_no_others(spark, documents):
    scores = {r["doc_id"]: r["score"] for r in mil.score_toxicity(documents, mil.train_toxicity(documents, spark.read.parquet(f"{SF}/labels.parquet"))).collect()}
    texts = texts_of(documents)
    assert texts_of(STEPS["toxicity"](spark, documents, SF)) == {i: t for i, t in texts.items() if scores[i] < 0.5}
    labelled = {r["doc_id"]: r["toxic"] for r in spark.read.parquet(f"{SF}/labels.parquet").where("toxic IS NOT NULL").collect()}
    right = sum((scores[i] >= 0.5) == bool(y) for i, y in labelled.items() if i in scores)
    assert right >= 0.9 * len(labelled)  # 87 labels, a fifth of them held out


def test_near_duplicates_keep_one_of_each(spark, documents):
    texts = texts_of(documents)
    groups = brute_components(texts, 5, 80)
    assert texts_of(STEPS["near duplicates"](spark, documents, SF)) == {i: t for i, t in texts.items() if groups[i][1] == i}
    assert {r["id"]: r["component"] for r in components_near_copy(spark, SF).collect()} == {i: g[1] for i, g in groups.items()}


def test_personal_data_is_replaced(spark, documents):
    texts = texts_of(documents)
    spans = {r["doc_id"]: sorted((x["s"], x["e"], x["k"]) for x in r["spans"]) for r in pii.find_personal_data(documents).collect()}
    got, some = texts_of(STEPS["personal data"](spark, documents, SF)), 0
    for i, t in texts.items():
        base = brute_base(t or "")
        assert {(s, e, k) for k, s, e in base} <= set(spans[i])
        out, at, end = [], 0, -1
        for s, e, k in spans[i]:
            if s >= end:
                out += [(t or "")[at:s], f"<{pii.ALL_KINDS[k].upper()}>"]
            end = at = max(end, e)
        want = "".join(out) + (t or "")[at:] if spans[i] else t
        assert got[i] == want
        some += bool(base)
    assert some


def test_packed_sequences_hold_every_id(spark, documents):
    from tokenizers import Tokenizer

    exact = Tokenizer.from_file(vocabulary(BPE_FILE))
    rows = STEPS["packing"](spark, documents, SF).collect()
    by = {}
    for r in rows:
        by.setdefault(r["doc_id"], []).append(r)
    for i, t in texts_of(documents).items():
        ids = np.array([*exact.encode(t or "", add_special_tokens=False).ids, 1], dtype="<u4")
        at = 0
        for p in sorted(by[i], key=lambda p: p["start"]):
            assert (p["start"], p["doc_tokens"], p["ids_crc32"]) == (at, len(ids), zlib.crc32(ids[at : at + p["length"]].tobytes()))
            at += p["length"]
        assert at == len(ids)


def test_stages_run_in_order_on_what_is_left(spark, documents):
    packed = stage(corpus_pipeline.run(spark, SF), "packed")
    docs = documents
    for name, step in corpus_pipeline.STAGES[:-1]:
        after = stage(step(spark, docs, SF), "step")
        assert after.columns == documents.columns and 0 < after.count() <= docs.count(), name
        docs = after
    assert packed.select("doc_id").distinct().count() == docs.count()
    lengths = packed.groupBy("sequence_id").agg(F.sum("length").alias("n"), F.max("padded_length").alias("padded")).collect()
    assert all(r["n"] <= r["padded"] <= 2048 and (r["padded"] & (r["padded"] - 1)) == 0 for r in lengths)


def test_stages_of_empty_and_odd_tables(spark, documents):
    odd = spark.createDataFrame([(None, None, None, None, None), (1, "", "en", "s", 0), (1, "", "en", "s", 0), (2, None, None, "s", None)], documents.schema)
    for frame in (documents.limit(0), odd):
        for name, step in corpus_pipeline.STAGES:
            made = step(spark, frame, SF)
            assert made.count() in ((0,) if not frame.count() else (0, 4) if name == "quality rules" else (4,)), name


def test_queries_of_empty_tables(spark, documents):
    from edgesieve.llm import lineclean, packing, partenum, sharding, syncmers

    none = documents.limit(0)
    for made in (sharding.hilbert_shards(none, 24), lineclean.clean_lines(none), partenum.jaccard_components(none), syncmers.fingerprint_documents(none), pii.find_personal_data(none), packing.pack(none, vocabulary(BPE_FILE))):
        assert made.count() == 0


def test_large_groups_of_copies_are_one_component(spark, tmp_path):
    texts = [" ".join(f"a{i}" for i in range(30))] * 60 + ["six words that are the same"] * 2 + [" ".join(f"b{k}x{i}" for i in range(20)) for k in range(5)]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = {r["id"]: r["component"] for r in components_near_copy(spark, str(tmp_path)).collect()}
    assert got == {i: texts.index(t) for i, t in enumerate(texts)}
