"""Document fingerprints from closed syncmers over words.

A k-word window is an anchor when the smallest hash of its inner s-word runs
lies at its first or last run. That depends on the window's own words only, so
an edit moves no anchor outside the windows it touches.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from edgesieve.llm.lineclean import words_of

#: Words in a window and in an inner run: two of seven windows are anchors.
K, S = 8, 2
#: Upper bound of the row groups in :func:`with_next_document`, so that their table can be broadcast.
MOST_GROUPS = 1 << 20


def _runs(words: Column, s: int) -> Column:
    """A hash for each run of s words; a shorter text has one for each word."""
    n = F.size(words)
    return F.when(n >= s, F.transform(F.sequence(F.lit(1), F.greatest(n - s + 1, F.lit(1))), lambda i: F.xxhash64(F.slice(words, i, s)))).otherwise(F.transform(words, lambda w: F.xxhash64(w)))


def with_anchors(df: DataFrame, text: str, out: str, k: int = K, s: int = S) -> DataFrame:
    """Add ``out``: the anchors of a text in order, structs of ``at`` (word number) and ``h`` (int).

    From 2k - s - 1 words on some window is an anchor: the smallest run of the
    text is the first or the last one of a window. In a shorter text there may be
    none, so such a text has each of its words as an anchor. A null or empty
    text, or one of blanks, has none.
    """
    w = k - s + 1
    sure = max(k, k + w - 2)
    words, runs = f"__{out}_words", f"__{out}_runs"
    df = df.withColumn(words, words_of(F.coalesce(F.col(text), F.lit(""))))
    df = df.withColumn(runs, _runs(F.col(words), s))
    n = F.size(words)

    def is_anchor(i: Column) -> Column:
        inner = F.array_min(F.slice(runs, i, w))
        return (F.get(F.col(runs), i - 1) == inner) | (F.get(F.col(runs), i + (w - 2)) == inner)

    short = F.transform(F.col(words), lambda x, i: F.struct(i.alias("at"), F.shiftright(F.xxhash64(x), 32).cast("int").alias("h")))
    starts = F.filter(F.sequence(F.lit(1), F.greatest(n - k + 1, F.lit(1))), is_anchor)
    anchors = F.transform(starts, lambda i: F.struct((i - 1).alias("at"), F.shiftright(F.xxhash64(F.slice(words, i, k)), 32).cast("int").alias("h")))
    return df.withColumn(out, F.when(n >= sure, anchors).otherwise(short)).drop(words, runs)


def fingerprint(anchors: Column) -> Column:
    """Eight hex digits for each anchor, in the order of the text."""
    return F.array_join(F.transform(anchors["h"], lambda h: F.lower(F.lpad(F.hex(h.cast("long").bitwiseAND(F.lit(0xFFFFFFFF))), 8, "0"))), "")


def likeness(a: Column, b: Column) -> Column:
    """Shared share of two texts' distinct anchors; two texts without anchors, which are those without words, are alike."""
    union = F.size(F.array_union(a["h"], b["h"]))
    return F.when(union == 0, F.lit(1.0)).otherwise(F.size(F.array_intersect(a["h"], b["h"])) / union)


def anchor_rows(docs: DataFrame, k: int = K, s: int = S) -> DataFrame:
    """One row for each anchor: doc_id, at, h; join two of these on h to match positions."""
    return with_anchors(docs.select("doc_id", "text"), "text", "__a", k, s).select("doc_id", F.inline("__a"))


def positional_matches(anchors: DataFrame, others: DataFrame) -> DataFrame:
    """For each pair of documents of two anchor tables: shared anchors by shift of position.

    Give tables of different corpora or a query set against all rows; a pair's
    largest count at one shift is the length of its longest aligned passage.
    """
    left = anchors.select(F.col("doc_id").alias("a"), F.col("at").alias("__at_a"), "h")
    right = others.select(F.col("doc_id").alias("b"), F.col("at").alias("__at_b"), "h")
    return left.join(right, "h").groupBy("a", "b", (F.col("__at_b") - F.col("__at_a")).alias("shift")).agg(F.count(F.lit(1)).alias("shared"))


def with_next_document(docs: DataFrame, then=lambda df: df, carry: tuple[str, ...] = ("text",), chars_per_group: int = 4_000_000) -> DataFrame:
    """Each row with columns of the next one in descending doc_id (after the last: the first).

    Rows are dealt to groups of neighbouring ids, whose bounds come from a scan
    of the ids alone; the row that a group needs from its neighbour is dealt to
    both. So the texts are shuffled once and no task sees the whole order.
    ``then`` adds columns to the dealt rows before ``carry`` is taken from the
    next one as ``next_<name>``. Null ids come last, equal ids in the order of
    their texts' hashes.
    """
    key = F.coalesce(F.col("doc_id"), F.lit(-(1 << 63)))
    cells = 64
    fractions = F.array(*[F.lit(i / cells) for i in range(1, cells)])
    stats = docs.agg(F.percentile_approx(key, fractions, F.lit(10_000)).alias("cuts"), F.min(key).alias("low"), F.max(key).alias("high"), F.count(F.lit(1)).alias("n"), F.sum(F.coalesce(F.col("n_chars") if "n_chars" in docs.columns else F.length("text"), F.lit(0))).alias("chars")).first()
    groups = min(MOST_GROUPS, max(cells, math.ceil(max(stats["chars"] or 0, stats["n"]) / chars_per_group)))
    per_cell = math.ceil(groups / cells)
    edges = [stats["low"] or 0, *(stats["cuts"] or []), stats["high"] or 0]
    bounds = F.array(*[F.lit(int(c)) for c in edges])
    # the last cell whose lower edge isn't above the id, then equal parts of that cell
    cell = F.least(F.greatest(F.size(F.filter(bounds, lambda c: c <= key)) - 1, F.lit(0)), F.lit(len(edges) - 2))
    low, high = F.get(bounds, F.col("__cell")).cast("double"), F.get(bounds, F.col("__cell") + 1).cast("double")
    part = F.when(high > low, F.least(F.floor((F.col("__key").cast("double") - low) / (high - low) * per_cell), F.lit(per_cell - 1))).otherwise(0)
    keyed = docs.withColumn("__key", key).withColumn("__cell", cell).withColumn("__group", (F.col("__cell") * per_cell + part).cast("int")).drop("__cell")
    tops = keyed.groupBy("__group").agg(F.max("__key").alias("__key"))
    above = Window.orderBy("__group")
    whole = Window.partitionBy(F.lit(0))
    tops = tops.select("__key", F.coalesce(F.lead("__group").over(above), F.min("__group").over(whole)).alias("__to"), F.lead("__group").over(above).isNull().alias("__wraps"))
    # at most MOST_GROUPS rows of three numbers
    dealt = keyed.join(F.broadcast(tops), "__key", "left")
    own = F.struct(F.col("__group").alias("g"), F.lit(0).alias("halo"))
    halo = F.struct(F.col("__to").alias("g"), F.when(F.col("__wraps"), F.lit(2)).otherwise(F.lit(1)).alias("halo"))
    dealt = dealt.withColumn("__deal", F.explode(F.when(F.col("__to").isNull(), F.array(own)).otherwise(F.array(own, halo)))).drop("__to", "__wraps", "__group")
    dealt = dealt.withColumn("__group", F.col("__deal.g")).withColumn("__halo", F.col("__deal.halo")).drop("__deal").repartition("__group")
    dealt = then(dealt)
    # a wrapped row follows the smallest id; any other copy is larger than no row of its group but smaller than none above
    order = Window.partitionBy("__group").orderBy((F.col("__halo") == 2).cast("int"), F.col("__key").desc(), F.xxhash64("text"), "__halo")
    for c in carry:
        dealt = dealt.withColumn(f"next_{c}", F.lead(c).over(order))
    return dealt.where("__halo = 0").drop("__key", "__group", "__halo")


def splice_next(text: Column, following: Column) -> Column:
    """The text with its last half (rounded down) replaced by as many characters of the next one."""
    n = F.length(text)
    half = F.floor(n / 2).cast("int")
    return F.concat(F.substring(text, F.lit(1), n - half), F.substring(following, F.lit(1), half))


def fingerprint_documents(docs: DataFrame) -> DataFrame:
    """Fingerprint each text and its edited text, and compare neighbours; see the query's contract.

    Null texts count as empty: no anchors, an empty fingerprint, alike only to
    texts without anchors. A single row is its own next document.
    """
    base = docs.select("doc_id", F.coalesce(F.col("text"), F.lit("")).alias("text"), *[c for c in ("n_chars",) if c in docs.columns])
    dealt = with_next_document(base, lambda df: with_anchors(df, "text", "anchors"), ("text", "anchors"))
    edited = dealt.withColumn("edited", splice_next(F.col("text"), F.col("next_text")))
    edited = with_anchors(edited, "edited", "edited_anchors")
    return edited.select(
        "doc_id",
        F.length("text").cast("long").alias("n_chars"),
        F.sha2("edited", 256).alias("edited_sha256"),
        fingerprint(F.col("anchors")).alias("fingerprint"),
        fingerprint(F.col("edited_anchors")).alias("edited_fingerprint"),
        likeness(F.col("anchors"), F.col("edited_anchors")).alias("near_edited"),
        likeness(F.col("anchors"), F.col("next_anchors")).alias("near_next"),
        F.size("anchors").alias("n_anchors"),
    )
