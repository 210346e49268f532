"""Line-first cleaning: judge every line, drop those that fail, then judge what is left.

All of it is per row, in built-in functions: no shuffle, no Python.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WORD_BREAK = r"[\x20\x09-\x0D]+"
SYMBOLS = "#*$%&|<>"
#: Phrases of lines that pages carry around their text.
BOILERPLATE = (
    r"(?i)\b(all rights reserved|licensed under|released under the|terms of (use|service)|privacy policy|cookies?|"
    r"click here|read more|subscribe|sign (in|up)|log in|javascript|share this|follow us)\b"
)
#: Marks that end a sentence, and what may close after them.
ENDS_SENTENCE = r"[.!?…。！？][\"'”’»)\]]*\s*$"
HAS_SENTENCE = r"[.!?…。！？]"


def words_of(text: Column) -> Column:
    return F.filter(F.split(text, WORD_BREAK), lambda w: w != "")


def _count_of(line: Column, what: str) -> Column:
    return F.length(line) - F.length(F.translate(line, what, ""))


def line_fails(line: Column, short_words: int = 10) -> Column:
    """Does a line break a rule? Lines without a word never do (they carry no text).

    Punctuation: a line that doesn't end a sentence and has fewer than
    ``short_words`` words or no sentence mark at all, a line with a symbol for
    every two words, or one shouted in doubled marks. Navigation: three
    separators or more. Boilerplate: a known phrase in a short line.
    """
    return bind(F.trim(line), lambda t: (t != "") & _breaks_a_rule(t, short_words))


def _breaks_a_rule(t: Column, short_words: int) -> Column:
    # words are counted by their blanks; counts come after a test that most lines end
    n = F.length(t) - F.length(F.replace(t, F.lit(" "), F.lit(""))) + 1
    unended = ~t.rlike(ENDS_SENTENCE) & ((n < short_words) | ~t.rlike(HAS_SENTENCE))
    symbols = t.rlike("[#*$%&|<>]") & (_count_of(t, SYMBOLS) * 2 >= n)
    shouted = t.contains("!!") & (F.length(t) - F.length(F.replace(t, F.lit("!!"), F.lit(""))) >= n)
    navigation = t.rlike("[|»›·•](?:[^|»›·•]*[|»›·•]){2}")
    boilerplate = (n < 2 * short_words) & t.rlike(BOILERPLATE)
    return unended | symbols | shouted | navigation | boilerplate


def _repeat_words(windows: Column, size: int) -> Column:
    """Words covered by windows that occur twice or more; ``windows`` has a hash for each start."""

    def covered(pairs: Column) -> Column:
        again = F.filter(pairs, lambda p, i: (F.get(pairs, i - 1)["h"] == p["h"]).eqNullSafe(F.lit(True)) | (F.get(pairs, i + 1)["h"] == p["h"]).eqNullSafe(F.lit(True)))
        return bind(F.array_sort(F.transform(again, lambda p: p["i"])), lambda at: F.aggregate(F.transform(at, lambda x, i: F.least(F.lit(size), F.coalesce(F.get(at, i + 1) - x, F.lit(size)))), F.lit(0), lambda a, b: a + b))

    pairs = F.array_sort(F.transform(windows, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    return bind(pairs, covered)


def bind(value: Column, use) -> Column:
    """``use(value)`` with the value computed once, though ``use`` names it often."""
    return F.get(F.transform(F.array(value), use), F.lit(0))


def clean_lines(docs: DataFrame, most_lost_percent: int = 50, min_words: int = 20, most_repeat_percent: int = 30, window: int = 8) -> DataFrame:
    """Add the base measures, the cleaned text and the verdict to ``docs``.

    Columns added: n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
    base_failed, clean_text, n_lines_removed, kept. A null text counts as empty:
    no words, base_failed. Whole texts of any length are judged; equal texts get
    equal verdicts; columns of ``docs`` with these names are replaced.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    added = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "clean_text", "n_lines_removed", "kept")
    out = docs.drop(*added).withColumn("__text", text).withColumn("__words", words_of(text)).withColumn("__lines", F.split(text, "\n", -1))
    n = F.size("__words")
    out = out.withColumn("__hashes", F.transform("__words", lambda w: F.xxhash64(w)))
    out = out.withColumn(
        "__windows",
        F.when(F.size("__hashes") >= window, F.transform(F.sequence(F.lit(0), F.greatest(F.size("__hashes") - window, F.lit(0))), lambda i: F.xxhash64(*[F.get("__hashes", i + k) for k in range(window)]))).otherwise(F.array().cast("array<bigint>")),
    )
    worded = F.filter("__lines", lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    out = out.withColumn("__worded", worded).withColumn("__good", F.filter("__lines", lambda x: ~line_fails(x)))
    repeated = F.when(F.size(F.array_distinct("__windows")) == F.size("__windows"), F.lit(0)).otherwise(_repeat_words(F.col("__windows"), window))
    out = out.select(
        *[c for c in out.columns if not c.startswith("__")],
        n.cast("long").alias("n_words"),
        F.length(F.array_join("__words", "")).cast("long").alias("word_chars"),
        F.when(F.col("__text").rlike("[#*$%&|<>]"), _count_of(F.col("__text"), SYMBOLS)).otherwise(0).cast("long").alias("n_symbols"),
        (F.size("__worded") - F.size(F.array_distinct("__worded"))).cast("long").alias("n_dup_lines"),
        repeated.cast("long").alias("n_repeat_words"),
        F.array_join("__good", "\n").alias("clean_text"),
        (F.size("__lines") - F.size("__good")).cast("long").alias("n_lines_removed"),
        F.length("__text").alias("__chars"),
    )
    base = (F.col("n_words") < min_words) | (F.col("n_repeat_words") * 100 > F.col("n_words") * most_repeat_percent)
    stays = F.when(F.col("n_lines_removed") == 0, F.col("word_chars")).otherwise(F.length(F.translate("clean_text", " \t\n\x0b\x0c\r", "")))
    return (
        out.withColumn("base_failed", base)
        .withColumn("kept", ~F.col("base_failed") & ((F.col("word_chars") - stays) * 100 <= F.col("word_chars") * most_lost_percent))
        .drop("__chars")
    )
