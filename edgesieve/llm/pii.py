"""Personal data: exact base patterns, recall-first candidates, and boosted trees that select among them.

Generators propose spans that are wider than the base patterns: obfuscated
addresses, telephone numbers without a country code, spaced digits, and long
tokens that may be secrets. Boosted trees over format and context bits learn
from spans that a base check or a naming cue confirms and from those that
neither does. Forms that no check can confirm are not taken for wrong: they are
left out of the sample, and each labelled span stands for its obfuscated twin
too. The cue that names secrets is hidden from the trees, so they select by
format and surroundings. For each kind a threshold, calibrated on the other half
of the documents, selects what is added. All per-row work is built-in functions;
the trees are grown from the table of bit patterns, whose size is bounded by the
number of bits.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from edgesieve.llm.lineclean import bind

#: The kinds of the base patterns in their order; secrets have candidates only.
KINDS = ("email", "ip", "card", "phone")
ALL_KINDS = (*KINDS, "secret")
# A match starts where a run of its first characters starts, or where the last match ended: the same
# matches as without that test, but a long run is read once and not from each of its places.
_MAIL_HEAD = r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++"
_DIGITS_HEAD = r"(?:\G|(?<![0-9]))[0-9]++"
#: Base patterns. Possessive where nothing follows, so that long runs need no stack.
BASE = {
    "email": _MAIL_HEAD + r"@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": _DIGITS_HEAD + r"(?:\.[0-9]++){3}",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: Wider candidates. Digits are told apart by their number.
WIDE = {
    "email": _MAIL_HEAD + r"(?:@|\x20?[(\[]at[)\]]\x20?)[A-Za-z0-9-]++(?:(?:\.|\x20?[(\[]dot[)\]]\x20?)[A-Za-z0-9-]++)++",
    "ip": _DIGITS_HEAD + r"(?:(?:\.|\x20?[(\[]dot[)\]]\x20?)[0-9]++){3}",
    "number": r"\+?\(?[0-9](?:[\x20().-]{0,2}[0-9]){7,}+",
    "secret": r"(?:\G|(?<![A-Za-z0-9+/_-]))[A-Za-z0-9+/_-]{16,}+",
}
CUE = r"(?i)(tel|phone|fon|fax|call|mail|contact|address|card|visa|host|server|\bip)[^\n]{0,12}$"
NAMED = r"(?i)(token|secret|passw|pwd|api.?key|access.?key|credential|bearer)[^\n]{0,8}$"
#: Bits of a candidate's pattern, from the lowest; the number of patterns is at most 2 to their count.
BITS = ("is_ip", "is_card", "is_phone", "is_secret", "digits_8", "digits_10", "digits_11", "digits_13", "digits_16", "digits_20", "separated", "bracketed", "luhn", "octets", "glued_before", "glued_after", "cue", "veiled", "hex", "length_32", "quoted", "assigned", "plus", "named")
#: Bits that decide labels, or what is left out of the sample; the trees don't see them.
HIDDEN = ("plus", "named")
#: Marks of a kind whose absence, where it was never seen, counts against a candidate.
MARKS = {"ip": ("octets",), "card": ("luhn",), "secret": ("hex", "length_32", "quoted", "assigned")}
SEEN = tuple(i for i, name in enumerate(BITS) if name not in HIDDEN)


def bit(name: str) -> int:
    return 1 << BITS.index(name)


SPAN = "array<struct<s:int,e:int,t:string>>"
WIDE_SPAN = "array<struct<s:int,e:int,t:string,b:string,a:string>>"


def find_all(text: Column, pattern: str, guard: Column, around: bool = False) -> Column:
    """Matches from left to right with their places in code points; ``guard`` skips texts without any.

    With ``around`` each has the last characters since the match before it (b) and the one after it (a).
    """
    kind = WIDE_SPAN if around else SPAN
    matches = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))

    def placed(gaps: Column) -> Column:
        empty = F.struct(F.lit(0).alias("at"), F.array().cast(kind).alias("out"))

        def add(a: Column, x: Column) -> Column:
            start = a["at"] + F.length(x["gap"])
            end = start + F.length(x["t"])
            sides = [F.right(x["gap"], F.lit(24)).alias("b"), F.left(x["next"], F.lit(1)).alias("a")] if around else []
            return F.struct(end.alias("at"), F.concat(a["out"], F.array(F.struct(start.alias("s"), end.alias("e"), x["t"].alias("t"), *sides))).alias("out"))

        pairs = F.transform(matches, lambda t, i: F.struct(t.alias("t"), F.get(gaps, i).alias("gap"), *([F.get(gaps, i + 1).alias("next")] if around else [])))
        return F.aggregate(pairs, empty, add, lambda a: a["out"])

    return F.when(guard, bind(F.split(text, pattern, -1), placed)).otherwise(F.array().cast(kind))


def digits_of(t: Column) -> Column:
    return F.regexp_replace(t, "[^0-9]", "")


def luhn(digits: Column) -> Column:
    doubled = F.transform(F.split(F.reverse(digits), ""), lambda d, i: F.when(i % 2 == 0, d.try_cast("int")).otherwise((d.try_cast("int") * 2) % 10 + F.floor(d.try_cast("int") * 2 / 10).cast("int")))
    return F.coalesce(F.aggregate(doubled, F.lit(0), lambda a, d: a + F.coalesce(d, F.lit(0))) % 10 == 0, F.lit(False))


def octets(t: Column) -> Column:
    parts = F.regexp_extract_all(t, F.lit("[0-9]+"), F.lit(0))
    return F.forall(parts, lambda p: F.coalesce(F.regexp_replace(p, "^0+(?=.)", "").try_cast("int") <= 255, F.lit(False)))


def base_spans(text: Column, digit: Column) -> dict[str, Column]:
    """The base spans of each kind; ``digit`` tells whether the text has a digit at all."""
    size = lambda x: F.length(digits_of(x["t"]))
    return {
        "email": find_all(text, BASE["email"], text.contains("@")),
        "ip": F.filter(find_all(text, BASE["ip"], digit & text.rlike(r"[0-9]\.[0-9]+\.[0-9]")), lambda x: octets(x["t"])),
        "card": F.filter(find_all(text, BASE["card"], digit & text.rlike(r"[0-9](?:[\x20-]?[0-9]){15}")), lambda x: size(x).between(16, 19) & luhn(digits_of(x["t"]))),
        "phone": F.filter(find_all(text, BASE["phone"], digit & text.contains("+")), lambda x: size(x).between(8, 15)),
    }


def _with_spans(docs: DataFrame) -> DataFrame:
    """Add the text, the base spans of each kind and the candidates with their bit patterns."""
    text = F.col("__text")
    df = docs.withColumn("__text", F.coalesce(F.col("text"), F.lit("")))
    df = df.withColumn("__digit", text.rlike("[0-9]"))
    found = base_spans(text, F.col("__digit"))
    df = df.withColumns({f"__{k}": v for k, v in found.items()})
    veil = text.rlike(r"[(\[](at|dot)[)\]]")
    wide = {
        "email": find_all(text, WIDE["email"], text.contains("@") | veil, True),
        "ip": find_all(text, WIDE["ip"], F.col("__digit") & (text.rlike(r"[0-9]\.[0-9]+\.[0-9]") | veil), True),
        "number": find_all(text, WIDE["number"], F.col("__digit") & text.rlike(r"[0-9](?:[\x20().-]{0,2}[0-9]){7}"), True),
        "secret": F.filter(find_all(text, WIDE["secret"], F.col("__digit") & text.rlike("[A-Za-z0-9+/_-]{16}"), True), lambda x: x["t"].rlike("[0-9]") & x["t"].rlike("[A-Za-z]")),
    }
    df = df.withColumns({f"__wide_{k}": v for k, v in wide.items()})

    def candidate(kind: Column, x: Column) -> Column:
        digits = digits_of(x["t"])
        n = F.length(digits)
        before, after = x["b"], x["a"]
        bits = {
            "is_ip": kind == 1,
            "is_card": kind == 2,
            "is_phone": kind == 3,
            "is_secret": kind == 4,
            **{f"digits_{d}": n >= d for d in (8, 10, 11, 13, 16, 20)},
            "separated": x["t"].rlike(r"[\x20.-]"),
            "bracketed": x["t"].rlike(r"[()]"),
            "luhn": (kind == 2) & (n >= 12) & luhn(digits),
            "octets": (kind == 1) & octets(x["t"]),
            "glued_before": before.rlike(r"[^\s(\[\"':=,;]$"),
            "glued_after": after.rlike(r"[^\s.,;:!?)\]\"']"),
            "cue": before.rlike(CUE),
            "veiled": x["t"].rlike(r"[(\[](at|dot)[)\]]"),
            "hex": x["t"].rlike("^(?:[0-9a-f]+|[0-9A-F]+)$"),
            "length_32": F.length(x["t"]) >= 32,
            "quoted": before.rlike("[\"']$") & after.rlike("[\"']"),
            "assigned": before.rlike("[:=]\\s?[\"']?$"),
            "plus": x["t"].startswith("+"),
            "named": (kind == 4) & before.rlike(NAMED),
        }
        code = F.lit(0)
        for j, name in enumerate(BITS):
            code = code + F.when(bits[name], F.lit(1 << j)).otherwise(F.lit(0))
        return F.struct(kind.cast("int").alias("k"), x["s"].alias("s"), x["e"].alias("e"), code.alias("code"))

    candidates = F.concat(
        F.transform("__wide_email", lambda x: candidate(F.lit(0), x)),
        F.transform("__wide_ip", lambda x: candidate(F.lit(1), x)),
        F.transform("__wide_number", lambda x: candidate(F.when(F.length(digits_of(x["t"])) >= 16, F.lit(2)).otherwise(F.lit(3)), x)),
        F.transform("__wide_secret", lambda x: candidate(F.lit(4), x)),
    )

    def of_kind(i: int, k: str) -> Column:
        return F.transform(f"__{k}", lambda x: F.struct(F.lit(i).alias("k"), x["s"].alias("s"), x["e"].alias("e")))

    base = F.concat(*[of_kind(i, k) for i, k in enumerate(KINDS)])
    return df.withColumn("__candidates", candidates).withColumn("__base", base)


def _overlaps(a: Column, b: Column) -> Column:
    return (a["s"] < b["e"]) & (b["s"] < a["e"])


def pattern_counts(spans: DataFrame) -> DataFrame:
    """Counts over all documents: for each half and bit pattern, candidates and those confirmed.

    A base span of the kind confirms a candidate, a naming cue a secret.
    """
    half = F.pmod(F.xxhash64("__text"), F.lit(2)).alias("half")
    rows = spans.where(F.size("__candidates") > 0).select(half, "__base", F.explode("__candidates").alias("c"))
    confirmed = F.exists("__base", lambda b: (b["k"] == F.col("c")["k"]) & _overlaps(b, F.col("c"))) | (F.col("c.code").bitwiseAND(F.lit(bit("named"))) != 0)
    return rows.groupBy("half", F.col("c.code").alias("code")).agg(F.count(F.lit(1)).alias("n"), F.sum(confirmed.cast("long")).alias("good"))


def kind_of(code: int) -> int:
    return next((k for k, name in enumerate(ALL_KINDS) if k and code & bit(f"is_{name}")), 0)


def labelled(counts: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    """The sample (code as the trees see it, n, good) from all candidates' counts.

    Unconfirmed candidates of a form that no check confirms (obfuscated marks, a
    bracketed number without a country code) are neither right nor wrong and are
    left out. Each other address also counts as obfuscated, and each number with a
    country code as one without. Both can lead to forms that the data lack.
    """
    out: dict[int, list[int]] = {}

    def add(code: int, n: int, good: int) -> None:
        for name in HIDDEN:
            code &= ~bit(name)
        row = out.setdefault(code, [0, 0])
        row[0], row[1] = row[0] + n, row[1] + good

    for code, n, good in counts:
        if code & bit("veiled") or (code & bit("bracketed") and code & bit("is_phone") and not code & bit("plus")):
            if good:
                add(code, good, good)
            continue
        add(code, n, good)
        if kind_of(code) < 2:
            for marks in (0, bit("separated"), bit("bracketed"), bit("separated") | bit("bracketed")):
                add(code & ~bit("separated") | bit("veiled") | marks, n, good)
        if code & bit("is_phone") and code & bit("plus"):
            add(code & ~bit("digits_11"), n, good)
    # a candidate without a mark that all seen ones have is doubtful
    for code, (n, _) in list(out.items()):
        for name in MARKS.get(ALL_KINDS[kind_of(code)], ()):
            if code & bit(name) and code & ~bit(name) not in out:
                out[code & ~bit(name)] = [1 + n // 20, 0]
    return [(code, n, good) for code, (n, good) in sorted(out.items())]


def grow_trees(counts: list[tuple[int, int, int]], rounds: int = 24, rate: float = 0.3, ridge: float = 1.0) -> tuple[float, list[tuple]]:
    """Second-order logistic boosting of trees of two levels over bit patterns (code, n, good).

    Returns the start value and trees (bit, low, high), where low and high are
    (bit, leaf, leaf) with the leaf for a clear bit first.
    """
    total, good = sum(c[1] for c in counts), sum(c[2] for c in counts)
    start = math.log((good + 0.5) / (total - good + 0.5))
    score = {c[0]: start for c in counts}

    def best(rows: list) -> tuple[float, int, float, float]:
        out = (-1.0, 0, 0.0, 0.0)
        for bit in SEEN:
            g, h = [0.0, 0.0], [ridge, ridge]
            for code, gi, hi in rows:
                side = code >> bit & 1
                g[side] += gi
                h[side] += hi
            gain = g[0] ** 2 / h[0] + g[1] ** 2 / h[1]
            if gain > out[0] + 1e-12:
                out = (gain, bit, g[0] / h[0], g[1] / h[1])
        return out

    trees = []
    for _ in range(rounds):
        rows = []
        for code, n, k in counts:
            p = 1 / (1 + math.exp(-score[code]))
            rows.append((code, k - n * p, n * p * (1 - p)))
        top = max(SEEN, key=lambda bit: (sum(best(part)[0] for part in ([r for r in rows if r[0] >> bit & 1 == side] for side in (0, 1)) if part), -bit))
        sides = []
        for side in (0, 1):
            part = [r for r in rows if r[0] >> top & 1 == side]
            _, bit, low, high = best(part) if part else (0, 0, 0.0, 0.0)
            sides.append((bit, rate * low, rate * high))
        trees.append((top, *sides))
        for code in score:
            score[code] += tree_value(trees[-1], code)
    return start, trees


def tree_value(tree: tuple, code: int) -> float:
    bit, *sides = tree
    at, low, high = sides[code >> bit & 1]
    return high if code >> at & 1 else low


def calibrated_threshold(scored: list[tuple[float, int, int]], precision: float) -> float:
    """The lowest score whose calibrated probability reaches ``precision`` (isotonic regression of (score, n, good))."""
    blocks: list[list[float]] = []
    for score, n, good in sorted(scored):
        blocks.append([score, n + 1.0, float(good)])  # one doubtful case for each pattern: rare ones need more evidence
        while len(blocks) > 1 and blocks[-2][2] / blocks[-2][1] >= blocks[-1][2] / blocks[-1][1]:
            last = blocks.pop()
            blocks[-1] = [blocks[-1][0], blocks[-1][1] + last[1], blocks[-1][2] + last[2]]
    return min((s for s, n, good in blocks if good / n >= precision), default=math.inf)


def find_personal_data(docs: DataFrame, precision: float = 0.95) -> DataFrame:
    """Add ``n_email`` to ``n_phone`` (base counts), ``base_spans`` and ``spans`` to ``docs``.

    Both span columns are arrays of (k, s, e): kind number, start and end in code
    points, ordered by kind, then start. Base spans always stay; a candidate is
    added where it overlaps none of them and its calibrated probability, among
    those of its kind, reaches ``precision``; of candidates that overlap the best
    one stays. Null and empty texts have no spans; equal texts have equal spans;
    a kind without any confirmed candidate adds nothing.
    """
    added = ("n_email", "n_ip", "n_card", "n_phone", "base_spans", "spans")
    spans = _with_spans(docs.drop(*added))
    # at most two rows for each bit pattern
    counts = [(r["half"], r["code"], r["n"], r["good"]) for r in pattern_counts(_with_spans(docs.select("text"))).collect()]
    fit, rest = (labelled([c[1:] for c in counts if c[0] == half]) for half in (0, 1))
    extra = F.array().cast("array<struct<k:int,s:int,e:int>>")
    if sum(c[2] for c in fit):
        start, trees = grow_trees(fit)
        scored_rest = [(kind_of(code), start + sum(tree_value(t, code) for t in trees), n, good) for code, n, good in rest]
        limits = [calibrated_threshold([r[1:] for r in scored_rest if r[0] == k], precision) for k in range(len(ALL_KINDS))]
        if any(map(math.isfinite, limits)):

            def value(code: Column) -> Column:
                total = F.lit(start)
                for top, low, high in trees:
                    leaf = lambda x: F.when(code.bitwiseAND(F.lit(1 << x[0])) != 0, F.lit(x[2])).otherwise(F.lit(x[1]))
                    total = total + F.when(code.bitwiseAND(F.lit(1 << top)) != 0, leaf(high)).otherwise(leaf(low))
                return total

            limit = F.array(*[F.lit(x - 1e-9 if math.isfinite(x) else 1e9) for x in limits])
            free = F.filter("__candidates", lambda c: ~F.exists("__base", lambda b: _overlaps(b, c)))
            scored = F.filter(F.transform(free, lambda c: F.struct(c["k"].alias("k"), c["s"].alias("s"), c["e"].alias("e"), value(c["code"]).alias("v"))), lambda c: c["v"] >= F.get(limit, c["k"]))
            ahead = lambda o, c: _overlaps(o, c) & ((o["v"] > c["v"]) | ((o["v"] == c["v"]) & (F.struct(o["s"], o["k"]) < F.struct(c["s"], c["k"]))))
            extra = bind(scored, lambda all_: F.transform(F.filter(all_, lambda c: ~F.exists(all_, lambda o: ahead(o, c))), lambda c: F.struct(c["k"].alias("k"), c["s"].alias("s"), c["e"].alias("e"))))
    out = spans.withColumns({f"n_{k}": F.size(f"__{k}").cast("long") for k in KINDS})
    out = out.withColumn("base_spans", F.col("__base")).withColumn("spans", F.array_sort(F.concat("__base", extra)))
    return out.drop(*[c for c in out.columns if c.startswith("__")])


def span_text(spans: Column) -> Column:
    names = F.array(*[F.lit(k) for k in ALL_KINDS])
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", F.get(names, x["k"]), x["s"], x["e"])), ",")


def redact(text: Column, spans: Column) -> Column:
    """The text with each maximal run of overlapping spans replaced by ``<KIND>`` of its first span."""
    by_start = F.array_sort(F.transform(spans, lambda x: F.struct(x["s"].alias("s"), x["e"].alias("e"), x["k"].alias("k"))))
    empty = F.array().cast("array<struct<s:int,e:int,k:int>>")

    def merge(a: Column, x: Column) -> Column:
        last = F.element_at(a, -1)
        joined = F.concat(F.slice(a, F.lit(1), F.size(a) - 1), F.array(F.struct(last["s"].alias("s"), F.greatest(last["e"], x["e"]).alias("e"), last["k"].alias("k"))))
        return F.when((F.size(a) > 0) & (x["s"] < F.get(a, F.size(a) - 1)["e"]), joined).otherwise(F.concat(a, F.array(x)))

    marks = F.array(*[F.lit(f"<{k.upper()}>") for k in ALL_KINDS])

    def rebuilt(runs: Column) -> Column:
        ends = lambda i: F.coalesce(F.get(runs, i - 1)["e"], F.lit(0))
        pieces = F.transform(runs, lambda x, i: F.concat(F.substring(text, ends(i) + 1, x["s"] - ends(i)), F.get(marks, x["k"])))
        tail = ends(F.size(runs))
        return F.concat(F.array_join(pieces, ""), F.substring(text, tail + 1, F.length(text)))

    return F.when(F.size(spans) > 0, bind(F.aggregate(by_start, empty, merge), rebuilt)).otherwise(text)
