import hashlib
import itertools
import random
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from edgesieve.llm import kneser, lattice, lineclean, mil, packing, partenum, pii, sharding, syncmers, turns
from edgesieve.llm.hilbert import index_array, index_column
from edgesieve.llm.queries import BPE_FILE, PIECE_FILE, vocabulary
from edgesieve.runtime import stage

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
AWKWARD = [None, "", "   \n\t ", "one", "é😀 ß▁ x", "<|endoftext|> a", "same words here again " * 40, "same words here again " * 40, "x" * 3000, "\n\n", "9" * 2500]


def table(spark, texts, first=0):
    rows = [(first + i, t, ("en", None, "fr")[i % 3], (None, "s0", "s0")[i % 3], None if t is None else len(t)) for i, t in enumerate(texts)]
    return stage(spark.createDataFrame([*rows], DOCS).withColumn("clash", F.lit(1)).withColumn("size", F.lit(2)), "docs")


def prose(n, seed):
    draw = random.Random(seed)
    words = ["the", "of", "and", "river", "stone", "walks", "under", "bright", "morning", "field", "over", "quiet"]
    return [" ".join(draw.choice(words) + str(draw.randrange(40)) for _ in range(draw.randrange(5, 120))).capitalize() + "." for _ in range(n)]


@pytest.fixture(scope="module")
def docs(spark):
    return table(spark, AWKWARD + prose(60, 1))


def test_hilbert_index_is_a_walk_in_unit_steps(spark):
    for dims, bits in ((2, 3), (3, 2), (4, 2)):
        cells = np.array(list(itertools.product(range(1 << bits), repeat=dims)))
        index = index_array(cells, bits)
        assert sorted(index) == list(range(len(cells)))
        steps = np.abs(np.diff(cells[np.argsort(index)], axis=0)).sum(axis=1)
        assert (steps == 1).all()
    frame = spark.createDataFrame(cells.tolist(), "a int, b int, c int, d int")
    native = [r[0] for r in frame.select(index_column([F.col(c) for c in "abcd"], 2)).collect()]
    assert native == index.tolist()


def test_shards_are_gapless_and_even(docs):
    rows = sharding.hilbert_shards(docs, 24).collect()
    by = Counter(r["shard"] for r in rows)
    assert len(rows) == docs.count() and max(by.values()) - min(by.values()) <= 1
    for shard in by:
        assert sorted(r["slot"] for r in rows if r["shard"] == shard) == list(range(by[shard]))
    texts = {r["doc_id"]: (r["text"] or "").encode() for r in docs.collect()}
    assert all(r["size"] == len(texts[r["doc_id"]]) + 8 and r["text_crc32"] == zlib.crc32(texts[r["doc_id"]]) for r in rows)
    order = [r["curve"] for r in sorted(rows, key=lambda r: (r["shard"], r["slot"]))]
    assert order == sorted(order)


def test_line_measures(docs):
    for r in lineclean.clean_lines(docs).collect():
        text = r["text"] or ""
        words = re.findall(r"[^\x20\x09-\x0D]+", text)
        grams = [tuple(words[i : i + 8]) for i in range(len(words) - 7)]
        twice, covered = Counter(grams), set()
        for i, g in enumerate(grams):
            if twice[g] > 1:
                covered.update(range(i, i + 8))
        lines = [x for x in text.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
        assert (r["n_words"], r["word_chars"], r["n_repeat_words"], r["n_dup_lines"]) == (len(words), sum(map(len, words)), len(covered), len(lines) - len(set(lines)))
        assert r["base_failed"] == (len(words) < 20 or 100 * len(covered) > 30 * len(words)) and r["clash"] == 1


def test_bad_lines_go_and_lossy_documents_are_rejected(spark):
    good = "This line has quite a few plain words in it and ends well. Another sentence follows here, so that enough distinct words stay in the text after cleaning it."
    texts = ["\n".join([good, "Home | News | About | Contact", "Licensed under MIT."]), "\n".join(["Home | News | About | Contact"] * 1 + [f"a{i} | b{i} | c{i} | d{i}" for i in range(9)])]
    got = {r["doc_id"]: r for r in lineclean.clean_lines(table(spark, texts)).collect()}
    assert got[0]["kept"] and got[0]["clean_text"] == good and got[0]["n_lines_removed"] == 2 and not got[1]["kept"]


def brute_components(texts, size, percent):
    sets = {}
    for i, t in texts.items():
        w = [x for x in re.split(r"[\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or "")) if x]
        sets[i] = {tuple(w[k : k + size]) for k in range(len(w) - size + 1)} if len(w) >= size else ({tuple(w)} if w else set())
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in itertools.combinations(sorted(sets), 2):
        if sets[a] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]):
            x, y = find(a), find(b)
            parent[max(x, y)] = min(x, y)
    return {i: (len(s), find(i)) for i, s in sets.items()}


@pytest.mark.parametrize(("size", "percent"), [(4, 85), (5, 80), (2, 60)])
def test_components_of_the_jaccard_join(spark, size, percent):
    draw, texts = random.Random(size), prose(25, size)
    for base in texts[:12]:
        for _ in range(6):
            words = base.split()
            for _ in range(draw.randrange(1, 4)):
                words[draw.randrange(len(words))] = f"new{draw.randrange(99)}"
            texts.append(" ".join(words))
    frame = table(spark, AWKWARD + texts)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in partenum.jaccard_components(frame, size, percent).collect()}
    assert got == brute_components({r["doc_id"]: r["text"] for r in frame.collect()}, size, percent)


def test_fingerprints(docs):
    rows = {r["doc_id"]: r for r in syncmers.fingerprint_documents(docs).collect()}
    texts = {r["doc_id"]: r["text"] or "" for r in docs.collect()}
    ids = sorted(texts, reverse=True)
    for k, i in enumerate(ids):
        following, half = texts[ids[(k + 1) % len(ids)]], len(texts[i]) // 2
        assert rows[i]["edited_sha256"] == hashlib.sha256((texts[i][: len(texts[i]) - half] + following[:half]).encode()).hexdigest()
        assert 0 <= rows[i]["near_edited"] <= 1 and rows[i]["n_chars"] == len(texts[i])
    assert rows[6]["fingerprint"] == rows[7]["fingerprint"] != "" and rows[0]["fingerprint"] == ""


def test_personal_data(spark):
    text = "é call +1 (743) 555-3824 or a@b.c_d@e.fg at 1.2.3.4.5, 999.1.1.1, 4111 1111 1111 1111."
    rows = {r["doc_id"]: r for r in pii.find_personal_data(table(spark, [*AWKWARD, text])).withColumn("shown", pii.span_text(F.col("spans"))).withColumn("clean", pii.redact(F.coalesce("text", F.lit("")), F.col("spans"))).collect()}
    last = rows[len(AWKWARD)]
    assert (last["n_email"], last["n_ip"], last["n_card"], last["n_phone"]) == (2, 1, 1, 1)
    assert last["shown"].startswith("email:28:33,email:33:40,ip:44:51,card:") and last["clean"].startswith("é call <PHONE> or <EMAIL><EMAIL> at <IP>.5, 999.1.1.1, <CARD>.")
    assert rows[0]["spans"] == [] and rows[3]["clean"] == "one"


def test_trees_learn_a_rule():
    counts = [(code, 50, 50 if code & 4 and not code & 1 else 0) for code in range(16)]
    start, trees = pii.grow_trees(counts)
    scored = [(start + sum(pii.tree_value(t, c) for t in trees), n, k) for c, n, k in counts]
    limit = pii.calibrated_threshold(scored, 0.95)
    assert all((s >= limit) == (k > 0) for s, _, k in scored)


def test_toxicity_on_held_out_rows(spark):
    draw, texts, marks = random.Random(3), [], []
    for t in prose(400, 9):
        bad = draw.random() < 0.4
        texts.append(t + (" You vilest wretch. Fine." if bad else " All is fine."))
        marks.append(int(bad))
    frame = table(spark, texts + AWKWARD)
    labels = spark.createDataFrame(list(enumerate(marks)), "doc_id long, toxic int")
    rows = mil.score_toxicity(frame, mil.train_toxicity(frame, labels)).withColumn("held", mil.is_held_out(F.col("doc_id"))).collect()
    held = [(r["score"] >= 0.5) == bool(marks[r["doc_id"]]) for r in rows if r["doc_id"] < 400 and r["held"]]
    assert sum(held) > 0.95 * len(held)
    worst = next(r for r in rows if r["doc_id"] < 400 and marks[r["doc_id"]])
    assert "wretch" in worst["text"][worst["worst_start"] : worst["worst_end"]]
    empty = next(r for r in rows if r["doc_id"] == 400)
    assert empty["score"] == 0 and empty["worst_start"] is None
    assert mil.score_toxicity(frame.limit(0), mil.train_toxicity(frame.limit(0), labels.limit(0))).count() == 0


def test_packing_holds_every_id_once(docs):
    from tokenizers import Tokenizer

    exact = Tokenizer.from_file(vocabulary(BPE_FILE))
    rows = packing.pack(docs, vocabulary(BPE_FILE), length=256).collect()
    for r in docs.collect():
        ids = np.array([*exact.encode(r["text"] or "", add_special_tokens=False).ids, 1], dtype="<u4")
        at = 0
        for p in sorted((x for x in rows if x["doc_id"] == r["doc_id"]), key=lambda x: x["start"]):
            assert p["start"] == at and p["doc_tokens"] == len(ids) and p["ids_crc32"] == zlib.crc32(ids[at : at + p["length"]].tobytes())
            at += p["length"]
        assert at == len(ids)
    for _, own in itertools.groupby(sorted(rows, key=lambda x: (x["sequence_id"], x["offset"])), key=lambda x: x["sequence_id"]):
        own, at = list(own), 0
        for p in own:
            assert p["offset"] == at
            at += p["length"]
        assert at <= own[0]["padded_length"] <= 256


def test_pieces_are_lossless_and_follow_the_lattice(docs):
    rows = lattice.sample_pieces(docs, vocabulary(PIECE_FILE)).collect()
    again = {r["doc_id"]: r["ids_crc32"] for r in lattice.sample_pieces(docs.repartition(3), vocabulary(PIECE_FILE), with_ids=False).collect()}
    assert all(r["lossless"] and again[r["doc_id"]] == r["ids_crc32"] for r in rows)
    model = lattice.pieces_of(vocabulary(PIECE_FILE), 1.0)
    data = np.frombuffer(b"there", dtype=np.uint8)
    many = 4000
    ids, first = lattice.sample(model, np.tile(data, many), np.arange(0, 5 * many + 1, 5), np.arange(many), 1)
    seen = Counter(tuple(ids[a:b].tolist()) for a, b in itertools.pairwise(first.tolist()))
    weight = {s: np.exp(sum(float(model.score[i]) for i in s)) for s in seen}

    def paths(at):
        if at == 5:
            return [()]
        out = []
        for i in model.ids.tolist():
            piece = model.data[model.start[i] : model.start[i] + model.length[i]].tobytes()
            if b"there".startswith(piece, at):
                out += [(i, *rest) for rest in paths(at + len(piece))]
        return out

    total = sum(np.exp(sum(float(model.score[i]) for i in s)) for s in paths(0))
    for s, n in seen.most_common(4):
        assert abs(n / many - weight[s] / total) < 0.04


def test_model_probabilities_sum_to_one(spark):
    model = kneser.train(table(spark, ["abab abba. ", "abba baab. "] * 20), order=3)
    probe = spark.createDataFrame([(i, "ab" + chr(i)) for i in range(1, 128)], "doc_id long, text string")
    base = kneser.log_probability(spark.createDataFrame([(0, "ab")], "doc_id long, text string"), model, 3).first()["log_p"]
    total = sum(np.exp(r["log_p"] - base) for r in kneser.log_probability(probe, model, 3).collect())
    assert 0.97 < total <= 1.0 + 1e-6


def test_sharded_scores_add_up(spark, docs, monkeypatch):
    model = kneser.train(docs, order=4)
    one = {r["doc_id"]: r["log_p"] for r in kneser.log_probability(docs.select("doc_id", "text"), model, 4).collect()}
    monkeypatch.setattr(kneser, "SHARD_ENTRIES", model.count() // 3)
    many = {r["doc_id"]: r["log_p"] for r in kneser.log_probability(docs.select("doc_id", "text"), model, 4).collect()}
    assert all(abs(one[i] - many[i]) < 1e-3 for i in one)


def brute_repair(roles):
    """Cheapest legal repair by search over all assignments."""
    best = turns.FAR
    for states in itertools.product((1, 2, 3), repeat=len(roles)):
        cost, at = 0, 0
        for role, to in zip(roles, states, strict=True):
            step = turns.moves(role)[at][to]
            if step is None:
                cost = turns.FAR
                break
            cost, at = cost + step[0], to
        best = min(best, cost + turns.end_cost(at))
    return best


def test_repairs_are_cheapest_across_chunks(spark, monkeypatch):
    draw, rows, convs = random.Random(2), [], {}
    for c in range(30):
        convs[c] = [draw.choice(["user", "assistant", "system", "tool"]) for _ in range(draw.randrange(1, 7))]
        rows += [(c, i, r, f"t{c}.{i} <|x") for i, r in enumerate(convs[c])]
    rows += [(99, None, None, None)]
    # many rows with one turn number, and the same row again and again
    convs[200] = ["assistant"] * 3 + ["user"] * 4
    rows += [(200, 5, r, f"t200.{i} <|x") for i, r in enumerate(convs[200])]
    convs[201] = ["user"] * 6
    rows += [(201, None, "user", "t201.0 t201.1 t201.2 t201.3 t201.4 t201.5 <|x")] * 6
    monkeypatch.setattr(turns, "CHUNK", 2)
    got = turns.repair_conversations(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).collect()
    price = {"keep": 0, "insert": turns.INSERT, "relabel": turns.RELABEL, "merge": turns.MERGE, "relabel and merge": turns.RELABEL + turns.MERGE, "end": 0}
    for c, roles in convs.items():
        own = sorted((r for r in got if r["conv_id"] == c), key=lambda r: (r["part"], r["at"]))
        assert sum(price[r["action"]] for r in own) == brute_repair(roles)
        text = "".join(r["rendered"] for r in own)
        named = re.findall(r"<\|(system|user|assistant)\|>\n", text)
        rest = named[1:] if named[0] == "system" else named
        assert rest == ["user", "assistant"] * (len(rest) // 2) and text.count("<|end|>") == len(named)
        assert all(f"t{c}.{i} " in text for i in range(len(roles)))
    assert len({r["part"] for r in got if r["conv_id"] == 200}) == 4 and sum(r["turn"] == 5 for r in got if r["conv_id"] == 200) == 7


def brute_links(texts, size, percent):
    """For each row the other classes of equal sets that its class links with, over all pairs."""
    sets = {}
    for i, t in texts.items():
        w = [x for x in re.split(r"[\x20\x09-\x0D]+", (t or "").lower()) if x]
        sets[i] = frozenset(tuple(w[k : k + size]) for k in range(max(1, len(w) - size + 1)) if w)
    distinct = set(sets.values())
    links = {s: sum(o != s and bool(s) and 100 * len(s & o) >= percent * len(s | o) for o in distinct) for s in distinct}
    return {i: links[s] for i, s in sets.items()}


@pytest.mark.parametrize(("rows", "shingles"), [(500, 500_000), (3, 500_000), (500, 400)])
def test_links_between_all_near_copies_are_counted(spark, monkeypatch, rows, shingles):
    monkeypatch.setattr(partenum, "BLOCK_ROWS", rows)
    monkeypatch.setattr(partenum, "BLOCK_SHINGLES", shingles)
    draw, texts = random.Random(5), prose(12, 5)
    for base in texts[:6]:
        words = (base.split() * 3)[:90]
        for _ in range(9):
            copy = list(words)
            for _ in range(draw.randrange(4)):
                copy[draw.randrange(len(copy))] = f"new{draw.randrange(99)}"
            texts += [" ".join(copy)] * draw.randrange(1, 3)
    frame = table(spark, [None, "", "one", *texts])
    got = {r["doc_id"]: r["n_links"] for r in partenum.jaccard_components(frame, 4, 85).collect()}
    expected = brute_links({r["doc_id"]: r["text"] for r in frame.collect()}, 4, 85)
    assert got == expected and max(expected.values()) > 3


def test_short_texts_have_anchors(spark):
    draw = random.Random(8)
    texts = [" ".join(f"w{draw.randrange(10**6)}" for _ in range(8 + i % 7)) for i in range(210)]
    copies = [f"{t.rsplit(' ', 1)[0]} other" for t in texts]
    pairs = spark.createDataFrame(list(zip(range(len(texts)), texts, copies, strict=True)), "doc_id long, text string, copy string")
    pairs = syncmers.with_anchors(syncmers.with_anchors(pairs, "text", "a"), "copy", "b")
    rows = pairs.select("text", F.size("a").alias("n"), syncmers.likeness(F.col("a"), F.col("b")).alias("near")).collect()
    assert all(r["n"] > 0 for r in rows) and all(r["near"] > 0 for r in rows if len(r["text"].split()) < 13)
    apart = {r["doc_id"]: r["near_next"] for r in syncmers.fingerprint_documents(table(spark, [*texts, None, ""])).collect()}
    assert all(apart[i] < 1 for i in range(len(texts))) and apart[len(texts) + 1] == 1


def brute_kneser_ney(texts, order):
    """log probability of each byte given those before it, by the formulas over plain dictionaries."""
    grams = Counter()
    for t in texts:
        data = b"\0" * (order - 1) + t.encode()
        grams.update(data[i : i + order] for i in range(len(data) - order + 1))
    tables = {order: grams}
    for n in range(order - 1, 0, -1):
        tables[n] = Counter(g[1:] for g in tables[n + 1])
    facts = {}
    for n, table in tables.items():
        n1, n2, n3, n4 = (max(sum(c == k for c in table.values()), 1) for k in (1, 2, 3, 4))
        y = n1 / (n1 + 2 * n2)
        cuts = [min(max(k - (k + 1) * y * up / now, 0.05), k - 0.05) for k, now, up in ((1, n1, n2), (2, n2, n3), (3, n3, n4))]
        cut = {g: cuts[min(c, 3) - 1] for g, c in table.items()}
        total, freed = Counter(), Counter()
        for g, c in table.items():
            total[g[:-1]] += c
            freed[g[:-1]] += cut[g]
        facts[n] = (table, cut, total, freed)

    def p(gram):
        n = len(gram)
        if not n:
            return 1 / 256
        table, cut, total, freed = facts[n]
        context = gram[:-1]
        if not total[context]:
            return p(gram[1:])
        return max(table[gram] - cut.get(gram, 0), 0) / total[context] + freed[context] / total[context] * p(gram[1:])

    def log_p(text):
        data = b"\0" * (order - 1) + (text or "").encode()
        return sum(np.log(p(data[i : i + order])) for i in range(len(data) - order + 1))

    return log_p


@pytest.mark.parametrize("entries", [4_000_000, 150])
def test_log_probabilities_follow_the_formulas(spark, monkeypatch, entries):
    monkeypatch.setattr(kneser, "SHARD_ENTRIES", entries)
    monkeypatch.setattr(kneser, "BLOCK_BYTES", 300)
    train = ["abab abba. ", "abba baab. ", "the cat sat on the mat", "the cat sat on the hat"] * 3 + ["ß é x"]
    probe = spark.createDataFrame([(0, "the bat sat"), (0, "the bat sat"), (1, "zebra é"), (2, None), (3, ""), (None, "abba"), (4, "the cat sat on the mat " * 20)], "doc_id long, text string")
    expected = brute_kneser_ney(train, 4)
    model = kneser.train(spark.createDataFrame([(t,) for t in train], "text string"), 4)
    got = kneser.log_probability(probe.withColumn("again", F.col("text")), model, 4).collect()
    assert sorted((r["doc_id"] is None, r["doc_id"], r["n_bytes"]) for r in got) == sorted((i is None, i, len((t or "").encode())) for i, t in probe.collect())
    assert all(abs(r["log_p"] - expected(r["again"])) < 1e-3 * (1 + r["n_bytes"]) for r in got)


def test_hot_byte_pairs_are_cut(monkeypatch):
    monkeypatch.setattr(kneser, "SHARD_ENTRIES", 100)
    first, over, shards = kneser._deal({5: 40, 6: 50, 7: 1000, 9: 30})
    assert (first[5], first[6], first[7], over[7], first[9], shards) == (0, 0, 1, 10, 11, 12)


def test_perplexity_without_trusted_rows_and_with_repeated_ones(spark):
    texts = [f"plain words number {i} in a row" for i in range(40)] + [None, ""]
    docs = table(spark, texts)
    labels = "doc_id long, quality int"
    none = kneser.perplexity_filter(docs, spark.createDataFrame([(1, 0), (None, 1), (2, None)], labels)).collect()
    assert len(none) == len(texts) and all(r["kept"] == (r["n_bytes"] > 0) and r["perplexity"] is None for r in none)
    twice = kneser.perplexity_filter(docs.unionByName(docs), spark.createDataFrame([(i, 1) for i in range(0, 40, 2)], labels)).collect()
    assert len(twice) == 2 * len(texts) and len({(r["doc_id"], r["perplexity"]) for r in twice}) == len(texts)
    assert kneser.perplexity_filter(docs.limit(0), spark.createDataFrame([], labels)).count() == 0


def brute_base(text):
    """The base spans by the plain patterns, leftmost and without overlaps."""
    found = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}

    def good(kind, t):
        digits = re.sub("[^0-9]", "", t)
        if kind == "ip":
            return all(int(x) <= 255 for x in t.split("."))
        if kind == "card":
            return 16 <= len(digits) <= 19 and sum(int(c) if i % 2 == 0 else (2 * int(c)) // 10 + (2 * int(c)) % 10 for i, c in enumerate(reversed(digits))) % 10 == 0
        return kind == "email" or 8 <= len(digits) <= 15

    return [(k, m.start(), m.end()) for k, (name, pattern) in enumerate(found.items()) for m in re.finditer(pattern, text) if good(name, m[0])]


def test_base_spans_are_those_of_the_plain_patterns(spark):
    draw = random.Random(11)
    bits = ["a.b@c.de", "x@y", "@", "..", "1.2.3.4", "300.1.1.1", "1.2.3.4.5.6.7.8", "+1 (743) 555-3824", "+12", "4111 1111 1111 1111", "4111-1111-1111-1112", " ", "é", "_", "-", "0", "+", "a@b.c_d@e.fg", "\n", "word"]
    texts = ["".join(draw.choice(bits) for _ in range(draw.randrange(1, 30))) for _ in range(300)]
    rows = pii.find_personal_data(table(spark, texts)).collect()
    for r in rows:
        assert [(x["k"], x["s"], x["e"]) for x in r["base_spans"]] == brute_base(r["text"]), r["text"]
        assert {tuple(x) for x in r["base_spans"]} <= {tuple(x) for x in r["spans"]}
        assert [r[f"n_{k}"] for k in pii.KINDS] == [sum(x["k"] == i for x in r["base_spans"]) for i in range(4)]


def test_spans_beyond_the_base_patterns(spark):
    draw, texts = random.Random(4), []
    for i in range(400):
        secret = "".join(draw.choice("0123456789abcdef") for _ in range(40))
        texts += [f'so it is. token = "{secret}" and on', f"write to a{i}@mail{i % 7}.example.com now", f"{('call', 'and')[i % 2]} +1 ({draw.randrange(200, 999)}) 555-{draw.randrange(1000, 9999)} today", f"number {draw.randrange(10**8, 10**9)} stands here", f"a {draw.randrange(10**11, 10**12)} b", f"from 10.{i % 250}.7.{i % 99} it came"]
    first = len(texts)
    texts += ["mail jo.doe [at] site [dot] org please", "or ring (743) 555-3824 at noon", "see 10[dot]1[dot]2[dot]3 there", "see 999[dot]1[dot]2[dot]3 there", 'salt = "0123456789abcdef0123456789abcdef01234567" x', "nothing-but-a-long-hyphenated-word-of-1 here", "number 123456789 stands here"]
    rows = {r["doc_id"]: r["found"] for r in pii.find_personal_data(table(spark, texts)).select("doc_id", pii.span_text(F.col("spans")).alias("found")).collect()}
    assert [rows[first + k] for k in range(7)] == ["email:5:31", "phone:8:22", "ip:4:24", "", "secret:8:48", "", ""]
    assert all(rows[i].startswith("secret:") for i in range(0, first, 6)) and not any(rows[i] for i in range(3, first, 6))


def test_long_runs_are_read_once(spark):
    import time

    texts = ["a" * 1_000_000 + " x@y", "1" * 1_000_000 + ". 1.2.3.4", "+" + "(" * 1_000_000, "a1" * 500_000 + "@b.c"]
    began = time.time()
    rows = {r["doc_id"]: r["found"] for r in pii.find_personal_data(table(spark, texts)).select("doc_id", pii.span_text(F.col("spans")).alias("found")).collect()}
    assert rows[1] == "ip:1000002:1000009" and rows[3].startswith("email:0:1000004") and time.time() - began < 60


def brute_anchors(text, k=syncmers.K, s=syncmers.S):
    """(word number, hash) of each anchor by the definition, with Spark's chained hash of words."""
    import xxhash

    def signed(x):
        return x - (1 << 64) if x >> 63 else x

    def h(words):
        seed = 42
        for w in words:
            seed = xxhash.xxh64(w.encode(), seed=seed).intdigest()
        return signed(seed)

    words = [w for w in re.split(r"[\x20\x09-\x0D]+", text or "") if w]
    if len(words) < 2 * k - s - 1:
        return [(i, h([w]) >> 32) for i, w in enumerate(words)]
    out = []
    for i in range(len(words) - k + 1):
        runs = [h(words[j : j + s]) for j in range(i, i + k - s + 1)]
        if min(runs) in (runs[0], runs[-1]):
            out.append((i, h(words[i : i + k]) >> 32))
    return out


def test_anchors_and_likenesses_follow_the_definition(spark, docs):
    texts = {r["doc_id"]: r["text"] or "" for r in docs.collect()}
    rows = {r["doc_id"]: r for r in syncmers.fingerprint_documents(docs.drop("n_chars")).collect()}
    ids = sorted(texts, reverse=True)
    likeness = lambda a, b: len(a & b) / len(a | b) if a | b else 1.0
    for i, following in zip(ids, [*ids[1:], ids[0]], strict=True):
        own = brute_anchors(texts[i])
        half = len(texts[i]) // 2
        edited = texts[i][: len(texts[i]) - half] + texts[following][:half]
        assert rows[i]["fingerprint"] == "".join(f"{h & 0xFFFFFFFF:08x}" for _, h in own)
        assert rows[i]["edited_fingerprint"] == "".join(f"{h & 0xFFFFFFFF:08x}" for _, h in brute_anchors(edited))
        hashes = lambda t: {h for _, h in brute_anchors(t)}
        assert rows[i]["near_edited"] == pytest.approx(likeness(hashes(texts[i]), hashes(edited))) and rows[i]["near_next"] == pytest.approx(likeness(hashes(texts[i]), hashes(texts[following])))
    anchors = syncmers.anchor_rows(docs)
    assert sorted((r["doc_id"], r["at"], r["h"]) for r in anchors.collect()) == sorted((i, *a) for i, t in texts.items() for a in brute_anchors(t))
    matches = syncmers.positional_matches(anchors.where("doc_id = 6"), anchors.where("doc_id = 7")).where("shift = 0").first()
    assert matches["shared"] >= len(brute_anchors(texts[6]))


def test_sequences_follow_the_curve(spark, docs, monkeypatch):
    from edgesieve.llm.textkernel import flat
    import pyarrow as pa

    monkeypatch.setattr(packing, "RANGE_BYTES", 1_500)
    many = docs.unionByName(table(spark, ["the same text again"] * 90, 1000)).unionByName(table(spark, [None, "no id"], 2000).withColumn("doc_id", F.lit(None).cast("long")))
    rows = sorted(packing.pack(many, vocabulary(BPE_FILE), length=256).collect(), key=lambda r: (r["sequence_id"], r["offset"]))
    texts = {r["doc_id"]: r["text"] for r in many.collect()}
    names = list(texts)
    key = dict(zip(names, packing.curve_keys(*flat(pa.array([texts[i] for i in names], pa.string()))).tolist(), strict=True))
    ranges = packing.cut_curve(many)
    hot = set(ranges.hot.tolist())
    order = [key[r["doc_id"]] for r in rows if r["doc_id"] is not None]
    assert order == sorted(order) and len({r["sequence_id"] >> 33 for r in rows}) > 5 and hot
    assert len({r["sequence_id"] >> 33 for r in rows if r["doc_id"] is not None and r["doc_id"] >= 1000}) > 2
    assert sum(r["doc_id"] is None and r["start"] == 0 for r in rows) == 2


def test_the_toxicity_sample_is_bounded_in_bytes(spark, monkeypatch):
    texts = ["you vilest wretch " * 20 if i % 2 else "all is fine here " * 20 for i in range(200)]
    labels = spark.createDataFrame([(i, i % 2) for i in range(200)], "doc_id long, toxic int")
    frame = table(spark, texts)
    seen, fit = [], mil.fit
    monkeypatch.setattr(mil, "fit", lambda sample, *rest: seen.append(sample) or fit(sample, *rest))
    mil.train_toxicity(frame, labels)
    part = mil.train_toxicity(frame, labels, most_bytes=6_000)
    assert len(seen[0]) > 120 and len(seen[1]) < 40 and sum(len(t) for t in seen[1].to_pylist()) <= 12_000
    scores = {r["doc_id"]: r["score"] for r in mil.score_toxicity(frame, part).collect()}
    assert all((scores[i] >= 0.5) == bool(i % 2) for i in scores)
    assert not np.count_nonzero(mil.train_toxicity(frame, labels, most_bytes=10).weights)


def test_operators_keep_repeated_rows_and_null_ids(spark):
    """Each operator returns a row for each row, whatever repeats, is null or clashes."""
    base = table(spark, [*AWKWARD, *prose(20, 3)])
    odd = base.unionByName(base).unionByName(base.withColumn("doc_id", F.lit(None).cast("long")))
    odd = odd.withColumn("score", F.lit("x")).withColumn("spans", F.lit(1)).withColumn("kept", F.lit("y")).withColumn("component_id", F.lit(0)).withColumn("sig", F.lit(0)).withColumn("key", F.lit(0)).withColumn("ids", F.lit(0))
    odd = stage(odd, "odd")
    n = odd.count()
    labels = spark.createDataFrame([(i, i % 2, (i + 1) % 2) for i in range(11, 31)], "doc_id long, quality int, toxic int")
    for made in (sharding.hilbert_shards(odd, 24), lattice.sample_pieces(odd, vocabulary(PIECE_FILE), with_ids=False), lineclean.clean_lines(odd), partenum.jaccard_components(odd), kneser.perplexity_filter(odd, labels), mil.score_toxicity(odd, mil.train_toxicity(odd, labels)), pii.find_personal_data(odd), syncmers.fingerprint_documents(odd)):
        assert made.count() == n, made.columns
    packed = packing.pack(odd, vocabulary(BPE_FILE), length=256)
    assert packed.where("start = 0").count() == n
    none = odd.limit(0)
    assert kneser.perplexity_filter(none, labels.limit(0)).count() == 0 and lattice.sample_pieces(none, vocabulary(PIECE_FILE)).count() == 0
    assert turns.repair_conversations(spark.createDataFrame([], "conv_id long, turn long, role string, text string")).count() == 0
    extra = spark.createDataFrame([(1, 0, "user", "a", 5, "z"), (1, 0, "user", "a", 5, "z")], "conv_id long, turn long, role string, text string, chunk int, at string")
    assert turns.repair_conversations(extra).where("turn = 0").count() == 2


def test_pieces_decode_to_the_text(docs):
    encoded = lattice.sample_pieces(docs, vocabulary(PIECE_FILE))
    decoded = {r["doc_id"]: r["text"] for r in lattice.decode_pieces(encoded, vocabulary(PIECE_FILE)).collect()}
    assert decoded == {r["doc_id"]: r["text"] or "" for r in docs.collect()}


def test_ranges_of_the_curve_are_even_and_in_order():
    draw = np.random.default_rng(5)
    keys = np.unique(np.concatenate((draw.integers(0, 1 << 32, 3000), 77 + draw.integers(0, 5000, 3000), [0, (1 << 32) - 1])))
    weight = draw.integers(1, 100, len(keys))
    hot = [(int(keys[10]), 5000), (int(keys[-1]), 900), (int(keys[11]), 1001)]
    cells = {int(k): int(w) for k, w in zip(keys, weight, strict=True) if int(k) not in dict(hot)}
    ranges = packing.Ranges(cells, hot, 800)
    to = ranges.of(keys, np.zeros(len(keys), dtype=np.uint64))
    assert (np.diff(to) >= 0).all() and to.max() < ranges.count
    cold = ~np.isin(keys, [k for k, _ in hot])
    assert np.bincount(to[cold], weights=weight[cold]).max() <= 800 and not set(to[~cold]) & set(to[cold])
    many = ranges.of(np.full(5000, keys[10]), draw.integers(0, 1 << 60, 5000).astype(np.uint64))
    assert len(set(many)) == 7 and np.bincount(many).max() < 900


def test_curve_of_the_metadata_follows_the_definition(spark, docs, tmp_path):
    import xxhash

    rows, dims, cells = docs.collect(), ["source", "lang", "n_chars", "doc_id"], 32

    def coordinates(name):
        values = [r[name] for r in rows]
        if name in ("n_chars", "doc_id"):
            order = sorted(v for v in values if v is not None)
            cuts = [order[max(0, -(-len(order) * i // cells) - 1)] for i in range(1, cells)]
            return [0 if v is None else sum(c <= v for c in cuts) for v in values]
        place = [(lambda h: (h - (1 << 64) if h >> 63 else h) % sharding.STRING_BINS)(xxhash.xxh64((v or "").encode(), seed=42).intdigest()) for v in values]
        count = Counter(place)
        below = {b: sum(n for c, n in count.items() if c < b) for b in count}
        return [below[b] * cells // len(values) for b in place]

    want = index_array(np.array([coordinates(d) for d in dims]).T, 5)
    got = {r["doc_id"]: r["curve"] for r in sharding.hilbert_shards(docs, 24, dims).collect()}
    assert [got[r["doc_id"]] for r in rows] == want.tolist()
    sharding.write_shards(docs.repartition(3), f"{tmp_path}/shards", dims)
    files = spark.read.parquet(f"{tmp_path}/shards").select("*", F.col("_metadata.file_name").alias("file")).collect()
    assert sorted((r["doc_id"], r["clash"]) for r in files) == sorted((r["doc_id"], r["clash"]) for r in rows)
    runs = {}
    for r in files:
        runs.setdefault(r["file"], []).append(got[r["doc_id"]])
    spans = sorted((min(v), max(v)) for v in runs.values())
    assert all(a[1] <= b[0] for a, b in itertools.pairwise(spans))


def test_long_segments_get_the_same_pieces(monkeypatch):
    model, draw = lattice.pieces_of(vocabulary(PIECE_FILE), 1.0), random.Random(6)
    texts = ["".join(draw.choice(["river", "stone", "the", "é", "7", "ß", "walks"]) for _ in range(n)).encode() for n in (3, 40, 300)]
    data = np.frombuffer(b"".join(texts), dtype=np.uint8)
    at = np.concatenate(([0], np.cumsum([len(t) for t in texts])))
    keys = np.array([5, 6, 7])
    step, first = lattice.sample(model, data, at, keys, 1)
    monkeypatch.setattr(lattice, "LONG", 20)
    alone, again = lattice.sample(model, data, at, keys, 1)
    assert np.array_equal(step, alone) and np.array_equal(first, again) and model.join(alone).tobytes() == data.tobytes()
    # a text's pieces don't depend on what stands beside it
    single, _ = lattice.sample(model, data[at[2] :], at[2:] - at[2], keys[2:], 1)
    assert np.array_equal(single, alone[again[2] :])
