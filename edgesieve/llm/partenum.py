"""Exact Jaccard join of word-shingle sets by partition-and-enumerate signatures, and its components.

Sets are cut into bands of sizes that a link can join. In a band, linked sets
differ in at most k elements. The hash domain is cut into more than k / 2
partitions, so in one of them two linked sets differ in one element at most.
Each partition is cut into three again and its subsets of two thirds are
enumerated: one of those three subsets holds no difference, and its content is a
signature that both sets have. Signatures only propose; each proposed pair is
verified on whole texts.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import pairwise

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from edgesieve.llm.rowfilter import near_rows, rows_of
from edgesieve.llm.textkernel import U64, batches_of, flat, mix, pieces, shingle_sets
from edgesieve.operators.components import star_components
from edgesieve.runtime import arrow_batches, release, stage, unstage

KEYED = "doc_id long, n_shingles long, set_a long, set_b long"
#: Rows that Python is handed at once: a row of a pair holds two whole texts.
BATCH_ROWS = 500
#: Rows and shingles of a block: a task holds two blocks.
BLOCK_ROWS, BLOCK_SHINGLES = 500, 500_000
#: A class of equal sets with more than this share of the rows is hot; so there are at most as many hot classes.
HOT_SHARE = 2_000


class Bands:
    """Size bands for a threshold in percent, with the partitions of each."""

    def __init__(self, percent: int):
        self.percent, self.high, self.parts, self.differ = percent, [0], [0], [0]

    def of(self, size: int) -> int:
        while self.high[-1] < size:
            high = (self.high[-1] + 1) * 100 // self.percent
            # both sets of a link have `high` elements at most
            k = 2 * high * (100 - self.percent) // (100 + self.percent)
            self.high.append(high)
            self.differ.append(k)
            self.parts.append(k // 2 + 1 + k // 24)
        return int(np.searchsorted(self.high, size))

    def signatures(self, hashes: np.ndarray) -> np.ndarray:
        """Signatures of a sorted set in its own band and in the next, where it is the smaller one.

        At most k // 2 partitions hold two differences or more. Where more of the
        others have elements in two thirds or more, an empty subset need not be signed.
        """
        if not len(hashes):
            return hashes
        own = self.of(len(hashes))
        self.of(self.high[own] + 1)
        mixed, top = mix(hashes), hashes >> U64(32)
        out = []
        for band in (own, own + 1):
            parts, k = self.parts[band], self.differ[band]
            if not k:
                continue  # only equal sets link here, and those are one class already
            third = ((top * U64(3 * parts)) >> U64(32)).astype(np.int64)
            heads = np.flatnonzero(np.concatenate(([True], third[1:] != third[:-1])))
            content = np.zeros(3 * parts, dtype=np.uint64)
            content[third[heads]] = mix(np.add.reduceat(mixed, heads))
            filled = np.zeros(3 * parts, dtype=bool)
            filled[third[heads]] = True
            content, filled = content.reshape(parts, 3), filled.reshape(parts, 3)
            number = (U64(band) << U64(40)) + np.arange(3 * parts, dtype=np.uint64).reshape(parts, 3)
            # the subset without third j
            subset = np.roll(content, -1, axis=1) * U64(0x9E3779B97F4A7C15) + np.roll(content, -2, axis=1)
            signs = mix(subset ^ mix(number * U64(0xD6E8FEB86659FD93) + U64(1)))
            some = np.roll(filled, -1, axis=1) | np.roll(filled, -2, axis=1)
            solid = int((filled.sum(axis=1) >= 2).sum())
            out.append(signs[some] if solid > k // 2 else signs.ravel())
        return np.concatenate(out) if out else hashes[:0]


def _key(size: int):
    """Size and two sums of each text's set: equal sets have equal keys."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b, part, offsets in pieces(*flat(batch.column(1))):
                sets = shingle_sets(part, offsets, size)
                total = lambda salt, sets=sets: pa.array([int(mix(s ^ U64(salt)).sum(dtype=np.uint64).view(np.int64)) if len(s) else 0 for s in sets], pa.int64())
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), pa.array([len(s) for s in sets], pa.int64()), total(0x51), total(0xA7)], names=["doc_id", "n_shingles", "set_a", "set_b"])

    return run


def _sign(size: int, percent: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bands = Bands(percent)
        for batch in batches:
            for a, b, part, offsets in pieces(*flat(batch.column(1))):
                signs = [bands.signatures(s) for s in shingle_sets(part, offsets, size)]
                owner = np.repeat(batch.column(0).slice(a, b - a).to_numpy(), [len(s) for s in signs])
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(signs).view(np.int64)), pa.array(owner)], names=["sig", "class_id"])

    return run


def _tokens(size: int):
    """Distinct shingles of a run of texts with how many of them have each, and one that has it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            owner = batch.column(0).to_numpy()
            for a, b, data, at in pieces(*flat(batch.column(1))):
                sets = shingle_sets(data, at, size)
                whose = np.repeat(owner[a:b], [len(x) for x in sets])
                token, first, n = np.unique(np.concatenate(sets), return_index=True, return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(token.view(np.int64)), pa.array(whose[first]), pa.array(n.astype(np.int32))], names=["token", "owner", "n"])

    return run


def _verify(size: int, percent: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (small for b in batches for small in batches_of(b, 256)):
            left = [s for _, _, d, o in pieces(*flat(batch.column(2))) for s in shingle_sets(d, o, size)]
            right = [s for _, _, d, o in pieces(*flat(batch.column(3))) for s in shingle_sets(d, o, size)]
            good = []
            for x, y in zip(left, right, strict=True):
                shared = len(np.intersect1d(x, y, assume_unique=True))
                good.append(bool(shared) and 100 * shared >= percent * (len(x) + len(y) - shared))
            yield batch.select([0, 1]).filter(pa.array(good, pa.bool_()))

    return run


def _linked(texts: DataFrame, pairs: DataFrame, size: int, percent: int) -> DataFrame:
    """The pairs (a, b) whose sets link, verified on whole texts."""
    left = texts.select(F.col("doc_id").alias("a"), F.col("text").alias("left"))
    right = texts.select(F.col("doc_id").alias("b"), F.col("text").alias("right"))
    both = pairs.select("a", "b").join(left, "a").join(right, "b").select("a", "b", "left", "right")
    return stage(both.mapInArrow(_verify(size, percent), "a long, b long"), "links")


def _components(links: DataFrame) -> DataFrame:
    found = star_components(links.select(F.col("a").alias("src"), F.col("b").alias("dst")))
    return stage(found.withColumnRenamed("id", "class_id"), "found")


def _linked_rows(left: list[np.ndarray], right: list[np.ndarray], percent: int) -> Iterator[tuple[int, np.ndarray]]:
    """For each set of the left side the places on the right that it links with; no set is empty."""
    if not left or not right:
        return
    order = np.argsort([len(s) for s in right], kind="stable")
    lengths = np.array([len(right[i]) for i in order])
    at = np.concatenate(([0], np.cumsum(lengths)))
    names, number = np.unique(np.concatenate([right[i] for i in order]), return_inverse=True)
    has = np.zeros(len(names), dtype=np.uint8)
    for i, s in enumerate(left):
        n = len(s)
        a, b = np.searchsorted(lengths * 100, n * percent), np.searchsorted(lengths * percent, n * 100, side="right")
        if a >= b:
            continue
        place = np.minimum(np.searchsorted(names, s), len(names) - 1)
        place = place[names[place] == s]
        has[place] = 1
        shared = np.add.reduceat(has[number[at[a] : at[b]]], at[a:b] - at[a], dtype=np.int64)
        has[place] = 0
        yield i, order[a:b][(shared > 0) & (100 * shared >= percent * (n + lengths[a:b] - shared))]


def _partners(left: list[np.ndarray], right: list[np.ndarray], percent: int) -> tuple[np.ndarray, np.ndarray]:
    """How many sets of the other side each set links with."""
    of_left, of_right = np.zeros(len(left), dtype=np.int64), np.zeros(len(right), dtype=np.int64)
    for i, partners in _linked_rows(left, right, percent):
        of_left[i] = len(partners)
        of_right[partners] += 1
    return of_left, of_right


def _block_runs(size: int, worked):
    """``worked(key, rows)`` for each pair of blocks; rows come in the order of (component, low, high)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, held = None, []
        for batch in batches:
            if not batch.num_rows:
                continue
            keys = np.stack([batch.column(i).to_numpy() for i in range(3)])
            ids, second = batch.column(3).to_numpy(), batch.column(4).to_numpy(zero_copy_only=False)
            sets = [s for _, _, d, o in pieces(*flat(batch.column(5))) for s in shingle_sets(d, o, size)]
            turns = np.flatnonzero((keys[:, 1:] != keys[:, :-1]).any(axis=0)) + 1
            for a, b in pairwise([0, *turns.tolist(), batch.num_rows]):
                now = tuple(keys[:, a].tolist())
                if held and now != key:
                    yield worked(key, held)
                    held = []
                key = now
                held.append((ids[a:b], second[a:b], sets[a:b]))
        if held:
            yield worked(key, held)

    return run


def _block_links(size: int, percent: int):
    """Links of each class within a pair of blocks."""

    def counted(key: tuple, held: list[tuple]) -> pa.RecordBatch:
        ids, second, sets = np.concatenate([h[0] for h in held]), np.concatenate([h[1] for h in held]), [s for h in held for s in h[2]]
        if key[1] == key[2]:
            n = _partners(sets, sets, percent)[0] - 1  # each links with itself
        else:
            n = np.zeros(len(ids), dtype=np.int64)
            sides = [np.flatnonzero(~second), np.flatnonzero(second)]
            for side, found in zip(sides, _partners(*([sets[i] for i in side] for side in sides), percent), strict=True):
                n[side] = found
        return pa.RecordBatch.from_arrays([pa.array(ids), pa.array(n)], names=["class_id", "n"])

    return _block_runs(size, counted)


def _block_forest(size: int, percent: int):
    """Links that join the classes of a pair of blocks into components: a forest, never all pairs."""

    def joined(held: list[tuple]) -> pa.RecordBatch:
        ids, second, sets = np.concatenate([h[0] for h in held]), np.concatenate([h[1] for h in held]), [s for h in held for s in h[2]]
        parent = list(range(len(ids)))

        def find(x: int) -> int:
            while parent[x] != x:
                parent[x] = parent[parent[x]]
                x = parent[x]
            return x

        one_block = not second.any()
        sides = [np.arange(len(ids))] * 2 if one_block else [np.flatnonzero(~second), np.flatnonzero(second)]
        out = []
        for i, partners in _linked_rows(*([sets[i] for i in side] for side in sides), percent):
            x = int(sides[0][i])
            for y in sides[1][partners].tolist():
                a, b = find(x), find(y)
                if a != b:
                    parent[a] = b
                    out.append((int(ids[x]), int(ids[y])))
        return pa.RecordBatch.from_arrays([pa.array([min(p) for p in out], pa.int64()), pa.array([max(p) for p in out], pa.int64())], names=["a", "b"])

    return _block_runs(size, lambda key, held: joined(held))


def _with_facts(rows: DataFrame, facts: DataFrame, key: list[str], count: str) -> DataFrame:
    """``rows`` joined with their key's row of ``facts`` (staged), which has the key's number of rows in ``count``.

    Hot keys, with more than one in HOT_SHARE of the rows, are HOT_SHARE at most
    and found by a broadcast; so no task gets such a key's rows together.
    """
    total = facts.agg(F.sum(count)).first()[0] or 0
    hot = F.broadcast(facts.where(F.col(count) * HOT_SHARE > total))
    cold = facts.where(F.col(count) * HOT_SHARE <= total).hint("merge")
    return rows.join(hot, key).unionByName(rows.join(hot, key, "left_anti").join(cold, key))


def _members(keyed: DataFrame) -> DataFrame:
    """(doc_id, class_id, n_shingles) of rows with words: the smallest id with an equal set names the class."""
    key = ["n_shingles", "set_a", "set_b"]
    classes = stage(keyed.groupBy(*key).agg(F.min("doc_id").alias("class_id"), F.count(F.lit(1)).alias("rows")), "classes")
    out = stage(_with_facts(keyed, classes, key, "rows").select("doc_id", "class_id", "n_shingles"), "member")
    unstage(classes)
    return out


def _in_blocks(grouped: DataFrame, texts: DataFrame, most: int, worked, schema: str) -> DataFrame:
    """``worked`` on the texts of ``grouped`` (component, class_id, n_shingles), dealt to pairs of blocks of bounded size.

    Each pair of blocks of a group of ``most`` classes or more is one unit of work; a text is copied for each block of its group.
    """
    blocks = F.ceil(F.greatest(F.count(F.lit(1)) / BLOCK_ROWS, F.sum("n_shingles") / BLOCK_SHINGLES)).cast("int")
    sizes = stage(grouped.groupBy("component").agg(F.count(F.lit(1)).alias("n"), blocks.alias("blocks")).where(F.col("n") >= most), "blocks")
    large = _with_facts(grouped, sizes, ["component"], "n").withColumn("block", F.pmod(F.xxhash64("class_id"), F.col("blocks")).cast("int"))
    large = large.join(texts.withColumnRenamed("doc_id", "class_id"), "class_id").withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    large = large.select("component", F.least("block", "other").alias("low"), F.greatest("block", "other").alias("high"), "class_id", (F.col("block") > F.col("other")).alias("second"), "text")
    out = stage(large.repartition("component", "low", "high").sortWithinPartitions("component", "low", "high").mapInArrow(worked, schema), "blocked")
    unstage(sizes)
    return out


def _degrees(texts: DataFrame, sizes: DataFrame, found: DataFrame, size: int, percent: int) -> DataFrame:
    """(class_id, n_links): all links of each class of ``found``, which lie within its component.

    Pairs are counted where they meet and never become rows.
    """
    classes = stage(found.join(sizes.select("class_id", "n_shingles"), "class_id"), "dealt")
    counted = _in_blocks(classes.select("component", "class_id", "n_shingles"), texts, 3, _block_links(size, percent), "class_id long, n long")
    counts = counted.groupBy("class_id").agg(F.sum("n").alias("n_links"))
    # a class of a component of two has the one link that made it
    out = stage(classes.select("class_id").join(counts, "class_id", "left").select("class_id", F.coalesce("n_links", F.lit(1).cast("long")).alias("n_links")), "degrees")
    unstage(classes, counted)
    return out


def jaccard_components(docs: DataFrame, size: int = 5, percent: int = 80, most_rounds: int = 3) -> DataFrame:
    """(doc_id, n_shingles, class_id, component_id, n_links) for each row of ``docs``.

    Two documents link when 100 * shared >= percent * union of their distinct
    shingles of ``size`` lower-cased words. class_id is the smallest id with an
    equal set; component_id the smallest id that links reach. n_links counts all
    other classes that the row's class links with. Rows without words have an
    empty set and link with nothing. ids are taken as unique: repeated ids share
    what is found for any of their rows, a null id has component null.

    Equal sets are one class, and only a class's first row is signed. Of the
    classes that share a signature, those go on of whose shingles enough occur in
    another such class: a link needs that many. In each bucket of a signature the
    class with the fewest shingles of its own is tried with all others; buckets
    that still hold several components are tried from another centre, and what
    remains is worked on in pairs of blocks of classes, which yield the links that
    join them and never all pairs. Links are counted afterwards, over all pairs of
    classes of a component. Tables are deleted after their last use.
    """
    with arrow_batches(docs.sparkSession, BATCH_ROWS):
        return _jaccard_components(docs, size, percent, most_rounds, counting=True)


def _jaccard_components(docs: DataFrame, size: int, percent: int, most_rounds: int = 3, counting: bool = False) -> DataFrame:
    keyed = stage(docs.select("doc_id", "text").mapInArrow(_key(size), KEYED), "keyed")
    member = _members(keyed.where("n_shingles > 0 AND doc_id IS NOT NULL"))
    firsts = stage(member.where("doc_id = class_id").groupBy("class_id").agg(F.max("n_shingles").alias("n_shingles")), "firsts")
    signed = near_rows(docs, firsts.select(F.col("class_id").alias("doc_id"))).mapInArrow(_sign(size, percent), "sig long, class_id long")
    bucket = Window.partitionBy("sig")
    shared = signed.withColumn("low", F.min("class_id").over(bucket)).withColumn("high", F.max("class_id").over(bucket))
    shared = stage(shared.where("low < high").select("sig", "class_id"), "shared")
    release(docs.sparkSession)
    seen = stage(firsts.join(shared.select("class_id").distinct(), "class_id", "left_semi"), "seen")
    unstage(firsts)
    release(docs.sparkSession)
    # of a repeated id's texts the least stands for all
    texts = stage(rows_of(docs, seen.select(F.col("class_id").alias("doc_id"))).groupBy("doc_id").agg(F.min("text").alias("text")), "texts")
    release(docs.sparkSession)
    alone = texts.mapInArrow(_tokens(size), "token long, class_id long, n int").groupBy("token").agg(F.sum("n").alias("n"), F.min("class_id").alias("class_id")).where("n = 1").groupBy("class_id").agg(F.count(F.lit(1)).alias("own"))
    able = seen.join(alone, "class_id", "left").select("class_id", "n_shingles", (F.col("n_shingles") - F.coalesce("own", F.lit(0))).alias("common"))
    able = stage(able.where(f"100 * common >= {percent} * n_shingles"), "able")
    release(docs.sparkSession)
    buckets = stage(shared.join(able, "class_id").withColumn("component", F.col("class_id")), "buckets")
    unstage(shared, seen)
    release(docs.sparkSession)

    tried = links = found = None
    done = []
    for turn in range(most_rounds):
        rank = F.struct(F.col("common") / F.col("n_shingles"), F.xxhash64("class_id", F.lit(turn)), "class_id")
        y = F.struct("class_id", "n_shingles", "common", "component")
        spread = buckets.groupBy("sig").agg(F.min("component").alias("c0"), F.max("component").alias("c1"), F.max_by(y, rank).alias("y")).where("c0 < c1").select("sig", "y")
        mixed = stage(buckets.join(spread, "sig"), "mixed")
        unstage(buckets)
        if turn and not mixed.limit(1).count():
            unstage(mixed)
            break
        last = turn == most_rounds - 1
        if last:
            # all that share a bucket share its centre
            centred = stage(mixed.select(F.col("y.class_id").alias("component"), "class_id", "n_shingles").distinct(), "centred")
            new = _in_blocks(centred, texts, 2, _block_forest(size, percent), "a long, b long")
            unstage(centred)
        else:
            ahead = mixed.where(f"component <> y.component AND {percent + 100} * least(common, y.common) >= {percent} * (n_shingles + y.n_shingles) AND 100 * least(n_shingles, y.n_shingles) >= {percent} * greatest(n_shingles, y.n_shingles)")
            ahead = ahead.select(F.least("class_id", "y.class_id").alias("a"), F.greatest("class_id", "y.class_id").alias("b")).distinct()
            fresh = stage(ahead if tried is None else ahead.join(tried, ["a", "b"], "left_anti"), "fresh")
            new = _linked(texts, fresh, size, percent)
            tried = fresh if tried is None else tried.unionByName(fresh)
            done.append(fresh)
        links = new if links is None else links.unionByName(new)
        done.append(new)
        if found is not None:
            unstage(found)
        found = _components(links)
        if not last:
            buckets = mixed.drop("y", "component").join(found, "class_id", "left").withColumn("component", F.coalesce("component", "class_id"))
            buckets = stage(buckets, "buckets")
        unstage(mixed)
        release(docs.sparkSession)
    unstage(*done)
    if counting:
        degrees = _degrees(texts, able, found, size, percent)
        joined = stage(found.join(degrees, "class_id"), "found")
        unstage(degrees, found)
        found = joined
    else:
        found = found.withColumn("n_links", F.lit(None).cast("long"))
    unstage(texts, able)
    release(docs.sparkSession)
    # a component's smallest id is that of its smallest class
    known_out = member.join(found, "class_id", "left")
    known_out = known_out.select("doc_id", "n_shingles", "class_id", F.coalesce("component", "class_id").alias("component_id"), F.coalesce("n_links", F.lit(0)).alias("n_links"))
    rest = keyed.where("n_shingles = 0 OR doc_id IS NULL").select("doc_id", "n_shingles", F.col("doc_id").alias("class_id"), F.col("doc_id").alias("component_id"), F.lit(0).cast("long").alias("n_links"))
    return known_out.unionByName(rest)


def components_of(docs: DataFrame, size: int = 5, percent: int = 80) -> DataFrame:
    """(doc_id, component_id) of :func:`jaccard_components`, without counting links."""
    with arrow_batches(docs.sparkSession, BATCH_ROWS):
        return _jaccard_components(docs, size, percent).select("doc_id", "component_id")


def keep_one_of_each(docs: DataFrame, size: int = 5, percent: int = 80) -> DataFrame:
    """The rows of ``docs`` whose id is the smallest of its component; rows without words or id stay."""
    others = components_of(docs, size, percent).where("doc_id <> component_id").select(F.col("doc_id").alias("__id")).distinct()
    return docs.join(others, docs["doc_id"] == others["__id"], "left_anti")
