"""Role repair of conversations: the cheapest legal sequence of turns, then its rendering.

A legal conversation is an optional system turn, then user and assistant in
turn, with the assistant last. The cheapest repair is a shortest path through
that automaton. Its steps are min-plus matrices of the states, which compose: a
conversation of any length is cut into chunks, each gives its matrix, the
matrices give the states between chunks, and each chunk then finds its own part
of the path.
"""

from __future__ import annotations

from array import array
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from edgesieve.runtime import stage

ROLES = ("system", "user", "assistant")
START, SYSTEM, USER, ASSISTANT = range(4)
#: What an action costs.
MERGE, INSERT, RELABEL = 1, 2, 3
#: Turns in a chunk: what a task holds at a time.
CHUNK = 1024
FAR = 1 << 40


@lru_cache(maxsize=8)
def _fill(state: int, target: int) -> tuple[int, ...] | None:
    """Empty turns between a state and a turn of role ``target``; None where none lead there."""
    if target == SYSTEM:
        return () if state == START else None
    if target == USER:
        return (ASSISTANT,) if state == USER else ()
    return (USER,) if state != USER else ()


@lru_cache(maxsize=64)
def moves(role: str) -> tuple[tuple[tuple[int, str, tuple[int, ...]] | None, ...], ...]:
    """For a turn's role: from each state to each state the cheapest (cost, action, empty turns before)."""
    own = ROLES.index(role) + 1 if role in ROLES else 0
    table = []
    for state in range(4):
        line: list = [None] * 4
        for target in (SYSTEM, USER, ASSISTANT):
            price, name = (0, "keep") if target == own else (RELABEL, "relabel")
            options = []
            filling = _fill(state, target)
            if filling is not None:
                options.append((price + INSERT * len(filling), name, filling))
            if state == target:
                options.append((MERGE + price, "merge" if target == own else "relabel and merge", ()))
            if options:
                line[target] = min(options, key=lambda o: (o[0], len(o[2])))
        table.append(tuple(line))
    return tuple(table)


def end_cost(state: int) -> int:
    return {START: FAR, SYSTEM: 2 * INSERT, USER: INSERT, ASSISTANT: 0}[state]


def matrix(roles: list[str]) -> list[list[int]]:
    best = [[0 if i == j else FAR for j in range(4)] for i in range(4)]
    for role in roles:
        step = moves(role)
        best = [[min((line[k] + step[k][j][0] for k in range(4) if step[k][j]), default=FAR) for j in range(4)] for line in best]
    return best


def path(roles: list[str], entry: int, leave: int) -> list[tuple[int, str, tuple[int, ...]]]:
    """The cheapest (state, action, empty turns before) for each turn, from ``entry`` to ``leave``; ties go to the lower state."""
    costs, back = [FAR] * 4, []
    costs[entry] = 0
    for role in roles:
        step, now, came = moves(role), [FAR] * 4, [0] * 4
        for j in range(4):
            for k in range(4):
                if step[k][j] and costs[k] + step[k][j][0] < now[j]:
                    now[j], came[j] = costs[k] + step[k][j][0], k
        costs = now
        back.append(came)
    out, state = [], leave
    for role, came in zip(reversed(roles), reversed(back), strict=True):
        before = came[state]
        _, action, filling = moves(role)[before][state]
        out.append((state, action, filling))
        state = before
    return out[::-1]


def _runs(batches: Iterator[pa.RecordBatch], width: int) -> Iterator[tuple[tuple, list[tuple]]]:
    """Rows with the same first ``width`` values, which stand together; one run is held at a time."""
    key, rows = None, []
    for batch in batches:
        for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if key is not None and row[:width] != key:
                yield key, rows
                rows = []
            key = row[:width]
            rows.append(row)
    if rows:
        yield key, rows


def _table(rows: list[tuple], names: list[str], kinds: list) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)


def _batched(rows: Iterator[tuple], names: list[str], kinds: list, size: int = 2000) -> Iterator[pa.RecordBatch]:
    held = []
    for row in rows:
        held.append(row)
        if len(held) >= size:
            yield _table(held, names, kinds)
            held = []
    if held:
        yield _table(held, names, kinds)


def _matrices(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    rows = ((*key, [x for line in matrix([r[3] for r in run]) for x in line]) for key, run in _runs(batches, 2))
    yield from _batched(rows, ["conv", "chunk", "matrix"], [pa.int64(), pa.int64(), pa.list_(pa.int64())])


def _joints(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The states between chunks; of a conversation twelve bytes a chunk are held, not its matrices."""

    def solved(conv: int | None, costs: list[int], back: bytearray, chunks: array) -> Iterator[tuple]:
        state = min(range(4), key=lambda s: (costs[s] + end_cost(s), s))
        leaves = bytearray([state])
        for i in range(len(chunks) - 1, -1, -1):
            leaves.append(back[4 * i + leaves[-1]])
        last = len(chunks) - 1
        for i, chunk in enumerate(chunks):
            yield conv, chunk, leaves[last + 1 - i], leaves[last - i], i == last

    def rows() -> Iterator[tuple]:
        held = None
        for batch in batches:
            for conv, chunk, m in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if held is None or held[0] != conv:
                    if held is not None:
                        yield from solved(*held)
                    held = (conv, [0, FAR, FAR, FAR], bytearray(), array("q"))
                _, costs, back, chunks = held
                step = [min(range(4), key=lambda k: (costs[k] + m[4 * k + j], k)) for j in range(4)]
                costs[:] = [min(FAR, costs[step[j]] + m[4 * step[j] + j]) for j in range(4)]
                back += bytes(step)
                chunks.append(chunk)
        if held is not None:
            yield from solved(*held)

    yield from _batched(rows(), ["conv", "chunk", "entry", "leave", "final"], [pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.bool_()])


def escape(text: str | None) -> str:
    return (text or "").replace("<|", "<\\|")


def _render(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    def rows() -> Iterator[tuple]:
        for (conv, chunk), run in _runs(batches, 2):
            entry, leave, final = run[0][6:]
            opened, at = entry != START, 0
            for (_, _, _, turn, role, text, *_), (state, action, filling) in zip(run, path([r[4] for r in run], entry, leave), strict=True):
                for empty in filling:
                    yield conv, chunk, at, None, "insert", None, ROLES[empty - 1], ("<|end|>\n" if opened else "") + f"<|{ROLES[empty - 1]}|>\n"
                    opened, at = True, at + 1
                head = "\n" if "merge" in action else ("<|end|>\n" if opened else "") + f"<|{ROLES[state - 1]}|>\n"
                yield conv, chunk, at, turn, action, role, ROLES[state - 1], head + escape(text)
                opened, at = True, at + 1
            if final:
                for empty in {SYSTEM: (USER, ASSISTANT), USER: (ASSISTANT,)}.get(leave, ()):
                    yield conv, chunk, at, None, "insert", None, ROLES[empty - 1], f"<|end|>\n<|{ROLES[empty - 1]}|>\n"
                    at += 1
                yield conv, chunk, at, None, "end", None, None, "<|end|>\n"

    kinds = [pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.string()]
    yield from _batched(rows(), RENDERED.replace(" long", "").replace(" int", "").replace(" string", "").split(", "), kinds)


RENDERED = "conv_id long, part long, at int, turn long, action string, old_role string, role string, rendered string"


def _in_chunks(turns: DataFrame) -> DataFrame:
    """(conv, chunk, at, turn, role, text): the rows in their order, cut into chunks by their number in the conversation.

    A sort by ranges gives each row its place; a conversation of any length, or
    any number of rows with one turn number, lies over as many partitions as it needs.
    """
    role = F.lower(F.trim(F.coalesce("role", F.lit(""))))
    rows = turns.select(F.col("conv_id").cast("long").alias("conv"), F.col("turn").cast("long").alias("turn"), role.alias("role"), "text", F.xxhash64("text").alias("tie"))
    order = ["conv", "turn", "role", "tie"]
    # rows that agree in all of these are equal, so any order serves, and the last column keeps them apart
    spread = rows.withColumn("salt", F.monotonically_increasing_id())
    placed = stage(spread.repartitionByRange(*order, "salt").sortWithinPartitions(*order, "salt").drop("tie", "salt").withColumn("at", F.monotonically_increasing_id()), "turns")
    run, row = F.shiftright("at", 33), F.col("at").bitwiseAND(F.lit((1 << 33) - 1))
    # one row for each range partition
    runs = placed.groupBy(run.alias("run")).agg(F.count(F.lit(1)).alias("n"))
    before = F.coalesce(F.sum("n").over(Window.orderBy("run").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    placed = placed.withColumn("run", run).join(F.broadcast(runs.select("run", before.alias("before"))), "run").withColumn("at", F.col("before") + row).drop("run", "before")
    firsts = stage(placed.groupBy("conv").agg(F.min("at").alias("first")), "firsts")
    # both sides are plain tables, so that Spark can split a long conversation's rows
    met = placed.alias("r").join(firsts.hint("merge").alias("f"), F.expr("r.conv <=> f.conv"))
    number = F.col("at") - F.col("first")
    return met.select("r.conv", F.expr(f"(at - first) DIV {CHUNK}").alias("chunk"), number.alias("at"), "turn", "role", "text")


def repair_conversations(turns: DataFrame) -> DataFrame:
    """One row for each rendered turn: conv_id, part, at, turn, action, old_role, role, rendered.

    The rows of a conversation in the order of (part, at) join to its text. An
    inserted turn and the closing mark have no ``turn``. Turns are ordered by
    number, then role and text; a null number comes first, a null conv_id is a
    conversation, null text counts as empty, and a null or unknown role must be
    relabelled. Rows that repeat a whole turn are merged like any others. A
    conversation of any length is worked on in chunks of ``CHUNK`` rows.
    """
    rows = _in_chunks(turns)
    keys = ["conv", "chunk", "at"]
    narrow = rows.select(*keys, "role").repartition("conv", "chunk").sortWithinPartitions(*keys)
    matrices = narrow.mapInArrow(_matrices, "conv long, chunk long, matrix array<long>")
    joints = stage(matrices.repartition("conv").sortWithinPartitions("conv", "chunk").mapInArrow(_joints, "conv long, chunk long, entry int, leave int, final boolean"), "joints")
    met = rows.alias("r").join(joints.hint("merge").alias("j"), F.expr("r.conv <=> j.conv AND r.chunk = j.chunk")).select("r.*", "entry", "leave", "final")
    return met.repartition("conv", "chunk").sortWithinPartitions(*keys).mapInArrow(_render, RENDERED)
