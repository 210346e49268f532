"""What each pass of a method did: sizes against their bounds, parts, rounds, seconds."""

from __future__ import annotations

import json
import time
from dataclasses import asdict, dataclass, field
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession


@dataclass
class Row:
    run: str
    iteration: int
    step: str
    rounds: int = 0
    edges_in: int = 0
    edges_out: int = 0
    sampled: int = 0
    parts: int = 1
    max_part_edges: int = 0
    p: float = 0.0
    bound: int = 0
    wall_ms: int = 0
    failed: bool = False


@dataclass
class Ledger:
    run: str = "run"
    rows: list[Row] = field(default_factory=list)
    _since: float = field(default_factory=time.time)

    def add(self, iteration: int, step: str, **what) -> Row:
        now = time.time()
        row = Row(self.run, iteration, step, wall_ms=int(1000 * (now - self._since)), **what)
        self._since = now
        self.rows.append(row)
        return row

    @property
    def rounds(self) -> int:
        return sum(r.rounds for r in self.rows)

    @property
    def passes(self) -> int:
        return sum(r.step == "shrink" for r in self.rows)

    @property
    def largest_task(self) -> int:
        return max((r.max_part_edges for r in self.rows), default=0)

    def table(self, spark: SparkSession) -> DataFrame:
        schema = "run string, iteration int, step string, rounds int, edges_in long, edges_out long, sampled long, parts int, max_part_edges long, p double, bound long, wall_ms long, failed boolean"
        return spark.createDataFrame([tuple(asdict(r).values()) for r in self.rows], schema)


#: What the event log tells of a span of time.
MEASURES = ("rounds", "tasks", "work_ms", "shuffled_bytes", "most_shuffled", "largest_task_rows", "largest_task_bytes", "python_tasks")


def from_event_log(path: str, spans: dict[str, tuple[float, float]]) -> dict[str, dict]:
    """For each named span (start and end in seconds) what its stages did, read from an uncompressed event log.

    ``rounds`` counts the stages that write a shuffle, which are the barriers of
    the round model; ``work_ms`` is the time of all tasks, ``most_shuffled`` the
    largest volume of one round, ``largest_task_rows`` and ``largest_task_bytes``
    the most that one task read from shuffles or files. ``path`` is a file or a
    folder of files that this process can open.
    """
    out = {name: dict.fromkeys(MEASURES, 0) for name in spans}
    moved: dict[tuple[str, int], int] = {}
    files = [f for f in Path(path).rglob("*") if f.is_file() and not f.name.startswith((".", "appstatus"))] if Path(path).is_dir() else [Path(path)]
    for file in files:
        with file.open(errors="replace") as lines:
            for line in lines:
                if '"SparkListenerTaskEnd"' not in line[:60]:
                    continue
                event = json.loads(line)
                m = event.get("Task Metrics")
                began = event["Task Info"]["Launch Time"] / 1000
                name = next((k for k, (a, b) in spans.items() if a <= began <= b), None)
                if not m or name is None:
                    continue
                row, read, files_read = out[name], m["Shuffle Read Metrics"], m["Input Metrics"]
                written = m["Shuffle Write Metrics"]["Shuffle Bytes Written"]
                row["tasks"] += 1
                row["work_ms"] += m["Executor Run Time"]
                row["shuffled_bytes"] += written
                row["largest_task_rows"] = max(row["largest_task_rows"], read["Total Records Read"] + files_read["Records Read"])
                row["largest_task_bytes"] = max(row["largest_task_bytes"], read["Remote Bytes Read"] + read["Local Bytes Read"] + files_read["Bytes Read"])
                row["python_tasks"] += any("python" in str(a.get("Name", "")).lower() for a in event["Task Info"].get("Accumulables", []))
                if written:
                    key = (name, event["Stage ID"])
                    moved[key] = moved.get(key, 0) + written
    for (name, _), written in moved.items():
        out[name]["rounds"] += 1
        out[name]["most_shuffled"] = max(out[name]["most_shuffled"], written)
    return out


def work_efficiency(measures: dict[str, dict], method: str, sequential: str) -> float:
    """Task time of a method over that of the best sequential one on the same input."""
    return round(measures[method]["work_ms"] / max(1, measures[sequential]["work_ms"]), 2)
