"""Methods kept up to date under arriving edges, by micro-batches, and joins of event streams.

What a keeper holds is a table for each batch in a folder of its own, named by the
batch's number. A restart goes on from the last complete table, and a batch that
is run again starts from the table before it, so it is counted once.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from edgesieve.budget import Budget
from edgesieve.model import canonical_edges
from edgesieve.operators.forest import minimum_spanning_forest
from edgesieve.operators.matching import drop_conflicts, ends_of, maximal_matching

EDGES = "src long, dst long, w long"


class Keeper:
    """The state of a method after each batch, as tables ``batch=<number>`` under ``path``.

    ``path`` is in a file system that the driver and all executors share. The two
    latest tables stay: the last one may have been written without its batch
    being marked as done.
    """

    def __init__(self, spark: SparkSession, path: str, budget: Budget | None = None, seed: int = 0):
        self.spark, self.path, self.budget, self.seed = spark, path.rstrip("/"), budget or Budget(), seed

    def _files(self):
        jvm = self.spark.sparkContext._jvm
        root = jvm.org.apache.hadoop.fs.Path(self.path)
        return jvm, root, root.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())

    def batches(self) -> list[int]:
        """Numbers of the complete tables, ascending."""
        jvm, root, fs = self._files()
        if not fs.exists(root):
            return []
        names = [f.getPath().getName() for f in fs.listStatus(root)]
        done = [n for n in names if n.startswith("batch=") and fs.exists(jvm.org.apache.hadoop.fs.Path(root, f"{n}/_SUCCESS"))]
        return sorted(int(n.removeprefix("batch=")) for n in done)

    def state(self, before: int | None = None) -> DataFrame:
        """The table of the last batch, or of the last one under ``before``; without any, no rows."""
        numbers = [b for b in self.batches() if before is None or b < before]
        schema = StructType.fromDDL(EDGES)
        return self.spark.read.schema(schema).parquet(f"{self.path}/batch={numbers[-1]}") if numbers else self.spark.createDataFrame([], schema)

    def updated(self, held: DataFrame, batch: DataFrame) -> DataFrame:
        raise NotImplementedError

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        after = self.updated(self.state(batch_id), batch)
        after.select("src", "dst", "w").write.mode("overwrite").parquet(f"{self.path}/batch={batch_id}")
        jvm, root, fs = self._files()
        for old in self.batches()[:-2]:
            fs.delete(jvm.org.apache.hadoop.fs.Path(root, f"batch={old}"), True)


class IncrementalForest(Keeper):
    """The forest of all edges seen: that of the last forest and the new edges."""

    def updated(self, held: DataFrame, batch: DataFrame) -> DataFrame:
        edges = canonical_edges(batch.select("src", "dst", "w").unionByName(held), "min", w="w")
        return minimum_spanning_forest(edges, self.budget)


class IncrementalMatching(Keeper):
    """A maximal matching of all edges seen: new edges whose ends are free are matched among themselves."""

    def updated(self, held: DataFrame, batch: DataFrame) -> DataFrame:
        fresh = drop_conflicts(canonical_edges(batch, "max", w="w"), ends_of(held))
        return held.unionByName(maximal_matching(fresh, self.budget, seed=self.seed).select("src", "dst", "w"))


def follow(stream: DataFrame, keeper: Keeper, checkpoint: str):
    """Run a keeper over a stream of (src, dst, w) until what has arrived is done.

    Edges only arrive: a batch with a null or negative weight, which a deletion would need, fails.
    """

    def run(batch: DataFrame, batch_id: int) -> None:
        if batch.where("w IS NULL OR w < 0").limit(1).count():
            raise ValueError("edges can only be added; a row has no weight or a negative one")
        keeper(batch, batch_id)

    return stream.writeStream.foreachBatch(run).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def windowed_edges(events: DataFrame, size: str = "30 days", slide: str | None = None, late: str = "1 day") -> DataFrame:
    """Events by type and window with a watermark; works on streams and on tables."""
    timed = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)
    window = F.window("ts", size, slide) if slide else F.window("ts", size)
    return timed.groupBy(window.alias("win"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("user_id").alias("users"))


def session_edges(events: DataFrame, gap: str = "1 hour", late: str = "1 day") -> DataFrame:
    """Runs of a user's events with pauses under ``gap``; works on streams and on tables."""
    timed = events.select("user_id", F.col("ts").cast("timestamp").alias("ts")).withWatermark("ts", late)
    return timed.groupBy("user_id", F.session_window("ts", gap).alias("win")).agg(F.count(F.lit(1)).alias("n"))


def first_sightings(events: DataFrame, late: str = "1 day") -> DataFrame:
    """Each event once within the watermark; works on streams and on tables."""
    timed = events.withColumn("ts", F.col("ts").cast("timestamp"))
    return timed.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"]) if events.isStreaming else timed.dropDuplicates(["event_id"])


def interval_pairs(left: DataFrame, right: DataFrame, seconds: int = 300, late: str = "1 day") -> DataFrame:
    """(event_type, a, b): an event and a later one of the same type and another user, at most ``seconds`` apart.

    Buckets of that width bound what an event is compared with, so the join is one
    on equal keys; with watermarks on both sides it also runs on two streams.
    """
    width = seconds * 1_000_000
    us = F.unix_micros(F.col("ts"))
    one = lambda df, name: df.select(F.col("event_id").alias(name), "event_type", F.col("user_id").alias(f"{name}_user"), F.col("ts").cast("timestamp").alias("ts")).withWatermark("ts", late)
    x = one(left, "a").withColumn("bucket", F.floor(us / width)).withColumnRenamed("ts", "a_ts").withColumnRenamed("event_type", "a_type")
    y = one(right, "b").withColumn("bucket", F.explode(F.array(F.floor(us / width), F.floor(us / width) - 1))).withColumnRenamed("ts", "b_ts").withColumnRenamed("bucket", "b_bucket")
    near = F.expr(f"a_type = event_type AND bucket = b_bucket AND a_user <> b_user AND b_ts > a_ts AND b_ts <= a_ts + INTERVAL {seconds} SECONDS")
    return x.join(y, near).select("event_type", "a", "b")
