"""Session helpers: the shared folder, tables that cut lineage, and narrow statistics."""

from __future__ import annotations

import atexit
import gc
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager, suppress
from pathlib import Path

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType

_LOCAL_ROOT: dict[str, str] = {}
#: How long events of finished queries are waited for.
MOST_LAG_MS = 10_000


def shared_dir(spark: SparkSession) -> str:
    """The folder every executor sees: ``spark.checkpoint.dir``, or a local one where it is unset.

    A local folder is made only under a ``local`` master; on a cluster an unset
    folder is an error, as a machine-local path would lose data there.
    """
    configured = spark.conf.get("spark.checkpoint.dir", "")
    if configured:
        return configured.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    app = spark.sparkContext.applicationId
    if app not in _LOCAL_ROOT:
        root = Path("/tmp/checkpoints")
        root.mkdir(parents=True, exist_ok=True)
        _LOCAL_ROOT[app] = tempfile.mkdtemp(prefix="edgesieve-", dir=root)
        atexit.register(_remove_tree, _LOCAL_ROOT[app])
    return _LOCAL_ROOT[app]


def _remove_tree(path: str) -> None:
    import shutil

    shutil.rmtree(path, ignore_errors=True)


def stage(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it again.

    The table survives the loss of executors and cuts the lineage, so later
    jobs neither recompute it nor see other values of layout-dependent columns.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/edgesieve/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._edgesieve_path = path
    return out


def is_staged(df: DataFrame) -> bool:
    """Is this a table of :func:`stage`, which is cheap to read more than once?"""
    return getattr(df, "_edgesieve_path", None) is not None


def unstage(*tables: DataFrame) -> None:
    """Delete tables made by :func:`stage` that nothing reads any more; other frames are left alone."""
    for df in tables:
        path = getattr(df, "_edgesieve_path", None)
        if path is None:
            continue
        jvm = df.sparkSession.sparkContext._jvm
        target = jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(df.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def map_batches(df: DataFrame, make: Callable[[Iterator], Iterator], schema: StructType | str) -> DataFrame:
    """``df.mapInArrow``; applied to a frame of its own, both functions run in one process and rows between them stay there."""
    source, before = getattr(df, "_edgesieve_made", (df, None))
    both = make if before is None else lambda batches: make(before(batches))
    out = source.mapInArrow(lambda batches: both(batches), schema)
    out._edgesieve_made = source, both
    return out


def is_made(df: DataFrame) -> bool:
    """Is this a frame of :func:`map_batches`, whose rows a further function can take where they are made?"""
    return hasattr(df, "_edgesieve_made")


def release(spark: SparkSession) -> None:
    """Let Spark's cleaner drop the shuffle files and broadcasts of finished jobs now.

    It does so when the driver's garbage is collected, which a driver with little
    to do puts off while the executors' disks fill up. Listeners hold the last
    query that ended, with its shuffles, until the next one: so an empty one runs
    first, and events that wait are let through.
    """
    spark.range(0, 1, 1, 1).collect()
    with suppress(Py4JJavaError):  # listeners that lag for longer keep their queries
        spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(MOST_LAG_MS)
    gc.collect()
    spark.sparkContext._jvm.System.gc()


@contextmanager
def arrow_batches(spark: SparkSession, rows: int, size: str = "4m") -> Iterator[None]:
    """Jobs run inside hand Python at most ``rows`` rows and about ``size`` bytes at once.

    That bounds what wide rows and long texts take there; one longer row is a
    batch of its own. A smaller bound on rows that the session has stays.
    """
    keys = ("spark.sql.execution.arrow.maxRecordsPerBatch", "spark.sql.execution.arrow.maxBytesPerBatch")
    before = [spark.conf.get(key) for key in keys]
    spark.conf.set(keys[0], str(min(rows, int(before[0])) if int(before[0]) > 0 else rows))
    spark.conf.set(keys[1], size)
    try:
        yield
    finally:
        for key, value in zip(keys, before, strict=True):
            spark.conf.set(key, value)


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
