"""Session helpers: the shared folder, reliable lineage cuts, bounded Arrow batches."""

from __future__ import annotations

import ctypes
import gc
import re
import tempfile
import uuid
from concurrent.futures import ThreadPoolExecutor

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

#: Rows of one Arrow batch sent to Python. Texts may be long; ten thousand of them need not fit a worker.
ARROW_ROWS = 1000
#: Pieces of driver work side by side.
AT_ONCE = 4
#: Tasks per core of work that is long for few bytes.
DEALT = 2


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables; the path may be in any store that Spark reads."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``.

    Only a local session without that setting gets a temporary folder of its own.
    """
    context = spark.sparkContext
    path = context.getCheckpointDir() or context.getConf().get("spark.checkpoint.dir", None)
    if path is None:
        if not re.fullmatch(r"local(\[.*\])?", context.master):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        path = tempfile.mkdtemp(prefix="pairsieve-")
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(path)
    return path


_folders: dict[str, str] = {}


def work_path(spark: SparkSession, tag: str) -> str:
    """A fresh path in the application's own part of the shared folder, which goes when the driver's JVM ends."""
    app = spark.sparkContext.applicationId
    if app not in _folders:
        _folders[app] = f"{shared_dir(spark).rstrip('/')}/pairsieve-{app}-{uuid.uuid4().hex[:8]}"
        path = spark._jvm.org.apache.hadoop.fs.Path(_folders[app])
        store = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
        store.mkdirs(path)
        store.deleteOnExit(path)
    return f"{_folders[app]}/{tag}-{uuid.uuid4().hex}"


def qualified(spark: SparkSession, path: str) -> str:
    """The path with the scheme of its store; one without a scheme is in the default store of the cluster, as for Spark's readers."""
    found = spark._jvm.org.apache.hadoop.fs.Path(path)
    return found.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).makeQualified(found).toString()


def cut(df: DataFrame) -> DataFrame:
    """Reliable checkpoint: survives lost executors, and Spark's cleaner can remove it later."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def written(df: DataFrame, tag: str, by: str | None = None, compact: bool = True) -> DataFrame:
    """The frame as a Parquet table in the shared folder, read back with its own schema.

    ``compact`` rebalances rows first (those of equal ``by`` stay together where they can), so that slim tables
    become a few files of the advised size and not one small file per task. Without it rows stay where they are.
    """
    path = work_path(df.sparkSession, tag)
    schema = df.schema
    if compact:
        df = df.hint("rebalance", by) if by else df.hint("rebalance")
    df.write.parquet(path)
    return df.sparkSession.read.schema(schema).parquet(path)


def repeatable(df: DataFrame) -> DataFrame:
    """The frame, or a written copy of it if its plan has a shuffle: a task that runs again must meet its rows in the
    same order where what it makes of them depends on the order."""
    return written(df, "repeatable", compact=False) if "Exchange" in df._jdf.queryExecution().executedPlan().toString() else df


def dealt(df: DataFrame, by: str) -> DataFrame:
    """The frame dealt by ``by`` to DEALT tasks per core, for work that is long for few bytes: partitions made by their size would leave
    it to a few tasks."""
    return df.repartition(DEALT * df.sparkSession.sparkContext.defaultParallelism, by)


def spread(df: DataFrame, by: str) -> DataFrame:
    """A table just read, dealt by ``by`` where its files make few partitions: of the splits of a file with one row group all but
    one are empty, and what is made of its texts would take one core."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    few = df._jdf.queryExecution().toRdd().getNumPartitions() < 4 * cores
    return df.repartition(4 * cores, by) if few else df


def at_once(make, items) -> list:
    """``make`` of each item, AT_ONCE side by side: for work of many small jobs, which alone leaves cores idle."""
    with ThreadPoolExecutor(AT_ONCE) as threads:
        return list(threads.map(make, items))


def release(spark: SparkSession) -> None:
    """Let Spark remove the shuffle files of frames that nothing refers to any more; it does so when the driver collects garbage,
    which a driver with little to do may put off for long."""
    gc.collect()
    spark._jvm.System.gc()


def bound_arrow(spark: SparkSession) -> None:
    """Lower the rows of an Arrow batch (a runtime setting) to ARROW_ROWS."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    now = int(spark.conf.get(key))
    if now <= 0 or now > ARROW_ROWS:
        spark.conf.set(key, str(ARROW_ROWS))


def trim() -> None:
    """Give the memory that this process has freed back to the system, where its allocators can."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):
        pass


def lean(run):
    """``run`` for mapInArrow, trimmed at its end: workers are kept for later tasks, and what an idle one holds counts beside the
    tasks of its executor."""

    def trimmed(batches):
        yield from run(batches)
        trim()

    return trimmed
