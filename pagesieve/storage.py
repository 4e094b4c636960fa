"""Cutting lineage with tables in the folder that all executors share."""

from __future__ import annotations

import gc
import pickle
import tempfile
import time
import uuid

from py4j.protocol import Py4JError
from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession

BATCH_ROWS, BATCH_BYTES, READER_ROWS = 1000, 4 << 20, 512


def shared_dir(spark: SparkSession) -> str:
    """The session's ``spark.checkpoint.dir``; a folder of our own where it is unset (tests, one machine)."""
    known = spark.conf.get("spark.checkpoint.dir", None)
    if known:
        return known
    held = spark.sparkContext._jsc.sc().getCheckpointDir()
    if held.isDefined():
        return held.get()
    if spark.sparkContext.master.split("[")[0] != "local":
        raise RuntimeError("spark.checkpoint.dir is not set: on a cluster, executors and the driver need a folder that they share")
    spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="pagesieve-"))
    return spark.sparkContext._jsc.sc().getCheckpointDir().get()


def _folder(spark: SparkSession, path: str):
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), target


def materialise(df: DataFrame) -> DataFrame:
    """Write ``df`` once as Parquet in the shared folder and read it back.

    The copy survives lost executors, has a short lineage and known sizes. It is removed by ``discard``, or else
    when the driver's JVM ends.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/pagesieve-{uuid.uuid4().hex}"
    df.write.parquet(path)
    release(spark)
    system, target = _folder(spark, path)
    system.deleteOnExit(target)
    made = spark.read.schema(df.schema).parquet(path)
    made._pagesieve_path = path
    return made


def materialise_by(df: DataFrame, key: str, buckets: int) -> DataFrame:
    """The same, with equal values of ``key`` in one of ``buckets`` sets of files, so that grouping or joining by it shuffles nothing of this table.

    Rows aren't moved for that: each task writes a file for every bucket that it has rows of. The catalog knows the table only while it is made.
    """
    spark = df.sparkSession
    name = f"pagesieve_{uuid.uuid4().hex}"
    path = f"{shared_dir(spark).rstrip('/')}/{name}"
    df.write.format("parquet").option("path", path).bucketBy(buckets, key).saveAsTable(name)
    release(spark)
    system, target = _folder(spark, path)
    system.deleteOnExit(target)
    made = spark.table(name)
    spark.sql(f"DROP TABLE {name}")  # its files stay
    made._pagesieve_path = path
    return made


def release(spark: SparkSession) -> None:
    """Let go of the shuffle files of jobs that nothing refers to any more.

    Spark deletes them when the driver's JVM collects its garbage, which a driver with little to do may not for long. Events that
    listeners haven't heard yet refer to the plan that has just run, so they go first.
    """
    gc.collect()
    try:
        spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(5000)
    except Py4JError:
        pass  # busy listeners: the files go with a later call
    collect = spark.sparkContext._jvm.System.gc
    collect()
    # what the first collection has let go of, other threads drop only then
    time.sleep(0.2)
    collect()


def small_batches(spark: SparkSession) -> None:
    """Read at most READER_ROWS rows of Parquet, and hand Python at most BATCH_ROWS rows or BATCH_BYTES, at once, where the session allows more.

    Whole texts come as rows, so the usual batches are tens of megabytes, held several times over by executor and
    worker, and their buffers are doubled as they grow. The settings stay in the session, as plans read them when they run; they change no result.
    """
    for key, most in (("spark.sql.execution.arrow.maxRecordsPerBatch", BATCH_ROWS), ("spark.sql.parquet.columnarReaderBatchSize", READER_ROWS)):
        if not 0 < int(spark.conf.get(key)) <= most:
            spark.conf.set(key, str(most))
    size = "spark.sql.execution.arrow.maxBytesPerBatch"
    held = spark.conf.get(size, "64m").rstrip("b")
    if not (held.isdigit() and 0 < int(held) <= BATCH_BYTES):
        spark.conf.set(size, f"{BATCH_BYTES}b")


def discard(*tables: DataFrame) -> None:
    """Remove the files of tables that ``materialise`` returned; nothing that is still to run may read them."""
    for made in tables:
        system, target = _folder(made.sparkSession, made._pagesieve_path)
        system.delete(target, True)


class Shared:
    """A value sent to all tasks once, pickled so that workers need no copy of this package.

    For values whose size has been checked, or is bounded by their kind.
    """

    def __init__(self, spark: SparkSession, value):
        self._sent = spark.sparkContext.broadcast(cloudpickle.dumps(value))

    @property
    def value(self):
        """Unpickled once in each Python process, which keeps the broadcast from task to task."""
        if not hasattr(self._sent, "_unpickled"):
            self._sent._unpickled = pickle.loads(self._sent.value)
        return self._sent._unpickled
