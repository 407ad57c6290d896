"""Shared pieces of the training-data operators: shared storage and packing of arrays."""

from __future__ import annotations

import ctypes
import gc
import uuid

import numpy as np
from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: `spark.checkpoint.dir` of the session.

    Only in a single-machine session, as in tests, a temporary folder stands for one that is
    unset; on a cluster executors would not see it, so there an unset folder is an error.
    """
    found = spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    if not getattr(shared_dir, "own", None):
        import atexit
        import shutil
        import tempfile

        shared_dir.own = tempfile.mkdtemp(prefix="rankengine_")
        atexit.register(shutil.rmtree, shared_dir.own, ignore_errors=True)
    return shared_dir.own


#: Rows of a narrow table that go into one file.
FILE_ROWS = 250_000


def materialize(df: DataFrame, tag: str, rows: int | None = None) -> DataFrame:
    """Write `df` as Parquet into the shared folder and read it back; this cuts the lineage.

    `rows`: about how many narrow rows to expect, so that a small table is few files.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/rankengine/{tag}-{uuid.uuid4().hex}"
    (df if rows is None else df.coalesce(rows // FILE_ROWS + 1)).write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


#: Rows of whole texts that go to a Python worker at a time.
BATCH_ROWS = 2_000


def bound_batches(spark: SparkSession) -> None:
    """Lower the session's rows of an Arrow batch to BATCH_ROWS, where it has more.

    A batch of texts is held several times over, in the JVM and in the worker.
    """
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(name)) <= BATCH_ROWS:
        spark.conf.set(name, str(BATCH_ROWS))


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_or_empty(column: str = "text"):
    return F.coalesce(F.col(column).cast("string"), F.lit(""))


def fresh(df: DataFrame, name: str) -> str:
    """A column name that `df` doesn't have."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


#: Rows of one key beyond which a join broadcasts that key's facts; at most HOT_KEYS keys have more.
HOT_ROWS, HOT_KEYS = 50_000, 100_000


def join_facts(rows: DataFrame, facts: DataFrame, key: str, n: int) -> DataFrame:
    """`rows` (about `n`, read twice) joined with `facts`, which has one row for each key.

    No task holds a hot key: a key with more than its share of rows (over HOT_ROWS and over
    n / HOT_KEYS, so at most HOT_KEYS keys) has its fact broadcast, the others are shuffled.
    """
    if n <= HOT_ROWS:
        return rows.join(facts, key)
    hot = rows.groupBy(key).agg(F.count("*").alias("n")).where(F.col("n") > max(HOT_ROWS, n // HOT_KEYS)).select(key)
    hot = materialize(hot, "hot")
    cold = rows.join(F.broadcast(hot), key, "left_anti").join(facts, key)
    return cold.unionByName(rows.join(F.broadcast(facts.join(F.broadcast(hot), key)), key))


def spread(df: DataFrame, partitions: int | None = None) -> DataFrame:
    """Deal rows out evenly, whatever their keys are."""
    return df.repartition(partitions or shuffle_partitions(df.sparkSession))


def pack(values, dtype) -> bytes:
    return np.ascontiguousarray(values, dtype=dtype).tobytes()


def unpack(blob: bytes, dtype) -> np.ndarray:
    return np.frombuffer(blob, dtype=dtype)


def release() -> None:
    """Give freed memory back to the system: a Python worker lives on after its task."""
    gc.collect()
    try:
        import pyarrow

        pyarrow.default_memory_pool().release_unused()
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def tidy(spark: SparkSession) -> None:
    """Collect the driver's garbage, in Python and in its JVM, and give freed memory back to the system.

    A JVM with room left keeps plans of finished jobs, and with them the broadcasts and shuffles
    that nothing uses any more, here and on the executors.
    """
    release()
    spark.sparkContext._jvm.java.lang.System.gc()
    trim(spark)


def trim(spark: SparkSession) -> None:
    """Give the system back what the driver's JVM freed outside its heap.

    There its compilers and codecs allocate, and the C library keeps what they free: some
    hundred jobs leave hundreds of MB. A JVM without the command keeps them.
    """
    jvm, new_array = spark.sparkContext._jvm, spark.sparkContext._gateway.new_array

    def array(kind, *values):
        out = new_array(kind, len(values))
        for k, x in enumerate(values):
            out[k] = x
        return out

    command = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand")
    server = jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer()
    # The server's class isn't public, so the method comes from its interface.
    named = jvm.java.lang.Class.forName
    kinds = array(jvm.java.lang.Class, command.getClass(), *map(named, ("java.lang.String", "[Ljava.lang.Object;", "[Ljava.lang.String;")))
    invoke = named("javax.management.MBeanServer").getMethod("invoke", kinds)
    try:
        invoke.invoke(server, array(jvm.java.lang.Object, command, "systemTrimNativeHeap", None, None))
    except Py4JJavaError:  # an older JVM, or another vendor's
        pass


def releasing(kernel):
    """A kernel over batches that gives its memory back at its end."""
    def run(batches):
        try:
            yield from kernel(batches)
        finally:
            release()

    return run
