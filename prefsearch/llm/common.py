"""Helpers shared by the operators: reading tables, shared intermediate tables, worker caches."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import sys
import time
import uuid

import pyarrow as pa
from py4j.protocol import Py4JError
from pyspark.errors import PySparkException
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructField, StructType, _parse_datatype_string

from prefsearch.sources.tables import shared_dir, table

__all__ = ["discard", "ease", "ease_driver", "in_batches", "materialize", "release", "releasing", "schema_with", "shared_dir", "table", "worker_state"]

#: Spark's limit on the bytes of one Arrow batch, and ours where the session sets none. Spark's own
#: of 64 MB puts most tasks' texts into one batch, which executor and worker hold at once.
BATCH_LIMIT, BATCH_BYTES = "spark.sql.execution.arrow.maxBytesPerBatch", "4m"


def materialize(df: DataFrame, label: str) -> DataFrame:
    """Write df as Parquet into the shared folder and read it back: this cuts the lineage and
    survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    ease(spark)
    return spark.read.schema(df.schema).parquet(path)


def discard(df: DataFrame) -> None:
    """Delete the files of a table made by materialize()."""
    spark = df.sparkSession
    jvm = spark._jvm
    for file in df.inputFiles()[:1]:
        folder = jvm.org.apache.hadoop.fs.Path(file).getParent()
        folder.getFileSystem(spark._jsc.hadoopConfiguration()).delete(folder, True)


def schema_with(df: DataFrame, **columns: str) -> StructType:
    """The schema of df and further columns (name=type). df.schema itself stays as it is."""
    return StructType([*df.schema.fields, *(StructField(n, _parse_datatype_string(t)) for n, t in columns.items())])


def release() -> None:
    """Give memory that a worker no longer uses back to the system: idle workers stay alive, and
    what they hold adds to the memory of the stages after theirs."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # where libc can
        ctypes.CDLL(None).malloc_trim(0)


_EASED = {"driver": 0.0, "executors": 0.0}
#: Most percent of the driver's heap that stay free after its garbage is collected (Java's own: 70).
FREE_OPTION, FREE_HEAP = "MaxHeapFreeRatio", "40"
#: The JVM's own command that gives free memory of the C library back.
TRIM = "systemTrimNativeHeap"
#: What JVMs raise that lack the option or the command.
CANNOT = (Py4JError, PySparkException)


def collect_tightly(spark) -> None:
    """Collect the driver's garbage, and leave its heap no larger than FREE_HEAP allows. The option is
    put back afterwards; a JVM that does not know it or lets nobody change it collects as it would."""
    jvm, java = spark._jvm, spark._jvm.java.lang
    held = options = None
    with contextlib.suppress(*CANNOT):
        options = java.management.ManagementFactory.getPlatformMXBean(java.Class.forName("com.sun.management.HotSpotDiagnosticMXBean"))
        held = options.getVMOption(FREE_OPTION).getValue()
        options.setVMOption(FREE_OPTION, FREE_HEAP)
    jvm.java.lang.System.gc()
    if held is not None:
        with contextlib.suppress(*CANNOT):
            options.setVMOption(FREE_OPTION, held)


def trim_native(spark) -> bool:
    """Have the C library of the driver's JVM give its free memory back: what compiling and planning
    took there stays in the arenas of hundreds of threads otherwise. False where a JVM cannot."""
    jvm, gateway = spark._jvm, spark.sparkContext._gateway
    try:
        server = jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer()
        call = next(m for m in jvm.java.lang.Class.forName("javax.management.MBeanServer").getMethods() if m.getName() == "invoke")
        args = gateway.new_array(jvm.java.lang.Object, 4)
        args[0], args[1] = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand"), TRIM
        args[2], args[3] = gateway.new_array(jvm.java.lang.Object, 0), gateway.new_array(jvm.java.lang.String, 0)
        call.invoke(server, args)
    except CANNOT:
        return False
    return True


def ease_driver(spark, every: float = 5.0) -> None:
    """Collect the driver's garbage and give back what it does not use, at most once in so many
    seconds: between the many jobs of an operator its heap and its C library's memory grow to the
    limit, though little of them is in use, and stay so."""
    if time.monotonic() - _EASED["driver"] >= every:
        release()
        collect_tightly(spark)
        trim_native(spark)
        _EASED["driver"] = time.monotonic()


def collect_in_tasks(spark) -> None:
    """Collect garbage by one task for each core, so that every executor does."""
    n = spark.sparkContext.defaultParallelism
    spark.range(0, n, 1, n).where(F.expr("java_method('java.lang.System', 'gc') IS NULL")).count()


def ease(spark, every: float = 10.0) -> None:
    """ease_driver(), and the same in the executors, at most once in so many seconds: their heaps too
    grow from stage to stage, and give back what is not in use only when all of it is collected."""
    ease_driver(spark)
    if not spark.sparkContext.master.startswith("local[") and time.monotonic() - _EASED["executors"] >= every:
        collect_in_tasks(spark)
        _EASED["executors"] = time.monotonic()


def in_batches(df: DataFrame, work, schema) -> DataFrame:
    """df.mapInArrow() of a worker function that calls release() at its end, on batches of at most
    BATCH_BYTES (a longer row is a batch). A limit that the session sets stays."""
    conf = df.sparkSession.conf
    if conf.get(BATCH_LIMIT, None) is None:
        conf.set(BATCH_LIMIT, BATCH_BYTES)
    return df.mapInArrow(releasing(work), schema)


def releasing(work):
    """A worker function on batches that calls release() at its end."""

    def run(batches):
        yield from work(batches)
        release()

    return run


def worker_state(key: str, make):
    """The object of this key in this Python worker, kept from task to task. A worker keeps one
    object only: the next operator's takes its place, so that a pipeline needs no more memory than
    its largest stage."""
    held = sys.__dict__.setdefault("_prefsearch_worker_state", {})
    if key not in held:
        held.clear()
        release()
        held[key] = make()
    return held[key]
