import resource
import types

import pyarrow as pa
from pyspark.sql import functions as F

from prefsearch.llm import common, neardup


def sizes(batches):
    for b in batches:
        yield pa.RecordBatch.from_arrays([pa.array([b.num_rows]), pa.array([b.nbytes])], names=["rows", "bytes"])


def test_batches_of_texts_are_bounded(spark):
    texts = spark.range(0, 9000, 1, 1).select(F.col("id").alias("doc_id"), F.repeat(F.lit("x"), F.when(F.col("id") == 5000, 9 << 20).otherwise(2000)).alias("text"))
    spark.conf.unset("spark.sql.execution.arrow.maxBytesPerBatch")
    neardup.sketches(texts)
    got = texts.mapInArrow(sizes, "rows long, bytes long").collect()  # in two batches of 64 MB at most before
    assert sum(r.rows for r in got) == 9000
    assert all(r.bytes < 5 << 20 for r in got if r.bytes < 9 << 20)
    assert max(r.bytes for r in got) < (9 << 20) + (5 << 20)
    found = neardup.sketches(texts)
    assert found.count() == 9000 and found.where("n_shingles <> 1").count() == 0


def test_a_limit_of_the_session_stays(spark):
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    try:
        spark.conf.set(key, "1m")
        neardup.sketches(spark.createDataFrame([(1, "a")], "doc_id long, text string"))
        assert spark.conf.get(key) == "1m"
    finally:
        spark.conf.unset(key)


def test_garbage_is_collected_in_tasks(spark):
    beans = spark._jvm.java.lang.management.ManagementFactory.getGarbageCollectorMXBeans
    count = lambda: sum(b.getCollectionCount() for b in beans() if "Old" in b.getName() or "MarkSweep" in b.getName())
    before = count()
    common.collect_in_tasks(spark)
    assert count() > before


def test_executors_are_eased_in_a_cluster_only(monkeypatch):
    done = []
    monkeypatch.setattr(common, "ease_driver", lambda spark: None)
    monkeypatch.setattr(common, "collect_in_tasks", lambda spark: done.append(spark.sparkContext.master))
    monkeypatch.setitem(common._EASED, "executors", -1e9)
    for master in ("local[8]", "local-cluster[3,2,3000]", "spark://one:7077"):
        common.ease(types.SimpleNamespace(sparkContext=types.SimpleNamespace(master=master)))
    assert done == ["local-cluster[3,2,3000]"]  # the next comes too soon


def test_driver_gives_native_memory_back(spark):
    jvm = spark._jvm
    pid = jvm.java.lang.ProcessHandle.current().pid()

    def resident() -> float:
        with open(f"/proc/{pid}/statm") as f:
            return int(f.read().split()[1]) * resource.getpagesize() / 2**20

    common.ease_driver(spark, every=0)  # what earlier work left, and the heap's own part
    held = [jvm.java.util.zip.Deflater() for _ in range(800)]  # each has its buffers from the C library
    for x in held[:-1]:
        x.end()  # they go back to it, below those of the last one
    taken = resident()
    common.ease_driver(spark, every=0)
    assert taken - resident() > 60
    held[-1].end()


def test_driver_keeps_a_small_heap_and_its_options(spark):
    jvm, java = spark._jvm, spark._jvm.java.lang
    options = java.management.ManagementFactory.getPlatformMXBean(java.Class.forName("com.sun.management.HotSpotDiagnosticMXBean"))
    was = options.getVMOption("MaxHeapFreeRatio").getValue()
    common.ease_driver(spark, every=0)
    runtime = jvm.java.lang.Runtime.getRuntime()
    free, total = runtime.freeMemory(), runtime.totalMemory()
    assert free < 0.5 * total + (16 << 20)  # 70 percent before
    assert options.getVMOption("MaxHeapFreeRatio").getValue() == was


def test_a_jvm_that_cannot_is_left_alone(spark, monkeypatch):
    assert common.trim_native(spark)
    monkeypatch.setattr(common, "FREE_OPTION", "NoSuchOption")
    monkeypatch.setattr(common, "TRIM", "noSuchCommand")
    common.ease_driver(spark, every=0)
    assert not common.trim_native(spark)
