"""What the driver gives back between plans."""

import pytest

from tristream.sources import tables


def test_native_memory_goes_back(spark):
    said = tables.native_memory_given_back(spark.sparkContext)
    if said is None:
        pytest.skip("this JVM cannot trim")
    assert "native heap" in said


def test_a_large_heap_is_collected_before_a_write(spark, monkeypatch):
    asked = []
    monkeypatch.setattr(tables, "driver_given_back", asked.append)
    runtime = spark.sparkContext._jvm.java.lang.Runtime.getRuntime()
    held = []
    while runtime.totalMemory() <= runtime.maxMemory() // 2:
        held.append(spark.sparkContext._gateway.new_array(spark.sparkContext._jvm.long, 1 << 24))
    assert tables.settled(spark.range(3)).count() == 3
    assert asked == [spark]


def test_every_stage_begins_with_a_small_driver(spark, monkeypatch):
    import corpus_pipeline

    asked = []
    monkeypatch.setattr(corpus_pipeline, "driver_given_back", asked.append)
    for _, stage in corpus_pipeline.STAGES:
        with pytest.raises(Exception):  # noqa: B017
            stage(spark, None, "nowhere")
    assert asked == [spark] * len(corpus_pipeline.STAGES)


def test_dataset_summary_builds_each_stream_once(spark, monkeypatch):
    from tristream.plans import workloads

    runs = spark.sparkContext.accumulator(0)

    def build(spark, sf_dir):
        def run(batches):
            runs.add(1)
            yield from batches

        rows = spark.createDataFrame([(1, 1, 2), (2, 2, 3), (3, 1, 3), (4, 3, 1)], "t long, src long, dst long").coalesce(1)
        return rows.mapInArrow(run, rows.schema)

    monkeypatch.setattr(workloads.streams, "BUILDERS", {"one": build})
    assert [r.asDict() for r in workloads.dataset_summary(spark, "").collect()] == [{"stream": "one", "nodes": 3, "arrivals": 4, "distinct_edges": 3, "triangles": 1}]
    assert runs.value == 1


def test_little_of_the_heap_stays_free_after_giving_back(spark):
    runtime = spark.sparkContext._jvm.java.lang.Runtime.getRuntime()
    options = "MinHeapFreeRatio", "MaxHeapFreeRatio"
    jvm = spark.sparkContext._jvm
    bean = jvm.java.lang.management.ManagementFactory.getPlatformMXBean(jvm.java.lang.Class.forName("com.sun.management.HotSpotDiagnosticMXBean"))
    before = [bean.getVMOption(o).getValue() for o in options]
    tables.driver_given_back(spark)
    assert runtime.freeMemory() <= runtime.totalMemory() * 0.4
    assert [bean.getVMOption(o).getValue() for o in options] == before
