"""Streams give what batches give."""

import pytest
from pyspark.sql import functions as F

from tests import replay
from tristream.operators import bucketmin
from tristream.sources import streams
from tristream.streaming import sampler

K = 64


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    a = streams.event(spark, "/root/testdata/sf0.001").withColumn("ts", F.col("ts").cast("timestamp"))
    path = str(tmp_path_factory.mktemp("arrivals"))
    for i in range(4):
        a.where((F.col("t") > i * 250) & (F.col("t") <= (i + 1) * 250)).coalesce(1).write.mode("append").parquet(f"{path}/data/part={i}")
    return path, a


def read(spark, folder, files=1):
    return spark.readStream.schema("t long, ts timestamp, src long, dst long, part int").option("maxFilesPerTrigger", files).parquet(f"{folder}/data")


def drained(df, name, mode, where):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", f"{where}/{name}").trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_running_sample(spark, folder):
    path, a = folder
    got = drained(sampler.running_sample(read(spark, path), K), "running", "complete", path)
    assert rows(got.select("bucket", "rank", "lo", "hi")) == rows(bucketmin.bucket_sample(a, K))


def test_windows(spark, folder):
    path, a = folder
    want = {tuple(r) for r in sampler.windowed_sample(a, 16, "1 day").collect()}
    every = drained(sampler.windowed_sample(read(spark, path), 16, "1 day", late="2 days"), "every_day", "complete", path)
    assert {tuple(r) for r in every.collect()} == want
    # in append mode a day is told once the watermark has passed its end: two days before the last arrival
    df = sampler.windowed_sample(read(spark, path), 16, "1 day", late="2 days")
    got = {tuple(r) for r in drained(df, "days", "append", path).collect()}
    passed = a.agg((F.max("ts") - F.expr("INTERVAL 3 DAYS")).alias("x")).first().x
    assert got == {r for r in want if r[0] <= passed}


def test_changes(spark, folder):
    path, a = folder
    pairs = [(r.src, r.dst) for r in a.orderBy("t").collect()]
    log = drained(sampler.change_stream(read(spark, path), K, 3), "changes", "append", path).collect()
    inserts = {(r.t, r.bucket, r.lo, r.hi) for r in log if r.kind == "insert"}
    tl = bucketmin.bucket_timeline(__import__("tristream.operators.edges", fromlist=["x"]).edge_facts(a), K)
    assert inserts == {(r.t_in, r.bucket, r.lo, r.hi) for r in tl.collect()}
    evicted = {(r.t, r.lo, r.hi) for r in log if r.kind == "evict"}
    assert evicted == {(r.t_out, r.lo, r.hi) for r in tl.where("t_out IS NOT NULL").collect()}
    slots = replay.bucket_min(pairs, K)[1]
    held = {}
    for r in sorted(log, key=lambda r: (r.t, r.kind != "evict")):
        held.pop((r.lo, r.hi), None) if r.kind == "evict" else held.__setitem__((r.lo, r.hi), r.label)
    assert set(held) == {(s[1], s[2]) for s in slots.values()}


def test_refreshed_estimate_and_sink(spark, folder, tmp_path):
    path, a = folder
    df = sampler.running_sample(read(spark, path, 2), K)
    q = df.writeStream.outputMode("complete").foreachBatch(sampler.curve_sink(f"{tmp_path}/curve", K)).option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start()
    q.awaitTermination()
    curve = spark.read.parquet(f"{tmp_path}/curve").orderBy("batch").collect()
    assert curve and curve[-1].phi == sampler.refreshed_estimate(bucketmin.bucket_sample(a, K), K).first().phi


def test_deletions_are_refused(spark, arrivals):
    a = arrivals([(1, 2)]).withColumn("op", F.lit("delete"))
    with pytest.raises(Exception, match="deletions are not supported"):
        sampler.edge_columns(a, K).collect()


def test_dedup_enrichment_and_stream_join(spark, folder):
    path, a = folder
    assert sampler.deduplicated(a).count() == a.select(F.least("src", "dst"), F.greatest("src", "dst")).distinct().count()
    nodes = a.select(F.col("src").alias("node")).distinct().withColumn("name", F.concat(F.lit("n"), "node"))
    assert sampler.with_attributes(a, nodes).where("name IS NULL").count() == 0
    e = a.select(F.col("src").alias("id"), "ts", F.lit(1).alias("key"))
    assert sampler.edges_between(e.limit(5), e.limit(5), "30 DAYS").count() >= 5


def test_one_pass_over_many_batches(spark, folder, tmp_path):
    """Curves from the log of changes equal those of the whole stream, undirected and by class."""
    from tristream.operators import estimate

    path, a = folder
    q = sampler.one_pass(read(spark, path).select("t", "src", "dst"), K, f"{tmp_path}/log", 3, checkpoint=f"{tmp_path}/c")
    q.awaitTermination()
    assert len(q.recentProgress) >= 4
    close = lambda df: {tuple(round(x, 6) if isinstance(x, float) else x for x in r) for r in df.collect()}
    assert close(sampler.one_pass_curve(spark, f"{tmp_path}/log", K)) == close(estimate.estimate_over_time(a, K, impl="md5"))
    assert close(sampler.one_pass_directed_curve(spark, f"{tmp_path}/log", K)) == close(estimate.estimate_directed_over_time(a, K, impl="md5"))
