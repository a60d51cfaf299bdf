"""Order independence, merging, statistics, measures and plan shapes."""

import math
import random

import pytest
from pyspark.sql import functions as F

from tristream.operators import bucketmin, cardinality, edges, measures, triangles
from tristream.operators.baselines import bottomk, others
from tristream.operators.budget import match_budget
from tristream.plans import workloads
from tristream.sources import streams
from tristream.sources.tables import read_edge_list, settled, write_edge_list


def rows(df):
    return {tuple(r) for r in df.collect()}


def test_sample_does_not_depend_on_order_or_repeats(spark, sf):
    a = settled(streams.event(spark, sf).select("t", "src", "dst"))
    want = rows(bucketmin.bucket_sample(a, 32))
    for how in ("reversed", "by_node", "shuffled", "popular"):
        assert rows(bucketmin.bucket_sample(streams.reordered(a, how), 32)) == want
    again = streams.repeat_and_shuffle(edges.edge_facts(a), 3.0)
    assert rows(bucketmin.bucket_sample(again, 32)) == want


def test_merge(spark, sf):
    a, b = (settled(s(spark, sf).select("t", "src", "dst")) for s in (streams.event, streams.event_type))
    merged = bucketmin.merge_samples(bucketmin.bucket_sample(a, 32), bucketmin.bucket_sample(b, 32))
    assert rows(merged) == rows(bucketmin.bucket_sample(a.union(b), 32))


def test_distinct_count_statistics(spark):
    n, k, runs = 4000, 256, 24
    facts = spark.range(n).select(F.col("id").alias("lo"), (F.col("id") + n).alias("hi"), F.col("id").alias("t_first"), F.lit(None).cast("long").alias("t_fwd"), F.lit(None).cast("long").alias("t_bwd"))
    for offset, centre in ((1, 1.0), (0, 0.5)):
        tl = bucketmin.timeline_of(bucketmin.hashed_for_seeds(facts, k, runs, "xx64", offset), ("seed",), offset)
        row = measures.bias_report(cardinality.martingale(tl, k, ("seed",)), n, cardinality.predicted_sd(k), "n_hat").first()
        assert abs(row.mean_ratio - centre) < 4 * cardinality.predicted_sd(k) / math.sqrt(runs)
        assert 0.4 < row.sd_ratio / (centre * row.predicted_sd) < 1.8
    h = bucketmin.hashed(facts, k, impl="xx64").groupBy("bucket").agg(F.max("level").alias("level"))
    assert cardinality.harmonic(h, k).first().n_hat == pytest.approx(n, rel=0.3)


def test_estimates_are_centred(spark, sf):
    f = settled(edges.edge_facts(streams.part(spark, sf)))
    tau = triangles.count_triangles(f).first().triangles
    e = workloads.final_by_seed(f, 4096, 12, "xx64").agg(F.avg("tau_hat"), F.stddev_samp("tau_hat")).first()
    assert abs(e[0] - tau) < 4 * e[1] / math.sqrt(12)


def test_raw_reservoir_is_biased_and_guarded_one_is_not(spark, sf):
    a = settled(streams.supp(spark, "/root/testdata/sf0.01").select("t", "src", "dst").where("t <= 40000"))
    f = settled(edges.edge_facts(a))
    tau = triangles.count_triangles(f).first().triangles
    raw = others.reservoir_basic(others.passing_arrivals(a, f, "none"), 2000, impl="xx64").first().tau_hat / tau
    guarded = others.reservoir_basic(others.passing_arrivals(a, f, "perfect"), 2000, impl="xx64").first().tau_hat / tau
    assert abs(guarded - 1) < 0.15 and raw > 2


def test_mape_weighs_by_length(spark):
    e = spark.createDataFrame([(1, 0.0), (4, 6.0), (8, 5.0)], "t long, tau_hat double")
    truth = spark.createDataFrame([(3, 4), (6, 5)], "t long, tau long")
    end = spark.createDataFrame([(10,)], "t_max long")
    row = measures.mape(e, truth, end).first()
    want = [abs(x - y) / y for x, y in [(0, 4), (6, 4), (6, 4), (6, 5), (6, 5), (5, 5), (5, 5), (5, 5)]]
    assert row.steps == 8 and row.skipped == 2 and row.mape == pytest.approx(sum(want) / 8)


def test_budget_and_memory(spark, sf):
    f = edges.edge_facts(streams.part(spark, sf))
    b = {r.method: r for r in match_budget(f, 0.1, 0.1, runs=4).collect()}
    assert b["bucket_min"].k // 3 == pytest.approx(b["bottom_k_equal_memory"].k, abs=1)
    assert measures.memory_slots(700, "bottom_k") == 3 * measures.memory_slots(700, "bucket_min")
    assert not match_budget(f.limit(5), 1.0, 1.0, runs=1).where("k > 1000").count()


def test_edge_list_round_trip(spark, sf, tmp_path):
    a = streams.event(spark, sf).select("t", "src", "dst")
    for kind in ("parquet", "csv", "json"):
        write_edge_list(a, f"{tmp_path}/{kind}", kind)
        assert rows(read_edge_list(spark, f"{tmp_path}/{kind}", kind)) == rows(a)
    write_edge_list(a, f"{tmp_path}/sliced", slices=100)
    assert spark.read.parquet(f"{tmp_path}/sliced").where("slice = 3").count() == 100


def plan(df):
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("simple"))


def test_plans(spark, sf):
    a = spark.read.schema("t long, src long, dst long, extra string").parquet(f"{sf}/events.parquet")
    p = plan(bucketmin.bucket_sample(a, 64, impl="xx64"))
    assert "SortAggregate" not in p and "HashAggregate" in p and "partial_min" in p and p.count("Exchange") == 1
    assert "extra" not in p  # pruned
    p = plan(bottomk.bottom_k_sample(a, 64, impl="xx64"))
    assert "TakeOrderedAndProject" in p
    f = edges.edge_facts(a)
    p = plan(triangles.count_triangles(f))
    assert "CartesianProduct" not in p and "BroadcastNestedLoopJoin" not in p
    li = spark.read.parquet(f"{sf}/lineitem.parquet").where("l_quantity > 30").select("l_partkey")
    assert "PushedFilters: [IsNotNull(l_quantity), GreaterThan(l_quantity,30.0)]" in plan(li)


def test_thinned_for_seeds_keeps_every_record_and_little_else(spark, sf):
    f = settled(edges.edge_facts(streams.part(spark, sf)))
    ks, seeds = (16, 200), 3
    got = rows(bucketmin.timelines_for_seeds(f, ks, seeds, "xx64"))
    plain = [bucketmin.timeline_of(bucketmin.hashed_for_seeds(f.select("t_first", "lo", "hi"), k, seeds, "xx64"), ("seed",)).select(F.lit(k).alias("k"), "*") for k in ks]
    assert got == rows(plain[0].union(plain[1]))
    kept = bucketmin.thinned_for_seeds(f, ks, seeds, "xx64").groupBy("k").count().collect()
    assert f.count() > 5000 and all(r["count"] < 0.6 * seeds * f.count() for r in kept)
    zero = bucketmin.with_levels(bucketmin.timelines_for_seeds(f, (16,), 1, "xx64"), 0).drop("k", "seed")
    assert rows(zero) == rows(bucketmin.bucket_timeline(f.select("t_first", "lo", "hi"), 16, impl="xx64", offset=0))


def test_mape_of_a_rising_truth_equals_mape(spark):
    some = random.Random(8)
    tau, truth = 0, []
    for t in sorted(some.sample(range(5, 20000), 900)):
        tau += some.randrange(1, 9)
        truth.append((t, tau))
    curve = [(m, s, t, 0.0 if not t else some.choice([0.0, 2.0, float(tau), 9.0 * tau, 5000 * some.random()])) for m in "ab" for s in range(3) for t in [0, *sorted(some.sample(range(1, 20500), (4, 400, 3000)[s]))]]
    e, truth = spark.createDataFrame(curve, "method string, seed int, t long, tau_hat double"), spark.createDataFrame(truth, "t long, tau long")
    for end in (20500, 60000):
        t_max = spark.createDataFrame([(end,)], "t_max long")
        want = {(r.method, r.seed): r.mape for r in measures.mape(e, truth, t_max, ("method", "seed")).collect()}
        got = {(r.method, r.seed): r.mape for r in measures.mape_of_rising(e, truth, t_max, ("method", "seed")).collect()}
        assert got == pytest.approx(want, rel=1e-9) and len(got) == 6
    none = {r.mape for r in measures.mape_of_rising(e, truth.limit(0), t_max, ("method", "seed")).collect()}
    assert none == {None}


def test_bigrams_find_the_words_of_a_text_once(spark, tmp_path):
    texts = ["one two three two", "", None, "One", "a,b", "..."]
    spark.createDataFrame([(i, 0, "user", t) for i, t in enumerate(texts)], "conv_id long, turn long, role string, text string").write.parquet(f"{tmp_path}/conversations.parquet")
    a = streams.bigram(spark, str(tmp_path))
    assert "regexp_extract_all" not in plan(a).split("Generate")[0]  # above it, once a pair
    word = {r.w: r.id for r in spark.createDataFrame([(w,) for w in ("one", "two", "three", "a", "b")], "w string").select("w", streams.word_id(F.col("w")).alias("id")).collect()}
    want = [("one", "two"), ("two", "three"), ("three", "two"), ("a", "b")]
    assert rows(a) == {(i + 1, word[x], word[y]) for i, (x, y) in enumerate(want)}
