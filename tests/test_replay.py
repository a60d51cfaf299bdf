"""Relational timelines against one-pass replays."""

import random

import pytest
from pyspark.sql import functions as F

from tests import replay
from tristream.operators import bucketmin, cardinality, edges, estimate, triangles
from tristream.operators.baselines import bottomk, others
from tristream.sources import streams


def pairs_of(a):
    return [(r.src, r.dst) for r in a.orderBy("t").collect()]


def at_each(rows, n, start):
    """Values at t = 1..n of a curve {t: value}."""
    out, now = [], start
    for t in range(1, n + 1):
        now = rows.get(t, now)
        out.append(now)
    return out


@pytest.fixture(scope="module")
def stream(spark):
    rng = random.Random(3)
    nodes = list(range(40))
    pairs = [(rng.choice(nodes), rng.choice(nodes)) for _ in range(700)]
    rows = [(i + 1, a, b) for i, (a, b) in enumerate(pairs)]
    a = spark.createDataFrame(rows, "t long, src long, dst long")
    return pairs, a, edges.edge_facts(a)


@pytest.mark.parametrize("k", [16, 64])
def test_event_stream_curve(spark, sf, k):
    a = streams.event(spark, sf)
    pairs = pairs_of(a)
    want, slots = replay.bucket_min(pairs, k)
    got = {r.t: (r.phi, r.nonempty, r.n_hat) for r in estimate.estimate_over_time(a, k, impl="md5").collect()}
    got = at_each(got, len(pairs), (0, 0, 0.0))
    assert [g[:2] for g in got] == [w[:2] for w in want]
    assert all(abs(g[2] - w[2]) < 1e-6 for g, w in zip(got, want, strict=True))
    assert {r.bucket: r.lo for r in bucketmin.bucket_sample(a, k).collect()} == {b: s[1] for b, s in slots.items()}


def test_random_stream_curve(stream):
    pairs, a, f = stream
    want, _ = replay.bucket_min(pairs, 128)
    got = {r.t: r.phi for r in triangles.counter(triangles.alive(bucketmin.bucket_timeline(f, 128))).collect()}
    assert at_each(got, len(pairs), 0) == [w[0] for w in want]


def test_thinning_loses_nothing(stream):
    _, a, f = stream
    full = {tuple(r) for r in bucketmin.bucket_timeline(f, 32).select("bucket", "lo", "hi", "rank", "prev_rank", "level", "t_in", "t_out", "t_fwd", "t_bwd").collect()}
    for arrivals in (a, a.repartition(5), a.orderBy(F.col("t").desc())):
        few = bucketmin.thinned(arrivals, 32, impl="md5", rows=16)
        assert few.count() <= a.count() and (arrivals is not a or few.count() < 0.9 * a.count())
        got = bucketmin.arrival_timeline(arrivals, 32, impl="md5", directions=True).select("bucket", "lo", "hi", "rank", "prev_rank", "level", "t_in", "t_out", "t_fwd", "t_bwd")
        assert {tuple(r) for r in got.collect()} == full


def test_no_shuffle_of_the_stream_on_the_way_to_an_estimate(stream):
    """Arrivals pass the thinning filter before the first exchange."""
    _, a, _ = stream
    plan = bucketmin.arrival_timeline(a, 32)._jdf.queryExecution().executedPlan().toString()
    assert plan.index("Exchange") < plan.index("MapInArrow") and plan[plan.index("MapInArrow"):].count("Exchange") == 0


@pytest.mark.parametrize("k", [20, 100])
def test_bottom_k(stream, k):
    pairs, a, f = stream
    want, held = replay.bottom_k(pairs, k)
    tl = bottomk.bottom_k_timeline(f, k)
    got = {r.t: r.phi for r in triangles.counter(triangles.alive(tl)).collect()}
    assert at_each(got, len(pairs), 0) == want
    assert {(r.lo, r.hi) for r in bottomk.bottom_k_sample(a, k).collect()} == held
    small = bottomk.lifetimes(bottomk.ranked(f).select("lo", "hi", "rank", F.col("t_first").alias("t")), k, chunk=37)
    assert {(r.lo, r.hi, r.t_out) for r in small.collect()} == {(r.lo, r.hi, r.t_out) for r in tl.collect()}
    final = bottomk.bottom_k_final(a, k).first()
    last = bottomk.bottom_k_curve(f, k).orderBy(F.col("t").desc()).first()
    assert last.tau_hat == pytest.approx(final.tau_hat) and last.n_hat == pytest.approx(final.n_hat)


@pytest.mark.parametrize("bits,hashes", [(200, 2), (4000, 3)])
def test_bloom(stream, bits, hashes):
    pairs, _, f = stream
    got = {(r.lo, r.hi) for r in others.bloom_first_arrivals(f, bits, hashes).collect()}
    assert got == set(replay.bloom(pairs, bits, hashes))


def test_directed_curves(stream):
    pairs, a, f = stream
    tl = bucketmin.bucket_timeline(f, 128)
    rows = triangles.directed_counter(tl).collect()
    by_class = {i: {r.t: r.phi for r in rows if r.class_id == i} for i in range(1, 8)}
    for t in (150, 333, 512, 700):
        labels = {}
        slots = replay.bucket_min(pairs[:t], 128)[1]
        for u, v in pairs[:t]:
            e = (min(u, v), max(u, v))
            if u != v:
                labels[e] = labels.get(e, 0) | (1 if u < v else 2)
        want = replay.directed_counts({(s[1], s[2]): labels[s[1], s[2]] for s in slots.values()})
        assert {i: at_each(by_class[i], t, 0)[-1] for i in range(1, 8)} == want
    # classes add up to the undirected counter at every time
    phi = at_each({r.t: r.phi for r in triangles.counter(triangles.alive(tl)).collect()}, len(pairs), 0)
    assert [sum(x) for x in zip(*[at_each(by_class[i], len(pairs), 0) for i in range(1, 8)], strict=True)] == phi


def test_exact_counts(stream):
    pairs, a, f = stream
    es = {(min(p), max(p)) for p in pairs if p[0] != p[1]}
    assert triangles.count_triangles(f).first().triangles == replay.count(es)
    assert triangles.count_triangles(f).first().triangles == replay.count(es)
    assert triangles.triangles(f).count() == replay.count(es)
    labels = {(r.lo, r.hi): r.label for r in f.collect()}
    assert {r.class_id: r.triangles for r in triangles.class_counts(f).collect()} == replay.directed_counts(labels)


def test_weighted_reservoir_and_edge_wedge_find_all_when_they_keep_all(stream):
    _, a, f = stream
    tau = triangles.count_triangles(f).first().triangles
    passing = others.passing_arrivals(a, f)
    assert others.reservoir_weighted(passing, 10_000).first().tau_hat == tau
    assert others.reservoir_basic(passing, 10_000).first().tau_hat == tau
    assert others.fixed_p_improved(passing, 1.0).first().tau_hat == tau
    assert others.fixed_p_hash(f, 1.0).first().tau_hat == tau
    assert others.edge_wedge(f, 1.0, 1.0).first().tau_hat == pytest.approx(tau)
    assert others.wedge_sampling_static(f, 1.0).first().tau_hat == pytest.approx(tau)


def test_lossless_when_buckets_suffice(stream):
    _, a, f = stream
    tau = triangles.count_triangles(f).first().triangles
    row = estimate.estimate_final(a, 1 << 22, impl="md5", n_method="exact").first()
    assert row.phi == tau and row.tau_hat == pytest.approx(tau)


def test_martingale_is_the_end_of_its_log(stream):
    _, _, f = stream
    tl = bucketmin.bucket_timeline(f, 64)
    end = cardinality.change_log(tl, 64).orderBy(F.col("t").desc()).first().n_hat
    assert cardinality.martingale(tl, 64).first().n_hat == pytest.approx(end)


def test_baseline_curves_end_where_their_finals_are(stream):
    from tristream.operators.baselines import curves

    _, a, f = stream
    passing = others.passing_arrivals(a, f)
    last = lambda c: c.orderBy(F.col("t").desc()).first().tau_hat
    assert last(curves.fixed_p_curve(f, 0.6)) == pytest.approx(others.fixed_p_hash(f, 0.6).first().tau_hat)
    assert last(curves.fixed_p_improved_curve(passing, 0.5)) == pytest.approx(others.fixed_p_improved(passing, 0.5).first().tau_hat)
    assert last(curves.edge_wedge_curve(f, 0.6, 0.7)) == pytest.approx(others.edge_wedge(f, 0.6, 0.7).first().tau_hat)
    assert last(curves.reservoir_basic_curve(passing, 200)) == pytest.approx(others.reservoir_basic(passing, 200).first().tau_hat)
    assert last(curves.reservoir_weighted_curve(passing, 200)) == pytest.approx(others.reservoir_weighted(passing, 200).first().tau_hat)


def test_lossless_until_the_first_conflict(stream):
    pairs, a, f = stream
    k = 4096
    hit = bucketmin.first_conflict(f, k).first().t_conflict
    rows = estimate.estimate_over_time(a, k, impl="md5", lossless=True).where(F.col("t") < hit).collect()
    exact = {r.t: r.tau for r in triangles.counter(triangles.alive(triangles.exact_intervals(f)), out="tau").collect()}
    exact = at_each(exact, len(pairs), 0)
    assert rows and all(r.tau_hat == exact[r.t - 1] for r in rows)


def test_sql_views(spark, sf):
    from tristream.plans import workloads

    workloads.register_views(spark, sf, k=64)
    row = spark.sql("SELECT count(*) n, sum(cast(edge_bucket(64, 2, lo, hi) = bucket AS int)) b, sum(cast(edge_rank(1, lo, hi) = rank AS int)) r FROM sample").first()
    assert row.n == row.b == row.r > 0
    assert spark.sql("SELECT gamma_3(10, 10) g").first().g == 1
    assert spark.sql("SELECT beta_3(1000, 20000) b").first().b == pytest.approx(1.2464e-4, rel=1e-4)
