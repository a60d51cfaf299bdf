"""Worked examples, closed forms and edge cases."""

import random
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from tests import replay
from tristream.functions import probability as pr
from tristream.functions.classify import classify_triangle
from tristream.functions.hashing import hash60, level_of
from tristream.operators import bucketmin, edges, estimate, triangles
from tristream.sources import streams


def value(spark, column):
    return spark.range(1).select(column.alias("x")).first().x


def test_hash_and_level(spark):
    assert value(spark, hash60(F.lit(3), F.lit(9), seed=7)) == 315471864229842369
    assert value(spark, level_of(F.lit(315471864229842369).cast("long"))) == 60 - 59 + 1
    assert value(spark, level_of(F.lit(0).cast("long"))) == 61
    assert 0 <= value(spark, hash60(F.lit(3), F.lit(9), seed=7, impl="xx64")) < 1 << 60


def test_twelve_arrivals_of_ten_edges(spark, arrivals):
    ten = [(i, i + 20) for i in range(10)]
    pairs = [ten[0], *ten[1:4], ten[0], *ten[4:9], ten[0], ten[9]]
    assert len(pairs) == 12
    want = {b: s for b, s in replay.bucket_min(pairs, 5)[1].items()}
    for order in (pairs, pairs[::-1], random.Random(1).sample(pairs, 12)):
        got = {r.bucket: (r["rank"], r.lo, r.hi) for r in bucketmin.bucket_sample(arrivals(order), 5).collect()}
        assert got == want and len(got) <= 5


def test_parallel_edges(spark, arrivals):
    f = edges.edge_facts(arrivals([(1, 2), (1, 2), (1, 3), (2, 3)]))
    assert triangles.count_triangles(f).first().triangles == 1
    assert triangles.multigraph_count(f).first().triangles == 2


def test_label_turns_mutual_once(spark, arrivals):
    f = edges.edge_facts(arrivals([(1, 2), (1, 2), (2, 1), (2, 1)]))
    rows = sorted((r.t, r.label) for r in edges.label_timeline(f).collect())
    assert rows == [(1, 1), (3, 3)]


def test_probabilities(spark):
    assert value(spark, pr.beta(3, 1000, 20000)) == pytest.approx(1.2464e-4, rel=1e-4)
    assert value(spark, pr.alpha3(500, 20000)) == pytest.approx(1.5534e-5, rel=1e-4)
    assert value(spark, pr.alpha3(333, 20000)) == pytest.approx(4.5749e-6, rel=1e-4)
    assert value(spark, pr.gamma(3, 9000, 50000)) == pytest.approx(9000 * 8999 * 8998 / (50000 * 49999 * 49998))
    assert value(spark, pr.gamma(3, 77, 77)) == 1
    assert pr.distinct_tail_bound(0.01, 1e6) == pytest.approx(1 / 144.26)
    # one edge is kept as often as there are non-empty buckets
    assert value(spark, pr.beta(1, 100, 300)) * 300 == pytest.approx(100 * (1 - (1 - 1 / 100) ** 300))


def test_all_label_combinations(spark):
    rows = spark.sql("SELECT a.id ab, b.id ac, c.id bc FROM range(1, 4) a, range(1, 4) b, range(1, 4) c")
    got = [(r.ab, r.ac, r.bc, r.k) for r in rows.withColumn("k", classify_triangle(F.col("ab"), F.col("ac"), F.col("bc"))).collect()]
    assert len(got) == 27 and all(k == replay.class_of(ab, ac, bc) for ab, ac, bc, k in got)
    sizes = [sum(k == i for *_, k in got) for i in range(1, 8)]
    assert sizes == [2, 6, 3, 6, 3, 6, 1]


@pytest.mark.parametrize(
    "pairs,n",
    [
        ([], 0),
        ([(1, 2)], 0),
        ([(1, 1), (2, 2)], 0),
        ([(None, 2), (2, None), (1, 2), (2, 3), (1, 3)], 1),
        ([(1 << 33, 1), (1, 1 << 40), (1 << 40, 1 << 33)], 1),
        (list(combinations(range(9), 2)), 84),
        ([(a, b + 10) for a in range(5) for b in range(5)], 0),
    ],
)
def test_edge_cases(spark, arrivals, pairs, n):
    a = arrivals(pairs)
    assert triangles.count_triangles(edges.edge_facts(a)).first().triangles == n
    for k in (1, 3, 4096):
        row = estimate.estimate_final(a, k, impl="md5").first()
        assert row.phi <= n and row.tau_hat >= 0
        if k == 4096 and row.phi == n and n:
            assert row.tau_hat == pytest.approx(n, rel=0.2)
    assert estimate.estimate_over_time(a, 8, impl="md5").count() >= 0
    assert {r.triangles for r in triangles.class_counts(edges.edge_facts(a)).collect()} >= {0}


def test_k_of_one_holds_one_edge(spark, arrivals):
    assert bucketmin.bucket_sample(arrivals([(1, 2), (2, 3), (1, 3)]), 1).count() == 1


def test_stream_sizes(spark, sf):
    from tristream.operators.edges import edge_facts

    for name, n, distinct, tri in (("event", 999, 105, 455), ("supp", 10324, 45, 120), ("part", 10324, 7954, 90511)):
        a = streams.BUILDERS[name](spark, sf)
        f = edge_facts(a)
        assert (a.count(), f.count(), triangles.count_triangles(f).first().triangles) == (n, distinct, tri)
