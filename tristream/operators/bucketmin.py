"""The bucket-min sampler: one edge of least rank per bucket, once or over time."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tristream.functions.hashing import BUCKET_SEED, RANK_SEED, edge_bucket, edge_rank, hash60, level_of
from tristream.functions.probability import FULL
from tristream.operators.edges import canonical_edges
from tristream.operators.prefix import running_sums


def hashed(edges: DataFrame, k: int, seed: int = 0, impl: str = "md5", offset: int = 1) -> DataFrame:
    """Add rank, bucket and level.  Seeds of rank and bucket differ, and move on together with `seed`."""
    lo, hi = F.col("lo"), F.col("hi")
    df = edges.withColumn("rank", edge_rank(lo, hi, RANK_SEED + 2 * seed, impl)).withColumn("bucket", edge_bucket(lo, hi, k, BUCKET_SEED + 2 * seed, impl))
    return df.withColumn("level", level_of(F.col("rank"), offset))


def hashed_for_seeds(edges: DataFrame, k: int, seeds: int, impl: str = "md5", offset: int = 1) -> DataFrame:
    """The same for seeds 0 to seeds - 1 in a `seed` column: one plan, not a loop of jobs."""
    lo, hi = F.col("lo"), F.col("hi")
    df = edges.withColumn("seed", F.explode(F.sequence(F.lit(0), F.lit(seeds - 1))))
    df = df.withColumn("rank", edge_rank(lo, hi, F.col("seed") * 2 + RANK_SEED, impl)).withColumn("bucket", edge_bucket(lo, hi, k, F.col("seed") * 2 + BUCKET_SEED, impl))
    return df.withColumn("level", level_of(F.col("rank"), offset))


def bucket_sample(arrivals: DataFrame, k: int, seed: int = 0, impl: str = "md5") -> DataFrame:
    """(bucket, rank, lo, hi): the sample at the end of the stream, straight from arrivals.

    Repeated arrivals fall into the same bucket with the same rank, so nothing is made distinct
    first; map tasks send at most k rows each.  Ranks are compared with the ends as tie-break.
    """
    e = hashed(canonical_edges(arrivals), k, seed, impl)
    low = e.groupBy("bucket").agg(F.min("rank").alias("rank"), F.min_by("lo", "rank").alias("lo"), F.min_by("hi", "rank").alias("hi"))
    return low.select("bucket", "rank", "lo", "hi")


def with_labels(sample: DataFrame, arrivals: DataFrame) -> DataFrame:
    """Add each sampled edge's label, from a pass over arrivals that keeps those of sampled edges.

    An edge in the sample has been there since its first arrival, so this is the label it was given meanwhile.
    """
    e = canonical_edges(arrivals).join(sample.select("lo", "hi"), ["lo", "hi"], "left_semi")
    return sample.join(e.groupBy("lo", "hi").agg(F.bit_or("dir_bit").alias("label")), ["lo", "hi"])


def bucket_timeline(facts: DataFrame, k: int, seed: int = 0, impl: str = "md5", offset: int = 1) -> DataFrame:
    """Records over time: (bucket, lo, hi, rank, prev_rank, level, prev_level, t_in, t_out, ...).

    An edge enters at its first arrival if no edge before it in its bucket has a lower rank, and leaves when
    the bucket's next record enters.
    """
    return timeline_of(hashed(facts, k, seed, impl, offset), offset=offset)


def arrival_timeline(arrivals: DataFrame, k: int, seed: int = 0, impl: str = "xx64", offset: int = 1, directions: bool = False) -> DataFrame:
    """The timeline straight from arrivals, without making edges distinct.

    A repeat has its edge's rank, which is never below the least so far, so the test for records needs no first arrivals.
    Tasks pass on only what can be a record (`thinned`); with `directions`, t_fwd and t_bwd come from a second pass over the arrivals
    of edges that ever were in the sample.
    """
    few = thinned(arrivals, k, seed, impl)
    records = timeline_of(few.withColumn("level", level_of(F.col("rank"), offset)), offset=offset)
    if not directions:
        return records
    e = canonical_edges(arrivals).join(records.select("lo", "hi"), ["lo", "hi"], "left_semi")
    first = lambda bit: F.min(F.when(F.col("dir_bit") == bit, F.col("t")))
    return records.join(e.groupBy("lo", "hi").agg(first(1).alias("t_fwd"), first(2).alias("t_bwd")), ["lo", "hi"])


def timeline_of(h: DataFrame, by: tuple = (), offset: int = 1) -> DataFrame:
    """The same from hashed edges (by..., t_first, lo, hi, rank, bucket, level), with t_fwd and t_bwd if they have these."""
    keys = [*by, "bucket"]
    w = Window.partitionBy(*keys).orderBy("t_first", "lo", "hi")
    h = h.withColumn("prev_rank", F.min("rank").over(w.rowsBetween(Window.unboundedPreceding, -1)))
    records = h.where("prev_rank IS NULL OR rank < prev_rank")
    records = records.withColumn("t_out", F.lead("t_first").over(w))
    prev_level = F.when(F.col("prev_rank").isNull(), 0).otherwise(level_of(F.col("prev_rank"), offset))
    both = [c for c in ("t_fwd", "t_bwd") if c in h.columns]
    return records.select(*keys, "lo", "hi", "rank", "prev_rank", "level", prev_level.alias("prev_level"), F.col("t_first").alias("t_in"), "t_out", *both)


def thinned(arrivals: DataFrame, k: int, seed: int = 0, impl: str = "xx64", rows: int = 0) -> DataFrame:
    """(t_first, lo, hi, rank, bucket) of the arrivals that can be records of their bucket: a superset of the records.

    Each task keeps the least rank so far of every bucket (16 bytes a bucket) and drops what comes after one that is no greater;
    about k ln(edges / k) rows a task stay, so the shuffle by bucket does not carry the stream.  Rows are taken `rows`
    at a time; partitions need not be in order of t.
    """
    h = hashed(canonical_edges(arrivals), k, seed, impl).select(F.col("t").alias("t_first"), "lo", "hi", "rank", "bucket")
    step, passing = rows or max(2048, k // 4), _test_of_rows()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        least, since = np.full(k, np.iinfo(np.int64).max), np.zeros(k, np.int64)
        for batch in batches:
            t, rank, bucket = (batch.column(i).to_numpy() for i in (0, 3, 4))
            yield batch.filter(pa.array(passing(least, since, bucket, rank, t, step)))

    return h.mapInArrow(run, h.schema)


def _test_of_rows():
    """The test of rows that both thinning passes use; a nested function, so that it goes to the workers by value, as theirs do."""

    def passing(least: np.ndarray, since: np.ndarray, bucket: np.ndarray, rank: np.ndarray, t: np.ndarray, step: int) -> np.ndarray:
        """Which rows can be records, `step` rows at a time; least and since, by bucket, are brought up to date."""
        keep = np.ones(len(t), bool)
        for at in range(0, len(t), step):
            some = slice(at, at + step)
            b, r, when = bucket[some], rank[some], t[some]
            stay = ~((least[b] <= r) & (since[b] < when))
            keep[some] = stay
            at_low = np.flatnonzero(stay & (r < least[b]))
            if len(at_low):
                at_low = at_low[np.lexsort((when[at_low], r[at_low], b[at_low]))]
                of = b[at_low]
                first = at_low[np.append(True, of[1:] != of[:-1])]
                least[b[first]], since[b[first]] = r[first], when[first]
        return keep

    return passing


def thinned_for_seeds(edges: DataFrame, ks: tuple[int, ...], seeds: int, impl: str = "md5") -> DataFrame:
    """(k, seed, t_first, lo, hi, rank, bucket) of the edges (t_first, lo, hi) that can be records, for several k and seeds 0 to seeds - 1.

    As `thinned`, from one pass over the edges: hashes do not depend on k, and no edge is copied for a seed before it is known to stay.
    Each core sorts its share by time, without which about half of the rows would stay.
    """
    e = edges.select("t_first", "lo", "hi").coalesce(edges.sparkSession.sparkContext.defaultParallelism).sortWithinPartitions("t_first")
    lo, hi = F.col("lo"), F.col("hi")
    h = e.select("t_first", "lo", "hi", *[F.array(*[hash60(lo, hi, seed=first + 2 * i, impl=impl) for i in range(seeds)]) for first in (RANK_SEED, BUCKET_SEED)])
    passing = _test_of_rows()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        state = {(k, i): (np.full(k, np.iinfo(np.int64).max), np.zeros(k, np.int64)) for k in ks for i in range(seeds)}
        for batch in batches:
            t, lo, hi = (batch.column(i).to_numpy() for i in range(3))
            ranks, places = (np.ascontiguousarray(batch.column(i).flatten().to_numpy().reshape(-1, seeds).T) for i in (3, 4))
            for (k, i), (least, since) in state.items():
                rank, bucket = ranks[i], places[i] % k
                at = np.flatnonzero(passing(least, since, bucket, rank, t, max(2048, k // 4)))
                if len(at):
                    columns = [np.full(len(at), k, np.int32), np.full(len(at), i, np.int32), t[at], lo[at], hi[at], rank[at], bucket[at].astype(np.int32)]
                    yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], ["k", "seed", "t_first", "lo", "hi", "rank", "bucket"])

    return h.mapInArrow(run, "k int, seed int, t_first long, lo long, hi long, rank long, bucket int")


def timelines_for_seeds(edges: DataFrame, ks: tuple[int, ...], seeds: int, impl: str = "md5") -> DataFrame:
    """(k, seed, ...): `bucket_timeline` of every k and seed."""
    few = thinned_for_seeds(edges, ks, seeds, impl)
    return timeline_of(few.withColumn("level", level_of(F.col("rank"))), ("k", "seed"))


def with_levels(timeline: DataFrame, offset: int) -> DataFrame:
    """The timeline with levels by another offset."""
    before = F.when(F.col("prev_rank").isNull(), 0).otherwise(level_of(F.col("prev_rank"), offset))
    return timeline.withColumns({"level": level_of(F.col("rank"), offset), "prev_level": before})


def merge_samples(a: DataFrame, b: DataFrame) -> DataFrame:
    """The sample of both streams together, from their samples with the same k and seed."""
    u = a.select("bucket", "rank", "lo", "hi").union(b.select("bucket", "rank", "lo", "hi"))
    low = u.groupBy("bucket").agg(F.min("rank").alias("rank"), F.min_by("lo", "rank").alias("lo"), F.min_by("hi", "rank").alias("hi"))
    return low.select("bucket", "rank", "lo", "hi")


def nonempty_timeline(timeline: DataFrame, by: tuple = ()) -> DataFrame:
    """(by..., t, nonempty) after each first fill of a bucket."""
    fills = timeline.where("prev_rank IS NULL").select(*by, F.col("t_in").alias("t"), F.lit(1).alias("one"))
    return running_sums(fills, "t", {"nonempty": "one"}, by).select(*by, "t", F.col("nonempty").cast("long").alias("nonempty"))


def first_conflict(facts: DataFrame, k: int, seed: int = 0, impl: str = "md5") -> DataFrame:
    """One row `t_conflict`: when an edge first finds its bucket taken; null if none ever does.

    Until then every distinct edge is in the sample, so the count in the sample is exact.
    """
    w = Window.partitionBy("bucket").orderBy("t_first")
    second = hashed(facts, k, seed, impl).select("t_first", F.row_number().over(w).alias("i")).where("i = 2")
    return second.agg(F.min("t_first").alias("t_conflict"))


def operation_counts(facts: DataFrame, timeline: DataFrame) -> DataFrame:
    """One row: arrivals, first arrivals, insertions, evictions, level rises and label upgrades of sampled edges."""
    arrivals = facts.agg(F.coalesce(F.sum("multiplicity"), F.lit(0)).alias("arrivals"), F.count("*").alias("first_arrivals"))
    upgrade = F.greatest("t_fwd", "t_bwd")
    both = F.col("t_fwd").isNotNull() & F.col("t_bwd").isNotNull()
    ops = timeline.agg(
        F.count("*").alias("insertions"),
        F.count("t_out").alias("evictions"),
        F.count_if(F.col("level") > F.col("prev_level")).alias("level_rises"),
        F.count_if(both & (F.col("t_out").isNull() | (upgrade < F.col("t_out")))).alias("relabels"),
    )
    return arrivals.crossJoin(ops)


def with_expected_insertions(counts: DataFrame, k: int) -> DataFrame:
    """Add expected_insertions to a row with first_arrivals; its terms are FULL * k rows of a range, and a logarithm for the rest."""
    n = F.col("first_arrivals")
    near, q = FULL * k, 1 - 1 / k
    terms = counts.sparkSession.range(1, near + 1).select("id", (F.lit(float(k)) / F.col("id") * (1 - F.pow(F.lit(q), F.col("id")))).alias("x"))
    direct = terms.join(F.broadcast(counts.select(n)), F.col("id") <= n).agg(F.coalesce(F.sum("x"), F.lit(0.0)).alias("direct"))
    tail = lambda x: F.log(x) + 1 / (2 * x) - 1 / (12 * x * x)
    rest = F.when(n > near, k * (tail(n.cast("double")) - tail(F.lit(float(near))))).otherwise(0.0)
    return counts.crossJoin(direct).withColumn("expected_insertions", F.col("direct") + rest).drop("direct")
