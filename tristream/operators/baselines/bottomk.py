"""Bottom-k: the k distinct edges of least rank, kept in a heap."""

from __future__ import annotations

import heapq

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tristream.functions.hashing import RANK_SEED, edge_rank
from tristream.functions.probability import alpha3
from tristream.operators.edges import canonical_edges
from tristream.operators.prefix import STEP, filled_forward, numbered, running_sums, with_next
from tristream.operators.triangles import alive, count_triangles, counter
from tristream.sources.tables import settled

CHUNK = 1 << 16
RESERVOIR_SEED = 51


def ranked(edges: DataFrame, seed: int = 0, impl: str = "md5") -> DataFrame:
    return edges.withColumn("rank", edge_rank(F.col("lo"), F.col("hi"), RANK_SEED + 2 * seed, impl))


def bottom_k_sample(arrivals: DataFrame, k: int, seed: int = 0, impl: str = "md5") -> DataFrame:
    """(rank, lo, hi): the k distinct edges of least rank; each task keeps its own k."""
    e = canonical_edges(arrivals).select("lo", "hi").distinct()
    return ranked(e, seed, impl).orderBy("rank", "lo", "hi").limit(k).select("rank", "lo", "hi")


def thresholds(items: DataFrame, k: int, chunk: int = CHUNK, by: tuple = ()) -> DataFrame:
    """(by..., _span, _start): for spans of time that double in length, a rank that no item of the span at or above it can enter with.

    Ranks are counted by bins of 1/64 of a power of two; the upper end of the bin that holds the k-th least rank before
    a span is such a rank.  There are at most 64 spans and 64 * 64 bins, so the table is as small at any size.
    """
    bin_of = F.floor(F.log2(F.col("rank").cast("double") + 1) * 64).cast("int")
    counts = items.groupBy(*by, _span(chunk).alias("_span"), bin_of.alias("bin")).agg(F.count("*").alias("n"))
    spans = counts.select(F.col("_span").alias("_of")).distinct()
    before = counts.join(F.broadcast(spans), F.col("_span") < F.col("_of")).groupBy(*by, "_of", "bin").agg(F.sum("n").alias("n"))
    upto = F.sum("n").over(Window.partitionBy(*by, "_of").orderBy("bin"))
    full = before.withColumn("upto", upto).where(F.col("upto") >= k).groupBy(*by, "_of").agg(F.min("bin").alias("bin"))
    return full.select(*by, F.col("_of").alias("_span"), F.ceil(F.pow(F.lit(2.0), (F.col("bin") + 1) / 64.0) + 1).cast("long").alias("_start"))


def _span(chunk: int):
    return F.ceil(F.log2(F.greatest(F.lit(1.0), F.col("t") / chunk))).cast("int")


def lifetimes(items: DataFrame, k: int, chunk: int = CHUNK, by: tuple = ()) -> DataFrame:
    """Within `by`, add t_out to items (t, rank, ...) and keep those that ever enter: an item leaves when the k-th lower rank arrives.

    Items that `thresholds` rules out go first.  The about k log2(n / k) that are left, and the first `chunk`, go through a heap
    in order, in one task for each group of `by`: a heap is sequential.
    """
    starts = F.broadcast(thresholds(items, k, chunk, by))
    some = items.withColumn("_span", _span(chunk)).join(starts, [*by, "_span"], "left").where("_start IS NULL OR rank < _start").drop("_span", "_start")

    def fold(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.drop(columns=[c for c in pdf if c == "_all"]).sort_values("t", ignore_index=True)
        t, rank = pdf["t"].to_numpy(), pdf["rank"].to_numpy()
        ends = np.full(len(pdf), -1, np.int64)
        entered = np.zeros(len(pdf), bool)
        heap: list = []
        for i in range(len(pdf)):
            if len(heap) < k:
                heapq.heappush(heap, (-rank[i], i))
                entered[i] = True
            elif rank[i] < -heap[0][0]:
                _, gone = heapq.heapreplace(heap, (-rank[i], i))
                ends[gone], entered[i] = t[i], True
        pdf["t_out"] = pd.array(np.where(ends < 0, 0, ends), dtype="Int64")
        pdf.loc[ends < 0, "t_out"] = pd.NA
        return pdf[entered]

    fields = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in some.schema.fields)
    groups = some.groupBy(*by) if by else some.withColumn("_all", F.lit(0)).groupBy("_all")
    return groups.applyInPandas(fold, f"{fields}, t_out long")


def bottom_k_timeline(facts: DataFrame, k: int, seed: int = 0, impl: str = "md5") -> DataFrame:
    """(lo, hi, rank, t_in, t_out, t_fwd, t_bwd): sampled edges with their lifetimes."""
    items = ranked(facts, seed, impl).select("lo", "hi", "rank", "t_fwd", "t_bwd", F.col("t_first").alias("t"))
    return lifetimes(items, k).withColumnRenamed("t", "t_in")


def kth_rank_curve(timeline: DataFrame, k: int, by: tuple = ()) -> DataFrame:
    """(by..., t, n_hat): (k - 1) / r_k after each change of a full sample; the number of edges before that.

    The k-th least rank at a time is the greatest rank alive; it falls only when an edge leaves, and then
    to the greatest of those that stay: the next rank below among all that ever leave or stay.
    """
    leaving = timeline.where("t_out IS NOT NULL").select(*by, F.col("t_out").alias("t"), "rank")
    staying = timeline.where("t_out IS NULL").groupBy(*by).agg(F.max("rank").alias("top"))
    # edges leave in falling order of rank, so the next to leave is the greatest alive
    after = with_next(leaving, F.floor(F.col("t") / STEP), [F.col("t")], "rank", "next", by)
    after = (after.join(staying, list(by)) if by else after.crossJoin(staying)).withColumn("kth", F.coalesce("next", "top"))
    entered = running_sums(timeline.select(*by, "t_in", "rank", F.lit(1).alias("one")), "t_in", {"n": "one"}, by).where(F.col("n") <= k)
    fill = entered.groupBy(*by).agg(F.max("t_in").alias("t"), F.count("*").alias("c"), F.max("rank").alias("kth")).where(F.col("c") == k)
    full = F.lit(float(k - 1) * float(1 << 60)) / F.col("kth")
    curve = after.select(*by, "t", full.alias("n_hat")).union(fill.select(*by, "t", full.alias("n_hat")))
    return curve.union(entered.where(F.col("n") < k).select(*by, F.col("t_in").alias("t"), F.col("n").cast("double").alias("n_hat")))


def bottom_k_curve(facts: DataFrame, k: int, seed: int = 0, impl: str = "md5") -> DataFrame:
    """(t, phi, n_hat, tau_hat) after each change; the timeline is computed once, by an action."""
    return curve_of(settled(bottom_k_timeline(facts, k, seed, impl)), k)


def curve_of(timeline: DataFrame, k: int, by: tuple = ()) -> DataFrame:
    """The same, by groups, from a timeline."""
    phi = counter(alive(timeline, by=by), by)
    points = phi.unionByName(kth_rank_curve(timeline, k, by), allowMissingColumns=True)
    points = points.groupBy(*by, "t").agg(F.max("phi").alias("phi"), F.max("n_hat").alias("n_hat"))
    points = filled_forward(points, "t", ["phi", "n_hat"], by).select(*by, "t", F.coalesce("phi", F.lit(0)).alias("phi"), F.coalesce("n_hat", F.lit(0.0)).alias("n_hat"))
    n = F.greatest(F.col("n_hat"), F.lit(3.0))
    return points.select(*by, "t", "phi", "n_hat", F.when(F.col("phi") > 0, F.col("phi") / alpha3(float(k), n)).otherwise(0.0).alias("tau_hat"))


def bottom_k_final(arrivals: DataFrame, k: int, seed: int = 0, impl: str = "md5") -> DataFrame:
    """One row (phi, n_hat, tau_hat) at the end, from the sample and its own distinct count."""
    from tristream.operators.cardinality import bottom_k_distinct

    sample = bottom_k_sample(arrivals, k, seed, impl)
    row = count_triangles(sample).withColumnRenamed("triangles", "phi").crossJoin(bottom_k_distinct(sample, k))
    n = F.greatest(F.col("n_hat"), F.lit(3.0))
    return row.select("phi", "n_hat", F.when(F.col("phi") > 0, F.col("phi") / alpha3(float(k), n)).otherwise(0.0).alias("tau_hat"))


def bottom_k_blend(curve: DataFrame, decay: float) -> DataFrame:
    """(t, blended): successive estimates blended with weights that fall by `decay`; not among the comparisons.

    blended_i = (1 - decay) * sum over j <= i of decay^(i-j) * tau_j.  Rows are summed within steps of the order; of a step before, only
    its end counts, as what is older than a step weighs less than 1e-15.
    """
    step = 1 + int(np.ceil(np.log(1e-15) / np.log(decay)))
    c = numbered(curve.select("t", "tau_hat"), F.floor(F.col("t") / STEP), [F.col("t")], "i")
    c = c.select("t", "tau_hat", F.expr(f"(i - 1) div {step}").alias("s"), ((F.col("i") - 1) % step).cast("double").alias("p"))
    w = Window.partitionBy("s").orderBy("p")
    rate = F.lit(float(decay))
    c = c.withColumn("own", (1 - rate) * F.pow(rate, F.col("p")) * F.sum(F.col("tau_hat") * F.pow(rate, -F.col("p"))).over(w))
    ends = c.groupBy((F.col("s") + 1).alias("s")).agg(F.max_by("own", "p").alias("end"))
    return c.join(ends, "s", "left").select("t", (F.col("own") + F.pow(rate, F.col("p") + 1) * F.coalesce("end", F.lit(0.0))).alias("blended"))


def reservoir_items(passing: DataFrame, seed: int = 0, impl: str = "md5") -> DataFrame:
    """Arrivals (s, lo, hi) with a random rank of their own: the k least are a uniform reservoir."""
    from tristream.functions.hashing import hash60

    return passing.withColumn("rank", hash60(F.col("s"), seed=RESERVOIR_SEED + seed, impl=impl))

