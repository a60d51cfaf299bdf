"""Estimates of the baselines over time: (t, tau_hat) after each change, to set beside the exact curve."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tristream.functions.hashing import RANK_SEED, edge_rank, hash60, threshold
from tristream.operators.baselines.bottomk import RESERVOIR_SEED, lifetimes, reservoir_items
from tristream.operators.baselines.bottomk import curve_of as bottomk_curve_of
from tristream.operators.baselines.others import COIN_SEED, WEDGE_SEED, closed_wedges, fixed_p_sample, sampled_wedges
from tristream.operators.prefix import filled_forward, running_sums
from tristream.operators.triangles import alive, counter
from tristream.sources.tables import settled


def fixed_p_curve(facts: DataFrame, p: float, seed: int = 0, impl: str = "md5") -> DataFrame:
    """phi / p^3: sampled edges never leave."""
    s = fixed_p_sample(facts, p, seed, impl).select("lo", "hi", F.col("t_first").alias("t_in"), F.lit(None).cast("long").alias("t_out"))
    return counter(alive(s)).select("t", (F.col("phi") / p**3).alias("tau_hat"))


def _summed(hits: DataFrame) -> DataFrame:
    """Running total of (t, worth)."""
    steps = hits.groupBy("t").agg(F.sum("worth").alias("worth"))
    return running_sums(steps, "t", {"tau_hat": "worth"}).select("t", F.col("tau_hat").cast("double").alias("tau_hat"))


def _at_arrival(curve: DataFrame, passing: DataFrame) -> DataFrame:
    """A curve over places in the passing stream as one over arrival times."""
    return curve.withColumnRenamed("t", "s").join(passing.select("s", "t"), "s").select("t", "tau_hat")


def fixed_p_improved_curve(passing: DataFrame, p: float, seed: int = 0, impl: str = "md5") -> DataFrame:
    arrivals = passing.select(F.col("s").alias("t"), "lo", "hi")
    kept = arrivals.where(hash60(F.col("lo"), F.col("hi"), seed=COIN_SEED + seed, impl=impl) < threshold(p))
    hits = closed_wedges(kept.select("lo", "hi", F.col("t").alias("t_in"), F.lit(None).cast("long").alias("t_out")), arrivals)
    return _at_arrival(_summed(hits.withColumn("worth", F.lit(1 / p**2))), passing)


def reservoir_lifetimes(passing: DataFrame, k: int, seed: int = 0, impl: str = "md5") -> DataFrame:
    """(lo, hi, t_in, t_out) over places in the passing stream; computed once, by an action."""
    items = reservoir_items(passing.select("s", "lo", "hi"), seed, impl).withColumnRenamed("s", "t")
    return settled(lifetimes(items, k).select("lo", "hi", F.col("t").alias("t_in"), "t_out"))


def reservoir_weighted_curve(passing: DataFrame, k: int, seed: int = 0, impl: str = "md5") -> DataFrame:
    hits = closed_wedges(reservoir_lifetimes(passing, k, seed, impl), passing.select(F.col("s").alias("t"), "lo", "hi"))
    t = F.col("t").cast("double")
    worth = F.greatest(F.lit(1.0), (t - 1) * (t - 2) / float(k * (k - 1)))
    return _at_arrival(_summed(hits.withColumn("worth", worth)), passing)


def reservoir_basic_curve(passing: DataFrame, k: int, seed: int = 0, impl: str = "md5") -> DataFrame:
    """phi times the weight of its place in the stream, which grows with every passing arrival; for de-duplicated streams."""
    phi = counter(alive(reservoir_lifetimes(passing, k, seed, impl))).withColumnRenamed("t", "s")
    points = passing.select("s", "t").join(phi, "s", "left")
    points = filled_forward(points, "s", ["phi"])
    s = F.col("s").cast("double")
    weight = F.greatest(F.lit(1.0), s * (s - 1) * (s - 2) / float(k * (k - 1) * (k - 2)))
    return points.select("t", (F.coalesce("phi", F.lit(0)) * weight).alias("tau_hat"))


def edge_wedge_curve(facts: DataFrame, alpha: float, beta: float, seed: int = 0, impl: str = "md5") -> DataFrame:
    """Closed wedges so far over alpha^2 beta, each at the first arrival of its closing edge."""
    wedges = sampled_wedges(facts, alpha, beta, seed, impl)
    closing = facts.select("lo", "hi", F.col("t_first").alias("t"))
    hits = wedges.join(closing, ["lo", "hi"]).where("t > start")
    return _summed(hits.withColumn("worth", F.lit(1 / (alpha * alpha * beta))))


# --- many seeds in one plan -----------------------------------------------------------


def for_seeds(edges: DataFrame, seeds: int) -> DataFrame:
    return edges.withColumn("seed", F.explode(F.sequence(F.lit(0), F.lit(seeds - 1))))


def bottom_k_seeds(facts: DataFrame, k: int, seeds: int, impl: str = "xx64") -> DataFrame:
    """(seed, t, tau_hat) of bottom-k for seeds 0 to seeds - 1; each seed's heap is one task."""
    e = for_seeds(facts.select("lo", "hi", F.col("t_first").alias("t")), seeds)
    e = e.withColumn("rank", edge_rank(F.col("lo"), F.col("hi"), F.col("seed") * 2 + RANK_SEED, impl))
    timeline = settled(lifetimes(e, k, by=("seed",)).withColumnRenamed("t", "t_in"))
    return bottomk_curve_of(timeline, k, ("seed",)).select("seed", "t", "tau_hat")


def fixed_p_seeds(facts: DataFrame, p: float, seeds: int, impl: str = "xx64") -> DataFrame:
    """(seed, t, tau_hat) of fixed probability."""
    e = for_seeds(facts.select("lo", "hi", F.col("t_first").alias("t_in"), F.lit(None).cast("long").alias("t_out")), seeds)
    e = e.where(edge_rank(F.col("lo"), F.col("hi"), F.col("seed") * 2 + RANK_SEED, impl) < threshold(p))
    return counter(alive(e, by=("seed",)), ("seed",)).select("seed", "t", (F.col("phi") / p**3).alias("tau_hat"))


def edge_wedge_seeds(facts: DataFrame, alpha: float, beta: float, seeds: int, impl: str = "xx64") -> DataFrame:
    """(seed, t, tau_hat) of edge-then-wedge."""
    e = for_seeds(facts.select("lo", "hi", "t_first"), seeds)
    kept = e.where(edge_rank(F.col("lo"), F.col("hi"), F.col("seed") * 2 + RANK_SEED, impl) < threshold(alpha))
    ends = F.array(F.struct(F.col("lo").alias("x"), F.col("hi").alias("y")), F.struct(F.col("hi").alias("x"), F.col("lo").alias("y")))
    adj = kept.select("seed", F.inline(ends), "t_first")
    one = adj.select("seed", "x", F.col("y").alias("lo"), F.col("t_first").alias("t1"))
    two = adj.select("seed", "x", F.col("y").alias("hi"), F.col("t_first").alias("t2"))
    wedges = one.join(two, ["seed", "x"]).where("lo < hi").select("seed", "x", "lo", "hi", F.greatest("t1", "t2").alias("start"))
    wedges = wedges.where(hash60(F.col("x"), F.col("lo"), F.col("hi"), seed=F.col("seed") + WEDGE_SEED, impl=impl) < threshold(beta))
    hits = wedges.join(facts.select("lo", "hi", F.col("t_first").alias("t")), ["lo", "hi"]).where("t > start")
    steps = hits.groupBy("seed", "t").agg(F.count("*").alias("c"))
    return running_sums(steps, "t", {"c_sum": "c"}, ("seed",)).select("seed", "t", (F.col("c_sum") / (alpha * alpha * beta)).alias("tau_hat"))


def guarded_seeds(passing: DataFrame, method: str, size: float, seeds: int, impl: str = "xx64") -> DataFrame:
    """(seed, t, tau_hat) of reservoir_basic, reservoir_weighted (size: edges kept) or fixed_p_improved (size: probability)."""
    arrivals = passing.select(F.col("s").alias("t"), "lo", "hi")
    many = for_seeds(arrivals, seeds)
    by = ("seed",)
    if method == "fixed_p_improved":
        kept = many.where(hash60(F.col("lo"), F.col("hi"), seed=F.col("seed") + COIN_SEED, impl=impl) < threshold(size))
        kept = kept.select("seed", "lo", "hi", F.col("t").alias("t_in"), F.lit(None).cast("long").alias("t_out"))
        hits = closed_wedges(kept, arrivals, by).withColumn("worth", F.lit(1 / size**2))
    else:
        k = int(size)
        items = many.withColumn("rank", hash60(F.col("t"), seed=F.col("seed") + RESERVOIR_SEED, impl=impl))
        kept = settled(lifetimes(items, k, by=by).select("seed", "lo", "hi", F.col("t").alias("t_in"), "t_out"))
        if method == "reservoir_basic":
            phi = counter(alive(kept, by=by), by).withColumnRenamed("t", "s")
            points = for_seeds(passing.select("s", "t"), seeds).join(phi, ["seed", "s"], "left")
            s = F.col("s").cast("double")
            weight = F.greatest(F.lit(1.0), s * (s - 1) * (s - 2) / float(k * (k - 1) * (k - 2)))
            return filled_forward(points, "s", ["phi"], by).select("seed", "t", (F.coalesce("phi", F.lit(0)) * weight).alias("tau_hat"))
        t = F.col("t").cast("double")
        hits = closed_wedges(kept, arrivals, by).withColumn("worth", F.greatest(F.lit(1.0), (t - 1) * (t - 2) / float(k * (k - 1))))
    steps = hits.groupBy("seed", "t").agg(F.sum("worth").alias("worth"))
    curve = running_sums(steps, "t", {"tau_hat": "worth"}, by).select("seed", F.col("t").alias("s"), F.col("tau_hat").cast("double").alias("tau_hat"))
    return curve.join(passing.select("s", "t"), "s").select("seed", "t", "tau_hat")
