"""Bloom de-duplication, reservoirs, fixed-probability hashing, edge-then-wedge, and k-min sketches."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tristream.functions.hashing import RANK_SEED, edge_rank, hash60, threshold
from tristream.operators.baselines.bottomk import lifetimes, reservoir_items
from tristream.operators.edges import canonical_edges
from tristream.operators.prefix import numbered
from tristream.operators.triangles import count_triangles

BLOOM_SEED, COIN_SEED, WEDGE_SEED, KMIN_SEED = 101, 61, 71, 201


# --- Bloom filter ------------------------------------------------------------


def bloom_first_arrivals(facts: DataFrame, bits: int, hashes: int, impl: str = "md5") -> DataFrame:
    """Facts of the edges whose first arrival passes a Bloom filter of `bits`.

    A bit is set at the earliest first arrival of an edge that hashes to it.  An edge is taken for a repeat if all its bits
    were set before it came; it sets none then, so counting its bits as well changes nothing.
    """
    places = F.array_distinct(F.array(*[F.pmod(hash60(F.col("lo"), F.col("hi"), seed=BLOOM_SEED + j, impl=impl), F.lit(bits)) for j in range(hashes)]))
    marks = facts.select("lo", "hi", "t_first", F.explode(places).alias("bit"))
    set_at = marks.groupBy("bit").agg(F.min("t_first").alias("set_at"))
    rejected = marks.join(set_at, "bit").groupBy("lo", "hi").agg(F.bool_and(F.col("set_at") < F.col("t_first")).alias("rejected"))
    return facts.join(rejected.where("NOT rejected"), ["lo", "hi"], "left_semi")


def passing_arrivals(arrivals: DataFrame, facts: DataFrame, dedup: str = "perfect", bits: int = 1 << 16, hashes: int = 3) -> DataFrame:
    """(s, t, lo, hi): what a duplicate-blind sampler sees, numbered anew; dedup is none, perfect or bloom."""
    if dedup == "none":
        rows = canonical_edges(arrivals).select("t", "lo", "hi")
    else:
        some = facts if dedup == "perfect" else bloom_first_arrivals(facts, bits, hashes)
        rows = some.select(F.col("t_first").alias("t"), "lo", "hi")
    return numbered(rows, F.floor(F.col("t") / (1 << 16)), [F.col("t")], "s").select("s", "t", "lo", "hi")


# --- reservoirs -----------------------------------------------------------------


def reservoir_basic(passing: DataFrame, k: int, seed: int = 0, impl: str = "md5") -> DataFrame:
    """One row (phi, seen, tau_hat): a uniform sample of k of the arrivals seen, at the end.

    Copies of one edge in the sample count once.
    """
    sample = reservoir_items(passing, seed, impl).orderBy("rank").limit(k).select("lo", "hi").distinct()
    row = count_triangles(sample).withColumnRenamed("triangles", "phi").crossJoin(passing.agg(F.count("*").alias("seen")))
    s = F.col("seen").cast("double")
    weight = F.greatest(F.lit(1.0), s * (s - 1) * (s - 2) / float(k * (k - 1) * (k - 2)))
    return row.select("phi", "seen", (F.col("phi") * weight).alias("tau_hat"))


def closed_wedges(intervals: DataFrame, arrivals: DataFrame, by: tuple = ()) -> DataFrame:
    """(by..., x, lo, hi, t): wedges of sampled edges alive just before an arrival (lo, hi, t) that closes them."""
    ends = F.array(F.struct(F.col("lo").alias("x"), F.col("hi").alias("y")), F.struct(F.col("hi").alias("x"), F.col("lo").alias("y")))
    adj = intervals.select(*by, F.inline(ends), "t_in", "t_out")
    one = adj.select(*by, "x", F.col("y").alias("lo"), F.col("t_in").alias("i1"), F.col("t_out").alias("o1"))
    two = adj.select(*by, "x", F.col("y").alias("hi"), F.col("t_in").alias("i2"), F.col("t_out").alias("o2"))
    wedges = one.join(two, [*by, "x"]).where("lo < hi").select(*by, "x", "lo", "hi", F.greatest("i1", "i2").alias("start"), F.least("o1", "o2").alias("stop"))
    wedges = wedges.where("stop IS NULL OR start < stop")
    return wedges.join(arrivals, ["lo", "hi"]).where("start < t AND (stop IS NULL OR t <= stop)")


def reservoir_weighted(passing: DataFrame, k: int, seed: int = 0, impl: str = "md5") -> DataFrame:
    """One row (closed, tau_hat): each arrival counts the wedges it closes, weighed by the chance that both edges are kept."""
    passing = passing.select("s", "lo", "hi")
    items = reservoir_items(passing, seed, impl).withColumnRenamed("s", "t")
    kept = lifetimes(items, k).select("lo", "hi", F.col("t").alias("t_in"), "t_out")
    hits = closed_wedges(kept, passing.withColumnRenamed("s", "t"))
    t = F.col("t").cast("double")
    weight = F.greatest(F.lit(1.0), (t - 1) * (t - 2) / float(k * (k - 1)))
    return hits.agg(F.count("*").alias("closed"), F.coalesce(F.sum(weight), F.lit(0.0)).alias("tau_hat"))


# --- fixed probability -------------------------------------------------------------


def fixed_p_arrivals(arrivals: DataFrame, p: float, seed: int = 0) -> DataFrame:
    """A coin for every arrival: the sample grows with the stream and repeats raise an edge's chance.

    One row (kept, distinct_kept, phi, tau_hat).
    """
    kept = canonical_edges(arrivals).where(hash60(F.col("t"), seed=COIN_SEED + 10 + seed) < threshold(p))
    edges = kept.select("lo", "hi").distinct()
    row = count_triangles(edges).withColumnRenamed("triangles", "phi").crossJoin(kept.agg(F.count("*").alias("kept"))).crossJoin(edges.agg(F.count("*").alias("distinct_kept")))
    return row.select("kept", "distinct_kept", "phi", (F.col("phi") / p**3).alias("tau_hat"))


def fixed_p_sample(facts: DataFrame, p: float, seed: int = 0, impl: str = "md5") -> DataFrame:
    """Distinct edges of rank below p: the predicate stands right above the scan."""
    return facts.where(edge_rank(F.col("lo"), F.col("hi"), RANK_SEED + 2 * seed, impl) < threshold(p))


def fixed_p_hash(facts: DataFrame, p: float, seed: int = 0, impl: str = "md5") -> DataFrame:
    """One row (kept, phi, tau_hat): phi / p^3."""
    s = fixed_p_sample(facts, p, seed, impl)
    row = count_triangles(s).withColumnRenamed("triangles", "phi").crossJoin(s.agg(F.count("*").alias("kept")))
    return row.select("kept", "phi", (F.col("phi") / p**3).alias("tau_hat"))


def fixed_p_improved(passing: DataFrame, p: float, seed: int = 0, impl: str = "md5") -> DataFrame:
    """One row (closed, tau_hat): each new edge counts the sampled wedges it closes, over p^2, before a coin decides on itself."""
    arrivals = passing.select(F.col("s").alias("t"), "lo", "hi")
    kept = arrivals.where(hash60(F.col("lo"), F.col("hi"), seed=COIN_SEED + seed, impl=impl) < threshold(p))
    hits = closed_wedges(kept.select("lo", "hi", F.col("t").alias("t_in"), F.lit(None).cast("long").alias("t_out")), arrivals)
    return hits.agg(F.count("*").alias("closed"), (F.count("*") / p**2).alias("tau_hat"))


# --- edge-then-wedge ------------------------------------------------------------------


def _wedge_hash(center: Column, lo: Column, hi: Column, seed: int, impl: str) -> Column:
    return hash60(center, lo, hi, seed=WEDGE_SEED + seed, impl=impl)


def sampled_wedges(facts: DataFrame, alpha: float, beta: float, seed: int = 0, impl: str = "md5") -> DataFrame:
    """(x, lo, hi, start): wedges at x of edges kept with chance alpha, kept with chance beta, from when both edges are there."""
    kept = facts.where(edge_rank(F.col("lo"), F.col("hi"), RANK_SEED + 2 * seed, impl) < threshold(alpha))
    ends = F.array(F.struct(F.col("lo").alias("x"), F.col("hi").alias("y")), F.struct(F.col("hi").alias("x"), F.col("lo").alias("y")))
    adj = kept.select(F.inline(ends), "t_first")
    one = adj.select("x", F.col("y").alias("lo"), F.col("t_first").alias("t1"))
    two = adj.select("x", F.col("y").alias("hi"), F.col("t_first").alias("t2"))
    wedges = one.join(two, "x").where("lo < hi").select("x", "lo", "hi", F.greatest("t1", "t2").alias("start"))
    return wedges.where(_wedge_hash(F.col("x"), F.col("lo"), F.col("hi"), seed, impl) < threshold(beta))


def edge_wedge(facts: DataFrame, alpha: float, beta: float, closure: str = "first_arrival", seed: int = 0, impl: str = "md5") -> DataFrame:
    """One row (edges, wedges, closed, tau_hat) of the two-stage sampler.

    first_arrival: a wedge counts if its closing edge's first arrival comes last, which one of a triangle's three
    wedges does.  any_later: any later arrival of the closing edge counts, so repeats count too many.
    """
    wedges = sampled_wedges(facts, alpha, beta, seed, impl)
    last = {"first_arrival": "t_first", "any_later": "t_last"}[closure]
    closing = facts.select("lo", "hi", F.col(last).alias("closer"))
    closed = wedges.join(closing, ["lo", "hi"]).where("closer > start")
    kept = facts.where(edge_rank(F.col("lo"), F.col("hi"), RANK_SEED + 2 * seed, impl) < threshold(alpha))
    row = kept.agg(F.count("*").alias("edges")).crossJoin(wedges.agg(F.count("*").alias("wedges"))).crossJoin(closed.agg(F.count("*").alias("closed")))
    return row.select("edges", "wedges", "closed", (F.col("closed") / (alpha * alpha * beta)).alias("tau_hat"))


def wedge_sampling_static(facts: DataFrame, beta: float, seed: int = 0, impl: str = "md5") -> DataFrame:
    """One row (wedges, closed, tau_hat) on a stored table: closed share of hashed wedges times all wedges, over 3."""
    wedges = sampled_wedges(facts, 1.0, beta, seed, impl)
    closed = wedges.join(facts.select("lo", "hi"), ["lo", "hi"], "left_semi")
    deg = facts.select(F.explode(F.array("lo", "hi")).alias("node")).groupBy("node").agg(F.count("*").alias("d"))
    total = deg.agg(F.sum(F.expr("d * (d - 1) div 2")).cast("double").alias("total"))
    row = wedges.agg(F.count("*").alias("wedges")).crossJoin(closed.agg(F.count("*").alias("closed"))).crossJoin(total)
    return row.select("wedges", "closed", F.when(F.col("wedges") > 0, F.col("closed") / F.col("wedges") * F.col("total") / 3).otherwise(0.0).alias("tau_hat"))


# --- other sketches ----------------------------------------------------------------------


def kmin_sample(facts: DataFrame, k: int, impl: str = "md5") -> DataFrame:
    """(i, rank, lo, hi): for each of k independent ranks the least edge; k hashes an edge, so for small k."""
    e = facts.select("lo", "hi", F.explode(F.sequence(F.lit(0), F.lit(k - 1))).alias("i"))
    e = e.withColumn("rank", hash60(F.col("lo"), F.col("hi"), seed=F.col("i") + KMIN_SEED, impl=impl))
    return e.groupBy("i").agg(F.min("rank").alias("rank"), F.min_by("lo", "rank").alias("lo"), F.min_by("hi", "rank").alias("hi"))


def jaccard_from_samples(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row (agreeing, filled, jaccard): buckets with one and the same edge over buckets that either fills."""
    both = a.select("bucket", F.col("rank").alias("r1")).join(b.select("bucket", F.col("rank").alias("r2")), "bucket", "full_outer")
    agg = both.agg(F.count_if(F.col("r1") == F.col("r2")).alias("agreeing"), F.count("*").alias("filled"))
    return agg.select("agreeing", "filled", F.round(F.col("agreeing") / F.nullif(F.col("filled"), F.lit(0)), 6).alias("jaccard"))
