"""Equal memory for all methods, from what the edge-then-wedge sampler takes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tristream.functions.hashing import RANK_SEED, edge_rank, hash60, threshold
from tristream.operators.baselines.others import WEDGE_SEED

EDGE_BITS = 64


def edge_wedge_sizes(facts: DataFrame, alpha: float, beta: float, runs: int, impl: str = "md5") -> DataFrame:
    """One row (m1, m2): mean sampled edges and wedges over seeds 0 to runs - 1, all in one plan."""
    e = facts.select("lo", "hi", F.explode(F.sequence(F.lit(0), F.lit(runs - 1))).alias("seed"))
    e = e.where(edge_rank(F.col("lo"), F.col("hi"), F.col("seed") * 2 + RANK_SEED, impl) < threshold(alpha))
    ends = F.array(F.struct(F.col("lo").alias("x"), F.col("hi").alias("y")), F.struct(F.col("hi").alias("x"), F.col("lo").alias("y")))
    adj = e.select("seed", F.inline(ends))
    other = adj.select("seed", "x", F.col("y").alias("hi"))
    w = adj.withColumnRenamed("y", "lo").join(other, ["seed", "x"]).where("lo < hi")
    w = w.where(hash60(F.col("x"), F.col("lo"), F.col("hi"), seed=F.col("seed") + WEDGE_SEED, impl=impl) < threshold(beta))
    return e.agg((F.count("*") / runs).alias("m1")).crossJoin(w.agg((F.count("*") / runs).alias("m2")))


def match_budget(facts: DataFrame, alpha: float, beta: float, bloom_share: float = 0.7, runs: int = 100, impl: str = "md5") -> DataFrame:
    """(method, k, p, bits) under the budget of edge slots that edge-then-wedge takes, m1 + 2 m2.

    Methods that would need more slots than storing all distinct edges are left out.
    """
    b = edge_wedge_sizes(facts, alpha, beta, runs, impl).crossJoin(facts.agg(F.count("*").alias("n")))
    m = (F.col("m1") + 2 * F.col("m2")).alias("m")
    rest = F.col("m") * (1 - bloom_share)
    bits = (F.col("m") * bloom_share * EDGE_BITS).cast("long")
    none_l, none_d = F.lit(None).cast("long"), F.lit(None).cast("double")
    rows = [
        ("edge_wedge", none_l, F.lit(float(alpha)), none_l),
        ("bucket_min", F.col("m").cast("long"), none_d, none_l),
        ("bottom_k_equal_memory", (F.col("m") / 3).cast("long"), none_d, none_l),
        ("bottom_k_same_k", F.col("m").cast("long"), none_d, none_l),
        ("fixed_p_hash", none_l, F.col("m") / F.col("n"), none_l),
        ("fixed_p_improved", none_l, rest / F.col("n"), bits),
        ("reservoir_basic", rest.cast("long"), none_d, bits),
        ("reservoir_weighted", rest.cast("long"), none_d, bits),
    ]
    table = F.array(*[F.struct(F.lit(name).alias("method"), k.alias("k"), F.round(p, 6).alias("p"), x.alias("bits")) for name, k, p, x in rows])
    return b.select(m, "n").where(F.col("m") <= F.col("n")).select(F.inline(table))
