"""Arrivals to canonical edges and facts about distinct edges."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tristream.functions.classify import BACKWARD, FORWARD, MUTUAL


def canonical_edges(arrivals: DataFrame) -> DataFrame:
    """(t, lo, hi, dir_bit): ends in order, 1 for low to high and 2 for the reverse.

    Self-loops and arrivals without an end are left out; `self_loop_audit` counts them.
    """
    rows = arrivals.where("src <> dst")
    low_first = F.col("src") < F.col("dst")
    return rows.select("t", F.least("src", "dst").alias("lo"), F.greatest("src", "dst").alias("hi"), F.when(low_first, FORWARD).otherwise(BACKWARD).alias("dir_bit"))


def self_loop_audit(arrivals: DataFrame) -> DataFrame:
    """One row: arrivals, self-loops, arrivals without an end."""
    return arrivals.agg(
        F.count("*").alias("arrivals"),
        F.count_if(F.col("src") == F.col("dst")).alias("self_loops"),
        F.count_if(F.col("src").isNull() | F.col("dst").isNull()).alias("null_ends"),
    )


def edge_facts(arrivals: DataFrame) -> DataFrame:
    """Per distinct edge: first and last arrival, first arrival of each direction, label, multiplicity."""
    return canonical_edges(arrivals).groupBy("lo", "hi").agg(
        F.min("t").alias("t_first"),
        F.max("t").alias("t_last"),
        F.min(F.when(F.col("dir_bit") == FORWARD, F.col("t"))).alias("t_fwd"),
        F.min(F.when(F.col("dir_bit") == BACKWARD, F.col("t"))).alias("t_bwd"),
        F.bit_or("dir_bit").alias("label"),
        F.count("*").alias("multiplicity"),
    )


def label_timeline(facts: DataFrame) -> DataFrame:
    """(lo, hi, t, label): each edge's label from its first arrival on, and from its upgrade to mutual on."""
    first = facts.select("lo", "hi", F.col("t_first").alias("t"), F.when(F.col("t_fwd") == F.col("t_first"), FORWARD).otherwise(BACKWARD).alias("label"))
    later = facts.where(f"label = {MUTUAL}").select("lo", "hi", F.greatest("t_fwd", "t_bwd").alias("t"), F.lit(MUTUAL).alias("label"))
    return first.union(later)


def duplication_ratio(arrivals: DataFrame) -> DataFrame:
    """One row: arrivals that are edges, distinct edges, and their ratio."""
    return edge_facts(arrivals).agg(
        F.coalesce(F.sum("multiplicity"), F.lit(0)).alias("arrivals"),
        F.count("*").alias("distinct_edges"),
        F.round(F.sum("multiplicity") / F.count("*"), 6).alias("ratio"),
    )


def degrees(facts: DataFrame) -> DataFrame:
    """(node, degree) over distinct edges."""
    return facts.select(F.explode(F.array("lo", "hi")).alias("node")).groupBy("node").agg(F.count("*").alias("degree"))
