"""Connected components of a link table by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tristream.llm.common import cut


def _stars(edges: DataFrame, node: str, other: str, smaller_only: bool) -> DataFrame:
    """Hang the neighbours of every node on the least node of its neighbourhood.

    Aggregate and join rather than collect neighbours: a hub with a third of
    all links is pre-aggregated by map tasks and its join can be split.
    """
    least = edges.groupBy(node).agg(F.min(other).alias("low"))
    least = least.select(node, F.least(F.col(node), F.col("low")).alias("low"))
    hung = edges.join(least, node).select(F.col(other).alias("u"), F.col("low").alias("v"))
    if smaller_only:
        hung = hung.union(least.select(F.col(node).alias("u"), F.col("low").alias("v")))
    return hung.where("u <> v").distinct()


def connected_components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, component) for every node that has a link; component is its least reachable node.

    Nulls and self links carry no connection and are left out; an empty table
    gives an empty result.  Each round is written to the shared folder.
    """
    e = edges.select(
        F.greatest(a, b).cast("long").alias("u"), F.least(a, b).cast("long").alias("v")
    ).where(f"{a} IS NOT NULL AND {b} IS NOT NULL AND {a} <> {b}")
    e = cut(e.distinct())
    before = None
    while True:
        both = e.union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        # neighbours above a node move to the least of its neighbourhood
        least = both.groupBy("u").agg(F.min("v").alias("low"))
        least = least.select("u", F.least("u", "low").alias("low"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("low").alias("v"))
        large = large.where("u <> v").distinct()
        e = cut(_stars(large, "u", "v", smaller_only=True))
        after = e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if after == before or not after[0]:
            break
        before = after
    nodes = e.select(F.col("u").alias("node"), F.col("v").alias("component"))
    roots = e.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
    return nodes.union(roots)
