"""Triangles of an edge table, once or as intervals over time, undirected or by class.

Edges are oriented from the end of lower degree to that of higher degree, so no node has more than about
sqrt(2 E) outgoing edges; two outgoing edges of a node make a wedge, and an equi-join closes it.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tristream.functions.classify import BACKWARD, CLASSES, FORWARD, MUTUAL, class_name, classify_triangle
from tristream.operators.prefix import running_sums


def triangles(edges: DataFrame, payload: tuple = (), by: tuple = (), orient: bool = True, alive_together: bool = False) -> DataFrame:
    """(by..., a, b, c, ab, ac, bc) with a < b < c; ab, ac and bc are structs of the edges' `payload`.

    Edges (lo, hi, payload...) are distinct within `by`.  orient=False orders by id, which saves the degree pass but lets a hub
    of low id make a wedge of every two of its edges.  alive_together drops wedges whose sides' lifetimes, t_in and t_out of
    the payload, do not meet, before they are closed.
    """
    by = list(by)
    side = F.struct(*[F.col(c) for c in payload]) if payload else F.struct(F.lit(1).alias("one"))
    e = edges.select(*by, "lo", "hi", side.alias("p"))
    if orient:
        deg = e.select(*by, F.explode(F.array("lo", "hi")).alias("node")).groupBy(*by, "node").agg(F.count("*").alias("d"))
        lo_d = deg.withColumnsRenamed({"node": "lo", "d": "lo_d"})
        hi_d = deg.withColumnsRenamed({"node": "hi", "d": "hi_d"})
        e = e.join(lo_d, [*by, "lo"]).join(hi_d, [*by, "hi"])
        low_first = F.struct("lo_d", "lo") < F.struct("hi_d", "hi")
        ends = [F.when(low_first, F.col(x)).otherwise(F.col(y)).alias(n) for n, x, y in (("u", "lo", "hi"), ("v", "hi", "lo"), ("vd", "hi_d", "lo_d"))]
        e = e.select(*by, *ends, "p")
    else:
        e = e.select(*by, F.col("lo").alias("u"), F.col("hi").alias("v"), F.lit(0).alias("vd"), "p")
    first = e.select(*by, "u", F.col("v").alias("v1"), F.col("vd").alias("d1"), F.col("p").alias("p1"))
    second = e.select(*by, "u", F.col("v").alias("v2"), F.col("vd").alias("d2"), F.col("p").alias("p2"))
    wedges = first.join(second, [*by, "u"]).where(F.struct("d1", "v1") < F.struct("d2", "v2"))
    if alive_together:
        end = F.least("p1.t_out", "p2.t_out")
        wedges = wedges.where(end.isNull() | (F.greatest("p1.t_in", "p2.t_in") < end))
    close = e.select(*by, F.col("u").alias("v1"), F.col("v").alias("v2"), F.col("p").alias("p3"))
    t = wedges.join(close, [*by, "v1", "v2"])
    t = t.withColumns({"a": F.least("u", "v1", "v2"), "c": F.greatest("u", "v1", "v2")})
    t = t.withColumn("b", F.when((F.col("u") != F.col("a")) & (F.col("u") != F.col("c")), F.col("u")).when((F.col("v1") != F.col("a")) & (F.col("v1") != F.col("c")), F.col("v1")).otherwise(F.col("v2")))
    known = (("p1", "u", "v1"), ("p2", "u", "v2"), ("p3", "v1", "v2"))

    def between(x: str, y: str) -> Column:
        return F.coalesce(*[F.when(F.least(m, n).eqNullSafe(F.col(x)) & F.greatest(m, n).eqNullSafe(F.col(y)), F.col(p)) for p, m, n in known])

    return t.select(*by, "a", "b", "c", between("a", "b").alias("ab"), between("a", "c").alias("ac"), between("b", "c").alias("bc"))


def count_triangles(edges: DataFrame, by: tuple = (), orient: bool = True) -> DataFrame:
    """One row (by...: as many as have triangles) with `triangles`."""
    if orient and not by:
        return count_by_sets(edges)
    t = triangles(edges, (), by, orient)
    return (t.groupBy(*by) if by else t.groupBy()).agg(F.count("*").alias("triangles"))


def count_by_sets(edges: DataFrame) -> DataFrame:
    """Count from sets of outgoing neighbours: for each oriented edge, how many both ends point at.

    No row per wedge is made, which pays on dense graphs; orientation bounds a set by about sqrt(2 E).
    """
    deg = edges.select(F.explode(F.array("lo", "hi")).alias("node")).groupBy("node").agg(F.count("*").alias("d"))
    e = edges.select("lo", "hi").join(deg.toDF("lo", "lo_d"), "lo").join(deg.toDF("hi", "hi_d"), "hi")
    low_first = F.struct("lo_d", "lo") < F.struct("hi_d", "hi")
    e = e.select(F.when(low_first, F.col("lo")).otherwise(F.col("hi")).alias("u"), F.when(low_first, F.col("hi")).otherwise(F.col("lo")).alias("v"))
    out = e.groupBy("u").agg(F.collect_list("v").alias("us"))
    pairs = e.join(out, "u").join(out.toDF("v", "vs"), "v")
    return pairs.agg(F.coalesce(F.sum(F.size(F.array_intersect("us", "vs")).cast("long")), F.lit(0)).alias("triangles"))


def with_class(t: DataFrame, label: str = "label") -> DataFrame:
    """Add class_id and class_name from the sides' labels."""
    t = t.withColumn("class_id", classify_triangle(F.col(f"ab.{label}"), F.col(f"ac.{label}"), F.col(f"bc.{label}")))
    return t.withColumn("class_name", class_name(F.col("class_id")))


def class_table(spark) -> DataFrame:
    """The seven classes as a table."""
    pairs = F.array(*[F.struct(F.lit(i).alias("class_id"), F.lit(n).alias("class_name")) for i, n in CLASSES])
    return spark.range(1).select(F.inline(pairs))


def class_counts(edges: DataFrame, orient: bool = True) -> DataFrame:
    """(class_id, class_name, triangles) for all seven classes, 0 where there are none."""
    found = with_class(triangles(edges, ("label",), orient=orient)).groupBy("class_id").agg(F.count("*").alias("n"))
    return class_table(edges.sparkSession).join(found, "class_id", "left").select("class_id", "class_name", F.coalesce("n", F.lit(0)).alias("triangles"))


def multigraph_count(facts: DataFrame) -> DataFrame:
    """Triangles if every parallel arrival is an edge of its own: the sum of products of multiplicities."""
    t = triangles(facts, ("multiplicity",))
    product = F.col("ab.multiplicity") * F.col("ac.multiplicity") * F.col("bc.multiplicity")
    return t.agg(F.coalesce(F.sum(product), F.lit(0)).alias("triangles"))


# --- intervals over time ---------------------------------------------------


def alive(intervals: DataFrame, payload: tuple = (), by: tuple = (), orient: bool = True) -> DataFrame:
    """Triangles of edges with lifetimes [t_in, t_out): those whose sides are ever alive together, with [t_open, t_close)."""
    t = triangles(intervals, ("t_in", "t_out", *payload), by, orient, alive_together=True)
    t = t.withColumns({"t_open": F.greatest("ab.t_in", "ac.t_in", "bc.t_in"), "t_close": F.least("ab.t_out", "ac.t_out", "bc.t_out")})
    return t.where("t_close IS NULL OR t_open < t_close")


def deltas(spans: DataFrame, by: tuple = (), opens: str = "t_open", closes: str = "t_close") -> DataFrame:
    """(by..., t, d): by how much the number of open spans changes."""
    spans = spans.select(*by, F.col(opens).alias("o"), F.col(closes).alias("c"))
    ends = F.array(F.struct(F.col("o").alias("t"), F.lit(1).alias("d")), F.struct(F.col("c").alias("t"), F.lit(-1).alias("d")))
    return spans.select(*by, F.inline(ends)).where("t IS NOT NULL").groupBy(*by, "t").agg(F.sum("d").alias("d")).where("d <> 0")


def counter(spans: DataFrame, by: tuple = (), opens: str = "t_open", closes: str = "t_close", out: str = "phi") -> DataFrame:
    """(by..., t, out): how many spans are open after each time at which that changes."""
    return running_sums(deltas(spans, by, opens, closes), "t", {out: "d"}, by).select(*by, "t", F.col(out).cast("long").alias(out))


def exact_intervals(facts: DataFrame) -> DataFrame:
    """Every distinct edge from its first arrival on."""
    return facts.select("lo", "hi", "t_fwd", "t_bwd", F.col("t_first").alias("t_in"), F.lit(None).cast("long").alias("t_out"))


def directed_spans(intervals: DataFrame, orient: bool = True) -> DataFrame:
    """(class_id, t_open, t_close): spans of constant class of the triangles of (lo, hi, t_in, t_out, t_fwd, t_bwd).

    A side turns mutual once, so a triangle has at most three inner breaks.
    """
    t = alive(intervals, ("t_fwd", "t_bwd"), orient=orient)
    flip = lambda s: F.greatest(f"{s}.t_fwd", f"{s}.t_bwd")  # noqa: E731  null unless both directions came
    both = lambda s: F.when(F.col(f"{s}.t_fwd").isNotNull() & F.col(f"{s}.t_bwd").isNotNull(), flip(s))
    breaks = F.array_compact(F.array(F.col("t_open"), *[F.when((both(s) > F.col("t_open")) & (F.col("t_close").isNull() | (both(s) < F.col("t_close"))), both(s)) for s in ("ab", "ac", "bc")]))
    t = t.withColumn("breaks", F.array_sort(F.array_distinct(breaks)))
    t = t.select("ab", "ac", "bc", "t_close", "breaks", F.posexplode("breaks").alias("i", "s"))
    end = F.coalesce(F.get("breaks", F.col("i") + 1), F.col("t_close"))

    def label(s: str) -> Column:
        fwd, bwd = F.coalesce(F.col(f"{s}.t_fwd") <= F.col("s"), F.lit(False)), F.coalesce(F.col(f"{s}.t_bwd") <= F.col("s"), F.lit(False))
        return F.when(fwd & bwd, MUTUAL).when(fwd, FORWARD).otherwise(BACKWARD)

    return t.select(classify_triangle(label("ab"), label("ac"), label("bc")).alias("class_id"), F.col("s").alias("t_open"), end.alias("t_close"))


def directed_counter(intervals: DataFrame, orient: bool = True) -> DataFrame:
    """(class_id, class_name, t, phi): the running counter of each class."""
    c = counter(directed_spans(intervals, orient), ("class_id",))
    return c.select("class_id", class_name(F.col("class_id")).alias("class_name"), "t", "phi")


# --- helpers on triangles --------------------------------------------------


def pairs_sharing_edge(edges: DataFrame) -> DataFrame:
    """One row: triangles, pairs of them that share an edge, and other pairs."""
    t = triangles(edges)
    sides = t.select(F.inline(F.array(*[F.struct(F.col(x).alias("x"), F.col(y).alias("y")) for x, y in (("a", "b"), ("a", "c"), ("b", "c"))])))
    m = sides.groupBy("x", "y").agg(F.count("*").alias("m"))
    total = m.agg(F.coalesce(F.sum("m"), F.lit(0)).alias("s"), F.coalesce(F.sum(F.expr("m * (m - 1) div 2")), F.lit(0)).alias("sharing"))
    total = total.select(F.expr("s div 3").alias("triangles"), "sharing")
    return total.select("triangles", F.col("sharing").alias("sharing_pairs"), F.expr("triangles * (triangles - 1) div 2 - sharing").alias("other_pairs"))


def pairs_sharing_edge_by_class(edges: DataFrame) -> DataFrame:
    """(class_id, class_name, triangles, sharing_pairs, other_pairs) for all seven classes, from edges with a label.

    Pairs are of triangles of one class.
    """
    t = with_class(triangles(edges, ("label",))).select("class_id", "a", "b", "c")
    sides = t.select("class_id", F.inline(F.array(*[F.struct(F.col(x).alias("x"), F.col(y).alias("y")) for x, y in (("a", "b"), ("a", "c"), ("b", "c"))])))
    m = sides.groupBy("class_id", "x", "y").agg(F.count("*").alias("m"))
    found = m.groupBy("class_id").agg(F.expr("sum(m) div 3").alias("n"), F.sum(F.expr("m * (m - 1) div 2")).alias("sharing"))
    rows = class_table(edges.sparkSession).join(found, "class_id", "left").select("class_id", "class_name", F.coalesce("n", F.lit(0)).alias("triangles"), F.coalesce("sharing", F.lit(0)).alias("sharing_pairs"))
    return rows.withColumn("other_pairs", F.expr("triangles * (triangles - 1) div 2 - sharing_pairs"))


def edge_support(edges: DataFrame) -> DataFrame:
    """(lo, hi, support): triangles on each edge, 0 included."""
    t = triangles(edges)
    sides = t.select(F.inline(F.array(*[F.struct(F.col(x).alias("lo"), F.col(y).alias("hi")) for x, y in (("a", "b"), ("a", "c"), ("b", "c"))])))
    m = sides.groupBy("lo", "hi").agg(F.count("*").alias("n"))
    return edges.select("lo", "hi").join(m, ["lo", "hi"], "left").select("lo", "hi", F.coalesce("n", F.lit(0)).alias("support"))


def local_triangles(edges: DataFrame) -> DataFrame:
    """(node, triangles) for nodes in a triangle."""
    return triangles(edges).select(F.explode(F.array("a", "b", "c")).alias("node")).groupBy("node").agg(F.count("*").alias("triangles"))


def clustering(edges: DataFrame) -> DataFrame:
    """(node, degree, triangles, coefficient) of all nodes; null where a node has one neighbour."""
    deg = edges.select(F.explode(F.array("lo", "hi")).alias("node")).groupBy("node").agg(F.count("*").alias("degree"))
    n = F.coalesce("triangles", F.lit(0))
    wedges = F.col("degree") * (F.col("degree") - 1) / 2
    return deg.join(local_triangles(edges), "node", "left").select("node", "degree", n.alias("triangles"), F.round(n / F.nullif(wedges, F.lit(0)), 6).alias("coefficient"))


def transitivity(edges: DataFrame) -> DataFrame:
    """One row: triangles, wedges, 3 triangles / wedges."""
    deg = edges.select(F.explode(F.array("lo", "hi")).alias("node")).groupBy("node").agg(F.count("*").alias("d"))
    w = deg.agg(F.coalesce(F.sum(F.expr("d * (d - 1) div 2")), F.lit(0)).alias("wedges"))
    return count_triangles(edges).crossJoin(w).select("triangles", "wedges", F.round(3 * F.col("triangles") / F.nullif(F.col("wedges"), F.lit(0)), 6).alias("transitivity"))
