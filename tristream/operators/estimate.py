"""The four tasks: triangle estimates over time or at the end, undirected or by class."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tristream.functions.hashing import level_of
from tristream.functions.probability import beta, gamma
from tristream.operators.bucketmin import arrival_timeline, first_conflict, hashed, with_labels
from tristream.operators.cardinality import harmonic, martingale
from tristream.operators.edges import canonical_edges, edge_facts
from tristream.operators.prefix import running_sums
from tristream.operators.triangles import alive, class_counts, count_triangles, deltas, directed_counter
from tristream.sources.tables import settled

MODES = ("conditional", "beta", "known_n")


def scaled(phi: Column, nonempty: Column, n: Column, k: int, mode: str = "conditional", clamp: bool = True) -> Column:
    """Triangles in the sample over the chance that three edges are all in it; 0 if there are none.

    clamp: the count of distinct edges is at least the number of non-empty buckets.
    """
    n = F.greatest(n, nonempty.cast("double")) if clamp else n
    if mode == "beta":
        chance = beta(3, k, n)
    elif mode in MODES:
        chance = gamma(3, nonempty.cast("double"), n)
    else:
        raise ValueError(f"unknown mode {mode!r}")
    return F.when((phi <= 0) | (nonempty < 3), F.lit(0.0)).otherwise(phi / chance)


def n_hat_of(timeline: DataFrame, k: int, method: str, arrivals: DataFrame) -> DataFrame:
    """One row n_hat: `martingale` (depends on the order), `harmonic` (mergeable) or `exact`."""
    if method == "martingale":
        return martingale(timeline, k).select("n_hat")
    if method == "harmonic":
        return harmonic(timeline.where("t_out IS NULL"), k).select("n_hat")
    return canonical_edges(arrivals).select("lo", "hi").distinct().agg(F.count("*").cast("double").alias("n_hat"))


def estimate_final(arrivals: DataFrame, k: int, seed: int = 0, impl: str = "xx64", mode: str = "conditional", n_method: str = "martingale") -> DataFrame:
    """Task 2: one row (phi, nonempty, n_hat, tau_hat) at the end of the stream.

    One pass over arrivals, whose records are written; sample and distinct count come from these few rows.
    """
    timeline = settled(arrival_timeline(arrivals, k, seed, impl))
    sample = timeline.where("t_out IS NULL")
    n = n_hat_of(timeline, k, "exact" if mode == "known_n" else n_method, arrivals)
    phi = count_triangles(sample).withColumnRenamed("triangles", "phi")
    row = phi.crossJoin(sample.agg(F.count("*").alias("nonempty"))).crossJoin(n.select(F.coalesce("n_hat", F.lit(0.0)).alias("n_hat")))
    return row.select("phi", "nonempty", "n_hat", scaled(F.col("phi"), F.col("nonempty"), F.col("n_hat"), k, mode).alias("tau_hat"))


def estimate_directed_final(arrivals: DataFrame, k: int, seed: int = 0, impl: str = "xx64", n_method: str = "martingale") -> DataFrame:
    """Task 4: (class_id, class_name, phi, tau_hat), all seven classes."""
    timeline = settled(arrival_timeline(arrivals, k, seed, impl))
    sample = timeline.where("t_out IS NULL").select("bucket", "rank", "lo", "hi")
    counts = class_counts(with_labels(sample, arrivals)).withColumnRenamed("triangles", "phi")
    n = n_hat_of(timeline, k, n_method, arrivals)
    row = counts.crossJoin(sample.agg(F.count("*").alias("nonempty"))).crossJoin(n.select(F.coalesce("n_hat", F.lit(0.0)).alias("n_hat")))
    return row.select("class_id", "class_name", "phi", scaled(F.col("phi"), F.col("nonempty"), F.col("n_hat"), k).alias("tau_hat"))


def _events(timeline: DataFrame, k: int, by: tuple) -> list[DataFrame]:
    """(by..., t, dq) of level rises and (by..., t, one) of first fills."""
    dq = (F.pow(F.lit(2.0), -F.col("level")) - F.pow(F.lit(2.0), -F.col("prev_level"))) / k
    rises = timeline.where("level > prev_level").select(*by, F.col("t_in").alias("t"), dq.alias("dq"))
    return [rises, timeline.where("prev_rank IS NULL").select(*by, F.col("t_in").alias("t"), F.lit(1).alias("one"))]


def _state(parts: list[DataFrame], by: tuple, every: bool = False) -> DataFrame:
    """(by..., t, phi, nonempty, n_hat) after each time at which one of them changes, or after every time that is named.

    Changes of the counter (d), of the chance of a level rise (dq) and of the filled buckets (one) are summed in one pass; the count of
    edges is a second running sum, of the inverse of that chance before each rise.
    """
    events = reduce(lambda x, y: x.unionByName(y, allowMissingColumns=True), parts)
    sums = [F.coalesce(F.sum(c) if c in events.columns else F.lit(0), F.lit(0)).alias(c) for c in ("d", "dq", "one")]
    events = events.groupBy(*by, "t").agg(*sums)
    events = settled(events if every else events.where("d <> 0 OR dq <> 0 OR one <> 0"))
    s = running_sums(events, "t", {"phi": "d", "fallen": "dq", "nonempty": "one"}, by)
    s = s.withColumn("step", F.when(F.col("dq") != 0, 1 / (1 + F.col("fallen") - F.col("dq"))).otherwise(0.0))
    s = running_sums(s, "t", {"n_hat": "step"}, by)
    return s.select(*by, "t", F.col("phi").cast("long").alias("phi"), F.col("nonempty").cast("long").alias("nonempty"), F.col("n_hat").cast("double").alias("n_hat"))


def curve_of(timeline: DataFrame, k: int, by: tuple = (), mode: str = "conditional") -> DataFrame:
    """(by..., t, phi, nonempty, n_hat, tau_hat) after each change of any of them; the changes are written, by an action."""
    points = _state([deltas(alive(timeline, by=by), by), *_events(timeline, k, by)], by)
    return points.select("*", scaled(F.col("phi"), F.col("nonempty"), F.col("n_hat"), k, mode).alias("tau_hat"))


def estimate_over_time(arrivals: DataFrame, k: int, seed: int = 0, impl: str = "xx64", mode: str = "conditional", lossless: bool = False) -> DataFrame:
    """Task 1: the curve of the estimate.

    lossless: until an edge first finds its bucket taken, the sample is the whole graph, so its count stands as it is.
    """
    curve = curve_of(settled(arrival_timeline(arrivals, k, seed, impl)), k, mode=mode)
    if lossless:
        exact = F.col("t_conflict").isNull() | (F.col("t") < F.col("t_conflict"))
        curve = curve.crossJoin(F.broadcast(first_conflict(edge_facts(arrivals), k, seed, impl)))
        curve = curve.withColumn("tau_hat", F.when(exact, F.col("phi").cast("double")).otherwise(F.col("tau_hat"))).drop("t_conflict")
    return curve


def estimate_directed_over_time(arrivals: DataFrame, k: int, seed: int = 0, impl: str = "xx64") -> DataFrame:
    """Task 3: (class_id, class_name, t, phi, tau_hat) after each change of a class's counter."""
    return directed_curve_of(settled(arrival_timeline(arrivals, k, seed, impl, directions=True)), k)


def directed_curve_of(timeline: DataFrame, k: int) -> DataFrame:
    """The same from a timeline with t_fwd and t_bwd."""
    phi = settled(directed_counter(timeline))
    # every change of a class's counter is at a record or an upgrade; the latest scale at or before it holds
    marks = _state([phi.select("t"), *_events(timeline, k, ())], (), every=True).drop("phi")
    return phi.join(marks, "t").select("class_id", "class_name", "t", "phi", scaled(F.col("phi"), F.col("nonempty"), F.col("n_hat"), k).alias("tau_hat"))


def estimate_per_interval(arrivals: DataFrame, width: str, k: int, seed: int = 0, impl: str = "xx64") -> DataFrame:
    """Task 2 for every interval of `width` ('1 day') by itself: (start, phi, nonempty, n_hat, tau_hat), with the mergeable count."""
    start = F.window("ts", width)["start"]
    e = arrivals.where("src <> dst").select(start.alias("start"), F.least("src", "dst").alias("lo"), F.greatest("src", "dst").alias("hi"))
    h = hashed(e, k, seed, impl)
    s = h.groupBy("start", "bucket").agg(F.min("rank").alias("rank"), F.min_by("lo", "rank").alias("lo"), F.min_by("hi", "rank").alias("hi"))
    s = s.withColumn("level", level_of(F.col("rank")))
    phi = count_triangles(s, ("start",)).withColumnRenamed("triangles", "phi")
    n = harmonic(s, k, ("start",)).join(phi, "start", "left").withColumn("phi", F.coalesce("phi", F.lit(0)))
    return n.select("start", "phi", "nonempty", "n_hat", scaled(F.col("phi"), F.col("nonempty"), F.col("n_hat"), k).alias("tau_hat"))
