"""Error and cost measures over estimates and curves."""

from __future__ import annotations

import time

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tristream.operators.prefix import STEP, filled_forward, running_sums, with_next
from tristream.sources.tables import run_to_nowhere, settled

#: Times of one span of `mape_of_rising`.
SPAN = 1 << 12


def ape(estimates: DataFrame, truth: DataFrame) -> DataFrame:
    """Add ape = |tau - tau_hat| / tau to estimates, from a one-row truth (tau); null where there are no triangles."""
    return estimates.crossJoin(truth).withColumn("ape", F.abs(F.col("tau") - F.col("tau_hat")) / F.nullif(F.col("tau"), F.lit(0)))


def mape(estimate: DataFrame, truth: DataFrame, t_max: DataFrame, by: tuple = ()) -> DataFrame:
    """(by..., mape, steps, skipped): mean over every time of |tau - tau_hat| / tau.

    Both curves, (by..., t, tau_hat) and (t, tau), are constant between their changes, so each stretch counts by its length.
    Times without triangles are skipped and counted.  t_max is a one-row table.  A truth that has the columns `by` goes with its own
    group, any other with all.
    """
    e = estimate.select(*by, "t", "tau_hat")
    own = bool(by) and set(by) <= set(truth.columns)
    tr = truth.select(*(by if own else ()), "t", "tau")
    if by and not own:
        tr = tr.crossJoin(F.broadcast(e.select(*by).distinct()))
    points = e.unionByName(tr.select(*by, "t", "tau"), allowMissingColumns=True)
    points = points.groupBy(*by, "t").agg(F.max("tau_hat").alias("tau_hat"), F.max("tau").alias("tau"))
    points = filled_forward(points, "t", ["tau_hat", "tau"], by)
    points = with_next(points, F.floor(F.col("t") / STEP), [F.col("t")], "t", "until", by).crossJoin(F.broadcast(t_max))
    length = F.coalesce("until", F.col("t_max") + 1) - F.col("t")
    tau, hat = F.coalesce("tau", F.lit(0)), F.coalesce("tau_hat", F.lit(0.0))
    some = tau > 0
    off = F.when(some, length * F.abs(tau - hat) / F.nullif(tau, F.lit(0)))
    agg = (points.groupBy(*by) if by else points.groupBy()).agg(
        (F.sum(off) / F.sum(F.when(some, length))).alias("mape"),
        F.coalesce(F.sum(F.when(some, length)), F.lit(0)).alias("steps"),
        F.max("t_max").alias("t_max"),
    )
    return agg.select(*by, "mape", "steps", (F.col("t_max") - F.col("steps")).alias("skipped"))


def mape_of_rising(estimate: DataFrame, truth: DataFrame, t_max: DataFrame, by: tuple) -> DataFrame:
    """(by..., mape): the same for a truth that never falls, as that of a stream without deletions; it is not copied for every group.

    Let N(x) be the number of times before x that have triangles, I(x) the sum of 1 / tau over them, and g(x) = N(x) - h I(x).  While an estimate
    h stands, from t to u, the truth passes it once at most, at s; so the errors add up to g(t) + g(u) - 2 g(s).  These sums are looked up
    span by span of time.  Every curve has a point before the first of truth.  One row a SPAN of times comes to the driver.
    """
    tr = with_next(truth.select("t", "tau"), F.floor(F.col("t") / STEP), [F.col("t")], "t", "until").crossJoin(F.broadcast(t_max))
    tr = tr.withColumn("times", F.coalesce("until", F.col("t_max") + 1) - F.col("t")).withColumn("inverses", F.col("times") / F.col("tau"))
    tr = running_sums(tr.select("t", "tau", "times", "inverses"), "t", {"n": "times", "i": "inverses"}, before=True)
    tr = settled(tr.select(F.expr(f"t div {SPAN}").alias("span"), "t", F.col("tau").cast("double").alias("tau"), F.col("n").cast("double").alias("n"), "i"))
    lasts = tr.groupBy("span").agg(F.max_by(F.struct("t", "tau", "n", "i"), "t").alias("x")).select("span", "x.*").orderBy("span").toPandas()
    ends, tops = lasts["span"].to_numpy(), lasts["tau"].to_numpy()

    @F.pandas_udf("long")
    def passing_span(h: pd.Series) -> pd.Series:
        return pd.Series(np.append(ends, np.iinfo(np.int64).max)[np.searchsorted(tops, h.to_numpy())])

    e = estimate.select(*by, "t", F.col("tau_hat").alias("h"))
    e = with_next(e, F.floor(F.col("t") / STEP), [F.col("t")], "t", "u", by).crossJoin(F.broadcast(t_max))
    e = e.withColumn("u", F.coalesce("u", F.col("t_max") + 1)).withColumn("s", F.when(F.col("h") > 0, passing_span("h")).otherwise(-1))
    low, high, s = F.expr(f"t div {SPAN}"), F.expr(f"(u - 1) div {SPAN}"), F.col("s")
    ask = lambda span, x, w: F.struct(span.alias("span"), x.alias("x"), w.cast("double").alias("w"))
    asks = F.array(
        ask(low, F.col("t"), F.when(s < low, -1).otherwise(1)),
        ask(F.expr(f"u div {SPAN}"), F.col("u"), F.when(s > high, -1).otherwise(1)),
        ask(s, F.lit(None).cast("long"), F.when((s >= low) & (s <= high), -2)),
    )
    e = e.select(*by, "t", "u", "h", F.inline(asks)).where("w IS NOT NULL")
    keys = list(by)

    def summed(asked: pd.DataFrame, some: pd.DataFrame) -> pd.DataFrame:
        if not len(asked):
            return asked[keys].assign(off=0.0)
        some = some[["t", "tau", "n", "i"]].sort_values("t")
        before = lasts[ends < asked["span"].iloc[0]].tail(1)[["t", "tau", "n", "i"]]
        t, tau, n, i = pd.concat([before, some]).to_numpy(float).T if len(before) + len(some) else np.array([[0.0], [np.inf], [0.0], [0.0]])
        h, x = asked["h"].to_numpy(float), asked["x"].to_numpy(float, na_value=np.nan)
        cross = np.isnan(x)
        if cross.any():
            x[cross] = np.clip(t[np.searchsorted(tau, h[cross])], asked["t"].to_numpy(float)[cross], asked["u"].to_numpy(float)[cross])
        at = np.searchsorted(t, x, "right") - 1
        past = np.where(at < 0, 0.0, x - t[at])
        g = np.where(at < 0, 0.0, n[at] + past - h * (i[at] + past / tau[at]))
        return asked[keys].assign(off=g * asked["w"].to_numpy(float)).groupby(keys, as_index=False, dropna=False).sum()

    fields = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in estimate.select(*by).schema.fields)
    off = e.groupBy("span").cogroup(tr.groupBy("span")).applyInPandas(summed, f"{fields}, off double")
    steps = truth.agg(F.min("t").alias("first")).crossJoin(t_max).select((F.col("t_max") + 1 - F.col("first")).alias("steps"))
    return off.groupBy(*by).agg(F.sum("off").alias("off")).crossJoin(F.broadcast(steps)).select(*by, (F.col("off") / F.col("steps")).alias("mape"))


def sample_fraction(sampled: DataFrame, facts: DataFrame) -> DataFrame:
    """One row: sampled edges, distinct edges, and their ratio."""
    row = sampled.agg(F.count("*").alias("sampled")).crossJoin(facts.agg(F.count("*").alias("distinct_edges")))
    return row.select("sampled", "distinct_edges", (F.col("sampled") / F.nullif(F.col("distinct_edges"), F.lit(0))).alias("fraction"))


def on_grid(curve: DataFrame, column: str, by: tuple, points: DataFrame) -> DataFrame:
    """(by..., t, column): a curve's value at the times of a small table (t)."""
    groups = curve.select(*by).distinct()
    marks = (groups.crossJoin(F.broadcast(points)) if by else points).withColumn("asked", F.lit(True))
    both = curve.select(*by, "t", column).unionByName(marks.select(*by, "t", "asked"), allowMissingColumns=True)
    both = both.groupBy(*by, "t").agg(F.max(column).alias(column), F.max("asked").alias("asked"))
    return filled_forward(both, "t", [column], by).where("asked").select(*by, "t", F.coalesce(column, F.lit(0)).alias(column))


def last_t(arrivals: DataFrame) -> DataFrame:
    return arrivals.agg(F.coalesce(F.max("t"), F.lit(0)).alias("t_max"))


def bias_report(estimates: DataFrame, truth: float, predicted_sd: float, column: str) -> DataFrame:
    """One row: mean and spread of estimate / truth over runs, and the predicted spread."""
    ratio = F.col(column) / F.lit(float(truth))
    return estimates.agg(F.count("*").alias("runs"), F.avg(ratio).alias("mean_ratio"), F.stddev_samp(ratio).alias("sd_ratio")).withColumn("predicted_sd", F.lit(float(predicted_sd)))


def coverage(estimates: DataFrame, truth: float, eps: float) -> DataFrame:
    """One row: share of runs whose estimate is off by less than a share eps."""
    inside = F.abs(F.col("tau_hat") - truth) < eps * truth
    return estimates.agg(F.avg(inside.cast("double")).alias("coverage"))


def timed(df: DataFrame) -> float:
    """Seconds to compute every row."""
    began = time.perf_counter()
    run_to_nowhere(df)
    return time.perf_counter() - began


def timed_making(make) -> float:
    """Seconds to make a result and compute every row of it."""
    began = time.perf_counter()
    run_to_nowhere(make())
    return time.perf_counter() - began


def memory_slots(k: int, method: str, fill: float = 0.7) -> float:
    """Edge slots that a sampler of size k takes: its buckets and the hash of their ends; three times that for a heap."""
    return {"bucket_min": k + 2 * k / fill, "bottom_k": 3 * (k + 2 * k / fill)}[method]
