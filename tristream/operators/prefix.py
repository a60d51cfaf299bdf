"""Running sums, numbering and neighbours over a global order, without a one-task window.

Rows are cut into coarse steps of the order; totals of the steps are summed in a small table and
joined back, and each step is summed by itself.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

STEP = 1 << 16


def _step(order: str, step: int) -> Column:
    return F.floor(F.col(order) / step)


def running_sums(df: DataFrame, order: str, sums: dict[str, str], by: tuple = (), step: int = STEP, before: bool = False) -> DataFrame:
    """Add {out: running sum of a column} in ascending `order`, within `by`; `before` leaves a row itself out.

    `order` is a whole number and unique within `by`.  A step holds at most `step` rows of one `by`.
    """
    df = df.withColumn("_step", _step(order, step))
    totals = df.groupBy(*by, "_step").agg(*[F.sum(c).alias(f"_t_{o}") for o, c in sums.items()])
    up_to = Window.partitionBy(*by).orderBy("_step").rowsBetween(Window.unboundedPreceding, -1)
    totals = totals.select(*by, "_step", *[F.coalesce(F.sum(f"_t_{o}").over(up_to), F.lit(0)).alias(f"_b_{o}") for o in sums])
    end = -1 if before else 0
    inside = Window.partitionBy(*by, "_step").orderBy(order).rowsBetween(Window.unboundedPreceding, end)
    df = df.withColumns({o: F.coalesce(F.sum(c).over(inside), F.lit(0)) for o, c in sums.items()})
    df = df.join(totals, [*by, "_step"])
    return df.withColumns({o: F.col(f"_b_{o}") + F.col(o) for o in sums}).drop("_step", *[f"_b_{o}" for o in sums])


def numbered(df: DataFrame, coarse: Column, order: list[Column], out: str = "t") -> DataFrame:
    """Number rows from 1 by (coarse, order); `coarse` ascends with the order and cuts it into steps."""
    df = df.withColumn("_coarse", coarse)
    counts = df.groupBy("_coarse").agg(F.count("*").alias("_n"))
    up_to = Window.orderBy("_coarse").rowsBetween(Window.unboundedPreceding, -1)
    counts = counts.select("_coarse", F.coalesce(F.sum("_n").over(up_to), F.lit(0)).alias("_before"))
    df = df.withColumn("_nth", F.row_number().over(Window.partitionBy("_coarse").orderBy(*order)))
    df = df.join(counts, "_coarse")
    return df.withColumn(out, (F.col("_before") + F.col("_nth")).cast("long")).drop("_coarse", "_before", "_nth")


def with_next(df: DataFrame, coarse: Column, order: list[Column], value: str, out: str, by: tuple = ()) -> DataFrame:
    """Add the following row's `value` over the whole order, within `by`; null for the last row."""
    df = df.withColumn("_coarse", coarse)
    heads = df.groupBy(*by, "_coarse").agg(F.min_by(value, F.struct(*order)).alias("_head"))
    heads = heads.select(*by, "_coarse", F.lead("_head").over(Window.partitionBy(*by).orderBy("_coarse")).alias("_next_head"))
    w = Window.partitionBy(*by, "_coarse").orderBy(*order)
    df = df.withColumn("_last", F.lead(F.lit(1)).over(w).isNull()).withColumn("_lead", F.lead(value).over(w))
    df = df.join(heads, [*by, "_coarse"])
    return df.withColumn(out, F.when(F.col("_last"), F.col("_next_head")).otherwise(F.col("_lead"))).drop("_coarse", "_last", "_lead", "_next_head")


def filled_forward(df: DataFrame, order: str, columns: list[str], by: tuple = (), step: int = STEP) -> DataFrame:
    """Replace nulls by the last value before them in `order`, within `by`."""
    df = df.withColumn("_step", _step(order, step))
    lasts = df.groupBy(*by, "_step").agg(*[F.max_by(c, F.when(F.col(c).isNotNull(), F.col(order))).alias(f"_l_{c}") for c in columns])
    up_to = Window.partitionBy(*by).orderBy("_step").rowsBetween(Window.unboundedPreceding, -1)
    lasts = lasts.select(*by, "_step", *[F.last(f"_l_{c}", ignorenulls=True).over(up_to).alias(f"_l_{c}") for c in columns])
    inside = Window.partitionBy(*by, "_step").orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
    df = df.withColumns({c: F.last(c, ignorenulls=True).over(inside) for c in columns}).join(lasts, [*by, "_step"])
    return df.withColumns({c: F.coalesce(c, f"_l_{c}") for c in columns}).drop("_step", *[f"_l_{c}" for c in columns])
