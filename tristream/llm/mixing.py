"""Mixing sources to target weights by weighted fair queueing.

Every source is a queue of its documents in a hashed order, and the queue may be
read up to `repeats` times.  A copy of a document finishes at the virtual time
(words of its source up to and with it) / (target of its source).  All copies are
range-sorted by that time and the mix stops where the total budget is used up.

Targets: the budget is shared by weight, no source above `repeats` times its
size, and what a capped source leaves is shared among the others.  With sources in
order of size / weight, the capped ones come first, so one running sum solves it.

Running sums never put a source or the whole table into one task: rows go to
hashed chunks (or bins of virtual time), chunk totals are summed up in a small
table, and each chunk is summed by itself.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tristream.llm.common import BROADCAST_IDS, cut

WEIGHTS, SHARE, REPEATS = (5, 2, 1), 1.5, 2
CHUNK_ROWS, BINS, EDGE_ROWS, BROADCAST_SOURCES = 1_000, 4096, 100_000, 100_000
#: Sorts after every source.
NO_SOURCE = "\U0010ffff"
TIES = ("source", "key", "doc_id", "size")
WORDS = r"[^\x20\x09-\x0D]+"


def _targets(sized: DataFrame, weights: tuple, share: float, repeats: int) -> DataFrame:
    """(source, source_size, target); one row a source, so this table is as small as their number."""
    sources = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
    nth = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (nth % len(weights) + 1).cast("int"))
    s = sources.withColumn("weight", weight).withColumn("cap", F.col("source_size") * float(repeats))
    order = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").asc_nulls_last())
    earlier, onward = order.rowsBetween(Window.unboundedPreceding, -1), order.rowsBetween(0, Window.unboundedFollowing)
    everything = Window.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    budget = F.sum("source_size").over(everything) * float(share)
    s = s.withColumn("budget", budget).withColumn(
        "level", (F.col("budget") - F.coalesce(F.sum("cap").over(earlier), F.lit(0.0))) / F.sum("weight").over(onward)
    )
    open_level = F.when(F.col("cap") / F.col("weight") >= F.col("level"), F.col("level"))
    level = F.first(open_level, ignorenulls=True).over(order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    target = F.least("cap", F.coalesce(level * F.col("weight"), F.col("cap")))
    return s.select("source", "source_size", target.alias("target"), "budget")


def mix(
    docs: DataFrame, weights: tuple = WEIGHTS, share: float = SHARE, repeats: int = REPEATS, seed: str = "mix",
    doc_id: str = "doc_id", text: str = "text", source: str = "source",
) -> DataFrame:
    """(doc_id, size, source_size, target, taken, copies), one row per input row.

    size: words of the whole text (null: 0).  Sources by code point, null last,
    weigh `weights` in turn.  Documents without words take nothing; an empty table
    gives an empty result; rows that repeat a doc_id count each for itself.
    Other columns of `docs` are not read.
    """
    rows = docs.select(
        F.col(doc_id).alias("doc_id"),
        F.coalesce(F.concat(F.lit("="), F.col(source)), F.lit(NO_SOURCE)).alias("source"),
        F.coalesce(F.regexp_count(F.col(text), F.lit(WORDS)), F.lit(0)).cast("long").alias("size"),
    )
    key = F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(F.col("doc_id").cast("string"), F.lit(""))))
    rows = cut(rows.withColumn("key", key))
    targets = cut(_targets(rows, weights, share, repeats))
    bits = min(16, max(0, math.ceil(math.log2(max(1, rows.count() / CHUNK_ROWS)))))
    rows = rows.withColumn("chunk", F.shiftright(F.conv(F.substring("key", 1, 4), 16, 10).cast("int"), 16 - bits))
    # running words of a source in hashed order: chunk totals first, then the rows of a chunk
    totals = rows.groupBy("source", "chunk").agg(F.sum("size").alias("words"))
    up_to = Window.partitionBy("source").orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1)
    totals = totals.select("source", "chunk", F.coalesce(F.sum("words").over(up_to), F.lit(0)).alias("before"))
    inside = Window.partitionBy("source", "chunk").orderBy("key", "doc_id", "size")
    rows = rows.withColumn("inside", F.sum("size").over(inside.rowsBetween(Window.unboundedPreceding, 0)))
    few = targets.count() <= BROADCAST_SOURCES
    rows = rows.join(totals, ["source", "chunk"]).join(F.broadcast(targets) if few else targets, "source")
    rows = cut(
        rows.select("doc_id", "source", "size", "key", (F.col("before") + F.col("inside")).alias("words"), "source_size", "target", "budget")
    )
    finish = [(F.col("words") + (i * F.col("source_size"))) / F.col("target") for i in range(repeats)]
    wanted = F.col("target") > 0
    line = [F.struct(f.alias("f"), *[F.col(c) for c in TIES]) for f in finish]
    ends = _end_of_budget(rows.where(wanted & (F.col("size") > 0)).withColumn("line", F.explode(F.array(*line))))
    if ends is None:
        copies = F.when(wanted, F.lit(repeats)).otherwise(0)
    else:
        last = F.struct(*[F.lit(ends[c]).cast(rows.schema[c].dataType if c != "f" else "double").alias(c) for c in ("f", *TIES)])
        copies = F.when(wanted, sum((F.when(x <= last, 1).otherwise(0) for x in line), F.lit(0))).otherwise(0)
    rows = rows.withColumn("copies", F.when(F.col("size") > 0, copies).otherwise(0))
    return rows.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"), "copies")


def _end_of_budget(copies: DataFrame) -> dict | None:
    """The place in line of the last copy that the budget holds; None if it holds all, finish -1 if none.

    Bins of virtual time are narrowed around the place where the budget ends until one bin's
    rows are few, or share one finish; only bin totals and one row come to the driver.
    """
    low, width, before = 0.0, 2.0 / BINS, 0
    copies = copies.select("line", "size", "budget", F.col("line.f").alias("f"))
    while True:
        within = copies.where((F.col("f") >= low) if width >= 2.0 / BINS else (F.col("f") >= low) & (F.col("f") < low + width * BINS))
        step = F.least(F.floor((F.col("f") - low) / width), F.lit(BINS - 1))
        bins = within.groupBy(step.alias("bin")).agg(F.sum("size").alias("words"), F.count("*").alias("n"), F.max("budget").alias("budget"))
        running = F.sum("words").over(Window.orderBy("bin").rowsBetween(Window.unboundedPreceding, 0))
        ends = bins.withColumn("end", running + before).where("end > budget").orderBy("bin").first()
        if ends is None:
            return None
        before = ends["end"] - ends["words"]
        edge = within.where(step == ends["bin"])
        if ends["n"] <= EDGE_ROWS or ends["bin"] == BINS - 1 or width < 1e-12:
            break
        low, width = low + width * ends["bin"], width / BINS
    spent = F.sum("size").over(Window.partitionBy("budget").orderBy("line").rowsBetween(Window.unboundedPreceding, 0))
    fits = edge.withColumn("spent", spent + before).where("spent <= budget").orderBy(F.col("line").desc()).select("line.*").first()
    if fits is not None:
        return fits.asDict()
    earlier = copies.where((F.col("f") < low) if ends["bin"] == 0 else (F.col("f") < low + width * ends["bin"]))
    found = earlier.orderBy(F.col("line").desc()).select("line.*").first()
    return found.asDict() if found else {"f": -1.0, **dict.fromkeys(TIES)}


def op8_mix_sources(spark, sf_dir: str) -> DataFrame:
    """What the mix takes of every document."""
    mixed = mix(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return mixed.select("doc_id", "size", "source_size", "target", "taken")


def stage_mix(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: every document as often as the mix takes it, with its columns as they were."""
    taken = mix(docs).where("copies > 0").groupBy("doc_id").agg(F.max("copies").alias("copies"))
    taken = cut(taken.withColumnRenamed("doc_id", "_mixed_id"))
    side = F.broadcast(taken) if taken.count() <= BROADCAST_IDS else taken
    held = docs.join(side, docs.doc_id.eqNullSafe(side["_mixed_id"]))
    return held.withColumn("_nth", F.explode(F.sequence(F.lit(1), F.col("copies")))).select(*docs.columns)


ORACLE_SQL = r"""
WITH d AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size,
         md5('mix:' || coalesce(doc_id::VARCHAR, '')) AS k
  FROM documents),
s AS (
  SELECT source, source_size, source_size * 2.0::DOUBLE AS cap,
         [5.0::DOUBLE, 2.0::DOUBLE, 1.0::DOUBLE][((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::INT] AS w
  FROM (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source)),
l AS (
  SELECT *, sum(source_size) OVER () * 1.5::DOUBLE AS budget,
         (sum(source_size) OVER () * 1.5::DOUBLE
            - coalesce(sum(cap) OVER (ORDER BY cap / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
         / sum(w) OVER (ORDER BY cap / w, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level
  FROM s),
t AS (
  SELECT source, source_size, budget,
         least(cap, coalesce((SELECT arg_min(l2.level, l2.cap / l2.w) FROM l l2 WHERE l2.cap / l2.w >= l2.level) * w, cap)) AS target
  FROM l),
r AS (
  SELECT d.doc_id, d.size, d.k, d.source, t.source_size, t.target, t.budget,
         sum(d.size) OVER (PARTITION BY d.source ORDER BY d.k, d.doc_id, d.size ROWS UNBOUNDED PRECEDING) AS words
  FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source),
c AS (
  SELECT doc_id, size, budget, sum(size) OVER (ORDER BY (words + copy * source_size) / target,
           coalesce('=' || source, chr(1114111)), k, doc_id, size ROWS UNBOUNDED PRECEDING) AS spent
  FROM r, (VALUES (0), (1)) AS x(copy) WHERE size > 0 AND target > 0),
n AS (SELECT doc_id, sum(size) AS taken FROM c WHERE spent <= budget GROUP BY doc_id)
SELECT r.doc_id, r.size, r.source_size, r.target, coalesce(n.taken, 0)::BIGINT AS taken
FROM r LEFT JOIN n ON r.doc_id IS NOT DISTINCT FROM n.doc_id
"""
