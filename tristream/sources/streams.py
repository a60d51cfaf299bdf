"""Edge streams built from the given tables: (t, src, dst) with t = 1, 2, ... in arrival order."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tristream.operators.prefix import numbered, with_next
from tristream.sources.tables import table

HOUR_US = 3_600_000_000
NEIGHBOURS, KNN_BLOCK = 8, 1000
LINE_CHARS, LINE_DOCS = 20, 50


def _chained(events: DataFrame, by: tuple) -> DataFrame:
    """Each event's user to the user of the next event, in order of time and event."""
    e = events.select("event_id", "ts", "user_id", *by)
    hour = F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / HOUR_US)
    order = [F.col("ts"), F.col("event_id")]
    e = with_next(e, hour, order, "user_id", "dst", by).where("dst IS NOT NULL")
    return numbered(e, hour, order).select("t", "ts", F.col("user_id").alias("src"), "dst")


def event(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Users of consecutive events; also carries ts."""
    return _chained(table(spark, sf_dir, "events"), ())


def event_type(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Users of consecutive events of one type; also carries ts."""
    return _chained(table(spark, sf_dir, "events"), ("event_type",))


def _line_pairs(spark: SparkSession, sf_dir: str, column: str) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_linenumber").alias("i"), F.col("l_partkey").alias("p1"), F.col("l_suppkey").alias("s1"), F.col(column).alias("src"))
    later = lines.toDF("l_orderkey", "j", "p2", "s2", "dst")
    pairs = lines.join(later, "l_orderkey").where("i < j")
    order = [F.col(c) for c in ("l_orderkey", "i", "j", "p1", "p2", "s1", "s2")]
    return numbered(pairs, F.floor(F.col("l_orderkey") / 256), order).select("t", "src", "dst")


def part(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts on two lines of one order, earlier to later; lines an order bound the pairs."""
    return _line_pairs(spark, sf_dir, "l_partkey")


def supp(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Suppliers on two lines of one order: many repeats."""
    return _line_pairs(spark, sf_dir, "l_suppkey")


def knn(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every vector to its NEIGHBOURS nearest by cosine, nearest first; ties by id.

    Blocks of vectors meet pairwise and keep the best of each; then the best of these.
    """
    v = table(spark, sf_dir, "embeddings").where("vec_id IS NOT NULL AND embedding IS NOT NULL").select("vec_id", "embedding")
    v = v.withColumn("block", F.floor(F.col("vec_id") / KNN_BLOCK))
    blocks = v.select(F.col("block").alias("other")).distinct()
    asks = v.select(F.col("vec_id").alias("id"), "embedding", F.col("block").alias("mine")).join(F.broadcast(blocks))
    held = v.select(F.col("vec_id").alias("id"), "embedding", F.col("block").alias("other")).join(F.broadcast(blocks.select(F.col("other").alias("mine"))))
    rows = asks.select("mine", "other", "id", "embedding", F.lit(True).alias("asks")).unionByName(held.select("mine", "other", "id", "embedding", F.lit(False).alias("asks")))

    def nearest(pdf: pd.DataFrame) -> pd.DataFrame:
        a, b = pdf[pdf["asks"]], pdf[~pdf["asks"]]
        x, y = (np.stack(p["embedding"].to_numpy()).astype(float) for p in (a, b))
        x /= np.linalg.norm(x, axis=1, keepdims=True)
        y /= np.linalg.norm(y, axis=1, keepdims=True)
        cos = np.round(x @ y.T, 9)
        ids, others = a["id"].to_numpy(), b["id"].to_numpy()
        cos[ids[:, None] == others[None, :]] = -9
        order = np.argsort(others)
        best = order[np.argsort(-cos[:, order], axis=1, kind="stable")[:, :NEIGHBOURS]]
        keep = np.take_along_axis(cos, best, 1)
        out = pd.DataFrame({"src": np.repeat(ids, best.shape[1]), "dst": others[best].ravel(), "cos": keep.ravel()})
        return out[out["cos"] > -2]

    found = rows.groupBy("mine", "other").applyInPandas(nearest, "src long, dst long, cos double")
    nth = F.row_number().over(Window.partitionBy("src").orderBy(F.col("cos").desc(), "dst"))
    found = found.withColumn("nth", nth).where(F.col("nth") <= NEIGHBOURS)
    return numbered(found, F.floor(F.col("src") / KNN_BLOCK), [F.col("src"), F.col("nth")]).select("t", "src", "dst")


def word_id(word) -> object:
    return F.conv(F.substring(F.md5(word), 1, 15), 16, 10).cast("long")


def bigram(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Consecutive lower-cased words of a turn; a word's node is a hash of it."""
    c = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", F.lower("text").alias("text"))
    words = F.regexp_extract_all("text", F.lit("[a-z0-9_]+"), F.lit(0))
    # words meet the next before they become rows: each row would find the words of its whole text again otherwise
    n = F.greatest(F.size("words") - 1, F.lit(0))
    both = F.arrays_zip(F.slice("words", 1, n).alias("w"), F.slice("words", 2, n).alias("x"))
    pairs = c.withColumn("words", words).select("conv_id", "turn", "role", "text", F.posexplode(both).alias("i", "of"))
    pairs = pairs.withColumns({"src": word_id(F.col("of.w")), "dst": word_id(F.col("of.x"))})
    order = [F.col(c) for c in ("conv_id", "turn", "role", "text", "i")]
    return numbered(pairs, F.floor(F.col("conv_id") / 64), order).select("t", "src", "dst")


def docline(spark: SparkSession, sf_dir: str, most: int | None = LINE_DOCS) -> DataFrame:
    """Documents that share a line of over LINE_CHARS characters which 2 to `most` documents hold.

    The bound belongs to the definition of this stream: lines that more documents hold link none of them.  None sets no bound, and
    a line of n documents then makes n (n - 1) / 2 arrivals.
    """
    lines = table(spark, sf_dir, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where(F.length("line") > LINE_CHARS)
    lines = lines.select("doc_id", F.md5("line").alias("line")).distinct()
    shared = lines.groupBy("line").agg(F.count("*").alias("n")).where(F.col("n") >= 2 if most is None else F.col("n").between(2, most)).select("line")
    lines = lines.join(shared, "line")
    later = lines.select("line", F.col("doc_id").alias("dst"))
    pairs = lines.join(later, "line").where("doc_id < dst").select(F.col("doc_id").alias("src"), "dst", "line")
    return numbered(pairs, F.floor(F.col("src") / 64), [F.col("src"), F.col("dst"), F.col("line")]).select("t", "src", "dst")


def bipart(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts and suppliers of order lines: no triangle.  Part ids become even, supplier ids odd."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", (F.col("l_partkey") * 2).alias("src"), (F.col("l_suppkey") * 2 + 1).alias("dst"))
    order = [F.col(c) for c in ("l_orderkey", "l_linenumber", "src", "dst")]
    return numbered(lines, F.floor(F.col("l_orderkey") / 256), order).select("t", "src", "dst")


def custsupp(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers and the suppliers of their order lines: no triangle."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", (F.col("l_suppkey") * 2 + 1).alias("dst"))
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), (F.col("o_custkey") * 2).alias("src"))
    order = [F.col(c) for c in ("l_orderkey", "l_linenumber", "src", "dst")]
    return numbered(lines.join(orders, "l_orderkey"), F.floor(F.col("l_orderkey") / 256), order).select("t", "src", "dst")


BUILDERS = {
    "event": event, "event_type": event_type, "part": part, "supp": supp, "knn": knn,
    "bigram": bigram, "docline": docline, "bipart": bipart, "custsupp": custsupp,
}


def repeat_and_shuffle(facts: DataFrame, b: float, seed: int = 7, impl: str = "md5") -> DataFrame:
    """Arrivals (t, src, dst): each distinct edge a geometric number of times with mean b, in a hashed order."""
    from tristream.functions.hashing import hash60

    lo, hi = F.col("lo"), F.col("hi")
    u = (hash60(lo, hi, seed=seed, impl=impl) + F.lit(0.5)) / F.lit(float(1 << 60))
    times = (F.lit(1) + F.floor(F.log(u) / F.lit(float(np.log(1 - 1 / b))))).cast("int") if b > 1 else F.lit(1)
    copies = facts.select("lo", "hi", F.explode(F.sequence(F.lit(1), times)).alias("i"))
    copies = copies.withColumn("place", hash60(lo, hi, F.col("i"), seed=seed + 1, impl=impl))
    order = [F.col(c) for c in ("place", "lo", "hi", "i")]
    return numbered(copies, F.shiftright("place", 48), order).select("t", F.col("lo").alias("src"), F.col("hi").alias("dst"))


def reordered(arrivals: DataFrame, how: str, seed: int = 7) -> DataFrame:
    """The same arrivals in another order: reversed, by_node, shuffled, or popular targets first."""
    from tristream.functions.hashing import hash60

    if how == "reversed":
        top = arrivals.agg(F.max("t").alias("top"))
        return arrivals.crossJoin(top).select((F.col("top") + 1 - F.col("t")).alias("t"), "src", "dst")
    if how == "by_node":
        low = F.least("src", "dst")
        return numbered(arrivals.withColumnRenamed("t", "t0"), low, [low, F.greatest("src", "dst"), F.col("t0")]).select("t", "src", "dst")
    if how == "shuffled":
        place = hash60(F.col("t0"), seed=seed)
        a = arrivals.withColumnRenamed("t", "t0").withColumn("place", place)
        return numbered(a, F.shiftright("place", 48), [F.col("place"), F.col("t0")]).select("t", "src", "dst")
    if how == "popular":
        popular = arrivals.groupBy("dst").agg(F.count("*").alias("n"))
        a = arrivals.withColumnRenamed("t", "t0").join(popular, "dst")
        return numbered(a, -F.col("n"), [-F.col("n"), F.col("dst"), F.col("t0")]).select("t", "src", "dst")
    raise ValueError(f"unknown order {how!r}")
