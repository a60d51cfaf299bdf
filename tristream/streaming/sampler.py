"""The sampler on unbounded streams: declarative, stateful, and per time window."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from tristream.functions.hashing import BUCKET_SEED, RANK_SEED, edge_bucket, edge_rank, level_of
from tristream.functions.probability import gamma
from tristream.operators.cardinality import harmonic
from tristream.operators.estimate import curve_of, directed_curve_of
from tristream.operators.triangles import count_triangles
from tristream.sources.tables import settled


def edge_columns(stream: DataFrame, k: int, seed: int = 0, impl: str = "md5") -> DataFrame:
    """Canonical ends, direction bit, rank and bucket of a stream of (src, dst, ...); loops go, other columns stay.

    Rows with op = 'delete' are refused: the sampler cannot take edges back.
    """
    if "op" in stream.columns:
        refuse = F.when(F.lower("op") == "delete", F.raise_error(F.lit("deletions are not supported")))
        stream = stream.where(refuse.cast("string").isNull())
    e = stream.where("src <> dst").withColumns({"lo": F.least("src", "dst"), "hi": F.greatest("src", "dst"), "dir_bit": F.when(F.col("src") < F.col("dst"), 1).otherwise(2)})
    lo, hi = F.col("lo"), F.col("hi")
    return e.withColumns({"rank": edge_rank(lo, hi, RANK_SEED + 2 * seed, impl), "bucket": edge_bucket(lo, hi, k, BUCKET_SEED + 2 * seed, impl)})


def running_sample(stream: DataFrame, k: int, seed: int = 0) -> DataFrame:
    """Streaming (bucket, rank, lo, hi): per bucket the least rank so far; order-free, so late rows are always safe."""
    e = edge_columns(stream, k, seed)
    return e.groupBy("bucket").agg(F.min("rank").alias("rank"), F.min_by("lo", "rank").alias("lo"), F.min_by("hi", "rank").alias("hi"))


def windowed_sample(stream: DataFrame, k: int, width: str, slide: str | None = None, late: str = "1 hour", seed: int = 0) -> DataFrame:
    """The sample of each window of event time (tumbling, or sliding with `slide`): (start, bucket, rank, lo, hi)."""
    e = edge_columns(stream, k, seed)
    e = e.withWatermark("ts", late) if stream.isStreaming else e
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    low = e.groupBy(w.alias("w"), "bucket").agg(F.min("rank").alias("rank"), F.min_by("lo", "rank").alias("lo"), F.min_by("hi", "rank").alias("hi"))
    return low.select(F.col("w.start").alias("start"), "bucket", "rank", "lo", "hi")


def session_edges(stream: DataFrame, gap: str, late: str = "1 hour") -> DataFrame:
    """(src, start, edges, partners): sessions of a source's arrivals, closed by a gap."""
    e = stream.withWatermark("ts", late) if stream.isStreaming else stream
    s = e.groupBy(F.session_window("ts", gap).alias("s"), "src").agg(F.count("*").alias("edges"), F.approx_count_distinct("dst").alias("partners"))
    return s.select("src", F.col("s.start").alias("start"), "edges", "partners")


def deduplicated(stream: DataFrame, late: str = "1 day") -> DataFrame:
    """First arrivals by exact de-duplication within the watermark; for comparison, as its state holds every edge."""
    e = stream.withColumns({"lo": F.least("src", "dst"), "hi": F.greatest("src", "dst")})
    if stream.isStreaming:
        return e.withWatermark("ts", late).dropDuplicatesWithinWatermark(["lo", "hi"])
    return e.dropDuplicates(["lo", "hi"])


CHANGES = "shard int, t long, kind string, bucket int, lo long, hi long, rank long, label int, level int"
STATE = "buckets array<int>, ranks array<long>, los array<long>, his array<long>, labels array<int>"


def change_stream(stream: DataFrame, k: int, shards: int = 8, seed: int = 0) -> DataFrame:
    """Insertions, evictions and label upgrades as they happen, from state per shard of buckets.

    State holds one entry a bucket: at most ceil(k / shards) a shard, whatever the stream.  Rows of a
    micro-batch are taken in order of t.
    """
    e = edge_columns(stream, k, seed).withColumn("shard", F.pmod("bucket", F.lit(shards)).cast("int"))
    e = e.select("shard", "t", "lo", "hi", "rank", "bucket", "dir_bit")

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        held: dict = {}
        if state.exists:
            held = {b: [r, lo, hi, x] for b, r, lo, hi, x in zip(*state.get, strict=True)}
        pdf = pd.concat(list(batches)).sort_values("t")
        out = []
        level = lambda r: 61 - int(r).bit_length()
        for t, lo, hi, rank, bucket, bit in pdf[["t", "lo", "hi", "rank", "bucket", "dir_bit"]].itertuples(index=False):
            own = held.get(bucket)
            if own is not None and own[1] == lo and own[2] == hi:
                if own[3] | bit != own[3]:
                    own[3] |= bit
                    out.append((key[0], t, "relabel", bucket, lo, hi, rank, own[3], level(rank)))
            elif own is None or rank < own[0]:
                if own is not None:
                    out.append((key[0], t, "evict", bucket, own[1], own[2], own[0], own[3], level(own[0])))
                held[bucket] = [rank, lo, hi, bit]
                out.append((key[0], t, "insert", bucket, lo, hi, rank, bit, level(rank)))
        buckets = sorted(held)
        state.update((buckets, *[[int(held[b][i]) for b in buckets] for i in range(4)]))
        yield pd.DataFrame(out, columns=[c.split()[0] for c in CHANGES.split(", ")])

    return e.groupBy("shard").applyInPandasWithState(step, CHANGES, STATE, "append", GroupStateTimeout.NoTimeout)


def changes_sink(path: str):
    """foreachBatch function for a `change_stream`: appends the changes to `path`, a few a bucket however long the stream."""

    def write(changes: DataFrame, batch: int) -> None:
        changes.write.mode("append").parquet(path)

    return write


def timeline_from_changes(changes: DataFrame) -> DataFrame:
    """The timeline that a log of changes tells: what `bucket_timeline` gives of the whole stream, without a second look at it.

    A sampled edge has the direction it came with until its upgrade.
    """
    w = Window.partitionBy("bucket").orderBy("t")
    ins = changes.where("kind = 'insert'").withColumns({"prev_rank": F.lag("rank").over(w), "t_out": F.lead("t").over(w), "prev_level": F.coalesce(F.lag("level").over(w), F.lit(0))})
    ups = changes.where("kind = 'relabel'").groupBy("bucket", "lo", "hi").agg(F.min("t").alias("up"))
    both = ins.join(ups, ["bucket", "lo", "hi"], "left")
    one = lambda bit: F.when(F.col("label") == bit, F.col("t")).otherwise(F.col("up"))
    return both.select("bucket", "lo", "hi", "rank", "prev_rank", "level", "prev_level", F.col("t").alias("t_in"), "t_out", one(1).alias("t_fwd"), one(2).alias("t_bwd"))


def one_pass(stream: DataFrame, k: int, path: str, shards: int = 8, seed: int = 0, checkpoint: str | None = None):
    """Start the one-pass sampler on a stream of (t, src, dst): a query that logs changes below `path`.

    At any time `one_pass_curve` and `one_pass_directed_curve` of the log give the counters, the count of edges and the estimates
    over time up to then.
    """
    writer = change_stream(stream, k, shards, seed).writeStream.foreachBatch(changes_sink(path)).trigger(availableNow=True)
    return (writer.option("checkpointLocation", checkpoint) if checkpoint else writer).start()


def one_pass_curve(spark, path: str, k: int) -> DataFrame:
    """(t, phi, nonempty, n_hat, tau_hat) from a log of changes."""
    return curve_of(settled(timeline_from_changes(spark.read.parquet(path))), k)


def one_pass_directed_curve(spark, path: str, k: int) -> DataFrame:
    """(class_id, class_name, t, phi, tau_hat) from a log of changes."""
    return directed_curve_of(settled(timeline_from_changes(spark.read.parquet(path))), k)


def refreshed_estimate(sample: DataFrame, k: int) -> DataFrame:
    """One row (phi, nonempty, n_hat, tau_hat) of a sample as it stands, for use in foreachBatch."""
    s = sample.withColumn("level", level_of(F.col("rank")))
    row = count_triangles(s).withColumnRenamed("triangles", "phi").crossJoin(harmonic(s, k))
    n = F.greatest("n_hat", F.col("nonempty").cast("double"))
    return row.select("phi", "nonempty", "n_hat", F.when(F.col("phi") > 0, F.col("phi") / gamma(3, F.col("nonempty"), n)).otherwise(0.0).alias("tau_hat"))


def curve_sink(path: str, k: int):
    """foreachBatch function for a `complete` running_sample: appends (batch, phi, nonempty, n_hat, tau_hat) to `path`."""

    def write(sample: DataFrame, batch: int) -> None:
        refreshed_estimate(sample, k).withColumn("batch", F.lit(batch)).write.mode("append").parquet(path)

    return write


def with_attributes(stream: DataFrame, nodes: DataFrame, key: str = "node") -> DataFrame:
    """Stream-static enrichment: a node table's columns for the source of each arrival."""
    return stream.join(nodes.withColumnRenamed(key, "src"), "src", "left")


def edges_between(left: DataFrame, right: DataFrame, within: str, late: str = "1 hour") -> DataFrame:
    """Edges from events of two streams (id, ts, key) with one key, the right one up to `within` after the left."""
    a = left.selectExpr("id AS src", "ts AS ts", "key AS a_key")
    b = right.selectExpr("id AS dst", "ts AS b_ts", "key AS b_key")
    if left.isStreaming:
        a, b = a.withWatermark("ts", late), b.withWatermark("b_ts", late)
    return a.join(b, F.expr(f"a_key = b_key AND b_ts >= ts AND b_ts <= ts + INTERVAL {within}")).select("ts", "src", "dst")
