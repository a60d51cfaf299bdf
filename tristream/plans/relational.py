"""The surrounding operators that a user of the methods needs, each on the given tables."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from tristream.functions import sql as sql_functions
from tristream.operators import bucketmin, edges, triangles, udfs
from tristream.plans.oracle import CLASS_TABLE, RUNNING, Sql, class_sql, hash_sql
from tristream.sources import streams
from tristream.sources.tables import new_folder, settled, table
from tristream.streaming import sampler

K = 512


def _arr(spark, d):
    return streams.event(spark, d)


def _facts(spark, d):
    return edges.edge_facts(_arr(spark, d))


def _sample(spark, d):
    return bucketmin.bucket_sample(_arr(spark, d), K)


def _s() -> Sql:
    return Sql().arrivals("event").facts().hashed(K).sample()


def _e() -> Sql:
    return Sql().arrivals("event").facts()


def join_semi(spark, d):
    """Distinct edges with a sampled low end."""
    return _facts(spark, d).select("lo", "hi").join(_sample(spark, d).select("lo"), "lo", "left_semi")


def join_anti(spark, d):
    """Distinct edges that are not in the sample."""
    return _facts(spark, d).select("lo", "hi").join(_sample(spark, d).select("lo", "hi"), ["lo", "hi"], "left_anti")


def join_asof(spark, d):
    """Every arrival with the latest number of non-empty buckets at or before it."""
    from tristream.operators.prefix import filled_forward

    marks = _arr(spark, d).select("t", F.lit(True).alias("asked"))
    ne = bucketmin.nonempty_timeline(bucketmin.bucket_timeline(_facts(spark, d), K))
    points = marks.unionByName(ne, allowMissingColumns=True).groupBy("t").agg(F.max("asked").alias("asked"), F.max("nonempty").alias("nonempty"))
    return filled_forward(points, "t", ["nonempty"]).where("asked AND nonempty IS NOT NULL").select("t", "nonempty")


def join_interval(spark, d):
    """Pairs of sampled edges that share their low end while both are alive."""
    tl = bucketmin.bucket_timeline(_facts(spark, d), K).select("lo", "hi", "t_in", "t_out")
    other = tl.toDF("lo", "hi2", "t_in2", "t_out2")
    both = tl.join(other, "lo").where("hi < hi2 AND greatest(t_in, t_in2) < coalesce(least(t_out, t_out2), 9000000000)")
    return both.select("lo", "hi", "hi2", F.greatest("t_in", "t_in2").alias("start"))


def join_theta_grid(spark, d):
    """Sampled edges below each of a few rank thresholds: a non-equi join with a small table."""
    grid = spark.range(1).select(F.explode(F.array(*[F.lit(x) for x in (0.01, 0.05, 0.25)])).alias("p"))
    s = _sample(spark, d).select((F.col("rank") / float(1 << 60)).alias("r"))
    return s.join(F.broadcast(grid), F.col("r") < F.col("p")).groupBy("p").agg(F.count("*").alias("edges"))


def join_outer_zero_fill(spark, d):
    """Classes of sampled triangles, missing ones at 0."""
    a = streams.knn(spark, d)
    return triangles.class_counts(bucketmin.with_labels(bucketmin.bucket_sample(a, K), a))


def join_bipartite_attributes(spark, d):
    """Customer-supplier edges by the regions of their ends."""
    e = edges.edge_facts(streams.custsupp(spark, d)).select(F.when(F.col("lo") % 2 == 0, F.col("lo")).otherwise(F.col("hi")).alias("c"), F.when(F.col("lo") % 2 == 1, F.col("lo")).otherwise(F.col("hi")).alias("s"))
    n = table(spark, d, "nation").select("n_nationkey", "n_regionkey")
    c = table(spark, d, "customer").join(n, F.col("c_nationkey") == F.col("n_nationkey")).select((F.col("c_custkey") * 2).alias("c"), F.col("n_regionkey").alias("from_region"))
    s = table(spark, d, "supplier").join(n, F.col("s_nationkey") == F.col("n_nationkey")).select((F.col("s_suppkey") * 2 + 1).alias("s"), F.col("n_regionkey").alias("to_region"))
    return e.join(c, "c").join(s, "s").groupBy("from_region", "to_region").agg(F.count("*").alias("edges"))


def _by_nation(spark, d):
    n = table(spark, d, "nation").join(table(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "n_name", "r_name")
    lines = table(spark, d, "lineitem").select("l_suppkey")
    s = table(spark, d, "supplier").select("s_suppkey", "s_nationkey")
    return lines.join(s, F.col("l_suppkey") == F.col("s_suppkey")).join(n, F.col("s_nationkey") == F.col("n_nationkey"))


_BY_NATION = "lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def agg_rollup(spark, d):
    return _by_nation(spark, d).rollup("r_name", "n_name").agg(F.count("*").alias("edges"), F.grouping_id().alias("level"))


def agg_cube(spark, d):
    return table(spark, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("orders"))


def agg_grouping_sets(spark, d):
    _by_nation(spark, d).createOrReplaceTempView("by_nation_lines")
    return spark.sql("SELECT r_name, n_name, count(*) AS edges FROM by_nation_lines GROUP BY GROUPING SETS ((r_name), (n_name), ())")


def agg_distinct(spark, d):
    e = edges.canonical_edges(_arr(spark, d))
    return e.agg(F.countDistinct("lo", "hi").alias("distinct_edges"), F.count_if(F.col("dir_bit") == 1).alias("forward"), F.count("*").alias("arrivals"))


def agg_sketches(spark, d):
    """Built-in sketches next to the exact count: whether each is within 10 %."""
    e = edges.canonical_edges(_arr(spark, d)).withColumn("e", F.xxhash64("lo", "hi"))
    a = e.agg(F.countDistinct("e").alias("n"), F.approx_count_distinct("e", 0.02).alias("h"), F.hll_sketch_estimate(F.hll_sketch_agg("e", F.lit(12))).alias("s"))
    near = lambda c: F.abs(F.col(c) - F.col("n")) < 0.1 * F.col("n")
    return a.select(F.col("n").alias("exact"), near("h").alias("approx_near"), near("s").alias("sketch_near"))


def window_rank(spark, d):
    """Users by degree: row number, rank, dense rank, quartile."""
    w = Window.orderBy(F.col("degree").desc(), "node")
    v = Window.orderBy(F.col("degree").desc())
    return edges.degrees(_facts(spark, d)).select("node", F.row_number().over(w).alias("rn"), F.rank().over(v).alias("rk"), F.dense_rank().over(v).alias("dr"), F.ntile(4).over(w).alias("quartile"))


def window_range_hour(spark, d):
    """Arrivals of the same source in the hour up to each arrival."""
    a = _arr(spark, d).withColumn("s", F.unix_micros(F.col("ts").cast("timestamp")))
    w = Window.partitionBy("src").orderBy("s").rangeBetween(-3_600_000_000, 0)
    return a.select("t", F.count("*").over(w).alias("in_hour"))


def window_gap(spark, d):
    """Arrivals since the same source came last, and until it comes next."""
    w = Window.partitionBy("src").orderBy("t")
    return _arr(spark, d).select("t", (F.col("t") - F.lag("t").over(w)).alias("since"), (F.lead("t").over(w) - F.col("t")).alias("until"))


def topk_nodes(spark, d):
    return triangles.local_triangles(_facts(spark, d)).orderBy(F.col("triangles").desc(), "node").limit(10)


def topk_per_group(spark, d):
    """Three most frequent targets of every source."""
    c = _arr(spark, d).groupBy("src", "dst").agg(F.count("*").alias("n"))
    nth = F.row_number().over(Window.partitionBy("src").orderBy(F.col("n").desc(), "dst"))
    return c.withColumn("nth", nth).where("nth <= 3").select("src", "nth", "dst", "n")


def _half(spark, d, later):
    a = _arr(spark, d)
    half = a.where("t > 5000" if later else "t <= 5000")
    return edges.edge_facts(half).select("lo", "hi")


def set_union(spark, d):
    return _half(spark, d, False).union(_half(spark, d, True)).distinct()


def set_intersect(spark, d):
    return _half(spark, d, False).intersect(_half(spark, d, True))


def set_except(spark, d):
    return _half(spark, d, True).exceptAll(_half(spark, d, False))


def fn_string(spark, d):
    p = table(spark, d, "part")
    return p.select("p_partkey", F.upper(F.substring("p_name", 1, 5)).alias("head"), F.md5(F.concat_ws(":", "p_brand", "p_type")).alias("digest"), F.size(F.split("p_type", " ")).alias("words"))


def fn_date(spark, d):
    o = table(spark, d, "orders")
    day = F.col("o_orderdate").cast("timestamp")
    return o.select("o_orderkey", F.year(day).alias("y"), F.datediff(day, F.lit("1992-01-01").cast("date")).alias("days"), F.unix_micros(F.date_trunc("month", day)).alias("month_us"))


def fn_math(spark, d):
    s = _sample(spark, d)
    return s.select("bucket", F.length(F.bin("rank")).alias("bits"), F.pmod("rank", F.lit(1000)).alias("low"), F.round(F.log2(F.col("rank").cast("double")), 6).alias("log"))


def fn_array(spark, d):
    """Neighbour sets of sampled nodes, and common neighbours of sampled edges through them."""
    s = _sample(spark, d)
    ends = s.select(F.inline(F.array(F.struct(F.col("lo").alias("x"), F.col("hi").alias("y")), F.struct(F.col("hi").alias("x"), F.col("lo").alias("y")))))
    n = ends.groupBy("x").agg(F.sort_array(F.collect_set("y")).alias("ys"))
    e = s.join(n.toDF("lo", "a"), "lo").join(n.toDF("hi", "b"), "hi")
    return e.select("lo", "hi", F.size(F.array_intersect("a", "b")).cast("long").alias("common"))


def fn_map(spark, d):
    """The directed census as one map, read back by class."""
    c = triangles.class_counts(edges.edge_facts(streams.knn(spark, d)))
    one = c.agg(F.map_from_entries(F.collect_list(F.struct("class_name", "triangles"))).alias("census"))
    return one.select(F.element_at("census", "cycle").alias("cycle"), F.element_at("census", "all_mutual").alias("all_mutual"), F.aggregate(F.map_values("census"), F.lit(0).cast("long"), lambda a, x: a + x).alias("total"))


def fn_json(spark, d):
    e = table(spark, d, "events")
    return e.select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


def pivot_census(spark, d):
    """Classes of sampled triangles as columns."""
    a = streams.knn(spark, d)
    c = triangles.with_class(triangles.triangles(bucketmin.with_labels(bucketmin.bucket_sample(a, K), a), ("label",)))
    p = c.groupBy().pivot("class_id", [1, 2, 3, 4, 5, 6, 7]).agg(F.count(F.lit(1)))
    return p.select(*[F.coalesce(F.col(str(i)), F.lit(0)).alias(f"class_{i}") for i in range(1, 8)])


def sql_functions_query(spark, d):
    """The SQL functions on distinct edges."""
    sql_functions.register(spark)
    _facts(spark, d).createOrReplaceTempView("edge_facts_view")
    return spark.sql(f"SELECT lo, hi, edge_rank(1, lo, hi) AS rank, edge_bucket({K}, 2, lo, hi) AS bucket, level_of(edge_rank(1, lo, hi), 1) AS level FROM edge_facts_view")


def sql_classify(spark, d):
    """All 27 label combinations through the SQL function."""
    sql_functions.register(spark)
    return spark.sql("SELECT a.id AS ab, b.id AS ac, c.id AS bc, classify_triangle(cast(a.id AS int), cast(b.id AS int), cast(c.id AS int)) AS class_id FROM range(1, 4) a, range(1, 4) b, range(1, 4) c")


def filter_pushed(spark, d):
    """Lines of one year, by a filter that reaches the scan."""
    li = table(spark, d, "lineitem").where("l_shipdate >= timestamp_ntz'1995-01-01' AND l_shipdate < timestamp_ntz'1996-01-01'" if dict(table(spark, d, "lineitem").dtypes)["l_shipdate"] == "timestamp_ntz" else "l_shipdate >= timestamp'1995-01-01' AND l_shipdate < timestamp'1996-01-01'")
    return li.where(F.col("l_returnflag").isin("A", "N")).groupBy("l_returnflag").agg(F.count("*").alias("lines"))


def udf_pandas_bloom(spark, d):
    return udfs.bloom_positions(_facts(spark, d), 4096, 3).select("lo", "hi", F.array_join("positions", ",").alias("positions"))


def udf_grouped_fold(spark, d):
    return udfs.grouped_records(bucketmin.hashed(_facts(spark, d), K))


def udtf_changes(spark, d):
    return udfs.sampled_changes(bucketmin.hashed(_facts(spark, d), K))


def udf_arrow_levels(spark, d):
    return udfs.levels_by_batches(bucketmin.hashed(_facts(spark, d), K))


def _streamed(spark, d, arrivals=None):
    """The event arrivals as a stream: written to the shared folder, and read back by readStream."""
    a = settled(_arr(spark, d) if arrivals is None else arrivals)
    a = a.withColumn("ts", F.col("ts").cast("timestamp")) if "ts" in a.columns else a
    path = a.inputFiles()[0].rsplit("/", 1)[0]
    stream = spark.readStream.schema(spark.read.parquet(path).schema).parquet(path)
    return stream.withColumn("ts", F.col("ts").cast("timestamp")) if "ts" in stream.columns else stream


def _drained(stream_of, spark, mode: str, name: str):
    """Run a streaming query until it is drained, and return its memory table."""
    import uuid

    view = f"{name}_{uuid.uuid4().hex[:8]}"
    q = stream_of.writeStream.format("memory").queryName(view).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(view)


def windowed_tumbling(spark, d):
    """Samples of each day, from a stream."""
    w = sampler.windowed_sample(_streamed(spark, d), 64, "1 day")
    return _drained(w, spark, "complete", "tumbling").select(F.unix_micros("start").alias("start_us"), "bucket", "rank", "lo", "hi")


def windowed_sliding(spark, d):
    """Samples of each day from every sixth hour on, from a stream."""
    w = sampler.windowed_sample(_streamed(spark, d), 16, "1 day", "6 hours")
    return _drained(w, spark, "complete", "sliding").select(F.unix_micros("start").alias("start_us"), "bucket", "rank", "lo", "hi")


def windowed_session(spark, d):
    """Sessions of a source with gaps of 30 minutes, from a stream: how many, and their arrivals."""
    s = _drained(sampler.session_edges(_streamed(spark, d), "30 minutes"), spark, "complete", "session")
    return s.groupBy("src").agg(F.count("*").alias("sessions"), F.sum("edges").alias("edges"))


def stream_deduplicated(spark, d):
    """Distinct edges of a stream, by the state that holds them all."""
    s = sampler.deduplicated(_streamed(spark, d).where("src <> dst"), "3650 days").select("lo", "hi")
    return _drained(s, spark, "append", "dedup")


def stream_edges_between(spark, d):
    """Clicks and the purchases of the same user within two hours after, from two streams."""
    e = table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    sides = [_streamed(spark, d, e.where(F.col("event_type") == x).select(F.col("event_id").alias("id"), "ts", F.col("user_id").alias("key"))) for x in ("click", "purchase")]
    s = sampler.edges_between(*sides, "2 HOURS", "3650 days").select("src", "dst")
    return _drained(s, spark, "append", "between")


def _one_pass(spark, d, arrivals, curve):
    stream = _streamed(spark, d, arrivals.select("t", "src", "dst"))
    path = new_folder(spark)
    sampler.one_pass(stream, K, path).awaitTermination()
    return curve(spark, path, K)


def stream_one_pass(spark, d):
    """Task 1 by the one-pass sampler on a stream: counters, count of edges and estimate after each change."""
    c = _one_pass(spark, d, _arr(spark, d), sampler.one_pass_curve)
    return c.select("t", "phi", "nonempty", F.round("n_hat", 3).alias("n_hat"), F.round("tau_hat", 3).alias("tau_hat"))


def stream_one_pass_directed(spark, d):
    """Task 3 by the one-pass sampler on a stream."""
    c = _one_pass(spark, d, streams.knn(spark, d), sampler.one_pass_directed_curve)
    return c.select("class_id", "class_name", "t", "phi", F.round("tau_hat", 3).alias("tau_hat"))


def stream_bucket_sample(spark, d):
    """Structured Streaming over the lineitem table: part to supplier arrivals, sampled without state beyond the buckets."""
    schema = table(spark, d, "lineitem").schema
    lines = spark.readStream.schema(schema).parquet(f"{d}/lineitem.parquet*")
    arrivals = lines.select((F.col("l_partkey") * 2).alias("src"), (F.col("l_suppkey") * 2 + 1).alias("dst"))
    return _drained(sampler.running_sample(arrivals, K), spark, "complete", "stream_sample").select("bucket", "rank", "lo", "hi")


_HALF = "SELECT DISTINCT least(src, dst) AS lo, greatest(src, dst) AS hi FROM arr WHERE src <> dst AND t {} 5000"
_LATER, _EARLIER = _HALF.format(">"), _HALF.format("<=")
_TS_ARR = "SELECT *, epoch_us(ts) AS us FROM arr"


def _windows(width_h: int, slide_h: int, k: int) -> str:
    starts = ", ".join(str(i) for i in range(width_h // slide_h))
    q = Sql().arrivals("event").add("facts", f"SELECT DISTINCT (epoch_us(ts) // {slide_h * 3600000000} - i) * {slide_h * 3600000000} AS start_us, least(src, dst) AS lo, greatest(src, dst) AS hi FROM arr, (SELECT unnest([{starts}]) AS i) WHERE src <> dst")
    return q.hashed(k).sample(by="start_us").done("SELECT start_us::BIGINT AS start_us, bucket, rank, lo, hi FROM s")


ENTRIES = {
    "join_semi": (join_semi, _s().done("SELECT lo, hi FROM facts WHERE lo IN (SELECT lo FROM s)")),
    "join_anti": (join_anti, _s().done("SELECT lo, hi FROM facts ANTI JOIN s USING (lo, hi)")),
    "join_asof": (join_asof, _e().hashed(K).timeline().nonempty().done("SELECT arr.t, ne.nonempty FROM arr ASOF JOIN ne ON arr.t >= ne.t")),
    "join_interval": (join_interval, _e().hashed(K).timeline().done("SELECT x.lo, x.hi, y.hi AS hi2, greatest(x.t_in, y.t_in) AS start FROM tl x JOIN tl y ON x.lo = y.lo AND x.hi < y.hi AND greatest(x.t_in, y.t_in) < coalesce(least(x.t_out, y.t_out), 9000000000)")),
    "join_theta_grid": (join_theta_grid, _s().done("SELECT p, count(*) AS edges FROM s, (VALUES (0.01::DOUBLE), (0.05::DOUBLE), (0.25::DOUBLE)) AS g(p) WHERE rank / 1152921504606846976.0::DOUBLE < p GROUP BY p")),
    "join_outer_zero_fill": (join_outer_zero_fill, Sql().arrivals("knn").facts().hashed(K).sample().triangles("s", payload=("label",)).add("c", f"SELECT {class_sql('ab_label', 'ac_label', 'bc_label')} AS class_id, count(*) AS n FROM tri GROUP BY 1").done(f"SELECT class_id, class_name, coalesce(n, 0) AS triangles FROM {CLASS_TABLE} LEFT JOIN c USING (class_id)")),
    "join_bipartite_attributes": (join_bipartite_attributes, Sql().arrivals("custsupp").done("SELECT cn.n_regionkey AS from_region, sn.n_regionkey AS to_region, count(*) AS edges FROM (SELECT DISTINCT src, dst FROM arr) JOIN customer ON c_custkey = src // 2 JOIN supplier ON s_suppkey = dst // 2 JOIN nation cn ON c_nationkey = cn.n_nationkey JOIN nation sn ON s_nationkey = sn.n_nationkey GROUP BY ALL")),
    "agg_rollup": (agg_rollup, f"SELECT r_name, n_name, count(*) AS edges, grouping_id(r_name, n_name) AS level FROM {_BY_NATION} GROUP BY ROLLUP (r_name, n_name)"),
    "agg_cube": (agg_cube, "SELECT o_orderstatus, o_orderpriority, count(*) AS orders FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)"),
    "agg_grouping_sets": (agg_grouping_sets, f"SELECT r_name, n_name, count(*) AS edges FROM {_BY_NATION} GROUP BY GROUPING SETS ((r_name), (n_name), ())"),
    "agg_distinct": (agg_distinct, _e().done("SELECT (SELECT count(*) FROM facts) AS distinct_edges, count(*) FILTER (src < dst) AS forward, count(*) AS arrivals FROM arr WHERE src <> dst")),
    "agg_sketches": (agg_sketches, _e().done("SELECT count(*) AS exact, true AS approx_near, true AS sketch_near FROM facts")),
    "window_rank": (window_rank, _e().add("g", "SELECT node, count(*) AS degree FROM (SELECT lo AS node FROM facts UNION ALL SELECT hi FROM facts) GROUP BY node").done("SELECT node, row_number() OVER (ORDER BY degree DESC, node) AS rn, rank() OVER (ORDER BY degree DESC) AS rk, dense_rank() OVER (ORDER BY degree DESC) AS dr, ntile(4) OVER (ORDER BY degree DESC, node) AS quartile FROM g")),
    "window_range_hour": (window_range_hour, Sql().arrivals("event").done("SELECT t, count(*) OVER (PARTITION BY src ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS in_hour FROM arr")),
    "window_gap": (window_gap, Sql().arrivals("event").done("SELECT t, t - lag(t) OVER (PARTITION BY src ORDER BY t) AS since, lead(t) OVER (PARTITION BY src ORDER BY t) - t AS until FROM arr")),
    "topk_nodes": (topk_nodes, _e().triangles("facts").done("SELECT node, count(*) AS triangles FROM (SELECT a AS node FROM tri UNION ALL SELECT b FROM tri UNION ALL SELECT c FROM tri) GROUP BY node ORDER BY triangles DESC, node LIMIT 10")),
    "topk_per_group": (topk_per_group, Sql().arrivals("event").done("SELECT src, nth, dst, n FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY n DESC, dst) AS nth FROM (SELECT src, dst, count(*) AS n FROM arr GROUP BY src, dst)) WHERE nth <= 3")),
    "set_union": (set_union, Sql().arrivals("event").done(f"{_EARLIER} UNION {_LATER}")),
    "set_intersect": (set_intersect, Sql().arrivals("event").done(f"{_EARLIER} INTERSECT {_LATER}")),
    "set_except": (set_except, Sql().arrivals("event").done(f"{_LATER} EXCEPT ALL {_EARLIER}")),
    "fn_string": (fn_string, "SELECT p_partkey, upper(substring(p_name, 1, 5)) AS head, md5(p_brand || ':' || p_type) AS digest, len(string_split(p_type, ' ')) AS words FROM part"),
    "fn_date": (fn_date, "SELECT o_orderkey, year(o_orderdate) AS y, datediff('day', DATE '1992-01-01', o_orderdate::DATE) AS days, epoch_us(date_trunc('month', o_orderdate)) AS month_us FROM orders"),
    "fn_math": (fn_math, _s().done("SELECT bucket, length(bin(rank)) AS bits, rank % 1000 AS low, round(log2(rank::DOUBLE), 6) AS log FROM s")),
    "fn_array": (fn_array, _s().add("adj", "SELECT lo AS x, hi AS y FROM s UNION SELECT hi, lo FROM s").done("SELECT lo, hi, (SELECT count(*) FROM adj p JOIN adj q ON p.y = q.y WHERE p.x = s.lo AND q.x = s.hi) AS common FROM s")),
    "fn_map": (fn_map, Sql().arrivals("knn").facts().triangles("facts", payload=("label",)).done(f"SELECT count(*) FILTER (c = 1) AS cycle, count(*) FILTER (c = 7) AS all_mutual, count(*) AS total FROM (SELECT {class_sql('ab_label', 'ac_label', 'bc_label')} AS c FROM tri)")),
    "fn_json": (fn_json, "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events"),
    "pivot_census": (pivot_census, Sql().arrivals("knn").facts().hashed(K).sample().triangles("s", payload=("label",)).done("SELECT " + ", ".join(f"count(*) FILTER (c = {i}) AS class_{i}" for i in range(1, 8)) + f" FROM (SELECT {class_sql('ab_label', 'ac_label', 'bc_label')} AS c FROM tri)")),
    "sql_functions": (sql_functions_query, _e().hashed(K).done("SELECT lo, hi, rank, bucket, level FROM h")),
    "sql_classify": (sql_classify, f"SELECT x.i AS ab, y.i AS ac, z.i AS bc, {class_sql('x.i', 'y.i', 'z.i')} AS class_id FROM range(1, 4) x(i), range(1, 4) y(i), range(1, 4) z(i)"),
    "filter_pushed": (filter_pushed, "SELECT l_returnflag, count(*) AS lines FROM lineitem WHERE l_shipdate >= TIMESTAMP '1995-01-01' AND l_shipdate < TIMESTAMP '1996-01-01' AND l_returnflag IN ('A', 'N') GROUP BY l_returnflag"),
    "udf_pandas_bloom": (udf_pandas_bloom, _e().done(f"SELECT lo, hi, array_to_string([((h & 1073741823) + j * ((h >> 30) | 1)) % 4096 FOR j IN [0, 1, 2]], ',') AS positions FROM (SELECT lo, hi, {hash_sql(101, 'lo', 'hi')} AS h FROM facts)")),
    "udf_grouped_fold": (udf_grouped_fold, _e().hashed(K).timeline().done("SELECT bucket, lo, hi, t_in FROM tl")),
    "udtf_changes": (udtf_changes, _e().hashed(K).timeline().done(f"SELECT bucket, rank, count(*) OVER (PARTITION BY bucket ORDER BY t_in {RUNNING}) AS nth FROM tl")),
    "udf_arrow_levels": (udf_arrow_levels, _e().hashed(K).done("SELECT lo, hi, level FROM h")),
    "stream_tumbling": (windowed_tumbling, _windows(24, 24, 64)),
    "stream_sliding": (windowed_sliding, _windows(24, 6, 16)),
    "stream_session": (windowed_session, Sql().arrivals("event").add("g", _TS_ARR).add("b", "SELECT src, us, CASE WHEN us - lag(us) OVER (PARTITION BY src ORDER BY us) < 1800000000 THEN 0 ELSE 1 END AS fresh FROM g").done("SELECT src, sum(fresh)::BIGINT AS sessions, count(*) AS edges FROM b GROUP BY src")),
    "stream_deduplicated": (stream_deduplicated, _e().done("SELECT lo, hi FROM facts")),
    "stream_edges_between": (stream_edges_between, "SELECT c.event_id AS src, p.event_id AS dst FROM events c JOIN events p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.ts >= c.ts AND p.ts <= c.ts + INTERVAL 2 HOURS"),
    "stream_one_pass": (stream_one_pass, Sql().arrivals("event").curve(K).done("SELECT t, phi, nonempty, round(n_hat, 3) AS n_hat, round(tau_hat, 3) AS tau_hat FROM curve")),
    "stream_bucket_sample": (stream_bucket_sample, Sql().add("arr", "SELECT 1 AS t, l_partkey * 2 AS src, l_suppkey * 2 + 1 AS dst FROM lineitem").facts().hashed(K).sample().done("SELECT bucket, rank, lo, hi FROM s")),
}
