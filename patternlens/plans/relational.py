"""Relational operators that users of the methods need around them, each as a query with its SQL."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from patternlens.functions.columns import micros
from patternlens.operators import sampling as S
from patternlens.operators import scoring as C
from patternlens.plans import fragments as X
from patternlens.plans import scenarios as P
from patternlens.plans.methods import _NEAR, _SEQ, QUERIES, SQL, inline, matches, planted_states, query, r6, symbols
from patternlens.sources.tables import table

__all__ = ["QUERIES", "SQL"]


@query("op_scan_prune", "SELECT event_type, count(*) AS n FROM events WHERE user_id < 50 GROUP BY 1")
def op_scan_prune(spark, d):
    return table(spark, d, "events").where(F.col("user_id") < 50).groupBy("event_type").agg(F.count("*").alias("n"))


@query("op_filter_tag", "SELECT event_id, value FROM events WHERE event_type LIKE 'p%' AND value BETWEEN 10 AND 20")
def op_filter_tag(spark, d):
    return table(spark, d, "events").where(F.col("event_type").like("p%") & F.col("value").between(10, 20)).select("event_id", "value")


@query("op_case_gain", f"WITH {X.events()} SELECT {X.gain('mixed')} AS gain, count(*) AS n FROM ev GROUP BY 1")
def op_case_gain(spark, d):
    return P.events_rows(spark, d).groupBy(P.gain("mixed").alias("gain")).agg(F.count("*").alias("n"))


@query("op_join_topology", "SELECT r_name, n_name, count(*) AS suppliers FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2")
def op_join_topology(spark, d):
    s, n, r = (table(spark, d, t) for t in ("supplier", "nation", "region"))
    return s.join(F.broadcast(n), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name", "n_name").agg(F.count("*").alias("suppliers"))


@query("op_join_smj", "SELECT o_orderpriority, l_returnflag, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2")
def op_join_smj(spark, d):
    li, o = table(spark, d, "lineitem").select("l_orderkey", "l_returnflag"), table(spark, d, "orders").select("o_orderkey", "o_orderpriority")
    return li.hint("merge").join(o, F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority", "l_returnflag").agg(F.count("*").alias("n"))


@query("op_join_hash", "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def op_join_hash(spark, d):
    return table(spark, d, "orders").join(table(spark, d, "customer").hint("shuffle_hash"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n"))


_SPANS = "marks(kind, b, e) AS (VALUES ('straggler', 96, 107), ('straggler', 216, 227), ('imbalance', 48, 59), ('imbalance', 168, 179))"
MARKS = [("straggler", 96, 107), ("straggler", 216, 227), ("imbalance", 48, 59), ("imbalance", 168, 179)]


@query("op_join_between", f"WITH {X.planted()}, {_SPANS} SELECT kind, device, round(avg(util), 6) AS util FROM tr JOIN marks ON sample_id BETWEEN b AND e GROUP BY 1, 2")
def op_join_between(spark, d):
    m = inline(spark, MARKS, "kind string, b bigint, e bigint")
    return P.planted(spark, d).join(F.broadcast(m), F.col("sample_id").between(F.col("b"), F.col("e"))).groupBy("kind", "device").agg(F.round(F.avg("util"), 6).alias("util"))


@query("op_join_interval", f"{_SEQ}, sp AS (SELECT i * 7 AS b, i * 7 + i % 5 AS e FROM range(0, 100) r(i)) SELECT b, count(*) AS n, CAST(sum(state) AS BIGINT) AS s FROM sp JOIN seq ON sample_id BETWEEN b AND e GROUP BY b")
def op_join_interval(spark, d):
    """A range join by bins: intervals are put in every bin of 64 samples that they touch, samples in theirs, so that the join is by equality."""
    sp = spark.range(100).select((F.col("id") * 7).alias("b"), (F.col("id") * 7 + F.col("id") % 5).alias("e"))
    sp = sp.withColumn("bin", F.explode(F.sequence(F.floor(F.col("b") / 64), F.floor(F.col("e") / 64))))
    s = planted_states(spark, d).select("sample_id", "state", F.floor(F.col("sample_id") / 64).alias("bin"))
    return sp.join(s, "bin").where(F.col("sample_id").between(F.col("b"), F.col("e"))).groupBy("b").agg(F.count("*").alias("n"), F.sum("state").cast("bigint").alias("s"))


@query("op_join_asof", f"WITH {X.counters()}, polls AS (SELECT i * 24 + 11 AS at, CAST(dv AS INT) AS device FROM range(0, 30) a(i), range(0, 4) b(dv)), c AS (SELECT device, sample_id, sum(bytes_total) AS v FROM counters WHERE app_id = 'view' GROUP BY 1, 2) SELECT p.at, p.device, CAST(c.v AS DECIMAL(20,2)) AS v FROM polls p ASOF LEFT JOIN c ON p.device = c.device AND p.at >= c.sample_id")
def op_join_asof(spark, d):
    """The last reading at or before each poll: both in one order, the last value carried on."""
    c = S.to_counters(P.events_rows(spark, d)).where("app_id = 'view'").select("device", F.col("sample_id").alias("at"), F.col("bytes_total").alias("v"), F.lit(0).alias("o"))
    polls = spark.range(30).select((F.col("id") * 24 + 11).alias("at")).crossJoin(F.broadcast(spark.range(4).select(F.col("id").cast("int").alias("device"))))
    both = c.unionByName(polls.select("device", "at", F.lit(None).cast(S.BYTES).alias("v"), F.lit(1).alias("o")))
    w = W.partitionBy("device").orderBy("at", "o").rowsBetween(W.unboundedPreceding, 0)
    return both.withColumn("v", F.last("v", ignorenulls=True).over(w)).where("o = 1").select("at", "device", "v")


@query("op_join_semi", "SELECT count(*) AS n FROM events WHERE user_id IN (SELECT user_id FROM events WHERE event_type = 'error')")
def op_join_semi(spark, d):
    e = table(spark, d, "events")
    return e.join(e.where("event_type = 'error'").select("user_id"), "user_id", "left_semi").agg(F.count("*").alias("n"))


@query("op_join_anti", "SELECT count(*) AS n FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)")
def op_join_anti(spark, d):
    return table(spark, d, "customer").join(table(spark, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").agg(F.count("*").alias("n"))


@query("op_join_full", f"WITH {X.events()}, a AS (SELECT sample_id, sum(bytes) AS x FROM ev WHERE device = 0 AND app_id = 'view' GROUP BY 1), b AS (SELECT sample_id, sum(bytes) AS y FROM ev WHERE device = 1 AND app_id = 'view' GROUP BY 1) SELECT coalesce(a.sample_id, b.sample_id) AS sample_id, CAST(x AS DECIMAL(20,2)) AS x, CAST(y AS DECIMAL(20,2)) AS y FROM a FULL JOIN b ON a.sample_id = b.sample_id")
def op_join_full(spark, d):
    rows = S.select_apps(P.events_rows(spark, d), ["view"])
    a, b = (S.per_sample(rows.where(F.col("device") == k), by=["sample_id"]).withColumnRenamed("bytes", n) for k, n in ((0, "x"), (1, "y")))
    return a.join(b, "sample_id", "full")


@query("op_cross_grid", "SELECT CAST(i AS BIGINT) AS sample_id, n_nationkey AS device FROM range(0, 10) r(i), nation")
def op_cross_grid(spark, d):
    return spark.range(10).withColumnRenamed("id", "sample_id").crossJoin(F.broadcast(table(spark, d, "nation").select(F.col("n_nationkey").alias("device"))))


@query("op_rollup", f"WITH {X.events()} SELECT app_id, device, count(*) AS n FROM ev GROUP BY ROLLUP (app_id, device)")
def op_rollup(spark, d):
    return P.events_rows(spark, d).rollup("app_id", "device").agg(F.count("*").alias("n"))


@query("op_cube", f"WITH {X.events()} SELECT app_id, device, count(*) AS n FROM ev GROUP BY CUBE (app_id, device)")
def op_cube(spark, d):
    return P.events_rows(spark, d).cube("app_id", "device").agg(F.count("*").alias("n"))


@query("op_gsets", f"WITH {X.events()} SELECT app_id, device, count(*) AS n FROM ev GROUP BY GROUPING SETS ((app_id), (device))")
def op_gsets(spark, d):
    rows = P.events_rows(spark, d)
    return rows.groupingSets([["app_id"], ["device"]], "app_id", "device").agg(F.count("*").alias("n"))


@query("op_pivot", f"WITH {X.events()} SELECT app_id, count(*) FILTER (WHERE device = 0) AS d0, count(*) FILTER (WHERE device = 1) AS d1, count(*) FILTER (WHERE device = 2) AS d2, count(*) FILTER (WHERE device = 3) AS d3 FROM ev GROUP BY 1")
def op_pivot(spark, d):
    p = P.events_rows(spark, d).groupBy("app_id").pivot("device", [0, 1, 2, 3]).agg(F.count(F.lit(1)))
    return p.select("app_id", *[F.coalesce(F.col(str(k)), F.lit(0)).alias(f"d{k}") for k in range(4)])


@query("op_unpivot", f"WITH {X.events()} SELECT app_id, m AS metric, CAST(v AS BIGINT) AS v FROM (SELECT app_id, count(*) AS n, count(DISTINCT device) AS k FROM ev GROUP BY 1) UNPIVOT (v FOR m IN (n, k))")
def op_unpivot(spark, d):
    a = P.events_rows(spark, d).groupBy("app_id").agg(F.count("*").alias("n"), F.countDistinct("device").alias("k"))
    return a.unpivot(["app_id"], ["n", "k"], "metric", "v")


@query("op_win_rank", "SELECT event_id, CAST(row_number() OVER w AS INT) AS rn, CAST(rank() OVER w AS INT) AS rk, CAST(dense_rank() OVER w AS INT) AS dr, CAST(ntile(4) OVER (PARTITION BY event_type ORDER BY value, event_id) AS INT) AS q FROM events WINDOW w AS (PARTITION BY event_type ORDER BY value DESC, event_id)")
def op_win_rank(spark, d):
    w = W.partitionBy("event_type").orderBy(F.desc("value"), "event_id")
    return table(spark, d, "events").select("event_id", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(W.partitionBy("event_type").orderBy("value", "event_id")).alias("q"))


@query("op_win_lag", "SELECT event_id, lag(event_id) OVER w AS p, lead(event_id) OVER w AS n, first_value(event_id) OVER w AS f FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)")
def op_win_lag(spark, d):
    w = W.partitionBy("user_id").orderBy("event_id")
    return table(spark, d, "events").select("event_id", F.lag("event_id").over(w).alias("p"), F.lead("event_id").over(w).alias("n"), F.first("event_id").over(w).alias("f"))


@query("op_win_roll", f"WITH {X.planted('baseline')} SELECT sample_id, device, round(avg(util) OVER (PARTITION BY device ORDER BY sample_id ROWS 5 PRECEDING), 6) AS m FROM tr")
def op_win_roll(spark, d):
    return C.rolling(P.planted(spark, d, "baseline"), 6, "util", ("device",), 100).select("sample_id", "device", r6("avg", "m"))


@query("op_win_range", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW) AS n FROM events")
def op_win_range(spark, d):
    e = table(spark, d, "events").withColumn("us", micros(F.col("ts")))
    return e.select("event_id", F.count("*").over(W.partitionBy("user_id").orderBy("us").rangeBetween(-86_400_000_000, 0)).alias("n"))


@query("op_topk", "SELECT event_type, event_id, value FROM (SELECT *, row_number() OVER (PARTITION BY event_type ORDER BY value DESC, event_id) AS rn FROM events) WHERE rn <= 5")
def op_topk(spark, d):
    w = W.partitionBy("event_type").orderBy(F.desc("value"), "event_id")
    return table(spark, d, "events").withColumn("rn", F.row_number().over(w)).where("rn <= 5").select("event_type", "event_id", "value")


@query("op_setops", "SELECT 'both' AS what, count(*) AS n FROM (SELECT user_id FROM events WHERE event_type = 'view' INTERSECT SELECT user_id FROM events WHERE event_type = 'error') UNION ALL SELECT 'only', count(*) FROM (SELECT user_id FROM events WHERE event_type = 'view' EXCEPT SELECT user_id FROM events WHERE event_type = 'error') UNION ALL SELECT 'either', count(*) FROM (SELECT user_id FROM events WHERE event_type = 'view' UNION SELECT user_id FROM events WHERE event_type = 'error')")
def op_setops(spark, d):
    e = table(spark, d, "events")
    a, b = e.where("event_type = 'view'").select("user_id"), e.where("event_type = 'error'").select("user_id")
    out = None
    for name, x in (("both", a.intersect(b)), ("only", a.subtract(b)), ("either", a.union(b).distinct())):
        p = x.agg(F.count("*").alias("n")).select(F.lit(name).alias("what"), "n")
        out = p if out is None else out.unionByName(p)
    return out


@query("op_distinct_stats", "SELECT event_type, count(DISTINCT user_id) AS users, round(quantile_cont(value, 0.5), 6) AS med, round(stddev_pop(value), 6) AS sd, max(value) AS top FROM events GROUP BY 1")
def op_distinct_stats(spark, d):
    return table(spark, d, "events").groupBy("event_type").agg(F.countDistinct("user_id").alias("users"), F.round(F.percentile("value", F.lit(0.5)), 6).alias("med"), F.round(F.stddev_pop("value"), 6).alias("sd"), F.max("value").alias("top"))


@query("op_host_traffic", "SELECT regexp_extract(url, '://([^/]+)', 1) AS host, count(*) AS n, CAST(max(length(html)) AS INT) AS longest FROM pages GROUP BY 1")
def op_host_traffic(spark, d):
    return table(spark, d, "pages").groupBy(F.regexp_extract("url", "://([^/]+)", 1).alias("host")).agg(F.count("*").alias("n"), F.max(F.char_length("html")).alias("longest"))


@query("op_weekday", "SELECT CAST(dayofweek(ts) + 1 AS INT) AS weekday, CAST(sum(CAST(value AS DECIMAL(18,2))) AS DECIMAL(20,2)) AS bytes FROM events GROUP BY 1")
def op_weekday(spark, d):
    return table(spark, d, "events").groupBy(F.dayofweek("ts").alias("weekday")).agg(F.sum(F.col("value").cast("decimal(18,2)")).cast("decimal(20,2)").alias("bytes"))


@query("op_json_k", "SELECT CAST(json_extract(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
def op_json_k(spark, d):
    return table(spark, d, "events").groupBy(F.get_json_object("props", "$.k").cast("bigint").alias("k")).agg(F.count("*").alias("n"))


@query("op_part_apps", "SELECT p_brand AS app_id, CAST(sum(CAST(l_quantity AS DECIMAL(18,2))) AS DECIMAL(20,2)) AS bytes FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")
def op_part_apps(spark, d):
    li, p = table(spark, d, "lineitem").select("l_partkey", "l_quantity"), table(spark, d, "part").select("p_partkey", "p_brand")
    return li.join(p, F.col("l_partkey") == F.col("p_partkey")).groupBy(F.col("p_brand").alias("app_id")).agg(F.sum(F.col("l_quantity").cast("decimal(18,2)")).cast("decimal(20,2)").alias("bytes"))


@query("op_arrays", "SELECT vec_id, round(list_max(embedding)::DOUBLE, 5) AS top, CAST(list_position(embedding, list_max(embedding)) AS BIGINT) AS place FROM embeddings")
def op_arrays(spark, d):
    return table(spark, d, "embeddings").select("vec_id", F.round(F.array_max("embedding").cast("double"), 5).alias("top"), F.array_position("embedding", F.array_max("embedding")).alias("place"))


# --- sources, table functions and streams ------------------------------------------------------------------------------------------------


@query("op_feed", "SELECT 0::INT AS device, 24::BIGINT AS n UNION ALL SELECT 1, 24 UNION ALL SELECT 2, 24")
def op_feed(spark, d):
    from patternlens.sources.feed import register

    register(spark)
    return spark.read.format("counter_feed").options(devices=3, samples=24).load().groupBy("device").agg(F.count("*").alias("n"))


@query("op_formats", "SELECT 'csv' AS format, count(*) AS n FROM nation UNION ALL SELECT 'json', count(*) FROM nation UNION ALL SELECT 'orc', count(*) FROM nation")
def op_formats(spark, d):
    from patternlens.sources.tables import scratch

    n, out = table(spark, d, "nation"), None
    base = scratch(spark, "formats")
    for f in ("csv", "json", "orc"):
        n.write.format(f).save(f"{base}/{f}")
        p = spark.read.format(f).schema(n.schema).load(f"{base}/{f}").agg(F.count("*").alias("n")).select(F.lit(f).alias("format"), "n")
        out = p if out is None else out.unionByName(p)
    return out


@query("op_udtf_runs", f"{_SEQ}, {X.runs()} SELECT CAST(state AS VARCHAR) AS state, start, len, bucket FROM runs")
def op_udtf_runs(spark, d):
    from patternlens.functions.tablefunctions import register

    register(spark)
    planted_states(spark, d).select(F.lit("t").alias("trace_id"), "sample_id", F.col("state").cast("string").alias("state")).createOrReplaceTempView("pl_states")
    return spark.sql("SELECT state, start, len, bucket FROM state_runs(TABLE(pl_states))")


@query("op_udtf_score", _NEAR + ", txt AS (SELECT string_agg(symbol, '' ORDER BY sample_id) AS t FROM near WHERE sig = 'short'), cand AS (SELECT e, b, t[b + 1 : e + 1] AS part FROM txt, range(0, 720) x(e), LATERAL (SELECT unnest(range(greatest(0, e - 19), e + 1)) AS b)) SELECT CAST(min(b) AS BIGINT) AS begin_id, CAST(e AS BIGINT) AS end_id FROM cand WHERE regexp_full_match(part, 'IB{1,10}I') GROUP BY e")
def op_udtf_score(spark, d):
    from patternlens.functions.tablefunctions import register

    register(spark)
    symbols(spark, d).where("sig = 'short'").select(F.lit("t").alias("trace_id"), "sample_id", "symbol", "similarity").createOrReplaceTempView("pl_symbols")
    return spark.sql("SELECT begin_id, end_id FROM score_signature(TABLE(pl_symbols), 'I B{1,10} I', 20)")


@query("op_udf_bucket", "SELECT n, CAST(pow(10, length(CAST(n AS VARCHAR)) - 1) AS BIGINT) AS bucket FROM (SELECT unnest([1, 9, 10, 99, 100])::BIGINT AS n)")
def op_udf_bucket(spark, d):
    from patternlens.functions.tablefunctions import register

    register(spark)
    return inline(spark, [(n,) for n in (1, 9, 10, 99, 100)], "n bigint").select("n", F.expr("power_bucket(n)").alias("bucket"))


@query("op_match_cover", "SELECT 1::INT AS ok")
def op_match_cover(spark, d):
    """No match is longer than the buffer or ends before it begins."""
    m = matches(spark, d).where((F.col("end_id") < F.col("begin_id")) | (F.col("end_id") - F.col("begin_id") >= 50))
    return m.agg((F.count("*") == 0).cast("int").alias("ok"))


@query("st_windowed_bytes", "SELECT CAST((epoch_us(ts) - 1704067200000000) // 3600000000 AS BIGINT) AS sample_id, CAST(user_id % 4 AS INT) AS device, CAST(sum(CAST(value AS DECIMAL(18,2))) AS DECIMAL(20,2)) AS bytes FROM events WHERE ts < (SELECT date_trunc('hour', max(ts) - INTERVAL 2 HOUR) FROM events) GROUP BY 1, 2")
def st_windowed_bytes(spark, d):
    """Tumbling windows of the stream, as far as the watermark has closed them."""
    from patternlens.functions.columns import ORIGIN_2024
    from patternlens.sources.tables import scratch
    from patternlens.streaming.scorer import windowed_bytes

    schema = table(spark, d, "events").schema
    base = scratch(spark, "stream")
    table(spark, d, "events").repartitionByRange(4, "event_id").sortWithinPartitions("event_id").write.parquet(f"{base}/in")
    s = spark.readStream.schema(schema).parquet(f"{base}/in")
    w = windowed_bytes(s, F.col("user_id") % 4, F.col("value"), origin=ORIGIN_2024)
    q = w.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/state").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    limit = table(spark, d, "events").agg(F.floor((micros(F.max("ts")) - ORIGIN_2024 - 7_200_000_000) / 3_600_000_000).alias("m"))
    return spark.read.schema("sample_id bigint, device int, bytes decimal(20,2)").parquet(f"{base}/out").crossJoin(F.broadcast(limit)).where("sample_id < m").drop("m")


@query("st_scores", _NEAR.replace("WITH ", "WITH ", 1) + ", txt AS (SELECT string_agg(symbol, '' ORDER BY sample_id) AS t FROM near WHERE sig = 'lopsided'), cand AS (SELECT e, b, t[b + 1 : e + 1] AS part FROM txt, range(0, 720) x(e), LATERAL (SELECT unnest(range(greatest(0, e - 49), e + 1)) AS b)) SELECT CAST(min(b) AS BIGINT) AS begin_id, CAST(e AS BIGINT) AS end_id FROM cand WHERE regexp_full_match(part, 'PP*') GROUP BY e")
def st_scores(spark, d):
    """The stateful scorer over a stream of symbols in several files."""
    from patternlens.plans.methods import sigs
    from patternlens.sources.tables import scratch
    from patternlens.streaming.scorer import score_stream

    base = scratch(spark, "stream")
    sym = symbols(spark, d).where("sig = 'lopsided'").select(F.lit("t").alias("trace_id"), "sig", "sample_id", "symbol", "similarity")
    sym.repartitionByRange(5, "sample_id").write.parquet(f"{base}/in")
    s = spark.readStream.schema(sym.schema).parquet(f"{base}/in")
    q = score_stream(s, sigs(), 50, hold=720).writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/state").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema("trace_id string, sig string, begin_id bigint, end_id bigint, score double").parquet(f"{base}/out").select("begin_id", "end_id")


def _streamed(spark, d, make, schema: str):
    """The rows of a stream over the events, in files by event_id, once all is read."""
    from patternlens.sources.tables import scratch

    e, base = table(spark, d, "events"), scratch(spark, "stream")
    e.repartitionByRange(4, "event_id").sortWithinPartitions("event_id").write.parquet(f"{base}/in")
    q = make(spark.readStream.schema(e.schema).parquet(f"{base}/in")).writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/state").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(schema).parquet(f"{base}/out")


_CLOSED = "(SELECT date_trunc('hour', max(ts) - INTERVAL 6 HOUR) FROM events)"


@query("st_sliding_bytes", f"SELECT w AS sample_id, device, CAST(sum(bytes) AS DECIMAL(20,2)) AS bytes FROM (SELECT unnest([h - 1, h]) AS w, device, bytes FROM (SELECT CAST((epoch_us(ts) - 1704067200000000) // 3600000000 AS BIGINT) AS h, CAST(user_id % 4 AS INT) AS device, CAST(value AS DECIMAL(18,2)) AS bytes FROM events)) WHERE w < (epoch_us({_CLOSED}) - 1704067200000000) // 3600000000 GROUP BY 1, 2")
def st_sliding_bytes(spark, d):
    """Windows of two hours that begin every hour, as far as the watermark has closed them."""
    from patternlens.functions.columns import ORIGIN_2024
    from patternlens.streaming.scorer import windowed_bytes

    out = _streamed(spark, d, lambda s: windowed_bytes(s, F.col("user_id") % 4, F.col("value"), "2 hours", origin=ORIGIN_2024, slide="1 hour"), "sample_id bigint, device int, bytes decimal(20,2)")
    limit = table(spark, d, "events").agg(F.floor((micros(F.max("ts")) - ORIGIN_2024 - 6 * 3_600_000_000) / 3_600_000_000).alias("m"))
    return out.crossJoin(F.broadcast(limit)).where("sample_id < m").drop("m")


@query(
    "st_sessions",
    f"""WITH h AS (SELECT CAST(user_id % 4 AS INT) AS device, ts, value FROM events WHERE value > 100), l AS (SELECT *, lag(ts) OVER (PARTITION BY device ORDER BY ts) AS p FROM h),
    n AS (SELECT *, sum(CASE WHEN p IS NULL OR ts >= p + INTERVAL 1 HOUR THEN 1 ELSE 0 END) OVER (PARTITION BY device ORDER BY ts ROWS UNBOUNDED PRECEDING) AS no FROM l),
    s AS (SELECT device, min(ts) AS opened, max(ts) AS closed, max(value) AS peak, count(*) AS n FROM n GROUP BY device, no)
    SELECT device, epoch_us(opened) AS opened, epoch_us(closed) AS closed, round(peak, 6) AS peak, n FROM s WHERE closed < (SELECT date_trunc('hour', max(ts) - INTERVAL 6 HOUR) FROM h)""",
)
def st_sessions(spark, d):
    """Alerts as sessions: events above a level that are less than an hour apart, as far as the watermark, which follows these events, has closed them."""
    from patternlens.streaming.scorer import alert_sessions

    make = lambda s: alert_sessions(s.select((F.col("user_id") % 4).cast("int").alias("device"), F.col("ts").alias("at"), F.col("value").alias("score")), 100.0, keys=["device"])
    out = _streamed(spark, d, make, "device int, opened timestamp, closed timestamp, peak double, n bigint")
    limit = table(spark, d, "events").where("value > 100").agg(F.date_trunc("hour", (F.max("ts") - F.expr("INTERVAL 6 HOURS")).cast("timestamp")).alias("m"))
    out = out.crossJoin(F.broadcast(limit)).where("closed < m").drop("m")
    return out.select("device", F.unix_micros("opened").alias("opened"), F.unix_micros("closed").alias("closed"), r6("peak"), "n")


@query("st_static_join", "SELECT name, count(*) AS n FROM events JOIN (VALUES (0, 'l1'), (1, 'l2'), (2, 's1'), (3, 's2')) t(device, name) ON user_id % 4 = device GROUP BY name")
def st_static_join(spark, d):
    """A stream joined to the topology."""
    t = P.topology_4(spark).select("device", "name")
    out = _streamed(spark, d, lambda s: s.join(F.broadcast(t), (F.col("user_id") % 4).cast("int") == F.col("device")).select("event_id", "name"), "event_id bigint, name string")
    return out.groupBy("name").agg(F.count("*").alias("n"))


@query("st_stream_join", "SELECT a.event_id, b.event_id AS other FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 30 MINUTE WHERE a.event_type = 'view' AND b.event_type = 'purchase'")
def st_stream_join(spark, d):
    """Two streams: each view with its user's purchases in the next half hour."""

    def make(s):
        s = s.withColumn("ts", F.col("ts").cast("timestamp"))
        a = s.where("event_type = 'view'").select("event_id", F.col("user_id").alias("u"), F.col("ts").alias("t")).withWatermark("t", "1 hour")
        b = s.where("event_type = 'purchase'").select(F.col("event_id").alias("other"), "user_id", "ts").withWatermark("ts", "1 hour")
        return a.join(b, F.expr("u = user_id AND ts > t AND ts <= t + INTERVAL 30 MINUTES")).select("event_id", "other")

    return _streamed(spark, d, make, "event_id bigint, other bigint")


@query("st_late_rows", "SELECT count(*) AS late FROM events WHERE event_id < (SELECT (min(event_id) + max(event_id)) // 2 FROM events)")
def st_late_rows(spark, d):
    """How many rows came too late: the older half of the events after the newer one, which comes in two parts as a watermark holds for the batch after the next."""
    from patternlens.functions.columns import ORIGIN_2024
    from patternlens.sources.tables import scratch
    from patternlens.streaming.scorer import dropped_rows, windowed_bytes

    e, base = table(spark, d, "events"), scratch(spark, "stream")
    half = e.agg(F.floor((F.min("event_id") + F.max("event_id")) / 2)).first()[0]
    new = F.col("event_id") >= half
    for part in (e.where(new & (F.col("event_id") % 2 == 0)), e.where(new & (F.col("event_id") % 2 == 1)), e.where(~new)):
        part.coalesce(1).write.mode("append").parquet(f"{base}/in")
    s = spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(f"{base}/in")
    w = windowed_bytes(s, F.col("user_id") % 4, F.col("value"), origin=ORIGIN_2024)
    q = w.writeStream.format("noop").option("checkpointLocation", f"{base}/state").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    return inline(spark, [(dropped_rows(q),)], "late bigint")


@query("op_sink_partitioned", "SELECT event_type, count(*) AS n, round(sum(value), 4) AS total FROM events WHERE event_type IN ('view', 'click') GROUP BY 1")
def op_sink_partitioned(spark, d):
    """Written in a folder a type, and read back from two of them alone."""
    from patternlens.sources.tables import scratch

    path = scratch(spark, "parts")
    e = table(spark, d, "events").select("event_id", "value", "event_type")
    e.repartition("event_type").write.mode("append").partitionBy("event_type").parquet(path)
    return spark.read.schema(e.schema).parquet(path).where(F.col("event_type").isin("view", "click")).groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))


@query("op_sink_feed", "SELECT device, count(*) AS n FROM range(0, 3) t(device), range(0, 24) s(i) GROUP BY device")
def op_sink_feed(spark, d):
    """Written by the feed's own writer and read back."""
    from patternlens.sources.feed import register
    from patternlens.sources.tables import scratch

    register(spark)
    path = scratch(spark, "feed")
    spark.read.format("counter_feed").options(devices=3, samples=24).load().write.format("counter_feed").option("path", f"{path}/dump").mode("append").save()
    return spark.read.format("counter_feed").option("path", f"{path}/dump").load().groupBy(F.col("device").cast("bigint").alias("device")).agg(F.count("*").alias("n"))


@query("op_math", "SELECT event_id, round(ln(1 + value), 6) AS log, round(sqrt(value), 6) AS root, round(pow(value, 1.5), 4) AS power, CAST(floor(value / 10) AS BIGINT) AS ten, round(value - 10 * floor(value / 10), 6) AS rest, CAST(sign(value - 50) AS INT) AS side, round(atan2(value, 50), 6) AS angle FROM events")
def op_math(spark, d):
    v = F.col("value")
    e = table(spark, d, "events")
    return e.select("event_id", F.round(F.log1p(v), 6).alias("log"), F.round(F.sqrt(v), 6).alias("root"), F.round(F.pow(v, F.lit(1.5)), 4).alias("power"), F.floor(v / 10).alias("ten"), F.round(v - 10 * F.floor(v / 10), 6).alias("rest"), F.signum(v - 50).cast("int").alias("side"), F.round(F.atan2(v, F.lit(50.0)), 6).alias("angle"))
