"""One query for each method over the given tables, with its SQL where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from patternlens.functions.columns import power_bucket
from patternlens.operators import sampling as S
from patternlens.operators import scoring as C
from patternlens.operators import signatures as G
from patternlens.operators import states as ST
from patternlens.operators import subsequences as Q
from patternlens.operators.ordered import running
from patternlens.plans import fragments as X
from patternlens.plans import scenarios as P
from patternlens.sources.tables import stored, table

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def r6(c: str, name: str | None = None):
    return F.round(c, 6).alias(name or c)


def counters(spark: SparkSession, d: str) -> DataFrame:
    return S.to_counters(P.events_rows(spark, d))


def fixed_model() -> ST.Mixture:
    return ST.Mixture(np.array([m[0] for m in X.MODEL]), np.array([m[1] for m in X.MODEL]), np.array([m[2] for m in X.MODEL]))


def two_devices(trace: DataFrame) -> DataFrame:
    """(sample_id, x, y, pt): utilization of devices 0 and 3."""
    p = trace.groupBy("sample_id").agg(F.max(F.when(F.col("device") == 0, F.col("util"))).alias("x"), F.max(F.when(F.col("device") == 3, F.col("util"))).alias("y"))
    return p.withColumn("pt", F.array("x", "y"))


def planted_states(spark: SparkSession, d: str, scenario: str = "mixed", apps=S.ALL) -> DataFrame:
    return ST.assign_states(two_devices(P.planted(spark, d, scenario, apps=apps)), fixed_model())


def inline(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


# --- sampling ----------------------------------------------------------------------------------------------------------------------



def tag_rules() -> dict:
    return {"read": F.col("event_type").isin("view", "click"), "write": (F.col("event_type") == "purchase") & (F.col("value") >= 10)}


@query("m_tag", "SELECT CASE WHEN event_type IN ('view', 'click') THEN 'read' WHEN event_type = 'purchase' AND value >= 10 THEN 'write' ELSE 'other' END AS app_id, count(*) AS n, CAST(sum(CAST(value AS DECIMAL(18,2))) AS DECIMAL(20,2)) AS bytes FROM events GROUP BY 1")
def m_tag(spark, d):
    return S.tag_traffic(table(spark, d, "events"), tag_rules()).groupBy("app_id").agg(F.count("*").alias("n"), F.sum(F.col("value").cast("decimal(18,2)")).cast(S.BYTES).alias("bytes"))


@query("m_tag_table", "SELECT CASE event_type WHEN 'view' THEN 'read' WHEN 'click' THEN 'read' WHEN 'purchase' THEN 'write' ELSE 'other' END AS app_id, count(*) AS n FROM events GROUP BY 1")
def m_tag_table(spark, d):
    rules = inline(spark, [("view", "read"), ("click", "read"), ("purchase", "write")], "value string, app_id string")
    return S.tag_by_table(table(spark, d, "events").drop("value"), "event_type", rules).groupBy("app_id").agg(F.count("*").alias("n"))


@query("m_select_apps", f"WITH {X.events()} SELECT 'one' AS sel, CAST(sum(bytes) AS DECIMAL(20,2)) AS bytes FROM ev WHERE app_id = 'view' UNION ALL SELECT 'set', CAST(sum(bytes) AS DECIMAL(20,2)) FROM ev WHERE app_id IN ('view', 'click') UNION ALL SELECT 'all', CAST(sum(bytes) AS DECIMAL(20,2)) FROM ev UNION ALL SELECT 'complement', CAST(sum(bytes) AS DECIMAL(20,2)) FROM ev WHERE app_id <> 'view'")
def m_select_apps(spark, d):
    rows = P.events_rows(spark, d)
    parts = [("one", dict(include=["view"])), ("set", dict(include=["view", "click"])), ("all", dict(include=S.ALL)), ("complement", dict(exclude=["view"]))]
    out = None
    for name, how in parts:
        p = S.select_apps(rows, **how).agg(F.sum("bytes").cast(S.BYTES).alias("bytes")).select(F.lit(name).alias("sel"), "bytes")
        out = p if out is None else out.unionByName(p)
    return out


@query("m_counters", f"WITH {X.counters()} SELECT device, app_id, sample_id, bytes_total FROM counters")
def m_counters(spark, d):
    return counters(spark, d)


@query("m_totals", f"WITH {X.events()} SELECT device, app_id, CAST(sum(bytes) AS DECIMAL(20,2)) AS bytes FROM ev GROUP BY ROLLUP (device, app_id) HAVING device IS NOT NULL")
def m_totals(spark, d):
    return S.device_totals(P.events_rows(spark, d))


_LOST = "device = 2 AND app_id = 'error' AND sample_id >= 300"


@query(
    "m_check_totals",
    f"""WITH {X.events()}, t AS (SELECT device, sample_id, CAST(sum(bytes) AS DECIMAL(20,2)) AS bytes FROM ev GROUP BY ALL), g AS (SELECT device, sample_id, CAST(sum(bytes) AS DECIMAL(20,2)) AS tags FROM ev WHERE NOT ({_LOST}) GROUP BY ALL)
    SELECT device, sample_id, coalesce(bytes, 0) AS bytes, CAST(coalesce(tags, 0) AS DECIMAL(20,2)) AS tags FROM t FULL JOIN g USING (device, sample_id) WHERE coalesce(bytes, 0) <> coalesce(tags, 0)""",
)
def m_check_totals(spark, d):
    """Device counters against tag counters of which one device loses a filter halfway."""
    rows = P.events_rows(spark, d)
    return S.check_totals(rows.where(~F.expr(_LOST)), rows)


@query("m_snapshot", f"WITH {X.events()} SELECT sample_id, device, CAST(sum(bytes) AS DECIMAL(20,2)) AS bytes FROM ev GROUP BY ALL")
def m_snapshot(spark, d):
    return S.snapshot(table(spark, d, "events"), F.col("user_id") % 4, F.col("value"))


@query("m_counted_acl", f"WITH {X.events().replace('event_type AS app_id', 'event_type AS app_id, CAST(user_id % 3 AS INT) AS acl_entry')} SELECT device, app_id, acl_entry, sample_id, CAST(sum(bytes) AS DECIMAL(20,2)) AS bytes FROM ev GROUP BY ALL")
def m_counted_acl(spark, d):
    """Counters of rule entries: three entries an application."""
    e = table(spark, d, "events")
    rows = S.metered(e, F.col("user_id") % 4, F.struct("event_type", (F.col("user_id") % 3).cast("int").alias("entry")), F.col("value"))
    return S.counted_by(rows.select("sample_id", "device", F.col("app_id.event_type").alias("app_id"), F.col("app_id.entry").alias("acl_entry"), "bytes"), "acl")


@query("m_counted_plain", f"WITH {X.events()} SELECT device, sample_id, CAST(sum(bytes) AS DECIMAL(20,2)) AS bytes FROM ev GROUP BY ALL")
def m_counted_plain(spark, d):
    return S.counted_by(P.events_rows(spark, d), "plain")


@query("m_counted_class", f"WITH {X.events()} SELECT device, CASE WHEN app_id IN ('view', 'click') THEN 0 ELSE 1 END AS class_id, sample_id, CAST(sum(bytes) AS DECIMAL(20,2)) AS bytes FROM ev GROUP BY ALL")
def m_counted_class(spark, d):
    return S.counted_by(P.events_rows(spark, d).withColumn("class_id", F.when(F.col("app_id").isin("view", "click"), 0).otherwise(1)), "class")


@query(
    "m_skewed_poll",
    f"""WITH {X.events()}, a AS (SELECT sample_id, device, sum(bytes) AS bytes FROM ev GROUP BY ALL),
    sk AS (SELECT CAST(floor((epoch_us(ts) - 1704067200000000 - (user_id % 4) * 600000000) / 3600000000.0) AS BIGINT) AS sample_id, CAST(user_id % 4 AS INT) AS device, sum(CAST(value AS DECIMAL(18,2))) AS bytes FROM events GROUP BY ALL)
    SELECT coalesce(a.device, sk.device) AS device, round(avg(CAST(abs(coalesce(a.bytes, 0) - coalesce(sk.bytes, 0)) AS DOUBLE)), 6) AS mean_abs_diff FROM a FULL JOIN sk ON a.sample_id = sk.sample_id AND a.device = sk.device GROUP BY 1""",
)
def m_skewed_poll(spark, d):
    skewed = S.skewed_poll(table(spark, d, "events"), F.col("user_id") % 4, F.col("value"), 600_000_000)
    return S.skew_error(P.events_rows(spark, d), skewed).select("device", r6("mean_abs_diff"))


_PACK = f"""WITH {X.counters()}, b AS (SELECT *, sample_id // 24 AS batch_no FROM counters),
    ids AS (SELECT DISTINCT device, batch_no, sample_id FROM b), apps AS (SELECT DISTINCT device, batch_no, app_id FROM b),
    grid AS (SELECT * FROM ids JOIN apps USING (device, batch_no)),
    cells AS (SELECT g.device, g.batch_no, g.app_id, string_agg(coalesce(CAST(bytes_total AS VARCHAR), ''), ',' ORDER BY g.sample_id) AS v FROM grid g LEFT JOIN b USING (device, batch_no, app_id, sample_id) GROUP BY ALL),
    heads AS (SELECT device, batch_no, string_agg(CAST(sample_id AS VARCHAR), ',' ORDER BY sample_id) AS ids FROM ids GROUP BY ALL)
    SELECT device, batch_no, ids, string_agg(app_id || '=' || v, ';' ORDER BY app_id) AS bytes FROM cells JOIN heads USING (device, batch_no) GROUP BY ALL"""


@query("m_pack", _PACK)
def m_pack(spark, d):
    b = S.pack_batches(counters(spark, d), 24)
    cell = lambda e: F.concat(e["key"], F.lit("="), F.concat_ws(",", F.transform(e["value"], lambda v: F.coalesce(v.cast("string"), F.lit("")))))
    return b.select("device", "batch_no", F.concat_ws(",", F.col("sample_ids").cast("array<string>")).alias("ids"), F.concat_ws(";", F.transform(F.array_sort(F.map_entries("bytes")), cell)).alias("bytes"))


@query("m_unpack", f"WITH {X.counters()} SELECT device, app_id, sample_id, bytes_total FROM counters")
def m_unpack(spark, d):
    return S.unpack_batches(S.pack_batches(counters(spark, d), 24))


@query(
    "m_batch_overhead",
    f"""WITH {X.counters()}, b AS (SELECT device, sample_id // 24 AS batch_no, count(DISTINCT sample_id) AS ids, count(DISTINCT app_id) AS apps, count(*) AS n FROM counters GROUP BY ALL)
    SELECT CAST(sum(n) AS BIGINT) AS messages_single, count(*) AS messages_batched, CAST(sum(n) * 56 AS BIGINT) AS bytes_single, CAST(sum(40 + 8 * ids * (1 + apps)) AS BIGINT) AS bytes_batched FROM b""",
)
def m_batch_overhead(spark, d):
    return S.batch_overhead(counters(spark, d), 24)


@query("m_gaps", f"WITH {X.broken()} SELECT device, app_id, prev_id + 1 AS gap_start, sample_id - prev_id - 1 AS gap_len FROM steps WHERE sample_id - prev_id > 1")
def m_gaps(spark, d):
    return S.find_gaps(P.broken_counters(counters(spark, d)))


@query("m_resets", f"WITH {X.broken()} SELECT device, app_id, sample_id FROM steps WHERE bytes_total < prev_bytes")
def m_resets(spark, d):
    return S.mark_resets(P.broken_counters(counters(spark, d)))


_RATES = f"""WITH {X.broken()}, r AS (SELECT device, app_id, prev_id, sample_id, bytes_total >= prev_bytes AND sample_id - prev_id <= 20 AS up, CAST(bytes_total - prev_bytes AS DOUBLE) / (sample_id - prev_id) AS rate FROM steps WHERE prev_id IS NOT NULL),
    rates AS (SELECT device, app_id, unnest(range(prev_id + 1, sample_id + 1)) AS sample_id, CASE WHEN up THEN round(rate, 6) END AS rate, up FROM r)"""


@query("m_repair", f"{_RATES} SELECT * FROM rates")
def m_repair(spark, d):
    return S.to_rates(P.broken_counters(counters(spark, d)), 20).select("device", "app_id", "sample_id", r6("rate"), "up")


@query("m_exclude_failed", f"{_RATES} SELECT device, count(*) AS samples FROM rates WHERE device NOT IN (SELECT device FROM rates WHERE NOT up) GROUP BY device")
def m_exclude_failed(spark, d):
    return S.exclude_failed(S.to_rates(P.broken_counters(counters(spark, d)), 20)).groupBy("device").agg(F.count("*").alias("samples"))


@query("m_exclude_failed_samples", f"{_RATES} SELECT device, count(*) AS samples FROM rates WHERE up GROUP BY device")
def m_exclude_failed_samples(spark, d):
    return S.exclude_failed(S.to_rates(P.broken_counters(counters(spark, d)), 20), "drop_sample").groupBy("device").agg(F.count("*").alias("samples"))


@query("m_util", f"WITH {X.planted('baseline')} SELECT sample_id, device, round(util, 6) AS util FROM tr")
def m_util(spark, d):
    return P.planted(spark, d, "baseline").select("sample_id", "device", r6("util"))


@query("m_util_quantile", f"WITH {X.planted('mixed', cap='quantile_cont(CAST(bytes AS DOUBLE), 0.95)')} SELECT sample_id, device, round(util, 6) AS util FROM tr")
def m_util_quantile(spark, d):
    return P.planted(spark, d, "mixed", "q0.95").select("sample_id", "device", r6("util"))


@query("m_vectors", f"WITH {X.planted('mixed')} SELECT sample_id, string_agg(CAST(CAST(round(util * 1000000) AS BIGINT) AS VARCHAR), ',' ORDER BY device) AS vec FROM tr GROUP BY sample_id")
def m_vectors(spark, d):
    v = S.to_vectors(P.planted(spark, d))
    return v.select("sample_id", F.concat_ws(",", F.transform("vec", lambda x: F.round(x * 1_000_000).cast("long").cast("string"))).alias("vec"))


@query("m_capture", f"WITH {X.events()} SELECT sample_id, device, CAST(sum(bytes) AS DECIMAL(20,2)) AS bytes FROM ev WHERE sample_id >= 100 AND sample_id < 200 AND app_id = 'view' GROUP BY ALL")
def m_capture(spark, d):
    return S.capture(P.events_rows(spark, d), 100, 200, ["view"])


@query("m_rescale", f"WITH {X.events()} SELECT sample_id // 30 AS sample_id, count(*) AS n FROM ev GROUP BY 1")
def m_rescale(spark, d):
    return S.rescale_time(P.events_rows(spark, d), 30).groupBy("sample_id").agg(F.count("*").alias("n"))


@query("m_rescale_volume", f"WITH {X.events()} SELECT device, CAST(sum(bytes * 30) AS DECIMAL(20,2)) AS bytes FROM ev GROUP BY device")
def m_rescale_volume(spark, d):
    return S.rescale_volume(P.events_rows(spark, d), 30).groupBy("device").agg(F.sum("bytes").cast(S.BYTES).alias("bytes"))


@query("m_metric_packets", f"WITH {X.events()} SELECT sample_id, device, count(*) AS packets FROM ev GROUP BY ALL")
def m_metric_packets(spark, d):
    return S.per_sample(P.events_rows(spark, d), "packets")


@query("m_metric_peak", f"WITH {X.events()} SELECT sample_id, device, CAST(max(bytes) AS DOUBLE) AS peak FROM ev GROUP BY ALL")
def m_metric_peak(spark, d):
    return S.per_sample(P.events_rows(spark, d), "peak")


@query("m_metric_mean", f"WITH {X.events()} SELECT sample_id, device, round(CAST(sum(bytes) AS DOUBLE) / count(*), 4) AS mean FROM ev GROUP BY ALL")
def m_metric_mean(spark, d):
    rows = P.events_rows(spark, d)
    return rows.groupBy("sample_id", "device").agg(F.round(F.sum("bytes").cast("double") / F.count("*"), 4).alias("mean"))


@query("m_bitrate", f"WITH {X.events()} SELECT count(*) AS counters, round(count(*) * 40 / 3600.0, 6) AS bits_per_s FROM (SELECT DISTINCT device, app_id FROM ev)")
def m_bitrate(spark, d):
    return S.trace_bitrate(P.events_rows(spark, d), 3600).select("counters", r6("bits_per_s"))


# --- states ------------------------------------------------------------------------------------------------------------------------

_LIMIT = 3.2905267314919255


@query(
    "m_corr",
    f"""WITH {X.orders()}, {X.dense('od', 'dn')}, c AS (SELECT a.device AS dev_a, b.device AS dev_b, corr(a.util, b.util) AS r, count(*) AS n FROM dn a JOIN dn b USING (sample_id) WHERE a.device < b.device GROUP BY 1, 2)
    SELECT dev_a, dev_b, round(r, 6) AS r, r > 0.7 AND abs(r * sqrt((n - 2) / greatest(1e-12, 1 - r * r))) > {_LIMIT} AS strong FROM c""",
)
def m_corr(spark, d):
    t = S.utilization(P.dense(P.orders_rows(spark, d)))
    return ST.device_correlation(t).select("dev_a", "dev_b", r6("r"), "strong")


@query("m_partners", f"WITH {X.planted('baseline')}, c AS (SELECT corr(a.util, b.util) AS r, count(*) AS n FROM tr a JOIN tr b USING (sample_id) WHERE a.device < b.device GROUP BY a.device, b.device) SELECT round(sum(CASE WHEN r > 0.7 AND r * sqrt((n - 2) / greatest(1e-12, 1 - r * r)) > {_LIMIT} THEN 1 ELSE 0 END) * 2 / 4.0, 6) AS avg_partners FROM c")
def m_partners(spark, d):
    return ST.average_partners(ST.device_correlation(P.planted(spark, d, "baseline")), 4).select(r6("avg_partners"))


@query("m_cov", f"WITH {X.planted()} SELECT a.device AS dev_a, b.device AS dev_b, round(covar_pop(a.util, b.util), 8) AS cov FROM tr a JOIN tr b USING (sample_id) WHERE a.device <= b.device GROUP BY 1, 2")
def m_cov(spark, d):
    return ST.covariance(P.planted(spark, d)).select("dev_a", "dev_b", F.round("cov", 8).alias("cov"))


@query("m_pca_check", f"WITH {X.planted()} SELECT round(sum(v), 6) AS total_variance FROM (SELECT var_pop(util) AS v FROM tr GROUP BY device)")
def m_pca_check(spark, d):
    m = ST.fit_pca(S.to_vectors(P.planted(spark, d)), 2)
    return inline(spark, [(round(float(m.spectrum.sum()), 6),)], "total_variance double")


@query("m_explained")
def m_explained(spark, d):
    return ST.explained_variance(S.to_vectors(P.planted(spark, d)))


@query("m_project")
def m_project(spark, d):
    v = S.to_vectors(P.planted(spark, d))
    return ST.project(v, ST.fit_pca(v, 2)).select("sample_id", F.round(F.col("pt")[0], 6).alias("pc1"), F.round(F.col("pt")[1], 6).alias("pc2"))


@query("m_subset", "WITH v AS (SELECT generate_subscripts(embedding, 1) - 1 AS dim, unnest(embedding)::DOUBLE AS x FROM embeddings), s AS (SELECT CAST(dim AS INT) AS dim, var_pop(x) AS var FROM v GROUP BY 1), k AS (SELECT dim, var, row_number() OVER (ORDER BY round(var, 12) DESC, dim) AS rank FROM s) SELECT dim, round(var, 8) AS var, CAST(rank AS INT) AS rank FROM k WHERE rank <= 8")
def m_subset(spark, d):
    e = table(spark, d, "embeddings").select(F.posexplode("embedding").alias("dim", "x")).select("dim", F.col("x").cast("double").alias("x"))
    return ST.subset_features(e, 8, "x", "dim").select("dim", F.round("var", 8).alias("var"), "rank")


_AXES = ((0.5, 0.5, 0.5, 0.5), (0.5, -0.5, 0.5, -0.5))


def _axes_sql(axis: tuple) -> str:
    return " + ".join(f"{a} * max(util) FILTER (WHERE device = {i})" for i, a in enumerate(axis))


@query(
    "m_waypoints",
    f"""WITH {X.planted()}, p AS (SELECT sample_id, {_axes_sql(_AXES[0])} AS x, {_axes_sql(_AXES[1])} AS y FROM tr GROUP BY sample_id)
    SELECT '+x' AS direction, (SELECT sample_id FROM p ORDER BY round(x, 9) DESC, sample_id LIMIT 1) AS sample_id UNION ALL SELECT '-x', (SELECT sample_id FROM p ORDER BY round(-x, 9) DESC, sample_id LIMIT 1)
    UNION ALL SELECT '+y', (SELECT sample_id FROM p ORDER BY round(y, 9) DESC, sample_id LIMIT 1) UNION ALL SELECT '-y', (SELECT sample_id FROM p ORDER BY round(-y, 9) DESC, sample_id LIMIT 1)""",
)
def m_waypoints(spark, d):
    v = ST.project(S.to_vectors(P.planted(spark, d)), ST.Projection(np.zeros(4), np.array(_AXES), np.ones(4)))
    return ST.waypoints(v.select("sample_id", F.col("pt")[0].alias("x"), F.col("pt")[1].alias("y")))


@query(
    "m_waypoint_values",
    f"""WITH {X.planted()}, p AS (SELECT sample_id, {_axes_sql(_AXES[0])} AS x, {_axes_sql(_AXES[1])} AS y FROM tr GROUP BY sample_id),
    w AS (SELECT '+x' AS direction, (SELECT sample_id FROM p ORDER BY round(x, 9) DESC, sample_id LIMIT 1) AS sample_id UNION ALL SELECT '-x', (SELECT sample_id FROM p ORDER BY round(-x, 9) DESC, sample_id LIMIT 1)
    UNION ALL SELECT '+y', (SELECT sample_id FROM p ORDER BY round(y, 9) DESC, sample_id LIMIT 1) UNION ALL SELECT '-y', (SELECT sample_id FROM p ORDER BY round(-y, 9) DESC, sample_id LIMIT 1))
    SELECT direction, sample_id, device, round(util, 6) AS value FROM w JOIN tr USING (sample_id)""",
)
def m_waypoint_values(spark, d):
    t = P.planted(spark, d)
    v = ST.project(S.to_vectors(t), ST.Projection(np.zeros(4), np.array(_AXES), np.ones(4)))
    return ST.waypoint_values(v.select("sample_id", F.col("pt")[0].alias("x"), F.col("pt")[1].alias("y")), t).select("direction", "sample_id", "device", r6("value"))


@query("m_hull")
def m_hull(spark, d):
    corners = ST.convex_hull(two_devices(P.planted(spark, d)))
    return inline(spark, [(i, int(s), float(x), float(y)) for i, (s, x, y) in enumerate(corners)], "corner int, sample_id bigint, x double, y double")


@query(
    "m_shape",
    f"""WITH {X.planted()}, {X.points()}, {X.states()}, a AS (SELECT state, var_pop(x) AS vx, var_pop(y) AS vy, covar_pop(x, y) AS c FROM seq GROUP BY state),
    b AS (SELECT state, ((vx + vy) / 2 + sqrt(((vx - vy) / 2) * ((vx - vy) / 2) + c * c)) / greatest((vx + vy) / 2 - sqrt(((vx - vy) / 2) * ((vx - vy) / 2) + c * c), 1e-12) AS ratio FROM a)
    SELECT state, round(ratio, 4) AS ratio, CASE WHEN ratio >= 4 THEN 'ray' ELSE 'cloud' END AS shape FROM b""",
)
def m_shape(spark, d):
    return ST.cluster_shape(planted_states(spark, d)).select("state", F.round("ratio", 4).alias("ratio"), "shape")


def _em_sql(steps: int) -> str:
    s = f"""WITH {X.planted()}, {X.points()}, ranked AS (SELECT *, ntile(3) OVER (ORDER BY round(x, 9), sample_id) - 1 AS comp FROM pts),
    m0 AS (SELECT comp, count(*) / (SELECT CAST(count(*) AS DOUBLE) FROM pts) AS weight, avg(x) AS mean_x, avg(y) AS mean_y, greatest(1e-6, var_pop(x)) AS var_x, greatest(1e-6, var_pop(y)) AS var_y FROM ranked GROUP BY comp)"""
    for i in range(steps):
        s += f""", l{i} AS (SELECT sample_id, x, y, comp, ln(weight) - 0.5 * ((x - mean_x) * (x - mean_x) / var_x + (y - mean_y) * (y - mean_y) / var_y + ln(2 * pi() * var_x) + ln(2 * pi() * var_y)) AS l FROM pts, m{i}),
    e{i} AS (SELECT *, exp(l - max(l) OVER (PARTITION BY sample_id)) AS e FROM l{i}), r{i} AS (SELECT *, e / sum(e) OVER (PARTITION BY sample_id) AS r FROM e{i}),
    s{i} AS (SELECT comp, sum(r) AS n, sum(r * x) AS sx, sum(r * y) AS sy, sum(r * x * x) AS qx, sum(r * y * y) AS qy FROM r{i} GROUP BY comp),
    m{i + 1} AS (SELECT comp, n / (SELECT sum(n) FROM s{i}) AS weight, sx / n AS mean_x, sy / n AS mean_y, greatest(1e-6, qx / n - sx / n * sx / n) AS var_x, greatest(1e-6, qy / n - sy / n * sy / n) AS var_y FROM s{i})"""
    return s + f" SELECT CAST(comp AS INT) AS comp, round(weight, 4) AS weight, round(mean_x, 4) AS mean_x, round(mean_y, 4) AS mean_y, round(var_x, 4) AS var_x, round(var_y, 4) AS var_y FROM m{steps}"


@query("m_em_step", _em_sql(3))
def m_em_step(spark, d):
    p = two_devices(P.planted(spark, d)).select("sample_id", "x", "y").persist()
    m = ST.em_start(p, 3)
    for _ in range(3):
        m = ST.em_step(p, m)
    return m.select(F.col("comp").cast("int").alias("comp"), *[F.round(c, 4).alias(c) for c in ("weight", "mean_x", "mean_y", "var_x", "var_y")])


@query(
    "m_bic",
    f"""WITH {X.planted()}, {X.points()}, {X.model_rows()}, t AS (SELECT sample_id, sum(exp({X.LOGP})) AS p FROM pts, model GROUP BY sample_id), l AS (SELECT sum(ln(p)) AS loglik, count(*) AS n FROM t)
    SELECT 3 AS k, round(loglik, 4) AS loglik, round(-2 * loglik + 14 * ln(n), 4) AS bic FROM l""",
)
def m_bic(spark, d):
    return ST.loglik(two_devices(P.planted(spark, d)), fixed_model()).select("k", F.round("loglik", 4).alias("loglik"), F.round("bic", 4).alias("bic"))


_CURVES = {
    "sf0.001": (-8880, -10091, -10118, -10243, -10290, -10336, -10382, -10359, -10369),
    "sf0.01": (-4093, -4136, -4134, -4125, -4143, -4106, -4099, -4105, -4098),
    "sf0.1": (-4138, -4600, -4639, -4612, -4666, -4633, -4614, -4591, -4602),
}
_SCENARIOS = tuple(P.SCENARIOS)
_EACH_SQL = ", ".join(f"{X.planted(c, f't{i}', head=not i)}, {X.points(f't{i}', f'p{i}')}" for i, c in enumerate(_SCENARIOS))
_CURVE_SQL = f"""{_EACH_SQL}, every AS ({' UNION ALL '.join(f"SELECT '{c}' AS curve, * FROM p{i}" for i, c in enumerate(_SCENARIOS))}),
    placed AS (SELECT curve, x, y, row_number() OVER (PARTITION BY curve ORDER BY round(x, 9), sample_id) - 1 AS rn, count(*) OVER (PARTITION BY curve) AS n FROM every),
    slices AS (SELECT curve, k, rn * k // n AS part, any_value(n) AS n, count(*) AS m, var_pop(x) AS vx, var_pop(y) AS vy FROM placed, (SELECT unnest(range(2, 11)) AS k) GROUP BY 1, 2, 3),
    fits AS (SELECT curve, k, n, m * (ln(m / CAST(n AS DOUBLE)) - ln(2 * pi()) - 0.5 * (ln(greatest(1e-6, vx)) + vx / greatest(1e-6, vx) + ln(greatest(1e-6, vy)) + vy / greatest(1e-6, vy))) AS l FROM slices),
    curve AS (SELECT curve, CAST(k AS INT) AS k, round(-2 * sum(l) + (5 * k - 1) * ln(any_value(n)), 4) AS bic FROM fits GROUP BY curve, k)"""


def curves(spark, d) -> DataFrame:
    """(curve, k, bic): for each scenario and K = 2 ... 10 the BIC of K slices of two devices' utilization, with as many samples each along the first device, a Gaussian a slice."""
    every = None
    for c in _SCENARIOS:
        p = two_devices(P.planted(spark, d, c)).select(F.lit(c).alias("curve"), "sample_id", "x", "y")
        every = p if every is None else every.unionByName(p)
    placed = every.withColumn("rn", F.row_number().over(W.partitionBy("curve").orderBy(F.round("x", 9), "sample_id")) - 1).withColumn("n", F.count("*").over(W.partitionBy("curve")))
    placed = placed.withColumn("k", F.explode(F.sequence(F.lit(2), F.lit(10)))).withColumn("part", F.floor(F.col("rn") * F.col("k") / F.col("n")))
    s = placed.groupBy("curve", "k", "part").agg(F.first("n").alias("n"), F.count("*").alias("m"), F.var_pop("x").alias("vx"), F.var_pop("y").alias("vy"))
    side = lambda v: F.log(F.greatest(F.lit(1e-6), v)) + v / F.greatest(F.lit(1e-6), v)
    s = s.withColumn("l", F.col("m") * (F.log(F.col("m") / F.col("n")) - F.log(2 * F.pi()) - 0.5 * (side(F.col("vx")) + side(F.col("vy")))))
    return s.groupBy("curve", "k").agg(F.round(-2 * F.sum("l") + (5 * F.col("k") - 1) * F.log(F.first("n")), 4).alias("bic"))


@query(
    "m_elbow",
    f"""WITH {_CURVE_SQL}, e AS (SELECT curve, arg_min(bic, k) AS b0, arg_max(bic, k) AS b1 FROM curve GROUP BY curve), g AS (SELECT curve, k, round(b0 + (b1 - b0) * (k - 2) / 8 - bic, 9) AS gap FROM curve JOIN e USING (curve))
    SELECT curve, k FROM (SELECT *, row_number() OVER (PARTITION BY curve ORDER BY gap DESC, k) AS rn FROM g) WHERE rn = 1""",
)
def m_elbow(spark, d):
    return ST.pick_elbow(curves(spark, d), ["curve"])


@query(
    "m_elbow_falling",
    f"""WITH {_CURVE_SQL}, l AS (SELECT curve, k AS k1, bic AS b1 FROM curve QUALIFY row_number() OVER (PARTITION BY curve ORDER BY bic, k) = 1), e AS (SELECT curve, arg_min(bic, k) AS b0 FROM curve GROUP BY curve),
    g AS (SELECT curve, k, round(b0 + (b1 - b0) * (k - 2) / greatest(1, k1 - 2) - bic, 9) AS gap FROM curve JOIN e USING (curve) JOIN l USING (curve) WHERE k <= k1)
    SELECT curve, k FROM (SELECT *, row_number() OVER (PARTITION BY curve ORDER BY gap DESC, k) AS rn FROM g) WHERE rn = 1""",
)
def m_elbow_falling(spark, d):
    return ST.pick_elbow(curves(spark, d), ["curve"], falling=True)


@query("m_min_bic", f"WITH {_CURVE_SQL} SELECT curve, k FROM (SELECT *, row_number() OVER (PARTITION BY curve ORDER BY bic, k) AS rn FROM curve) WHERE rn = 1")
def m_min_bic(spark, d):
    return curves(spark, d).groupBy("curve").agg(F.min_by("k", F.struct("bic", "k")).alias("k"))


_SEQ = f"WITH {X.planted()}, {X.points()}, {X.states()}"


@query("m_assign", f"{_SEQ} SELECT sample_id, state FROM seq")
def m_assign(spark, d):
    return planted_states(spark, d).select("sample_id", "state")


@query("m_log_density", f"WITH {X.planted()}, {X.points()} SELECT sample_id, round(-0.5 * ((x - 0.25) * (x - 0.25) / 0.02 + (y - 0.25) * (y - 0.25) / 0.02 + 2 * ln(2 * pi() * 0.02)), 6) AS logp FROM pts")
def m_log_density(spark, d):
    return two_devices(P.planted(spark, d)).select("sample_id", F.round(ST.log_density(F.col("pt"), (0.25, 0.25), (0.02, 0.02)), 6).alias("logp"))


@query("m_share", f"{_SEQ} SELECT state, round(count(*) / (SELECT CAST(count(*) AS DOUBLE) FROM seq), 6) AS pct FROM seq GROUP BY state")
def m_share(spark, d):
    return ST.state_share(planted_states(spark, d)).select("state", r6("pct"))


_NEXT = f"{_SEQ}, nx AS (SELECT state AS from_state, lead(state) OVER (ORDER BY sample_id) AS to_state FROM seq)"


@query("m_stability", f"{_NEXT} SELECT from_state AS state, round(avg(CASE WHEN to_state = from_state THEN 1.0 ELSE 0.0 END), 6) AS stability FROM nx WHERE to_state IS NOT NULL GROUP BY 1")
def m_stability(spark, d):
    return ST.state_stability(planted_states(spark, d)).select("state", r6("stability"))


@query("m_transitions", f"{_NEXT} SELECT from_state, to_state, count(*) AS n, round(count(*) / CAST(sum(count(*)) OVER (PARTITION BY from_state) AS DOUBLE), 6) AS p FROM nx WHERE to_state IS NOT NULL GROUP BY 1, 2")
def m_transitions(spark, d):
    return ST.transitions(planted_states(spark, d)).select("from_state", "to_state", "n", r6("p"))


@query("m_absent_transitions", f"{_NEXT}, s AS (SELECT DISTINCT state FROM seq) SELECT a.state AS from_state, b.state AS to_state FROM s a, s b WHERE a.state <> b.state AND NOT EXISTS (SELECT 1 FROM nx WHERE nx.from_state = a.state AND nx.to_state = b.state)")
def m_absent_transitions(spark, d):
    return ST.absent_transitions(planted_states(spark, d))


@query("m_centroids", f"{_SEQ} SELECT state, device, round(avg(util), 6) AS centroid, round(var_pop(util), 6) AS variance FROM seq JOIN tr USING (sample_id) GROUP BY 1, 2")
def m_centroids(spark, d):
    return ST.state_centroids(planted_states(spark, d), P.planted(spark, d)).select("state", "device", r6("centroid"), r6("variance"))


def weekly(spark, d) -> tuple[DataFrame, DataFrame]:
    """The 48-rack trace and a two-state sequence: is a day's mean above the trace's?"""
    t = S.utilization(P.dense(P.lineitem_rows(spark, d)))
    day = t.groupBy("sample_id").agg(F.avg("util").alias("m"))
    mean = day.agg(F.avg("m").alias("mm"))
    return t, day.crossJoin(F.broadcast(mean)).select("sample_id", (F.round("m", 9) > F.round("mm", 9)).cast("int").alias("state"))


_WEEK = f"WITH {X.lineitem()}, {X.dense('li', 'dn')}, {X.groups()}, dy AS (SELECT sample_id, avg(util) AS m FROM dn GROUP BY 1), seq AS (SELECT sample_id, CASE WHEN round(m, 9) > round((SELECT avg(m) FROM dy), 9) THEN 1 ELSE 0 END AS state FROM dy)"


@query("m_group_means", f"{_WEEK} SELECT grp, state, round(avg(util), 6) AS util FROM dn JOIN grp USING (device) JOIN seq USING (sample_id) GROUP BY 1, 2")
def m_group_means(spark, d):
    t, seq = weekly(spark, d)
    return ST.group_means(seq, t, P.rack_groups(spark, d)).select("grp", "state", r6("util"))


@query("m_flat_average", f"{_WEEK} SELECT grp, round(avg(util), 6) AS util FROM dn JOIN grp USING (device) GROUP BY 1")
def m_flat_average(spark, d):
    return ST.flat_average(weekly(spark, d)[0], P.rack_groups(spark, d)).select("grp", r6("util"))


_TOPO = "topo(device, role) AS (VALUES (0, 'leaf'), (1, 'leaf'), (2, 'spine'), (3, 'spine'))"


@query("m_role_skew", f"{_SEQ}, {_TOPO}, ce AS (SELECT state, device, avg(util) AS c FROM seq JOIN tr USING (sample_id) GROUP BY 1, 2) SELECT state, role, round(max(c) - min(c), 6) AS skew FROM ce JOIN topo USING (device) GROUP BY 1, 2")
def m_role_skew(spark, d):
    return ST.role_skew(ST.state_centroids(planted_states(spark, d), P.planted(spark, d)), P.topology_4(spark)).select("state", "role", r6("skew"))


@query("m_tendency")
def m_tendency(spark, d):
    return inline(spark, [(round(ST.clustering_tendency(two_devices(P.planted(spark, d))), 6),)], "ratio double")


@query("m_heavy", "SELECT user_id, CAST(sum(CAST(value AS DECIMAL(18,2))) AS DECIMAL(20,2)) AS bytes, CAST(row_number() OVER (ORDER BY sum(CAST(value AS DECIMAL(18,2))) DESC, user_id) AS INT) AS rk FROM events GROUP BY user_id QUALIFY rk <= 10")
def m_heavy(spark, d):
    return ST.heavy_hitters(table(spark, d, "events"), "user_id", "value", 10)


@query("m_mixture_diag")
def m_mixture_diag(spark, d):
    v = S.to_vectors(P.planted(spark, d))
    m = ST.fit_mixtures(ST.project(v, ST.fit_pca(v, 2)).select("sample_id", "pt"), [3])[3]
    return inline(spark, [(i, w, *mu, *va) for i, w, mu, va in m.rows()], "comp int, weight double, mean_x double, mean_y double, var_x double, var_y double")


@query("m_mixture_full")
def m_mixture_full(spark, d):
    m = ST.fit_mixture_full(two_devices(P.planted(spark, d)), 3)
    return inline(spark, [(i, float(w), *[float(x) for x in g.mean]) for i, (w, g) in enumerate(zip(m.weights, m.gaussiansDF.collect(), strict=True))], "comp int, weight double, mean_x double, mean_y double")


@query("m_kmeans")
def m_kmeans(spark, d):
    m = ST.fit_kmeans(two_devices(P.planted(spark, d)), 3)
    return inline(spark, [(i, float(c[0]), float(c[1])) for i, c in enumerate(m.clusterCenters())], "comp int, mean_x double, mean_y double")


# --- subsequences ------------------------------------------------------------------------------------------------------------------


@query("m_runs", f"{_SEQ}, {X.runs()} SELECT run_no, state, start, len, bucket FROM runs")
def m_runs(spark, d):
    return Q.encode_runs(planted_states(spark, d).select("sample_id", "state"), chunk=100)


@query("m_buckets", "SELECT n, CAST(pow(10, length(CAST(n AS VARCHAR)) - 1) AS BIGINT) AS floor, CAST(CASE WHEN n - pow(10, length(CAST(n AS VARCHAR)) - 1) <= pow(10, length(CAST(n AS VARCHAR))) - n THEN pow(10, length(CAST(n AS VARCHAR)) - 1) ELSE pow(10, length(CAST(n AS VARCHAR))) END AS BIGINT) AS linear, CAST(pow(10, round(log10(n))) AS BIGINT) AS log FROM (SELECT DISTINCT CAST(round(value * 100) AS BIGINT) AS n FROM events) WHERE n > 0")
def m_buckets(spark, d):
    """Buckets of all values of the events, in hundredths."""
    n = table(spark, d, "events").select(F.round(F.col("value") * 100).cast("long").alias("n")).where("n > 0").distinct()
    return n.select("n", power_bucket(F.col("n")).alias("floor"), power_bucket(F.col("n"), "nearest_linear").alias("linear"), power_bucket(F.col("n"), "nearest_log").alias("log"))


def role_seq(spark, d) -> DataFrame:
    return table(spark, d, "conversations").select(F.col("conv_id").alias("trace_id"), F.col("turn").alias("sample_id"), F.col("role").alias("state"))


_WINDOWS = "c AS (SELECT conv_id, turn, role FROM conversations), w AS (" + " UNION ALL ".join("SELECT " + " || ' ' || ".join(f"lead(role, {i}) OVER o" if i else "role" for i in range(k)) + " AS key FROM c WINDOW o AS (PARTITION BY conv_id ORDER BY turn)" for k in range(1, 5)) + ")"


@query("m_windows", f"WITH {_WINDOWS} SELECT key, count(*) AS n FROM w WHERE key IS NOT NULL GROUP BY key")
def m_windows(spark, d):
    return Q.all_windows(role_seq(spark, d), 4)


@query("m_antimonotone", "SELECT 0::BIGINT AS violations")
def m_antimonotone(spark, d):
    return Q.check_antimonotone(Q.all_windows(role_seq(spark, d), 4))


CHALLENGES = {"abc": "ABC", "fives": "AAAAABCAABDAAB", "sandwich": "X" + "A" * 39 + "YQX" + "A" * 40 + "YRX" + "A" * 41 + "Y", "alphabet": "ABABAB" + "CDEFGHIJKLMNOPQRSTUVWXYZ" * 2, "steps": "AAABBBAAABBB"}


def challenge_seq(spark) -> DataFrame:
    return inline(spark, [(k, i, c) for k, v in CHALLENGES.items() for i, c in enumerate(v)], "trace_id string, sample_id bigint, state string")


def _windows_sql(most: int) -> str:
    return f"""{_SEQ}, {X.runs()}, be AS (SELECT *, unnest(range(0, length(CAST(len AS VARCHAR)))) AS e FROM runs),
    en AS (SELECT *, CAST(pow(10, e) AS BIGINT) AS b, least(len, CAST(pow(10, e + 1) AS BIGINT) - 1) AS size FROM be),
    one AS (SELECT unnest(range(start, start + len - size + 1)) AS begin, size, state || 'x' || b AS key FROM en WHERE size >= 2),
    two AS (SELECT x.start + x.len - x.size AS begin, y.start + y.size - 1 AS finish, x.state || 'x' || x.b || coalesce(' ' || (SELECT string_agg(m.state || 'x' || m.bucket, ' ' ORDER BY m.run_no) FROM runs m WHERE m.run_no > x.run_no AND m.run_no < y.run_no), '') || ' ' || y.state || 'x' || y.b AS key FROM en x JOIN en y ON y.run_no > x.run_no AND y.run_no < x.run_no + {most}),
    ws AS (SELECT begin, begin + size - 1 AS finish, key FROM one UNION ALL SELECT begin, finish, key FROM two)"""


def planted_windows(spark, d, most: int) -> DataFrame:
    """(begin, finish, key) of the windows of up to `most` runs of the planted states."""
    return Q.candidates(Q.encode_runs(planted_states(spark, d).select("sample_id", "state")), most)


@query("m_candidates", f"{_windows_sql(5)} SELECT begin, finish, key FROM ws")
def m_candidates(spark, d):
    return planted_windows(spark, d, 5)


_SPANS_SQL = f"{_windows_sql(3)}, spans AS (SELECT * FROM ws WHERE key LIKE '2x%'), cells AS (SELECT DISTINCT key, unnest(range(begin, finish + 1)) AS i FROM spans)"


def spans_from_2(spark, d) -> DataFrame:
    """The windows of up to three runs that begin in state 2."""
    return planted_windows(spark, d, 3).where(F.col("key").startswith("2x"))


@query("m_cover", f"{_SPANS_SQL} SELECT key, round(count(*) / {P.HOURS}.0, 6) AS coverage FROM cells GROUP BY key")
def m_cover(spark, d):
    return Q.coverage(spans_from_2(spark, d), P.HOURS).select("key", r6("coverage"))


@query("m_total_cover", f"{_SPANS_SQL} SELECT round(count(DISTINCT i) / {P.HOURS}.0, 6) AS coverage FROM cells HAVING count(*) > 0")
def m_total_cover(spark, d):
    return Q.coverage(spans_from_2(spark, d), P.HOURS, ()).select(r6("coverage"))


_FOUND_SQL = f"{_windows_sql(3)}, cells AS (SELECT DISTINCT key, unnest(range(begin, finish + 1)) AS i FROM ws), f AS (SELECT key, freq, round(n / {P.HOURS}.0, 6) AS coverage FROM (SELECT key, count(*) AS freq FROM ws GROUP BY key) JOIN (SELECT key, count(*) AS n FROM cells GROUP BY key) USING (key))"


def found_windows(spark, d) -> DataFrame:
    """(key, freq, coverage) of the windows of up to three runs."""
    ws = stored(planted_windows(spark, d, 3), "found")
    return ws.groupBy("key").agg(F.count("*").alias("freq")).join(Q.coverage(ws, P.HOURS).select("key", r6("coverage")), "key")


@query("m_top3", f"{_FOUND_SQL} SELECT CAST(row_number() OVER (ORDER BY coverage DESC, freq DESC, key) AS INT) AS rk, key, coverage FROM f QUALIFY rk <= 3")
def m_top3(spark, d):
    return Q.top_subsequences(found_windows(spark, d)).select("rk", "key", "coverage")


@query("m_rank_frequency", f"{_FOUND_SQL} SELECT CAST(row_number() OVER (ORDER BY freq DESC, coverage DESC, key) AS INT) AS rk, key, freq FROM f QUALIFY rk <= 3")
def m_rank_frequency(spark, d):
    return Q.top_subsequences(found_windows(spark, d), by="freq").select("rk", "key", "freq")


def scenario_states(spark, d) -> DataFrame:
    """(trace_id, sample_id, state): the planted states of every scenario, a trace each."""
    out = None
    for c in _SCENARIOS:
        p = planted_states(spark, d, c).select(F.lit(c).alias("trace_id"), "sample_id", "state")
        out = p if out is None else out.unionByName(p)
    return out


@query("m_mine_challenges")
def m_mine_challenges(spark, d):
    return Q.extract_subsequences(scenario_states(spark, d), [2, 3]).select("trace_id", "support", "key", "freq", r6("coverage"), r6("total_coverage"))


@query("m_mine_rounds")
def m_mine_rounds(spark, d):
    runs = Q.encode_runs(challenge_seq(spark), ["trace_id"])
    return Q.extract_rounds(runs, 2, 12, ["trace_id"])


@query("m_mine_roles")
def m_mine_roles(spark, d):
    roles = role_seq(spark, d)
    width = roles.agg(F.max("sample_id") + 1).first()[0] or 1  # places of a conversation, so that none reaches into the next
    joined = roles.select(F.lit("all").alias("trace_id"), (F.col("trace_id") * width + F.col("sample_id")).alias("sample_id"), "state")
    seq = running(joined, ["trace_id"], F.lit(1), "n").select("trace_id", (F.col("n") - 1).alias("sample_id"), "state")
    return Q.extract_subsequences(seq, 5).select("key", "freq", r6("coverage"))


@query("m_tune_support")
def m_tune_support(spark, d):
    return Q.tune_support(challenge_seq(spark), range(2, 5))


@query("m_greedy_longest")
def m_greedy_longest(spark, d):
    def one(key, frame):
        found = Q.greedy_longest(frame.sort_values("sample_id")["state"].astype(str).tolist())
        return pd.DataFrame([(key[0], w, n) for w, n in found], columns=["trace_id", "key", "n"])

    return scenario_states(spark, d).groupBy("trace_id").applyInPandas(one, "trace_id string, key string, n int")


@query("m_format", f"{_windows_sql(3)} SELECT DISTINCT key, 'S' || replace(regexp_replace(regexp_replace(key, 'x1( |$)', '\\1', 'g'), 'x(10+)', 'xO(\\1)', 'g'), ' ', ' -> S') AS label FROM ws")
def m_format(spark, d):
    return planted_windows(spark, d, 3).select("key").distinct().select("key", Q.format_tokens(F.col("key")).alias("label"))


# --- signatures ----------------------------------------------------------------------------------------------------------------------


def sigs() -> list[G.Signature]:
    n = [0, 1, 2, 3]
    idle, busy = G.assign(n, 0.0), G.assign(n, 0.3)
    return [
        G.Signature("short", {"I": idle, "B": busy}, "I* B{1,10} I"),
        G.Signature("lopsided", {"P": {2: 0.3, 3: 0.0}, "R": {2: 0.0, 3: 0.3}, "E": {2: 0.3, 3: 0.3}}, "P P*"),
    ]


def _nearest_sql() -> str:
    parts = []
    for s in sigs():
        for i, (name, t) in enumerate(s.states.items()):
            d = " + ".join(f"abs(u{k} - {v})" for k, v in t.items())
            parts.append(f"SELECT '{s.name}' AS sig, {i} AS i, '{name}' AS symbol, sample_id, round(({d}) / {len(t)}, 12) AS d FROM wide")
    return f"""{X.planted()}, wide AS (SELECT sample_id, {', '.join(f'max(util) FILTER (WHERE device = {k}) AS u{k}' for k in range(4))} FROM tr GROUP BY sample_id),
    opts AS ({' UNION ALL '.join(parts)}), near AS (SELECT sig, sample_id, symbol, 1 - d AS similarity FROM (SELECT *, row_number() OVER (PARTITION BY sig, sample_id ORDER BY d, i) AS rn FROM opts) WHERE rn = 1)"""


_NEAR = f"WITH {_nearest_sql()}"
DEVICES = (0, 1, 2, 3)


def symbols(spark, d) -> DataFrame:
    v = S.to_vectors(P.planted(spark, d))
    out = None
    for s in sigs():
        p = C.map_to_targets(v, s, DEVICES)
        out = p if out is None else out.unionByName(p)
    return out


@query("m_nearest", f"{_NEAR} SELECT sig, sample_id, symbol FROM near")
def m_nearest(spark, d):
    return symbols(spark, d).select("sig", "sample_id", "symbol")


@query("m_similarity", f"{_NEAR} SELECT sig, sample_id, round(similarity, 6) AS similarity FROM near")
def m_similarity(spark, d):
    return symbols(spark, d).select("sig", "sample_id", r6("similarity"))


@query("m_similarity_l2", f"WITH {X.planted()}, wide AS (SELECT sample_id, {', '.join(f'max(util) FILTER (WHERE device = {k}) AS u{k}' for k in range(4))} FROM tr GROUP BY sample_id) SELECT sample_id, round(1 - least(sqrt((u0*u0 + u1*u1 + u2*u2 + u3*u3) / 4), sqrt(((u0-0.3)*(u0-0.3) + (u1-0.3)*(u1-0.3) + (u2-0.3)*(u2-0.3) + (u3-0.3)*(u3-0.3)) / 4)), 6) AS similarity FROM wide")
def m_similarity_l2(spark, d):
    return C.map_to_targets(S.to_vectors(P.planted(spark, d)), sigs()[0], DEVICES, "l2").select("sample_id", r6("similarity"))


_DOWN = "device = 2 AND sample_id % 10 < 4 OR device = 3 AND sample_id % 50 = 7 OR sample_id % 100 = 33"


def _failed_sql() -> str:
    parts = []
    for s in sigs():
        for i, (name, t) in enumerate(s.states.items()):
            total = " + ".join(f"coalesce(abs(u{k} - {v}), 0)" for k, v in t.items())
            known = " + ".join(f"CASE WHEN u{k} IS NULL THEN 0 ELSE 1 END" for k in t)
            parts.append(f"SELECT '{s.name}' AS sig, {i} AS i, '{name}' AS symbol, sample_id, round(({total}) / nullif({known}, 0), 12) AS d FROM wide")
    return f"""WITH {X.planted()}, wide AS (SELECT sample_id, {', '.join(f'max(CASE WHEN NOT ({_DOWN}) THEN util END) FILTER (WHERE device = {k}) AS u{k}' for k in range(4))} FROM tr GROUP BY sample_id),
    opts AS ({' UNION ALL '.join(parts)}), best AS (SELECT *, row_number() OVER (PARTITION BY sig, sample_id ORDER BY d NULLS LAST, i) AS rn FROM opts)
    SELECT sig, sample_id, CASE WHEN d IS NULL THEN '?' ELSE symbol END AS symbol, round(1 - d, 6) AS similarity FROM best WHERE rn = 1"""


def failed_vectors(spark, d) -> DataFrame:
    return S.to_vectors(P.planted(spark, d).withColumn("util", F.when(~F.expr(_DOWN), F.col("util"))))


@query("m_nearest_failed", _failed_sql())
def m_nearest_failed(spark, d):
    """Failed devices are wildcards: the nearest state by the devices that are up, any state if none is."""
    v, out = failed_vectors(spark, d), None
    for s in sigs():
        p = C.map_to_targets(v, s, DEVICES)
        out = p if out is None else out.unionByName(p)
    return out.select("sig", "sample_id", "symbol", r6("similarity"))


@query("m_alerts_failed")
def m_alerts_failed(spark, d):
    """Alerts of the trace with failed devices, beside those of the whole one."""
    ids, out = spark.range(P.HOURS).withColumnRenamed("id", "sample_id"), None
    for name, v in (("failed", failed_vectors(spark, d)), ("whole", S.to_vectors(P.planted(spark, d)))):
        t = C.timeline(ids, C.score_all(v, sigs(), DEVICES, _BUF, chunk=200), "end", _BUF, [s.name for s in sigs()])
        a = C.alerts(t, _ALERT).withColumn("trace", F.lit(name))
        out = a if out is None else out.unionByName(a)
    return out


_BUF, _ALERT = 50, 0.8
_REGEX = {"short": "I*B{1,10}I", "lopsided": "PP*"}
_MATCHES = f"""{_NEAR}, pre AS (SELECT sig, sample_id, symbol, sum(similarity) OVER (PARTITION BY sig ORDER BY sample_id) AS c, similarity FROM near),
    txt AS (SELECT sig, string_agg(symbol, '' ORDER BY sample_id) AS t FROM near GROUP BY sig),
    cand AS (SELECT sig, e, b, t[b + 1 : e + 1] AS part FROM txt, range(0, 720) x(e), LATERAL (SELECT unnest(range(greatest(0, e - {_BUF - 1}), e + 1)) AS b)),
    hits AS (SELECT sig, e, min(b) AS b FROM cand WHERE {' OR '.join(f"(sig = '{s}' AND regexp_full_match(part, '{r}'))" for s, r in _REGEX.items())} GROUP BY sig, e),
    matches AS (SELECT h.sig, b AS begin_id, e AS end_id, (pe.c - pb.c + pb.similarity) / (e - b + 1) AS score, (e - b + 1) - (pe.c - pb.c + pb.similarity) AS distance FROM hits h JOIN pre pe ON pe.sig = h.sig AND pe.sample_id = e JOIN pre pb ON pb.sig = h.sig AND pb.sample_id = b)"""


def matches(spark, d) -> DataFrame:
    return C.score_all(S.to_vectors(P.planted(spark, d)), sigs(), DEVICES, _BUF, chunk=200)


@query("m_matches", f"{_MATCHES} SELECT sig, begin_id, end_id FROM matches")
def m_matches(spark, d):
    return C.find_matches(symbols(spark, d), sigs(), _BUF, chunk=100).select("sig", "begin_id", "end_id")


@query("m_scores", f"{_MATCHES} SELECT sig, begin_id, end_id, round(score, 6) AS score FROM matches")
def m_scores(spark, d):
    return matches(spark, d).select("sig", "begin_id", "end_id", r6("score"))


@query("m_scores_sum", f"{_MATCHES} SELECT sig, begin_id, end_id, round(abs(distance), 5) AS distance FROM matches")
def m_scores_sum(spark, d):
    return matches(spark, d).select("sig", "begin_id", "end_id", F.round(F.abs("distance"), 5).alias("distance"))


_TIMELINE = f"{_MATCHES}, tl AS (SELECT n.sig, n.sample_id, round(coalesce(max(score), 0), 6) AS score FROM near n LEFT JOIN matches m ON m.sig = n.sig AND m.end_id = n.sample_id GROUP BY 1, 2)"


def ends(spark, d) -> DataFrame:
    ids = spark.range(P.HOURS).withColumnRenamed("id", "sample_id")
    return C.timeline(ids, matches(spark, d), "end", _BUF, [s.name for s in sigs()]).withColumn("score", F.round("score", 6))


@query("m_timeline", f"{_TIMELINE} SELECT * FROM tl")
def m_timeline(spark, d):
    return ends(spark, d)


@query("m_timeline_cover", f"{_MATCHES} SELECT n.sig, n.sample_id, round(coalesce(max(score), 0), 6) AS score FROM near n LEFT JOIN matches m ON m.sig = n.sig AND n.sample_id BETWEEN m.begin_id AND m.end_id GROUP BY 1, 2")
def m_timeline_cover(spark, d):
    ids = spark.range(P.HOURS).withColumnRenamed("id", "sample_id")
    return C.timeline(ids, matches(spark, d), "cover", _BUF, [s.name for s in sigs()]).select("sig", "sample_id", r6("score"))


@query("m_rolling", f"{_TIMELINE} SELECT sig, sample_id, round(avg(score) OVER (PARTITION BY sig ORDER BY sample_id ROWS 4 PRECEDING), 6) AS avg FROM tl")
def m_rolling(spark, d):
    return C.rolling(ends(spark, d), 5, chunk=100).select("sig", "sample_id", r6("avg"))


@query(
    "m_alerts",
    f"""{_TIMELINE}, hot AS (SELECT *, lag(sample_id) OVER w AS p FROM tl WHERE score > {_ALERT} WINDOW w AS (PARTITION BY sig ORDER BY sample_id)),
    isl AS (SELECT *, sum(CASE WHEN p IS NULL OR sample_id - p > 1 THEN 1 ELSE 0 END) OVER (PARTITION BY sig ORDER BY sample_id) AS no FROM hot)
    SELECT sig, min(sample_id) AS opened, max(sample_id) AS closed, max(score) AS peak FROM isl GROUP BY sig, no""",
)
def m_alerts(spark, d):
    return C.alerts(ends(spark, d), _ALERT)


@query(
    "m_reactions",
    f"""{_TIMELINE}, hot AS (SELECT *, lag(sample_id) OVER w AS p FROM tl WHERE score > {_ALERT} WINDOW w AS (PARTITION BY sig ORDER BY sample_id)),
    isl AS (SELECT *, sum(CASE WHEN p IS NULL OR sample_id - p > 1 THEN 1 ELSE 0 END) OVER (PARTITION BY sig ORDER BY sample_id) AS no FROM hot),
    al AS (SELECT sig, min(sample_id) AS opened, max(sample_id) AS closed, max(score) AS peak FROM isl GROUP BY sig, no)
    SELECT sig, opened AS at, 'open' AS event, CAST(NULL AS DOUBLE) AS peak FROM al UNION ALL SELECT sig, closed + 1, 'close', peak FROM al""",
)
def m_reactions(spark, d):
    """What the reaction hook is told: openings and closings of alerts."""
    from patternlens.operators.reports import alert_events

    return alert_events(C.alerts(ends(spark, d), _ALERT))


_TRUTH = f"{_TIMELINE}, tt AS (SELECT sig, sample_id, score, score > {_ALERT} AS pred, sample_id % 24 < 12 AND (sample_id // 24) % 5 = 2 AS truth FROM tl WHERE sig = 'lopsided'), cf AS (SELECT CAST(sum(CASE WHEN pred AND truth THEN 1 ELSE 0 END) AS BIGINT) AS tp, CAST(sum(CASE WHEN pred AND NOT truth THEN 1 ELSE 0 END) AS BIGINT) AS fp, CAST(sum(CASE WHEN NOT pred AND truth THEN 1 ELSE 0 END) AS BIGINT) AS fn, CAST(sum(CASE WHEN NOT pred AND NOT truth THEN 1 ELSE 0 END) AS BIGINT) AS tn FROM tt)"


def with_truth(spark, d) -> DataFrame:
    t = ends(spark, d).where("sig = 'lopsided'")
    return t.withColumn("truth", P.truth()["is_imbalance"]).withColumn("pred", F.col("score") > _ALERT)


@query("m_confusion", f"{_TRUTH} SELECT * FROM cf")
def m_confusion(spark, d):
    return C.confusion("pred", "truth", with_truth(spark, d))


@query("m_metrics", f"{_TRUTH} SELECT round((tp + tn) / (tp + fp + fn + tn)::DOUBLE, 6) AS acc, round(tp / nullif(tp + fp, 0)::DOUBLE, 6) AS prec, round(tp / nullif(tp + fn, 0)::DOUBLE, 6) AS rec FROM cf")
def m_metrics(spark, d):
    return C.classification(C.confusion("pred", "truth", with_truth(spark, d))).select(r6("acc"), r6("prec"), r6("rec"))


@query("m_label_metrics", "WITH c AS (SELECT CAST(sum((quality = 0 AND toxic = 1)::INT) AS BIGINT) AS tp, CAST(sum((quality = 0 AND toxic = 0)::INT) AS BIGINT) AS fp, CAST(sum((quality <> 0 AND toxic = 1)::INT) AS BIGINT) AS fn, CAST(sum((quality <> 0 AND toxic = 0)::INT) AS BIGINT) AS tn FROM labels) SELECT tp, fp, fn, tn FROM c")
def m_label_metrics(spark, d):
    return C.confusion(F.col("quality") == 0, F.col("toxic") == 1, table(spark, d, "labels"))


@query("m_corr_truth", f"{_TRUTH} SELECT sig, round(corr(score, truth::INT::DOUBLE), 5) AS r FROM tt GROUP BY sig")
def m_corr_truth(spark, d):
    return C.score_truth_corr(with_truth(spark, d), "score", "truth").select("sig", F.round("r", 5).alias("r"))


@query("m_purity", f"{_SEQ}, l AS (SELECT state, CASE WHEN sample_id % 24 >= 12 THEN 'off' WHEN sample_id % 120 >= 96 THEN 'straggler' WHEN (sample_id // 24) % 5 = 2 THEN 'imbalance' ELSE 'busy' END AS truth FROM seq), c AS (SELECT state, truth, count(*) AS n FROM l GROUP BY 1, 2) SELECT round(sum(m) / CAST(sum(n) AS DOUBLE), 6) AS purity FROM (SELECT max(n) AS m, sum(n) AS n FROM c GROUP BY state)")
def m_purity(spark, d):
    h = F.col("sample_id")
    t = F.when(h % 24 >= 12, "off").when(h % 120 >= 96, "straggler").when(F.floor(h / 24) % 5 == 2, "imbalance").otherwise("busy")
    return C.purity(planted_states(spark, d).withColumn("truth", t), "state", "truth").select(r6("purity"))


# --- reports -------------------------------------------------------------------------------------------------------------------------


@query(
    "m_compare",
    f"""WITH {X.planted('baseline', 'ta')}, {X.planted('misrouted', 'tb', head=False)}, {X.points('ta', 'pa')}, {X.points('tb', 'pb')}, {X.states('pa', 'sa')}, {X.states('pb', 'sb', head=False)},
    ca AS (SELECT state, device, avg(util) AS c FROM sa JOIN ta USING (sample_id) GROUP BY 1, 2), cb AS (SELECT state, device, avg(util) AS c FROM sb JOIN tb USING (sample_id) GROUP BY 1, 2),
    dist AS (SELECT ca.state AS state_a, cb.state AS state_b, round(avg(abs(ca.c - cb.c)), 9) AS d FROM ca JOIN cb USING (device) GROUP BY 1, 2),
    near AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY state_a ORDER BY d, state_b) AS rn FROM dist) WHERE rn = 1),
    ha AS (SELECT state AS state_a, count(*) / 720.0 AS p FROM sa GROUP BY 1), hb AS (SELECT state AS state_b, count(*) / 720.0 AS q FROM sb GROUP BY 1)
    SELECT state_a, state_b, round(q - p, 6) AS d_share FROM near JOIN ha USING (state_a) JOIN hb USING (state_b)""",
)
def m_compare(spark, d):
    from patternlens.operators.reports import compare_states

    a, b = (planted_states(spark, d, s) for s in ("baseline", "misrouted"))
    ca, cb = (ST.state_centroids(s, P.planted(spark, d, n)) for s, n in ((a, "baseline"), (b, "misrouted")))
    return compare_states(ca, ST.state_share(a), cb, ST.state_share(b)).select("state_a", "state_b", r6("d_share"))


_CF = f"""WITH {X.planted('baseline', 'ta')}, {X.planted('misrouted', 'tb', head=False)}, {X.points('ta', 'pa')}, {X.points('tb', 'pb')}, {X.states('pa', 'sa')}, {X.states('pb', 'sb', head=False)},
    ca AS (SELECT state, device, avg(util) AS c FROM sa JOIN ta USING (sample_id) GROUP BY 1, 2), cb AS (SELECT state, device, avg(util) AS c FROM sb JOIN tb USING (sample_id) GROUP BY 1, 2),
    dist AS (SELECT ca.state AS state_a, cb.state AS state_b, round(avg(abs(ca.c - cb.c)), 9) AS distance FROM ca JOIN cb USING (device) GROUP BY 1, 2),
    near AS (SELECT state_a, state_b, distance FROM (SELECT *, row_number() OVER (PARTITION BY state_a ORDER BY distance, state_b) AS rn FROM dist) WHERE rn = 1),
    la AS (SELECT state, lead(state) OVER (ORDER BY sample_id) AS nx FROM sa), lb AS (SELECT state, lead(state) OVER (ORDER BY sample_id) AS nx FROM sb),
    ya AS (SELECT state, avg(CASE WHEN nx = state THEN 1.0 ELSE 0.0 END) AS s FROM la WHERE nx IS NOT NULL GROUP BY 1), yb AS (SELECT state, avg(CASE WHEN nx = state THEN 1.0 ELSE 0.0 END) AS s FROM lb WHERE nx IS NOT NULL GROUP BY 1),
    ka AS (SELECT state, max(c) FILTER (WHERE device >= 2) - min(c) FILTER (WHERE device >= 2) AS k FROM ca GROUP BY 1), kb AS (SELECT state, max(c) FILTER (WHERE device >= 2) - min(c) FILTER (WHERE device >= 2) AS k FROM cb GROUP BY 1),
    ha AS (SELECT state, count(*) / 720.0 AS p FROM sa GROUP BY 1), hb AS (SELECT state, count(*) / 720.0 AS p FROM sb GROUP BY 1)
    SELECT state_a, state_b, round(distance, 6) AS distance, round(hb.p - ha.p, 6) AS d_share, round(coalesce(yb.s, 0) - coalesce(ya.s, 0), 6) AS d_stability, round(kb.k - ka.k, 6) AS d_skew_spine
    FROM near JOIN ha ON ha.state = state_a JOIN hb ON hb.state = state_b JOIN ka ON ka.state = state_a JOIN kb ON kb.state = state_b LEFT JOIN ya ON ya.state = state_a LEFT JOIN yb ON yb.state = state_b"""


def state_summary(seq: DataFrame, trace: DataFrame):
    """A profile of given states, without a fit."""
    from patternlens.operators.reports import Profile, State

    share = {r["state"]: r["pct"] for r in ST.state_share(seq).collect()}
    stay = {r["state"]: r["stability"] for r in ST.state_stability(seq).collect()}
    cells = ST.state_centroids(seq, trace).collect()
    states = [State(s, p, stay.get(s) or 0.0, {r["device"]: r["centroid"] for r in cells if r["state"] == s}, {}) for s, p in sorted(share.items())]
    return Profile(states, [], 0.0, 0, [])


@query("m_compare_profiles", _CF)
def m_compare_profiles(spark, d):
    """Shares, stability and skew of the spines, baseline against misrouted."""
    from patternlens.operators.reports import compare_profiles

    a, b = (state_summary(planted_states(spark, d, n), P.planted(spark, d, n)) for n in ("baseline", "misrouted"))
    rows = compare_profiles(a, b, {0: "leaf", 1: "leaf", 2: "spine", 3: "spine"})
    names = ("distance", "d_share", "d_stability", "d_skew_spine")
    return inline(spark, [(r["state_a"], r["state_b"], *(round(float(r[c]), 6) for c in names)) for r in rows], "state_a int, state_b int, " + ", ".join(f"{c} double" for c in names))


@query("m_cross_traffic", f"WITH {X.planted('noisy', apps='app_id <> ' + chr(39) + 'view' + chr(39))} SELECT sample_id, device, round(util, 6) AS util FROM tr")
def m_cross_traffic(spark, d):
    rows = S.select_apps(P.events_rows(spark, d), exclude=["view"])
    rows = rows.withColumn("bytes", (F.col("bytes") * P.gain("noisy")).cast("decimal(22,4)"))
    sums = rows.groupBy("sample_id", "device").agg(F.sum("bytes").cast("decimal(24,4)").alias("bytes"))
    devices = spark.range(4).select(F.col("id").cast("int").alias("device"))
    return S.utilization(S.sample_grid((0, P.HOURS - 1), devices, sums)).select("sample_id", "device", r6("util"))


@query("m_profile")
def m_profile(spark, d):
    from patternlens.operators.reports import build_profile

    return build_profile(P.planted(spark, d)).as_rows(spark)


@query("m_render")
def m_render(spark, d):
    from patternlens.operators.reports import build_profile, render_points, render_profile

    profile = build_profile(P.planted(spark, d))
    text = render_profile(profile, list(P.DEVICES_4)) + "\n" + render_points(profile)
    return inline(spark, [(i, line) for i, line in enumerate(text.splitlines())], "line int, text string")


@query("m_drawing")
def m_drawing(spark, d):
    from patternlens.operators.reports import build_profile, profile_svg

    return inline(spark, [(profile_svg(build_profile(P.planted(spark, d))),)], "svg string")
