"""The experiment workloads over the given tables."""

from __future__ import annotations

import time
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from patternlens.operators import sampling as S
from patternlens.operators import scoring as C
from patternlens.operators import signatures as G
from patternlens.operators import states as ST
from patternlens.operators import subsequences as Q
from patternlens.operators.reports import build_profile, compare_profiles, render_strip
from patternlens.plans import fragments as X
from patternlens.plans import scenarios as P
from patternlens.plans.methods import DEVICES, QUERIES, SQL, inline, planted_states, query, r6, two_devices
from patternlens.sources.tables import stored, table

__all__ = ["QUERIES", "SQL"]
MINUTE = 60_000_000


def _share(seq: DataFrame) -> DataFrame:
    return ST.state_share(seq).select("state", r6("pct"))


def _seq(scenario: str) -> str:
    return f"WITH {X.planted(scenario)}, {X.points()}, {X.states()}"


_PCT = "SELECT state, round(count(*) / (SELECT CAST(count(*) AS DOUBLE) FROM seq), 6) AS pct FROM seq GROUP BY state"
_LEAD = ", nx AS (SELECT state AS from_state, lead(state) OVER (ORDER BY sample_id) AS to_state FROM seq)"


# --- synchronized on-off traffic, its misrouted and noisy variants ---------------------------------------------------------------------


# --- profiles: projection, mixture, elbow, states, tuned support, subsequences, for each workload --------------------------------------


def job(spark: SparkSession, d: str, app: str, on: str, devices: int = 4, factor: str = "1") -> DataFrame:
    """The trace of one application that has traffic only while `on` holds."""
    rows = S.select_apps(P.events_rows(spark, d, devices), [app]).where(on)
    rows = rows.withColumn("bytes", (F.col("bytes") * F.expr(factor)).cast("decimal(22,4)"))
    sums = stored(rows.groupBy("sample_id", "device").agg(F.sum("bytes").cast("decimal(24,4)").alias("bytes")), "job")
    names = spark.range(devices).select(F.col("id").cast("int").alias("device"))
    return S.utilization(S.sample_grid((0, P.HOURS - 1), names, sums))


JOBS = {
    "w1": lambda spark, d: P.planted(spark, d, "baseline"),
    "w2": lambda spark, d: P.planted(spark, d, "misrouted"),
    "w3": lambda spark, d: P.planted(spark, d, "noisy"),
    "w3_cross": lambda spark, d: cross_traffic(spark, d),
    "w4": lambda spark, d: job(spark, d, "purchase", "sample_id % 60 < 2", factor="CASE WHEN device = 2 + sample_id DIV 60 % 2 THEN 2 ELSE 1 END"),
    "w5": lambda spark, d: job(spark, d, "signup", "sample_id % 72 < 2"),
    "w6": lambda spark, d: job(spark, d, "error", "sample_id % 24 < 12"),
    "w7": lambda spark, d: job(spark, d, "click", "sample_id % 24 < 16", 6, "CASE WHEN device = 0 THEN 3 ELSE 1 END"),
    "w9": lambda spark, d: racks(spark, d),
    "w10": lambda spark, d: nations(spark, d),
    "w11": lambda spark, d: batch_racks(spark, d).withColumn("util", F.col("u")),
}


def cross_traffic(spark: SparkSession, d: str) -> DataFrame:
    """Everything but the application under study, while a neighbour is noisy."""
    rows = S.select_apps(P.events_rows(spark, d), exclude=["view"])
    rows = rows.withColumn("bytes", (F.col("bytes") * P.gain("noisy")).cast("decimal(22,4)"))
    sums = stored(rows.groupBy("sample_id", "device").agg(F.sum("bytes").cast("decimal(24,4)").alias("bytes")), "cross")
    return S.utilization(S.sample_grid((0, P.HOURS - 1), spark.range(4).select(F.col("id").cast("int").alias("device")), sums))


def _profile(name: str):
    def f(spark, d):
        return build_profile(JOBS[name](spark, d), k="falling").as_rows(spark)

    return f


for _name in JOBS:
    query(f"{_name}_profile")(_profile(_name))


_JOB = f"""WITH {X.events()}, b AS (SELECT DISTINCT sample_id FROM ev WHERE app_id = 'signup' AND sample_id % 72 < 2), seq AS (SELECT i AS sample_id, CASE WHEN sample_id IS NULL THEN 0 ELSE 1 END AS state FROM range(0, 720) r(i) LEFT JOIN b ON i = sample_id)"""


@query("w5_states", f"{_JOB}{_LEAD}, s AS ({_PCT}), t AS (SELECT from_state AS state, round(avg(CASE WHEN to_state = from_state THEN 1.0 ELSE 0.0 END), 6) AS stability FROM nx WHERE to_state IS NOT NULL GROUP BY 1) SELECT CAST(state AS INT) AS state, pct, stability FROM s JOIN t USING (state)")
def w5_states(spark, d):
    """The fitted states of a lightly loaded job: idle, and busy whenever there is traffic."""
    profile = build_profile(JOBS["w5"](spark, d), k="falling", support=2)
    return inline(spark, [(s.state, round(s.pct, 6), round(s.stability, 6)) for s in profile.states], "state int, pct double, stability double")


@query("w2_profiles_compared")
def w2_profiles_compared(spark, d):
    """The fitted baseline against the fitted misrouted profile: share, stability and skew of each role."""
    a, b = (build_profile(JOBS[n](spark, d), k="falling") for n in ("w1", "w2"))
    rows = compare_profiles(a, b, {0: "leaf", 1: "leaf", 2: "spine", 3: "spine"})
    names = ("distance", "d_share", "d_stability", "d_skew_leaf", "d_skew_spine")
    return inline(spark, [(r["state_a"], r["state_b"], *(float(r[c]) for c in names)) for r in rows], "state_a int, state_b int, " + ", ".join(f"{c} double" for c in names))


def clusters(spark: SparkSession, d: str) -> dict[str, DataFrame]:
    """Three 48-rack traces, one a return flag."""
    rows = stored(P.lineitem_rows(spark, d), "lineitem")
    return {name: S.utilization(P.dense(rows.where(F.col("app_id") == flag))) for name, flag in (("frontend", "N"), ("database", "R"), ("batch", "A"))}


def cluster_states(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """(trace_id, sample_id, state) and (trace_id, sample_id, device, util) of the three: each projected by itself, all fitted in one job, each with the K of its elbow."""
    traces = {n: stored(t.select("sample_id", "device", "util"), "trace") for n, t in clusters(spark, d).items()}
    points = {n: stored(ST.reduced(S.to_vectors(t))[0], "points") for n, t in traces.items()}
    tagged = lambda by: reduce(DataFrame.unionByName, [f.withColumn("trace_id", F.lit(n)) for n, f in by.items()])
    models = ST.fit_many(tagged(points))
    chosen = {n: by[ST.pick_k({k: m.bic for k, m in by.items()}, "falling")] for n, by in models.items()}
    seq = tagged({n: ST.assign_states(points[n], m).select("sample_id", "state") for n, m in chosen.items()})
    return stored(seq, "states"), tagged(traces)


@query("w9_clusters_top3")
def w9_clusters_top3(spark, d):
    """Subsequences of the three clusters, mined at the support that covers most of each."""
    seq, _ = cluster_states(spark, d)
    seq = seq.withColumn("state", F.col("state").cast("string"))
    found = stored(Q.extract_subsequences(seq, range(2, 11)).drop("spans"), "mined")
    best = found.groupBy("trace_id").agg(F.max_by("support", F.struct(F.round("total_coverage", 9), "support")).alias("support"))
    return Q.top_subsequences(found.join(F.broadcast(best), ["trace_id", "support"]), 3, keys=["trace_id"]).select("trace_id", "rk", "support", "key", "freq", r6("coverage"), r6("total_coverage"))


@query("w9_clusters_states")
def w9_clusters_states(spark, d):
    """Share of time of each state of the three clusters, and what the racks of each region do in it."""
    seq, traces = cluster_states(spark, d)
    joined = traces.join(seq, ["trace_id", "sample_id"]).join(F.broadcast(P.rack_groups(spark, d)), "device")
    share = seq.groupBy("trace_id", "state").agg(F.count("*").alias("n"))
    share = share.withColumn("pct", F.col("n") / F.sum("n").over(Window.partitionBy("trace_id"))).drop("n")
    return joined.groupBy("trace_id", "state", "grp").agg(F.avg("util").alias("util")).join(F.broadcast(share), ["trace_id", "state"])


@query("w15_from_profile")
def w15_from_profile(spark, d):
    """The baseline's profile becomes a signature (its states, and the first of its subsequences of two runs and more), scored over each scenario."""
    profile = build_profile(JOBS["w1"](spark, d), k="falling", top=20)
    key = next((k for k, _, _ in profile.subsequences if 2 <= len(k.split()) <= 4), None)
    if key is None:
        return inline(spark, [], "scenario string, matches bigint, best double, covered bigint")
    sig = G.signature_from_profile("learned", {s.state: s.centroid for s in profile.states}, key)
    out = None
    for n in SCENARIOS:
        m = stored(C.score_all(S.to_vectors(P.planted(spark, d, n)), [sig], DEVICES, 400), "matches")
        row = m.agg(F.count("*").alias("matches"), F.max("score").alias("best")).crossJoin(C.covered(m).agg(F.count("*").alias("covered"))).withColumn("scenario", F.lit(n))
        out = row if out is None else out.unionByName(row)
    return out.select("scenario", "matches", "best", "covered")


# --- what a profile of three fixed states says ------------------------------------------------------------------------------------------


@query("w1_share", f"{_seq('baseline')} {_PCT}")
def w1_share(spark, d):
    return _share(planted_states(spark, d, "baseline"))


@query("w1_stability", f"{_seq('baseline')}{_LEAD} SELECT from_state AS state, round(avg(CASE WHEN to_state = from_state THEN 1.0 ELSE 0.0 END), 6) AS stability FROM nx WHERE to_state IS NOT NULL GROUP BY 1")
def w1_stability(spark, d):
    return ST.state_stability(planted_states(spark, d, "baseline")).select("state", r6("stability"))


@query("w1_transitions", f"{_seq('baseline')}{_LEAD} SELECT from_state, to_state, count(*) AS n FROM nx WHERE to_state IS NOT NULL GROUP BY 1, 2")
def w1_transitions(spark, d):
    return ST.transitions(planted_states(spark, d, "baseline")).select("from_state", "to_state", "n")


@query("w1_runs", f"{_seq('baseline')}, {X.runs()} SELECT state, bucket, count(*) AS n FROM runs GROUP BY 1, 2")
def w1_runs(spark, d):
    return Q.encode_runs(planted_states(spark, d, "baseline").select("sample_id", "state")).groupBy("state", "bucket").agg(F.count("*").alias("n"))


@query("w1_top3")
def w1_top3(spark, d):
    seq = planted_states(spark, d, "baseline").select(F.lit("w1").alias("trace_id"), "sample_id", F.col("state").cast("string").alias("state"))
    return Q.top_subsequences(Q.extract_subsequences(seq, 3)).select("rk", "key", "freq", r6("coverage"), r6("total_coverage"))


@query("w1_app_split", f"WITH {X.events()} SELECT CASE WHEN app_id = 'view' THEN 'get' ELSE 'set' END AS app_id, device, CAST(sum(bytes) AS DECIMAL(20,2)) AS bytes FROM ev GROUP BY 1, 2")
def w1_app_split(spark, d):
    rows = P.events_rows(spark, d).withColumn("app_id", F.when(F.col("app_id") == "view", "get").otherwise("set"))
    return rows.groupBy("app_id", "device").agg(F.sum("bytes").cast(S.BYTES).alias("bytes"))


@query("w2_skew", f"{_seq('misrouted')}, ce AS (SELECT state, device, avg(util) AS c FROM seq JOIN tr USING (sample_id) GROUP BY 1, 2) SELECT state, CASE WHEN device < 2 THEN 'leaf' ELSE 'spine' END AS role, round(max(c) - min(c), 6) AS skew FROM ce GROUP BY 1, 2")
def w2_skew(spark, d):
    c = ST.state_centroids(planted_states(spark, d, "misrouted"), P.planted(spark, d, "misrouted"))
    return ST.role_skew(c, P.topology_4(spark)).select("state", "role", r6("skew"))


@query("w2_compare", f"WITH {X.planted('baseline', 'ta')}, {X.planted('misrouted', 'tb', head=False)} SELECT device, round(avg(tb.util) - avg(ta.util), 6) AS d_util FROM ta JOIN tb USING (sample_id, device) GROUP BY device")
def w2_compare(spark, d):
    a, b = P.planted(spark, d, "baseline"), P.planted(spark, d, "misrouted").select("sample_id", "device", F.col("util").alias("u2"))
    return a.join(b, ["sample_id", "device"]).groupBy("device").agg(F.round(F.avg("u2") - F.avg("util"), 6).alias("d_util"))


@query("w3_share", f"{_seq('noisy')} {_PCT}")
def w3_share(spark, d):
    return _share(planted_states(spark, d, "noisy"))


@query("w3_lean", f"WITH {X.planted('noisy')}, w AS (SELECT sample_id, max(util) FILTER (WHERE device = 0) AS a, max(util) FILTER (WHERE device = 1) AS b FROM tr GROUP BY 1) SELECT round(avg(CASE WHEN a > 0.05 AND round(b, 9) < round(a * 0.1, 9) THEN 1.0 ELSE 0.0 END), 6) AS lean FROM w")
def w3_lean(spark, d):
    w = P.planted(spark, d, "noisy").groupBy("sample_id").agg(*[F.max(F.when(F.col("device") == i, F.col("util"))).alias(n) for i, n in ((0, "a"), (1, "b"))])
    return w.agg(F.round(F.avg(((F.col("a") > 0.05) & (F.round("b", 9) < F.round(F.col("a") * 0.1, 9))).cast("double")), 6).alias("lean"))


@query("w3_cross_traffic", f"WITH {X.events()} SELECT device, CAST(sum(bytes) AS DECIMAL(20,2)) AS bytes FROM ev WHERE app_id = 'error' OR app_id = 'signup' GROUP BY device")
def w3_cross_traffic(spark, d):
    return S.select_apps(P.events_rows(spark, d), exclude=["view", "click", "purchase"]).where(F.col("app_id").isin("error", "signup")).groupBy("device").agg(F.sum("bytes").cast(S.BYTES).alias("bytes"))


# --- lightly loaded jobs -----------------------------------------------------------------------------------------------------------------


def _idle(app: str) -> str:
    return f"WITH {X.events(interval=MINUTE)}, b AS (SELECT DISTINCT sample_id FROM ev WHERE app_id = '{app}') SELECT round(1 - count(*) / 43200.0, 6) AS idle FROM b"


def idle_share(spark: SparkSession, d: str, app: str) -> DataFrame:
    busy = S.select_apps(P.events_rows(spark, d, interval=MINUTE), [app]).select("sample_id").distinct()
    return busy.agg(F.round(1 - F.count("*") / F.lit(43200.0), 6).alias("idle"))


@query("w4_idle_share", _idle("purchase"))
def w4_idle_share(spark, d):
    return idle_share(spark, d, "purchase")


@query("w4_skew", f"WITH {X.events()}, g AS (SELECT sample_id // 24 AS day, device, CAST(sum(bytes * CASE WHEN device = 2 + (sample_id // 24) % 2 THEN 2 ELSE 1 END) AS DOUBLE) AS b FROM ev WHERE app_id = 'purchase' AND device >= 2 GROUP BY 1, 2), s AS (SELECT day, max(b) FILTER (WHERE device = 2) AS x, max(b) FILTER (WHERE device = 3) AS y FROM g GROUP BY day) SELECT CASE WHEN coalesce(x, 0) > coalesce(y, 0) THEN 's1' ELSE 's2' END AS heavier, count(*) AS days FROM s GROUP BY 1")
def w4_skew(spark, d):
    rows = S.select_apps(P.events_rows(spark, d), ["purchase"]).where("device >= 2").withColumn("day", F.floor(F.col("sample_id") / 24))
    gain = F.when(F.col("device") == 2 + F.col("day") % 2, 2).otherwise(1)
    s = rows.groupBy("day").agg(*[F.sum(F.when(F.col("device") == k, F.col("bytes") * gain)).cast("double").alias(n) for k, n in ((2, "x"), (3, "y"))])
    return s.groupBy(F.when(F.coalesce("x", F.lit(0.0)) > F.coalesce("y", F.lit(0.0)), "s1").otherwise("s2").alias("heavier")).agg(F.count("*").alias("days"))


@query("w5_idle_share", _idle("signup"))
def w5_idle_share(spark, d):
    return idle_share(spark, d, "signup")


@query("w6_busy_share", f"WITH {X.planted('baseline')}, m AS (SELECT sample_id, avg(util) AS u FROM tr GROUP BY 1) SELECT round(avg(CASE WHEN round(u, 9) > 0.04 THEN 1.0 ELSE 0.0 END), 6) AS busy FROM m")
def w6_busy_share(spark, d):
    m = P.planted(spark, d, "baseline").groupBy("sample_id").agg(F.avg("util").alias("u"))
    return m.agg(F.round(F.avg((F.round("u", 9) > 0.04).cast("double")), 6).alias("busy"))


@query("w7_skew", f"WITH {X.events(6)} SELECT device, CAST(sum(bytes * CASE WHEN device = 0 THEN 3 ELSE 1 END) AS DECIMAL(22,2)) AS bytes FROM ev WHERE app_id = 'click' GROUP BY device")
def w7_skew(spark, d):
    rows = S.select_apps(P.events_rows(spark, d, 6), ["click"])
    return rows.groupBy("device").agg(F.sum(F.col("bytes") * F.when(F.col("device") == 0, 3).otherwise(1)).cast("decimal(22,2)").alias("bytes"))


@query("w8_app_only", f"WITH {X.events()} SELECT sample_id, device, CAST(sum(bytes) AS DECIMAL(20,2)) AS bytes FROM ev WHERE app_id = 'click' GROUP BY 1, 2")
def w8_app_only(spark, d):
    app = P.events_rows(spark, d)
    background = P.events_rows(spark, d).withColumn("app_id", F.lit("background"))
    return S.per_sample(S.select_apps(app.unionByName(background), ["click"]))


# --- large traces ------------------------------------------------------------------------------------------------------------------------


def racks(spark, d) -> DataFrame:
    return S.utilization(P.dense(P.lineitem_rows(spark, d)))


def nations(spark, d) -> DataFrame:
    return S.utilization(P.dense(P.orders_rows(spark, d)))


_LI = f"WITH {X.lineitem()}, {X.dense('li', 'dn')}"
_OD = f"WITH {X.orders()}, {X.dense('od', 'dn')}"


@query("w9_corr", f"{_LI} SELECT a.device AS dev_a, b.device AS dev_b, round(corr(a.util, b.util), 5) AS r FROM dn a JOIN dn b USING (sample_id) WHERE a.device < b.device GROUP BY 1, 2")
def w9_corr(spark, d):
    return ST.device_correlation(racks(spark, d)).select("dev_a", "dev_b", F.round("r", 5).alias("r"))


@query("w9_explained")
def w9_explained(spark, d):
    return ST.explained_variance(S.to_vectors(racks(spark, d)))


@query("w9_group_means", f"{_LI}, {X.groups()} SELECT grp, sample_id // 365 AS year, round(avg(util), 6) AS util FROM dn JOIN grp USING (device) GROUP BY 1, 2")
def w9_group_means(spark, d):
    t = racks(spark, d).join(F.broadcast(P.rack_groups(spark, d)), "device")
    return t.groupBy("grp", F.floor(F.col("sample_id") / 365).alias("year")).agg(F.round(F.avg("util"), 6).alias("util"))


@query("w9_states")
def w9_states(spark, d):
    p = stored(ST.reduced(S.to_vectors(racks(spark, d)))[0], "points")
    models = ST.fit_mixtures(p)
    return ST.state_share(ST.assign_states(p, models[ST.pick_k({k: m.bic for k, m in models.items()})]))


@query("w9_strip")
def w9_strip(spark, d):
    means = {r["device"]: r["u"] for r in racks(spark, d).groupBy("device").agg(F.avg("util").alias("u")).collect()}
    return inline(spark, [(render_strip({k: min(1.0, 3 * v) for k, v in means.items()}, "A"),)], "strip string")


_STATES = ", m AS (SELECT sample_id, round(avg(util), 9) AS u FROM dn GROUP BY 1), seq AS (SELECT sample_id, CASE WHEN u > (SELECT round(avg(u), 9) FROM m) THEN 1 ELSE 0 END AS state FROM m)"


def level_states(trace: DataFrame) -> DataFrame:
    """Two states: is a sample's mean above the trace's?"""
    m = trace.groupBy("sample_id").agg(F.round(F.avg("util"), 9).alias("u"))
    return m.crossJoin(F.broadcast(m.agg(F.round(F.avg("u"), 9).alias("mm")))).select("sample_id", (F.col("u") > F.col("mm")).cast("int").alias("state"))


@query("w10_states", f"{_OD}{_STATES} {_PCT}")
def w10_states(spark, d):
    return _share(level_states(nations(spark, d)))


@query("w10_stability", f"{_OD}{_STATES}{_LEAD} SELECT from_state AS state, round(avg(CASE WHEN to_state = from_state THEN 1.0 ELSE 0.0 END), 6) AS stability FROM nx WHERE to_state IS NOT NULL GROUP BY 1")
def w10_stability(spark, d):
    return ST.state_stability(level_states(nations(spark, d))).select("state", r6("stability"))


def batch_racks(spark: SparkSession, d: str) -> DataFrame:
    """Racks that work every other week."""
    return racks(spark, d).withColumn("u", F.col("util") * F.when(F.floor(F.col("sample_id") / 7) % 2 == 0, 1.0).otherwise(0.1))


@query("w11_flat_vs_states", f"{_LI}, g AS (SELECT sample_id, device, util * CASE WHEN (sample_id // 7) % 2 = 0 THEN 1.0 ELSE 0.1 END AS u FROM dn), a AS (SELECT 'day' AS scale, sample_id AS bin, avg(u) AS m FROM g GROUP BY 2 UNION ALL SELECT 'month', sample_id // 28, avg(u) FROM g GROUP BY 2) SELECT scale, round(stddev_pop(m) / avg(m), 5) AS variation FROM a GROUP BY scale")
def w11_flat_vs_states(spark, d):
    g = batch_racks(spark, d)
    parts = [g.groupBy(F.col("sample_id").alias("bin")).agg(F.avg("u").alias("m")).withColumn("scale", F.lit("day")), g.groupBy(F.floor(F.col("sample_id") / 28).alias("bin")).agg(F.avg("u").alias("m")).withColumn("scale", F.lit("month"))]
    return reduce(DataFrame.unionByName, parts).groupBy("scale").agg(F.round(F.stddev_pop("m") / F.avg("m"), 5).alias("variation"))


# --- signatures against planted scenarios ------------------------------------------------------------------------------------------------

SCENARIOS = ("baseline", "noisy", "misrouted")
HALF = P.HOURS // 2


def judged(spark: SparkSession, d: str) -> DataFrame:
    """(scenario, sig, sample_id, score, truth) of the imbalance and straggler signatures. Capacity and the states' values come from the first half of the baseline."""
    base = P.planted(spark, d, "baseline", 1.0)
    first = base.where(F.col("sample_id") < HALF)
    cap = float(first.agg(F.percentile(F.col("bytes").cast("double"), F.lit(0.95))).first()[0] or 1.0)
    mean = first.where(F.col("sample_id") % 24 < 12).agg(F.avg(F.least(F.lit(1.0), F.col("bytes").cast("double") / cap))).first()[0]
    busy = float(mean or 0.5)
    side = G.Signature("imbalance", {"P": {2: 1.0, 3: 0.0}, "R": {2: 0.0, 3: 1.0}}, "P* R*")
    lag = G.stragglers_calibrated(0, DEVICES, busy, busy)
    out = None
    for s in SCENARIOS:
        v = stored(S.to_vectors(P.planted(spark, d, s, cap)), "vectors")
        ids = v.select("sample_id")
        t1 = C.timeline(ids, C.score_all(v, [side], DEVICES, 1), "end", 1, ["imbalance"])
        t2 = C.timeline(ids, C.score_all(v, [lag], DEVICES, 24), "cover", 24, ["stragglers"])
        t = t1.unionByName(t2).withColumn("scenario", F.lit(s))
        hit = F.when(F.col("sig") == "imbalance", P.truth()["is_imbalance"] & F.lit(s == "misrouted")).otherwise(P.truth()["is_straggler"] & F.lit(s == "noisy"))
        t = t.withColumn("truth", hit)
        out = t if out is None else out.unionByName(t)
    return out


def thresholds(scores: DataFrame) -> dict[str, float]:
    """The best-F1 threshold of each signature on the first half of the samples."""
    rows = scores.where(F.col("sample_id") < HALF).select("sig", "score", "truth").toPandas()
    best = {}
    for sig, g in rows.groupby("sig"):
        cuts = np.unique(np.round(g["score"], 3))
        f1 = [2 * ((g["score"] > c) & g["truth"]).sum() / max(1, (g["score"] > c).sum() + g["truth"].sum()) for c in cuts]
        best[sig] = float(cuts[int(np.argmax(f1))]) if len(cuts) else 0.0
    return best


@query("w12_scores")
def w12_scores(spark, d):
    return judged(spark, d)


@query("w12_confusion")
def w12_confusion(spark, d):
    s = stored(judged(spark, d), "judged")
    cut = F.create_map(*[F.lit(x) for kv in thresholds(s).items() for x in kv])
    late = s.where(F.col("sample_id") >= HALF).withColumn("pred", F.col("score") > cut[F.col("sig")])
    return C.confusion("pred", "truth", late, ["sig"])


@query("w12_metrics")
def w12_metrics(spark, d):
    return C.classification(w12_confusion(spark, d), ["sig"])


@query("w12_scenarios")
def w12_scenarios(spark, d):
    s = stored(judged(spark, d), "judged")
    cuts = thresholds(s)
    truth = inline(spark, [(sc, sig, (sc, sig) in (("noisy", "stragglers"), ("misrouted", "imbalance"))) for sc in SCENARIOS for sig in ("imbalance", "stragglers")], "scenario string, sig string, present boolean")
    scaled = s.withColumn("score", F.col("score") - F.create_map(*[F.lit(x) for kv in cuts.items() for x in kv])[F.col("sig")])
    return C.scenario_classification(scaled, truth, 0.0)


@query("w12_rolling")
def w12_rolling(spark, d):
    s = judged(spark, d).withColumn("t", F.col("truth").cast("double"))
    a = C.rolling(s, 5, "score", ("scenario", "sig"))
    b = C.rolling(s, 5, "t", ("scenario", "sig")).withColumnRenamed("avg", "truth_avg")
    return a.join(b, ["scenario", "sig", "sample_id"]).select("scenario", "sig", "sample_id", r6("avg"), r6("truth_avg"))


@query("w12_corr")
def w12_corr(spark, d):
    return w12_rolling(spark, d).groupBy("sig").agg(F.corr("avg", "truth_avg").alias("r"))


@query("w13_filters")
def w13_filters(spark, d):
    """Cost of tagging with more filters: seconds by number of predicates over user and amount that every row is tried against in turn, and by number of rows of a table of equality rules."""
    e = table(spark, d, "events")
    out = []
    for n in (0, 128, 256, 512, 1024):
        predicates = {f"f{i}": (F.col("user_id") % 1024 == i) & (F.col("value") >= i % 7) for i in range(n)}
        rules = inline(spark, [(int(i), f"f{i}") for i in range(n)] or [(-1, "none")], "value bigint, app_id string")
        took = []
        for tagged in (S.tag_traffic(e, predicates), S.tag_by_table(e.drop("value"), "user_id", rules)):
            t = time.perf_counter()
            tagged.groupBy("app_id").count().agg(F.sum("count")).collect()
            took.append(time.perf_counter() - t)
        out.append((n, *took))
    return inline(spark, out, "rules int, seconds double, table_seconds double")


@query("w14_signatures")
def w14_signatures(spark, d):
    """Cost of scoring with more signatures on the 48-rack trace: seconds by number of signatures."""
    v = stored(S.to_vectors(racks(spark, d)), "vectors")
    samples = v.count()
    devices = list(range(48))
    out = []
    for n in (1, 10, 50, 100):
        sigs = [G.Signature(f"s{i}", {"I": G.assign(devices, 0.0), "B": G.assign(devices, 0.1 + i / 1000)}, "I* B{1,10} I") for i in range(n)]
        t = time.perf_counter()
        C.score_all(v, sigs, devices, 50, chunk=320).agg(F.count("*")).collect()
        s = time.perf_counter() - t
        out.append((n, samples, s, n * samples / s))
    return inline(spark, out, "signatures int, samples bigint, seconds double, per_second double")


@query("w15_timeline")
def w15_timeline(spark, d):
    v = S.to_vectors(P.planted(spark, d))
    sigs = [s for s in G.catalog((0, 1), (2, 3), busy=0.3) if s.name in ("short_all_to_all", "long_all_to_all")] + [G.stragglers_calibrated(0, DEVICES, 0.3, 0.3)]
    ids = spark.range(P.HOURS).withColumnRenamed("id", "sample_id")
    return C.timeline(ids, C.score_all(v, sigs, DEVICES, 120), "cover", 120, [s.name for s in sigs])


@query("w15_alerts")
def w15_alerts(spark, d):
    return C.alerts(w15_timeline(spark, d), 0.85, 2)


@query("w15_catalog")
def w15_catalog(spark, d):
    """Every catalogue signature over the planted trace: matches and best score."""
    v = S.to_vectors(P.planted(spark, d))
    m = C.score_all(v, G.catalog((0, 1), (2, 3), busy=0.3), DEVICES, 120)
    return m.groupBy("sig").agg(F.count("*").alias("matches"), F.round(F.max("score"), 6).alias("best"))


@query("w16_waypoints")
def w16_waypoints(spark, d):
    out = None
    for app in ("view", "click", "purchase"):
        t = P.planted(spark, d, "baseline", apps=[app])
        p = ST.reduced(stored(S.to_vectors(t), "vectors"))[0].select("sample_id", F.col("pt")[0].alias("x"), F.col("pt")[1].alias("y"))
        w = ST.waypoint_values(p, t).withColumn("app_id", F.lit(app))
        out = w if out is None else out.unionByName(w)
    return out


@query("w16_shape", f"{_seq('mixed')}, a AS (SELECT state, var_pop(x) AS vx, var_pop(y) AS vy, covar_pop(x, y) AS c FROM seq GROUP BY state) SELECT state, round(vx, 8) AS vx, round(vy, 8) AS vy, round(c, 8) AS c FROM a")
def w16_shape(spark, d):
    return planted_states(spark, d).groupBy("state").agg(F.round(F.var_pop("x"), 8).alias("vx"), F.round(F.var_pop("y"), 8).alias("vy"), F.round(F.covar_pop("x", "y"), 8).alias("c"))


@query("w17_bic")
def w17_bic(spark, d):
    traces = {"planted": S.to_vectors(P.planted(spark, d)), "racks": S.to_vectors(racks(spark, d)), "nations": S.to_vectors(nations(spark, d)), "embeddings": table(spark, d, "embeddings").select(F.col("vec_id").alias("sample_id"), F.col("embedding").cast("array<double>").alias("vec"))}
    points = [ST.reduced(stored(v.select("sample_id", "vec"), "vectors"))[0].withColumn("trace_id", F.lit(n)) for n, v in traces.items()]
    return ST.bic_curve(ST.fit_many(stored(reduce(DataFrame.unionByName, points), "points")), spark)


@query("w17_elbow")
def w17_elbow(spark, d):
    return ST.pick_elbow(w17_bic(spark, d), ["trace"])


@query("w18_windows", "WITH c AS (SELECT role || coalesce(' ' || lead(role) OVER (PARTITION BY conv_id ORDER BY turn), '') AS k FROM conversations) SELECT k AS key, count(*) AS n FROM c WHERE k LIKE '% %' GROUP BY k")
def w18_windows(spark, d):
    from patternlens.plans.methods import role_seq

    return Q.all_windows(role_seq(spark, d), 2).where(F.col("key").contains(" "))


@query("w18_runs", "WITH m AS (SELECT conv_id, turn, role, CASE WHEN lag(role) OVER w = role THEN 0 ELSE 1 END AS f FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn)), n AS (SELECT *, sum(f) OVER (PARTITION BY conv_id ORDER BY turn) AS r FROM m), g AS (SELECT conv_id, r, min(role) AS state, count(*) AS len FROM n GROUP BY 1, 2) SELECT state, len, count(*) AS n FROM g GROUP BY 1, 2")
def w18_runs(spark, d):
    from patternlens.plans.methods import role_seq

    return Q.encode_runs(role_seq(spark, d), ["trace_id"]).groupBy("state", "len").agg(F.count("*").alias("n"))


@query("w18_regex_score", "WITH t AS (SELECT conv_id, string_agg(CASE role WHEN 'system' THEN 's' WHEN 'user' THEN 'u' ELSE 'a' END, '' ORDER BY turn) AS x FROM conversations GROUP BY conv_id) SELECT count(*) AS convs FROM t WHERE regexp_full_match(x, '.*(ua){2,3}.*')")
def w18_regex_score(spark, d):
    from patternlens.plans.methods import role_seq

    sig = G.Signature("turns", {"system": {}, "user": {}, "assistant": {}}, "(user assistant){2,3}")
    s = role_seq(spark, d).select("trace_id", "sample_id", F.lit("turns").alias("sig"), F.col("state").alias("symbol"), F.lit(1.0).alias("similarity"))
    return C.find_matches(s, [sig], 6, ["trace_id"]).agg(F.countDistinct("trace_id").alias("convs"))


def _challenge(name: str, support: int):
    def f(spark, d):
        from patternlens.plans.methods import challenge_seq

        return Q.extract_subsequences(challenge_seq(spark).where(F.col("trace_id") == name), support).select("key", "freq", r6("coverage"), r6("total_coverage"))

    return f


_GOLD = {"w19_challenge1": ("fives", 3, "SELECT 'Ax1 Bx1' AS key, 3::BIGINT AS freq, 0.857143::DOUBLE AS coverage, 0.857143::DOUBLE AS total_coverage"), "w19_challenge2": ("sandwich", 3, "SELECT 'Xx1 Ax10 Yx1' AS key, 3::BIGINT AS freq, 0.984375::DOUBLE AS coverage, 0.984375::DOUBLE AS total_coverage"), "w19_challenge3": ("alphabet", 3, "SELECT 'Ax1 Bx1' AS key, 3::BIGINT AS freq, 0.111111::DOUBLE AS coverage, 0.111111::DOUBLE AS total_coverage")}
for _name, (_trace, _support, _sql) in _GOLD.items():
    query(_name, _sql)(_challenge(_trace, _support))


@query("w20_ablation_reduction")
def w20_ablation_reduction(spark, d):
    """Purity of the planted states by projection, by a subset of devices, and without reduction."""
    v = stored(S.to_vectors(P.planted(spark, d)), "vectors")
    h = F.col("sample_id")
    truth = F.when(h % 24 >= 12, "off").when(h % 120 >= 96, "straggler").when(F.floor(h / 24) % 5 == 2, "imbalance").otherwise("busy")
    rows = []
    for name in ("pca", "subset", "none"):
        p = stored(ST.reduced(v, name)[0], "points")
        m = ST.fit_mixtures(p, [3])[3]
        rows.append((name, C.purity(ST.assign_states(p, m).withColumn("truth", truth), "state", "truth").first()[0]))
    return inline(spark, rows, "form string, purity double")


@query("w20_ablation_support")
def w20_ablation_support(spark, d):
    """Support against the number and length of what is found."""
    seq = planted_states(spark, d).select(F.lit("w").alias("trace_id"), "sample_id", F.col("state").cast("string").alias("state"))
    return Q.tune_support(seq, range(2, 8)).select("support", "found", "avg_len", "total_coverage", "chosen")


@query("w20_pages_hosts", "SELECT regexp_extract(url, '^[a-z]+://([^/?#:]+)', 1) AS device, count(*) AS packets, CAST(sum(length(html)) AS BIGINT) AS bytes FROM pages GROUP BY 1")
def w20_pages_hosts(spark, d):
    p = table(spark, d, "pages")
    return p.groupBy(F.regexp_extract("url", r"^[a-z]+://([^/?#:]+)", 1).alias("device")).agg(F.count("*").alias("packets"), F.sum(F.char_length("html")).cast("bigint").alias("bytes"))


@query("w20_documents_trace", "SELECT doc_id // 10 AS sample_id, source AS device, CAST(sum(n_chars) AS BIGINT) AS bytes FROM documents GROUP BY 1, 2")
def w20_documents_trace(spark, d):
    t = table(spark, d, "documents").select(F.floor(F.col("doc_id") / 10).alias("sample_id"), F.col("source").alias("device"), "n_chars")
    return t.groupBy("sample_id", "device").agg(F.sum("n_chars").alias("bytes"))


