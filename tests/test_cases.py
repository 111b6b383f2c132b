"""Defined cases of the engine's operators: empty tables, nulls, repeated rows, missing samples, columns of any name."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from patternlens.operators import sampling as S
from patternlens.operators import scoring as C
from patternlens.operators import signatures as G
from patternlens.operators import states as ST
from patternlens.operators import subsequences as Q
from patternlens.operators.ordered import following, previous, running
from patternlens.operators.reports import alert_events, build_profile, compare_profiles, profile_svg, react, render_points, render_profile
from patternlens.plans import scenarios as P
from tests.conftest import SMALL

ROWS = "sample_id bigint, device int, app_id string, bytes decimal(18,2)"


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], "sample_id bigint, device int, app_id string, bytes decimal(18,2), util double")


def test_empty_traces(spark, empty):
    for made in (S.to_counters(empty), S.device_totals(empty), S.check_totals(empty, empty), S.to_rates(S.to_counters(empty)), S.utilization(empty), S.to_vectors(empty), S.pack_batches(S.to_counters(empty), 4), S.find_gaps(S.to_counters(empty)), ST.covariance(empty), ST.device_correlation(empty)):
        assert made.count() == 0
    v = S.to_vectors(empty)
    assert ST.gram(v)[0] == 0 and len(ST.fit_pca(v).spectrum) == 0
    points, _ = ST.reduced(v)
    assert ST.fit_mixtures(points) == {} and np.isnan(ST.clustering_tendency(points))
    p = build_profile(empty)
    assert p.states == [] and p.subsequences == [] and p.total_coverage == 0 and compare_profiles(p, p) == []
    assert "subsequences" in render_profile(p) and render_points(p) == "" and profile_svg(p).startswith("<svg")
    seq = spark.createDataFrame([], "trace_id string, sample_id bigint, state string")
    assert Q.encode_runs(seq).count() == 0 and Q.extract_subsequences(seq, 2).count() == 0 and Q.all_windows(seq, 3).count() == 0 and ST.transitions(seq).count() == 0
    assert Q.mine([], 2) == [] and Q.greedy_longest([]) == []
    sig = G.Signature("s", {"a": {0: 0.0}, "b": {0: 1.0}}, "a b")
    m = C.score_all(v, [sig], [0], 10)
    assert m.count() == 0 and C.covered(m).count() == 0
    a = C.alerts(spark.createDataFrame([], "sig string, sample_id bigint, score double"), 0.5)
    assert a.count() == 0 and alert_events(a).count() == 0 and react(a, print) == 0


def test_nulls_and_repeated_rows(spark):
    rows = [(0, 0, "a", 1), (0, 0, "a", 1), (1, 0, "a", None), (2, 0, None, 4), (3, 0, "a", 8), (None, 0, "a", 16), (0, None, "a", 32), (0, 1, "b", 64)]
    d = spark.createDataFrame(rows, "sample_id bigint, device int, app_id string, bytes bigint").withColumn("bytes", F.col("bytes").cast("decimal(18,2)"))
    c = {(r["device"], r["app_id"], r["sample_id"]): float(r["bytes_total"]) for r in S.to_counters(d).collect()}
    assert c[0, "a", 0] == 2 and c[0, "a", 1] == 2 and c[0, "a", 3] == 10 and c[1, "b", 0] == 64
    assert not any(k[0] is None for k in c)
    assert {r["app_id"] for r in S.select_apps(d, exclude=["b"]).collect()} == {"a"}
    states = [(0, "x"), (1, "x"), (2, None), (3, None), (5, "x"), (6, "x"), (None, "x")]
    seq = spark.createDataFrame([("t", i, s) for i, s in states], "trace_id string, sample_id bigint, state string")
    got = [(r["state"], r["start"], r["len"]) for r in Q.encode_runs(seq.dropna(subset=["sample_id"]), ["trace_id"]).orderBy("run_no").collect()]
    assert got == [("x", 0, 2), (None, 2, 2), ("x", 5, 2)]
    keys = {r["key"] for r in Q.extract_subsequences(seq.unionByName(seq.withColumn("sample_id", F.col("sample_id") + 7)), 2).collect()}
    assert any("?" in k for k in keys)


def test_columns_of_any_name(spark):
    names = ["_c", "_chunk", "_own", "_v", "_before", "_first", "_last", "_n", "_t", "_h", "_x", "i", "j", "n", "value", "key", "vec2"]
    d = spark.createDataFrame([(k, i, "ab"[i // 2 % 2], float(i)) for k in ("p", "q") for i in range(8)], "trace_id string, sample_id bigint, state string, x double")
    for n in names:
        d = d.withColumn(n, F.lit(7))
    p = previous(d, ["trace_id"], {"state": "before"}, chunk=3)
    assert p.columns == [*d.columns, "before"] and p.where("sample_id > 0 AND before IS NULL").count() == 0 and p.where("_chunk <> 7 OR _before <> 7").count() == 0
    assert following(d, ["trace_id"], {"state": "after"}, chunk=3).where("_own <> 7").count() == 0
    r = running(d, ["trace_id"], F.col("x"), "total", chunk=3)
    assert {x["total"] for x in r.where("sample_id = 7").collect()} == {28.0} and r.where("_v <> 7 OR _own <> 7").count() == 0
    plain = d.select("trace_id", "sample_id", "state")
    for f in (lambda t: Q.encode_runs(t, ["trace_id"]), lambda t: Q.extract_subsequences(t, 2).drop("spans"), lambda t: ST.transitions(t, ["trace_id"])):
        assert sorted(map(str, f(d).collect())) == sorted(map(str, f(plain).collect()))


def test_correlation_of_partial_traces(spark):
    rng = np.random.default_rng(5)
    x = rng.random((60, 4))
    x[:, 3] = 0.5
    x[rng.random((60, 4)) < 0.3] = np.nan
    rows = [(i, d, None if np.isnan(x[i, d]) else float(x[i, d])) for i in range(60) for d in range(4) if (i + d) % 7]
    t = spark.createDataFrame(rows, "sample_id bigint, device int, util double")
    for i, d in ((i, d) for i in range(60) for d in range(4) if (i + d) % 7 == 0):
        x[i, d] = np.nan
    for r in ST.device_correlation(t).collect():
        both = ~np.isnan(x[:, r["dev_a"]]) & ~np.isnan(x[:, r["dev_b"]])
        a, b = x[both, r["dev_a"]], x[both, r["dev_b"]]
        assert r["r"] is None and not r["strong"] if r["dev_b"] == 3 else r["r"] == pytest.approx(np.corrcoef(a, b)[0, 1])
    for r in ST.covariance(t).collect():
        both = ~np.isnan(x[:, r["dev_a"]]) & ~np.isnan(x[:, r["dev_b"]])
        assert r["cov"] == pytest.approx(np.cov(x[both, r["dev_a"]], x[both, r["dev_b"]], bias=True)[0, 1], abs=1e-12)


def test_cover_is_brute_force(spark):
    rng = np.random.default_rng(2)
    rows = [("s", int(b), int(b + n), float(rng.random())) for b, n in zip(rng.integers(0, 300, 80), rng.integers(0, 60, 80), strict=True)]
    m = spark.createDataFrame(rows, "sig string, begin_id bigint, end_id bigint, score double")
    want = {}
    for _, b, e, s in rows:
        for i in range(b, e + 1):
            want[i] = max(want.get(i, 0.0), s)
    for chunk in (64, 1000):
        assert {r["sample_id"]: r["score"] for r in C.covered(m, chunk).collect()} == want


def test_one_model_whatever_the_size(spark, monkeypatch):
    v = S.to_vectors(P.planted(spark, SMALL, "misrouted"))
    points, _ = ST.reduced(v)
    monkeypatch.setattr(ST, "START_POINTS", 200)
    here = ST.fit_mixtures(points, [2, 3])
    monkeypatch.setattr(ST, "LOCAL_POINTS", 100)
    far = ST.fit_mixtures(points, [2, 3])
    for k in (2, 3):
        assert np.allclose(here[k].means, far[k].means) and np.allclose(here[k].weights, far[k].weights) and here[k].loglik == pytest.approx(far[k].loglik)


def test_longest_recurring_is_brute_force():
    rng = np.random.default_rng(3)
    for _ in range(60):
        parts = [rng.integers(0, 3, rng.integers(0, 14)) for _ in range(rng.integers(1, 4))]
        support, counts = int(rng.integers(2, 4)), {}
        for p in parts:
            for i in range(len(p)):
                for j in range(i + 2, len(p) + 1):
                    counts[tuple(p[i:j].tolist())] = counts.get(tuple(p[i:j].tolist()), 0) + 1
        best = max(((len(w), w) for w, n in counts.items() if n >= support), default=None)
        got = Q.longest_recurring(parts, support)
        assert (got is None) == (best is None)
        if got:
            assert tuple(parts[got[0]][got[1] : got[1] + got[2]].tolist()) == best[1]
