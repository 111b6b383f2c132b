import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from patternlens.operators import sampling as S
from patternlens.operators import states as ST
from patternlens.plans import scenarios as P
from patternlens.plans.methods import _CURVES, fixed_model, two_devices
from tests.conftest import MEDIUM, SMALL


@pytest.fixture(scope="module")
def vectors(spark):
    return S.to_vectors(P.planted(spark, MEDIUM)).persist()


def wide(vectors):
    return np.array([r["vec"] for r in vectors.orderBy("sample_id").collect()])


def test_axes_are_numpys(vectors):
    x = wide(vectors)
    m = ST.fit_pca(vectors, 2)
    assert np.allclose(m.mean, x.mean(axis=0))
    assert np.allclose(m.spectrum, np.linalg.eigvalsh(np.cov(x.T, bias=True))[::-1])
    assert np.allclose(m.axes @ m.axes.T, np.eye(2))
    assert m.spectrum.sum() == pytest.approx(x.var(axis=0).sum())
    assert (np.diff(m.explained) >= -1e-12).all() and m.explained[-1] == pytest.approx(1)
    p = np.array([r["pt"] for r in ST.project(vectors, m).orderBy("sample_id").collect()])
    assert np.allclose(p, (x - x.mean(axis=0)) @ m.axes.T)
    assert np.allclose(ST.gram(vectors.repartition(7))[2], x.T @ x)


def test_planted_spectrum_at_scale(spark):
    """With more traffic one axis explains most, as for correlated networks."""
    m = ST.fit_pca(S.to_vectors(P.planted(spark, "/root/testdata/sf0.1")), 2)
    assert m.explained[0] > 0.75 and m.explained[1] > 0.85


def test_mixture_steps_never_lose_likelihood(vectors):
    pts = ST.project(vectors, ST.fit_pca(vectors, 2)).select("sample_id", "pt")
    ms = ST.fit_mixtures(pts, [2, 3, 5])
    for k, m in ms.items():
        assert m.weights.sum() == pytest.approx(1)
        assert (np.diff(m.history) >= -1e-6).all()
        assert m.bic == pytest.approx(-2 * m.loglik + (5 * k - 1) * math.log(720))
    assert ms[3].loglik > ms[2].loglik


def test_distributed_mixture_is_as_good(vectors):
    pts = ST.project(vectors, ST.fit_pca(vectors, 2)).select("sample_id", "pt")
    here = ST.fit_mixtures(pts, [3])[3]
    far = ST._fit_distributed(pts, [3], "pt", 720, 60, 1e-4, ST.VAR_FLOOR)[3]
    assert far.loglik == pytest.approx(here.loglik, rel=0.01)


def test_plan_of_a_step_is_numpys(spark):
    p = two_devices(P.planted(spark, MEDIUM)).select("sample_id", "x", "y").persist()
    rows = p.orderBy(F.round("x", 9), "sample_id").collect()
    x = np.array([(r["x"], r["y"]) for r in rows])
    m = ST.start_by_quantiles(x, 3)
    plan = ST.em_start(p, 3)
    for _ in range(2):
        m = ST.maximised(ST.statistics(x, m)[0], len(x), 2)
        plan = ST.em_step(p, plan)
    got = sorted(plan.collect(), key=lambda r: r["comp"])
    assert np.allclose([r["weight"] for r in got], m.weights)
    assert np.allclose([(r["mean_x"], r["mean_y"]) for r in got], m.means)


def test_likelihood_and_states_are_numpys(spark):
    p = two_devices(P.planted(spark, MEDIUM)).persist()
    x, m = np.array([r["pt"] for r in p.orderBy("sample_id").collect()]), fixed_model()
    t = ST.log_terms(x, m)
    assert ST.loglik(p, m).first()["loglik"] == pytest.approx(np.logaddexp.reduce(t, axis=1).sum())
    assert [r["state"] for r in ST.assign_states(p, m).orderBy("sample_id").collect()] == t.argmax(axis=1).tolist()


def test_elbow_of_known_curves():
    want = {"sf0.001": 3, "sf0.01": 6, "sf0.1": 3}
    for name, bics in _CURVES.items():
        assert ST.pick_k({k + 2: b for k, b in enumerate(bics)}) == want[name]
    assert ST.pick_k({2: 5.0, 3: 1.0, 4: 2.0}, "min") == 3
    assert ST.pick_k({2: 5.0}, 7) == 7


def test_hull_is_the_brute_force_one(spark):
    rng = np.random.default_rng(1)
    pts = [(float(x), float(y), i) for i, (x, y) in enumerate(rng.normal(size=(60, 2)))]
    corners = {i for _, _, i in ST.hull(pts)}
    brute = set()
    for a in pts:
        for b in pts:
            if a != b:
                side = [(b[0] - a[0]) * (c[1] - a[1]) - (b[1] - a[1]) * (c[0] - a[0]) for c in pts if c not in (a, b)]
                if all(s > 0 for s in side):
                    brute |= {a[2], b[2]}
    assert corners == brute
    df = spark.createDataFrame(pts, "x double, y double, sample_id bigint").repartition(5)
    assert {c[0] for c in ST.convex_hull(df)} == brute


def test_summaries_add_up(spark):
    seq = ST.assign_states(two_devices(P.planted(spark, SMALL)), fixed_model())
    assert ST.state_share(seq).agg(F.sum("pct")).first()[0] == pytest.approx(1)
    for r in ST.transitions(seq).groupBy("from_state").agg(F.sum("p").alias("p")).collect():
        assert r["p"] == pytest.approx(1)
    assert ST.transitions(seq).agg(F.sum("n")).first()[0] == 719


def test_planted_states_are_found(spark):
    """At sf0.1: three states by the elbow, half of the time idle, a tenth of it leaning to one leaf."""
    from patternlens.operators.reports import build_profile, render_profile

    p = build_profile(P.planted(spark, "/root/testdata/sf0.1"), support=[2, 3])
    assert len(p.states) == 3
    assert p.states[0].pct == pytest.approx(0.5, abs=0.01)
    assert p.states[-1].pct == pytest.approx(0.1, abs=0.02)
    assert p.states[0].stability > 0.9
    assert "S" in render_profile(p)
