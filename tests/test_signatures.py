import random
import re

import numpy as np
import pytest

from patternlens.operators import scoring as C
from patternlens.operators import signatures as G

UTIL = [0.0, 0.05, 0.95, 1.0, 0.9, 0.1, 0.0, 0.5, 1.0, 0.0]
STATES = {"a": {0: 0.0}, "b": {0: 0.5}, "c": {0: 1.0}}


def scored(spark, text, **kw):
    v = spark.createDataFrame([(i, [u]) for i, u in enumerate(UTIL)], "sample_id bigint, vec array<double>")
    rows = C.score_all(v, [G.Signature("s", STATES, text)], [0], 100, **kw).collect()
    return sorted((r["begin_id"], r["end_id"], round(r["score"], 4), round(abs(r["distance"]), 4)) for r in rows)


def test_worked_scores(spark):
    assert scored(spark, "a* c{1,10} a") == [(0, 5, 0.95, 0.3), (8, 9, 1.0, 0.0)]
    assert scored(spark, "(a | c)* a") == [(0, 0, 1.0, 0.0), (0, 1, 0.975, 0.05), (0, 5, 0.95, 0.3), (0, 6, 0.9571, 0.3), (8, 9, 1.0, 0.0)]
    want = [(0, 0, 1.0), (0, 1, 0.975), (0, 2, 0.9667), (0, 3, 0.975), (0, 4, 0.96), (5, 5, 0.9), (5, 6, 0.95), (8, 8, 1.0), (9, 9, 1.0)]
    assert [r[:3] for r in scored(spark, "a* c*")] == want


def test_nearest_and_ties(spark):
    v = spark.createDataFrame([(0, [0.25]), (1, [0.75]), (2, [None])], "sample_id bigint, vec array<double>")
    got = [(r["symbol"], r["similarity"]) for r in C.map_to_targets(v, G.Signature("s", STATES, "a"), [0]).orderBy("sample_id").collect()]
    assert got == [("a", 0.75), ("b", 0.75), ("?", None)]


def test_failed_devices_are_wildcards(spark):
    sig = G.Signature("s", {"lo": {0: 0.0, 1: 0.0}, "hi": {0: 1.0, 1: 1.0}}, "lo hi lo")
    v = spark.createDataFrame([(0, [0.0, None]), (1, [None, None]), (2, [None, 0.1])], "sample_id bigint, vec array<double>")
    rows = C.score_all(v, [sig], [0, 1], 10).collect()
    assert [(r["begin_id"], r["end_id"]) for r in rows] == [(0, 2)]


def random_expression(rng, depth=3):
    if depth == 0 or rng.random() < 0.25:
        return rng.choice("abc")
    k = rng.random()
    if k < 0.45:
        return random_expression(rng, depth - 1) + random_expression(rng, depth - 1)
    if k < 0.65:
        return f"({random_expression(rng, depth - 1)}|{random_expression(rng, depth - 1)})"
    return f"({random_expression(rng, depth - 1)})" + rng.choice(["*", "+", "?", "{1,3}", "{2}"])


def test_automata_are_re(spark):
    rng = random.Random(2)
    for _ in range(150):
        text = random_expression(rng)
        node = G.parse(text, letters=True)
        dfa, back = G.compile_automaton(node, "abc"), G.compile_automaton(G.backwards(node), "abc")
        for _ in range(25):
            w = "".join(rng.choice("abc") for _ in range(rng.randint(0, 7)))
            want = re.fullmatch(text, w) is not None
            assert dfa.matches(w) == want and back.matches(w[::-1]) == want, (text, w)


def test_not_and_both():
    dfa = G.compile_automaton(G.parse("~(. . a) & .*", letters=False), "ab")
    assert dfa.matches("aab") and not dfa.matches("bba") and dfa.matches("a")
    both = G.compile_automaton(G.parse("a* b & a . "), "ab")
    assert both.matches("ab") and not both.matches("aab")
    assert G.parse("a^b", caret="and") == G.parse("a & b")
    for bad in ("a^b", "(a", "a)", "a{3,1}", "~", "$"):
        with pytest.raises(G.SignatureError):
            G.parse(bad)
    with pytest.raises(G.SignatureError):
        G.Signature("s", {"a": {}}, "a b")
    with pytest.raises(G.SignatureError):
        G.compile_automaton(G.parse("(a|b)* a (a|b){14}"), "ab", most=100)


@pytest.mark.parametrize("chunk", [4, 7, 1000])
def test_chunks_do_not_matter(spark, chunk):
    rng = random.Random(4)
    word = "".join(rng.choice("aabc") for _ in range(60))
    sig = G.Signature("s", STATES, "a* (b | c){1,3} a")
    df = spark.createDataFrame([(i, "s", c, 0.5 + i / 200) for i, c in enumerate(word)], "sample_id bigint, sig string, symbol string, similarity double")
    got = sorted((r["begin_id"], r["end_id"]) for r in C.find_matches(df, [sig], 4, chunk=chunk).collect())
    want = []
    for e in range(60):
        starts = [b for b in range(max(0, e - 3), e + 1) if re.fullmatch("a*(b|c){1,3}a", word[b : e + 1])]
        if starts:
            want.append((min(starts), e))
    assert got == want


def test_wildcard_search_is_any_of_them():
    m = C.Matcher(G.Signature("s", STATES, "a b c"), 10)
    assert m(["a", "?", "c"]) == [(0, 2)]
    assert m(["a", "?", "b"]) == []
    assert C.search(np.array([0, 1, 2]), m.forward, m.reverse, 10) == [(0, 2)]


def test_catalogue_compiles():
    for over in ("set", "network"):
        for s in G.catalog((0, 1), (2, 3), over=over):
            f, r = s.automata()
            assert len(f.delta) < 1000 and len(r.delta) < 1000
    assert G.rest(2, (2, 3)) == [3]
    assert len(G.catalog((0, 1, 2), (3, 4, 5))[3].states) == 6


def test_profile_scores_its_own_trace(spark):
    from patternlens.operators import sampling as S
    from patternlens.operators.reports import build_profile
    from patternlens.plans import scenarios as P

    t = P.planted(spark, "/root/testdata/sf0.1")
    p = build_profile(t, k=3, support=[5])
    centroids = {s.state: s.centroid for s in p.states}
    own = [G.signature_from_profile(f"own{i}", centroids, " ".join(k.split()[:2])) for i, (k, _, _) in enumerate(p.subsequences)]
    m = C.score_all(S.to_vectors(t), own, (0, 1, 2, 3), 400)
    assert m.where("score > 0.8").select("sig").distinct().count() > 0


def test_alerts_and_rolling(spark):
    s = spark.createDataFrame([("x", i, v) for i, v in enumerate([0.0, 0.9, 0.95, 0.0, 0.9, 0.0, 0.0, 0.99])], "sig string, sample_id bigint, score double")
    got = sorted((r["opened"], r["closed"], r["peak"]) for r in C.alerts(s, 0.5).collect())
    assert got == [(1, 2, 0.95), (4, 4, 0.9), (7, 7, 0.99)]
    assert sorted((r["opened"], r["closed"]) for r in C.alerts(s, 0.5, 1).collect()) == [(1, 4), (7, 7)]
    r = [x["avg"] for x in C.rolling(s, 3, chunk=4).orderBy("sample_id").collect()]
    assert r[4] == pytest.approx((0.95 + 0 + 0.9) / 3)


def test_planted_scenarios_are_told_apart(spark):
    """Thresholds from the first half of the samples, measures on the second, at sf0.1."""
    from patternlens.plans import workloads as X

    d = "/root/testdata/sf0.1"
    rows = {r["sig"]: r for r in X.w12_metrics(spark, d).collect()}
    for sig in ("imbalance", "stragglers"):
        assert rows[sig]["acc"] >= 0.9 and rows[sig]["prec"] >= 0.85 and rows[sig]["rec"] >= 0.7, (sig, rows[sig])
    for r in X.w12_scenarios(spark, d).collect():
        assert (r["prec"], r["rec"]) == (1.0, 1.0)
