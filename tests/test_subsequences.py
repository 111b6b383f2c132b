import random

import pytest
from pyspark.sql import functions as F

from patternlens.operators import subsequences as Q
from patternlens.plans.methods import CHALLENGES, challenge_seq, m_mine_roles, planted_states, role_seq
from patternlens.plans.workloads import w20_ablation_support
from tests.conftest import MEDIUM, SMALL


def named(found):
    return {(k, n, round(c, 4)) for k, n, c, _ in found}


GOLD = [
    ("ABC", 2, set()),
    ("AAAAA", 2, set()),
    ("AAAAA", 1, {("Ax1", 1, 1.0)}),
    ("AAAAABCAABDAAB", 2, {("Ax1 Bx1", 3, 0.8571)}),
    ("AAAAABCAABDAAB", 3, {("Ax1 Bx1", 3, 0.8571)}),
    ("X" + "A" * 39 + "YQX" + "A" * 40 + "YRX" + "A" * 41 + "Y", 2, {("Xx1 Ax10 Yx1", 3, 0.9844)}),
    ("X" + "A" * 39 + "YQX" + "A" * 40 + "YRX" + "A" * 41 + "Y", 3, {("Xx1 Ax10 Yx1", 3, 0.9844)}),
    ("ABABAB" + "CDEFGHIJKLMNOPQRSTUVWXYZ" * 2, 3, {("Ax1 Bx1", 3, 0.1111)}),
    ("AAABBBAAABBB", 2, {("Ax1 Bx1", 2, 1.0)}),
    ("AAABBBAAABBB", 3, set()),
]


@pytest.mark.parametrize(("text", "support", "want"), GOLD)
def test_worked_examples(text, support, want):
    assert named(Q.mine(text, support)) == want
    assert named(Q.mine(text, support, grid="sample")) == want


def test_long_pattern_outranks_the_frequent_one():
    found = Q.mine(CHALLENGES["alphabet"], 2)
    assert found[0][0].startswith("Cx1 Dx1") and round(found[0][2], 4) == 0.8889
    assert Q.total_coverage(found, 54) == 1.0


def test_literal_counting_differs():
    assert named(Q.mine("AAAAA", 3, occurrence="all")) == {("Ax1", 3, 1.0)}
    best = {k for k, _, c, _ in Q.mine(CHALLENGES["sandwich"], 3, occurrence="all") if round(c, 4) == 0.9922}
    assert best == {"Ax10 Yx1 Qx1 Xx1 Ax10 Yx1 Rx1 Xx1 Ax10 Yx1", "Xx1 Ax10 Yx1 Qx1 Xx1 Ax10 Yx1 Rx1 Xx1 Ax10"}


def test_fewer_windows_give_the_same():
    rng = random.Random(5)
    for _ in range(120):
        text = "".join(rng.choice("AB" if rng.random() < 0.5 else "ABC") * rng.choice((1, 1, 2, 3, 12)) for _ in range(rng.randint(1, 9)))
        for support in (2, 3):
            few, every = Q.mine(text, support), Q.mine(text, support, grid="sample")
            assert [r[:3] for r in few] == [r[:3] for r in every], text


def test_support_one_is_the_whole_trace():
    for text in CHALLENGES.values():
        assert Q.total_coverage(Q.mine(text, 1), len(text)) == 1.0


def test_buckets():
    for n, floor, linear, log in ((1, 1, 1, 1), (5, 1, 1, 10), (9, 1, 10, 10), (39, 10, 10, 100), (99, 10, 100, 100), (1000, 1000, 1000, 1000)):
        assert (Q.bucket_of(n), Q.bucket_of(n, "nearest_linear"), Q.bucket_of(n, "nearest_log")) == (floor, linear, log)


def test_rounds_as_plans_are_the_miner(spark):
    rng = random.Random(9)
    texts = {f"t{i}": "".join(rng.choice("AB") * rng.choice((1, 2, 11)) for _ in range(5)) for i in range(3)} | {"fives": CHALLENGES["fives"]}
    seq = spark.createDataFrame([(k, i, c) for k, v in texts.items() for i, c in enumerate(v)], "trace_id string, sample_id bigint, state string")
    got = Q.extract_rounds(Q.encode_runs(seq, ["trace_id"]), 2, 50, ["trace_id"]).collect()
    for k, v in texts.items():
        want = {(key, i, j) for key, _, _, spans in Q.mine(v, 2) for i, j in spans}
        assert {(r["key"], r["begin"], r["finish"]) for r in got if r["trace_id"] == k} == want


def test_candidates_are_the_miners(spark):
    seq = challenge_seq(spark)
    got = Q.candidates(Q.encode_runs(seq, ["trace_id"]), 60, ["trace_id"], chunk=8).collect()
    for k, v in CHALLENGES.items():
        want = sorted((i, j, Q.key_text(key)) for i, j, key in Q.windows_by_bucket(v))
        assert sorted((r["begin"], r["finish"], r["key"]) for r in got if r["trace_id"] == k) == want


def test_coverage_is_bounded(spark):
    found = Q.extract_subsequences(challenge_seq(spark), 2).collect()
    for t in CHALLENGES:
        own = [r for r in found if r["trace_id"] == t]
        if own:
            total = own[0]["total_coverage"]
            assert max(r["coverage"] for r in own) <= total + 1e-9 <= min(1.0, sum(r["coverage"] for r in own)) + 2e-9


@pytest.mark.parametrize("chunk", [2, 5, 1000])
def test_runs_and_windows_over_chunks(spark, chunk):
    text = "AABBBACCCCCA"
    seq = spark.createDataFrame([("t", i, c) for i, c in enumerate(text)], "trace_id string, sample_id bigint, state string")
    runs = [(r["state"], r["start"], r["len"]) for r in Q.encode_runs(seq, ["trace_id"], chunk).orderBy("run_no").collect()]
    assert runs == Q.runs_of(text)
    got = {r["key"]: r["n"] for r in Q.all_windows(seq, 3, chunk=max(chunk, 2)).collect()}
    want: dict = {}
    for k in (1, 2, 3):
        for i in range(len(text) - k + 1):
            want[" ".join(text[i : i + k])] = want.get(" ".join(text[i : i + k]), 0) + 1
    assert got == want
    three = spark.createDataFrame([("t", i, c) for i, c in enumerate("ABC")], seq.schema)
    assert Q.all_windows(three, 3).count() == 6


def test_tuning_prefers_larger_supports(spark):
    rows = Q.tune_support(challenge_seq(spark), range(2, 5)).where("chosen").collect()
    assert {r["trace_id"]: r["support"] for r in rows}["sandwich"] == 3


def test_greedy_misses_reuse():
    assert Q.greedy_longest("AAAAABCAABDAAB") != [("A A B", 3)]


def test_format(spark):
    assert spark.range(1).select(Q.format_tokens(F.lit("1x10 2x1"))).first()[0] == "S1xO(10) -> S2"


def test_frequent_windows_are_those_by_bucket():
    rng = random.Random(3)
    for _ in range(60):
        text = "".join(rng.choice("AB" if rng.random() < 0.5 else "ABC") * rng.choice((1, 1, 2, 3, 12, 101)) for _ in range(rng.randint(1, 12)))
        for support in (1, 2, 3):
            want = {Q.key_text(k): sorted(v) for k, v in Q.extract(Q.windows_by_bucket(text), support).items()}
            assert {k: sorted(v) for k, _, _, v in Q.mine(text, support)} == want, text


def test_queries_mine_whole_traces(spark):
    roles = [r["state"] for r in role_seq(spark, MEDIUM).orderBy("trace_id", "sample_id").collect()]
    assert len(roles) > 400
    assert {(r["key"], r["freq"]) for r in m_mine_roles(spark, MEDIUM).collect()} == {(k, n) for k, n, _, _ in Q.mine(roles, 5)}
    states = [str(r["state"]) for r in planted_states(spark, SMALL).orderBy("sample_id").collect()]
    assert len(states) > 240
    assert {r["support"]: r["found"] for r in w20_ablation_support(spark, SMALL).collect()} == {s: len(Q.mine(states, s)) for s in range(2, 8)}


def test_long_traces_are_mined_in_rounds(spark, monkeypatch):
    texts = {"steps": "AAABBBAAABBB", "cycle": "ABCDEFABCDEF" + "QA" * 2, "short": "ABAB"}
    seq = spark.createDataFrame([(k, 5 + 2 * i, c) for k, v in texts.items() for i, c in enumerate(v)], "trace_id string, sample_id bigint, state string")
    rows = lambda: sorted((r["trace_id"], r["support"], r["key"], r["freq"], round(r["coverage"], 9), round(r["total_coverage"], 9), tuple(sorted(map(tuple, r["spans"])))) for r in Q.extract_subsequences(seq, [2, 3]).collect())
    want = rows()
    monkeypatch.setattr(Q, "LOCAL_SAMPLES", 8)
    assert rows() == want and {r[0] for r in want} == set(texts)


def test_rounds_widen_until_no_key_is_lost(spark):
    seq = spark.createDataFrame([("t", i, c) for i, c in enumerate("ABCDEFABCDEF")], "trace_id string, sample_id bigint, state string")
    got = {(r["key"], r["begin"], r["finish"]) for r in Q.extract_rounds(Q.encode_runs(seq, ["trace_id"]), 2, 3, ["trace_id"]).collect()}
    assert got == {(key, i, j) for key, _, _, spans in Q.mine("ABCDEFABCDEF", 2) for i, j in spans}


def test_windows_without_making_most_are_those_accepted():
    rng = random.Random(8)
    for _ in range(400):
        text = "".join(rng.choice("AB" if rng.random() < 0.5 else "ABC") * rng.choice((1, 1, 2, 9, 10, 101)) for _ in range(rng.randint(0, 14)))
        for support in (1, 2, 3, 5):
            assert Q.recurring(text, support) == Q.extract(Q.windows_by_bucket(text), support), text
    text = [rng.choice("uuas") for _ in range(250)]
    assert Q.recurring(text, 5) == Q.extract(Q.windows_by_bucket(text), 5)


def test_a_trace_of_many_runs_takes_no_round_a_length(spark, monkeypatch):
    """Conversations joined: runs of one or two samples that repeat for dozens of runs."""
    rng = random.Random(2)
    states = [s for _ in range(5000) for s in ["system"] * (rng.random() < 0.3) + ["user", "assistant"] * rng.randint(1, 4)]
    assert len(states) > 20_000
    seq = spark.createDataFrame(list(enumerate(states)), "sample_id bigint, state string").withColumn("trace_id", F.lit("all"))
    monkeypatch.setattr(Q, "extract_rounds", None)
    got = {(r["key"], r["freq"]) for r in Q.extract_subsequences(seq, 5).collect()}
    assert got == {(k, n) for k, n, _, _ in Q.mine(states, 5)} and max(len(k.split()) for k, _ in got) > 16


def test_long_conversations_stay_apart(spark, tmp_path):
    turns = [(c, t, role) for c in range(6) for t, role in enumerate(["system"] + ["user", "assistant"] * (10 + c % 2) + ["tool"])]
    spark.createDataFrame(turns, "conv_id bigint, turn bigint, role string").write.parquet(str(tmp_path / "conversations.parquet"))
    got = {(r["key"], r["freq"]) for r in m_mine_roles(spark, str(tmp_path)).collect()}
    assert got == {(k, n) for k, n, _, _ in Q.mine([role for _, _, role in turns], 5)}
