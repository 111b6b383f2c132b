import hashlib
import random
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from patternlens.llm import exact_dedup as E
from patternlens.llm import minhash_dedup as M
from patternlens.llm.common import join_split, join_spread, word_hashes
from tests.conftest import MEDIUM, SMALL
from tests.llm.conftest import SCHEMA, row


def lower(t):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "")


def exact_truth(rows):
    groups = defaultdict(list)
    for r in rows:
        groups[lower(r[1])].append(r[0])
    return Counter((r[0], max((i for i in groups[lower(r[1])] if i is not None), default=None), len(groups[lower(r[1])]), hashlib.sha256(lower(r[1]).encode()).hexdigest()) for r in rows)


@pytest.mark.parametrize("block", [1, 3, 64, 2048])
def test_exact_groups_are_brute_force(odd, odd_rows, block):
    rows = odd_rows if block > 3 else [r for r in odd_rows if len(r[1] or "") < 1000]
    docs = odd if block > 3 else odd.where(F.coalesce(F.char_length("text"), F.lit(0)) < 1000)
    got = E.exact_groups(docs, block).collect()
    assert Counter((r["doc_id"], r["keep_id"], r["group_size"], r["text_sha256"]) for r in got) == exact_truth(rows)
    for r in got:
        assert not r["kept"] or r["doc_id"] == r["keep_id"]
    assert Counter(r["text_sha256"] for r in got if r["kept"]) == Counter({r["text_sha256"] for r in got})


def test_one_row_of_a_group_stays(spark):
    rows = [row(None, "Same"), row(None, "same"), row(5, "x y"), row(5, "x y"), row(5, "X y"), row(4, "x y"), row(None, None), row(None, "")]
    got = E.exact_groups(spark.createDataFrame(rows, SCHEMA)).collect()
    assert len(got) == len(rows) and sorted((r["group_size"], r["keep_id"]) for r in got if r["kept"] and r["keep_id"]) == [(4, 5)]
    assert Counter(r["text_sha256"] for r in got if r["kept"]) == Counter({r["text_sha256"] for r in got})
    near = M.near_classes(spark.createDataFrame(rows, SCHEMA)).collect()
    assert len(near) == len(rows) and Counter(r["class_id"] for r in near if r["kept"]) == Counter([None, 4, None])


def test_exact_on_random_near_misses(spark):
    rng = random.Random(1)
    base = ["ab" * 40, "a" * 80, "ba" * 40, "ab" * 41, "A" * 80]
    rows = [row(i, (t := rng.choice(base))[: rng.choice((len(t), 79))]) for i in range(60)]
    got = E.exact_groups(spark.createDataFrame(rows, SCHEMA), 4).collect()
    assert Counter((r["doc_id"], r["keep_id"], r["group_size"], r["text_sha256"]) for r in got) == exact_truth(rows)


def test_keep_last_keeps_columns(odd, nothing):
    kept = E.keep_last(odd)
    assert kept.columns == odd.columns
    texts = [lower(r["text"]) for r in kept.dropDuplicates(["doc_id", "text"]).collect()]
    assert len(texts) == len(set(texts)) == len({lower(r["text"]) for r in odd.collect()})
    assert E.exact_groups(nothing).count() == 0 and E.keep_last(nothing).columns == nothing.columns


def test_spread_join_is_a_join(spark):
    left = spark.createDataFrame([(0 if i % 3 else i, i) for i in range(6000)], "k bigint, v bigint")
    right = left.groupBy("k").agg(F.count("*").alias("n"), F.max("v").alias("top"))
    got = join_spread(left, right, ["k"], "n", 6000, F.col("v"))
    assert got.columns == ["k", "v", "top"]
    assert got.exceptAll(left.join(right.drop("n"), "k")).count() == 0 and got.count() == 6000
    for total in (6000, 10**9):
        two = join_split(left, right, ["k"], "n", total)
        assert two.columns == got.columns and two.exceptAll(got).count() == 0 and two.count() == 6000


# --- near duplicates -----------------------------------------------------------------------------------------------------------


def shingle_counts(text):
    w = lower(text).split()
    return Counter(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else Counter()


def jaccard(a, b, weight=lambda s: 1.0):
    x, y = shingle_counts(a), shingle_counts(b)
    keys = x.keys() | y.keys()
    return sum(min(x[k], y[k]) * weight(k) for k in keys) / sum(max(x[k], y[k]) * weight(k) for k in keys) if keys else 1.0


def test_words_are_split_at_white_space():
    texts = ["The cat  sat", "", "the CAT\tsat", "catsat", " \n"]
    raw = np.frombuffer("".join(texts).encode(), np.uint8)
    at = np.cumsum([0] + [len(t.encode()) for t in texts])
    h, first = word_hashes(raw, at)
    assert np.diff(first).tolist() == [3, 0, 3, 1, 0]
    assert h[:3].tolist() == h[3:6].tolist() and len(set(h.tolist())) == 4


def test_weighted_similarity_is_brute_force():
    import pyarrow as pa

    rng = random.Random(3)
    words = [f"w{i}" for i in range(12)]
    texts = [" ".join(rng.choice(words) for _ in range(rng.randint(0, 40))) for _ in range(80)]
    ones = np.ones(M.FEATURES, np.float32)
    got = M.weighted_jaccard(pa.array(texts[:40]), pa.array(texts[40:]), ones)
    assert np.allclose(got, [jaccard(a, b) for a, b in zip(texts[:40], texts[40:], strict=True)])


def test_samples_agree_as_often_as_texts_are_similar():
    rng = np.random.default_rng(0)
    keys = np.unique(rng.integers(1 << 44, size=400).astype(np.uint64))
    n = len(keys)
    a, b = keys[: int(n * 0.9)], keys[int(n * 0.1) :]
    both = np.concatenate([a, b | np.uint64(1) << np.uint64(44)])
    s = M.Sampler(2000, 3)(both, np.ones(len(both)), 2)
    want = len(np.intersect1d(a, b)) / n
    assert abs((s[0] == s[1]).mean() - want) < 0.05


def edited(text, rng, n):
    w = text.split()
    for _ in range(n):
        w[rng.randrange(len(w))] = f"zz{rng.randrange(10**6)}"
    return " ".join(w)


def test_planted_copies_are_found_and_others_left_alone(spark):
    rng = random.Random(8)
    words = [f"{a}{b}" for a in "bcdfgklm" for b in ("an", "et", "il", "on", "ur")]
    fresh = lambda n: " ".join(rng.choice(words) + rng.choice("abcxyz") for _ in range(n))
    base = [fresh(rng.randint(60, 400)) for _ in range(60)]
    rows, family = [], {}
    for k, t in enumerate(base):
        rows.append((len(rows), t))
        family[rows[-1][0]] = k
        if k < 20:
            for _ in range(3):
                rows.append((len(rows), edited(t, rng, max(1, len(t.split()) // 80))))
                family[rows[-1][0]] = k
    big = fresh(200)
    for _ in range(150):
        rows.append((len(rows), edited(big, rng, rng.choice((0, 1, 1, 2, 3)))))
        family[rows[-1][0]] = "big"
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {r["doc_id"]: r["class_id"] for r in M.near_classes(df).collect()}
    texts = dict(rows)
    lost = [(i, j) for i in texts for j in texts if i < j and family[i] == family[j] and got[i] != got[j] and jaccard(texts[i], texts[j]) >= 0.83]
    wrong = [(i, j) for i in texts for j in texts if i < j and family[i] != family[j] and got[i] == got[j]]
    assert not wrong and not lost


def test_near_classes_of_odd_rows(odd, odd_rows, nothing):
    got = defaultdict(set)
    rows = M.near_classes(odd).collect()
    assert len(rows) == len(odd_rows)
    for r in rows:
        got[r["class_id"]].add(r["doc_id"])
    assert got[1] == {1, 2, 10} and got[6] == {6, 13} and got[3] == {3, 4, 5, 9}
    kept = M.keep_one(odd)
    assert kept.columns == odd.columns and {r["doc_id"] for r in kept.collect()} == {1, 3, 6, 7, 8, 11, 12, 14, None}
    assert M.near_classes(nothing).count() == 0


def test_components_are_brute_force(spark):
    rng = random.Random(5)
    edges = [(rng.randrange(60), rng.randrange(60)) for _ in range(45)] + [(100 + i, 101 + i) for i in range(30)]
    parent: dict = {}

    def root(x):
        while parent.setdefault(x, x) != x:
            x = parent[x]
        return x

    for a, b in edges:
        if a != b:
            ra, rb = root(a), root(b)
            parent[max(ra, rb)] = min(ra, rb)
    got = {r["node"]: r["label"] for r in M.components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    assert got == {x: root(x) for x in parent}


def test_queries_on_small_tables(spark, duck):
    got = E.op9_exact_dedup(spark, SMALL)
    want = duck.sql(E.OP9_SQL)
    assert sorted(map(tuple, got.select(*sorted(got.columns)).collect()), key=str) == sorted(want.select(*sorted(want.columns)).fetchall(), key=str)
    assert M.op1_minhash_dedup(spark, SMALL).count() == 200


def test_repeated_doc_ids(spark):
    words = lambda k: " ".join(f"w{k}x{i}" for i in range(60))
    rows = [row(1, words(1))] * 5 + [row(2, words(1) + " end"), row(2, words(2))] + [row(3, words(3)), row(3, words(3) + " end")] + [row(None, None), row(None, "")] + [row(4, words(4).upper()), row(4, words(4))]
    docs = spark.createDataFrame(rows, SCHEMA)
    exact = E.keep_last(docs)
    assert exact.columns == docs.columns
    assert Counter((r["doc_id"], lower(r["text"])) for r in exact.collect()) == Counter({(r[0], lower(r[1])) for r in rows})
    for source in (docs, exact):
        near = M.keep_one(source)
        got = Counter((r["doc_id"], (lower(r["text"]).split() or [""])[0]) for r in near.collect())
        assert near.columns == docs.columns and got == Counter({(1, "w1x0"), (2, "w2x0"), (3, "w3x0"), (4, "w4x0"), (None, "")})


def test_rows_kept_of_odd_rows(odd, odd_rows):
    assert E.keep_last(odd).count() == len({lower(r[1]) for r in odd_rows})
    assert Counter(r["doc_id"] for r in M.keep_one(odd).collect()) == Counter({1, 3, 6, 7, 8, 11, 12, 14, None})


@pytest.mark.parametrize("large", [False, True])
def test_no_link_of_the_query_is_lost(spark, large):
    """Brute force over the query's own weights: of all pairs of texts with a similarity of 0.8 and more at least 0.9 are in one class, in small families and in large ones."""
    if large:
        rng, base = random.Random(4), [f"v{i}" for i in range(900)]
        rows = [(k, " ".join(rng.choice(base) for _ in range(80))) for k in range(150)]
        for _ in range(3):
            middle = " ".join(rng.choice(base) for _ in range(120))
            rows += [(len(rows) + i, edited(middle, rng, rng.choice((0, 1, 2, 3, 4)))) for i in range(130)]
        docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    else:
        docs = spark.read.parquet(f"{MEDIUM}/documents.parquet").select("doc_id", "text")
    rows = {r["doc_id"]: r["text"] or "" for r in docs.collect()}
    idf = M.idf_table(docs)
    got = {r["doc_id"]: r for r in M.near_classes(docs).collect()}
    at = np.cumsum([0] + [len(t.encode()) for t in rows.values()])
    keys, tf = M.distinct(M.shingles(np.frombuffer("".join(rows.values()).encode(), np.uint8), at)[0])
    weight, who, what = tf * idf[M.features(keys)].astype(float), (keys >> np.uint64(44)).astype(int), keys & np.uint64((1 << 44) - 1)
    ids, total = list(rows), np.bincount(who, weight, len(rows))
    order = np.argsort(what, kind="stable")
    common = defaultdict(float)
    for g in np.split(order, np.flatnonzero(np.diff(what[order])) + 1):
        for i, a in enumerate(g):
            for b in g[i + 1 :]:
                common[who[a], who[b]] += min(weight[a], weight[b])
    near = [(ids[a], ids[b]) for (a, b), w in common.items() if w >= 0.8 * (total[a] + total[b] - w)]
    kept = [got[a]["class_id"] == got[b]["class_id"] for a, b in near]
    different = [(a, b) for a, b in near if lower(rows[a]).split() != lower(rows[b]).split()]
    assert len(different) > 5 and np.mean(kept) >= 0.9 and np.mean([got[a]["class_id"] == got[b]["class_id"] for a, b in different]) >= 0.9
    assert all(r["n_links"] == 0 or r["likeness"] >= 0.8 - 1e-6 for r in got.values())


def test_a_crowd_counts_about_once(spark):
    rng = random.Random(2)
    words = [f"u{i}" for i in range(4000)]
    fresh = lambda: " ".join(rng.choice(words) for _ in range(60))
    base = fresh()
    rows = [fresh() for _ in range(200)] + [edited(base, rng, 2) for _ in range(400)]
    docs = spark.createDataFrame([(i, t) for i, t in enumerate(rows)], "doc_id bigint, text string")
    crowds = spark.sparkContext.broadcast(M.crowd_table(docs))
    _, n = M.document_frequencies(docs, crowds)
    assert 190 <= n / M.SHARE <= 240


def test_a_pair_is_made_once_however_many_buckets_it_shares(spark):
    """Three strays and two members in the same ten buckets: ten pairs but for those of one component, one row each. Their tries are pairs of the same kind."""
    rows = [(b, 7 * b, n, min(n, 10), n < 10, 5, 3, 1.0, 0.0, [1.0], [7 * k for k in range(10)], 100 + n) for b in range(10) for n in (1, 2, 3, 10, 11)]
    m = spark.createDataFrame(rows, "band int, h bigint, nid bigint, label bigint, stray boolean, members bigint, _s bigint, w double, u double, bins array<double>, places array<bigint>, salt bigint")
    want = {(1, 2), (1, 3), (2, 3), (1, 10), (1, 11), (2, 10), (2, 11), (3, 10), (3, 11)}
    got = [tuple(r) for r in M._apart(m, 0.8).collect()]
    assert sorted(got) == sorted(want)
    assert {tuple(r) for r in M._tried(m, 0.8, 0).collect()} <= want


def test_few_links_are_connected_without_a_shuffle(spark, monkeypatch):
    rng = random.Random(6)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(160)] + [(400 + i, 401 + i) for i in range(70)] + [(600 - i, 600) for i in range(20)]
    links = spark.createDataFrame(edges, "a bigint, b bigint").repartition(3)
    one = M.components(links)
    got = sorted(map(tuple, one.collect()))
    assert M.components(links.where("a <> a")).count() == 0
    links = spark.createDataFrame(edges, "a bigint, b bigint")
    assert "Exchange" not in M.components(links)._jdf.queryExecution().toString()
    monkeypatch.setattr(M, "LOCAL_LINKS", 0)
    assert got == sorted(map(tuple, M.components(links).collect()))


def test_what_is_written_leaves_no_shuffle_files(spark):
    import glob
    import time

    from patternlens.llm.common import written

    roots = [f.getPath() for f in spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().localDirs()]
    files = lambda: {f for r in roots for f in glob.glob(f"{r}/*/shuffle_*.data")}
    setting = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before, was = files(), spark.conf.get(setting, None)
    df = spark.range(1000).selectExpr("id % 7 AS k").groupBy("k").count()
    assert sorted(r["count"] for r in written(df, "some").collect()) == [142] + [143] * 6
    assert spark.conf.get(setting, None) == was
    for _ in range(50):
        if not files() - before:
            break
        time.sleep(0.2)
    assert not files() - before
    assert df.count() == 7
