from datetime import timedelta

import pytest
from pyspark.sql import functions as F

from patternlens.operators import sampling as S
from patternlens.operators import scoring as C
from patternlens.operators.ordered import following, previous, running
from patternlens.plans import scenarios as P
from tests.conftest import SMALL

COUNTER = "device int, app_id string, sample_id bigint, bytes_total decimal(20,2)"


def readings(spark, pairs):
    from decimal import Decimal

    return spark.createDataFrame([(0, "a", i, Decimal(b)) for i, b in pairs], COUNTER)


def rates(df):
    return {r["sample_id"]: (r["rate"], r["up"]) for r in df.collect()}


def test_repair_worked_example(spark):
    c = readings(spark, [(0, 100), (1, 160), (4, 400), (5, 50), (6, 90)])
    r = rates(S.to_rates(c))
    assert r == {1: (60.0, True), 2: (80.0, True), 3: (80.0, True), 4: (80.0, True), 5: (None, False), 6: (40.0, True)}
    assert sum(r[i][0] for i in range(1, 5)) == 300
    assert {i for i, (_, up) in rates(S.to_rates(c, 2)).items() if not up} == {2, 3, 4, 5}
    assert [tuple(x) for x in S.find_gaps(c).collect()] == [(0, "a", 2, 2)]
    assert [x["sample_id"] for x in S.mark_resets(c).collect()] == [5]


def test_failed_devices_leave_profiles(spark):
    rows = spark.createDataFrame([(0, "a", 1, 1.0, True), (1, "a", 1, None, False), (1, "a", 2, 2.0, True)], "device int, app_id string, sample_id bigint, rate double, up boolean")
    assert {r["device"] for r in S.exclude_failed(rows).collect()} == {0}
    assert S.exclude_failed(rows, "drop_sample").count() == 2
    with pytest.raises(ValueError):
        S.exclude_failed(rows, "other")


def test_unpack_gives_back_what_pack_took(spark):
    c = S.to_counters(P.events_rows(spark, SMALL))
    for size in (1, 7, 24, 1000):
        back = S.unpack_batches(S.pack_batches(c, size))
        assert back.exceptAll(c.select(*back.columns)).count() == 0
        assert back.count() == c.count()


def test_tags_sum_to_totals(spark):
    rows = P.events_rows(spark, SMALL)
    assert S.check_totals(rows, rows).count() == 0 and S.check_totals(rows.where("app_id <> 'error'"), rows).count() > 0


def test_shares_of_apps_add_up(spark):
    rows = P.events_rows(spark, SMALL)
    total = rows.agg(F.sum("bytes")).first()[0]
    one, others = S.select_apps(rows, ["view"]), S.select_apps(rows, exclude=["view"])
    assert one.agg(F.sum("bytes")).first()[0] + others.agg(F.sum("bytes")).first()[0] == total
    assert S.select_apps(rows, S.ALL).count() == rows.count()


def test_utilization_bounds_and_capacities(spark):
    t = P.planted(spark, SMALL)
    lo, hi, n = t.agg(F.min("util"), F.max("util"), F.count("*")).first()
    assert lo >= 0 and hi == 1.0 and n == 2880
    s = spark.createDataFrame([(0, 0, 5.0), (0, 1, 20.0)], "sample_id bigint, device int, bytes double")
    assert sorted(r["util"] for r in S.utilization(s, 10.0).collect()) == [0.5, 1.0]
    assert sorted(r["util"] for r in S.utilization(s, {0: 10.0, 1: 40.0}).collect()) == [0.5, 0.5]


def test_bitrate():
    assert S.measurement_bitrate(128, timedelta(milliseconds=50)) == pytest.approx(102_400)


@pytest.mark.parametrize("chunk", [1, 3, 1000])
def test_ordered_over_chunks(spark, chunk):
    vals = [5, 3, 8, 1, 9, 2, 7]
    d = spark.createDataFrame([("t", 2 * i, v) for i, v in enumerate(vals)], "trace_id string, sample_id bigint, v int").repartition(3)
    p = {r["sample_id"]: r["p"] for r in previous(d, ["trace_id"], {"v": "p"}, chunk).collect()}
    assert [p[2 * i] for i in range(7)] == [None, *vals[:-1]]
    f = {r["sample_id"]: r["n"] for r in following(d, ["trace_id"], {"v": "n"}, chunk).collect()}
    assert [f[2 * i] for i in range(7)] == [*vals[1:], None]
    s = {r["sample_id"]: r["s"] for r in running(d, ["trace_id"], F.col("v"), "s", chunk=chunk).collect()}
    assert [s[2 * i] for i in range(7)] == [sum(vals[: i + 1]) for i in range(7)]
    m = {r["sample_id"]: r["s"] for r in running(d, ["trace_id"], F.col("v"), "s", how="max", chunk=chunk, strict=True).collect()}
    assert [m[2 * i] for i in range(1, 7)] == [max(vals[:i]) for i in range(1, 7)]


def test_partitions_do_not_matter(spark):
    base = sorted(map(tuple, P.planted(spark, SMALL).collect()))
    rows = P.events_rows(spark, SMALL).repartition(17).orderBy(F.desc("bytes"))
    c = S.to_counters(rows)
    assert sorted(map(tuple, c.collect())) == sorted(map(tuple, S.to_counters(P.events_rows(spark, SMALL)).collect()))
    assert base == sorted(map(tuple, P.planted(spark, SMALL).collect()))


def test_measures_worked_example(spark):
    d = spark.createDataFrame(list(zip([1, 1, 0, 0, 1], [1, 0, 0, 1, 1], strict=True)), "p int, t int").select((F.col("p") == 1).alias("p"), (F.col("t") == 1).alias("t"))
    c = C.confusion("p", "t", d)
    assert tuple(c.first()) == (2, 1, 1, 1)
    r = C.classification(c).first()
    assert (r["acc"], round(r["prec"], 4), round(r["rec"], 4)) == (0.6, 0.6667, 0.6667)
    none = C.classification(C.confusion(F.lit(False), "t", d)).first()
    assert none["prec"] is None and none["rec"] == 0
