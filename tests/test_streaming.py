import random
import time

import pytest
from pyspark.sql import functions as F

from patternlens.functions import tablefunctions
from patternlens.functions.columns import ORIGIN_2024
from patternlens.operators import scoring as C
from patternlens.operators import signatures as G
from patternlens.plans.methods import sigs, symbols
from patternlens.sources import feed
from patternlens.sources.tables import table
from patternlens.streaming.scorer import on_alert, score_stream, windowed_bytes
from tests.conftest import SMALL


def stream_of(spark, df, path, files, by):
    top = df.agg(F.max(by)).first()[0] + 1
    for i in range(files):  # one after the other, so that they are read in this order
        df.where((F.col(by) >= i * top // files) & (F.col(by) < (i + 1) * top // files)).coalesce(1).write.mode("append").parquet(f"{path}/in")
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(f"{path}/in")


def run(df, path, mode="append"):
    q = df.writeStream.format("parquet").option("path", f"{path}/out").option("checkpointLocation", f"{path}/state").outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()


@pytest.mark.parametrize("files", [1, 6])
def test_stream_scores_are_the_batchs(spark, tmp_path, files):
    sym = symbols(spark, SMALL).select(F.lit("t").alias("trace_id"), "sig", "sample_id", "symbol", "similarity").persist()
    s = stream_of(spark, sym, tmp_path, files, "sample_id")
    run(score_stream(s, sigs(), 40, hold=0), tmp_path)
    got = {(r["sig"], r["begin_id"], r["end_id"], round(r["score"], 6)) for r in spark.read.parquet(f"{tmp_path}/out").collect()}
    want = {(r["sig"], r["begin_id"], r["end_id"], round(r["score"], 6)) for r in C.find_matches(sym, sigs(), 40, ["trace_id"]).collect()}
    assert want and got == want


def test_duplicates_count_once_and_restart_goes_on(spark, tmp_path):
    e = table(spark, SMALL, "events")
    e.unionByName(e.where("event_id % 3 = 0")).coalesce(1).write.parquet(f"{tmp_path}/in")
    s = lambda: windowed_bytes(spark.readStream.schema(e.schema).parquet(f"{tmp_path}/in"), F.col("user_id") % 4, F.col("value"), origin=ORIGIN_2024)
    run(s(), tmp_path)
    run(s(), tmp_path)  # from the checkpoint: nothing new
    got = spark.read.parquet(f"{tmp_path}/out")
    assert got.groupBy("sample_id", "device").count().where("count > 1").count() == 0
    want = e.agg(F.sum(F.col("value").cast("decimal(18,2)"))).first()[0]
    assert 0.9 * float(want) < float(got.agg(F.sum("bytes")).first()[0]) <= float(want)


def test_missing_samples_become_wildcards(spark, tmp_path):
    sig = G.Signature("s", {"a": {}, "b": {}}, "a b a")
    df = spark.createDataFrame([("t", "s", i, x, 1.0) for i, x in ((0, "a"), (2, "a"), (3, "b"))], "trace_id string, sig string, sample_id bigint, symbol string, similarity double")
    s = stream_of(spark, df, tmp_path, 1, "sample_id")
    run(score_stream(s, [sig], 10, hold=1), tmp_path)
    assert [(r["begin_id"], r["end_id"]) for r in spark.read.parquet(f"{tmp_path}/out").collect()] == [(0, 2)]


def test_timer_releases_what_waits(spark, tmp_path):
    sig = G.Signature("s", {"a": {}, "b": {}}, "a b a")
    df = spark.createDataFrame([("t", "s", i, x, 1.0) for i, x in ((0, "a"), (2, "a"))], "trace_id string, sig string, sample_id bigint, symbol string, similarity double")
    df.coalesce(1).write.parquet(f"{tmp_path}/in")
    s = spark.readStream.schema(df.schema).parquet(f"{tmp_path}/in")
    q = score_stream(s, [sig], 10, hold=5, quiet_ms=500).writeStream.format("memory").queryName("released").option("checkpointLocation", f"{tmp_path}/state").outputMode("append").trigger(processingTime="300 milliseconds").start()
    try:
        for _ in range(60):
            time.sleep(0.5)
            if spark.table("released").count():
                break
    finally:
        q.stop()
    assert [(r["begin_id"], r["end_id"], r["score"]) for r in spark.table("released").collect()] == [(0, 2, 1.0)]


def test_samples_out_of_order_and_repeated(spark, tmp_path):
    sym = symbols(spark, SMALL).where("sig = 'short' AND sample_id < 200").select(F.lit("t").alias("trace_id"), "sig", "sample_id", "symbol", "similarity")
    rows = [tuple(r) for r in sym.collect()]
    rows += rows[::7]
    random.Random(3).shuffle(rows)
    mixed = spark.createDataFrame(rows, sym.schema).withColumn("o", F.monotonically_increasing_id())
    for i in range(3):  # each file holds any samples, so a sample waits for those before it
        mixed.where(F.col("o") % 3 == i).drop("o").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    s = spark.readStream.schema(sym.schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    run(score_stream(s, sigs(), 30, hold=200), tmp_path)
    got = sorted((r["begin_id"], r["end_id"], round(r["score"], 6)) for r in spark.read.parquet(f"{tmp_path}/out").collect())
    want = sorted((r["begin_id"], r["end_id"], round(r["score"], 6)) for r in C.find_matches(sym, sigs(), 30, ["trace_id"]).collect())
    assert want and len(got) == len(set(got)) and set(got) <= set(want)


def test_reactions(spark, tmp_path):
    sym = symbols(spark, SMALL).select(F.lit("t").alias("trace_id"), "sig", "sample_id", "symbol", "similarity")
    s = stream_of(spark, sym, tmp_path, 1, "sample_id")
    seen = []
    on_alert(score_stream(s, sigs(), 20), 0.5, lambda rows, batch: seen.extend(rows), f"{tmp_path}/state").awaitTermination()
    assert seen and all(r["peak"] > 0.5 for r in seen)


def test_feed_reads_writes_and_streams(spark, tmp_path):
    feed.register(spark)
    b = spark.read.format("counter_feed").options(devices=3, samples=24).load()
    assert b.count() == 72
    one = b.where("device = 1")
    assert one.count() == 24 and {r["device"] for r in one.collect()} == {1}
    b.write.format("counter_feed").option("path", str(tmp_path / "dump")).mode("append").save()
    assert spark.read.format("counter_feed").option("path", str(tmp_path / "dump")).load().exceptAll(b).count() == 0
    q = spark.readStream.format("counter_feed").options(devices=2, samples=24, step=6).load().writeStream.format("memory").queryName("feed_rows").trigger(processingTime="0 seconds").start()
    q.processAllAvailable()
    q.stop()
    assert spark.sql("SELECT count(*) FROM feed_rows").first()[0] == 48


def test_table_functions(spark):
    tablefunctions.register(spark)
    spark.createDataFrame([("t", i, c, 1.0) for i, c in enumerate("abbac")], "trace_id string, sample_id bigint, symbol string, similarity double").createOrReplaceTempView("tf_symbols")
    assert [tuple(r) for r in spark.sql("SELECT begin_id, end_id FROM score_signature(TABLE(tf_symbols), 'a b* a', 10)").collect()] == [(0, 3)]
    spark.sql("SELECT trace_id, sample_id, symbol AS state FROM tf_symbols").createOrReplaceTempView("tf_states")
    assert [tuple(r)[1:] for r in spark.sql("SELECT * FROM state_runs(TABLE(tf_states)) ORDER BY start").collect()] == [("a", 0, 1, 1), ("b", 1, 2, 1), ("a", 3, 1, 1), ("c", 4, 1, 1)]
