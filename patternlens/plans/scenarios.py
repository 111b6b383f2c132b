"""Traces over the given tables: raw ones, and planted ones whose truth is known."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from patternlens.functions.columns import DAY, HOUR, ORIGIN_1995, ORIGIN_2024, sample_index
from patternlens.operators import sampling as S
from patternlens.sources.tables import stored, table

DEVICES_4 = ("l1", "l2", "s1", "s2")
HOURS = 720


def events_rows(spark: SparkSession, sf_dir: str, devices: int = 4, interval: int = HOUR) -> DataFrame:
    """(sample_id, device, app_id, bytes) of the events: device by user, application by event type."""
    e = table(spark, sf_dir, "events")
    return S.metered(e, F.col("user_id") % devices, F.col("event_type"), F.col("value"), interval=interval)


RULES = ("onoff", "straggler", "imbalance")
SCENARIOS = {"baseline": ("onoff",), "noisy": ("onoff", "straggler"), "misrouted": ("onoff", "imbalance"), "mixed": RULES}


def gain(scenario: str) -> Column:
    """Factor on a row's bytes, by hour and device; the first rule that holds wins."""
    h, dev, on = F.col("sample_id"), F.col("device"), SCENARIOS[scenario]
    g = F.when(h % 24 >= 12, F.lit("0.05"))
    if "straggler" in on:
        g = g.when((h % 120 >= 96) & (dev != 0), F.lit("0.02"))
    if "imbalance" in on:
        g = g.when((F.floor(h / 24) % 5 == 2) & (dev == 3), F.lit("0.02"))
    return g.otherwise(F.lit("1.00")).cast("decimal(3,2)")


def truth(samples: int = HOURS) -> Column:
    h = F.col("sample_id")
    on = h % 24 < 12
    return F.struct((on & (h % 120 >= 96)).alias("is_straggler"), (on & (F.floor(h / 24) % 5 == 2)).alias("is_imbalance"))


def planted(spark: SparkSession, sf_dir: str, scenario: str = "mixed", capacity: str | float = "max", apps=S.ALL, hours: int = 1) -> DataFrame:
    """(sample_id, device, bytes, util) over the whole month, all four devices; hours: length of a sample."""
    rows = S.select_apps(events_rows(spark, sf_dir), apps)
    rows = rows.withColumn("bytes", (F.col("bytes") * gain(scenario)).cast("decimal(22,4)")).withColumn("sample_id", F.floor(F.col("sample_id") / hours))
    sums = stored(rows.groupBy("sample_id", "device").agg(F.sum("bytes").cast("decimal(24,4)").alias("bytes")), "planted")
    devices = spark.range(4).select(F.col("id").cast("int").alias("device"))
    return S.utilization(S.sample_grid((0, HOURS // hours - 1), devices, sums), capacity)


def topology_4(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(i, n, "leaf" if n[0] == "l" else "spine") for i, n in enumerate(DEVICES_4)], "device int, name string, role string")


def lineitem_rows(spark: SparkSession, sf_dir: str, racks: int = 48) -> DataFrame:
    """Daily samples of 48 racks, by supplier; application by return flag."""
    d = table(spark, sf_dir, "lineitem")
    return S.metered(d, F.col("l_suppkey") % racks, F.col("l_returnflag"), F.col("l_quantity"), "l_shipdate", ORIGIN_1995, DAY)


def orders_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Daily samples of 25 devices, one a nation of customers; application by priority."""
    o, c = table(spark, sf_dir, "orders"), table(spark, sf_dir, "customer")
    d = o.join(c, F.col("o_custkey") == F.col("c_custkey"))
    return S.metered(d, F.col("c_nationkey"), F.col("o_orderpriority"), F.col("o_totalprice"), "o_orderdate", ORIGIN_1995, DAY)


def rack_groups(spark: SparkSession, sf_dir: str, racks: int = 48) -> DataFrame:
    """device, grp: the region of the smallest supplier in the rack."""
    s, n, r = (table(spark, sf_dir, t) for t in ("supplier", "nation", "region"))
    d = s.join(F.broadcast(n), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey"))
    return d.groupBy((F.col("s_suppkey") % racks).cast("int").alias("device")).agg(F.min_by("r_name", "s_suppkey").alias("grp"))


def dense(rows: DataFrame) -> DataFrame:
    """Bytes of every sample between the first and last with traffic and every device of rows. The sums are written once, as their ends, devices and capacity are all read from them."""
    sums = stored(S.per_sample(rows), "dense")
    ends = sums.agg(F.min("sample_id"), F.max("sample_id")).first()
    return S.sample_grid((ends[0] or 0, ends[1] if ends[1] is not None else -1), sums.select("device"), sums)


def broken_counters(counters: DataFrame) -> DataFrame:
    """Counters with gaps, a restart of device 2 at sample 400 and a long outage of device 3."""
    kept = counters.where(((F.col("sample_id") * 7 + F.col("device")) % 53 != 0) & ~((F.col("device") == 3) & F.col("sample_id").between(500, 520)))
    at = counters.where((F.col("device") == 2) & (F.col("sample_id") <= 400)).groupBy("app_id").agg(F.max_by("bytes_total", "sample_id").alias("_at"))
    d = kept.join(F.broadcast(at), "app_id", "left")
    fallen = (F.col("device") == 2) & (F.col("sample_id") >= 400)
    return d.withColumn("bytes_total", F.when(fallen, (F.col("bytes_total") - F.coalesce("_at", F.lit(0))).cast(S.BYTES)).otherwise(F.col("bytes_total"))).drop("_at")


__all__ = ["planted", "truth", "gain", "events_rows", "lineitem_rows", "orders_rows", "dense", "broken_counters", "topology_4", "rack_groups", "sample_index", "ORIGIN_2024"]
