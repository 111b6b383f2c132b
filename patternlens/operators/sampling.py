"""The sampling framework: tagging, counters, snapshots, batches, gap repair, utilization, vectors.

Traces are long frames (trace_id, sample_id, device, ...). Byte sums are DECIMAL until they are divided, so they do not depend on the order of
addition. Windows are per (device, app) and chunk of samples (`ordered`), never over a whole table.

Defined cases: an empty table gives an empty one; a null amount adds nothing, a null application is one of its own (that no selector names); a row without device or sample id is in no counter;
repeated rows each count; a tie of two readings of one sample keeps both, in any order; capacity 0 gives utilization 0; other columns are not looked at.
"""

from __future__ import annotations

from collections.abc import Sequence
from datetime import timedelta

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from patternlens.functions.columns import ORIGIN_2024, micros, sample_index
from patternlens.operators.ordered import previous, running

ALL = -1  # the sum of all application counters
BYTES = "decimal(20,2)"


# --- tagging and selection ---------------------------------------------------------------------------------------------------


def tag_traffic(df: DataFrame, rules: dict[str, Column], default: str = "other") -> DataFrame:
    """app_id by the first rule that holds. A rule may hold several applications, and one application may be split among rules."""
    tag = None
    for name, rule in rules.items():
        tag = F.when(rule, F.lit(name)) if tag is None else tag.when(rule, F.lit(name))
    return df.withColumn("app_id", F.lit(default) if tag is None else tag.otherwise(F.lit(default)))


def tag_by_table(df: DataFrame, on: str, rules: DataFrame, default: str = "other") -> DataFrame:
    """The same with equality rules in a table (value, app_id), broadcast while it is small: for rule sets beyond a CASE's reach."""
    r = rules.select(F.col("value").alias("_value"), F.col("app_id"))
    return df.join(r, df[on] == F.col("_value"), "left").withColumn("app_id", F.coalesce("app_id", F.lit(default))).drop("_value")


def select_apps(df: DataFrame, include: Sequence[str] | int | None = None, exclude: Sequence[str] | None = None) -> DataFrame:
    """Rows of some applications, of all but some, or of all (ALL)."""
    if include is not None and include != ALL:
        df = df.where(F.col("app_id").isin(*include))
    return df.where(~F.col("app_id").isin(*exclude)) if exclude else df


SOURCE_KINDS = {"tag": ("device", "app_id"), "acl": ("device", "app_id", "acl_entry"), "class": ("device", "class_id"), "plain": ("device",)}


def counted_by(df: DataFrame, source_kind: str) -> DataFrame:
    """Bytes by what a kind of counter can tell apart: filter tags, rule entries, service classes, or the device alone."""
    return df.groupBy(*SOURCE_KINDS[source_kind], "sample_id").agg(F.sum("bytes").cast(BYTES).alias("bytes"))


# --- counters --------------------------------------------------------------------------------------------------------------------


def metered(events: DataFrame, device: Column, app: Column, amount: Column, ts: str = "ts", origin: int = ORIGIN_2024, interval: int = 3_600_000_000) -> DataFrame:
    """Raw rows to (sample_id, device, app_id, bytes), one row a row."""
    return events.select(sample_index(F.col(ts), origin, interval).alias("sample_id"), device.cast("int").alias("device"), app.alias("app_id"), amount.cast("decimal(18,2)").alias("bytes"))


METRICS = {"bytes": lambda c: F.sum(c).cast(BYTES), "packets": lambda c: F.count("*"), "peak": lambda c: F.max(c).cast("double"), "mean": lambda c: F.avg(c).cast("double")}


def per_sample(rows: DataFrame, metric: str = "bytes", by: Sequence[str] = ("sample_id", "device")) -> DataFrame:
    """A metric for each sample and device: bytes, packets, the high-water mark or the mean."""
    return rows.groupBy(*by).agg(METRICS[metric](F.col("bytes")).alias(metric))


def to_counters(rows: DataFrame) -> DataFrame:
    """Cumulative counters (device, app_id, sample_id, bytes_total), a reading for each sample with traffic."""
    sums = rows.groupBy("device", "app_id", "sample_id").agg(F.sum("bytes").cast(BYTES).alias("bytes"))
    out = running(sums, ["device", "app_id"], F.col("bytes"), "bytes_total")
    return out.select("device", "app_id", "sample_id", F.col("bytes_total").cast(BYTES).alias("bytes_total"))


def device_totals(rows: DataFrame) -> DataFrame:
    """Bytes by device and application, with the device's total under a null application."""
    return rows.rollup("device", "app_id").agg(F.sum("bytes").cast(BYTES).alias("bytes")).where(F.col("device").isNotNull())


def check_totals(tags: DataFrame, totals: DataFrame) -> DataFrame:
    """(device, sample_id, bytes, tags): where the tag counters' bytes do not add up to the device's own counter, read apart from them: a filter is missing, or counts traffic twice."""
    by = ["device", "sample_id"]
    t = tags.groupBy(*by).agg(F.sum("bytes").cast(BYTES).alias("tags"))
    both = counted_by(totals, "plain").join(t, by, "full")
    both = both.select(*by, F.coalesce("bytes", F.lit(0)).cast(BYTES).alias("bytes"), F.coalesce("tags", F.lit(0)).cast(BYTES).alias("tags"))
    return both.where(F.col("bytes") != F.col("tags"))


def snapshot(events: DataFrame, device: Column, amount: Column, ts: str = "ts", origin: int = ORIGIN_2024, interval: int = 3_600_000_000) -> DataFrame:
    """The synchronised poll: (sample_id, device, bytes), where all devices' intervals begin at one time."""
    return per_sample(metered(events, device, F.lit("all"), amount, ts, origin, interval))


def skewed_poll(events: DataFrame, device: Column, amount: Column, skew_step_us: int, ts: str = "ts", origin: int = ORIGIN_2024, interval: int = 3_600_000_000) -> DataFrame:
    """A naive poller that reads device k k * skew_step_us late, so that its intervals are shifted against the others'."""
    late = (micros(F.col(ts)) - origin - device.cast("long") * skew_step_us).cast("long")
    index = ((late - F.pmod(late, F.lit(interval))) / F.lit(interval)).cast("long")
    return events.select(index.alias("sample_id"), device.cast("int").alias("device"), amount.cast("decimal(18,2)").alias("bytes"))


def skew_error(aligned: DataFrame, skewed: DataFrame) -> DataFrame:
    """Mean absolute difference of the two pollers' bytes, by device."""
    a, b = per_sample(aligned), per_sample(skewed).withColumnRenamed("bytes", "skewed")
    both = a.join(b, ["sample_id", "device"], "full").select("device", F.abs(F.coalesce("bytes", F.lit(0)) - F.coalesce("skewed", F.lit(0))).cast("double").alias("d"))
    return both.groupBy("device").agg(F.avg("d").alias("mean_abs_diff"))


def capture(rows: DataFrame, begin: int, end: int, include: Sequence[str] | int = ALL) -> DataFrame:
    """The samples of a profile: a span (begin included, end not) and an application selector."""
    return per_sample(select_apps(rows.where((F.col("sample_id") >= begin) & (F.col("sample_id") < end)), include))


def rescale_time(rows: DataFrame, factor: int) -> DataFrame:
    """Samples of a thinned trace at its full rate: sample ids divided by the thinning factor."""
    return rows.withColumn("sample_id", F.floor(F.col("sample_id") / factor))


def rescale_volume(rows: DataFrame, factor: int) -> DataFrame:
    """The rejected alternative: volumes multiplied, which makes patterns look steadier than they are."""
    return rows.withColumn("bytes", (F.col("bytes") * factor).cast(BYTES))


def measurement_bitrate(ports: int, interval: timedelta, bits: int = 40) -> float:
    return ports * bits / interval.total_seconds()


def trace_bitrate(counters: DataFrame, interval_s: int, bits: int = 40) -> DataFrame:
    c = counters.select("device", "app_id").distinct().agg(F.count("*").alias("counters"))
    return c.select("counters", (F.col("counters") * bits / F.lit(float(interval_s))).alias("bits_per_s"))


# --- batches ---------------------------------------------------------------------------------------------------------------------


def pack_batches(counters: DataFrame, size: int) -> DataFrame:
    """(device, batch_no, sample_ids, bytes): one index array and a parallel array an application, null where an application has no reading."""
    c = counters.withColumn("batch_no", F.floor(F.col("sample_id") / size))
    grid = c.groupBy("device", "batch_no").agg(F.sort_array(F.collect_set("sample_id")).alias("sample_ids"))
    apps = c.groupBy("device", "batch_no", "app_id").agg(F.map_from_entries(F.collect_list(F.struct("sample_id", "bytes_total"))).alias("at"))
    both = apps.join(grid, ["device", "batch_no"]).select("device", "batch_no", "sample_ids", "app_id", F.expr("transform(sample_ids, s -> at[s])").alias("vals"))
    return both.groupBy("device", "batch_no").agg(F.first("sample_ids").alias("sample_ids"), F.map_from_entries(F.collect_list(F.struct("app_id", "vals"))).alias("bytes"))


def unpack_batches(batches: DataFrame) -> DataFrame:
    apps = batches.select("device", "sample_ids", F.explode("bytes").alias("app_id", "vals"))
    rows = apps.select("device", "app_id", F.explode(F.arrays_zip("sample_ids", "vals")).alias("r"))
    return rows.select("device", "app_id", F.col("r.sample_ids").alias("sample_id"), F.col("r.vals").alias("bytes_total")).where("bytes_total IS NOT NULL")


def batch_overhead(counters: DataFrame, size: int, header_bytes: int = 40, value_bytes: int = 8) -> DataFrame:
    """Messages and bytes shipped, one by one and in batches."""
    c = counters.withColumn("batch_no", F.floor(F.col("sample_id") / size))
    b = c.groupBy("device", "batch_no").agg(F.countDistinct("sample_id").alias("ids"), F.countDistinct("app_id").alias("apps"), F.count("*").alias("n"))
    shipped = F.sum(F.lit(header_bytes) + value_bytes * F.col("ids") * (1 + F.col("apps")))
    return b.agg(F.sum("n").alias("messages_single"), F.count("*").alias("messages_batched"), (F.sum("n") * (header_bytes + 2 * value_bytes)).alias("bytes_single"), shipped.alias("bytes_batched"))


# --- gaps, resets, failed devices ------------------------------------------------------------------------------------------------


def _steps(counters: DataFrame) -> DataFrame:
    d = previous(counters, ["device", "app_id"], {"sample_id": "prev_id", "bytes_total": "prev_bytes"})
    return d.withColumn("gap", F.col("sample_id") - F.col("prev_id"))


def find_gaps(counters: DataFrame) -> DataFrame:
    return _steps(counters).where("gap > 1").select("device", "app_id", (F.col("prev_id") + 1).alias("gap_start"), (F.col("gap") - 1).alias("gap_len"))


def mark_resets(counters: DataFrame) -> DataFrame:
    """The readings at which a counter fell, so the device had restarted."""
    return _steps(counters).where("bytes_total < prev_bytes").select("device", "app_id", "sample_id")


def to_rates(counters: DataFrame, max_gap: int = 5) -> DataFrame:
    """(device, app_id, sample_id, rate, up): bytes of each interval. A gap's bytes are spread evenly over it; across a reset, and over a gap of more
    than max_gap intervals, the device counts as failed and has no rate."""
    d = _steps(counters).where("prev_id IS NOT NULL")
    d = d.withColumn("up", (F.col("bytes_total") >= F.col("prev_bytes")) & (F.col("gap") <= max_gap))
    d = d.withColumn("rate", F.when(F.col("up"), (F.col("bytes_total") - F.col("prev_bytes")).cast("double") / F.col("gap")))
    return d.select("device", "app_id", F.explode(F.sequence(F.col("prev_id") + 1, F.col("sample_id"))).alias("sample_id"), "rate", "up")


def exclude_failed(rates: DataFrame, mode: str = "drop_device") -> DataFrame:
    """For profiles: without devices that ever failed, or without the failed samples of all devices' records."""
    failed = rates.where("NOT up")
    if mode == "drop_device":
        return rates.join(failed.select("device").distinct(), "device", "left_anti")
    if mode == "drop_sample":
        return rates.where("up")
    raise ValueError(f"no such mode: {mode}")


# --- utilization and vectors -----------------------------------------------------------------------------------------------------


def sample_grid(spark_range: tuple[int, int], devices: DataFrame, sums: DataFrame, value: str = "bytes") -> DataFrame:
    """Every sample of the span (last included) and device; zero where there was no traffic."""
    first, last = spark_range
    ids = devices.sparkSession.range(first, last + 1).withColumnRenamed("id", "sample_id")
    grid = ids.crossJoin(F.broadcast(devices.select("device").distinct()))
    return grid.join(sums, ["sample_id", "device"], "left").withColumn(value, F.coalesce(value, F.lit(0)))


def utilization(sums: DataFrame, capacity: str | float | dict[int, float] = "max", value: str = "bytes") -> DataFrame:
    """util = value / capacity, between 0 and 1. capacity: the largest value of the trace, a quantile of it (`q0.95`), a number, or one a device."""
    v = F.col(value).cast("double")
    if isinstance(capacity, dict):
        cap = sums.sparkSession.createDataFrame([(int(k), float(c)) for k, c in capacity.items()], "device int, cap double")
        d = sums.join(F.broadcast(cap), "device")
    elif isinstance(capacity, (int, float)):
        d = sums.withColumn("cap", F.lit(float(capacity)))
    else:
        agg = F.max(v) if capacity == "max" else F.percentile(v, F.lit(float(capacity[1:])))
        d = sums.crossJoin(F.broadcast(sums.agg(agg.alias("cap"))))
    return d.withColumn("util", F.least(F.lit(1.0), F.greatest(F.lit(0.0), F.when(F.col("cap") > 0, v / F.col("cap")).otherwise(F.lit(0.0))))).drop("cap")


def to_vectors(trace: DataFrame, value: str = "util", keys: Sequence[str] = ("sample_id",)) -> DataFrame:
    """One row a sample: vec, its devices' values in the order of devices."""
    return trace.groupBy(*keys).agg(F.transform(F.sort_array(F.collect_list(F.struct("device", F.col(value).alias("v")))), lambda x: x["v"]).alias("vec"))
