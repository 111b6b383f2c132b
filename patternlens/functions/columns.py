"""Column functions that the operators share; all stay on the JVM."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

HOUR, DAY = 3_600_000_000, 86_400_000_000
#: 2024-01-01 and 1995-01-01 in microseconds since 1970.
ORIGIN_2024, ORIGIN_1995 = 1_704_067_200_000_000, 788_918_400_000_000


def micros(ts: Column) -> Column:
    """Microseconds since 1970 of a timestamp without time zone; the session's time zone plays no part."""
    second = (F.extract(F.lit("SECOND"), ts) * 1_000_000).cast("long")
    return F.unix_date(F.to_date(ts)).cast("long") * DAY + F.hour(ts).cast("long") * HOUR + F.minute(ts).cast("long") * 60_000_000 + second


def sample_index(ts: Column, origin: int, interval: int) -> Column:
    """Number of the interval (microseconds long) that a timestamp falls into, counted from origin."""
    since = micros(ts) - F.lit(origin)
    return ((since - F.pmod(since, F.lit(interval))) / F.lit(interval)).cast("long")


def power_bucket(n: Column, mode: str = "floor") -> Column:
    """The power of ten that stands for a run of n samples.

    floor: the largest one not above n, by its digits. nearest_linear: the nearer of the two around n (the lower one at a tie).
    nearest_log: the nearer one by ratio."""
    low = F.expr("1L") * F.pow(F.lit(10.0), F.length(n.cast("string")) - 1).cast("long")
    if mode == "floor":
        return low
    if mode == "nearest_linear":
        return F.when(n - low <= low * 10 - n, low).otherwise(low * 10)
    if mode == "nearest_log":
        return F.when(n * n <= low * low * 10, low).otherwise(low * 10)
    raise ValueError(f"no such bucket mode: {mode}")


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def doubles(values) -> Column:
    return F.array(*[F.lit(float(v)) for v in values])
