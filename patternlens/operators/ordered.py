"""Ordered computations over long sequences without a window over a whole trace.

A sequence is cut into chunks of consecutive sample ids. Windows run inside a chunk; what crosses a border comes from a table with one row a
chunk, whose own window has as many rows as a trace has chunks.

Defined cases: an empty table gives an empty one; a row with a null key or place is in no sequence and left out; rows of one place stand in any order, next to each other; missing places
are closed up; names that begin with `__pl_` are ours."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

CHUNK = 1 << 16


def overlapping(df: DataFrame, behind: int, chunk: int, order: str = "sample_id") -> DataFrame:
    """df with `_c`, its chunk, and `_own`: each row again (`_own` false) in the chunks before it that begin up to `behind` places earlier."""
    here = F.floor(F.col(order) / chunk)
    first = F.floor((F.col(order) - behind) / chunk)
    d = df.withColumn("_c", F.explode(F.sequence(first, here)))
    return d.withColumn("_own", F.col("_c") == here)


def reaching(df: DataFrame, ahead: int, chunk: int, order: str = "sample_id") -> DataFrame:
    """The same with the chunks after it that begin up to `ahead` places later."""
    here = F.floor(F.col(order) / chunk)
    d = df.withColumn("_c", F.explode(F.sequence(here, F.floor((F.col(order) + ahead) / chunk))))
    return d.withColumn("_own", F.col("_c") == here)


def with_chunk(df: DataFrame, chunk: int = CHUNK) -> DataFrame:
    return df.where("sample_id IS NOT NULL").withColumn("__pl_chunk", F.floor(F.col("sample_id") / chunk))


def previous(df: DataFrame, keys: list[str], cols: dict[str, str], chunk: int = CHUNK, order: str = "sample_id") -> DataFrame:
    """df with each value's predecessor in the sequence of its keys: cols maps a column to the name of its predecessor."""
    d = with_chunk(df, chunk)
    inside = W.partitionBy(*keys, "__pl_chunk").orderBy(order)
    d = d.withColumn("__pl_first", F.row_number().over(inside) == 1)
    for c, name in cols.items():
        d = d.withColumn(name, F.lag(c).over(inside))
    last = d.groupBy(*keys, "__pl_chunk").agg(F.max_by(F.struct(*cols), F.col(order)).alias("__pl_last"))
    last = last.withColumn("__pl_before", F.lag("__pl_last").over(W.partitionBy(*keys).orderBy("__pl_chunk"))).drop("__pl_last")
    d = d.join(last, [*keys, "__pl_chunk"])
    for c, name in cols.items():
        d = d.withColumn(name, F.when(F.col("__pl_first"), F.col(f"__pl_before.{c}")).otherwise(F.col(name)))
    return d.drop("__pl_chunk", "__pl_first", "__pl_before")


def following(df: DataFrame, keys: list[str], cols: dict[str, str], chunk: int = CHUNK, order: str = "sample_id") -> DataFrame:
    d = with_chunk(df, chunk)
    inside = W.partitionBy(*keys, "__pl_chunk").orderBy(order)
    d = d.withColumn("__pl_end", F.lead(F.lit(True)).over(inside).isNull())
    for c, name in cols.items():
        d = d.withColumn(name, F.lead(c).over(inside))
    first = d.groupBy(*keys, "__pl_chunk").agg(F.min_by(F.struct(*cols), F.col(order)).alias("__pl_head"))
    first = first.withColumn("__pl_after", F.lead("__pl_head").over(W.partitionBy(*keys).orderBy("__pl_chunk"))).drop("__pl_head")
    d = d.join(first, [*keys, "__pl_chunk"])
    for c, name in cols.items():
        d = d.withColumn(name, F.when(F.col("__pl_end"), F.col(f"__pl_after.{c}")).otherwise(F.col(name)))
    return d.drop("__pl_chunk", "__pl_end", "__pl_after")


def running(df: DataFrame, keys: list[str], value: Column, name: str, how: str = "sum", chunk: int = CHUNK, order: str = "sample_id", strict: bool = False) -> DataFrame:
    """df with the running sum or max of value in the sequence of its keys (without the row itself if strict)."""
    agg = {"sum": F.sum, "max": F.max}[how]
    both = (lambda a, b: F.coalesce(a, F.lit(0)) + F.coalesce(b, F.lit(0))) if how == "sum" else F.greatest
    d = with_chunk(df, chunk).withColumn("__pl_v", value)
    inside = W.partitionBy(*keys, "__pl_chunk").orderBy(order).rowsBetween(W.unboundedPreceding, -1 if strict else 0)
    d = d.withColumn("__pl_own", agg("__pl_v").over(inside))
    per = d.groupBy(*keys, "__pl_chunk").agg(agg("__pl_v").alias("__pl_part"))
    per = per.withColumn("__pl_before", agg("__pl_part").over(W.partitionBy(*keys).orderBy("__pl_chunk").rowsBetween(W.unboundedPreceding, -1))).drop("__pl_part")
    return d.join(per, [*keys, "__pl_chunk"]).withColumn(name, both(F.col("__pl_before"), F.col("__pl_own"))).drop("__pl_chunk", "__pl_v", "__pl_own", "__pl_before")
