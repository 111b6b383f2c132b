"""Table functions and column functions for SQL: score_signature, state_runs, power_bucket, axis_log_density."""

from __future__ import annotations

import math
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Row, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.udtf import AnalyzeArgument, AnalyzeResult, OrderingColumn, PartitioningColumn

from patternlens.operators.scoring import Matcher
from patternlens.operators.signatures import Signature, parse
from patternlens.operators.subsequences import bucket_of


class ScoreSignature:
    """score_signature(TABLE(t), 'a* b{1,10} a', buf): matches in a table (trace_id, sample_id, symbol, similarity), a trace a partition, in the order of samples."""

    @staticmethod
    def analyze(table: AnalyzeArgument, text: AnalyzeArgument, buf: AnalyzeArgument) -> AnalyzeResult:
        parse(text.value)
        schema = T.StructType().add("trace_id", T.StringType()).add("begin_id", T.LongType()).add("end_id", T.LongType()).add("score", T.DoubleType())
        return AnalyzeResult(schema, partitionBy=[PartitioningColumn("trace_id")], orderBy=[OrderingColumn("sample_id")])

    def __init__(self) -> None:
        self.rows: list[tuple] = []
        self.trace = self.text = self.buf = None

    def eval(self, row: Row, text: str, buf: int) -> None:
        self.trace, self.text, self.buf = row["trace_id"], text, buf
        self.rows.append((row["sample_id"], row["symbol"], row["similarity"]))

    def terminate(self) -> Iterator[tuple]:
        if not self.rows:
            return
        names = sorted({r[1] for r in self.rows} | _names(parse(self.text)))
        found = Matcher(Signature("s", {n: {} for n in names}, self.text), self.buf)([r[1] for r in self.rows])
        for b, e in found:
            part = [r[2] for r in self.rows[b : e + 1]]
            yield str(self.trace), self.rows[b][0], self.rows[e][0], float(sum(part) / len(part))


def _names(node) -> set[str]:
    return {node.name} if node.kind == "sym" else set().union(*(_names(p) for p in node.parts))


class StateRuns:
    """state_runs(TABLE(t)): runs of a table (trace_id, sample_id, state)."""

    @staticmethod
    def analyze(table: AnalyzeArgument) -> AnalyzeResult:
        schema = T.StructType().add("trace_id", T.StringType()).add("state", T.StringType()).add("start", T.LongType()).add("len", T.LongType()).add("bucket", T.LongType())
        return AnalyzeResult(schema, partitionBy=[PartitioningColumn("trace_id")], orderBy=[OrderingColumn("sample_id")])

    def __init__(self) -> None:
        self.open: list | None = None

    def eval(self, row: Row) -> Iterator[tuple]:
        key = (str(row["trace_id"]), str(row["state"]))
        if self.open and (self.open[0], self.open[1]) == key:
            self.open[3] += 1
            return
        if self.open:
            yield (*self.open, bucket_of(self.open[3]))
        self.open = [*key, row["sample_id"], 1]

    def terminate(self) -> Iterator[tuple]:
        if self.open:
            yield (*self.open, bucket_of(self.open[3]))


def register(spark: SparkSession) -> None:
    spark.udtf.register("score_signature", F.udtf(ScoreSignature))
    spark.udtf.register("state_runs", F.udtf(StateRuns))

    @F.pandas_udf("bigint")
    def power_bucket(n: pd.Series) -> pd.Series:
        return n.map(bucket_of)

    @F.pandas_udf("double")
    def axis_log_density(x: pd.Series, mean: pd.Series, variance: pd.Series) -> pd.Series:
        return -0.5 * ((x - mean) ** 2 / variance + (2 * math.pi * variance).map(math.log))

    spark.udf.register("power_bucket", power_bucket)
    spark.udf.register("axis_log_density", axis_log_density)
