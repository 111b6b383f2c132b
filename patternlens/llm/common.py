"""Helpers that the corpus operators share: tables, written intermediates, skew-safe joins, byte-level words."""

from __future__ import annotations

import os
import uuid
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A key with at least this share of all rows counts as hot. At most 1 / HOT_SHARE keys can be hot, so a table of hot keys is small enough to broadcast at any input size.
HOT_SHARE = 1 / 2000


#: Keys of repeated rows that are broadcast, at most.
MOST_REPEATED = 200_000


#: Rows of text in an Arrow batch, at most: a batch is held in memory several times over on its way to Python and back.
BATCH_ROWS = 1000


def small_batches(spark: SparkSession) -> None:
    """Hand rows to Python in batches of BATCH_ROWS at most (a setting that a session may change at any time)."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(key)) <= BATCH_ROWS:
        spark.conf.set(key, str(BATCH_ROWS))


def lean(run):
    """A function for mapInArrow that gives the memory its task no longer needs back to the system, since the worker lives on."""

    def wrapped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for i, out in enumerate(run(batches)):
            yield out
            if i % 64 == 63:
                _give_back()
        _give_back()

    return wrapped


def _give_back() -> None:
    import ctypes

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # not every C library has it
        pass


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    small_batches(spark)
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir. Only where driver and executors are one process may it be unset."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if named:
        return named
    master = spark.sparkContext.master
    if master != "local" and not master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    return "file:///tmp/checkpoints/patternlens"


def written(df: DataFrame, name: str, partition_by: list[str] | None = None) -> DataFrame:
    """Write df once to the shared folder and read it back: lineage ends here, and lost executors lose nothing."""
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}"
    out = df.write
    if partition_by:
        out = out.partitionBy(*partition_by)
    free = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"  # the shuffle files go with the job, not when the driver happens to collect its garbage
    before = spark.conf.get(free, None)
    spark.conf.set(free, "true")
    try:
        out.parquet(path)
    finally:
        spark.conf.unset(free) if before is None else spark.conf.set(free, before)
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(target)
    return spark.read.schema(df.schema).parquet(path)


def join_spread(left: DataFrame, right: DataFrame, keys: list[str], weight: str, total: int, spread: Column) -> DataFrame:
    """Inner join where right has one row per key and `weight` says how many left rows carry the key.

    Hot keys (HOT_SHARE of `total` and more, so at most 1 / HOT_SHARE of them) are broadcast; their left rows then take part in
    the shuffled join under a key of their own, dealt by `spread`, and so never meet in one task. Keys must not be null.
    """
    values = [c for c in right.columns if c not in keys and c != weight]
    limit = max(2.0, total * HOT_SHARE)
    hot = right.where(F.col(weight) >= limit).select(*[F.col(k).alias(f"_h_{k}") for k in keys], *[F.col(v).alias(f"_h_{v}") for v in values], F.lit(True).alias("_hot"))
    cold = right.where(F.col(weight) < limit).select(*[F.col(k).alias(f"_c_{k}") for k in keys], *[F.col(v).alias(f"_c_{v}") for v in values], F.lit(0).cast("long").alias("_c_spread"))
    out = left.join(F.broadcast(hot), [F.col(k) == F.col(f"_h_{k}") for k in keys], "left")
    out = out.withColumn("_spread", F.when(F.col("_hot"), F.greatest(F.lit(1).cast("long"), F.abs(F.xxhash64(spread)) % 1_000_003)).otherwise(F.lit(0).cast("long")))
    # every key of a hot row is replaced, so that no choice of partitioning by a part of the keys brings its rows together
    own = {k: F.when(F.col("_hot"), F.col("_spread").cast(left.schema[k].dataType)).otherwise(F.col(k)) for k in keys}
    on = [F.col("_spread") == F.col("_c_spread")] + [own[k] == F.col(f"_c_{k}") for k in keys]
    out = out.join(cold, on, "left")
    out = out.where(F.col("_hot").isNotNull() | F.col("_c_spread").isNotNull())
    return out.select(*left.columns, *[F.when(F.col("_hot"), F.col(f"_h_{v}")).otherwise(F.col(f"_c_{v}")).alias(v) for v in values])


def join_split(left: DataFrame, right: DataFrame, keys: list[str], weight: str, total: int) -> DataFrame:
    """The same join in two parts: the hot keys' rows by broadcast, the others by shuffle. For a left side that is cheap to read twice.

    Which keys are hot comes to the driver as hashes, 1 / HOT_SHARE of them at most; a key that shares a hash with one goes with it."""
    right = written(right, "weighted")
    hashed = F.xxhash64(*keys)
    hot = [r[0] for r in right.where(F.col(weight) >= max(2.0, total * HOT_SHARE)).select(hashed).collect()]
    right = right.drop(weight)
    if not hot:
        return left.join(right, keys).select(*left.columns, *[c for c in right.columns if c not in keys])
    some = hashed.isin(hot)
    parts = [left.where(some).join(F.broadcast(right.where(some)), keys), left.where(~some).join(right.where(~some), keys)]
    return reduce(DataFrame.unionByName, parts).select(*left.columns, *[c for c in right.columns if c not in keys])


def without(docs: DataFrame, gone: DataFrame, on: dict[str, Column], small: bool = False) -> DataFrame:
    """docs less the rows whose values of the expressions in `on` are equal (null to null) to a row's of gone in the columns they are named by.
    The columns of docs pass whatever their names are."""
    d = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"), *[e.alias(f"_on{i}") for i, e in enumerate(on.values())])
    g = gone.select(*[F.col(c).alias(f"_gone{i}") for i, c in enumerate(on)])
    same = reduce(lambda a, b: a & b, [F.col(f"_on{i}").eqNullSafe(F.col(f"_gone{i}")) for i in range(len(on))])
    return d.join(F.broadcast(g) if small else g.hint("merge"), same, "left_anti").select("_row.*")  # by shuffle at any size, so that its cost grows with the input


def once(docs: DataFrame, gone: DataFrame, repeated: DataFrame, on: dict[str, Column]) -> DataFrame:
    """docs without the rows of gone, and with one row for each of repeated (both by the values of `on`, as in `without`; not null but for doc_id), the one whose text is the smallest.
    Rows are merged in the task that reads them, so no task gathers a key's rows; without repeated rows it is one anti-join."""
    repeated = written(repeated, "repeated")
    n = repeated.count()
    if not n:
        return without(docs, gone, on)
    rest = without(docs, gone.unionByName(repeated), on)
    d = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"), F.coalesce("text", F.lit("")).alias("_text"), *[e.alias(f"_on{i}") for i, e in enumerate(on.values())])
    g = repeated.select(*[F.col(c).alias(f"_rep{i}") for i, c in enumerate(on)])
    same = reduce(lambda a, b: a & b, [F.col(f"_on{i}").eqNullSafe(F.col(f"_rep{i}")) for i in range(len(on))])
    some = d.join(F.broadcast(g) if n <= MOST_REPEATED else g, same, "left_semi")
    one = some.groupBy(*[f"_on{i}" for i in range(len(on))]).agg(F.min_by("_row", "_text").alias("_row"))
    return rest.unionByName(one.select("_row.*"))


def bounded_sample(df: DataFrame, key: str, bound: int, seed: int = 11) -> DataFrame:
    """About `bound` rows at most, chosen by a hash of the key: the same rows whatever the partitions."""
    n = df.count()
    share = min(1.0, 0.95 * bound / max(n, 1))
    return df if share >= 1.0 else df.where(F.pmod(F.xxhash64(F.lit(seed), F.col(key)), F.lit(1_000_000)) < int(share * 1_000_000))


# --- bytes and words of an Arrow batch -------------------------------------------------------------------------------------


def utf8_of(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a string column, joined, and the offsets of its rows (n + 1). Null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_string())
    if column.null_count:
        column = column.fill_null("")
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, np.uint8)[at[0] : at[-1]] if data is not None and len(column) else np.zeros(0, np.uint8)
    return raw, at - at[0]


def pieces(column: pa.Array, most: int = 500_000) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Runs of rows with about `most` bytes each (one row at least): first row, end row, bytes, offsets."""
    raw, at = utf8_of(column)
    first, n = 0, len(at) - 1
    while first < n:
        end = int(np.searchsorted(at, at[first] + most, "right")) - 1
        end = min(n, max(first + 1, end))
        yield first, end, raw[at[first] : at[end]], at[first : end + 1] - at[first]
        first = end


_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_BASE = np.uint64(0x9E3779B97F4A7C15)
_powers = np.ones(64, np.uint64)


def mix64(x: np.ndarray) -> np.ndarray:
    """Finaliser of splitmix64."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def _power_table(n: int) -> np.ndarray:
    global _powers
    if n > len(_powers):
        size = 1 << int(n - 1).bit_length()
        table = np.full(size, _BASE, np.uint64)
        table[0] = 1
        _powers = np.multiply.accumulate(table)
    return _powers


def word_hashes(raw: np.ndarray, at: np.ndarray, lower: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of the words (runs of bytes other than ASCII white space) and, for each row, where its words begin (n + 1).

    lower: A-Z count as a-z. Two words have one hash if they are equal, and by chance with probability 2^-64.
    """
    n = len(at) - 1
    if not len(raw):
        return np.zeros(0, np.uint64), np.zeros(n + 1, np.int64)
    inside = ~_SPACE[raw]
    begins = inside.copy()
    begins[1:] &= ~inside[:-1]
    heads = at[:-1][(at[:-1] < at[1:])]
    begins[heads] = inside[heads]  # a word ends with its row
    starts = np.flatnonzero(begins)
    if not len(starts):
        return np.zeros(0, np.uint64), np.zeros(n + 1, np.int64)
    where = np.flatnonzero(inside)
    first = np.searchsorted(where, starts)
    lengths = np.diff(np.append(first, len(where)))
    values = (_LOWER[raw] if lower else raw)[where].astype(np.uint64) + np.uint64(1)
    inword = np.arange(len(where)) - np.repeat(first, lengths)
    values *= _power_table(int(lengths.max()) + 1)[inword]
    hashes = np.add.reduceat(values, first) ^ lengths.astype(np.uint64) << np.uint64(48)
    return mix64(hashes), np.searchsorted(starts, at)


# --- tables of fixed size that are summed over all rows --------------------------------------------------------------------


def sum_tables(parts: DataFrame, slices: int) -> DataFrame:
    """Sum numpy slices: rows (slice int, data binary: zlib of float64) to one row a slice. Memory: the slices of one task, whatever the rows."""
    import zlib

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for b in batches:
            for k, data in zip(b.column("slice").to_pylist(), b.column("data"), strict=True):
                x = np.frombuffer(zlib.decompress(data.as_py()), np.float64)
                if k in sums:
                    sums[k] += x
                else:
                    sums[k] = x.copy()
        if sums:
            yield pa.record_batch({"slice": pa.array(list(sums), pa.int32()), "data": pa.array([zlib.compress(x.tobytes(), 1) for x in sums.values()], pa.binary())})

    return parts.repartition(min(slices, 64), "slice").mapInArrow(lean(add), "slice int, data binary")


def table_slices(table: np.ndarray, slices: int) -> pa.RecordBatch:
    """Rows (slice, data) of a table whose length is a multiple of slices; slices of zeros are left out."""
    import zlib

    rows = [(k, x) for k, x in enumerate(table.reshape(slices, -1)) if x.any()]
    return pa.record_batch({"slice": pa.array([k for k, _ in rows], pa.int32()), "data": pa.array([zlib.compress(np.ascontiguousarray(x, np.float64).tobytes(), 1) for _, x in rows], pa.binary())})


def gathered(sums: DataFrame, size: int, slices: int) -> np.ndarray:
    """The summed table on the driver; its size is fixed by a parameter, not by the input."""
    import zlib

    out = np.zeros((slices, size // slices))
    for r in sums.collect():
        out[r["slice"]] = np.frombuffer(zlib.decompress(r["data"]), np.float64)
    return out.ravel()


def tokenizer_file(name: str = "byte_bpe_50k.json") -> str:
    """Where a public vocabulary file is; a parameter of the operators, so any other path will do."""
    from patternlens import _tokenizer_assets

    return _tokenizer_assets.path(name)


def default_tokenizer() -> str:
    return os.environ.get("PATTERNLENS_TOKENIZER") or tokenizer_file()
