"""Exact dedup by deterministic block naming.

A text is cut into blocks of a fixed number of characters. The distinct blocks are sorted and numbered; then adjacent pairs of
numbers are sorted and numbered in turn, until one number is left of each text. Numbers stand for strings one to one at every
level, so two texts get the same identity exactly if they are equal: no hash decides that.

Scale: a level shuffles the distinct strings (or pairs) once to number them and the rows once to take the numbers up; the rows
halve from level to level. A block that a large part of all texts share is numbered once per map task (partial aggregation) and
handed back by broadcast (at most 2,000 such blocks can exist), so no task gathers them. Every level is written to the shared
folder, since it is read again and must not change.

Defined cases: null text counts as empty; a null doc_id is a document of its own name, smaller than any other; of rows that repeat
doc_id and text, or share a null doc_id, each is counted and one can stay; rows of one doc_id are told apart by a 64-bit hash of their text; an empty table gives an empty result; other columns pass through
`keep_last` and are not looked at.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from patternlens.llm.common import documents, join_spread, once, written

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def normalised(text: Column) -> Column:
    """Null as empty, A-Z as a-z, all else as it is. Pure ASCII takes the fast way."""
    t = F.coalesce(text, F.lit(""))
    return F.when(F.octet_length(t) == F.char_length(t), F.lower(t)).otherwise(F.translate(t, UPPER, LOWER))


def _numbered(rows: DataFrame, cols: list[str], total: int, owner: list[str]) -> DataFrame:
    """rows with `name`, an integer that stands for the values of cols (not null) one to one."""
    names = rows.groupBy(*cols).agg(F.count("*").alias("_n")).sortWithinPartitions(*cols).withColumn("name", F.monotonically_increasing_id())
    # hot names are taken from another reading of the same shuffle, so they are kept apart from the others by their sign
    limit = max(2.0, total / 2000)
    names = names.withColumn("name", F.when(F.col("_n") >= limit, -1 - F.col("name")).otherwise(F.col("name")))
    return join_spread(rows, names, cols, "_n", total, F.struct(*owner))


def identities(docs: DataFrame, block_chars: int = 2048) -> DataFrame:
    """One row (doc_id, tag, level, name) for each distinct (doc_id, text); (level, name) is the identity of the text.

    tag tells rows apart that share a doc_id but not a text."""
    norm = normalised(F.col("text"))
    size = docs.select(F.ceil(F.greatest(F.lit(1), F.char_length(F.col("text"))) / F.lit(block_chars)).alias("b")).agg(F.sum("b").alias("rows"), F.max("b").alias("most")).first()
    total, most = int(size["rows"] or 0), int(size["most"] or 1)
    base = docs.select("doc_id", norm.alias("t")).select("doc_id", F.xxhash64("t").alias("tag"), F.when(F.col("t") == "", F.array(F.lit(""))).otherwise(F.regexp_extract_all("t", F.lit(f"(?s).{{1,{block_chars}}}"), F.lit(0))).alias("bs"))
    rows = base.select("doc_id", "tag", F.size("bs").cast("long").alias("n"), F.posexplode("bs").alias("pos", "block"))
    rows = _numbered(rows, ["block"], total, ["doc_id", "tag", "pos"]).select("doc_id", "tag", "n", F.col("pos").cast("long").alias("pos"), "name")
    rows = written(rows, "blocks0")
    done, level = [], 0
    while True:
        done.append(rows.where("n = 1").select("doc_id", "tag", F.lit(level).alias("level"), "name").distinct())
        if most <= 1:
            break
        halves = rows.where("n > 1").groupBy("doc_id", "tag", "n", F.floor(F.col("pos") / 2).alias("pos")).agg(F.max(F.when(F.col("pos") % 2 == 0, F.col("name"))).alias("l"), F.max(F.when(F.col("pos") % 2 == 1, F.col("name"))).alias("r"), F.max(F.col("pos") % 2).alias("two"))
        halves = halves.select("doc_id", "tag", F.ceil(F.col("n") / 2).alias("n"), "pos", "l", F.coalesce("r", F.lit(0)).alias("r"), "two")
        total, most, level = -(-total // 2), -(-most // 2), level + 1
        rows = written(_numbered(halves, ["l", "r", "two"], total, ["doc_id", "tag", "pos"]).select("doc_id", "tag", "n", "pos", "name"), f"blocks{level}")
    return reduce(DataFrame.unionByName, done)


def exact_groups(docs: DataFrame, block_chars: int = 2048) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256: one row per row of docs. Of equal texts the largest doc_id stays."""
    ids = identities(docs, block_chars)
    norm = normalised(F.col("text"))
    own = docs.select(F.col("doc_id").alias("d"), F.xxhash64(norm).alias("g"), F.sha2(norm, 256).alias("text_sha256"))
    rows = own.join(ids, F.col("d").eqNullSafe(F.col("doc_id")) & (F.col("g") == F.col("tag"))).select("doc_id", "text_sha256", "level", "name")
    rows = written(rows.withColumn("_row", F.monotonically_increasing_id()), "identities")
    groups = rows.groupBy("level", "name").agg(F.max(F.struct("doc_id", "_row")).alias("_last"), F.count("*").alias("group_size"))
    groups = groups.select("level", "name", F.col("_last.doc_id").alias("keep_id"), F.col("_last._row").alias("_keep"), "group_size", F.col("group_size").alias("_n"))
    out = join_spread(rows, groups, ["level", "name"], "_n", rows.count(), F.col("doc_id"))
    return out.select("doc_id", "keep_id", "group_size", (F.col("_row") == F.col("_keep")).alias("kept"), "text_sha256")


def keep_last(docs: DataFrame, block_chars: int = 2048) -> DataFrame:
    """docs without the rows whose text a row with a larger doc_id has, and with one of the rows that repeat doc_id and text; all columns as they are."""
    groups = written(exact_groups(docs, block_chars).select("doc_id", "text_sha256", "kept"), "exact-kept")
    key = ["doc_id", "text_sha256"]
    keys = written(groups.groupBy(*key).agg(F.count("*").alias("_n"), F.max("kept").alias("kept")).where("_n > 1 or not kept"), "exact-keys")
    gone, repeated = keys.where("not kept").select(*key), keys.where("kept").select(*key)
    return once(docs, gone, repeated, {"doc_id": F.col("doc_id"), "text_sha256": F.sha2(normalised(F.col("text")), 256)})


def op9_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_groups(documents(spark, sf_dir))


OP9_SQL = """
WITH t AS (
  SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS body FROM documents
), g AS (
  SELECT body, max(doc_id) AS keep_id, count(*) AS group_size FROM t GROUP BY body
)
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, sha256(body) AS text_sha256 FROM t JOIN g USING (body)
"""
