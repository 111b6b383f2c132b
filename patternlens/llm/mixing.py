"""Mixing sources to target weights with an exact splitting tree.

Every source is dealt into blocks of documents by a hash. Its target (a number of words) becomes whole passes over all its
blocks plus a rest of blocks drawn in a permuted order; the block that the target falls into is taken in part. The block copies
are then shared among output shards by a binary tree: at each node the copies of every source go left or right by a multivariate
hypergeometric draw, so the quotas of a node's children add up exactly to its own. A shard owns a range of each source's
permuted copies, disjoint from all other ranges, and its rows are put in a hashed order of their own.

All of it is DataFrame code. Scale: documents are read once for their sizes; the report shuffles a few numbers a copy and no text; per-block rows number 65,536
and a few a source at most (beyond a billion words blocks grow with the input), so they are broadcast under a fixed bound. A block that a target falls into is itself cut into parts of about least_block_words
words, by the same rule, and only the part that the rest falls into is looked through document by document. A shard's rows are shuffled in pieces of about PIECE_WORDS words, whatever the blocks' size. The hot source is
spread over its blocks. The tree's draws cost one step a block copy and level.

Defined cases: null text has size 0 and is never taken; sources go by code point with null last; a source of size 0 has target
0; repeated rows are taken alike; an empty table gives an empty result; other columns pass through `mixed`.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from patternlens.llm.common import documents, written

WORDS = "[^\\x20\\x09-\\x0D]+"
#: A document is used at most so many times.
MOST_PASSES = 3
#: Blocks that a mix is cut into, at most (and one more a source).
MOST_BLOCKS = 1 << 16
#: Block copies of a shard, about; and words of the pieces that a shard's rows are shuffled in, so that no task gathers a shard.
SHARD_COPIES, PIECE_WORDS = 64, 1 << 18


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORDS)), F.lit(0)).cast("long")


def source_targets(sizes: DataFrame, passes: int = MOST_PASSES) -> DataFrame:
    """source, source_size, weight, target: weights 1, 2, 3, repeating; what a source can't give is shared by weight among the others.

    Filling by weight up to limits has a closed form: with the sources in the order of limit / weight, those up to some place
    are full and the others stand at one level. One row a source goes through the window.
    """
    s = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    by = W.orderBy(F.col("source").asc_nulls_last())
    s = s.withColumn("weight", (F.pmod(F.row_number().over(by) - 1, F.lit(3)) + 1).cast("double"))
    s = s.withColumn("cap", F.col("source_size").cast("double") * passes).withColumn("ratio", F.col("cap") / F.col("weight"))
    order = W.orderBy("ratio", F.col("source").asc_nulls_last())
    everyone = W.partitionBy(F.lit(1))
    s = s.withColumn("before", F.coalesce(F.sum("cap").over(order.rowsBetween(W.unboundedPreceding, -1)), F.lit(0.0)))
    s = s.withColumn("left_w", F.sum("weight").over(order.rowsBetween(0, W.unboundedFollowing)))
    s = s.withColumn("level", (F.sum("source_size").over(everyone) - F.col("before")) / F.col("left_w"))
    s = s.withColumn("final", F.min(F.when(F.col("ratio") > F.col("level"), F.struct(F.col("ratio"), F.col("level")))).over(everyone)["level"])
    return s.select("source", "source_size", "weight", F.when(F.col("final").isNull() | (F.col("ratio") <= F.col("final")), F.col("cap")).otherwise(F.col("weight") * F.col("final")).alias("target"))


def _block_of(doc_id: Column, n_blocks: Column, seed: int) -> Column:
    return F.pmod(F.xxhash64(F.lit(seed), F.lit("block"), doc_id), n_blocks)


class Mix:
    """The plan of a mix: small tables by source and by block, to be joined to the documents."""

    def __init__(self, docs: DataFrame, seed: int = 7, least_block_words: int = 16_384, passes: int = MOST_PASSES, most_blocks: int = MOST_BLOCKS):
        self.seed, self.passes = seed, passes
        self.sizes = written(docs.select("doc_id", "source", word_count(F.col("text")).alias("size"), F.monotonically_increasing_id().alias("row_no")), "mix-sizes")
        self.sources = written(source_targets(self.sizes, passes), "mix-sources")
        total = self.sources.agg(F.sum("source_size")).first()[0] or 0
        self.block_words = max(least_block_words, total / most_blocks)
        self.n_parts = math.ceil(self.block_words / least_block_words)
        self.n_pieces = math.ceil(SHARD_COPIES * self.block_words / PIECE_WORDS)
        s = self.sources.where("source_size > 0")
        s = s.withColumn("n_blocks", F.ceil(F.col("source_size") / F.lit(float(self.block_words))))
        s = s.withColumn("whole", F.least(F.lit(passes), F.floor(F.col("target") / F.col("source_size"))).cast("int"))
        self.s = s.withColumn("rest", F.when(F.col("whole") >= passes, F.lit(0.0)).otherwise(F.col("target") - F.col("whole") * F.col("source_size")))
        placed = self._placed(self.sizes.where("size > 0"))
        blocks = placed.groupBy("source", "block").agg(F.sum("size").alias("words"), F.first("whole").alias("whole"), F.first("rest").alias("rest"))
        drawn = W.partitionBy("source").orderBy(F.xxhash64(F.lit(seed), F.lit("draw"), "source", "block"), "block")
        blocks = blocks.withColumn("upto", F.sum("words").over(drawn.rowsBetween(W.unboundedPreceding, 0)))
        blocks = blocks.withColumn("extra", F.when(F.col("upto") <= F.col("rest"), F.lit(1)).when(F.col("upto") - F.col("words") < F.col("rest"), F.lit(2)).otherwise(F.lit(0)))
        blocks = blocks.withColumn("need", F.when(F.col("extra") == 2, F.col("rest") - (F.col("upto") - F.col("words"))))
        self.blocks = written(blocks.select("source", "block", "words", "whole", "extra", "need"), "mix-blocks")
        self.parts, self.last = self._cut()

    def _placed(self, rows: DataFrame) -> DataFrame:
        s = self.s.select(F.col("source").alias("_s"), "n_blocks", "whole", "rest")
        return rows.join(F.broadcast(s), F.col("source").eqNullSafe(F.col("_s"))).withColumn("block", _block_of(F.col("doc_id"), F.col("n_blocks"), self.seed))

    def _part_of(self, doc_id: Column) -> Column:
        return F.pmod(F.xxhash64(F.lit(self.seed), F.lit("part"), doc_id), F.lit(self.n_parts))

    def _cut(self) -> tuple[DataFrame, DataFrame]:
        """Of the block that a target falls into, the parts that are taken (`_whole_part`) or fall short, and the documents of the latter that fit, longest first: what is missing then is less than the
        shortest one left out."""
        cut = self.blocks.where("extra = 2").select(F.col("source").alias("_cs"), F.col("block").alias("_cb"), "need")
        placed = self._placed(self.sizes.where("size > 0"))
        inside = placed.join(F.broadcast(cut), F.col("source").eqNullSafe(F.col("_cs")) & (F.col("block") == F.col("_cb")))
        inside = inside.select("_cs", "need", "size", "doc_id", self._part_of(F.col("doc_id")).alias("_cp"))
        parts = inside.groupBy("_cs", "_cp").agg(F.sum("size").alias("words"), F.first("need").alias("need"))
        order = W.partitionBy("_cs").orderBy(F.xxhash64(F.lit(self.seed), F.lit("draw part"), "_cs", "_cp"), "_cp")
        parts = parts.withColumn("upto", F.sum("words").over(order.rowsBetween(W.unboundedPreceding, 0))).where(F.col("upto") - F.col("words") < F.col("need"))
        parts = written(parts.select("_cs", "_cp", (F.col("upto") <= F.col("need")).alias("_whole_part"), (F.col("need") - F.col("upto") + F.col("words")).alias("_left")), "mix-parts")
        short = parts.where("not _whole_part").select(F.col("_cs").alias("_ls"), F.col("_cp").alias("_lp"), "_left")
        rows = inside.join(F.broadcast(short), F.col("_cs").eqNullSafe(F.col("_ls")) & (F.col("_cp") == F.col("_lp")))
        # a part has about least_block_words words, so the list is bounded by that parameter
        lists = rows.groupBy("_cs").agg(F.first("_left").alias("need"), F.sort_array(F.collect_list(F.struct("size", "doc_id")), asc=False).alias("ds"))
        state = F.struct(F.col("need").alias("left"), F.array().cast("array<bigint>").alias("got"))
        picked = F.aggregate("ds", state, lambda a, d: F.when(d["size"] <= a["left"], F.struct((a["left"] - d["size"]).alias("left"), F.array_append(a["got"], d["doc_id"]).alias("got"))).otherwise(a))
        return parts.drop("_left"), written(lists.select(F.col("_cs").alias("_ds"), F.explode(F.array_distinct(picked["got"])).alias("_dd")), "mix-last")

    def counted(self, rows: DataFrame) -> DataFrame:
        """rows (doc_id, source, ...) with block and times, the number of times the mix takes the row (0 for an empty text)."""
        b = self.blocks.select(F.col("source").alias("_bs"), F.col("block").alias("_bb"), F.col("whole").alias("_whole"), F.col("extra").alias("_extra"))
        n = self.s.select(F.col("source").alias("_s"), F.col("n_blocks").alias("_n"))
        last = self.last.withColumn("_taken", F.lit(True))
        out = rows.join(F.broadcast(n), F.col("source").eqNullSafe(F.col("_s")), "left").withColumn("block", _block_of(F.col("doc_id"), F.col("_n"), self.seed))
        out = out.join(F.broadcast(b), F.col("source").eqNullSafe(F.col("_bs")) & (F.col("block") == F.col("_bb")), "left")
        out = out.join(F.broadcast(self.parts), F.col("source").eqNullSafe(F.col("_cs")) & (self._part_of(F.col("doc_id")) == F.col("_cp")) & (F.col("_extra") == 2), "left")
        out = out.join(F.broadcast(last), F.col("source").eqNullSafe(F.col("_ds")) & (F.col("doc_id") == F.col("_dd")) & ~F.col("_whole_part"), "left")
        more = (F.col("_extra") == 1) | (F.col("_extra") == 2) & (F.coalesce("_whole_part", F.lit(False)) | F.coalesce("_taken", F.lit(False)))
        times = F.coalesce(F.col("_whole"), F.lit(0)) + F.when(more, 1).otherwise(0)
        return out.withColumn("times", times.cast("int")).drop("_s", "_n", "_bs", "_bb", "_whole", "_extra", "_cs", "_cp", "_whole_part", "_ds", "_dd", "_taken")

    def shares(self, shards_log2: int | None = None) -> DataFrame:
        """shard, source, first, last: which of the source's permuted block copies the shard owns (numbered from 0, last not included)."""
        copies = F.col("whole") + (F.col("extra") > 0).cast("int")
        per = self.blocks.groupBy("source").agg(F.sum(copies).alias("copies"))
        total = per.agg(F.sum("copies")).first()[0] or 0
        depth = shards_log2 if shards_log2 is not None else max(0, math.ceil(math.log2(max(1, total / SHARD_COPIES))))
        self.shards = 1 << depth
        nodes = per.groupBy().agg(F.sort_array(F.collect_list(F.struct(F.col("source").isNull().alias("last"), F.coalesce("source", F.lit("")).alias("source"), "copies"))).alias("q"))
        nodes = nodes.select(F.lit(0).cast("long").alias("node"), F.transform("q", lambda x: x["copies"]).alias("k"), F.transform("q", lambda x: F.struct(x["last"], x["source"])).alias("who"))
        for level in range(depth):
            nodes = self._split(nodes, level)
        out = nodes.select("node", "who", F.posexplode("k").alias("i", "copies")).select(F.col("node").alias("shard"), F.col("who")[F.col("i")].alias("w"), "copies")
        out = out.select("shard", F.when(~F.col("w.last"), F.col("w.source")).alias("source"), "copies")
        last = F.sum("copies").over(W.partitionBy("source").orderBy("shard").rowsBetween(W.unboundedPreceding, 0))
        return out.withColumn("last", last).select("shard", "source", (F.col("last") - F.col("copies")).alias("first"), "last").where("last > first")

    def _split(self, nodes: DataFrame, level: int) -> DataFrame:
        """Each node's copies, dealt to two children: half of the places (rounded down) are on the left, and a copy takes one of them with the chance of the places left over the copies left."""
        total = F.aggregate("k", F.lit(0).cast("long"), lambda a, x: a + x)
        seed, node = self.seed, F.col("node")

        def source(a: Column, k: Column, i: Column) -> Column:
            def one(b: Column, j: Column) -> Column:
                u = (F.pmod(F.xxhash64(F.lit(seed), F.lit(level), node, i, j), F.lit(1 << 53)).cast("double")) / float(1 << 53)
                goes = (u * b["n"] < b["p"]).cast("long")
                return F.struct((b["n"] - 1).alias("n"), (b["p"] - goes).alias("p"), (b["got"] + goes).alias("got"))

            b = F.aggregate(F.when(k > 0, F.sequence(F.lit(1).cast("long"), k)).otherwise(F.array().cast("array<bigint>")), F.struct(a["n"].alias("n"), a["p"].alias("p"), F.lit(0).cast("long").alias("got")), one)
            return F.struct(b["n"].alias("n"), b["p"].alias("p"), F.array_append(a["out"], b["got"]).alias("out"))

        start = F.struct(total.alias("n"), F.floor(total / 2).alias("p"), F.array().cast("array<bigint>").alias("out"))
        dealt = F.aggregate(F.arrays_zip("k", F.sequence(F.lit(1), F.size("k")).alias("i")), start, lambda a, x: source(a, x["k"], x["i"]))
        two = nodes.withColumn("left", dealt["out"]).withColumn("right", F.zip_with("k", "left", lambda x, y: x - y))
        sides = two.select("who", F.explode(F.array(F.struct((node * 2).alias("node"), F.col("left").alias("k")), F.struct((node * 2 + 1).alias("node"), F.col("right").alias("k")))).alias("c"))
        return sides.select(F.col("c.node").alias("node"), F.col("c.k").alias("k"), "who")

    def placed_copies(self, shards_log2: int | None = None) -> DataFrame:
        """source, block, copy, shard: every block copy once, on the shard whose range its permuted number falls into."""
        shares = written(self.shares(shards_log2), "mix-shares")
        copies = self.blocks.withColumn("_c", F.col("whole") + (F.col("extra") > 0).cast("int")).where("_c > 0")
        copies = copies.select("source", "block", F.explode(F.sequence(F.lit(1), F.col("_c"))).alias("copy"))
        order = W.partitionBy("source").orderBy(F.xxhash64(F.lit(self.seed), F.lit("permute"), "source", "block", "copy"), "block", "copy")
        copies = copies.withColumn("_rank", (F.row_number().over(order) - 1).cast("long"))
        s = shares.select("shard", F.col("source").alias("_s"), "first", "last")
        return copies.join(F.broadcast(s), F.col("source").eqNullSafe(F.col("_s")) & (F.col("_rank") >= F.col("first")) & (F.col("_rank") < F.col("last"))).select("source", "block", "copy", "shard")

    def dealt(self, rows: DataFrame, shards_log2: int | None = None) -> DataFrame:
        """A row for each copy of the rows (doc_id, source, ..., none with an empty text) on the shard that owns it: with `_copy` and `mix_shard`, and `_piece` and `_at` that order a shard's rows."""
        where = self.placed_copies(shards_log2).select(F.col("source").alias("_ps"), F.col("block").alias("_pb"), F.col("copy").alias("_copy"), F.col("shard").alias("mix_shard"))
        where = written(where, "mix-places")
        out = self.counted(rows).where("times > 0")
        out = out.join(F.broadcast(where), F.col("source").eqNullSafe(F.col("_ps")) & (F.col("block") == F.col("_pb")) & (F.col("_copy") <= F.col("times"))).drop("_ps", "_pb")
        out = out.withColumn("_at", F.xxhash64(F.lit(self.seed), F.lit("shuffle"), "doc_id", "_copy"))
        return out.withColumn("_piece", F.pmod(F.col("_at"), F.lit(self.n_pieces)).cast("int"))


def mixed(docs: DataFrame, seed: int = 7, shards_log2: int | None = None) -> DataFrame:
    """docs as the mix takes them: a row as often as it is taken (three times at most), in shards, each in a hashed order of its own.

    The columns are those of docs, and `mix_shard` (which replaces one of that name). Rows of a shard are in a few pieces, each in one partition and in hashed order."""
    mix = Mix(docs, seed)
    own = [F.col(f"`{c}`") for c in docs.columns if c != "mix_shard"]
    rows = docs.select(F.struct(*own).alias("_row"), "doc_id", "source", word_count(F.col("text")).alias("_size"))
    rows = mix.dealt(rows.where("_size > 0"), shards_log2)
    rows = rows.repartition(F.col("mix_shard"), F.col("_piece")).sortWithinPartitions("mix_shard", "_at")
    return rows.select("_row.*", "mix_shard")


def mix_report(docs: DataFrame, seed: int = 7, shards_log2: int | None = None) -> DataFrame:
    """doc_id, size, source_size, target, taken, shards, pieces, places: one row per document.

    The last three have an element for each copy that the splitting tree deals out: its shard, the piece of the shard and the place in the piece's hashed order. taken is counted from them."""
    mix = Mix(docs, seed)
    copies = mix.dealt(mix.sizes.where("size > 0"), shards_log2)
    order = W.partitionBy("mix_shard", "_piece").orderBy("_at", "row_no", "_copy")
    copies = copies.select("row_no", "_copy", "mix_shard", "_piece", (F.row_number().over(order) - 1).alias("_place"))
    # a document has as many copies as there are passes at most
    copies = copies.groupBy("row_no").agg(F.sort_array(F.collect_list(F.struct("_copy", "mix_shard", "_piece", "_place"))).alias("_c"))
    s = mix.sources.select(F.col("source").alias("_s"), "source_size", "target")
    out = mix.sizes.join(F.broadcast(s), F.col("source").eqNullSafe(F.col("_s"))).join(copies, "row_no", "left")
    out = out.withColumn("_c", F.coalesce("_c", F.array().cast(copies.schema["_c"].dataType)))
    own = [F.col(f"_c.{c}").alias(name) for c, name in (("mix_shard", "shards"), ("_piece", "pieces"), ("_place", "places"))]
    return out.select("doc_id", "size", "source_size", "target", (F.col("size") * F.size("_c")).alias("taken"), *own)


def op3_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix_report(documents(spark, sf_dir))


def mix_targets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, size, source_size, target (to four places): what a mix aims at, before any block is drawn."""
    docs = documents(spark, sf_dir)
    sizes = docs.select("doc_id", "source", word_count(F.col("text")).alias("size"))
    s = source_targets(sizes).select(F.col("source").alias("_s"), "source_size", F.round("target", 4).alias("target"))
    return sizes.join(F.broadcast(s), F.col("source").eqNullSafe(F.col("_s"))).select("doc_id", "size", "source_size", "target")


#: Of the levels at which some sources may be full, the one at which all targets add up to all sizes.
MIX_TARGETS_SQL = """
WITH z AS (SELECT doc_id, source, CASE WHEN text IS NULL THEN 0 ELSE len(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+')) END AS size FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM z GROUP BY source),
w AS (SELECT *, (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1 AS weight, CAST(3 * source_size AS DOUBLE) AS cap FROM s),
t AS (SELECT CAST(sum(source_size) AS DOUBLE) AS total FROM s),
c AS (SELECT (total - coalesce((SELECT sum(cap) FROM w b WHERE b.cap / b.weight < a.cap / a.weight), 0)) / (SELECT sum(weight) FROM w b WHERE b.cap / b.weight >= a.cap / a.weight) AS level FROM w a, t),
f AS (SELECT level, abs(sum(least(cap, weight * level)) - max(total)) AS off FROM c, w, t GROUP BY level),
l AS (SELECT level FROM f ORDER BY off, level LIMIT 1)
SELECT doc_id, CAST(size AS BIGINT) AS size, source_size, round(least(cap, weight * level), 4) AS target FROM z JOIN w ON z.source IS NOT DISTINCT FROM w.source, l
"""
