"""Near-duplicate detection: improved consistent weighted sampling over TF-IDF shingles, banded, verified by weighted Jaccard similarity.

Words are runs of non-space bytes, A-Z as a-z; a shingle is five words in a row (a shorter text is one shingle). A shingle's
weight is tf * idf, with idf = 1 + ln(N / max(df, RARE * N)) / ln(1 / RARE), from 1 (in every text) to 2 (in one of a thousand texts or
fewer). All documents are counted in df and N, but those of a crowd of copies by a share each, so that a crowd counts about once:
otherwise what copies have in common would weigh little and their few differences much, the less alike the more there are. A document's share is
1 / c, where c is the largest count of its CROWD_BANDS buckets of plain min-hashes (CROWD_ROWS each) in a table of fixed size. Document frequencies are
counted in a hashed feature space of fixed size: all features together hold a constant share of RARE * N whatever N is, so chance
collisions stay under the limit below which df does not matter; so do those of the table of crowds.

Steps, each over all rows: (1) table of crowds, df table; (2) samples and band keys of each text, written; equal word sequences are one node;
(3) in each bucket every node is paired with its head, the node whose shingles are the most common ones, and the distinct pairs are verified;
(4) components; (5) the nodes of a bucket that are in another component than its head, its strays, are compared with about TRIES other nodes of the bucket
outside their own component each, ROUNDS times with components in between, so that a dense family grows together by few pairs; (6) those that are strays
still are compared with all nodes of the bucket outside their own component, unless a bound rules a link out, so no two classes have a link
in a common bucket although most pairs are never made (each pair in its first common bucket alone; a large bucket's comparisons are dealt over a square of tasks); (7) components again. The bound: with W the weight of a text's shingles and U that of those no other text in question has,
similarity is at most (Wx - Ux) / (Wx + Uy), since Ux and Uy are matched by nothing; and with the other shingles dealt into BINS bins by
hash, what two texts share is at most the sum of the smaller weights of their bins, which is hardly more than what they do share. So of
a family of copies with many edits each little more than the true links is compared.

Chance of a pair of similarity s to share a bucket: 1 - (1 - s^rows)^bands; with 10 bands of 4 rows 0.995 at 0.8 and 0.9999 at 0.9.

Scale: texts go to Python in Arrow batches, work in pieces of about 2 MB. Broadcast: the tables of crowds and df (8 and 4 MB, fixed) and, while under
a checked size, the ids of the nodes to verify; beyond it they are joined by shuffle. Links stay distributed.

Defined cases: null text counts as empty; texts without words are one class; a null doc_id is a document and sorts last when the
class id, the smallest doc_id, is chosen; repeated rows are in one class and one of them can stay; an empty table gives an empty result; other columns are
not looked at and pass through `keep_one`.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from patternlens.llm.common import documents, gathered, join_split, lean, mix64, once, pieces, small_batches, sum_tables, table_slices, word_hashes, written

SHINGLE, BANDS, ROWS, THRESHOLD = 5, 10, 4, 0.8
#: Shingles in a smaller share of the documents all weigh the same.
RARE = 1e-3
FEATURES, SLICES = 1 << 20, 64
CROWD_BANDS, CROWD_ROWS = 8, 3
#: A document alone counts so many times, one of a crowd less: whole numbers, so that sums don't depend on their order.
SHARE = 1 << 16
#: Pairs of a bucket that a task may compare in the second pass; larger buckets are dealt over more tasks.
MOST_TESTS = 500_000
#: Nodes to verify that are broadcast, at most (8 bytes each); beyond that they are joined by shuffle.
MOST_BROADCAST = 2_000_000
#: Links that one task connects, at most (about 100 bytes each).
LOCAL_LINKS = 1_000_000
#: Rounds before the exact pass, and nodes that each stray of a bucket is compared with in one, about.
ROUNDS, TRIES = 2, 8
#: Bins of the bound on what two texts share.
BINS = 128
_BITS = np.uint64(44)
_MASK = np.uint64((1 << 44) - 1)
_TABLE_BITS = 14
_TABLE = 1 << _TABLE_BITS


def shingles(raw: np.ndarray, at: np.ndarray, width: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """Sorted keys row << 44 | shingle hash, repeats included, and the hash of each row's whole word sequence (two columns)."""
    words, first = word_hashes(raw, at)
    n = len(at) - 1
    counts = np.diff(first)
    whole = np.zeros((n, 2), np.uint64)
    if not len(words):
        return np.zeros(0, np.uint64), whole
    row = np.repeat(np.arange(n), counts)
    place = np.arange(len(words)) - first[row]
    step = place.astype(np.uint64)
    for c, salt in enumerate((0x51ED270B8B1F3A2D, 0xC2B2AE3D27D4EB4F)):
        keyed = mix64(words + mix64(step + np.uint64(salt)))
        sums = np.zeros(n, np.uint64)
        some = counts > 0
        sums[some] = np.add.reduceat(keyed, first[:-1][some])
        whole[:, c] = mix64(sums + counts.astype(np.uint64))
    padded = np.append(words, np.zeros(width - 1, np.uint64))
    left = counts[row] - place  # words from here to the row's end
    hashed = np.zeros(len(words), np.uint64)
    for k in range(width):
        hashed = hashed * np.uint64(0x9FB21C651E98DF25) + np.where(left > k, padded[k : k + len(words)], np.uint64(0))
    begins = (left >= width) | (place == 0)
    keys = row[begins].astype(np.uint64) << _BITS | mix64(hashed[begins]) & _MASK
    keys.sort()
    return keys, whole


def distinct(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The distinct values of sorted keys and how often each stands there."""
    if not len(keys):
        return keys, np.zeros(0, np.int64)
    new = np.flatnonzero(np.append(True, keys[1:] != keys[:-1]))
    return keys[new], np.diff(np.append(new, len(keys)))


def features(keys: np.ndarray) -> np.ndarray:
    return ((keys & _MASK) >> np.uint64(23)).astype(np.int64) & (FEATURES - 1)


_ODD = np.random.default_rng(41).integers(1 << 62, size=CROWD_BANDS * CROWD_ROWS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def crowd_places(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The rows that have shingles, and for each the places of its buckets in the table of crowds. keys: sorted."""
    row = (keys >> _BITS).astype(np.int64)
    starts = np.flatnonzero(np.append(True, row[1:] != row[:-1])) if len(row) else np.zeros(0, np.int64)
    ids, out = keys & _MASK, np.zeros((len(starts), CROWD_BANDS), np.int64)
    for b in range(CROWD_BANDS if len(starts) else 0):
        h = np.full(len(starts), b, np.uint64)
        for k in range(CROWD_ROWS):
            h = mix64(h + np.minimum.reduceat(ids * _ODD[b * CROWD_ROWS + k], starts))
        out[:, b] = (h & np.uint64(FEATURES - 1)).astype(np.int64)
    return row[starts], out


def crowd_table(docs: DataFrame) -> np.ndarray:
    """How many documents are in each hashed bucket, FEATURES long whatever the input."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = np.zeros(FEATURES, np.int64)
        for b in batches:
            for _, _, raw, at in pieces(b.column("text")):
                table += np.bincount(crowd_places(shingles(raw, at)[0])[1].ravel(), minlength=FEATURES)
        yield table_slices(table, SLICES)

    return gathered(sum_tables(docs.select("text").mapInArrow(lean(count), "slice int, data binary"), SLICES), FEATURES, SLICES)


def document_frequencies(docs: DataFrame, crowds) -> tuple[np.ndarray, float]:
    """Shares of documents by hashed feature and in all."""
    width = FEATURES // SLICES

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = np.zeros(FEATURES + width)
        for b in batches:
            for i, j, raw, at in pieces(b.column("text")):
                found, _ = distinct(shingles(raw, at)[0])
                rows, places = crowd_places(found)
                share = np.zeros(j - i)
                share[rows] = np.maximum(1, np.round(SHARE / np.maximum(1, crowds.value[places].max(axis=1)))) if len(rows) else 0
                table[:FEATURES] += np.bincount(features(found), share[(found >> _BITS).astype(np.int64)], FEATURES)
                table[FEATURES] += share.sum()
        yield table_slices(table, SLICES + 1)

    sums = gathered(sum_tables(docs.select("text").mapInArrow(lean(count), "slice int, data binary"), SLICES + 1), FEATURES + width, SLICES + 1)
    return sums[:FEATURES], float(sums[FEATURES])


def idf_table(docs: DataFrame) -> np.ndarray:
    """The idf of each hashed feature, float32, FEATURES long whatever the input."""
    crowds = docs.sparkSession.sparkContext.broadcast(crowd_table(docs))
    df, n = document_frequencies(docs, crowds)
    n = max(float(SHARE), n)
    return (1 + np.log(n / np.clip(df, max(float(SHARE), RARE * n), n)) / np.log(1 / RARE)).astype(np.float32)


class Sampler:
    """Shared random values: for each of the samples, tables of r and c (Gamma(2, 1)) and beta (uniform), looked up by a hash of the shingle."""

    def __init__(self, samples: int, seed: int = 20):
        rng = np.random.default_rng(seed)
        self.r = rng.gamma(2.0, size=(samples, _TABLE)).astype(np.float32)
        self.inverse = 1 / self.r
        self.log_c = np.log(rng.gamma(2.0, size=(samples, _TABLE))).astype(np.float32)
        self.beta = rng.random((samples, _TABLE), np.float32)
        self.odd = rng.integers(1 << 62, size=samples, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        self.samples = samples

    def __call__(self, keys: np.ndarray, weights: np.ndarray, rows: int) -> np.ndarray:
        """For each row and sample the hash of (shingle, step), the sample's identity. keys: distinct and sorted; a row without any gets 0."""
        out = np.zeros((rows, self.samples), np.uint64)
        if not len(keys):
            return out
        row = (keys >> _BITS).astype(np.int64)
        starts = np.flatnonzero(np.append(True, row[1:] != row[:-1]))
        lengths, there = np.diff(np.append(starts, len(keys))), row[starts]
        ids = keys & _MASK
        log_w = np.log(weights).astype(np.float32)
        for k in range(self.samples):
            at = (ids * self.odd[k] >> np.uint64(64 - _TABLE_BITS)).astype(np.int64)
            r, beta = self.r[k][at], self.beta[k][at]
            step = np.floor(log_w * self.inverse[k][at] + beta)
            cost = self.log_c[k][at] - r * (step - beta + 1)
            least = np.minimum.reduceat(cost, starts)
            hit = np.flatnonzero(cost == np.repeat(least, lengths))
            hit = hit[np.searchsorted(hit, starts)]  # of equal ones the first
            out[there, k] = mix64(ids[hit] + (step[hit].astype(np.int64).astype(np.uint64) << _BITS) + np.uint64(k))
        return out


_samplers: dict[int, Sampler] = {}


def _sampler(samples: int) -> Sampler:
    if samples not in _samplers:
        _samplers[samples] = Sampler(samples)
    return _samplers[samples]


def band_keys(samples: np.ndarray, bands: int, rows: int) -> np.ndarray:
    out = np.zeros((len(samples), bands), np.uint64)
    for b in range(bands):
        for k in range(rows):
            out[:, b] = mix64(out[:, b] + samples[:, b * rows + k])
    return out.view(np.int64)


def _key_texts(whole: np.ndarray) -> list[str]:
    return [f"{a:016x}{b:016x}" for a, b in whole.tolist()]


def signatures(docs: DataFrame, idf, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """doc_id, key (of the word sequence), bands, rarity (mean idf of the shingles), and the column tag if docs has one."""
    tag = [c for c in docs.columns if c == "tag"]

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table, sampler = idf.value, _sampler(bands * rows)
        for b in batches:
            for i, j, raw, at in pieces(b.column("text")):
                keys, whole = shingles(raw, at)
                found, tf = distinct(keys)
                idfs = table[features(found)]
                got = band_keys(sampler(found, tf * idfs, j - i), bands, rows)
                row = (found >> _BITS).astype(np.int64)
                rarity = np.bincount(row, tf * idfs, j - i) / np.maximum(np.bincount(row, tf, j - i), 1)
                lists = pa.ListArray.from_arrays(pa.array(np.arange(0, (j - i) * bands + 1, bands), pa.int32()), pa.array(got.ravel(), pa.int64()))
                yield pa.record_batch({"doc_id": b.column("doc_id").slice(i, j - i), "key": pa.array(_key_texts(whole), pa.string()), "bands": lists, "rarity": pa.array(np.round(rarity, 4))} | {c: b.column(c).slice(i, j - i) for c in tag})

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text", *tag).mapInArrow(lean(sign), f"doc_id {kind}, key string, bands array<bigint>, rarity double" + "".join(f", {c} bigint" for c in tag))


def keyed_texts(docs: DataFrame) -> DataFrame:
    def name(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = b.column("text").cast(pa.string()).fill_null("")
            for i, j, raw, at in pieces(texts):
                yield pa.record_batch({"key": pa.array(_key_texts(shingles(raw, at)[1]), pa.string()), "text": texts.slice(i, j - i)})

    return docs.select("text").mapInArrow(lean(name), "key string, text string")


def weighted_jaccard(left: pa.Array, right: pa.Array, idf: np.ndarray) -> np.ndarray:
    """Of each pair of texts: sum of the smaller over sum of the larger weights of their shingles; 1 if both have none."""
    out = np.ones(len(left))
    done = 0
    while done < len(left):
        end, most = done, 0
        while end < len(left) and (end == done or most < 500_000):
            most += len(left[end].as_py()) + len(right[end].as_py())
            end += 1
        both = []
        for side in (left, right):
            raw, at = next((r, a) for _, _, r, a in pieces(side.slice(done, end - done), 1 << 60))
            both.append(distinct(shingles(raw, at)[0]))
        keys = np.concatenate([k for k, _ in both])
        tf = np.concatenate([t for _, t in both])
        order = np.argsort(keys, kind="stable")
        keys, tf = keys[order], tf[order]
        first = np.append(True, keys[1:] != keys[:-1])
        at = np.flatnonzero(first)
        low = np.where(np.diff(np.append(at, len(keys))) == 2, np.minimum.reduceat(tf, at), 0) if len(keys) else np.zeros(0)
        high = np.maximum.reduceat(tf, at) if len(keys) else np.zeros(0)
        weight, row = idf[features(keys[at])], (keys[at] >> _BITS).astype(np.int64)
        n = end - done
        small, large = np.bincount(row, low * weight, n), np.bincount(row, high * weight, n)
        out[done:end] = np.where(large > 0, small / np.where(large > 0, large, 1), 1.0)
        done = end
    return out


def verified(pairs: DataFrame, nodes: DataFrame, docs: DataFrame, idf, threshold: float) -> DataFrame:
    """Those of the pairs (a, b) of nodes whose weighted Jaccard similarity is at least the threshold; with it."""
    pairs = written(pairs, "near-pairs")
    need = written(pairs.select(F.explode(F.array("a", "b")).alias("nid")).distinct().join(nodes.select("nid", "key"), "nid"), "near-need")
    few = need.count() <= MOST_BROADCAST
    texts = keyed_texts(docs).join(F.broadcast(need) if few else need, "key").groupBy("nid").agg(F.first("text").alias("text"))
    texts = written(texts, "near-texts")
    both = pairs.join(texts.select(F.col("nid").alias("a"), F.col("text").alias("ta")), "a").join(texts.select(F.col("nid").alias("b"), F.col("text").alias("tb")), "b")

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(0, b.num_rows, 256):
                part = b.slice(i, 256)
                s = weighted_jaccard(part.column("ta"), part.column("tb"), idf.value)
                ok = s >= threshold - 1e-9
                yield pa.record_batch({"a": part.column("a").filter(pa.array(ok)), "b": part.column("b").filter(pa.array(ok)), "similarity": pa.array(s[ok])})

    return written(both.select("a", "b", "ta", "tb").mapInArrow(lean(compare), "a bigint, b bigint, similarity double"), "near-links")


def _connected(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Every component hooks to its smallest neighbour until no link leaves one, so a round halves them at least."""
    ends = [np.stack([b.column(c).to_numpy() for c in (0, 1)]) for b in batches if b.num_rows]
    if not ends:
        return
    nodes, at = np.unique(np.concatenate(ends, axis=1), return_inverse=True)
    a, b = at.reshape(2, -1)
    label = np.arange(len(nodes))
    while (label[a] != label[b]).any():
        x, y = label[a], label[b]
        np.minimum.at(label, np.maximum(x, y), np.minimum(x, y))
        while ((up := label[label]) != label).any():
            label = up
    for i in range(0, len(nodes), 100_000):
        yield pa.record_batch({"node": pa.array(nodes[i : i + 100_000]), "label": pa.array(nodes[label[i : i + 100_000]])})


def components(links: DataFrame) -> DataFrame:
    """node, label: the smallest node that links (a, b) connect a node with. Nodes without links are not there. links are read more than once and must not change.

    Up to LOCAL_LINKS are connected in one task. More of them alternate two contractions until nothing changes: each node's larger neighbours move to its smallest one, then its smaller
    ones do. Every round is a few shuffles of what is left of the links; rounds grow with the logarithm of a component's size."""
    if links.count() <= LOCAL_LINKS:
        return links.select("a", "b").where("a <> b").coalesce(1).mapInArrow(lean(_connected), "node bigint, label bigint")
    cur = links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct()
    cur, before = written(cur, "cc"), None
    while True:
        now = cur.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == before:
            return cur.select(F.col("u").alias("node"), F.col("v").alias("label")).union(cur.select("v", "v")).distinct()
        before = now
        both = cur.union(cur.select("v", "u"))
        low = both.groupBy("u").agg(F.least(F.col("u"), F.min("v")).alias("m"), F.count("*").alias("_n"))
        total = 2 * now[0]
        large = join_split(both, low, ["u"], "_n", total).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        large = written(large, "cc")
        low = large.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("_n"))
        moved = join_split(large, low, ["u"], "_n", max(1, now[0]))
        small = moved.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).union(moved.select("u", F.col("m").alias("v")))
        cur = written(small.where("u <> v").distinct(), "cc")


def near_classes(docs: DataFrame, threshold: float = THRESHOLD, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """doc_id, class_id, class_size, kept, n_links, likeness: one row per row of docs. class_id: the smallest doc_id of the class; one row with it is kept.
    n_links: verified links of the row's text to other texts; likeness: the largest similarity among them (null without any)."""
    return _classes(docs.select("doc_id", "text"), threshold, bands, rows).select("doc_id", "class_id", "class_size", "kept", "n_links", "likeness")


def _classes(docs: DataFrame, threshold: float = THRESHOLD, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """The same with the class's label, and with the column tag if docs has one."""
    spark, tag = docs.sparkSession, [c for c in docs.columns if c == "tag"]
    small_batches(spark)
    idf = spark.sparkContext.broadcast(idf_table(docs))
    signed = written(signatures(docs, idf, bands, rows), "near-signatures")
    nodes = written(signed.groupBy("key").agg(F.first("bands").alias("bands"), F.first("rarity").alias("rarity"), F.count("*").alias("copies")).withColumn("nid", F.monotonically_increasing_id()), "near-nodes")
    entries = nodes.select("nid", "rarity", F.posexplode("bands").alias("band", "h"))
    heads = entries.groupBy("band", "h").agg(F.min(F.struct("rarity", "nid"))["nid"].alias("head"), F.count("*").alias("_n")).where("_n > 1")
    entries = entries.drop("rarity")
    n_entries = nodes.count() * bands
    shared = written(join_split(entries, heads, ["band", "h"], "_n", n_entries), "near-buckets")
    star = shared.where("nid <> head").select(F.least("head", "nid").alias("a"), F.greatest("head", "nid").alias("b")).distinct()
    links = verified(star, nodes, docs, idf, threshold)
    labels = written(components(links), "near-labels")
    tested = written(star, "near-star")
    weights = _weights(_members(shared, labels).select("nid").distinct().join(nodes.select("nid", "key"), "nid"), docs, idf)
    bounds = _bounds(weights).join(nodes.select("nid", "key", F.col("bands").alias("places")), "nid").withColumn("salt", F.xxhash64("key")).drop("key")
    for k in range(ROUNDS + 1):
        strays = _bounded(_members(shared, labels), bounds, threshold)
        pairs = _tried(strays, threshold, k) if k < ROUNDS else _apart(strays, threshold)
        pairs = written(pairs.join(tested, ["a", "b"], "left_anti"), "near-apart")
        if not pairs.limit(1).count():
            continue
        more = _verified_by_weights(pairs, weights, threshold)
        tested = tested.union(pairs)
        if more.limit(1).count():
            links = links.union(more)
            labels = written(components(links), "near-labels")
    ends = links.select(F.explode(F.array("a", "b")).alias("node"), "similarity").groupBy("node").agg(F.count("*").alias("n_links"), F.max("similarity").alias("likeness"))
    labels = labels.join(ends, "node")
    named = nodes.select("key", "nid", "copies").join(labels, F.col("nid") == F.col("node"), "left").select("key", F.coalesce("label", "nid").alias("label"), F.coalesce("n_links", F.lit(0).cast("long")).alias("n_links"), "likeness", F.col("copies").alias("_n"))
    total = signed.count()
    placed = join_split(signed.select("doc_id", "key", *tag), named, ["key"], "_n", total)
    placed = written(placed.withColumn("_row", F.monotonically_increasing_id()), "near-placed")
    first = F.min(F.struct(F.col("doc_id").isNull().alias("last"), "doc_id", "_row"))
    classes = placed.groupBy("label").agg(first.alias("_first"), F.count("*").alias("class_size"))
    classes = classes.select("label", F.col("_first.doc_id").alias("class_id"), F.col("_first._row").alias("_keep"), "class_size", F.col("class_size").alias("_n"))
    out = join_split(placed, classes, ["label"], "_n", total)
    return out.select("doc_id", "label", *tag, "class_id", "class_size", (F.col("_row") == F.col("_keep")).alias("kept"), "n_links", "likeness")


def _weights(involved: DataFrame, docs: DataFrame, idf) -> DataFrame:
    """nid, w (weight of its shingles), all (by bin), s and sw (its shingles in order, and the weight of each)."""
    involved = written(involved, "near-involved")
    few = involved.count() <= MOST_BROADCAST

    def weigh(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i, j, raw, at in pieces(b.column("text")):
                found, tf = distinct(shingles(raw, at)[0])
                weight = (tf * idf.value[features(found)]).astype(np.float64)
                row = (found >> _BITS).astype(np.int64)
                ends = pa.array(np.searchsorted(row, np.arange(j - i + 1)), pa.int32())
                yield pa.record_batch({"nid": b.column("nid").slice(i, j - i), "w": pa.array(np.bincount(row, weight, j - i)), "all": pa.ListArray.from_arrays(pa.array(np.arange(0, (j - i) * BINS + 1, BINS), pa.int32()), pa.array(np.bincount(row * BINS + (found & np.uint64(BINS - 1)).astype(np.int64), weight, (j - i) * BINS))), "s": pa.ListArray.from_arrays(ends, pa.array((found & _MASK).view(np.int64))), "sw": pa.ListArray.from_arrays(ends, pa.array(weight))})

    texts = keyed_texts(docs).join(F.broadcast(involved) if few else involved, "key").groupBy("nid").agg(F.first("text").alias("text"))
    return written(texts.mapInArrow(lean(weigh), "nid bigint, w double, all array<double>, s array<bigint>, sw array<double>"), "near-weights")


def _bounds(rows: DataFrame) -> DataFrame:
    """nid, w (weight of its shingles), u (of those that no other of the nodes has), bins (of the others, by bin)."""
    each = rows.select("nid", F.explode(F.arrays_zip("s", "sw")).alias("x"))
    alone = each.groupBy("x.s").agg(F.count("*").alias("n"), F.first("nid").alias("nid"), F.first("x.sw").alias("sw")).where("n = 1")
    alone = alone.groupBy("nid", F.pmod("s", F.lit(BINS)).cast("int").alias("bin")).agg(F.sum("sw").alias("sw"))
    alone = alone.groupBy("nid").agg(F.sum("sw").alias("u"), F.map_from_entries(F.collect_list(F.struct("bin", "sw"))).alias("own"))
    less = F.transform("all", lambda x, i: x - F.coalesce(F.try_element_at("own", i), F.lit(0.0)))
    return written(rows.select("nid", "w", "all").join(alone, "nid", "left").select("nid", "w", F.coalesce("u", F.lit(0.0)).alias("u"), F.when(F.col("own").isNull(), F.col("all")).otherwise(less).alias("bins")), "near-bounds")


def _verified_by_weights(pairs: DataFrame, weights: DataFrame, threshold: float) -> DataFrame:
    """As `verified`, by the shingles and weights of the nodes instead of their texts."""
    x, y = (weights.select(F.col("nid").alias(n), F.col("s").alias(f"s{n}"), F.col("sw").alias(f"w{n}")) for n in ("a", "b"))

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(0, b.num_rows, 256):
                part = b.slice(i, 256)
                keys, each = [], []
                for n in ("a", "b"):
                    lists = part.column(f"s{n}")
                    row = np.repeat(np.arange(part.num_rows), lists.value_lengths().to_numpy())
                    keys.append(row.astype(np.uint64) << _BITS | lists.flatten().to_numpy().view(np.uint64))
                    each.append(part.column(f"w{n}").flatten().to_numpy())
                key, weight = np.concatenate(keys), np.concatenate(each)
                order = np.argsort(key, kind="stable")
                key, weight = key[order], weight[order]
                at = np.flatnonzero(np.append(True, key[1:] != key[:-1])) if len(key) else np.zeros(0, np.int64)
                low = np.where(np.diff(np.append(at, len(key))) == 2, np.minimum.reduceat(weight, at), 0) if len(key) else np.zeros(0)
                high = np.maximum.reduceat(weight, at) if len(key) else np.zeros(0)
                row = (key[at] >> _BITS).astype(np.int64)
                small, large = np.bincount(row, low, part.num_rows), np.bincount(row, high, part.num_rows)
                s = np.where(large > 0, small / np.where(large > 0, large, 1), 1.0)
                ok = s >= threshold - 1e-9
                yield pa.record_batch({"a": part.column("a").filter(pa.array(ok)), "b": part.column("b").filter(pa.array(ok)), "similarity": pa.array(s[ok])})

    both = pairs.join(x, "a").join(y, "b").select("a", "b", "sa", "wa", "sb", "wb")
    return written(both.mapInArrow(lean(compare), "a bigint, b bigint, similarity double"), "near-links")


def _members(shared: DataFrame, labels: DataFrame) -> DataFrame:
    """band, h, nid, label, stray (in another component than the bucket's head), _n (members of the bucket), _s (strays) of the buckets that have strays."""
    own = labels.select(F.col("node").alias("nid"), "label")
    heads = labels.select(F.col("node").alias("head"), F.col("label").alias("head_label"))
    m = shared.join(own, "nid", "left").join(heads, "head", "left")
    m = m.select("band", "h", "nid", F.coalesce("label", "nid").alias("label"), F.coalesce("head_label", "head").alias("head_label"))
    m = written(m.withColumn("stray", F.col("label") != F.col("head_label")).drop("head_label"), "near-members")
    split = m.groupBy("band", "h").agg(F.sum(F.col("stray").cast("long")).alias("_s"), F.count("*").alias("members")).where("_s > 0")
    split = split.select("band", "h", "_s", "members", F.col("members").alias("_n"))
    return written(join_split(m, split, ["band", "h"], "_n", max(1, m.count())), "near-split")


def _bounded(m: DataFrame, bounds: DataFrame, threshold: float) -> DataFrame:
    """Members with their bounds; a text without enough that others have is linked to none of them and left out."""
    return m.join(bounds.where(F.col("w") - F.col("u") >= threshold * F.col("w") - 1e-6), "nid")


_OF_NODE = ("nid", "label", "stray", "w", "u", "bins", "places")


def _may_link(x: DataFrame, y: DataFrame, on: list[str], threshold: float) -> DataFrame:
    """(a, b) of the strays x and the members y with equal values of on that are in different components and may be as similar as the threshold, each pair in its first common bucket alone."""
    x, y = (d.select(*on, *[F.col(c).alias(f"{n}_{c}") for c in _OF_NODE]) for d, n in ((x, "x"), (y, "y")))
    same = F.lit(True)
    for c in on:
        same &= x[c] == y[c]
    wx, ux, wy, uy = (F.col(c) for c in ("x_w", "x_u", "y_w", "y_u"))
    may = (wx - ux >= threshold * (wx + uy) - 1e-6) & (wy - uy >= threshold * (wy + ux) - 1e-6)
    common = F.aggregate(F.zip_with("x_bins", "y_bins", lambda p, q: F.least(p, q)), F.lit(0.0), lambda t, v: t + v)
    may &= common >= threshold * (wx + wy - common) - 1e-6
    before = F.exists(F.zip_with(F.slice("x_places", F.lit(1), x["band"]), F.slice("y_places", F.lit(1), x["band"]), lambda p, q: p == q), lambda e: e)
    once_ = (~F.col("y_stray") | (F.col("x_nid") < F.col("y_nid"))) & ~before  # of two strays either is x and y
    pairs = x.join(y, same & (F.col("x_label") != F.col("y_label")) & once_ & may)
    return pairs.select(F.least("x_nid", "y_nid").alias("a"), F.greatest("x_nid", "y_nid").alias("b"))


def _tried(m: DataFrame, threshold: float, k: int) -> DataFrame:
    """About TRIES pairs of each stray in each of its buckets: members are dealt to places of TRIES by hash, a stray meets those of one place."""
    side = F.greatest(F.lit(1), F.col("members") / TRIES).cast("long")
    y = m.withColumn("i", F.pmod(F.xxhash64("salt", F.lit(k)), side))
    x = m.where("stray").withColumn("i", F.pmod(F.xxhash64("salt", F.lit(-1 - k), "band"), side))
    # a pair may meet in a later common bucket than its first, so the first is not asked for
    return _may_link(x.withColumn("places", F.array().cast("array<bigint>")), y.withColumn("places", F.array().cast("array<bigint>")).withColumn("stray", F.lit(False)), ["band", "h", "i"], threshold).distinct()


def _apart(m: DataFrame, threshold: float) -> DataFrame:
    """All pairs that share a bucket, are in different components and may be as similar as the threshold. In most buckets all nodes are in the head's component and make none."""
    # a bucket's tests are a square of side * side parts: a stray goes to a row of them, a member to a column
    m = m.withColumn("side", F.ceil(F.sqrt(F.col("_s").cast("double") * F.col("members") / MOST_TESTS)).cast("int"))
    part, every = F.pmod(F.xxhash64("nid"), F.col("side")).cast("int"), F.explode(F.sequence(F.lit(0), F.col("side") - 1))
    x = m.where("stray").withColumn("i", part).withColumn("j", every)
    y = m.withColumn("j", part).withColumn("i", every)
    return _may_link(x, y, ["band", "h", "i", "j"], threshold)


def keep_one(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """docs with one row of each class, all columns as they are. Rows are told apart by doc_id and text, so other texts of a dropped row's doc_id stay."""
    tag = F.xxhash64(F.coalesce("text", F.lit("")))
    rows = _classes(docs.select("doc_id", "text", tag.alias("tag")), threshold).select("doc_id", "tag", "kept")
    keys = written(rows.groupBy("doc_id", "tag").agg(F.count("*").alias("_n"), F.max("kept").alias("kept")).where("_n > 1 or not kept"), "near-keys")
    return once(docs, keys.where("not kept").select("doc_id", "tag"), keys.where("kept").select("doc_id", "tag"), {"doc_id": F.col("doc_id"), "tag": tag})


def op1_minhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_classes(documents(spark, sf_dir))
