"""Document fingerprints by a randomised edit embedding.

A walk goes over a text's characters under random bits shared by all texts: at step t on character c it writes c and moves on if
bit(t, c) is set, else it stays. Two texts at a small edit distance write strings at a small Hamming distance: after an edit the walks
meet again by chance and then stay together. A fingerprint keeps the written characters at sampled steps (4 hashed bits each): of a
text of n characters, whose string has 3 n places, the steps whose hash ends in `level` zeros, where level grows by one with each
doubling of n so that 256 to 511 steps are to be expected. Samples of a higher level are a part of those of a lower one, so fingerprints of any two
lengths are compared on the higher level's steps: likeness is the share of these on which they agree, up to the longer walk's end.

Near-duplicate search puts samples in bands at the text's own level and the next one, links each member of a bucket to its smallest,
verifies the likeness, and compares what a bucket leaves unconnected; bit(t, c) has a period of 4,096 steps. The report of edits says of each of its two
pairs how many bands they share, so whether the search would compare them, and their likeness.

Scale: the walk is sequential in a text but runs over all texts of a group at once (the few longest are finished one by one), about 2
million characters at a time. One shuffle by ranges of doc_id brings neighbours together; the last document of a task and the first of
the next meet in a second small step (one row a task; only the tasks' numbers are ordered). Sampled steps come from a hash, so no table grows with the input.

Defined cases: null text counts as empty; empty texts have fingerprint "0:" and likeness 1 to each other and 0 to others; rows go by
doc_id, null first, then text; the last row's next is the first (a lone row's next is itself); an empty table gives an empty result; other columns are not looked at.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from patternlens.llm.common import documents, join_spread, lean, mix64, written
from patternlens.llm.minhash_dedup import components

SAMPLES, PERIOD_BITS, CLASSES = 256, 12, 64
BANDS, BAND_SAMPLES = 32, 6
#: Pairs of a bucket that a task may compare in the second pass of the search; larger buckets are dealt over more tasks.
MOST_TESTS = 500_000
_PERIOD = 1 << PERIOD_BITS
_FEW = 40  # with fewer texts left, a walk one by one is faster
_HEX = np.frombuffer(b"0123456789abcdef", np.uint8)
_END = ord("-")


@lru_cache(maxsize=1)
def _stays() -> np.ndarray:
    """How many steps a walk takes on a character of class c that it reaches at step t: at [c * period + t % period]."""
    bits = np.random.default_rng(31).integers(0, 2, (CLASSES, _PERIOD)).astype(bool)
    bits[:, 0] = True  # so that every walk moves on within a period
    out = np.zeros((CLASSES, _PERIOD), np.int32)
    for c in range(CLASSES):
        moves = np.append(np.flatnonzero(bits[c]), _PERIOD)
        out[c] = moves[np.searchsorted(moves, np.arange(_PERIOD))] - np.arange(_PERIOD) + 1
    return out.ravel()


@lru_cache(maxsize=1)
def _stays_list() -> list[int]:
    return _stays().tolist()


def walk(classes: np.ndarray, at: np.ndarray, begin: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each character the step at which the walk reaches it, and for each text the step at which it leaves the last one."""
    lengths = np.diff(at)
    order = np.argsort(-lengths, kind="stable")
    starts, sizes = at[:-1][order], lengths[order]
    step = begin[order].astype(np.int64)
    reached = np.zeros(len(classes), np.int64)
    stays = _stays()
    base = classes.astype(np.int64) << PERIOD_BITS
    active, i = len(sizes), 0
    while True:
        active = int(np.searchsorted(-sizes, -i, "left"))  # texts longer than i
        if active < _FEW:
            break
        until = int(sizes[active - 1])
        s, p = step[:active], starts[:active] + i
        while i < until:
            reached[p] = s
            s += stays[base[p] | (s & (_PERIOD - 1))]
            p += 1
            i += 1
    table = _stays_list()
    for k in range(active):
        t, out = int(step[k]), []
        first = starts[k] + i
        for b in base[first : starts[k] + sizes[k]].tolist():
            out.append(t)
            t += table[b | (t & (_PERIOD - 1))]
        reached[first : first + len(out)] = out
        step[k] = t
    ends = np.zeros(len(sizes), np.int64)
    ends[order] = step
    return reached, ends


@lru_cache(maxsize=64)
def _sampled(level: int, upto_bits: int) -> np.ndarray:
    """The steps below 2^upto_bits whose hash ends in `level` zeros, found in parts so that memory stays small."""
    mask = np.uint64((1 << level) - 1)
    parts, size = [], 1 << upto_bits
    for first in range(0, size, 1 << 20):
        t = np.arange(first, min(size, first + (1 << 20)), dtype=np.uint64)
        parts.append(t[mix64(t + np.uint64(0xA5A5)) & mask == 0].astype(np.int64))
    return np.concatenate(parts)


def level_of(n_chars: int) -> int:
    return max(0, (3 * n_chars // SAMPLES).bit_length() - 1)


def sample_steps(level: int, length: int) -> np.ndarray:
    """The sampled steps of a level below `length`."""
    if not length:
        return np.zeros(0, np.int64)
    steps = _sampled(level, max(8, (length - 1).bit_length()))
    return steps[: np.searchsorted(steps, length)]


class Print:
    """A fingerprint: n_chars, level and the characters (bytes) at its sampled steps."""

    __slots__ = ("n", "level", "values")

    def __init__(self, n: int, level: int, values: np.ndarray):
        self.n, self.level, self.values = n, level, values

    def __str__(self) -> str:
        return f"{self.n:x}:" + self.values.tobytes().decode()

    @classmethod
    def parse(cls, text: str) -> Print:
        n, _, values = text.partition(":")
        n = int(n, 16)
        return cls(n, level_of(n), np.frombuffer(values.encode(), np.uint8))

    def at_level(self, level: int, length: int) -> np.ndarray:
        """The characters at the steps of an equal or higher level below length (the end mark beyond its own string)."""
        own = sample_steps(self.level, 3 * self.n)
        here = self.values if level == self.level else self.values[np.isin(own, sample_steps(level, 3 * self.n), assume_unique=True)]
        out = np.full(len(sample_steps(level, length)), _END, np.uint8)
        out[: len(here)] = here[: len(out)]
        return out


def likeness(a: Print, b: Print) -> float:
    if not a.n or not b.n:
        return float(a.n == b.n)
    level, length = max(a.level, b.level), 3 * max(a.n, b.n)
    x, y = a.at_level(level, length), b.at_level(level, length)
    there = (x != _END) | (y != _END)
    return float((x == y)[there].mean()) if there.any() else float(a.n == b.n)


def _code(cp: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    h = mix64(cp.astype(np.uint64))
    return (h % np.uint64(CLASSES)).astype(np.uint8), _HEX[(h >> np.uint64(32) & np.uint64(15)).astype(np.int64)]


def _points(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    at = np.concatenate(([0], np.cumsum([len(t) for t in texts], dtype=np.int64)))
    return np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), "<u4"), at


def _print(n: int, reached: np.ndarray, end: int, chars: np.ndarray) -> Print:
    steps = sample_steps(level := level_of(n), 3 * n)
    values = np.full(len(steps), _END, np.uint8)
    inside = int(np.searchsorted(steps, end))
    values[:inside] = chars[np.searchsorted(reached, steps[:inside], "right") - 1]
    return Print(n, level, values)


def fingerprints(texts: list[str]) -> list[Print]:
    cp, at = _points(texts)
    classes, chars = _code(cp)
    reached, ends = walk(classes, at, np.zeros(len(texts), np.int64))
    return [_print(int(j - i), reached[i:j], int(e), chars[i:j]) for i, j, e in zip(at[:-1], at[1:], ends, strict=True)]


def edited_prints(texts: list[str], following: list[str]) -> tuple[list[Print], list[str], list[Print]]:
    """Of each text its print, the edited text and that one's print; both walks are one up to the edit."""
    cp, at = _points(texts)
    classes, chars = _code(cp)
    reached, ends = walk(classes, at, np.zeros(len(texts), np.int64))
    tails = [nxt[: len(t) // 4] for t, nxt in zip(texts, following, strict=True)]
    tcp, tat = _points(tails)
    tclasses, tchars = _code(tcp)
    cut = at[1:] - np.array([len(t) // 4 for t in texts], np.int64)
    begin = np.where(cut < at[1:], reached[np.minimum(cut, max(0, len(reached) - 1))] if len(reached) else 0, ends)
    treached, tends = walk(tclasses, tat, begin)
    own, edits, prints = [], [], []
    for k, (t, tail) in enumerate(zip(texts, tails, strict=True)):
        i, j, c = at[k], at[k + 1], cut[k]
        own.append(_print(int(j - i), reached[i:j], int(ends[k]), chars[i:j]))
        edits.append(t[: int(c - i)] + tail)
        p, q = tat[k], tat[k + 1]
        prints.append(_print(int(c - i + q - p), np.concatenate((reached[i:c], treached[p:q])), int(tends[k]), np.concatenate((chars[i:c], tchars[p:q]))))
    return own, edits, prints


def _rows(names: list, texts: list[str], following: list[str], id_type: pa.DataType, extra: dict) -> pa.RecordBatch:
    own, edits, prints = edited_prints(texts, following)
    nexts = own[1:] + fingerprints(following[-1:]) if all(a is b for a, b in zip(texts[1:], following, strict=False)) else fingerprints(following)
    return pa.record_batch(
        {
            "doc_id": pa.array(names, id_type),
            "n_chars": pa.array([len(t) for t in texts], pa.int64()),
            "edited_sha256": pa.array([hashlib.sha256(e.encode("utf-8", "surrogatepass")).hexdigest() for e in edits], pa.string()),
            "fingerprint": pa.array([str(p) for p in own], pa.string()),
            "edited_fingerprint": pa.array([str(p) for p in prints], pa.string()),
            "near_edited": pa.array([likeness(a, b) for a, b in zip(own, prints, strict=True)], pa.float64()),
            "near_next": pa.array([likeness(a, b) for a, b in zip(own, nexts, strict=True)], pa.float64()),
            "bands_edited": pa.array(shared_bands(own, prints), pa.int32()),
            "bands_next": pa.array(shared_bands(own, nexts), pa.int32()),
        }
        | extra
    )


FIELDS = "n_chars bigint, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double, bands_edited int, bands_next int"
_CHARS, _ROWS = 2_000_000, 2000


def edit_report(docs: DataFrame) -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next, bands_edited, bands_next (bands in common with the edited and with the next text)."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, names, texts, size, first, id_type = TaskContext.get().partitionId(), [], [], 0, True, None

        def border(what: str, name, text: str) -> pa.RecordBatch:
            empty = {f: pa.nulls(1, t) for f, t in (("n_chars", pa.int64()), ("edited_sha256", pa.string()), ("fingerprint", pa.string()), ("edited_fingerprint", pa.string()), ("near_edited", pa.float64()), ("near_next", pa.float64()), ("bands_edited", pa.int32()), ("bands_next", pa.int32()))}
            return pa.record_batch({"doc_id": pa.array([name], id_type)} | empty | {"what": pa.array([what]), "part": pa.array([part], pa.int32()), "text": pa.array([text], pa.string())})

        def done(n: int) -> pa.RecordBatch:
            return _rows(names[:n], texts[:n], texts[1 : n + 1], id_type, {"what": pa.array(["row"] * n), "part": pa.array([part] * n, pa.int32()), "text": pa.nulls(n, pa.string())})

        for b in batches:
            id_type = b.column("doc_id").type
            for name, text in zip(b.column("doc_id").to_pylist(), b.column("text").to_pylist(), strict=True):
                if first:
                    yield border("head", name, text or "")
                    first = False
                names.append(name)
                texts.append(text or "")
                size += len(texts[-1])
                if len(names) > 1 and (size >= _CHARS or len(names) > _ROWS):
                    yield done(len(names) - 1)
                    names, texts = names[-1:], texts[-1:]
                    size = len(texts[0])
        if names:
            if len(names) > 1:
                yield done(len(names) - 1)
            yield border("last", names[-1], texts[-1])

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for k in range(b.num_rows):
                one = b.slice(k, 1)
                yield _rows(one.column("doc_id").to_pylist(), one.column("text").to_pylist(), one.column("following").to_pylist(), one.column("doc_id").type, {})

    rows = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).repartitionByRange(F.col("doc_id")).sortWithinPartitions("doc_id", "text")
    made = written(rows.mapInArrow(lean(run), f"doc_id {kind}, {FIELDS}, what string, part int, text string"), "fingerprints")
    by = W.orderBy("part")
    after = F.coalesce(F.lead("part").over(by), F.first("part").over(by.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)))
    after = made.where("what = 'head'").select("part").select(F.col("part").alias("p"), after.alias("next_part"))
    heads = made.where("what = 'head'").select(F.col("part").alias("next_part"), F.col("text").alias("following"))
    last = made.where("what = 'last'").join(after, F.col("part") == F.col("p")).join(heads, "next_part").select("doc_id", "text", "following")
    out = ["doc_id", *[f.split()[0] for f in FIELDS.split(", ")]]
    return made.where("what = 'row'").select(*out).unionByName(last.mapInArrow(lean(meet), f"doc_id {kind}, {FIELDS}"))


# --- near-duplicate search ---------------------------------------------------------------------------------------------------


@lru_cache(maxsize=64)
def _banded(level: int) -> np.ndarray:
    """Which of a level's samples make up each band: a row a band."""
    steps = sample_steps(level, SAMPLES << level)
    order = np.argsort(mix64(steps.astype(np.uint64) + np.uint64(77)), kind="stable")
    n = min(BANDS, len(order) // BAND_SAMPLES)
    return order[: n * BAND_SAMPLES].reshape(n, BAND_SAMPLES)


def band_keys(p: Print) -> np.ndarray:
    """The sampled characters of each band at the text's own level and the next one, with the level and the band: six bytes and two numbers fit one integer, so equal keys are equal bands."""
    out = []
    for level in (p.level, p.level + 1):
        places = _banded(level)
        values = p.at_level(level, SAMPLES << level)[places].astype(np.int64)
        out.append(values @ (1 << 8 * np.arange(BAND_SAMPLES)) + (np.arange(len(places)) + BANDS * level << 8 * BAND_SAMPLES))
    return np.concatenate(out)


def shared_bands(left: list[Print], right: list[Print]) -> list[int]:
    return [len(set(band_keys(a).tolist()) & set(band_keys(b).tolist())) for a, b in zip(left, right, strict=True)]


def near_links(docs: DataFrame, least: float = 0.8) -> DataFrame:
    """a, b, likeness of fingerprints (equal ones are one): each one's links to the smallest of its buckets, verified; then those of a bucket's members
    outside its smallest one's component to all members of other components (a large bucket's comparisons are dealt over a square of tasks). So the links connect whatever likeness of members of a bucket connects."""

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(0, b.num_rows, 500):
                prints = fingerprints([t or "" for t in b.column("text").slice(i, 500).to_pylist()])
                yield pa.record_batch({"fingerprint": pa.array([str(p) for p in prints], pa.string()), "bands": pa.array([band_keys(p).tolist() for p in prints], pa.list_(pa.int64()))})

    prints = written(docs.select("text").mapInArrow(lean(sign), "fingerprint string, bands array<bigint>").groupBy("fingerprint").agg(F.first("bands").alias("bands")).withColumn("nid", F.monotonically_increasing_id()), "prints")
    entries = prints.select("nid", F.explode("bands").alias("h"))
    heads = entries.groupBy("h").agg(F.min("nid").alias("head"), F.count("*").alias("_n")).where("_n > 1")
    shared = written(join_spread(entries, heads, ["h"], "_n", prints.count() * 2 * BANDS, F.col("nid")), "print-buckets")
    star = written(shared.where("nid <> head").select("head", "nid").distinct(), "print-star")
    one = prints.select(F.col("nid").alias("head"), F.col("fingerprint").alias("a"))
    two = prints.select("nid", F.col("fingerprint").alias("b"))

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            near = np.array([likeness(Print.parse(x), Print.parse(y)) for x, y in zip(b.column("a").to_pylist(), b.column("b").to_pylist(), strict=True)])
            ok = pa.array(near >= least)
            yield pa.record_batch({"a": b.column("a").filter(ok), "b": b.column("b").filter(ok), "likeness": pa.array(near[near >= least])})

    def verified(pairs: DataFrame) -> DataFrame:
        return written(pairs.join(one, "head").join(two, "nid").select("a", "b").mapInArrow(lean(compare), "a string, b string, likeness double"), "print-links")

    links = verified(star)
    named = links.join(one, "a").join(two, "b").select(F.col("head").alias("a"), F.col("nid").alias("b"))
    labels = written(components(named), "print-labels")
    m = shared.join(labels.withColumnRenamed("node", "nid"), "nid", "left").join(labels.select(F.col("node").alias("head"), F.col("label").alias("_head")), "head", "left")
    m = written(m.select("h", "nid", F.coalesce("label", "nid").alias("label"), F.coalesce("_head", "head").alias("_head")), "print-members")
    sides = m.groupBy("h").agg(F.sum((F.col("label") != F.col("_head")).cast("long")).alias("_s"), F.count("*").alias("_n")).where("_s > 0")
    sides = sides.select("h", "_n", F.ceil(F.sqrt(F.col("_s").cast("double") * F.col("_n") / MOST_TESTS)).cast("int").alias("side"))
    m = join_spread(m, sides, ["h"], "_n", max(1, m.count()), F.col("nid"))
    part, every = F.pmod(F.xxhash64("nid"), F.col("side")).cast("int"), F.explode(F.sequence(F.lit(0), F.col("side") - 1))
    x = m.where("label <> _head").withColumn("i", part).withColumn("j", every).select("h", "i", "j", F.col("nid").alias("x"), F.col("label").alias("xl"))
    y = m.withColumn("j", part).withColumn("i", every).select("h", "i", "j", F.col("nid").alias("y"), F.col("label").alias("yl"))
    apart = x.join(y, ["h", "i", "j"]).where("xl <> yl").select(F.least("x", "y").alias("head"), F.greatest("x", "y").alias("nid")).distinct()
    return links.unionByName(verified(apart.join(star, ["head", "nid"], "left_anti")))


def op7_edit_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    return edit_report(documents(spark, sf_dir))
