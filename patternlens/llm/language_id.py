"""Language identification by language-bitmask n-gram filters.

A filter is a bit-sliced Bloom filter: a table of positions, each a bit mask with one bit a language. An n-gram is stored by setting
its language's bit at a few hashed positions, and looked up by taking the AND of the masks there: one look-up answers for all
languages at once. For a text, the n-grams that each language claims are counted (popcounts by language), freed of the false
positives to be expected - (hits - n f) / (n (1 - f)) with f the language's chance of a false claim, from the share of its bits that
are set - and the language with most claims wins; ties go to the first one by code point.

N-grams are 1 to 4 letters in lower case with the word's edges marked. A language's filter holds those that at least LEAST_SHARE of its
training documents contain (and two of them, if there are two or more).

Training reads at most TRAIN_DOCS documents by hash, the same ones whatever the partitions; they are counted on the executors and only
the n-grams kept come to the driver (bounded by n-grams a document over LEAST_SHARE, for each language). The table is broadcast: POSITIONS
masks of 8 bytes for every 64 languages, whatever the input.

Scale: one pass in Arrow batches without a shuffle. Defined cases: null text or text without a letter gives `und` with score 0, as does
any text if nothing was learned; rows without lang teach nothing; repeated rows and null ids pass; other columns are not looked at.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from patternlens.llm.common import bounded_sample, documents, lean, mix64, written

SIZES, LEAST_SHARE, TRAIN_DOCS = (1, 2, 3, 4), 0.02, 4000
POSITION_BITS, HASHES = 18, 3  # all positions of an n-gram come from one 64-bit hash
POSITIONS = 1 << POSITION_BITS
UNKNOWN = "und"
_MULT = np.uint64(0x9FB21C651E98DF25)

_letters: np.ndarray | None = None
_lowered: np.ndarray | None = None


def _tables() -> tuple[np.ndarray, np.ndarray]:
    """For each code point: is it a letter; its lower case (itself, where that is not one code point)."""
    global _letters, _lowered
    if _letters is None:
        chars = [chr(c) if not 0xD800 <= c < 0xE000 else " " for c in range(0x110000)]
        _letters = np.fromiter((c.isalpha() for c in chars), bool, len(chars))
        _lowered = np.fromiter((ord(x) if len(x := c.lower()) == 1 else ord(c) for c in chars), np.uint32, len(chars))
    return _letters, _lowered


def code_points(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """The code points of all texts, joined, and the offsets of the texts."""
    at = np.concatenate(([0], np.cumsum([len(t) for t in texts], dtype=np.int64)))
    return np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), "<u4"), at


def ngrams(texts: list[str]) -> tuple[list[tuple[np.ndarray, np.ndarray]], np.ndarray]:
    """For each size the hashes of the n-grams of letters of all texts and their texts (ascending); and which texts have a letter."""
    letters, lowered = _tables()
    cp, at = code_points(texts)
    is_letter = letters[cp]
    row = np.repeat(np.arange(len(texts), dtype=np.int32), np.diff(at))
    has = np.zeros(len(texts), bool)
    has[row[is_letter]] = True
    # words of letters, one blank after each: other characters are kept only after a letter
    keep = is_letter.copy()
    keep[1:] |= is_letter[:-1] & (row[1:] == row[:-1])
    x = np.where(is_letter[keep], lowered[cp[keep]], np.uint32(0)).astype(np.uint64)
    r = row[keep]
    out = []
    rolled = np.zeros(len(x), np.uint64)
    inside = np.zeros(len(x), bool)  # a blank stands inside the n-gram, not at one of its ends
    for k in range(max(SIZES)):
        n = len(x) - k
        if n <= 0:
            break
        rolled = rolled[:n] * _MULT + x[k:] + np.uint64(1)
        if k > 1:
            inside = inside[:n] | (x[k - 1 : k - 1 + n] == 0)
        if k + 1 in SIZES:
            ok = ~inside[:n] & (r[:n] == r[k:]) if k else x != 0
            out.append((mix64(rolled[ok] + np.uint64(k)), r[:n][ok]))
    return out, has


def _texts(column: pa.Array, most: int = 600_000) -> Iterator[tuple[int, list[str]]]:
    """The first row and the texts of runs of rows with about `most` characters."""
    group, first, size = [], 0, 0
    for i, t in enumerate(column.to_pylist()):
        if group and size + len(t or "") > most:
            yield first, group
            group, first, size = [], i, 0
        group.append(t or "")
        size += len(t or "")
    if group:
        yield first, group


class Filters:
    """The learned filters; numpy only, so they are broadcast as they are. A table of masks for every 64 languages, or a narrower one for fewer."""

    def __init__(self, languages: list[str]):
        self.languages = languages
        kind = next((k for n, k in ((8, np.uint8), (16, np.uint16), (32, np.uint32)) if len(languages) <= n), np.uint64)
        self.table = np.zeros((max(1, -(-len(languages) // 64)), POSITIONS), kind)

    @staticmethod
    def _places(grams: np.ndarray, k: int) -> np.ndarray:
        return (grams >> np.uint64(k * POSITION_BITS) & np.uint64(POSITIONS - 1)).view(np.int64)

    def _bit(self, language: int) -> np.ndarray:
        return self.table.dtype.type(1) << self.table.dtype.type(language % 64)

    def add(self, language: int, grams: np.ndarray) -> None:
        for k in range(HASHES):
            self.table[language // 64, self._places(grams, k)] |= self._bit(language)

    def finish(self) -> None:
        self.false = np.array([float(((self.table[i // 64] & self._bit(i)) != 0).mean()) ** HASHES for i in range(len(self.languages))])

    def claims(self, sized: list[tuple[np.ndarray, np.ndarray]], rows: int) -> tuple[np.ndarray, np.ndarray]:
        """For each text and language the n-grams that the language claims; and all n-grams of the text."""
        out, total = np.zeros((rows, len(self.languages))), np.zeros(rows)
        for grams, owner in sized:
            if not len(grams):
                continue
            starts = np.flatnonzero(np.append(True, owner[1:] != owner[:-1]))
            there = owner[starts]
            total[there] += np.diff(np.append(starts, len(owner)))
            places = [self._places(grams, k) for k in range(HASHES)]
            for w, table in enumerate(self.table):
                masks = table[places[0]]
                for p in places[1:]:
                    masks &= table[p]
                for i in range(64 * w, min(64 * w + 64, len(self.languages))):
                    out[there, i] += np.add.reduceat((masks & self._bit(i)) != 0, starts, dtype=np.int64)
        return out, total

    def decide(self, texts: list[str]) -> tuple[list[str], np.ndarray]:
        sized, has = ngrams(texts)
        if not self.languages:
            return [UNKNOWN] * len(texts), np.zeros(len(texts))
        hits, n = self.claims(sized, len(texts))
        n = np.maximum(n, 1)[:, None]
        share = np.clip((hits - n * self.false) / (n * np.maximum(1 - self.false, 1e-9)), 0, 1)
        best = share.argmax(axis=1)
        score = np.where(has, share[np.arange(len(texts)), best], 0.0)
        return [self.languages[k] if h else UNKNOWN for k, h in zip(best, has, strict=True)], score


def learn(labelled: DataFrame, least_share: float = LEAST_SHARE) -> Filters:
    """Filters from rows (text, lang); rows with a null are left out. The number of rows is bounded by the caller."""
    rows = labelled.where(F.col("text").isNotNull() & F.col("lang").isNotNull()).select("lang", "text")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            langs = b.column("lang").to_pylist()
            for first, texts in _texts(b.column("text")):
                sized, _ = ngrams(texts)
                held: dict[str, list[np.ndarray]] = {}
                for grams, owner in sized:
                    ends = np.searchsorted(owner, np.arange(len(texts) + 1))
                    for i in range(len(texts)):
                        held.setdefault(langs[first + i], []).append(np.unique(grams[ends[i] : ends[i + 1]]))
                for lang, parts in held.items():
                    kept, n = np.unique(np.concatenate(parts), return_counts=True)
                    yield pa.record_batch({"lang": pa.array([lang] * len(kept), pa.string()), "gram": pa.array(kept.view(np.int64), pa.int64()), "n": pa.array(n, pa.int64())})

    sizes = {r["lang"]: r["count"] for r in rows.groupBy("lang").count().collect()}
    languages = sorted(sizes)
    filters = Filters(languages)
    if languages:
        totals = rows.sparkSession.createDataFrame(list(sizes.items()), "lang string, docs bigint")
        grams = rows.mapInArrow(lean(count), "lang string, gram bigint, n bigint").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
        grams = grams.join(F.broadcast(totals), "lang").where((F.col("n") >= F.col("docs") * least_share) & ((F.col("n") >= 2) | (F.col("docs") < 2)))
        got = grams.select("lang", "gram").toPandas()
        for i, lang in enumerate(languages):
            filters.add(i, got["gram"][got["lang"] == lang].to_numpy(np.int64).view(np.uint64))
    filters.finish()
    return filters


def held_out(doc_id: Column, parts: int, which: int) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string")) % parts == which, F.lit(False))


def identified(docs: DataFrame, filters: Filters, keep: list[str]) -> DataFrame:
    """The columns `keep`, lang_pred, score."""
    shared = docs.sparkSession.sparkContext.broadcast(filters)
    fields = ", ".join(f"{c} {docs.schema[c].dataType.simpleString()}" for c in keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for first, texts in _texts(b.column("_text")):
                names, score = shared.value.decide(texts)
                yield pa.record_batch({**{c: b.column(c).slice(first, len(texts)) for c in keep}, "lang_pred": pa.array(names, pa.string()), "score": pa.array(score, pa.float64())})

    return docs.select(*keep, F.col("text").alias("_text")).mapInArrow(lean(run), f"{fields}, lang_pred string, score double")


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text", "lang", held_out(F.col("doc_id"), 4, 2).alias("held_out"))
    known = bounded_sample(docs.where(~F.col("held_out") & F.col("lang").isNotNull()), "doc_id", TRAIN_DOCS)
    filters = learn(written(known.select("text", "lang"), "language-training"))
    return identified(docs, filters, ["doc_id", "held_out"])
