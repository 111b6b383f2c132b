"""Token ids in binary files: patched frame-of-reference blocks.

A file holds segments; a segment is a row of a Parquet file, so that any store Spark writes to can hold it. The payload of a segment is

    magic "PFR1" | ids (u4) | blocks (u4) | where each block begins, from the end of this index (u4 each) | blocks

and a block of 256 ids (the last may be shorter)

    minimum (u4) | width (u1) | exceptions (u2) | ids less the minimum, cut to `width` bits, packed | places (u1 each) | whole values (u4 each)

where the width fits the 90th of a hundred ids in order (or the largest, if that takes fewer bytes) and larger ones are exceptions. All integers are little-endian. Beside the payload a segment
names its documents, their lengths, its file and place, and how many ids of its file come before it; so a block is found by its
index and a document by the lengths alone.

Documents are dealt to files by ranges of doc_id and lie there in ascending order (null first, equal ids by text), so the files in
order hold all ids in ascending doc_id order. Where a document begins is the sum of the files before (one number a file,
broadcast: files are as many as shuffle partitions) and of what its segment says.

Encoding is the tokenizers library's, called once for each distinct word of a worker (its own word split is applied first, so
pieces are what the library would see in the text).

Scale: one shuffle of the texts by range; tasks stream over Arrow batches and hold one segment (and at least one document) at a
time. Defined cases: null text counts as empty and holds the end id alone; an empty table gives no file and an empty result; other
columns are not looked at.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from patternlens.llm.common import default_tokenizer, documents, lean, written
from patternlens.llm.word_table import Splitter

BLOCK, SEGMENT_IDS, FITS, MAGIC = 256, 1 << 16, 90, b"PFR1"
END_ID = 2


def _widths(x: np.ndarray) -> np.ndarray:
    """Bits that each of the integers takes (0 for 0)."""
    return np.frexp(x.astype(np.float64))[1].astype(np.int64)


def pack(ids: np.ndarray) -> bytes:
    """A segment's payload."""
    n = len(ids)
    blocks = -(-n // BLOCK)
    lengths = np.full(blocks, BLOCK)
    if blocks:
        lengths[-1] = n - BLOCK * (blocks - 1)
    padded = np.zeros(blocks * BLOCK, np.int32 if not n or ids.max() < 1 << 31 else np.int64)
    padded[:n] = ids
    if n < len(padded):
        padded[n:] = ids[-1]
    x = padded.reshape(blocks, BLOCK)
    low = x.min(axis=1)
    x = x - low[:, None]
    full = _widths(x.max(axis=1))
    width = _widths(np.partition(x, BLOCK * FITS // 100, axis=1)[:, BLOCK * FITS // 100]) if blocks else full
    over = x >= (1 << width)[:, None].astype(x.dtype) if width.max(initial=0) < 31 else x >= (1 << width)[:, None]
    over &= np.arange(BLOCK) < lengths[:, None]
    dearer = 5 * over.sum(axis=1) > (full - width) * lengths // 8  # then no exceptions
    width = np.where(dearer, full, width)
    over[dearer] = False
    extra = over.sum(axis=1)
    bodies: list[bytes] = [b""] * blocks
    for w in np.unique(width):
        which = np.flatnonzero(width == w)
        if w == 0:
            continue
        some = x[which].astype(np.uint16) if w <= 16 else x[which]
        bits = (some[:, :, None] >> np.arange(w, dtype=some.dtype) & some.dtype.type(1)).astype(np.uint8)
        packed = np.packbits(bits.reshape(len(which), -1), axis=1, bitorder="little")
        for row, k in zip(packed, which, strict=True):
            bodies[k] = row[: -(-int(lengths[k]) * int(w) // 8)].tobytes()
    out, starts, at = [], [], 0
    for k in range(blocks):
        places = np.flatnonzero(over[k])
        body = b"".join((np.uint32(low[k]).tobytes(), np.uint8(width[k]).tobytes(), np.uint16(extra[k]).tobytes(), bodies[k], places.astype(np.uint8).tobytes(), (x[k][places] + low[k]).astype("<u4").tobytes()))
        starts.append(at)
        at += len(body)
        out.append(body)
    return b"".join((MAGIC, np.uint32(n).tobytes(), np.uint32(blocks).tobytes(), np.array(starts, "<u4").tobytes(), *out))


def unpack_block(payload: bytes, k: int) -> np.ndarray:
    """Block k alone, by the index."""
    n, blocks = (int(v) for v in np.frombuffer(payload, "<u4", 2, 4))
    at = 12 + 4 * blocks + int(np.frombuffer(payload, "<u4", 1, 12 + 4 * k)[0])
    length = BLOCK if k < blocks - 1 else n - BLOCK * (blocks - 1)
    low, width, extra = int(np.frombuffer(payload, "<u4", 1, at)[0]), payload[at + 4], int(np.frombuffer(payload, "<u2", 1, at + 5)[0])
    at += 7
    used = -(-length * width // 8)
    if width:
        bits = np.unpackbits(np.frombuffer(payload, np.uint8, used, at), bitorder="little")[: length * width].reshape(length, width)
        out = bits @ (1 << np.arange(width)) + low
    else:
        out = np.full(length, low)
    at += used
    if extra:
        out[np.frombuffer(payload, np.uint8, extra, at)] = np.frombuffer(payload, "<u4", extra, at + extra)
    return out.astype("<u4")


def unpack(payload: bytes) -> np.ndarray:
    if payload[:4] != MAGIC:
        raise ValueError("not a segment of token ids")
    n, blocks = (int(v) for v in np.frombuffer(payload, "<u4", 2, 4))
    if not n:
        return np.zeros(0, "<u4")
    starts = np.frombuffer(payload, "<u4", blocks, 12).astype(np.int64) + 12 + 4 * blocks
    raw = np.frombuffer(payload, np.uint8)
    head = raw[starts[:, None] + np.arange(7)]
    low = np.ascontiguousarray(head[:, :4]).view("<u4").ravel().astype(np.int64)
    width = head[:, 4].astype(np.int64)
    extra = np.ascontiguousarray(head[:, 5:7]).view("<u2").ravel().astype(np.int64)
    out = np.repeat(low, BLOCK).reshape(blocks, BLOCK)
    whole = blocks if n % BLOCK == 0 else blocks - 1
    for w in np.unique(width[:whole]):
        if w:
            which = np.flatnonzero(width[:whole] == w)
            packed = raw[starts[which][:, None] + 7 + np.arange(BLOCK * w // 8)]
            bits = np.unpackbits(packed, axis=1, bitorder="little").reshape(len(which), BLOCK, w)
            exact = np.float32 if w <= 24 else np.float64  # holds any integer of w bits
            out[which] += (bits.astype(exact) @ (1 << np.arange(w)).astype(exact)).astype(np.int64)
    flat = out.ravel()
    for k in np.flatnonzero(extra[:whole]):
        at, e = starts[k] + 7 + BLOCK * width[k] // 8, extra[k]
        flat[k * BLOCK + raw[at : at + e]] = np.frombuffer(payload, "<u4", e, at + e)
    if whole < blocks:
        flat[whole * BLOCK : n] = unpack_block(payload, blocks - 1)
    return flat[:n].astype("<u4")


def library_words(path: str) -> Splitter:
    """Texts to ids by the tokenizers library, each distinct word that a worker remembers once."""
    from tokenizers import Tokenizer, pre_tokenizers

    words = Tokenizer.from_file(path)
    words.no_truncation()
    words.no_padding()
    words.pre_tokenizer = pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)  # they are split already
    special = {t.content: i for i, t in words.get_added_tokens_decoder().items()}
    return Splitter(special, lambda new: [e.ids for i in range(0, len(new), 1000) for e in words.encode_batch_fast(new[i : i + 1000], add_special_tokens=False)])


@lru_cache(maxsize=2)
def library_encoder(path: str) -> Splitter:
    import os

    os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a task has one core
    return library_words(path)


SCHEMA = "file int, segment int, before bigint, n_ids bigint, doc_ids array<{0}>, lengths array<bigint>, payload binary"


def token_segments(docs: DataFrame, path: str | None = None, end_id: int = END_ID) -> DataFrame:
    """The segments of the files, in ascending doc_id order."""
    path = path or default_tokenizer()
    kind = docs.schema["doc_id"].dataType

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, file, segment, before = library_encoder(path), TaskContext.get().partitionId(), 0, 0
        end = np.array([end_id], np.uint32)
        held: list[np.ndarray] = []
        names: list = []
        size = 0

        def flush() -> pa.RecordBatch:
            nonlocal segment, before, size
            ids = np.concatenate(held)
            lengths = [len(x) for x in held]
            row = {"file": pa.array([file], pa.int32()), "segment": pa.array([segment], pa.int32()), "before": pa.array([before], pa.int64()), "n_ids": pa.array([len(ids)], pa.int64()), "doc_ids": pa.array([names], pa.list_(id_type)), "lengths": pa.array([lengths], pa.list_(pa.int64())), "payload": pa.array([pack(ids)], pa.binary())}
            segment, before, size = segment + 1, before + len(ids), 0
            held.clear()
            names.clear()
            return pa.record_batch(row)

        for b in batches:
            id_type = b.column("doc_id").type
            for i in range(0, b.num_rows, 128):
                part = b.slice(i, 128)
                for name, ids in zip(part.column("doc_id").to_pylist(), encode([t or "" for t in part.column("text").to_pylist()]), strict=True):
                    held.append(np.concatenate((ids, end)))
                    names.append(name)
                    size += len(ids) + 1
                    if size >= SEGMENT_IDS:
                        yield flush()
        if held:
            yield flush()

    rows = docs.select("doc_id", "text").repartitionByRange(F.col("doc_id")).sortWithinPartitions("doc_id", "text")
    return rows.mapInArrow(lean(run), SCHEMA.format(kind.simpleString()))


def write_files(docs: DataFrame, folder: str, path: str | None = None) -> None:
    token_segments(docs, path).write.parquet(folder)


def read_documents(segments: DataFrame) -> DataFrame:
    """doc_id, file, before (ids of the file before the document), ids (binary): every document, from the payloads."""
    return _from_segments(segments, "ids binary", lambda x: x.tobytes(), pa.binary())


def _from_segments(segments: DataFrame, column: str, of, kind: pa.DataType) -> DataFrame:
    name = column.split()[0]
    id_type = segments.schema["doc_ids"].dataType.elementType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for k in range(b.num_rows):
                one = b.slice(k, 1)
                ids = unpack(one.column("payload")[0].as_py())
                names = one.column("doc_ids").flatten()
                lengths = one.column("lengths").flatten().to_numpy()
                ends = np.cumsum(lengths)
                starts = ends - lengths
                n = len(lengths)
                yield pa.record_batch({"doc_id": names, "file": pa.array(np.full(n, one.column("file")[0].as_py()), pa.int32()), "before": pa.array(starts + one.column("before")[0].as_py(), pa.int64()), "n_tokens": pa.array(lengths, pa.int64()), name: pa.array([of(ids[i:j]) for i, j in zip(starts, ends, strict=True)], kind)})

    return segments.mapInArrow(lean(run), f"doc_id {id_type}, file int, before bigint, n_tokens bigint, {column}")


def file_digest(segments: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32, read back from the segments."""
    files = segments.groupBy("file").agg(F.sum("n_ids").alias("n"))
    base = F.coalesce(F.sum("n").over(W.orderBy("file").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    files = files.select(F.col("file").alias("_f"), base.alias("_base"))
    rows = _from_segments(segments, "ids_crc32 bigint", lambda x: zlib.crc32(x.tobytes()), pa.int64())
    return rows.join(F.broadcast(files), F.col("file") == F.col("_f")).select("doc_id", (F.col("_base") + F.col("before")).alias("start"), "n_tokens", "ids_crc32")


def op10_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return file_digest(written(token_segments(documents(spark, sf_dir)), "token-files"))
