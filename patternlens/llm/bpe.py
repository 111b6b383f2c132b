"""Byte-pair encoding by a deterministic automaton, and decoding by its arc labels.

The automaton reads tokens and accepts exactly the token sequences that the merges produce. It starts as one state with an arc
for each byte. Each merge (u, v) -> w, in order, adds a gadget: the arcs u are led to a copy of their state that has no arc v, and
wherever an arc u begins, an arc w to where v led is added. By induction all arcs of one label end in one state, a merge adds one
state at most, and no state loses an arc. So the automaton is held as each label's end state and each state's parent, lost arc
and time of birth; the arc (state, w) exists if no ancestor down to the birth of w lost it and that ancestor has the arc of w's left
part. Answers are kept in a transition table (state, label) -> next state.

A word's encoding is the one path from the start whose labels spell the word; it is found longest label first, going back where an
arc is missing, with dead ends remembered, so a word of n bytes costs O(n * longest label) table look-ups at most.

Texts are split into words as byte-level BPE does and each distinct word of a worker is encoded once (the memory of words is
bounded). Special tokens of the vocabulary file are found first, as the tokenizers library does.

Scale: one pass over the documents without a shuffle. Defined cases: null text counts as empty and has no tokens; any text is
encoded whole; repeated rows and null ids pass; other columns are not looked at.
"""

from __future__ import annotations

import hashlib
import json
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession

from patternlens.llm.common import default_tokenizer, documents, lean
from patternlens.llm.word_table import Splitter

# Fixed value: the word pattern of byte-level BPE vocabularies.
WORD_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
WORDS = regex.compile(WORD_PATTERN)  # word_table works the same split out with numpy


def byte_symbols() -> dict[str, int]:
    """The printable character that stands for each byte in byte-level vocabulary files: itself if it is printable, or else the next free one from 256 on."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    other = [b for b in range(256) if b not in set(own)]
    return {chr(b): b for b in own} | {chr(256 + i): b for i, b in enumerate(other)}


class MergeAutomaton:
    def __init__(self, vocabulary: dict[str, int], merges: list[tuple[str, str]]):
        symbols = byte_symbols()
        spell = lambda token: bytes(symbols[c] for c in token)
        self.id_of = {spell(t): i for t, i in vocabulary.items()}
        self.labels: list[bytes] = [b""] * (max(vocabulary.values()) + 1)
        for b, i in self.id_of.items():
            self.labels[i] = b
        n = len(self.labels)
        self.end = [-1] * n  # the state where the arcs of a label end
        self.made = [-2] * n  # when the label came up: -1 for bytes, else the merge's number
        self.left = [-1] * n
        self.parent, self.lost, self.born = [-1], [-1], [-1]
        self._arcs: dict[int, int] = {}
        for b in range(256):
            if (i := self.id_of.get(bytes([b]))) is not None:
                self.end[i], self.made[i] = 0, -1
        for number, (a, b) in enumerate(merges):
            self._gadget(number, vocabulary[a], vocabulary[b], vocabulary[a + b])
        self._arcs.clear()
        lengths: dict[bytes, set[int]] = {}
        for token, i in self.id_of.items():
            if self.made[i] > -2:
                lengths.setdefault(token[:2], {1}).add(len(token))
        self._lengths = {k: sorted(v, reverse=True) for k, v in lengths.items()}

    def _gadget(self, number: int, u: int, v: int, w: int) -> None:
        state = self.end[u]
        if self.made[u] == -2 or self.made[v] == -2 or not self._has(state, v):
            return  # the pair never stands side by side: the merge can't apply
        after = self.end[v]
        self.parent.append(state)
        self.lost.append(v)
        self.born.append(number)
        self.end[u] = len(self.parent) - 1
        self.end[w], self.made[w], self.left[w] = after, number, u

    @property
    def states(self) -> int:
        return len(self.parent)

    def _has(self, state: int, w: int) -> bool:
        while True:
            made = self.made[w]
            while self.born[state] > made:
                if self.lost[state] == w:
                    return False
                state = self.parent[state]
            if made == -1:
                return True
            w = self.left[w]

    def step(self, state: int, label: int) -> int:
        """Where the arc leads, or -1."""
        key = state << 32 | label
        to = self._arcs.get(key)
        if to is None:
            to = self._arcs[key] = self.end[label] if self.made[label] > -2 and self._has(state, label) else -1
            if len(self._arcs) > 200_000:
                self._arcs = {}
        return to

    def encode(self, word: bytes) -> list[int]:
        n, id_of, step = len(word), self.id_of, self.step
        path: list[int] = []
        at, state, dead = 0, 0, set()
        trail: list[tuple[int, int, Iterator[int]]] = []
        tries = self._tries(word, 0)
        while at < n:
            for k in tries:
                if k > n - at or (token := id_of.get(word[at : at + k])) is None or (to := step(state, token)) < 0 or (at + k, to) in dead:
                    continue
                trail.append((at, state, tries))
                path.append(token)
                at, state = at + k, to
                tries = self._tries(word, at)
                break
            else:
                dead.add((at, state))
                at, state, tries = trail.pop()
                path.pop()
        return path

    def _tries(self, word: bytes, at: int) -> Iterator[int]:
        found = self._lengths.get(word[at : at + 2])
        return iter(found if found is not None else (1,)) if at + 1 < len(word) else iter((1,))

    def decode(self, ids: np.ndarray) -> bytes:
        labels = self.labels
        return b"".join([labels[i] for i in ids.tolist()])


class Codec:
    """Texts to token ids and back, with a bounded memory of the words seen."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]]
        self.automaton = MergeAutomaton(model["vocab"], merges)
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        for text, i in self.special.items():
            self.automaton.labels.extend([b""] * (i + 1 - len(self.automaton.labels)))
            self.automaton.labels[i] = text.encode()
        self.encode_all = Splitter(self.special, lambda words: [self.automaton.encode(w.encode()) for w in words])

    def encode(self, text: str) -> bytes:
        return self.encode_all([text])[0].astype("<u4").tobytes()

    def decode(self, ids: bytes) -> bytes:
        """The text in UTF-8; bytes that are no UTF-8 are replaced, as the library does."""
        raw = self.automaton.decode(np.frombuffer(ids, "<u4"))
        return raw.decode("utf-8", "replace").encode()


@lru_cache(maxsize=2)
def codec(path: str) -> Codec:
    return Codec(path)


def encoded(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, ids (binary, little-endian unsigned 32-bit integers)."""
    path = path or default_tokenizer()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(path)
        for b in batches:
            for i in range(0, b.num_rows, 128):
                part = b.slice(i, 128)
                yield pa.record_batch({"doc_id": part.column("doc_id"), "ids": pa.array([x.astype("<u4").tobytes() for x in c.encode_all([t or "" for t in part.column("text").to_pylist()])], pa.binary())})

    return docs.select("doc_id", "text").mapInArrow(lean(run), f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, ids binary")


def decoded(rows: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, text of rows (doc_id, ids)."""
    path = path or default_tokenizer()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(path)
        for b in batches:
            yield pa.record_batch({"doc_id": b.column("doc_id"), "text": pa.array([c.decode(x or b"").decode() for x in b.column("ids").to_pylist()], pa.string())})

    return rows.select("doc_id", "ids").mapInArrow(lean(run), f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, text string")


def bpe_digest(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256."""
    path = path or default_tokenizer()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(path)
        for b in batches:
            for i in range(0, b.num_rows, 128):
                part = b.slice(i, 128)
                n, digest, back = [], [], []
                for x in c.encode_all([t or "" for t in part.column("text").to_pylist()]):
                    ids = x.astype("<u4").tobytes()
                    n.append(len(x))
                    digest.append(hashlib.sha256(ids).hexdigest())
                    back.append(hashlib.sha256(c.decode(ids)).hexdigest())
                yield pa.record_batch({"doc_id": part.column("doc_id"), "n_tokens": pa.array(n, pa.int64()), "ids_sha256": pa.array(digest, pa.string()), "decoded_sha256": pa.array(back, pa.string())})

    return docs.select("doc_id", "text").mapInArrow(lean(run), f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, n_tokens bigint, ids_sha256 string, decoded_sha256 string")


def encoded_checked(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, source, ids (array of int), n_tokens, whole: whether the ids decode to the text."""
    path = path or default_tokenizer()
    kinds = {c: docs.schema[c].dataType.simpleString() for c in ("doc_id", "source")}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(path)
        for b in batches:
            for i in range(0, b.num_rows, 128):
                part = b.slice(i, 128)
                texts = [t or "" for t in part.column("text").to_pylist()]
                ids = c.encode_all(texts)
                n = np.array([len(x) for x in ids], np.int64)
                ends = np.concatenate(([0], np.cumsum(n)))
                lists = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate(ids).astype(np.int32) if ids else [], pa.int32()))
                whole = [c.decode(x.astype("<u4").tobytes()) == t.encode() for x, t in zip(ids, texts, strict=True)]
                yield pa.record_batch({"doc_id": part.column("doc_id"), "source": part.column("source"), "ids": lists, "n_tokens": pa.array(n), "whole": pa.array(whole, pa.bool_())})

    return docs.select("doc_id", "source", "text").mapInArrow(lean(run), f"doc_id {kinds['doc_id']}, source {kinds['source']}, ids array<int>, n_tokens bigint, whole boolean")


def op2_bpe_automaton(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe_digest(documents(spark, sf_dir))
