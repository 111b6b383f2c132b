"""Byte-level words of many texts at once, and a compact memory of what each word maps to.

The split is the same as `bpe.WORD_PATTERN`'s, worked out from the classes of neighbouring code points with numpy. Words are known by
64-bit hashes of their code points at their places, and each word found is compared with the one that is kept: of two words with one
hash the second is worked out anew each time. Kept code points take two bytes, so words with larger ones are worked out anew too.
"""

from __future__ import annotations

import unicodedata
from collections.abc import Callable
from functools import lru_cache

import numpy as np
import regex

from patternlens.llm.common import mix64

SPACE, LETTER, NUMBER, OTHER = 0, 1, 2, 3
# Unicode's white space.
WHITE = [*range(9, 14), 32, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000]
_PLACES, _SMALL = 64, 512


@lru_cache(maxsize=1)
def classes() -> np.ndarray:
    kind = np.full(0x110000, OTHER, np.uint8)
    for c in range(0x110000):
        k = unicodedata.category(chr(c))[0]
        if k == "L":
            kind[c] = LETTER
        elif k == "N":
            kind[c] = NUMBER
    kind[WHITE] = SPACE
    return kind


@lru_cache(maxsize=1)
def _values() -> np.ndarray:
    p, c = np.meshgrid(np.arange(_PLACES, dtype=np.uint64), np.arange(_SMALL, dtype=np.uint64), indexing="ij")
    return mix64(p << np.uint64(24) | c).ravel()


def word_starts(cp: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Where the words of texts begin; cp: their code points, joined; at: where each text begins (and the end)."""
    n = len(cp)
    if not n:
        return np.zeros(0, np.int64)
    kind = classes()[cp]
    begins = np.append(True, kind[1:] != kind[:-1])
    begins[at[:-1][at[:-1] < n]] = True
    first_of_text = np.zeros(n + 1, bool)
    first_of_text[at] = True
    runs = np.flatnonzero(begins)
    ends = np.append(runs[1:], n)
    # white space before something else: its last character is a word's first if it is a blank, else a word of its own
    led = (kind[runs] == SPACE) & ~first_of_text[ends]
    last = ends[led] - 1
    begins[last] = True
    begins[ends[led][cp[last] == 32]] = False
    # contractions: an apostrophe that begins a word, alone among its kind, and the letters after it
    lone = runs[(cp[runs] == 39) & (ends - runs == 1) & ~first_of_text[ends] & begins[runs]]
    if len(lone):
        lone = lone[kind[lone + 1] == LETTER]
        size = np.diff(np.append(runs, n))[np.searchsorted(runs, lone + 1)]
        a = cp[lone + 1]
        b = np.where(size > 1, cp[np.minimum(lone + 2, n - 1)], 0)
        one = np.isin(a, [ord(c) for c in "stmd"])
        two = ((a == ord("r")) | (a == ord("v"))) & (b == ord("e")) | (a == ord("l")) & (b == ord("l"))
        taken = np.where(one, 1, np.where(two, 2, 0))
        hit = taken > 0
        begins[lone[hit] + 1] = False
        more = lone[hit & (size > taken)] + 1 + taken[hit & (size > taken)]
        begins[more] = True
    return np.flatnonzero(begins)


def word_keys(cp: np.ndarray, starts: np.ndarray) -> np.ndarray:
    lengths = np.diff(np.append(starts, len(cp)))
    place = np.arange(len(cp)) - np.repeat(starts, lengths)
    small = (cp < _SMALL) & (place < _PLACES)
    values = _values()[np.where(small, place * _SMALL + cp, 0)]
    odd = np.flatnonzero(~small)
    if len(odd):
        values[odd] = mix64(place[odd].astype(np.uint64) << np.uint64(24) | cp[odd].astype(np.uint64))
    keys = mix64(np.add.reduceat(values, starts) + lengths.astype(np.uint64))
    keys[keys == 0] = 1
    return keys


def _longer(x: np.ndarray, least: int) -> np.ndarray:
    """x, or a copy with room for `least` and some more."""
    if least <= len(x):
        return x
    out = np.zeros(max(least, len(x) + len(x) // 3), x.dtype)
    out[: len(x)] = x
    return out


class WordTable:
    """Word -> ids, as numpy tables: an open hash table of keys, and all ids in a row. Emptied when it holds `most` words."""

    def __init__(self, of: Callable[[list[str]], list[list[int]]], most: int = 1_000_000):
        self._of, self._most = of, most
        self._bits = int(2 * most - 1).bit_length()
        self._clear()

    def _clear(self) -> None:
        size = 1 << self._bits
        self._keys, self._slot = np.zeros(size, np.uint64), np.zeros(size, np.int32)
        self._n, self._used = 0, 0
        self._from, self._size, self._at, self._length = (np.zeros(1 << 14, np.int32) for _ in range(4))
        self._ids, self._points, self._filled = np.zeros(1 << 16, np.uint32), np.zeros(1 << 18, np.uint16), 0

    def _find(self, keys: np.ndarray) -> np.ndarray:
        """The words' numbers, -1 for those not there."""
        mask = len(self._keys) - 1
        at = (keys >> np.uint64(64 - self._bits)).astype(np.int64)
        there = self._keys[at]
        out = np.where(there == keys, self._slot[at], -1)
        left = np.flatnonzero((there != keys) & (there != 0))
        while len(left):
            at[left] = at[left] + 1 & mask
            there = self._keys[at[left]]
            same = there == keys[left]
            out[left[same]] = self._slot[at[left[same]]]
            left = left[~same & (there != 0)]
        return out

    def _add(self, keys: np.ndarray, words: list[str]) -> None:
        mask = len(self._keys) - 1
        points = np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), "<u4")
        self._points = _longer(self._points, self._filled + len(points))
        self._points[self._filled : self._filled + len(points)] = np.minimum(points, 0xFFFF)
        for key, word, ids in zip(keys.tolist(), words, self._of(words), strict=True):
            at = key >> 64 - self._bits
            while self._keys[at]:
                at = at + 1 & mask
            self._keys[at], self._slot[at] = key, self._n
            if self._n >= len(self._from):
                self._from, self._size, self._at, self._length = (_longer(x, self._n + 1) for x in (self._from, self._size, self._at, self._length))
            if self._used + len(ids) > len(self._ids):
                self._ids = _longer(self._ids, self._used + len(ids))
            self._from[self._n], self._size[self._n] = self._used, len(ids)
            self._ids[self._used : self._used + len(ids)] = ids
            self._at[self._n], self._length[self._n] = self._filled, len(word)
            self._n, self._used, self._filled = self._n + 1, self._used + len(ids), self._filled + len(word)

    def _others(self, cp: np.ndarray, starts: np.ndarray, found: np.ndarray) -> np.ndarray:
        """Which of the words are not the kept words of their numbers, though their hashes are equal."""
        lengths = np.diff(np.append(starts, len(cp)))
        differ = self._length[found] != lengths
        at = np.repeat(self._at[found] - starts, lengths)  # int64, as starts are
        at += np.arange(len(cp))
        wrong = np.take(self._points, at, mode="clip") != cp  # beyond the table's end only if the lengths differ
        if wrong.any():
            differ |= np.logical_or.reduceat(wrong, starts)
        return np.flatnonzero(differ)

    def encode(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all texts, joined, and where each text's begin (and the end)."""
        whole = "".join(texts)
        at = np.concatenate(([0], np.cumsum([len(t) for t in texts], dtype=np.int64)))
        if not whole:
            return np.zeros(0, np.uint32), np.zeros(len(texts) + 1, np.int64)
        cp = np.frombuffer(whole.encode("utf-32-le", "surrogatepass"), "<u4")
        starts = word_starts(cp, at)
        keys = word_keys(cp, starts)
        found = self._find(keys)
        new = np.flatnonzero(found < 0)
        if len(new):
            fresh, where = np.unique(keys[new], return_index=True)
            if self._n + len(fresh) > self._most:
                self._clear()
                fresh, where = np.unique(keys, return_index=True)
                new = np.arange(len(keys))
                if len(fresh) > self._most:  # one batch with more words than the table holds: a larger table
                    self._most = len(fresh)
                    self._bits = int(2 * self._most - 1).bit_length()
                    self._clear()
            ends = np.append(starts[1:], len(cp))
            place = new[where]
            self._add(fresh, [whole[i:j] for i, j in zip(starts[place].tolist(), ends[place].tolist(), strict=True)])
            found[new] = self._find(keys[new])
        size, begin, known = self._size[found].astype(np.int64), self._from[found].astype(np.int64), self._ids
        others = self._others(cp, starts, found)
        if len(others):
            ends = np.append(starts[1:], len(cp))
            made = self._of([whole[i:j] for i, j in zip(starts[others].tolist(), ends[others].tolist(), strict=True)])
            size[others] = [len(x) for x in made]
            begin[others] = self._used + np.cumsum(size[others]) - size[others]
            known = np.concatenate([known[: self._used], *(np.array(x, np.uint32) for x in made)])
        ends = np.cumsum(size)
        ids = known[np.repeat(begin - ends + size, size) + np.arange(ends[-1])]
        first = np.searchsorted(starts, at)
        return ids, np.concatenate(([0], ends))[first]


class Splitter:
    """Texts to ids: special tokens of the vocabulary are found first, as the tokenizers library does, and what is between them is split into words."""

    def __init__(self, special: dict[str, int], of: Callable[[list[str]], list[list[int]]]):
        self.special, self._known = special, WordTable(of)
        self._cut = regex.compile("(" + "|".join(map(regex.escape, sorted(special, key=len, reverse=True))) + ")") if special else None

    def __call__(self, texts: list[str]) -> list[np.ndarray]:
        """The ids of each text; all words that are new are encoded together."""
        cut = {i: [p for p in self._cut.split(t) if p] for i, t in enumerate(texts) if any(s in t for s in self.special)} if self.special else {}
        ids, at = self._known.encode(["" if i in cut else t for i, t in enumerate(texts)] if cut else texts)
        out = [ids[i:j] for i, j in zip(at[:-1], at[1:], strict=True)]
        for i, parts in cut.items():
            own, begin = self._known.encode(["" if p in self.special else p for p in parts])
            out[i] = np.concatenate([np.array([self.special[p]], np.uint32) if p in self.special else own[begin[k] : begin[k + 1]] for k, p in enumerate(parts)])
        return out
