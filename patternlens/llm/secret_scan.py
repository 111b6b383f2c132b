"""Secret scans by grammar inference.

Fixed patterns find credentials of three known kinds. A bounded number of those found, by hash over all documents, are labelled examples of their kind: each
kind's examples make a prefix tree over symbols, where a symbol is a character's class, or the character itself at a place where nearly all examples have
it. States whose ends and continuations are statistically compatible (Hoeffding's bound on their frequencies, all the way down) are merged: first those of
one depth, which gathers the evidence that a tree of random strings spreads over its branches, then those of different depths, which gives loops. What
is left is a probabilistic automaton of the kind's format: a chain where the length is fixed, a loop where it is free. Ordinary tokens of some of the documents
give an automaton of their own. Then every token-like run of 8 characters and more is scored: its bits per character under the best format must be as few
as those of nearly all examples that were held out of that kind's automaton, and clearly fewer than the ordinary automaton's. Such runs outside the known
credentials are added as spans of kind `format`.

Scale: the examples are the EXAMPLES with the smallest hashes of each kind (a task keeps so many, and so do the tables it leaves); examples longer than LONGEST teach nothing, but
runs of any length are scored. ORDINARY ordinary tokens come from about ORDINARY_DOCS documents by hash at most. The automata (some hundred states) are broadcast. Two passes in Arrow batches;
no text is shuffled.

Defined cases: null text counts as empty and has no spans; a kind with fewer than LEAST_EXAMPLES examples adds nothing; spans count code points,
end exclusive; spans of one kind never overlap; equal starts go in the order of KINDS; repeated rows and null ids pass; other columns are not looked at.
"""

from __future__ import annotations

import hashlib
import heapq
import math
import re
from collections import Counter, defaultdict
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from patternlens.llm.common import documents, lean, written

# The patterns of the known kinds, in the order of KINDS, and the least length of what they find.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
ACCESS = re.compile(r"AKIA[A-Z0-9]+", re.A)
HEX = re.compile(r"[0-9a-f]{32,}", re.A)
ASSIGN_LEAST, ACCESS_LEAST = 8, 16
KINDS = ("assign", "access", "hex", "format")

RUN = re.compile(r"(?<![A-Za-z0-9+/_=-])[A-Za-z0-9+/_=-]{8,}", re.A)
#: Examples of a kind, how many a kind needs, and the longest that teach; ordinary tokens, and the documents they come from.
EXAMPLES, LEAST_EXAMPLES, LONGEST, ORDINARY, ORDINARY_DOCS = 600, 30, 256, 2000, 8000
#: Bits per character by which a format must beat the ordinary automaton; share of the held-out examples that its threshold lets through.
MARGIN, PASSES = 0.5, 0.95
#: A character stands for itself at a place where this share of the examples have it.
FIXED = 0.9
#: Bits of what an automaton has not seen.
UNSEEN = 12.0
#: Answers about tokens that a worker remembers.
MOST_KNOWN = 200_000

Span = tuple[str, int, int]


def base_spans(text: str) -> list[Span]:
    low = text.lower()
    out: list[Span] = []
    if any(w in low for w in ("passw", "secret", "token", "api")) or not text.isascii():
        out += [("assign", m.start(), m.end()) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= ASSIGN_LEAST]
    if "AKIA" in text:
        out += [("access", m.start(), m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= ACCESS_LEAST]
    out += [("hex", m.start(), m.end()) for m in HEX.finditer(text)]
    return ordered(out)


def ordered(spans: Iterable[Span]) -> list[Span]:
    return sorted(spans, key=lambda s: (s[1], KINDS.index(s[0]), s[2]))


def joined(spans: Iterable[Span]) -> str:
    return ",".join(f"{k}:{i}:{j}" for k, i, j in spans)


def _classes() -> dict[int, str]:
    """Characters by class: digit, a-f, g-z, A-Z; others stand for themselves."""
    out = {c: "d" for c in range(48, 58)} | {c: "h" for c in range(97, 103)} | {c: "l" for c in range(103, 123)} | {c: "U" for c in range(65, 91)}
    return out


CLASSES = _classes()
#: Bits that a character takes once its class is known.
WITHIN = {"d": math.log2(10), "h": math.log2(6), "l": math.log2(20), "U": math.log2(26)}


#: Characters that stand for themselves are moved here, apart from those that stand for their class.
_OWN = 0xE000


class Automaton:
    """A probabilistic automaton learned from strings."""

    def __init__(self, examples: list[str], alpha: float = 0.05):
        self._bound = math.sqrt(0.5 * math.log(2 / alpha))
        places: dict[int, Counter] = defaultdict(Counter)
        for x in examples:
            for i, c in enumerate(x):
                places[i][c] += 1
        most = {i: n.most_common(1)[0] for i, n in places.items()}
        self.fixed = {i: c for i, (c, n) in most.items() if n >= FIXED * places[i].total() and places[i].total() >= LEAST_EXAMPLES}
        self._next: list[dict[str, int]] = [{}]
        self._flow: list[Counter] = [Counter()]  # how often each symbol leaves the state
        self._ends, self._visits, self._rep = [0], [0], [0]
        for x in examples:
            self._insert(self.symbols(x))
        self._merge_depths()
        self._merge_all()
        self._compile()

    def symbols(self, token: str) -> str:
        x = token.translate(CLASSES)
        own = [i for i, c in self.fixed.items() if i < len(token) and token[i] == c]
        if not own:
            return x
        out = list(x)
        for i in own:
            out[i] = chr(_OWN + ord(token[i]))
        return "".join(out)

    def _insert(self, x: str) -> None:
        q = 0
        self._visits[0] += 1
        for c in x:
            self._flow[q][c] += 1
            if c not in self._next[q]:
                self._next[q][c] = len(self._next)
                self._next.append({})
                self._flow.append(Counter())
                self._ends.append(0)
                self._visits.append(0)
                self._rep.append(len(self._rep))
            q = self._next[q][c]
            self._visits[q] += 1
        self._ends[q] += 1

    def _find(self, q: int) -> int:
        while self._rep[q] != q:
            self._rep[q] = self._rep[self._rep[q]]
            q = self._rep[q]
        return q

    def _differ(self, a: int, n: int, b: int, m: int) -> bool:
        return abs(a / n - b / m) > self._bound * (1 / math.sqrt(n) + 1 / math.sqrt(m))

    def _compatible(self, p: int, q: int) -> bool:
        todo, seen = [(p, q)], set()
        while todo:
            p, q = (self._find(x) for x in todo.pop())
            if p == q or (p, q) in seen:
                continue
            seen.add((p, q))
            n, m = self._visits[p], self._visits[q]
            if self._differ(self._ends[p], n, self._ends[q], m):
                return False
            for c in self._flow[p].keys() | self._flow[q].keys():
                if self._differ(self._flow[p][c], n, self._flow[q][c], m):
                    return False
                if c in self._next[p] and c in self._next[q]:
                    todo.append((self._next[p][c], self._next[q][c]))
        return True

    def _join(self, p: int, q: int) -> None:
        """Make q one with p, and what equal symbols lead to from both."""
        todo = [(p, q)]
        while todo:
            p, q = (self._find(x) for x in todo.pop())
            if p == q:
                continue
            self._rep[q] = p
            self._visits[p] += self._visits[q]
            self._ends[p] += self._ends[q]
            self._flow[p].update(self._flow[q])
            for c, to in self._next[q].items():
                if c in self._next[p]:
                    todo.append((self._next[p][c], to))
                else:
                    self._next[p][c] = to

    def _after(self, states: Iterable[int]) -> list[int]:
        """What the states lead to, each once, the most visited first."""
        out = {self._find(to) for q in states for to in self._next[self._find(q)].values()}
        return sorted(out, key=lambda q: (-self._visits[q], q))

    def _place(self, q: int, among: list[int]) -> bool:
        for r in among:
            if self._compatible(r, q):
                self._join(r, q)
                return True
        return False

    def _merge_depths(self) -> None:
        layer = [0]
        while layer:
            kept: list[int] = []
            for q in self._after(layer):
                if not self._place(q, kept):
                    kept.append(q)
            layer = kept

    def _merge_all(self) -> None:
        kept = [0]
        while border := [q for q in self._after(kept) if q not in kept]:
            if self._place(border[0], kept):
                kept = list(dict.fromkeys(map(self._find, kept)))
            else:
                kept.append(border[0])
        self._kept = kept

    def _compile(self) -> None:
        order = {q: i for i, q in enumerate(self._kept)}
        self.table: list[dict[str, tuple[int, float]]] = []
        self.end_bits: list[float] = []
        for q in self._kept:
            n = self._visits[q] + 0.1 * (len(WITHIN) + 6)
            self.table.append({c: (order[self._find(to)], WITHIN.get(c, 0.0) - math.log2((self._flow[q][c] + 0.1) / n)) for c, to in self._next[q].items()})
            self.end_bits.append(-math.log2((self._ends[q] + 0.1) / n))
        self.states = len(self._kept)
        del self._next, self._flow, self._ends, self._visits, self._rep, self._kept

    def bits(self, token: str) -> float:
        """Bits per character, the choice within a class and the end included."""
        q, total = 0, 0.0
        for c in self.symbols(token):
            found = self.table[q].get(c)
            if found is None:
                total += UNSEEN + WITHIN.get(c, 0.0)
            else:
                q, cost = found
                total += cost
        return (total + self.end_bits[q]) / max(1, len(token))


def _credential(text: str, kind: str, i: int, j: int) -> str:
    return ASSIGN.match(text, i).group(2) if kind == "assign" else text[i:j]


def runs(text: str, base: list[Span]) -> Iterator[tuple[int, int]]:
    """Token-like runs that no known credential touches. base: in the order of starts."""
    k, reach = 0, 0
    for m in RUN.finditer(text):
        i, j = m.span()
        while k < len(base) and base[k][1] < j:
            reach = max(reach, base[k][2])
            k += 1
        if reach <= i:
            yield i, j


class Grammar:
    """The kinds' automata with their thresholds, and that of ordinary tokens."""

    def __init__(self, examples: dict[str, list[str]], ordinary: list[str]):
        self.kinds: dict[str, tuple[Automaton, float]] = {}
        for kind, xs in sorted(examples.items()):
            if len(xs) >= LEAST_EXAMPLES:
                held = xs[::4]
                a = Automaton([x for i, x in enumerate(xs) if i % 4])
                bits = sorted(a.bits(x) for x in held)
                self.kinds[kind] = (a, bits[min(len(bits) - 1, int(PASSES * len(bits)))])
        self.ordinary = Automaton(ordinary) if ordinary else None
        self._known: dict[str, bool] = {}

    def likely(self, token: str) -> bool:
        """Is the token in a format of credentials rather than an ordinary one?"""
        known = self._known.get(token)
        if known is None:
            best = min((b for a, limit in self.kinds.values() if (b := a.bits(token)) <= limit), default=None)
            known = best is not None and (self.ordinary is None or best + MARGIN <= self.ordinary.bits(token))
            if len(self._known) >= MOST_KNOWN:
                self._known.clear()
            self._known[token] = known
        return known

    def spans(self, text: str) -> tuple[list[Span], list[Span]]:
        """The known credentials, and all spans."""
        base = base_spans(text)
        more = [("format", i, j) for i, j in runs(text, base) if self.likely(text[i:j])] if self.kinds else []
        return base, ordered(base + more)


def examples(docs: DataFrame, ordinary_docs: int = ORDINARY_DOCS) -> DataFrame:
    """kind, h, example: what the fixed patterns find in all documents, and ordinary tokens of about ordinary_docs of them; of each kind those of the smallest hashes of a task."""
    share = min(1.0, 0.95 * ordinary_docs / max(1, docs.count()))
    chosen = F.pmod(F.xxhash64(F.lit(11), F.col("doc_id")), F.lit(1_000_000)) < int(share * 1_000_000)

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept: dict[str, list[tuple[int, str]]] = defaultdict(list)  # heaps, the largest hash on top
        have: dict[str, set[str]] = defaultdict(set)

        def add(kind: str, x: str, most: int) -> None:
            if len(x) > LONGEST or x in have[kind]:
                return
            h = int.from_bytes(hashlib.blake2b(x.encode(), digest_size=7).digest(), "little")
            if len(kept[kind]) < most:
                heapq.heappush(kept[kind], (-h, x))
            elif -h > kept[kind][0][0]:
                have[kind].discard(heapq.heapreplace(kept[kind], (-h, x))[1])
            else:
                return
            have[kind].add(x)

        for b in batches:
            for t, some in zip(b.column("text").to_pylist(), b.column("chosen").to_pylist(), strict=True):
                base = base_spans(t or "")
                for kind, i, j in base:
                    add(kind, _credential(t, kind, i, j), EXAMPLES)
                if some and t:
                    for i, j in runs(t, base):
                        add("ordinary", t[i:j], ORDINARY)
        rows = [(k, -h, x) for k, xs in kept.items() for h, x in xs]
        yield pa.record_batch({"kind": pa.array([k for k, _, _ in rows], pa.string()), "h": pa.array([h for _, h, _ in rows], pa.int64()), "example": pa.array([x for _, _, x in rows], pa.string())})

    return docs.select("text", chosen.alias("chosen")).mapInArrow(lean(find), "kind string, h bigint, example string").distinct()


def learn(docs: DataFrame, ordinary_docs: int = ORDINARY_DOCS) -> Grammar:
    rows = written(examples(docs, ordinary_docs), "secret-examples")
    found = {k: [r["example"] for r in rows.where(F.col("kind") == k).orderBy("h", "example").limit(n).collect()] for k, n in (*((k, EXAMPLES) for k in KINDS[:3]), ("ordinary", ORDINARY))}
    ordinary = found.pop("ordinary")
    return Grammar(found, ordinary)


def measured(grammar: Grammar, credentials: dict[str, list[str]], ordinary: list[str]) -> dict[str, float]:
    """How the automata alone tell credentials (which the fixed patterns found) from ordinary tokens: recall of each kind, and of all tokens called likely the share that are credentials."""
    hits = {k: [grammar.likely(x) for x in xs] for k, xs in credentials.items() if xs}
    true, false = sum(map(sum, hits.values())), sum(map(grammar.likely, ordinary))
    return {k: sum(h) / len(h) for k, h in hits.items()} | {"precision": true / max(1, true + false), "false_share": false / max(1, len(ordinary))}


def secrets(docs: DataFrame, grammar: Grammar) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans."""
    shared = docs.sparkSession.sparkContext.broadcast(grammar)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        g = shared.value
        for b in batches:
            counts: dict[str, list[int]] = {k: [] for k in KINDS[:3]}
            digest, spans = [], []
            for t in b.column("text").to_pylist():
                base, every = g.spans(t or "")
                for k, n in counts.items():
                    n.append(sum(s[0] == k for s in base))
                digest.append(hashlib.sha256(joined(base).encode()).hexdigest())
                spans.append(joined(every))
            yield pa.record_batch({"doc_id": b.column("doc_id"), **{f"n_{k}": pa.array(n, pa.int64()) for k, n in counts.items()}, "base_sha256": pa.array(digest, pa.string()), "spans": pa.array(spans, pa.string())})

    return docs.select("doc_id", "text").mapInArrow(lean(run), f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, n_assign bigint, n_access bigint, n_hex bigint, base_sha256 string, spans string")


def redacted(text: str, spans: Iterable[Span], mark: str = "[secret]") -> str:
    """The text with its spans replaced; overlapping ones become one."""
    out, at = [], 0
    for _, i, j in ordered(spans):
        if i >= at:
            out += [text[at:i], mark]
        at = max(at, j)
    return "".join(out) + text[at:]


def op5_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    return secrets(docs, learn(docs))
