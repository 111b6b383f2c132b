"""Signatures: target states and a regular expression over them, compiled to automata.

Expressions: state names, juxtaposition, `|`, `&` (both hold on the same stretch), `~` (not), `*`, `+`, `?`, `{lo,hi}`, `.` (any state) and
parentheses. Names are letters with digits (`S1`, `idle`) or, in `letters` mode, one letter each. `^` is read as `&` only with caret="and".
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterable, Sequence
from dataclasses import dataclass, field
from functools import lru_cache

# --- syntax --------------------------------------------------------------------------------------------------------------------


class Node:
    """An expression: empty, none, sym, any, cat, or, and, not, star. Equal expressions are one object, so comparing them costs nothing."""

    __slots__ = ("kind", "parts", "name", "number")
    _all: dict[tuple, Node] = {}

    def __new__(cls, kind: str, parts: tuple = (), name: str = "") -> Node:
        key = (kind, tuple(p.number for p in parts), name)
        self = cls._all.get(key)
        if self is None:
            self = cls._all[key] = super().__new__(cls)
            self.kind, self.parts, self.name, self.number = kind, parts, name, len(cls._all)
        return self

    def __reduce__(self) -> tuple:
        return Node, (self.kind, self.parts, self.name)

    def __lt__(self, other: Node) -> bool:
        return self.number < other.number


EMPTY, NONE, ANY = Node("empty"), Node("none"), Node("any")
TOKEN = re.compile(r"\s*(?:(?P<name>[A-Za-z][A-Za-z]*[0-9_]*[A-Za-z0-9_]*)|(?P<rep>\{\s*\d+\s*(?:,\s*\d*\s*)?\})|(?P<op>[()|&~*+?.^]))")


class SignatureError(ValueError):
    pass


def parse(text: str, caret: str = "error", letters: bool = False) -> Node:
    tokens: list[tuple[str, str]] = []
    at = 0
    text = text.rstrip()
    while at < len(text):
        m = TOKEN.match(text, at)
        if not m:
            raise SignatureError(f"can't read {text[at:]!r}")
        kind, value = m.lastgroup, m[m.lastgroup]
        if kind == "name" and letters:
            tokens += [("name", c) for c in value]
        else:
            tokens.append((kind, value))
        at = m.end()
    tokens = [("op", "&") if t == ("op", "^") and caret == "and" else t for t in tokens]
    if ("op", "^") in tokens:
        raise SignatureError("the caret is ambiguous; give caret='and'")
    node, rest = _either(tokens, 0)
    if rest != len(tokens):
        raise SignatureError(f"unexpected {tokens[rest][1]!r}")
    return node


def _either(ts: list, i: int) -> tuple[Node, int]:
    node, i = _both(ts, i)
    while i < len(ts) and ts[i] == ("op", "|"):
        other, i = _both(ts, i + 1)
        node = either(node, other)
    return node, i


def _both(ts: list, i: int) -> tuple[Node, int]:
    node, i = _chain(ts, i)
    while i < len(ts) and ts[i] == ("op", "&"):
        other, i = _chain(ts, i + 1)
        node = both(node, other)
    return node, i


def _chain(ts: list, i: int) -> tuple[Node, int]:
    node = EMPTY
    while i < len(ts) and (ts[i][0] == "name" or ts[i][1] in "(~."):
        part, i = _repeated(ts, i)
        node = chain(node, part)
    return node, i


def _repeated(ts: list, i: int) -> tuple[Node, int]:
    if ts[i] == ("op", "~"):
        if i + 1 >= len(ts):
            raise SignatureError("nothing follows ~")
        part, i = _repeated(ts, i + 1)
        return negated(part), i
    if ts[i] == ("op", "("):
        node, i = _either(ts, i + 1)
        if i >= len(ts) or ts[i] != ("op", ")"):
            raise SignatureError("a parenthesis is not closed")
        i += 1
    elif ts[i][0] == "name":
        node, i = Node("sym", name=ts[i][1]), i + 1
    elif ts[i] == ("op", "."):
        node, i = ANY, i + 1
    else:
        raise SignatureError(f"unexpected {ts[i][1]!r}")
    while i < len(ts) and (ts[i][0] == "rep" or ts[i][1] in "*+?"):
        kind, value = ts[i]
        if value == "*":
            node = star(node)
        elif value == "+":
            node = chain(node, star(node))
        elif value == "?":
            node = either(EMPTY, node)
        else:
            lo, _, hi = value.strip("{} ").partition(",")
            node = times(node, int(lo), int(hi) if hi.strip() else (int(lo) if "," not in value else None))
        i += 1
    return node, i


def chain(a: Node, b: Node) -> Node:
    if NONE in (a, b):
        return NONE
    if a == EMPTY:
        return b
    if b == EMPTY:
        return a
    if a.kind == "cat":
        return Node("cat", (a.parts[0], chain(a.parts[1], b)))
    return Node("cat", (a, b))


def _gather(kind: str, nodes: Iterable[Node]) -> list[Node]:
    out: set[Node] = set()
    for n in nodes:
        out |= set(n.parts) if n.kind == kind else {n}
    return sorted(out)


def either(*nodes: Node) -> Node:
    parts = [n for n in _gather("or", nodes) if n != NONE]
    if negated(NONE) in parts:
        return negated(NONE)
    return NONE if not parts else parts[0] if len(parts) == 1 else Node("or", tuple(parts))


def both(*nodes: Node) -> Node:
    parts = [n for n in _gather("and", nodes) if n != negated(NONE)]
    if NONE in parts:
        return NONE
    return negated(NONE) if not parts else parts[0] if len(parts) == 1 else Node("and", tuple(parts))


def negated(a: Node) -> Node:
    return a.parts[0] if a.kind == "not" else Node("not", (a,))


def star(a: Node) -> Node:
    return a if a.kind == "star" else EMPTY if a in (EMPTY, NONE) else Node("star", (a,))


def times(a: Node, lo: int, hi: int | None) -> Node:
    if hi is not None and hi < lo:
        raise SignatureError("a repetition's bounds are the wrong way round")
    node = star(a) if hi is None else EMPTY
    for _ in range(0 if hi is None else hi - lo):
        node = either(EMPTY, chain(a, node))
    for _ in range(lo):
        node = chain(a, node)
    return node


@lru_cache(maxsize=200_000)
def nullable(a: Node) -> bool:
    match a.kind:
        case "empty" | "star":
            return True
        case "cat" | "and":
            return all(nullable(p) for p in a.parts)
        case "or":
            return any(nullable(p) for p in a.parts)
        case "not":
            return not nullable(a.parts[0])
    return False


@lru_cache(maxsize=200_000)
def derived(a: Node, symbol: str) -> Node:
    """What may follow once the symbol is read."""
    match a.kind:
        case "sym":
            return EMPTY if a.name == symbol else NONE
        case "any":
            return EMPTY
        case "cat":
            first = chain(derived(a.parts[0], symbol), a.parts[1])
            return either(first, derived(a.parts[1], symbol)) if nullable(a.parts[0]) else first
        case "or":
            return either(*(derived(p, symbol) for p in a.parts))
        case "and":
            return both(*(derived(p, symbol) for p in a.parts))
        case "not":
            return negated(derived(a.parts[0], symbol))
        case "star":
            return chain(derived(a.parts[0], symbol), a)
    return NONE


def backwards(a: Node) -> Node:
    if a.kind == "cat":
        return chain(backwards(a.parts[1]), backwards(a.parts[0]))
    if a.parts:
        parts = [backwards(p) for p in a.parts]
        return {"or": either, "and": both, "not": negated, "star": star}[a.kind](*parts)
    return a


@dataclass(frozen=True)
class Automaton:
    """delta[state][symbol number] -> state; state 0 is the start."""

    symbols: tuple[str, ...]
    delta: tuple[tuple[int, ...], ...]
    accept: tuple[bool, ...]

    def matches(self, word: Sequence[str]) -> bool:
        q = 0
        for s in word:
            q = self.delta[q][self.symbols.index(s)]
        return self.accept[q]


MOST_STATES = 5000


def compile_automaton(a: Node, symbols: Sequence[str], most: int = MOST_STATES) -> Automaton:
    """States are the expression's derivatives."""
    number, order, delta = {a: 0}, [a], []
    for node in order:
        row = []
        for s in symbols:
            d = derived(node, s)
            if d not in number:
                if len(order) >= most:
                    raise SignatureError(f"the automaton has more than {most} states; use smaller repetitions")
                number[d] = len(order)
                order.append(d)
            row.append(number[d])
        delta.append(tuple(row))
    return Automaton(tuple(symbols), tuple(delta), tuple(nullable(n) for n in order))


# --- states and signatures -------------------------------------------------------------------------------------------------------


def state(values: dict[int, float]) -> dict[int, float]:
    """Explicit values; devices not named don't matter."""
    return dict(values)


def assign(devices: Iterable[int], value: float) -> dict[int, float]:
    return {d: value for d in devices}


def each(items: Iterable, of: Callable[[object], dict[int, float]]) -> list[dict[int, float]]:
    """A set of states, one an item."""
    return [of(x) for x in items]


def rest(x: int, within: Iterable[int]) -> list[int]:
    """All of a set but x: by default the set that is iterated; give all devices for the other reading."""
    return [d for d in within if d != x]


@dataclass
class Signature:
    name: str
    states: dict[str, dict[int, float]]
    text: str
    caret: str = "error"
    node: Node = field(init=False)

    def __post_init__(self) -> None:
        self.node = parse(self.text, self.caret)
        unknown = self._names(self.node) - set(self.states)
        if unknown:
            raise SignatureError(f"no such states: {sorted(unknown)}")

    def _names(self, a: Node) -> set[str]:
        return {a.name} if a.kind == "sym" else set().union(*(self._names(p) for p in a.parts))

    @property
    def symbols(self) -> list[str]:
        return list(self.states)

    def automata(self) -> tuple[Automaton, Automaton]:
        """One that finds ends of matches (any beginning, then the expression), one that runs from an end to the starts."""
        return compile_automaton(chain(star(ANY), self.node), self.symbols), compile_automaton(backwards(self.node), self.symbols)


def catalog(leaves: Sequence[int], spines: Sequence[int], busy: float = 0.5, hot: float = 1.0, over: str = "set") -> list[Signature]:
    """The catalogue for any leaf-spine network. over: `set` lets the other members of an iterated set be zero and the rest not matter; `network`
    makes all other devices zero."""
    n = [*leaves, *spines]
    idle, half, full = assign(n, 0.0), assign(n, busy), assign(n, hot)
    one = lambda x, group: {x: hot} | assign(rest(x, n if over == "network" else group), 0.0)
    spots = {f"H{x}": {x: hot} | assign(rest(x, n), 0.0) for x in n}
    sides = {f"P{x}": one(x, spines) for x in spines}
    lag = {f"L{i}": {leaves[0]: v} | assign(rest(leaves[0], n), 0.0) for i, v in enumerate((0.1, 0.01, 0.0))}
    return [
        Signature("burst", {"S1": idle, "S2": half, "S3": full}, "S1* S3{1,10} S1"),
        Signature("short_all_to_all", {"S1": idle, "S2": half}, "S1* S2{1,10} S1"),
        Signature("long_all_to_all", {"S1": idle, "S2": half}, "S1* S2{10,100} S1"),
        Signature("hotspots", spots, f"({' | '.join(spots)}){{10,100}}"),
        Signature("imbalance", sides, " ".join(f"{s}*" for s in sides)),
        Signature("stragglers_printed", lag, "(L0 L1 L2)* L2"),
    ]


def stragglers_calibrated(leaf: int, devices: Sequence[int], alone: float = 0.5, busy: float = 0.5) -> Signature:
    """Only one leaf active, told from idle and busy."""
    return Signature("stragglers", {"idle": assign(devices, 0.0), "alone": {leaf: alone} | assign(rest(leaf, devices), 0.0), "busy": assign(devices, busy)}, "alone alone*")


def signature_from_profile(name: str, centroids: dict[int, dict[int, float]], key: str) -> Signature:
    """A profile's states and one of its subsequences (`0x10 1x1`): bucket b becomes {b,10b}."""
    text = " ".join(f"S{s}{{{b},{10 * int(b)}}}" for s, b in (t.split("x") for t in key.split()))
    return Signature(name, {f"S{k}": v for k, v in sorted(centroids.items())}, text)
