"""Recurring subsequences of a state sequence, tolerant to duration and ranked by coverage.

Spans are [start, end] in sample ids, both included. A window's key is its runs' states, each with the power of ten that stands for the part of
the run inside the window.

Defined cases: an empty sequence has no runs and no subsequences; a null state is the state `?`; a trace has one row a sample id (of several, which come in any order, each counts, and may begin a run of its own); missing
sample ids are closed up, and spans count samples from the trace's first id; rows with a null key or sample id are left out; other columns are not looked at.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from collections import defaultdict
from collections.abc import Iterable, Iterator, Sequence
from functools import reduce
from heapq import heapify, heappop, heappush

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from patternlens.functions.columns import power_bucket
from patternlens.operators.ordered import CHUNK, overlapping, previous, running
from patternlens.sources.tables import stored

# --- runs --------------------------------------------------------------------------------------------------------------------------


def encode_runs(seq: DataFrame, keys: Sequence[str] = (), chunk: int = CHUNK, mode: str = "floor") -> DataFrame:
    """(keys, run_no, state, start, len, bucket): start is the first sample's id, len counts samples."""
    ks = list(keys) or ["__pl_t"]
    d = seq.select(*keys, "sample_id", "state") if keys else seq.select(F.lit(0).alias("__pl_t"), "sample_id", "state")
    d = previous(d, ks, {"state": "__pl_prev", "sample_id": "__pl_prev_id"}, chunk)
    d = d.withColumn("__pl_new", (F.col("__pl_prev_id").isNull() | ~F.col("__pl_prev").eqNullSafe(F.col("state"))).cast("int"))
    d = running(d, ks, F.col("__pl_new"), "run_no", chunk=chunk)
    r = d.groupBy(*ks, "run_no").agg(F.first("state").alias("state"), F.min("sample_id").alias("start"), F.count("*").alias("len"))
    return r.withColumn("bucket", power_bucket(F.col("len"), mode)).select(*keys, "run_no", "state", "start", "len", "bucket")


# --- the naive method --------------------------------------------------------------------------------------------------------------


def all_windows(seq: DataFrame, max_len: int, keys: Sequence[str] = ("trace_id",), chunk: int = CHUNK) -> DataFrame:
    """(key, n): every contiguous window up to max_len and how often it is there. Chunks overlap by max_len - 1 samples."""
    d = overlapping(seq, max_len - 1, chunk)
    w = W.partitionBy(*keys, "_c").orderBy("sample_id").rowsBetween(0, max_len - 1)
    d = d.withColumn("_ahead", F.collect_list(F.col("state").cast("string")).over(w)).where("_own")
    each = d.select(F.explode(F.sequence(F.lit(1), F.size("_ahead"))).alias("_k"), "_ahead")
    return each.groupBy(F.concat_ws(" ", F.slice("_ahead", 1, F.col("_k"))).alias("key")).agg(F.count("*").alias("n"))


def check_antimonotone(windows: DataFrame) -> DataFrame:
    """violations: windows that are more frequent than one of their states; there are none."""
    single = windows.where(~F.col("key").contains(" ")).select(F.col("key").alias("_s"), F.col("n").alias("_n"))
    d = windows.select("key", "n", F.explode(F.split("key", " ")).alias("_s")).join(F.broadcast(single), "_s")
    return d.agg(F.coalesce(F.sum((F.col("n") > F.col("_n")).cast("long")), F.lit(0)).alias("violations"))


# --- rule-based extraction: exact, in one task a trace -------------------------------------------------------------------------------


def bucket_of(n: int, mode: str = "floor") -> int:
    low = 10 ** (len(str(n)) - 1)
    if mode == "floor":
        return low
    if mode == "nearest_linear":
        return low if n - low <= 10 * low - n else 10 * low
    return low if n * n <= 10 * low * low else 10 * low


def runs_of(states: Sequence) -> list[tuple[object, int, int]]:
    """(state, start, length)."""
    out: list[tuple[object, int, int]] = []
    for i, s in enumerate(states):
        if out and out[-1][0] == s:
            out[-1] = (s, out[-1][1], out[-1][2] + 1)
        else:
            out.append((s, i, 1))
    return out


Key = tuple


def key_of(states: Sequence, i: int, j: int, mode: str = "floor") -> Key:
    return tuple((s, bucket_of(n, mode)) for s, _, n in runs_of(states[i : j + 1]))


def windows_all(states: Sequence, mode: str = "floor", max_len: int | None = None) -> Iterator[tuple[int, int, Key]]:
    """Every window of two samples and more: the reference."""
    n = len(states)
    for i in range(n - 1):
        for j in range(i + 1, min(n, i + (max_len or n))):
            yield i, j, key_of(states, i, j, mode)


def _ends(n: int) -> list[tuple[int, int]]:
    """(bucket, longest part of a run of n samples with that bucket)."""
    out, b = [], 1
    while b <= n:
        out.append((b, min(n, 10 * b - 1)))
        b *= 10
    return out


def windows_by_bucket(states: Sequence, max_runs: int | None = None) -> Iterator[tuple[int, int, Key]]:
    """The windows that can be occurrences when windows nested in an earlier occurrence of their key don't count and buckets are floors: of all windows
    between two runs with the same buckets at their ends only the largest, and within one run, for each bucket, those of the largest length."""
    runs = runs_of(states)
    for a, (s, start, n) in enumerate(runs):
        for b, size in _ends(n):
            if size >= 2:
                for i in range(start, start + n - size + 1):
                    yield i, i + size - 1, ((s, b),)
        middle: list = []
        for c in range(a + 1, len(runs) if max_runs is None else min(len(runs), a + max_runs)):
            t, first, m = runs[c]
            for b, size in _ends(n):
                for e, part in _ends(m):
                    yield start + n - size, first + part - 1, ((s, b), *middle, (t, e))
            middle.append((t, bucket_of(m)))


def _sliding(x: np.ndarray, width: int, op) -> np.ndarray:
    """op over each `width` neighbours of x."""
    have = 1
    while have < width:
        step = min(have, width - have)
        x, have = op(x[:-step], x[step:]), have + step
    return x


def repeated(tokens: np.ndarray, support: int) -> tuple[list[np.ndarray], np.ndarray]:
    """The ranks of the strings of 1, 2, 4, ... tokens from each place, while one of them stands at `support` places or more (and the first that doesn't); and for each place,
    and the one after the last, how long a string from there does."""
    n, size = len(tokens), 1
    ranks = [np.unique(tokens, return_inverse=True)[1].astype(np.int64)]
    while size < n and np.bincount(ranks[-1][: n - size + 1]).max() >= support:
        later = np.zeros(n, np.int64)
        later[: n - size] = ranks[-1][size:] + 1
        ranks.append(np.unique(ranks[-1] * (n + 1) + later, return_inverse=True)[1].astype(np.int64))
        size *= 2
    if support <= 1:
        return ranks, np.arange(n, -1, -1)
    most = np.zeros(n + 1, np.int64)
    if n < support:
        return ranks, most
    order = np.argsort(ranks[-1], kind="stable")
    x, y = order[:-1], order[1:]
    common = np.zeros(n - 1, np.int64)  # tokens that neighbours in the order of strings begin with alike
    for k in range(len(ranks) - 1, -1, -1):
        a, b = x + common, y + common
        inside = np.maximum(a, b) + (1 << k) <= n
        a, b = np.minimum(a, n - 1), np.minimum(b, n - 1)
        common += np.where(inside & (ranks[k][a] == ranks[k][b]), 1 << k, 0)
    edge = np.zeros(support - 1, np.int64)
    most[order] = _sliding(np.concatenate([edge, _sliding(common, support - 1, np.minimum), edge]), support, np.maximum)
    return ranks, most


def recurring(states: Sequence, support: int) -> dict[Key, list[tuple[int, int]]]:
    """What `extract` accepts of windows_by_bucket, without making most of them.

    A window of several runs goes from a head (the end of a run, one for each bucket that it reaches) to a tail (the begin of a run). Lengths go from long to short, so each head's
    tails come from far to near, and once a window of a head is inside an accepted range, so are the head's other ones: a head is done then. It starts at the farthest tail
    for which the whole runs between them recur often enough. Two windows of a key are never inside each other, as they have as many runs, so nothing is
    held back. Work and memory grow with the windows that are in no accepted range, a few for each run."""
    runs = runs_of(states)
    if not runs:
        return {}
    n, names = len(runs), {}
    code = np.array([names.setdefault(s, len(names)) for s, _, _ in runs], np.int64)
    start, size = np.array([r[1] for r in runs], np.int64), np.array([r[2] for r in runs], np.int64)
    digits = np.array([len(str(r[2])) for r in runs], np.int64)
    ranks, most = repeated(code * 20 + digits - 1, support)
    of, first = np.repeat(np.arange(n), digits), np.append(0, np.cumsum(digits))
    power = np.arange(len(of)) - first[of]
    part = np.minimum(size[of], 10 ** (power + 1) - 1)
    begin, end = start[of] + size[of] - part, start[of] + part - 1  # of the part as a head, as a tail
    token = np.unique(code[of] * 20 + power, return_inverse=True)[1].astype(np.int64)
    kinds = int(token.max()) + 1
    far = np.minimum(of + 1 + most[of + 1], n - 1)
    tail, nearest = first[far + 1] - 1, first[of + 1]
    single: dict[int, list[int]] = defaultdict(list)  # the parts that are windows of one run, by length
    for k in np.flatnonzero(part >= 2).tolist():
        single[int(part[k])].append(k)
    waiting: dict[int, list[np.ndarray]] = defaultdict(list)  # the heads by the length of their next window
    todo = [-length for length in single]
    heapify(todo)

    def wait(heads: np.ndarray) -> None:
        heads = heads[tail[heads] >= nearest[heads]]
        lengths = end[tail[heads]] - begin[heads] + 1
        order = np.argsort(lengths, kind="stable")
        heads, lengths = heads[order], lengths[order]
        for same in np.split(np.arange(len(heads)), np.flatnonzero(np.diff(lengths)) + 1) if len(heads) else []:
            length = int(lengths[same[0]])
            if length not in waiting:
                heappush(todo, -length)
            waiting[length].append(heads[same])

    wait(np.arange(len(of)))
    reach = np.arange(len(states), dtype=np.int64)  # the last sample of the accepted ranges that begin up to here
    held: dict[tuple[int, int], list[tuple[int, int]]] = defaultdict(list)
    used: dict[tuple[int, int], int] = {}
    while todo:
        length = -heappop(todo)
        found: list[tuple[tuple[int, int], int]] = []
        heads = np.concatenate(waiting.pop(length, [np.zeros(0, np.int64)]))
        heads = heads[reach[begin[heads]] < begin[heads] + length - 1]
        if len(heads):
            a, c = of[heads] + 1, of[tail[heads]]
            between = c - a
            level = np.frexp(np.maximum(between, 1).astype(np.float64))[1] - 1
            middle = np.zeros(len(heads), np.int64)  # two strings of a power of two cover the runs between
            for k in np.unique(level[between > 0]).tolist():
                w = np.flatnonzero((level == k) & (between > 0))
                middle[w] = ranks[k][a[w]] * (n + 1) + ranks[k][c[w] - (1 << k)]
            ends = ((between + 1) * kinds + token[heads]) * kinds + token[tail[heads]]
            found += zip(zip(middle.tolist(), ends.tolist(), strict=True), begin[heads].tolist(), strict=True)
        for k in single.pop(length, []):
            i = np.arange(start[of[k]], start[of[k]] + size[of[k]] - length + 1)
            found += [((-1, int(token[k])), b) for b in i[reach[i] < i + length - 1].tolist()]
        for key, i in sorted(found, key=lambda w: w[1]):
            held[key].append((i, i + length - 1))
        for key in {key for key, _ in found}:
            if len(held[key]) >= support:
                for i, j in held[key][used.get(key, 0) :]:
                    np.maximum(reach[i:j], j, out=reach[i:j])
                used[key] = len(held[key])
        tail[heads] -= 1
        wait(heads)

    def spelled(i: int, j: int) -> Key:
        a, c = int(np.searchsorted(start, i, "right")) - 1, int(np.searchsorted(start, j, "right")) - 1
        return tuple((s, bucket_of(min(j + 1, at + m) - max(i, at))) for s, at, m in runs[a : c + 1])

    return {spelled(*held[key][0]): held[key] for key in used}


def windows_by_run(states: Sequence) -> Iterator[tuple[int, int, Key]]:
    """Windows on run borders alone: an approximation."""
    runs = runs_of(states)
    for a in range(len(runs)):
        for c in range(a, len(runs)):
            i, j = runs[a][1], runs[c][1] + runs[c][2] - 1
            if j > i:
                yield i, j, tuple((s, bucket_of(n)) for s, _, n in runs[a : c + 1])


class Covered:
    """Accepted ranges; is a window inside one of them?"""

    def __init__(self) -> None:
        self.starts: list[int] = []
        self.reach: list[int] = []

    def add(self, ranges: Iterable[tuple[int, int]]) -> None:
        for i, j in ranges:  # of ranges inside others nothing is kept, so starts and ends both ascend
            if self.holds(i, j):
                continue
            first = bisect_left(self.starts, i)
            last = first
            while last < len(self.reach) and self.reach[last] <= j:
                last += 1
            self.starts[first:last], self.reach[first:last] = [i], [j]

    def holds(self, i: int, j: int) -> bool:
        k = bisect_right(self.starts, i) - 1
        return k >= 0 and self.reach[k] >= j


def extract(windows: Iterable[tuple[int, int, Key]], support: int, occurrence: str = "maximal", order: str = "raw") -> dict[Key, list[tuple[int, int]]]:
    """Accepted occurrences by key: lengths from long to short; windows inside a range accepted at a greater length are passed over; a key's
    occurrences are held until there are `support` of them, then all count, and ranges take effect when the length is done."""
    by_length: dict[int, list[tuple[int, int, Key]]] = defaultdict(list)
    for i, j, key in windows:
        by_length[j - i + 1 if order == "raw" else len(key)].append((i, j, key))
    if occurrence == "maximal":  # exact: a key with fewer windows than `support` can't be accepted
        total: dict[Key, int] = defaultdict(int)
        for ws in by_length.values():
            for _, _, key in ws:
                total[key] += 1
        by_length = {n: kept for n, ws in by_length.items() if (kept := [w for w in ws if total[w[2]] >= support])}
    taken, held, accepted = Covered(), defaultdict(Covered), {}
    counts: dict[Key, list[tuple[int, int]]] = defaultdict(list)
    for n in sorted(by_length, reverse=True):
        fresh: list[tuple[int, int]] = []
        for i, j, key in sorted(by_length[n], key=lambda w: (w[0], w[1])):
            if taken.holds(i, j) or (occurrence == "maximal" and held[key].holds(i, j)):
                continue
            counts[key].append((i, j))
            if occurrence == "maximal":
                held[key].add([(i, j)])
            if len(counts[key]) >= support:
                fresh += counts[key] if key not in accepted else [(i, j)]
                accepted[key] = counts[key]
        taken.add(fresh)
    return {k: list(v) for k, v in accepted.items()}


def union_length(spans: Iterable[tuple[int, int]]) -> int:
    total, reach = 0, None
    for i, j in sorted(spans):
        if reach is None or i > reach:
            total, reach = total + j - i + 1, j
        elif j > reach:
            total, reach = total + j - reach, j
    return total


def key_text(key: Key) -> str:
    return " ".join(f"{s}x{b}" for s, b in key)


def mine(states: Sequence, support: int, grid: str = "bucket", occurrence: str = "maximal", mode: str = "floor", order: str = "raw", max_len: int | None = None) -> list[tuple[str, int, float, list[tuple[int, int]]]]:
    """(key, frequency, coverage, spans) in the order of coverage."""
    if occurrence == "all" or mode != "floor":
        grid = "sample"
    if grid == "bucket" and order == "raw":
        found = recurring(states, support)
    else:
        ws = {"bucket": windows_by_bucket, "run": windows_by_run}[grid](states) if grid != "sample" else windows_all(states, mode, max_len)
        found = extract(ws, support, occurrence, order)
    out = [(key_text(k), len(v), union_length(v) / max(1, len(states)), v) for k, v in found.items()]
    return sorted(out, key=lambda r: (-r[2], -r[1], r[0]))


def total_coverage(found: list[tuple[str, int, float, list[tuple[int, int]]]], n: int) -> float:
    return union_length(s for r in found for s in r[3]) / max(1, n)


def longest_recurring(parts: Sequence[np.ndarray], support: int) -> tuple[int, int, int] | None:
    """Of the longest windows that stand at `support` places or more in the parts (numbers from 0 on; places may overlap), the largest one in order, as part, place and length.

    Windows of a power of two are ranked from their halves, others from two overlapping ones; that a length recurs enough is found by halving, as a shorter length always does."""
    if not len(parts):
        return None
    sizes = [len(p) + 1 for p in parts]
    top = max((int(p.max()) for p in parts if len(p)), default=0) + 1
    codes = np.concatenate([np.append(p, top + k) for k, p in enumerate(parts)]).astype(np.int64)  # an end of its own after each part, so no window across it recurs
    ranks = [np.unique(codes, return_inverse=True)[1]]

    def windows(n: int) -> np.ndarray:
        k = n.bit_length() - 1
        while len(ranks) <= k:
            r, half = ranks[-1], 1 << (len(ranks) - 1)
            ranks.append(np.unique(r[:-half] * (len(codes) + 1) + r[half:], return_inverse=True)[1])
        r, m = ranks[k], len(codes) - n + 1
        return r[:m] * (len(codes) + 1) + r[n - (1 << k) : n - (1 << k) + m]

    def often(n: int) -> np.ndarray:
        found, count = np.unique(windows(n), return_counts=True)
        return found[count >= support]

    low, high = 1, max(sizes) - 1
    while low < high:
        mid = (low + high + 1) // 2
        low, high = (mid, high) if len(often(mid)) else (low, mid - 1)
    if low < 2 or not len(found := often(low)):
        return None
    at = int(np.flatnonzero(windows(low) == found[-1])[0])
    ends = np.cumsum(sizes)
    part = int(np.searchsorted(ends, at, "right"))
    return part, at - int(ends[part] - sizes[part]), low


def greedy_longest(states: Sequence, support: int = 2) -> list[tuple[str, int]]:
    """The baseline that sets the longest recurring window aside and goes on with what is left, so it misses reuse inside it."""
    names = sorted(set(states))
    number = {s: i for i, s in enumerate(names)}
    left = [np.array([number[s] for s in states], np.int64)] if len(states) else []
    out: list[tuple[str, int]] = []
    while (best := longest_recurring(left, max(2, support))) is not None:
        part, at, size = best
        w = left[part][at : at + size]
        n, rest = 0, []
        for p in left:
            begin = 0
            hits = np.flatnonzero((np.lib.stride_tricks.sliding_window_view(p, size) == w).all(axis=1)) if len(p) >= size else []
            for i in hits:
                if i >= begin:
                    rest.append(p[begin:i])
                    begin, n = i + size, n + 1
            rest.append(p[begin:])
        left = [p for p in rest if len(p) > 1]
        out.append((" ".join(str(names[i]) for i in w), n))
    return out


#: Samples of a trace that one task mines, at most: it holds 1 to 2 kB a sample.
LOCAL_SAMPLES = 500_000


def extract_subsequences(seq: DataFrame, support: int | Sequence[int], keys: Sequence[str] = ("trace_id",), grid: str = "bucket", occurrence: str = "maximal", mode: str = "floor") -> DataFrame:
    """(keys, support, key, freq, coverage, total_coverage, spans) of every trace; a task mines one trace at one support. Traces of more than
    LOCAL_SAMPLES samples go through `extract_rounds`, which knows maximal occurrences, floors of buckets and the bucket grid alone."""
    grid_of = [support] if isinstance(support, int) else list(support)
    seq = seq.dropna(subset=[*keys, "sample_id"])
    sizes = seq.groupBy(*keys).agg(F.count("*").alias("_n"), F.min("sample_id").alias("_first"))
    long = sizes.where(F.col("_n") > LOCAL_SAMPLES)
    if not long.limit(1).count():
        return _extract_local(seq, grid_of, keys, grid, occurrence, mode)
    if (grid, occurrence, mode) != ("bucket", "maximal", "floor"):
        raise ValueError("a trace is too long to be mined this way")
    long = stored(long, "long")
    same = reduce(lambda a, b: a & b, [F.col(k).eqNullSafe(F.col(f"_l_{k}")) for k in keys])
    named = F.broadcast(long.select(*[F.col(k).alias(f"_l_{k}") for k in keys], "_n", "_first"))
    found = [_extract_local(seq.join(named, same, "left_anti"), grid_of, keys, grid, occurrence, mode)]
    rest = seq.join(named, same).select(*keys, "sample_id", "state", "_first")
    rest = running(rest, list(keys), F.lit(1), "_no").select(*keys, (F.col("_first") + F.col("_no") - 1).alias("sample_id"), "state")
    runs = stored(encode_runs(rest, keys), "runs")
    return reduce(DataFrame.unionByName, found + [_extract_long(runs, long, s, list(keys)) for s in grid_of])


def _extract_long(runs: DataFrame, sizes: DataFrame, support: int, keys: list[str]) -> DataFrame:
    spans = extract_rounds(runs, support, keys=keys)
    own = coverage(spans, 1, [*keys, "key"])
    total = coverage(spans, 1, keys).withColumnRenamed("coverage", "_total")
    order = F.struct((F.col("begin") - F.col("finish")).alias("o"), F.col("begin").alias("start"), F.col("finish").alias("end"))
    out = spans.groupBy(*keys, "key").agg(F.count("*").alias("freq"), F.sort_array(F.collect_list(order)).alias("_s"))
    out = out.join(own, [*keys, "key"]).join(total, keys).join(sizes, keys)
    listed = F.transform("_s", lambda x: F.struct(x["start"].alias("start"), x["end"].alias("end")))
    return out.select(*keys, F.lit(int(support)).alias("support"), "key", "freq", (F.col("coverage") / F.col("_n")).alias("coverage"), (F.col("_total") / F.col("_n")).alias("total_coverage"), listed.alias("spans"))


def _extract_local(seq: DataFrame, grid_of: list[int], keys: Sequence[str], grid: str, occurrence: str, mode: str) -> DataFrame:
    state = F.coalesce(F.col("state").cast("string"), F.lit("?"))
    each = seq.select(*keys, "sample_id", state.alias("state")).crossJoin(F.broadcast(seq.sparkSession.createDataFrame([(int(s),) for s in grid_of], "support int")))
    kinds = ", ".join(f"{k} {seq.schema[k].dataType.simpleString()}" for k in keys)

    def one(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values("sample_id", kind="stable")
        states, first = frame["state"].tolist(), int(frame["sample_id"].iloc[0])
        found = mine(states, int(frame["support"].iloc[0]), grid, occurrence, mode)
        total = total_coverage(found, len(states))
        head = dict(zip([*keys, "support"], key, strict=True))
        return pd.DataFrame([{**head, "key": k, "freq": n, "coverage": c, "total_coverage": total, "spans": [{"start": i + first, "end": j + first} for i, j in spans]} for k, n, c, spans in found], columns=[*keys, "support", "key", "freq", "coverage", "total_coverage", "spans"])

    return each.groupBy(*keys, "support").applyInPandas(one, f"{kinds}, support int, key string, freq bigint, coverage double, total_coverage double, spans array<struct<start: bigint, `end`: bigint>>")


# --- the same for long traces, as plans ------------------------------------------------------------------------------------------------


def candidates(runs: DataFrame, max_runs: int, keys: Sequence[str] = (), chunk: int = 4096) -> DataFrame:
    """(keys, begin, finish, key) of the windows that can be occurrences (see windows_by_bucket), up to max_runs runs long. Chunks of runs overlap by
    max_runs - 1."""
    r = overlapping(runs.withColumn("state", F.coalesce(F.col("state").cast("string"), F.lit("?"))), max_runs - 1, chunk, "run_no")
    w = W.partitionBy(*keys, "_c").orderBy("run_no").rowsBetween(0, max_runs - 1)
    r = r.withColumn("_ahead", F.collect_list(F.struct(F.col("state").cast("string").alias("state"), "start", "len", "bucket")).over(w)).where("_own")
    ends = lambda n: F.transform(F.sequence(F.lit(0), F.length(n.cast("string")) - 1), lambda e: F.struct(F.pow(F.lit(10.0), e).cast("long").alias("b"), F.least(n, F.pow(F.lit(10.0), e + 1).cast("long") - 1).alias("size")))
    token = lambda s, b: F.concat(s, F.lit("x"), b.cast("string"))
    head = r.select(*keys, "start", "len", F.col("state").cast("string").alias("state"), "_ahead", F.explode(ends(F.col("len"))).alias("h"))
    inside = head.where("h.size >= 2").select(*keys, F.explode(F.sequence(F.col("start"), F.col("start") + F.col("len") - F.col("h.size"))).alias("begin"), F.col("h.size").alias("_size"), token(F.col("state"), F.col("h.b")).alias("key"))
    inside = inside.select(*keys, "begin", (F.col("begin") + F.col("_size") - 1).alias("finish"), "key")
    pair = head.where(F.size("_ahead") > 1).select(*keys, "start", "len", "state", "h", "_ahead", F.explode(F.sequence(F.lit(2), F.size("_ahead"))).alias("k"))
    pair = pair.withColumn("last", F.col("_ahead")[F.col("k") - 1]).select("*", F.explode(ends(F.col("last.len"))).alias("t"))
    middle = F.transform(F.slice("_ahead", F.lit(2), F.col("k") - 2), lambda x: token(x["state"], x["bucket"]))
    text = F.concat_ws(" ", token(F.col("state"), F.col("h.b")), middle, token(F.col("last.state"), F.col("t.b")))
    across = pair.select(*keys, (F.col("start") + F.col("len") - F.col("h.size")).alias("begin"), (F.col("last.start") + F.col("t.size") - 1).alias("finish"), text.alias("key"))
    return inside.unionByName(across)


def _not_inside(ws: DataFrame, ranges: DataFrame, keys: list[str]) -> DataFrame:
    """Windows that no range (same keys) contains: no range that starts at or before the window reaches its end. Both go through one ordered pass."""
    marks = ranges.select(*keys, F.col("begin").alias("sample_id"), F.lit(0).alias("_o"), F.col("finish").alias("_r"), F.lit(None).cast("long").alias("finish"))
    own = ws.select(*keys, F.col("begin").alias("sample_id"), F.lit(1).alias("_o"), F.lit(None).cast("long").alias("_r"), "finish")
    both = marks.unionByName(own).withColumn("_at", F.struct("sample_id", "_o"))
    d = running(both, keys, F.col("_r"), "_reach", how="max", order="_at")
    return d.where((F.col("_o") == 1) & (F.col("_reach").isNull() | (F.col("_reach") < F.col("finish")))).select(*keys, F.col("sample_id").alias("begin"), "finish")


def extract_rounds(runs: DataFrame, support: int, max_runs: int = 16, keys: Sequence[str] = ()) -> DataFrame:
    """(keys, key, begin, finish): accepted occurrences, a round a distinct length from long to short. Windows are up to max_runs runs long, or longer:
    the width doubles until no key of full width reaches the support, and then no longer one does. Keys that can't reach it are dropped first, which leaves few lengths; a round touches one length's rows."""
    ks = list(keys) or ["__pl_t"]
    base = runs if keys else runs.withColumn("__pl_t", F.lit(0))
    while True:
        ws = candidates(base, max_runs, ks)
        often = ws.groupBy(*ks, "key").agg(F.count("*").alias("_n")).where(F.col("_n") >= support).drop("_n")
        often = stored(often, "often")
        # a state with a space counts as several runs, which can only add a doubling more
        if often.where(F.size(F.split("key", " ")) >= max_runs).limit(1).count() and base.groupBy(*ks).count().where(F.col("count") > max_runs).limit(1).count():
            max_runs *= 2
        else:
            break
    ws = stored(ws.join(often, [*ks, "key"]).withColumn("length", F.col("finish") - F.col("begin") + 1), "windows")
    lengths = [r["length"] for r in ws.select("length").distinct().orderBy(F.desc("length")).collect()]
    held = taken = None
    for n in lengths:
        now = ws.where(F.col("length") == n).select(*ks, "key", "begin", "finish")
        if taken is not None:
            now = now.join(_not_inside(now.select(*ks, "begin", "finish").distinct(), taken, ks), [*ks, "begin", "finish"], "left_semi")
        if held is not None:
            now = now.join(_not_inside(now, held.select(*ks, "key", "begin", "finish"), [*ks, "key"]), [*ks, "key", "begin", "finish"], "left_semi")
        held = stored(now if held is None else held.unionByName(now), "held")
        enough = held.groupBy(*ks, "key").agg(F.count("*").alias("_n")).where(F.col("_n") >= support)
        taken = stored(held.join(enough.drop("_n"), [*ks, "key"], "left_semi").select(*ks, "begin", "finish").distinct(), "taken")
    if held is None:
        return ws.select(*keys, "key", "begin", "finish")
    enough = held.groupBy(*ks, "key").agg(F.count("*").alias("_n")).where(F.col("_n") >= support).drop("_n")
    return held.join(enough, [*ks, "key"], "left_semi").select(*keys, "key", "begin", "finish")


# --- coverage, tuning, ranks -------------------------------------------------------------------------------------------------------------


def coverage(spans: DataFrame, n: int | Column, by: Sequence[str] = ("key",)) -> DataFrame:
    """(by, coverage): share of n samples inside a span (begin, finish). Spans are merged in the order of their starts; no sample is exploded."""
    ks = list(by) or ["__pl_t"]
    d = (spans if by else spans.withColumn("__pl_t", F.lit(0))).withColumnRenamed("begin", "sample_id").groupBy(*ks, "sample_id").agg(F.max("finish").alias("finish"))
    d = running(d, ks, F.col("finish"), "_reach", how="max", strict=True)
    new = F.greatest(F.lit(0), F.col("finish") - F.greatest(F.coalesce("_reach", F.col("sample_id") - 1), F.col("sample_id") - 1))
    return d.groupBy(*ks).agg((F.sum(new) / (F.lit(n) if isinstance(n, int) else n)).alias("coverage")).select(*by, "coverage")


def tune_support(seq: DataFrame, grid: Sequence[int] = range(2, 11), keys: Sequence[str] = ("trace_id",)) -> DataFrame:
    """(keys, support, total_coverage, found, avg_len, chosen): the support of the largest total coverage, ties to the larger support. The grid starts at 2, as support 1
    always returns the whole trace."""
    found = extract_subsequences(seq, [s for s in grid if s >= 2], keys)
    length = F.aggregate("spans", F.lit(0.0), lambda a, s: a + s["end"] - s["start"] + 1) / F.size("spans")
    per = found.withColumn("_l", length).groupBy(*keys, "support").agg(F.first("total_coverage").alias("total_coverage"), F.count("*").alias("found"), F.avg("_l").alias("avg_len"))
    best = F.row_number().over(W.partitionBy(*keys).orderBy(F.desc(F.round("total_coverage", 9)), F.desc("support")))
    return per.withColumn("chosen", best == 1)


def top_subsequences(found: DataFrame, k: int = 3, by: str = "coverage", keys: Sequence[str] = ()) -> DataFrame:
    """The k first by coverage (or by frequency, the rejected rank) of each trace, as rk 1 ... k."""
    other = "freq" if by == "coverage" else "coverage"
    order = [F.desc(by), F.desc(other), "key"] if other in found.columns else [F.desc(by), "key"]
    return found.withColumn("rk", F.row_number().over(W.partitionBy(*(keys or [F.lit(1)])).orderBy(*order))).where(F.col("rk") <= k)


def format_tokens(key: Column) -> Column:
    """`1x10 2x1` as `S1xO(10) -> S2`."""
    one = lambda t: F.concat(F.lit("S"), F.split(t, "x")[0], F.when(F.split(t, "x")[1] == "1", F.lit("")).otherwise(F.concat(F.lit("xO("), F.split(t, "x")[1], F.lit(")"))))
    return F.concat_ws(" -> ", F.transform(F.split(key, " "), one))
