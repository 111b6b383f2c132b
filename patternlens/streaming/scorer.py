"""The scoring engine on streams.

Events with a time go through a watermark and de-duplication by id into windows of one sampling interval (bytes a device); each finished
window is a sample. A stateful scorer, keyed by (trace, signature), puts samples in order, maps them to target states before, keeps the automaton's
states, the last `buf` symbols and the running sums of their similarities, and emits a match for each accepted end. A sample costs a step of the automaton, and a search back only where the
expression is satisfied. State is O(automaton + buf) a key; raw rows are not kept. Stretches of scores above a threshold are sessions, which close a while after their last sample.

Defined cases: rows later than the watermark are dropped and counted (`dropped_rows`); an event or a sample that comes twice counts once; a sample without a similarity is a wildcard, as is a missing one once `hold` later
ones are there, or nothing came for `quiet_ms`; rows with a null sample id are left out; an empty stream gives nothing.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from patternlens.functions.columns import micros
from patternlens.operators.scoring import Matcher
from patternlens.operators.signatures import Signature


def windowed_bytes(events: DataFrame, device: Column, amount: Column, interval: str = "1 hour", watermark: str = "2 hours", origin: int = 0, interval_us: int = 3_600_000_000, slide: str | None = None) -> DataFrame:
    """(sample_id, device, bytes) of a stream of events (event_id, ts, ...): a sample a window, numbered by its start; with `slide`, windows overlap. Rows later than the watermark are dropped; an event counts once."""
    e = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"])
    w = e.groupBy(F.window("ts", interval, slide).alias("w"), device.cast("int").alias("device")).agg(F.sum(amount.cast("decimal(18,2)")).cast("decimal(20,2)").alias("bytes"))
    since = micros(F.col("w.start")) - F.lit(origin)
    return w.select(((since - F.pmod(since, F.lit(interval_us))) / F.lit(interval_us)).cast("long").alias("sample_id"), "device", "bytes")


def alert_sessions(scores: DataFrame, threshold: float, cool: str = "1 hour", watermark: str = "2 hours", keys: Sequence[str] = ("sig",)) -> DataFrame:
    """(keys, opened, closed, peak, n) of a stream of (keys, at, score): scores above the threshold that are less than `cool` apart are one alert; it is given out when the watermark has passed its end."""
    hot = scores.where(F.col("score") > threshold).withColumn("at", F.col("at").cast("timestamp")).withWatermark("at", watermark)
    s = hot.groupBy(*keys, F.session_window("at", cool).alias("w")).agg(F.max("at").alias("closed"), F.max("score").alias("peak"), F.count("*").alias("n"))
    return s.select(*keys, F.col("w.start").alias("opened"), "closed", "peak", "n")


def dropped_rows(query) -> int:
    """Rows that came too late for a query's watermark so far: each is counted by the first stateful operator that it reaches, and dropped there."""
    return sum(o["numRowsDroppedByWatermark"] for p in query.recentProgress for o in p["stateOperators"])


OUT = "trace_id string, sig string, begin_id bigint, end_id bigint, score double"
STATE = "next bigint, now array<int>, held array<int>, sums array<double>, ids array<bigint>, codes array<int>, sims array<double>"


class _Scorer:
    """One key's state: the automaton's states (several after a wildcard), the last symbols (-1: any) and running sums of similarities, and samples that came before their turn."""

    def __init__(self, matcher: Matcher, state: tuple | None):
        self.m = matcher
        nxt, now, held, sums, ids, codes, sims = state or (None, [0], [], [0.0], [], [], [])
        self.next, self.now, self.held, self.sums = nxt, set(now), list(held), list(sums)
        self.early = {i: (c, x) for i, c, x in zip(ids, codes, sims, strict=True)}

    def take(self, i: int, symbol: str, similarity: float | None) -> None:
        if (self.next is None or i >= self.next) and i not in self.early:
            self.early[i] = (self.m.number.get(symbol, -1), 1.0 if similarity is None else similarity)

    def _step(self, states: set[int], delta: tuple, symbol: int) -> set[int]:
        return {t for q in states for t in delta[q]} if symbol < 0 else {delta[q][symbol] for q in states}

    def run(self, hold: int, flush: bool) -> Iterator[tuple[int, int, float]]:
        """Matches (begin, end, score) of the samples whose turn it is."""
        (fd, fa), (rd, ra), dead, buf = self.m.forward, self.m.reverse, self.m.dead, self.m.buf
        if self.next is None and self.early:
            self.next = min(self.early)
        last = max(self.early, default=0)
        while self.early and (self.next in self.early or flush or last - self.next >= max(1, hold)):
            code, sim = self.early.pop(self.next, (-1, 1.0))
            self.held.append(code)
            self.sums.append(self.sums[-1] + sim)
            self.now = self._step(self.now, fd, code)
            if any(fa[q] for q in self.now):
                back, begin, end = {0}, -1, len(self.held) - 1
                for b in range(end, max(-1, end - buf), -1):
                    back = {q for q in self._step(back, rd, self.held[b]) if not dead[q]}
                    if any(ra[q] for q in back):
                        begin = b
                    if not back:
                        break
                if begin >= 0:
                    yield self.next - (end - begin), self.next, (self.sums[end + 1] - self.sums[begin]) / (end - begin + 1)
            self.next += 1
            if len(self.held) > 2 * buf:
                self._trim()
        self._trim()

    def _trim(self) -> None:
        extra = len(self.held) - max(0, self.m.buf - 1)
        if extra > 0:
            self.held = self.held[extra:]
            self.sums = [x - self.sums[extra] for x in self.sums[extra:]]

    def state(self) -> tuple:
        ids = sorted(self.early)
        return self.next, sorted(self.now), self.held, self.sums, ids, [self.early[i][0] for i in ids], [self.early[i][1] for i in ids]


def score_stream(symbols: DataFrame, sigs: Sequence[Signature], buf: int = 1000, hold: int = 0, quiet_ms: int | None = None) -> DataFrame:
    """Matches from a stream of (trace_id, sig, sample_id, symbol, similarity). Samples may come out of order within `hold` samples; a missing one
    becomes a wildcard once `hold` later ones are there, as a failed device does, or when a timer finds that nothing came for quiet_ms."""
    ms = {s.name: Matcher(s, buf) for s in sigs}

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        s = _Scorer(ms[key[1]], state.get if state.exists else None)
        for f in frames:
            for i, symbol, x in zip(f["sample_id"], f["symbol"], f["similarity"], strict=True):
                if not pd.isna(i):
                    s.take(int(i), symbol, None if pd.isna(x) else float(x))
        rows = [(*key, *match) for match in s.run(hold, state.hasTimedOut)]
        state.update(s.state())
        if quiet_ms is not None and s.early:
            state.setTimeoutDuration(quiet_ms)
        if rows:
            yield pd.DataFrame(rows, columns=["trace_id", "sig", "begin_id", "end_id", "score"])

    timeout = GroupStateTimeout.NoTimeout if quiet_ms is None else GroupStateTimeout.ProcessingTimeTimeout
    return symbols.groupBy("trace_id", "sig").applyInPandasWithState(step, OUT, STATE, "append", timeout)


def on_alert(matches: DataFrame, threshold: float, handler: Callable[[list[dict], int], None], checkpoint: str):
    """Start a query that hands each micro-batch's matches above the threshold to a function; exactly once for a handler that is idempotent by batch id."""

    def act(df: DataFrame, batch: int) -> None:
        hot = df.where(F.col("score") > threshold).groupBy("trace_id", "sig").agg(F.min("begin_id").alias("opened"), F.max("end_id").alias("closed"), F.max("score").alias("peak"))
        handler([r.asDict() for r in hot.collect()], batch)  # a row a trace and signature

    return matches.writeStream.foreachBatch(act).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
