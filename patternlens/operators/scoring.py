"""Scoring: samples to nearest target states, stretches that satisfy an expression, their strength, and alerts.

A match ends where the expression is satisfied and reaches back as far as it can within the last `buf` samples. So what ends in a chunk of samples depends on
the chunk and buf - 1 samples before it: chunks overlap by that much and are searched independently. A failed device is a
wildcard in the distance; a sample whose devices all failed may be any state.

Defined cases: without samples or signatures there are no matches; sample ids are consecutive, so fill a trace with `sample_grid` before (a missing id is closed up); of rows with one sample id each
counts, in any order; a null in a vector is a failed device; null scores are no alerts; other columns are not looked at.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from patternlens.operators.ordered import previous, reaching, running
from patternlens.operators.signatures import Signature

BUF, CHUNK = 1000, 50_000


def _distance(target: dict[int, float], devices: Sequence[int], how: str) -> Column:
    """Distance of column vec to a target over the devices that it names and that are up (null: down); null if none is."""
    want = F.array(*[F.lit(float(target[d])) if d in target else F.lit(None).cast("double") for d in devices])
    diff = F.filter(F.zip_with("vec", want, lambda x, t: F.abs(x - t)), lambda x: x.isNotNull())
    n = F.size(diff)
    total = F.aggregate(diff, F.lit(0.0), lambda a, x: a + (x * x if how == "l2" else x))
    return F.when(n > 0, F.sqrt(total / n) if how == "l2" else total / n)


def map_to_targets(vectors: DataFrame, sig: Signature, devices: Sequence[int], how: str = "l1", keep: Sequence[str] = ("sample_id",)) -> DataFrame:
    """(keep, sig, symbol, similarity): the nearest target state (ties to the first) and 1 - mean absolute difference (`l2`: root mean square;
    `distance`: the difference itself). A sample without any device up has symbol `?` and no similarity."""
    options = F.array(*[F.struct(F.round(_distance(t, devices, how), 12).alias("d"), F.lit(i).alias("i")) for i, t in enumerate(sig.states.values())])
    best = F.array_min(F.filter(options, lambda o: o["d"].isNotNull()))
    near = F.array(*[F.lit(s) for s in sig.states])
    d = vectors.withColumn("_b", best)
    symbol = F.when(F.col("_b").isNull(), F.lit("?")).otherwise(F.element_at(near, F.col("_b.i") + 1))
    return d.select(*keep, F.lit(sig.name).alias("sig"), symbol.alias("symbol"), (F.col("_b.d") if how == "distance" else 1 - F.col("_b.d")).alias("similarity"))


def search(symbols: np.ndarray, forward: tuple, reverse: tuple, buf: int, first: int = 0) -> list[tuple[int, int]]:
    """(begin, end) of the matches that end at position `first` or later: for each end the longest stretch of at most buf symbols. Symbols are numbers,
    -1 for any."""
    fd, fa = (np.array(x) for x in forward)
    rd, ra = (np.array(x) for x in reverse)
    out, now = [], np.zeros(len(fa), bool)
    now[0] = True
    for e, s in enumerate(symbols):
        nxt = np.zeros_like(now)
        nxt[fd[now].ravel() if s < 0 else fd[now, s]] = True
        now = nxt
        if e < first or not (now & fa).any():
            continue
        back, begin = np.zeros(len(ra), bool), -1
        back[0] = True
        for b in range(e, max(-1, e - buf), -1):
            t = symbols[b]
            nxt = np.zeros_like(back)
            nxt[rd[back].ravel() if t < 0 else rd[back, t]] = True
            back = nxt
            if (back & ra).any():
                begin = b
            elif not back.any():
                break
        if begin >= 0:
            out.append((begin, e))
    return out


class Matcher:
    """search() for words without wildcards, by scalar steps; with dead states left at once."""

    def __init__(self, sig: Signature, buf: int):
        f, r = sig.automata()
        self.number = {s: i for i, s in enumerate(sig.symbols)}
        self.forward, self.reverse, self.buf = (f.delta, f.accept), (r.delta, r.accept), buf
        self.dead = self._dead(r.delta, r.accept)

    @staticmethod
    def _dead(delta, accept) -> list[bool]:
        """States from which no accepting one can be reached."""
        live = {q for q, a in enumerate(accept) if a}
        while True:
            more = {q for q, row in enumerate(delta) if q not in live and any(t in live for t in row)}
            if not more:
                return [q not in live for q in range(len(delta))]
            live |= more

    def __call__(self, symbols: Sequence[str], first: int = 0) -> list[tuple[int, int]]:
        s = [self.number.get(x, -1) for x in symbols]
        if -1 in s:
            return search(np.array(s), self.forward, self.reverse, self.buf, first)
        (fd, fa), (rd, ra), dead, out, q = self.forward, self.reverse, self.dead, [], 0
        for e, x in enumerate(s):
            q = fd[q][x]
            if e < first or not fa[q]:
                continue
            begin, p = -1, 0
            for b in range(e, max(-1, e - self.buf), -1):
                p = rd[p][s[b]]
                if ra[p]:
                    begin = b
                if dead[p]:
                    break
            if begin >= 0:
                out.append((begin, e))
        return out


def find_matches(symbols: DataFrame, sigs: Sequence[Signature], buf: int = BUF, keys: Sequence[str] = (), chunk: int = CHUNK) -> DataFrame:
    """(keys, sig, begin_id, end_id, score, distance): all matches of all signatures; score is the mean similarity of the stretch, distance the sum of 1 - similarity.
    symbols: (keys, sample_id, sig, symbol, similarity) with consecutive sample ids. A task searches one chunk for one signature."""
    ms = {s.name: Matcher(s, buf) for s in sigs}
    chunked = reaching(symbols, buf - 1, chunk).drop("_own")
    kinds = "".join(f"{k} {symbols.schema[k].dataType.simpleString()}, " for k in keys)

    def one(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values("sample_id", kind="stable")
        ids = frame["sample_id"].to_numpy()
        first = int(np.searchsorted(ids, key[-1] * chunk))
        sim = frame["similarity"].fillna(1.0).to_numpy()
        total = np.concatenate(([0.0], np.cumsum(sim)))
        found = ms[key[-2]](frame["symbol"].tolist(), first)
        rows = [(*key[:-1], int(ids[b]), int(ids[e]), float((total[e + 1] - total[b]) / (e - b + 1)), float(e - b + 1 - total[e + 1] + total[b])) for b, e in found]
        return pd.DataFrame(rows, columns=[*keys, "sig", "begin_id", "end_id", "score", "distance"]).astype({"sig": object})

    return chunked.groupBy(*keys, "sig", "_c").applyInPandas(one, f"{kinds}sig string, begin_id bigint, end_id bigint, score double, distance double")


def _targets(sig: Signature, devices: Sequence[int]) -> np.ndarray:
    """A row of values for each target state; NaN where a device doesn't matter."""
    return np.array([[t.get(d, np.nan) for d in devices] for t in sig.states.values()])


def nearest(x: np.ndarray, targets: np.ndarray, how: str = "l1") -> tuple[np.ndarray, np.ndarray]:
    """For each row of x (NaN: device down) its nearest target, -1 if no device of any target is up, and the distance."""
    best, least = np.full(len(x), -1), np.full(len(x), np.inf)
    for i, t in enumerate(targets):
        diff = x - t
        known = ~np.isnan(diff)
        n = known.sum(axis=1)
        diff = np.where(known, diff * diff if how == "l2" else np.abs(diff), 0.0).sum(axis=1) / np.maximum(n, 1)
        d = np.where(n > 0, np.round(np.sqrt(diff) if how == "l2" else diff, 12), np.inf)
        better = d < least
        best[better], least[better] = i, d[better]
    return best, np.where(best < 0, 0.0, least)


def score_all(vectors: DataFrame, sigs: Sequence[Signature], devices: Sequence[int], buf: int = BUF, how: str = "l1", chunk: int = CHUNK) -> DataFrame:
    """Matches of many signatures in one pass over the vectors (sample_id, vec): a task takes a chunk of samples, and the buf - 1 before it, once for
    all signatures. The same rows as map_to_targets and find_matches give."""
    ms = [(s.name, _targets(s, devices), np.array(s.symbols, object), Matcher(s, buf)) for s in sigs]

    def one(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values("sample_id", kind="stable")
        ids = frame["sample_id"].to_numpy()
        first = int(np.searchsorted(ids, key[0] * chunk))
        x = np.array(frame["vec"].to_list(), float)
        parts = []
        for name, targets, names, matcher in ms:
            best, d = nearest(x, targets, how)
            found = matcher(np.where(best < 0, "?", names[best]).tolist(), first)
            if found:
                b, e = np.array(found).T
                total = np.concatenate(([0.0], np.cumsum(1 - d)))
                strength, n = total[e + 1] - total[b], e - b + 1
                parts.append((np.full(len(b), name, object), ids[b], ids[e], strength / n, n - strength))
        columns = ["sig", "begin_id", "end_id", "score", "distance"]
        return pd.DataFrame({c: pd.Series(np.concatenate([p[i] for p in parts]) if parts else [], dtype=object if c == "sig" else None) for i, c in enumerate(columns)})

    rows = reaching(vectors.select("sample_id", "vec"), buf - 1, chunk).drop("_own")
    return rows.groupBy("_c").applyInPandas(one, "sig string, begin_id bigint, end_id bigint, score double, distance double")


# --- timelines and alerts ------------------------------------------------------------------------------------------------------------


def timeline(ids: DataFrame, matches: DataFrame, how: str = "end", buf: int = BUF, sigs: Sequence[str] = ()) -> DataFrame:
    """(sig, sample_id, score): of the match that ends at a sample, or (cover) the best of those that cover it; 0 without one."""
    spark = ids.sparkSession
    names = spark.createDataFrame([(s,) for s in sigs], "sig string") if sigs else matches.select("sig").distinct()
    grid = ids.select("sample_id").crossJoin(F.broadcast(names))
    if how == "end":
        m = matches.groupBy("sig", F.col("end_id").alias("sample_id")).agg(F.max("score").alias("score"))
    else:
        m = covered(matches)
    return grid.join(m, ["sig", "sample_id"], "left").select("sig", "sample_id", F.coalesce("score", F.lit(0.0)).alias("score"))


def covered(matches: DataFrame, chunk: int = CHUNK) -> DataFrame:
    """(sig, sample_id, score): the best of the matches that cover a sample, for samples that any covers. A chunk's matches go to the two overlapping powers of two that make them up, and from
    each power to its halves, so the work is that of the samples and the matches, not of the samples in all matches."""
    m = matches.select("sig", "begin_id", "end_id", "score", F.explode(F.sequence(F.floor(F.col("begin_id") / chunk), F.floor(F.col("end_id") / chunk))).alias("_c"))

    def one(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        base = int(key[1]) * chunk
        b, e = np.maximum(frame["begin_id"].to_numpy() - base, 0), np.minimum(frame["end_id"].to_numpy() - base, chunk - 1)
        size = e - b + 1
        level = np.frexp(size.astype(float))[1] - 1
        score, now = frame["score"].to_numpy(float), np.full(chunk, -np.inf)
        for k in range(int(level.max()), -1, -1):
            here = level == k
            np.maximum.at(now, b[here], score[here])
            np.maximum.at(now, e[here] - (1 << k) + 1, score[here])
            if k:
                half, after = 1 << (k - 1), now.copy()
                after[half:] = np.maximum(now[half:], now[:-half])
                now = after
        at = np.flatnonzero(now > -np.inf)
        return pd.DataFrame({"sig": np.full(len(at), key[0], object), "sample_id": at + base, "score": now[at]})

    return m.groupBy("sig", "_c").applyInPandas(one, "sig string, sample_id bigint, score double")


def rolling(scores: DataFrame, k: int, value: str = "score", keys: Sequence[str] = ("sig",), chunk: int = CHUNK) -> DataFrame:
    """Mean of the last k samples; chunks overlap by k - 1."""
    w = W.partitionBy(*keys, "_c").orderBy("sample_id").rowsBetween(-k + 1, 0)
    return reaching(scores, k - 1, chunk).withColumn("avg", F.avg(value).over(w)).where("_own").select(*keys, "sample_id", "avg")


def alerts(scores: DataFrame, threshold: float, cool: int = 0, keys: Sequence[str] = ("sig",)) -> DataFrame:
    """(keys, opened, closed, peak): stretches of samples above the threshold; stretches at most `cool` samples apart are one."""
    d = scores.where(F.col("score") > threshold)
    d = previous(d, list(keys), {"sample_id": "_p"})
    d = running(d, list(keys), (F.col("_p").isNull() | (F.col("sample_id") - F.col("_p") > cool + 1)).cast("int"), "_no")
    return d.groupBy(*keys, "_no").agg(F.min("sample_id").alias("opened"), F.max("sample_id").alias("closed"), F.max("score").alias("peak")).drop("_no")


# --- measures ------------------------------------------------------------------------------------------------------------------------


def confusion(pred: Column | str, truth: Column | str, df: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    p, t = (F.col(c) if isinstance(c, str) else c for c in (pred, truth))
    n = lambda c: F.coalesce(F.sum(c.cast("long")), F.lit(0)).cast("long")
    aggs = [n(p & t).alias("tp"), n(p & ~t).alias("fp"), n(~p & t).alias("fn"), n(~p & ~t).alias("tn")]
    return df.groupBy(*by).agg(*aggs) if by else df.agg(*aggs)


def classification(counts: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """acc, prec, rec; null where a denominator is 0."""
    ratio = lambda a, b: F.try_divide(a.cast("double"), b.cast("double"))
    tp, fp, fn, tn = (F.col(c) for c in ("tp", "fp", "fn", "tn"))
    return counts.select(*by, ratio(tp + tn, tp + fp + fn + tn).alias("acc"), ratio(tp, tp + fp).alias("prec"), ratio(tp, tp + fn).alias("rec"))


def scenario_classification(scores: DataFrame, truth: DataFrame, threshold: float, min_share: float = 0.01) -> DataFrame:
    """Per signature: a scenario counts as positive if at least min_share of its samples score above the threshold. truth: (scenario, sig, present)."""
    share = scores.groupBy("scenario", "sig").agg((F.avg((F.col("score") > threshold).cast("double")) >= min_share).alias("pred"))
    d = share.join(F.broadcast(truth), ["scenario", "sig"])
    return classification(confusion("pred", "present", d, ["sig"]), ["sig"])


def score_truth_corr(scores: DataFrame, value: str, truth: str, by: Sequence[str] = ("sig",)) -> DataFrame:
    return scores.groupBy(*by).agg(F.corr(value, F.col(truth).cast("double")).alias("r"))


def purity(df: DataFrame, cluster: str, label: str) -> DataFrame:
    c = df.groupBy(cluster, label).agg(F.count("*").alias("n"))
    best = c.groupBy(cluster).agg(F.max("n").alias("m"), F.sum("n").alias("n"))
    return best.agg((F.sum("m") / F.sum("n")).alias("purity"))

