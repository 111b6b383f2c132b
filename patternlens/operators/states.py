"""State extraction: correlation, projection, axis-aligned Gaussian mixtures, choice of their number, and what a profile says of its states.

Only tables of fixed size (d x d for d devices, K components of p numbers) reach the driver. The one wide pass over the vectors is the covariance;
after the projection a sample is p numbers.

Defined cases: an empty trace has no axes, no mixtures and no states; a sample with a null value has no point and no state (exclude failed devices before); devices are correlated over the samples in
which both have a value; ties of assignment go to the lowest state, ties of counts as each docstring says; repeated rows each count; other columns are not looked at.
"""

from __future__ import annotations

import math
from collections.abc import Iterator, Sequence
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from patternlens.functions.columns import dot, doubles
from patternlens.operators.ordered import following

# --- correlation and projection ------------------------------------------------------------------------------------------------


def pair_sums(trace: DataFrame, value: str = "util") -> DataFrame:
    """(dev_a, dev_b, n, a, b, aa, bb, ab), dev_a <= dev_b: over the samples in which both have a value their number, the sums of both, of their squares and of their products.

    One pass over the samples: a task adds tables of d x d numbers, as the projection does, and only these are shuffled, a row a device."""
    devices = sorted(r[0] for r in trace.select("device").where("device IS NOT NULL").distinct().collect())
    index, d = {x: i for i, x in enumerate(devices)}, len(devices)
    kind = trace.schema["device"].dataType.simpleString()
    names = ("n", "a", "b", "aa", "bb", "ab")
    schema = "i int, " + ", ".join(f"{c} array<double>" for c in names)

    def partial(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        sums = np.zeros((6, d, d))
        for f in batches:
            x = np.full((len(f), d), np.nan)
            for row, (who, what) in enumerate(zip(f["who"], f["what"], strict=True)):
                x[row, [index[w] for w in who]] = what
            m = (~np.isnan(x)).astype(float)
            x = np.nan_to_num(x)
            xm, qm = x.T @ m, (x * x).T @ m
            sums += np.stack([m.T @ m, xm, xm.T, qm, qm.T, x.T @ x])
        yield pd.DataFrame({"i": range(d)} | {c: list(sums[k]) for k, c in enumerate(names)})

    def add(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"i": [key[0]]} | {c: [np.sum(np.stack(frame[c].to_list()), axis=0)] for c in names})

    known = trace.where(F.col(value).isNotNull() & F.col("device").isNotNull())
    each = known.groupBy("sample_id").agg(F.collect_list("device").alias("who"), F.collect_list(F.col(value).cast("double")).alias("what"))
    rows = each.select("who", "what").mapInPandas(partial, schema).groupBy("i").applyInPandas(add, schema)
    rows = rows.select("i", F.posexplode(F.arrays_zip(*names)).alias("j", "s")).where("j >= i")
    name = F.array(*[F.lit(x) for x in devices]) if devices else F.array().cast(f"array<{kind}>")
    return rows.select(F.get(name, F.col("i")).cast(kind).alias("dev_a"), F.get(name, F.col("j")).cast(kind).alias("dev_b"), F.col("s.n").cast("long").alias("n"), *[F.col(f"s.{c}").alias(c) for c in names[1:]])


def covariance(trace: DataFrame, value: str = "util") -> DataFrame:
    """(dev_a, dev_b, cov), dev_a <= dev_b, population covariance."""
    s = pair_sums(trace, value).where("n > 0")
    return s.select("dev_a", "dev_b", (F.col("ab") / F.col("n") - F.col("a") / F.col("n") * F.col("b") / F.col("n")).alias("cov"))


def device_correlation(trace: DataFrame, r_min: float = 0.7, p_max: float = 0.001, value: str = "util") -> DataFrame:
    """(dev_a, dev_b, r, t_stat, strong) of every two devices that share a sample (r is null if one of them never changes). Significance by the normal tail of t, so for a hundred samples and more."""
    limit = _normal_quantile(1 - p_max / 2)
    s = pair_sums(trace, value).where("n > 0 AND dev_a < dev_b")
    spread = lambda q, t: F.col(q) / F.col("n") - F.col(t) / F.col("n") * F.col(t) / F.col("n")
    va, vb = spread("aa", "a"), spread("bb", "b")
    cov = F.col("ab") / F.col("n") - F.col("a") / F.col("n") * F.col("b") / F.col("n")
    c = s.withColumn("r", F.when((va > 1e-15) & (vb > 1e-15), cov / F.sqrt(va * vb)))
    t = F.col("r") * F.sqrt((F.col("n") - 2) / F.greatest(F.lit(1e-12), 1 - F.col("r") * F.col("r")))
    return c.withColumn("t_stat", t).select("dev_a", "dev_b", "r", "t_stat", F.coalesce((F.col("r") > r_min) & (F.abs("t_stat") > limit), F.lit(False)).alias("strong"))


def average_partners(correlations: DataFrame, devices: int) -> DataFrame:
    return correlations.agg((F.sum(F.col("strong").cast("int")) * 2 / F.lit(float(devices))).alias("avg_partners"))


def _normal_quantile(p: float) -> float:
    low, high = -10.0, 10.0
    for _ in range(80):
        mid = (low + high) / 2
        low, high = (mid, high) if 0.5 * (1 + math.erf(mid / math.sqrt(2))) < p else (low, mid)
    return low


def gram(vectors: DataFrame, column: str = "vec") -> tuple[int, np.ndarray, np.ndarray]:
    """n, sums and sums of products of the vectors without nulls: a d x d table a task, added on the cluster row by row."""

    def partial(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        n, s, g = 0, None, None
        for b in batches:
            if len(b):
                x = np.stack(b[column].to_numpy()).astype(np.float64)
                n, s, g = n + len(x), x.sum(axis=0) if s is None else s + x.sum(axis=0), x.T @ x if g is None else g + x.T @ x
        if n:
            yield pd.DataFrame({"i": range(len(s) + 1), "n": n, "v": [s, *g]})

    def add(key: tuple, parts: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"i": [key[0]], "n": [int(parts["n"].sum())], "v": [np.sum(np.stack(parts["v"].to_list()), axis=0)]})

    schema = "i int, n bigint, v array<double>"
    whole = vectors.select(column).where(F.col(column).isNotNull() & ~F.exists(column, lambda x: x.isNull()))
    rows = sorted(whole.mapInPandas(partial, schema).groupBy("i").applyInPandas(add, schema).collect(), key=lambda r: r["i"])
    if not rows:
        return 0, np.zeros(0), np.zeros((0, 0))
    return rows[0]["n"], np.array(rows[0]["v"]), np.array([r["v"] for r in rows[1:]])


@dataclass
class Projection:
    mean: np.ndarray
    axes: np.ndarray  # p rows of d
    spectrum: np.ndarray  # all d variances, largest first

    @property
    def explained(self) -> np.ndarray:
        total = self.spectrum.sum()
        return np.cumsum(self.spectrum) / total if total > 0 else np.ones(len(self.spectrum))


def fit_pca(vectors: DataFrame, p: int = 2) -> Projection:
    """Principal axes. A sign is chosen so that an axis' largest entry is positive."""
    n, s, g = gram(vectors)
    if not n:
        return Projection(np.zeros(0), np.zeros((0, 0)), np.zeros(0))
    mean = s / n
    values, axes = np.linalg.eigh(g / n - np.outer(mean, mean))
    order = np.argsort(-values, kind="stable")
    values, axes = np.maximum(values[order], 0), axes[:, order].T[: min(p, len(values))]
    axes *= np.sign(axes[np.arange(len(axes)), np.abs(axes).argmax(axis=1)])[:, None]
    return Projection(mean, axes, values)


def project(vectors: DataFrame, model: Projection, name: str = "pt") -> DataFrame:
    """vectors with their coordinates, an array of p numbers (null if a value of the vector is); on the JVM."""
    centred = F.zip_with("vec", doubles(model.mean), lambda x, m: x - m)
    axes = [dot(centred, doubles(a)) for a in model.axes]
    return vectors.withColumn(name, F.when(~F.exists("vec", lambda x: x.isNull()), F.array(*axes).cast("array<double>")))


def reduced(vectors: DataFrame, how: str = "pca", p: int = 2, name: str = "pt") -> tuple[DataFrame, Projection | None]:
    """(sample_id, point) by projection (`pca`), by the p devices that vary most (`subset`), or by all devices as they are (`none`); with the projection where there is one."""
    if how == "pca":
        model = fit_pca(vectors, p)
        return project(vectors, model, name).select("sample_id", name), model
    if how == "subset":
        n, s, g = gram(vectors)
        spread = np.diag(g) / max(1, n) - (s / max(1, n)) ** 2
        keep = sorted(np.argsort(-np.round(spread, 12), kind="stable")[:p].tolist())
        return vectors.select("sample_id", F.array(*[F.col("vec")[k] for k in keep]).cast("array<double>").alias(name)), None
    if how == "none":
        return vectors.select("sample_id", F.col("vec").cast("array<double>").alias(name)), None
    raise ValueError(f"no such reduction: {how}")


def explained_variance(vectors: DataFrame) -> DataFrame:
    e = fit_pca(vectors).explained
    return vectors.sparkSession.createDataFrame([(i + 1, float(x)) for i, x in enumerate(e)], "dims int, explained double")


def subset_features(trace: DataFrame, k: int, value: str = "util", key: str = "device") -> DataFrame:
    """The baseline that keeps the k most varying devices: (device, var, rank)."""
    v = trace.groupBy(key).agg(F.var_pop(value).alias("var"))
    return v.withColumn("rank", F.row_number().over(W.partitionBy(F.lit(1)).orderBy(F.desc(F.round("var", 12)), key))).where(F.col("rank") <= k)


def waypoints(points: DataFrame, x: str = "x", y: str = "y") -> DataFrame:
    """The samples that lie farthest in the four axis directions; ties go to the smallest sample."""
    parts = []
    for name, c, sign in (("+x", x, 1), ("-x", x, -1), ("+y", y, 1), ("-y", y, -1)):
        parts.append(F.struct(F.lit(name).alias("direction"), F.max_by("sample_id", F.struct(F.round(F.col(c) * sign, 9), -F.col("sample_id"))).alias("sample_id")))
    return points.agg(F.array(*parts).alias("w")).select(F.explode("w").alias("w")).select("w.*")


def waypoint_values(points: DataFrame, trace: DataFrame, x: str = "x", y: str = "y", value: str = "util") -> DataFrame:
    """(direction, sample_id, device, value): the waypoints as what every device did then. Four samples, so they are broadcast."""
    return trace.join(F.broadcast(waypoints(points, x, y)), "sample_id").select("direction", "sample_id", "device", F.col(value).alias("value"))


def convex_hull(points: DataFrame, x: str = "x", y: str = "y") -> list[tuple[int, float, float]]:
    """The exact hull: each task's hull, then the hull of these."""

    def local(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        kept: list[tuple[float, float, int]] = []
        for b in batches:
            kept = hull(kept + list(zip(b[x], b[y], b["sample_id"], strict=True)))
        yield pd.DataFrame([(int(i), float(u), float(v)) for u, v, i in kept], columns=["sample_id", "x", "y"])

    rows = points.select("sample_id", x, y).mapInPandas(local, "sample_id bigint, x double, y double").collect()
    return [(i, u, v) for u, v, i in hull([(r["x"], r["y"], r["sample_id"]) for r in rows])]


def hull(points: list[tuple[float, float, int]]) -> list[tuple[float, float, int]]:
    """Corners in counter-clockwise order, by sorted sweeps."""
    pts = sorted(points)
    pts = [p for i, p in enumerate(pts) if i == 0 or p[:2] != pts[i - 1][:2]]
    if len(pts) < 3:
        return pts

    def side(sweep: list) -> list:
        out: list = []
        for p in sweep:
            while len(out) > 1 and (out[-1][0] - out[-2][0]) * (p[1] - out[-2][1]) - (out[-1][1] - out[-2][1]) * (p[0] - out[-2][0]) <= 0:
                out.pop()
            out.append(p)
        return out[:-1]

    return side(pts) + side(pts[::-1])


def cluster_shape(assigned: DataFrame, ray_ratio: float = 4.0) -> DataFrame:
    """state, ratio, shape: `ray` if a cluster's larger principal variance is ray_ratio times the other, else `cloud`."""
    a = assigned.groupBy("state").agg(F.var_pop("x").alias("vx"), F.var_pop("y").alias("vy"), F.covar_pop("x", "y").alias("c"))
    root = F.sqrt(F.pow((F.col("vx") - F.col("vy")) / 2, F.lit(2.0)) + F.col("c") * F.col("c"))
    mid = (F.col("vx") + F.col("vy")) / 2
    ratio = (mid + root) / F.greatest(mid - root, F.lit(1e-12))
    return a.select("state", ratio.alias("ratio"), F.when(ratio >= ray_ratio, "ray").otherwise("cloud").alias("shape"))


# --- mixtures ------------------------------------------------------------------------------------------------------------------

LOCAL_POINTS = 200_000  # up to so many points one task a trace and K goes over them; more stay distributed. The steps are the same
START_POINTS = 20_000  # EM starts from a fit to the points with so many smallest hashes
VAR_FLOOR = 1e-6


@dataclass
class Mixture:
    weights: np.ndarray
    means: np.ndarray  # K x p
    variances: np.ndarray  # K x p, one a dimension
    loglik: float = float("nan")
    n: int = 0
    history: list[float] = field(default_factory=list)

    @property
    def k(self) -> int:
        return len(self.weights)

    @property
    def bic(self) -> float:
        return -2 * self.loglik + (self.k * (2 * self.means.shape[1] + 1) - 1) * math.log(self.n)

    def ordered(self) -> Mixture:
        o = np.lexsort((*self.means.T[::-1], -np.round(self.weights, 12)))
        return Mixture(self.weights[o], self.means[o], self.variances[o], self.loglik, self.n, self.history)

    def rows(self) -> list[tuple]:
        return [(i, float(w), m.tolist(), v.tolist()) for i, (w, m, v) in enumerate(zip(self.weights, self.means, self.variances, strict=True))]


def log_terms(x: np.ndarray, m: Mixture) -> np.ndarray:
    """log(weight) + log density of each point under each component."""
    out = np.empty((len(x), m.k))
    with np.errstate(divide="ignore"):
        log_w = np.log(m.weights)
    for c in range(m.k):
        out[:, c] = log_w[c] - 0.5 * ((x - m.means[c]) ** 2 / m.variances[c] + np.log(2 * np.pi * m.variances[c])).sum(axis=1)
    return out


def statistics(x: np.ndarray, m: Mixture) -> tuple[np.ndarray, float]:
    """Sums by component (weight, x, x^2) and the log-likelihood: all that a step of EM needs of the points."""
    t = log_terms(x, m)
    top = t.max(axis=1, keepdims=True)
    e = np.exp(t - top)
    total = e.sum(axis=1, keepdims=True)
    r = e / total
    return np.concatenate([r.sum(axis=0)[:, None], r.T @ x, r.T @ (x * x)], axis=1), float((top + np.log(total)).sum())


def maximised(s: np.ndarray, n: int, p: int, floor: float = VAR_FLOOR) -> Mixture:
    w = np.maximum(s[:, 0], 1e-12)[:, None]
    mean = s[:, 1 : 1 + p] / w
    return Mixture(s[:, 0] / n, mean, np.maximum(s[:, 1 + p :] / w - mean**2, floor), n=n)


def start_by_quantiles(x: np.ndarray, k: int, floor: float = VAR_FLOOR) -> Mixture:
    """k equal parts of the points in the order of the first coordinate (they come sorted by it and sample id)."""
    parts = np.array_split(x, k)
    return Mixture(np.array([len(q) / len(x) for q in parts]), np.stack([q.mean(axis=0) if len(q) else x.mean(axis=0) for q in parts]), np.stack([np.maximum(q.var(axis=0) if len(q) else x.var(axis=0), floor) for q in parts]), n=len(x))


def start_by_distance(x: np.ndarray, k: int, floor: float = VAR_FLOOR) -> Mixture:
    """Groups around k points: the one nearest to the median, then again and again the one farthest from those chosen. So small groups far from all others begin as groups."""
    near = ((x - np.median(x, axis=0)) ** 2).sum(axis=1)
    least, group = None, np.zeros(len(x), int)
    for c in range(k):
        d = ((x - x[near.argmin() if c == 0 else least.argmax()]) ** 2).sum(axis=1)
        if c:
            group[d < least] = c
        least = d if c == 0 else np.minimum(least, d)
    parts = [x[group == c] if (group == c).any() else x for c in range(k)]
    w = np.array([max(1, (group == c).sum()) for c in range(k)], float)
    return Mixture(w / w.sum(), np.stack([q.mean(axis=0) for q in parts]), np.stack([np.maximum(q.var(axis=0), floor) for q in parts]), n=len(x))


def fit_local(x: np.ndarray, k: int, max_iter: int = 200, tol: float = 1e-4, floor: float = VAR_FLOOR, restarts: int = 3, seed: int = 3) -> Mixture:
    """The best of a start by quantiles, one by distance and some by random points."""
    rng = np.random.default_rng(seed)
    starts = [start_by_quantiles(x, k, floor), start_by_distance(x, k, floor)]
    for _ in range(restarts):
        starts.append(Mixture(np.full(k, 1 / k), x[rng.choice(len(x), k, replace=len(x) < k)], np.tile(np.maximum(x.var(axis=0) / k, floor), (k, 1)), n=len(x)))
    best = None
    for m in starts:
        history: list[float] = []
        for _ in range(max_iter):
            s, ll = statistics(x, m)
            history.append(ll)
            if len(history) > 1 and ll - history[-2] < tol * abs(len(x)) * 1e-2:
                break
            m = maximised(s, len(x), x.shape[1], floor)
        m.loglik, m.history, m.n = history[-1], history, len(x)
        if best is None or m.loglik > best.loglik + 1e-9:
            best = m
    return best.ordered()


def refined(x: np.ndarray, m: Mixture, max_iter: int, tol: float, floor: float) -> Mixture:
    """EM over all points from a given model."""
    history: list[float] = []
    for _ in range(max_iter):
        s, ll = statistics(x, m)
        if history and ll - history[-1] < tol * len(x) * 1e-2:
            return Mixture(m.weights, m.means, m.variances, ll, len(x), [*history, ll])
        history.append(ll)
        m = maximised(s, len(x), x.shape[1], floor)
    return Mixture(m.weights, m.means, m.variances, history[-1], len(x), history)


def fit_mixtures(points: DataFrame, ks: Sequence[int] = tuple(range(2, 11)), column: str = "pt", max_iter: int = 100, tol: float = 1e-4, floor: float = VAR_FLOOR) -> dict[int, Mixture]:
    """A mixture for each K; none without points (null points don't count). Whatever the number of points, EM starts from the best of some fits to the START_POINTS of them with the smallest hashes, and goes on over all."""
    return fit_many(points.select(F.lit("").alias("trace_id"), "sample_id", column), ks, column, max_iter, tol, floor).get("", {})


def fit_many(points: DataFrame, ks: Sequence[int] = tuple(range(2, 11)), column: str = "pt", max_iter: int = 100, tol: float = 1e-4, floor: float = VAR_FLOOR) -> dict[str, dict[int, Mixture]]:
    """A mixture for each trace (points: trace_id, sample_id, point) and K. Traces of up to LOCAL_POINTS points are fitted in one job, a task a trace and K; of longer ones each step of EM of all K
    together is one pass that returns K rows of sums a task."""
    spark = points.sparkSession
    points = points.where(F.col(column).isNotNull()).select("trace_id", "sample_id", column)
    sizes = {r["trace_id"]: r["n"] for r in points.groupBy("trace_id").agg(F.count("*").alias("n")).collect()}
    long = [t for t, n in sizes.items() if n > LOCAL_POINTS]
    out: dict[str, dict[int, Mixture]] = {t: {} for t in sorted(sizes)}
    short = points.where(~F.col("trace_id").isin(long)) if long else points
    each = short.withColumn("_h", F.xxhash64("sample_id")).crossJoin(F.broadcast(spark.createDataFrame([(int(k),) for k in ks], "k int")))

    def fit(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.assign(_x=frame[column].str[0])
        head = frame.sort_values(["_h", "sample_id"], kind="stable").head(START_POINTS) if len(frame) > START_POINTS else frame
        m = fit_local(np.stack(head.sort_values(["_x", "sample_id"], kind="stable")[column].to_numpy()), key[1], max_iter, tol, floor)
        if len(frame) > START_POINTS:
            m = refined(np.stack(frame[column].to_numpy()), m, max_iter, tol, floor)
        m = m.ordered()
        return pd.DataFrame({"trace_id": [key[0]], "k": [key[1]], "loglik": [m.loglik], "w": [m.weights], "m": [m.means.ravel()], "v": [m.variances.ravel()], "h": [np.array(m.history)]})

    if len(long) < len(sizes):
        kind = points.schema["trace_id"].dataType.simpleString()
        rows = each.groupBy("trace_id", "k").applyInPandas(fit, f"trace_id {kind}, k int, loglik double, w array<double>, m array<double>, v array<double>, h array<double>").collect()
        for r in sorted(rows, key=lambda r: r["k"]):
            out[r["trace_id"]][r["k"]] = Mixture(np.array(r["w"]), np.array(r["m"]).reshape(r["k"], -1), np.array(r["v"]).reshape(r["k"], -1), r["loglik"], sizes[r["trace_id"]], list(r["h"]))
    for t in long:
        out[t] = _fit_distributed(points.where(F.col("trace_id") == t), list(ks), column, sizes[t], max_iter, tol, floor)
    return out


def bic_curve(models: dict[str, dict[int, Mixture]], spark) -> DataFrame:
    """(trace, k, bic) of fitted mixtures: a row a trace and K."""
    return spark.createDataFrame([(t, k, float(m.bic)) for t, by in models.items() for k, m in by.items()], "trace string, k int, bic double")


def _fit_distributed(points: DataFrame, ks: list[int], column: str, n: int, max_iter: int, tol: float, floor: float) -> dict[int, Mixture]:
    pts = points.select(column).persist()
    head = points.orderBy(F.xxhash64("sample_id"), "sample_id").limit(START_POINTS).select("sample_id", column).toPandas()  # only where EM starts depends on these
    head = head.assign(_x=head[column].str[0]).sort_values(["_x", "sample_id"], kind="stable")
    sample = np.stack(head[column].to_numpy())
    models = {k: fit_local(sample, k, max_iter, tol, floor) for k in ks}
    for m in models.values():
        m.history = []
    p, live = sample.shape[1], set(ks)
    for _ in range(max_iter):
        shared = pts.sparkSession.sparkContext.broadcast({k: models[k] for k in live})

        def step(batches: Iterator[pd.DataFrame], shared=shared) -> Iterator[pd.DataFrame]:
            sums: dict[int, list] = {}
            for b in batches:
                if len(b):
                    x = np.stack(b[column].to_numpy())
                    for k, m in shared.value.items():
                        s, ll = statistics(x, m)
                        old = sums.get(k)
                        sums[k] = [s, ll] if old is None else [old[0] + s, old[1] + ll]
            for k, (s, ll) in sums.items():
                yield pd.DataFrame({"k": k, "c": range(k), "ll": ll, "s": list(s)})

        got = pts.mapInPandas(step, "k int, c int, ll double, s array<double>").groupBy("k", "c").agg(F.sum("ll").alias("ll"), *[F.sum(F.col("s")[i]).alias(f"s{i}") for i in range(1 + 2 * p)]).collect()
        for k in sorted(live):
            rows = sorted((r for r in got if r["k"] == k), key=lambda r: r["c"])
            history, ll = models[k].history, rows[0]["ll"]
            if history and ll - history[-1] < tol * n * 1e-2:
                models[k].loglik, models[k].n = ll, n
                live.discard(k)
                continue
            m = maximised(np.array([[r[f"s{i}"] for i in range(1 + 2 * p)] for r in rows]), n, p, floor)
            m.history, m.loglik = [*history, ll], ll
            models[k] = m
        shared.unpersist()
        if not live:
            break
    pts.unpersist()
    return {k: m.ordered() for k, m in models.items()}


def fit_mixture_full(points: DataFrame, k: int, column: str = "pt", seed: int = 3):
    """For comparison: full covariances."""
    from pyspark.ml.clustering import GaussianMixture
    from pyspark.ml.functions import array_to_vector

    return GaussianMixture(k=k, featuresCol="f", seed=seed).fit(points.withColumn("f", array_to_vector(column)))


def fit_kmeans(points: DataFrame, k: int, column: str = "pt", seed: int = 3):
    """For comparison: hard, round clusters."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    return KMeans(k=k, featuresCol="f", seed=seed).fit(points.withColumn("f", array_to_vector(column)))


def log_density(point: Column, mean: Sequence[float], variance: Sequence[float]) -> Column:
    """log of an axis-aligned normal density, on the JVM."""
    z = F.aggregate(F.zip_with(F.zip_with(point, doubles(mean), lambda x, m: x - m), doubles(variance), lambda d, v: d * d / v), F.lit(0.0), lambda a, t: a + t)
    return -0.5 * (z + float(sum(math.log(2 * math.pi * v) for v in variance)))


def loglik(points: DataFrame, m: Mixture, column: str = "pt") -> DataFrame:
    """k, loglik, bic of a given model."""
    terms = F.array(*[log_density(F.col(column), mu, v) + math.log(w) for _, w, mu, v in m.rows()])
    top = F.array_max(terms)
    one = top + F.log(F.aggregate(F.transform(terms, lambda t: F.exp(t - top)), F.lit(0.0), lambda a, t: a + t))
    params = m.k * (2 * m.means.shape[1] + 1) - 1
    return points.agg(F.sum(one).alias("loglik"), F.count("*").alias("n")).select(F.lit(m.k).alias("k"), "loglik", (-2 * F.col("loglik") + params * F.log("n")).alias("bic"))


def assign_states(points: DataFrame, m: Mixture, column: str = "pt") -> DataFrame:
    """points with state: the component of the highest posterior, ties to the lowest."""
    scored = F.array(*[F.struct((log_density(F.col(column), mu, v) + math.log(max(w, 1e-300))).alias("s"), F.lit(-i).alias("i")) for i, w, mu, v in m.rows()])
    return points.withColumn("state", (-F.array_max(scored)["i"]).cast("int"))


def em_step(points: DataFrame, model: DataFrame, floor: float = VAR_FLOOR) -> DataFrame:
    """One step of EM as a plan: points (sample_id, x, y), model (comp, weight, mean_x, mean_y, var_x, var_y)."""
    d = points.select("sample_id", "x", "y").crossJoin(F.broadcast(model))
    log = F.log("weight") - 0.5 * (F.pow(F.col("x") - F.col("mean_x"), F.lit(2.0)) / F.col("var_x") + F.pow(F.col("y") - F.col("mean_y"), F.lit(2.0)) / F.col("var_y") + F.log(2 * math.pi * F.col("var_x")) + F.log(2 * math.pi * F.col("var_y")))
    d = d.withColumn("l", log)
    by = W.partitionBy("sample_id")
    d = d.withColumn("e", F.exp(F.col("l") - F.max("l").over(by)))
    d = d.withColumn("r", F.col("e") / F.sum("e").over(by))
    s = d.groupBy("comp").agg(*[F.sum(e).alias(n) for n, e in (("n", F.col("r")), ("sx", F.col("r") * F.col("x")), ("sy", F.col("r") * F.col("y")), ("qx", F.col("r") * F.col("x") * F.col("x")), ("qy", F.col("r") * F.col("y") * F.col("y")))])
    total = F.sum("n").over(W.partitionBy(F.lit(1)))
    mx, my = F.col("sx") / F.col("n"), F.col("sy") / F.col("n")
    return s.select("comp", (F.col("n") / total).alias("weight"), mx.alias("mean_x"), my.alias("mean_y"), F.greatest(F.lit(floor), F.col("qx") / F.col("n") - mx * mx).alias("var_x"), F.greatest(F.lit(floor), F.col("qy") / F.col("n") - my * my).alias("var_y"))


def em_start(points: DataFrame, k: int, floor: float = VAR_FLOOR) -> DataFrame:
    """A model from k equal parts of the points by x (for points that one task can order; large traces start from a sample)."""
    d = points.withColumn("comp", F.ntile(k).over(W.partitionBy(F.lit(1)).orderBy(F.round("x", 9), "sample_id")) - 1)
    s = d.groupBy("comp").agg(F.count("*").alias("n"), F.avg("x").alias("mean_x"), F.avg("y").alias("mean_y"), F.greatest(F.lit(floor), F.var_pop("x")).alias("var_x"), F.greatest(F.lit(floor), F.var_pop("y")).alias("var_y"))
    return s.select("comp", (F.col("n") / F.sum("n").over(W.partitionBy(F.lit(1)))).alias("weight"), "mean_x", "mean_y", "var_x", "var_y")


# --- number of states --------------------------------------------------------------------------------------------------------------


def pick_elbow(curve: DataFrame, by: Sequence[str] = (), k_min: int = 2, k_max: int = 10, falling: bool = False) -> DataFrame:
    """k of the point farthest below the line through the curve's ends: (k, bic) rows, a curve for each value of `by`; ties go to the smaller k. falling: only up to the curve's lowest point, so that a curve
    that rises from the start, and has no elbow, gives its first k."""
    c = curve.where(F.col("k").between(k_min, k_max))
    low = F.struct("bic", "k") if falling else F.struct(-F.col("k"))
    ends = c.groupBy(*by).agg(F.min("k").alias("k0"), F.min_by("k", low).alias("k1"), F.min_by("bic", "k").alias("b0"), F.min_by("bic", low).alias("b1"))
    d = c.join(F.broadcast(ends), list(by)) if by else c.crossJoin(F.broadcast(ends))
    line = F.col("b0") + (F.col("b1") - F.col("b0")) * (F.col("k") - F.col("k0")) / F.greatest(F.lit(1), F.col("k1") - F.col("k0"))
    return d.where("k <= k1").groupBy(*by).agg(F.max_by("k", F.struct(F.round(line - F.col("bic"), 9), -F.col("k"))).alias("k"))


def pick_k(curve: dict[int, float], rule: str | int = "elbow") -> int:
    if isinstance(rule, int):
        return rule
    ks = sorted(curve)
    if rule == "min":
        return min(ks, key=lambda k: (curve[k], k))
    a, b = ks[0], min(ks, key=lambda k: (curve[k], k)) if rule == "falling" else ks[-1]
    line = lambda k: curve[a] + (curve[b] - curve[a]) * (k - a) / max(1, b - a)
    return max((k for k in ks if k <= b), key=lambda k: (round(line(k) - curve[k], 9), -k))


# --- what a profile says of its states -----------------------------------------------------------------------------------------------


def state_centroids(seq: DataFrame, trace: DataFrame, value: str = "util") -> DataFrame:
    """(state, device, centroid, variance) from the states' own samples."""
    return seq.select("sample_id", "state").join(trace, "sample_id").groupBy("state", "device").agg(F.avg(value).alias("centroid"), F.var_pop(value).alias("variance"))


def state_share(seq: DataFrame) -> DataFrame:
    s = seq.groupBy("state").agg(F.count("*").alias("n"))
    return s.select("state", (F.col("n") / F.sum("n").over(W.partitionBy(F.lit(1)))).alias("pct"))


def transitions(seq: DataFrame, keys: Sequence[str] = ()) -> DataFrame:
    """(from_state, to_state, n, p) between consecutive samples."""
    base = seq.select(*keys, "sample_id", "state") if keys else seq.select(F.lit(0).alias("__pl_t"), "sample_id", "state")
    d = following(base.where("state IS NOT NULL"), list(keys) or ["__pl_t"], {"state": "to_state"}).where("to_state IS NOT NULL")
    c = d.groupBy(F.col("state").alias("from_state"), "to_state").agg(F.count("*").alias("n"))
    return c.withColumn("p", F.col("n") / F.sum("n").over(W.partitionBy("from_state")))


def state_stability(seq: DataFrame) -> DataFrame:
    """state, stability: the chance that the next sample has the same state."""
    t = transitions(seq)
    return t.groupBy(F.col("from_state").alias("state")).agg((F.sum(F.when(F.col("from_state") == F.col("to_state"), F.col("n")).otherwise(0)) / F.sum("n")).alias("stability"))


def absent_transitions(seq: DataFrame) -> DataFrame:
    """Pairs of states with no direct step from one to the other."""
    s = seq.select("state").distinct()
    pairs = s.select(F.col("state").alias("from_state")).crossJoin(F.broadcast(s.select(F.col("state").alias("to_state"))))
    return pairs.join(transitions(seq), ["from_state", "to_state"], "left_anti").where("from_state <> to_state")


def group_means(seq: DataFrame, trace: DataFrame, groups: DataFrame, value: str = "util") -> DataFrame:
    """(grp, state, util): mean utilization of groups of devices in each state."""
    d = trace.join(F.broadcast(groups), "device").join(seq.select("sample_id", "state"), "sample_id")
    return d.groupBy("grp", "state").agg(F.avg(value).alias("util"))


def flat_average(trace: DataFrame, groups: DataFrame, value: str = "util") -> DataFrame:
    """The long average, which hides the states."""
    return trace.join(F.broadcast(groups), "device").groupBy("grp").agg(F.avg(value).alias("util"))


def role_skew(centroids: DataFrame, topology: DataFrame) -> DataFrame:
    """(state, role, skew): largest less smallest centroid among the devices of a role."""
    return centroids.join(F.broadcast(topology.select("device", "role")), "device").groupBy("state", "role").agg((F.max("centroid") - F.min("centroid")).alias("skew"))


def clustering_tendency(points: DataFrame, probes: int = 50, column: str = "pt", seed: int = 17) -> float:
    """Nearest-neighbour ratio of uniform probes to data probes: about 0.5 for uniform points, near 1 for clustered ones; not a number without points. Probes are broadcast."""
    first = points.first()
    if first is None:
        return float("nan")
    spark, p = points.sparkSession, len(first[column])
    box = points.agg(*[f(F.col(column)[i]).alias(f"{n}{i}") for i in range(p) for n, f in (("lo", F.min), ("hi", F.max))]).first()
    rng = np.random.default_rng(seed)
    uniform = [(i, 0, [float(rng.uniform(box[f"lo{j}"], box[f"hi{j}"])) for j in range(p)], -1) for i in range(probes)]
    data = [(i, 1, list(r[column]), int(r["sample_id"])) for i, r in enumerate(points.orderBy(F.xxhash64("sample_id")).limit(probes).collect())]
    q = spark.createDataFrame(uniform + data, "probe int, kind int, at array<double>, own bigint")
    d = points.select("sample_id", column).crossJoin(F.broadcast(q)).where("sample_id <> own")
    near = d.groupBy("kind", "probe").agg(F.min(F.aggregate(F.zip_with(column, "at", lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda a, t: a + t)).alias("d2"))
    s = {r["kind"]: r["s"] for r in near.groupBy("kind").agg(F.sum(F.pow(F.sqrt("d2"), F.lit(float(p)))).alias("s")).collect()}
    return s[0] / max(s[0] + s[1], 1e-300)


def heavy_hitters(rows: DataFrame, key: str, amount: str, k: int) -> DataFrame:
    """The k largest keys by amount, ranked."""
    top = rows.groupBy(key).agg(F.sum(F.col(amount).cast("decimal(18,2)")).cast("decimal(20,2)").alias("bytes")).orderBy(F.desc("bytes"), key).limit(k)
    return top.withColumn("rk", F.row_number().over(W.partitionBy(F.lit(1)).orderBy(F.desc("bytes"), key)))
