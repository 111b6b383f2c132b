"""Profiles: states by share of time, subsequences by coverage, their comparison, their rendering as text and drawing, and reactions to alerts.

Defined cases: the profile of an empty trace has no states and no subsequences; samples with a failed device have no state; an empty table of alerts has no events.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from patternlens.operators import sampling as S
from patternlens.operators import states as ST
from patternlens.operators import subsequences as Q
from patternlens.sources.tables import stored


@dataclass
class State:
    state: int
    pct: float
    stability: float
    centroid: dict[int, float]
    variance: dict[int, float]


@dataclass
class Profile:
    states: list[State]
    subsequences: list[tuple[str, int, float]]  # key, frequency, coverage
    total_coverage: float
    support: int
    explained: list[float]
    bic: dict[int, float] = field(default_factory=dict)
    model: ST.Mixture | None = None
    projection: ST.Projection | None = None
    sequence: DataFrame | None = None
    steps: list[tuple[int, int, float]] = field(default_factory=list)  # from, to, share of the samples of `from`

    def as_rows(self, spark: SparkSession) -> DataFrame:
        rows = [("state", str(s.state), s.pct, s.stability) for s in self.states]
        rows += [("subsequence", k, c, float(n)) for k, n, c in self.subsequences]
        rows += [("step", f"{a} {b}", p, 0.0) for a, b, p in self.steps]
        rows += [("total_coverage", "", self.total_coverage, float(self.support))]
        return spark.createDataFrame(rows, "what string, name string, share double, value double")


def build_profile(trace: DataFrame, p: int = 2, k: int | str = "elbow", support: int | Sequence[int] | str = "auto", ks: Sequence[int] = tuple(range(2, 11)), top: int = 3, reduction: str = "pca") -> Profile:
    """From (sample_id, device, util): projection (or another reduction), mixture (k: `elbow`, `falling` (elbow of the curve up to its lowest point), `min` or a number), states, and subsequences at the support that covers most.
    Vectors, points and states are written once, so that each of the steps reads them."""
    vectors = stored(S.to_vectors(trace), "vectors")
    points, projection = ST.reduced(vectors, reduction, p)
    points = stored(points, "points")
    models = ST.fit_mixtures(points, [k] if isinstance(k, int) else ks)
    grid = list(range(2, 11)) if support == "auto" else [support] if isinstance(support, int) else list(support)
    explained = [float(x) for x in projection.explained] if projection else []
    if not models:
        return Profile([], [], 0.0, grid[-1], explained, projection=projection)
    bic = {n: m.bic for n, m in models.items()}
    model = models[ST.pick_k(bic, k)]
    seq = stored(ST.assign_states(points.where("pt IS NOT NULL"), model).select("sample_id", "state"), "states")
    share = {r["state"]: r["pct"] for r in ST.state_share(seq).collect()}
    steps = [(r["from_state"], r["to_state"], r["p"]) for r in ST.transitions(seq).orderBy("from_state", "to_state").collect()]
    stay = {a: p for a, b, p in steps if a == b}
    cells = ST.state_centroids(seq, trace).collect()
    states = [State(s, pct, stay.get(s, 0.0), {r["device"]: r["centroid"] for r in cells if r["state"] == s}, {r["device"]: r["variance"] for r in cells if r["state"] == s}) for s, pct in sorted(share.items(), key=lambda x: (-x[1], x[0]))]
    one = seq.withColumn("trace_id", F.lit(0)).withColumn("state", F.col("state").cast("string"))
    tuned = stored(Q.extract_subsequences(one, grid).drop("spans"), "mined")
    best = tuned.groupBy("support").agg(F.first("total_coverage").alias("t")).orderBy(F.desc(F.round("t", 9)), F.desc("support")).first()
    chosen, total = (best["support"], best["t"]) if best else (grid[-1], 0.0)
    found = [(r["key"], r["freq"], r["coverage"]) for r in Q.top_subsequences(tuned.where(F.col("support") == chosen), top).orderBy("rk").collect()]
    return Profile(states, found, total, chosen, explained, bic, model, projection, seq, steps)


def compare_profiles(a: Profile, b: Profile, roles: dict[int, str] | None = None) -> list[dict]:
    """Each state of a with the nearest one of b by the mean difference of their devices, and how share of time, stability and the skew of each role (largest less smallest centroid) changed.
    Profiles have ten states at most."""

    def skew(s: State, role: str) -> float:
        values = [v for d, v in s.centroid.items() if (roles or {}).get(d) == role]
        return max(values) - min(values) if values else 0.0

    out = []
    for x in a.states:
        apart = lambda y: round(sum(abs(x.centroid[d] - y.centroid[d]) for d in x.centroid.keys() & y.centroid.keys()) / max(1, len(x.centroid.keys() & y.centroid.keys())), 9)
        if b.states:
            y = min(b.states, key=lambda y: (apart(y), y.state))
            out.append({"state_a": x.state, "state_b": y.state, "distance": apart(y), "d_share": y.pct - x.pct, "d_stability": y.stability - x.stability} | {f"d_skew_{r}": skew(y, r) - skew(x, r) for r in sorted(set((roles or {}).values()))})
    return out


def compare_states(centroids_a: DataFrame, share_a: DataFrame, centroids_b: DataFrame, share_b: DataFrame) -> DataFrame:
    """(state_a, state_b, distance, d_share): each state of a profile with the nearest one of another, and how its share changed. Profiles have ten states at most."""
    a = centroids_a.select(F.col("state").alias("state_a"), "device", F.col("centroid").alias("ca"))
    b = centroids_b.select(F.col("state").alias("state_b"), "device", F.col("centroid").alias("cb"))
    d = a.join(F.broadcast(b), "device").groupBy("state_a", "state_b").agg(F.round(F.avg(F.abs(F.col("ca") - F.col("cb"))), 9).alias("distance"))
    d = d.withColumn("_r", F.row_number().over(W.partitionBy("state_a").orderBy("distance", "state_b"))).where("_r = 1").drop("_r")
    sa, sb = share_a.select(F.col("state").alias("state_a"), F.col("pct").alias("pa")), share_b.select(F.col("state").alias("state_b"), F.col("pct").alias("pb"))
    return d.join(F.broadcast(sa), "state_a").join(F.broadcast(sb), "state_b").select("state_a", "state_b", "distance", (F.col("pb") - F.col("pa")).alias("d_share"))


SHADES = " .:-=+*#%@"


def shade(x: float) -> str:
    return SHADES[min(len(SHADES) - 1, max(0, int(x * len(SHADES))))]


def render_strip(values: dict[int, float], letter: str = "") -> str:
    """One line of cells, a device each: for large networks."""
    return f"{letter}[{''.join(shade(values[d]) for d in sorted(values))}]"


def render_profile(profile: Profile, names: Sequence[str] | None = None) -> str:
    """States with their cells, then subsequences as arrows between states with O(x) marks."""
    out = ["state  % time  stability  devices"]
    for s in profile.states:
        cells = " ".join(f"{names[d] if names else d}={v:.2f}{shade(v)}" for d, v in sorted(s.centroid.items())) if len(s.centroid) <= 8 else render_strip(s.centroid)
        out.append(f"S{s.state:<5} {100 * s.pct:5.1f}%  {s.stability:9.3f}  {cells}")
    out.append(f"subsequences (support {profile.support}, total coverage {100 * profile.total_coverage:.1f}%)")
    for key, n, c in profile.subsequences:
        tokens = [t.rsplit("x", 1) for t in key.split()]
        out.append(f"{100 * c:5.1f}%  " + " -> ".join(f"S{s}" + (f" x O({b})" if b != "1" else "") for s, b in tokens) + f"  ({n} times)")
    return "\n".join(out)


def render_points(profile: Profile, width: int = 40, height: int = 12) -> str:
    """The states where their means lie in the first two dimensions, and the steps between them as arrows with their share."""
    out = []
    if profile.model is not None and profile.model.means.shape[1] >= 2:
        xy = profile.model.means[:, :2]
        low, size = xy.min(axis=0), [max(1e-12, float(v)) for v in xy.max(axis=0) - xy.min(axis=0)]
        cells = [[" "] * width for _ in range(height)]
        for s in profile.states:
            x, y = ((float(xy[s.state][i]) - low[i]) / size[i] for i in (0, 1))
            cells[height - 1 - round(y * (height - 1))][round(x * (width - 1))] = str(s.state)
        out = ["".join(row).rstrip() for row in cells]
    out += [f"S{a} -> S{b} {100 * p:.1f}%" for a, b, p in sorted(profile.steps, key=lambda t: (t[0], -t[2], t[1])) if a != b]
    return "\n".join(out)


def profile_svg(profile: Profile, size: int = 400) -> str:
    """A drawing: a circle a state with the area of its share of time, at its mean in the first two dimensions, and an arrow for each step with a width of its share."""
    if profile.model is None or profile.model.means.shape[1] < 2:
        return f'<svg xmlns="http://www.w3.org/2000/svg" width="{size}" height="{size}"></svg>'
    xy = profile.model.means[:, :2]
    low, span = xy.min(axis=0), [max(1e-12, float(v)) for v in xy.max(axis=0) - xy.min(axis=0)]
    at = {s.state: (60 + (size - 120) * (float(xy[s.state][0]) - low[0]) / span[0], size - 60 - (size - 120) * (float(xy[s.state][1]) - low[1]) / span[1]) for s in profile.states}
    out = [f'<svg xmlns="http://www.w3.org/2000/svg" width="{size}" height="{size}">', '<defs><marker id="tip" markerWidth="8" markerHeight="8" refX="7" refY="3" orient="auto"><path d="M0,0 L7,3 L0,6 z"/></marker></defs>']
    for a, b, p in profile.steps:
        if a != b:
            out.append(f'<line x1="{at[a][0]:.1f}" y1="{at[a][1]:.1f}" x2="{at[b][0]:.1f}" y2="{at[b][1]:.1f}" stroke="black" stroke-width="{0.5 + 4 * p:.2f}" marker-end="url(#tip)"/>')
    for s in profile.states:
        x, y = at[s.state]
        out.append(f'<circle cx="{x:.1f}" cy="{y:.1f}" r="{50 * s.pct ** 0.5:.1f}" fill="lightgray" stroke="black"/><text x="{x:.1f}" y="{y:.1f}" text-anchor="middle">S{s.state} {100 * s.pct:.1f}%</text>')
    return "\n".join([*out, "</svg>"])


def alert_events(alerts: DataFrame, keys: Sequence[str] = ("sig",)) -> DataFrame:
    """(keys, at, event, peak): what a reaction is told: an alert opens with its first sample, and closes after its last with its peak."""
    both = F.array(F.struct(F.col("opened").alias("at"), F.lit("open").alias("event"), F.lit(None).cast("double").alias("peak")), F.struct((F.col("closed") + 1).alias("at"), F.lit("close").alias("event"), F.col("peak")))
    return alerts.select(*keys, F.explode(both).alias("e")).select(*keys, "e.at", "e.event", "e.peak")


def react(alerts: DataFrame, handler: Callable[[dict], None], keys: Sequence[str] = ("sig",)) -> int:
    """Call a function for each event of the alerts, in the order of time (what closes before what opens); alerts are few. Returns the number of events."""
    n = 0
    for row in alert_events(alerts, keys).orderBy("at", "event", *keys).toLocalIterator():
        handler(row.asDict())
        n += 1
    return n
