"""SQL of the traces, written apart from the operators: what the oracle queries are built on."""

from __future__ import annotations

H = 3_600_000_000
DAY = 86_400_000_000


def events(devices: int = 4, interval: int = H) -> str:
    return f"""ev AS (SELECT CAST((epoch_us(ts) - 1704067200000000) // {interval} AS BIGINT) AS sample_id, CAST(user_id % {devices} AS INT) AS device,
      event_type AS app_id, CAST(value AS DECIMAL(18,2)) AS bytes FROM events)"""


def counters() -> str:
    return f"""{events()}, sums AS (SELECT device, app_id, sample_id, sum(bytes) AS bytes FROM ev GROUP BY ALL),
    counters AS (SELECT device, app_id, sample_id, CAST(sum(bytes) OVER (PARTITION BY device, app_id ORDER BY sample_id) AS DECIMAL(20,2)) AS bytes_total FROM sums)"""


def broken() -> str:
    return f"""{counters()}, at400 AS (SELECT app_id, arg_max(bytes_total, sample_id) AS v FROM counters WHERE device = 2 AND sample_id <= 400 GROUP BY app_id),
    broken AS (SELECT device, c.app_id, sample_id, CASE WHEN device = 2 AND sample_id >= 400 THEN CAST(bytes_total - coalesce(v, 0) AS DECIMAL(20,2)) ELSE bytes_total END AS bytes_total
      FROM counters c LEFT JOIN at400 USING (app_id) WHERE (sample_id * 7 + device) % 53 <> 0 AND NOT (device = 3 AND sample_id BETWEEN 500 AND 520)),
    steps AS (SELECT *, lag(sample_id) OVER w AS prev_id, lag(bytes_total) OVER w AS prev_bytes FROM broken WINDOW w AS (PARTITION BY device, app_id ORDER BY sample_id))"""


def gain(scenario: str) -> str:
    s = "CASE WHEN sample_id % 24 >= 12 THEN 0.05"
    if scenario in ("noisy", "mixed"):
        s += " WHEN sample_id % 120 >= 96 AND device <> 0 THEN 0.02"
    if scenario in ("misrouted", "mixed"):
        s += " WHEN (sample_id // 24) % 5 = 2 AND device = 3 THEN 0.02"
    return f"CAST({s} ELSE 1.00 END AS DECIMAL(3,2))"


def planted(scenario: str = "mixed", name: str = "tr", apps: str = "true", hours: int = 1, cap: str = "max(CAST(bytes AS DOUBLE))", head: bool = True) -> str:
    p = name
    return f"""{events() + ',' if head else ''} {p}_s AS (SELECT sample_id // {hours} AS sample_id, device, CAST(sum(bytes * {gain(scenario)}) AS DECIMAL(24,4)) AS bytes FROM ev WHERE {apps} GROUP BY 1, 2),
    {p}_g AS (SELECT i AS sample_id, CAST(d AS INT) AS device FROM range(0, {720 // hours}) a(i), range(0, 4) b(d)),
    {p}_f AS (SELECT sample_id, device, coalesce(bytes, 0) AS bytes FROM {p}_g LEFT JOIN {p}_s USING (sample_id, device)),
    {p} AS (SELECT sample_id, device, bytes, least(1.0, greatest(0.0, CAST(bytes AS DOUBLE) / (SELECT {cap} FROM {p}_f))) AS util FROM {p}_f)"""


#: A fixed model of two devices' utilization (devices 0 and 3): weight, means, variances.
MODEL = [(0.5, (0.01, 0.01), (0.002, 0.002)), (0.3, (0.25, 0.25), (0.02, 0.02)), (0.2, (0.25, 0.01), (0.03, 0.002))]


def points(trace: str = "tr", name: str = "pts") -> str:
    return f"{name} AS (SELECT sample_id, max(util) FILTER (WHERE device = 0) AS x, max(util) FILTER (WHERE device = 3) AS y FROM {trace} GROUP BY sample_id)"


def model_rows() -> str:
    return "model(k, w, mx, my, vx, vy) AS (VALUES " + ", ".join(f"({i}, {w}::DOUBLE, {m[0]}::DOUBLE, {m[1]}::DOUBLE, {v[0]}::DOUBLE, {v[1]}::DOUBLE)" for i, (w, m, v) in enumerate(MODEL)) + ")"


LOGP = "ln(w) - 0.5 * ((x - mx) * (x - mx) / vx + (y - my) * (y - my) / vy + ln(2 * pi() * vx) + ln(2 * pi() * vy))"


def states(pts: str = "pts", name: str = "seq", head: bool = True) -> str:
    return f"""{model_rows() + ',' if head else ''} {name}_l AS (SELECT sample_id, x, y, k, {LOGP} AS l FROM {pts}, model),
    {name} AS (SELECT sample_id, CAST(k AS INT) AS state, x, y FROM (SELECT *, row_number() OVER (PARTITION BY sample_id ORDER BY l DESC, k) AS rn FROM {name}_l) WHERE rn = 1)"""


def runs(seq: str = "seq", state: str = "state") -> str:
    return f"""marked AS (SELECT sample_id, {state} AS state, CASE WHEN lag({state}) OVER (ORDER BY sample_id) = {state} THEN 0 ELSE 1 END AS fresh FROM {seq}),
    numbered AS (SELECT *, sum(fresh) OVER (ORDER BY sample_id) AS run_no FROM marked),
    runs AS (SELECT CAST(run_no AS BIGINT) AS run_no, min(state) AS state, CAST(min(sample_id) AS BIGINT) AS start, count(*) AS len, CAST(pow(10, length(CAST(count(*) AS VARCHAR)) - 1) AS BIGINT) AS bucket FROM numbered GROUP BY run_no)"""


def lineitem(racks: int = 48) -> str:
    return f"""li AS (SELECT CAST((epoch_us(l_shipdate) - 788918400000000) // {DAY} AS BIGINT) AS sample_id, CAST(l_suppkey % {racks} AS INT) AS device, l_returnflag AS app_id, CAST(l_quantity AS DECIMAL(18,2)) AS bytes FROM lineitem)"""


def orders() -> str:
    return f"""od AS (SELECT CAST((epoch_us(o_orderdate) - 788918400000000) // {DAY} AS BIGINT) AS sample_id, CAST(c_nationkey AS INT) AS device, o_orderpriority AS app_id, CAST(o_totalprice AS DECIMAL(18,2)) AS bytes FROM orders JOIN customer ON o_custkey = c_custkey)"""


def dense(rows: str, name: str) -> str:
    return f"""{name}_s AS (SELECT sample_id, device, sum(bytes) AS bytes FROM {rows} GROUP BY 1, 2),
    {name}_g AS (SELECT i AS sample_id, device FROM (SELECT unnest(range(min(sample_id), max(sample_id) + 1)) AS i FROM {name}_s), (SELECT DISTINCT device FROM {name}_s)),
    {name}_f AS (SELECT sample_id, device, coalesce(bytes, 0) AS bytes FROM {name}_g LEFT JOIN {name}_s USING (sample_id, device)),
    {name} AS (SELECT sample_id, device, bytes, CAST(bytes AS DOUBLE) / (SELECT max(CAST(bytes AS DOUBLE)) FROM {name}_f) AS util FROM {name}_f)"""


def groups(racks: int = 48) -> str:
    return f"""grp AS (SELECT CAST(s_suppkey % {racks} AS INT) AS device, arg_min(r_name, s_suppkey) AS grp FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1)"""
