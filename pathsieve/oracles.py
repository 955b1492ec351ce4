"""DuckDB SQL of the core queries, put together from common table expressions that mirror each stage."""

from __future__ import annotations

SIDE = 50_000
HOUR = 3_600_000_000
DAY = 24 * HOUR


def st(n: int, start: int = 0, prefix: str = "s") -> list[str]:
    return [f"{prefix}{i}" for i in range(start, start + n)]


def cols(names, t: str = "") -> str:
    return ", ".join(f"{t}{c}" for c in names)


class Sql:
    """Named stages and a final SELECT."""

    def __init__(self, *stages: tuple[str, str]):
        self.stages = list(stages)

    def add(self, *stages: tuple[str, str]) -> "Sql":
        known, new = {n for n, _ in self.stages}, []
        for x in stages:
            if x[0] not in known:
                known.add(x[0])
                new.append(x)
        return Sql(*self.stages, *new)

    def select(self, final: str) -> str:
        loops = any(f" FROM {n} " in b for n, b in self.stages)
        return ("WITH RECURSIVE " if loops else "WITH ") + ",\n".join(f"{n} AS ({b})" for n, b in self.stages) + "\n" + final


def _fold(u: str) -> str:
    p = f"((({u}) % 100000 + 100000) % 100000)"
    return f"CAST(CASE WHEN {p} < 50000 THEN {p} ELSE 99999 - {p} END AS BIGINT)"


RAW = {
    "A": "SELECT user_id AS oid, epoch_us(ts) AS us, event_id AS k, CASE WHEN CAST(props->>'$.k' AS INT) < 10 THEN 1 WHEN CAST(props->>'$.k' AS INT) >= 90 THEN 3 ELSE 0 END AS turn, CAST(round(value * 20) AS BIGINT) AS stride FROM events",
    "B": "SELECT o_custkey AS oid, epoch_us(o_orderdate) AS us, o_orderkey AS k, CASE substr(o_orderpriority, 1, 1) WHEN '1' THEN 1 WHEN '5' THEN 3 ELSE 0 END AS turn, CAST(floor(o_totalprice / 100) AS BIGINT) AS stride FROM orders",
    "C": "SELECT oid, us, 0 AS k, CASE q WHEN 0 THEN 1 WHEN 9 THEN 3 ELSE 0 END AS turn, stride FROM (SELECT l_suppkey AS oid, epoch_us(l_shipdate) AS us, CAST(sum(CAST(l_quantity AS BIGINT)) % 10 AS BIGINT) AS q, CAST(floor(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) / 10000) AS BIGINT) AS stride FROM lineitem GROUP BY ALL)",
}


def records(name: str) -> Sql:
    w = "WINDOW w AS (PARTITION BY oid ORDER BY us, k), r AS (PARTITION BY oid ORDER BY us, k ROWS UNBOUNDED PRECEDING)"
    move = lambda a, b: f"sum(CASE heading WHEN {a} THEN stride WHEN {b} THEN -stride ELSE 0 END) OVER r"
    return Sql(
        ("raw", RAW[name]),
        ("headed", f"SELECT *, (oid + sum(turn) OVER r) % 4 AS heading FROM raw {w}"),
        ("placed", f"SELECT oid, us, lead(us) OVER w AS nxt, ((oid % 25) % 5) * 10000 + 5000 + {move(0, 2)} AS ux, ((oid % 25) // 5) * 10000 + 5000 + {move(1, 3)} AS uy FROM headed {w}"),
        ("rec", f"SELECT oid, us, {_fold('ux')} AS x, {_fold('uy')} AS y FROM placed WHERE nxt IS NULL OR nxt <> us"),
    )


def resampled(name: str, d: int) -> Sql:
    between = lambda v: f"CAST(coalesce(({v} * (us1 - step * {d}) + {v}1 * (step * {d} - us)) // (us1 - us), {v}) AS BIGINT) AS {v}"
    return records(name).add(
        ("led", "SELECT *, lead(us) OVER w AS us1, lead(x) OVER w AS x1, lead(y) OVER w AS y1 FROM rec WINDOW w AS (PARTITION BY oid ORDER BY us)"),
        ("spans", f"SELECT *, (us + {d - 1}) // {d} AS a, CASE WHEN us1 IS NULL THEN CASE WHEN us % {d} = 0 THEN us // {d} END ELSE (us1 + {d - 1}) // {d} - 1 END AS b FROM led"),
        ("each", "SELECT *, unnest(range(a, b + 1)) AS step FROM spans WHERE b >= a"),
        ("places", f"SELECT oid, CAST(step AS BIGINT) AS step, {between('x')}, {between('y')} FROM each"),
    )


def curve(name: str, g: int) -> tuple[list[tuple[str, str]], str]:
    """(stages that lead from `at`(.., c, r) to `named`(.., cell), ..)."""
    if name == "raster":
        return [("sm", f"SELECT oid, step, x, y, CAST(r * {g} + c AS BIGINT) AS cell FROM spots")], "sm"
    if name == "morton":
        bits = " + ".join(f"((c >> {i}) & 1) * {1 << 2 * i} + ((r >> {i}) & 1) * {2 << 2 * i}" for i in range(g.bit_length() - 1))
        return [("sm", f"SELECT oid, step, x, y, CAST({bits} AS BIGINT) AS cell FROM spots")], "sm"
    stages, before = [("h0", "SELECT *, c AS hx, r AS hy, CAST(0 AS BIGINT) AS d FROM spots")], "h0"
    s, i = g // 2, 0
    while s:
        rx, ry = f"((hx & {s}) // {s})", f"((hy & {s}) // {s})"
        stages.append((f"h{i + 1}", f"SELECT oid, step, x, y, CASE WHEN {ry} = 0 THEN CASE WHEN {rx} = 1 THEN {s - 1} - (hy & {s - 1}) ELSE hy & {s - 1} END ELSE hx & {s - 1} END AS hx, CASE WHEN {ry} = 0 THEN CASE WHEN {rx} = 1 THEN {s - 1} - (hx & {s - 1}) ELSE hx & {s - 1} END ELSE hy & {s - 1} END AS hy, d + {s * s} * xor(3 * {rx}, {ry}) AS d FROM h{i}"))
        s, i = s // 2, i + 1
    return [*stages, ("sm", f"SELECT oid, step, x, y, CAST(d AS BIGINT) AS cell FROM h{i}")], "sm"


def sampled(name: str = "A", d: int = 6 * HOUR, g: int = 32, by: str = "raster") -> Sql:
    base = resampled(name, d).add(("spots", f"SELECT *, least({g - 1}, x * {g} // {SIDE}) AS c, least({g - 1}, y * {g} // {SIDE}) AS r FROM places"))
    return base.add(*curve(by, g)[0]).add(("train", "SELECT * FROM sm WHERE oid % 5 < 4"), ("test", "SELECT * FROM sm WHERE oid % 5 = 4"))


def grams(n: int, source: str = "sm") -> str:
    lags = ", ".join(f"lag(cell, {n - 1 - i}) OVER w AS s{i}" if i < n - 1 else f"cell AS s{i}" for i in range(n))
    first = f"lag(step, {n - 1}) OVER w" if n > 1 else "step"
    return f"SELECT oid, step, {cols(st(n))} FROM (SELECT oid, step, {lags}, {first} AS b FROM {source} WINDOW w AS (PARTITION BY oid ORDER BY step)) WHERE b = step - {n - 1}"


def model(k: int, source: str = "train") -> list[tuple[str, str]]:
    return [
        (f"g{k}", grams(k + 1, source)),
        (f"c{k}", f"SELECT {cols(st(k + 1))}, count(*) AS cnt FROM g{k} GROUP BY ALL"),
        (f"m{k}", f"SELECT *, cnt / sum(cnt) OVER (PARTITION BY {cols(st(k))}) AS p FROM c{k}"),
    ]


def queries(first: int, spread: int, ahead: int, n: int = 8, window: int = 6250, tag: str = "", extra: str = "") -> list[tuple[str, str]]:
    half, span = n // 2, SIDE - window
    lo = lambda c: f"greatest(0, least({span}, {c} - {window // 2}))"
    return [
        (f"qa{tag}", f"SELECT i AS query_id, (i * 7919 + 1237) % {span} AS x_lo, (i * 104729 + 4391) % {span} AS y_lo, {first} + (i * 13) % {spread} AS step_now FROM range({half}) t(i)"),
        (f"qw{tag}", f"SELECT i AS query_id, {first + ahead} + (i * 13) % {spread} AS step_target FROM range({half}, {n}) t(i)"),
        (f"qr{tag}", f"SELECT query_id, step_target, x, y, row_number() OVER (PARTITION BY query_id ORDER BY (oid * 7919 + query_id * 104729) % 10007, oid) AS rank FROM test JOIN qw{tag} ON step = step_target"),
        (f"qc{tag}", f"SELECT query_id, {lo('x')} AS x_lo, {lo('y')} AS y_lo, step_target - {ahead} AS step_now FROM qr{tag} WHERE rank = 1"),
        (f"q{tag}", f"SELECT *, x_lo + {window} AS x_hi, y_lo + {window} AS y_hi, step_now + {ahead} AS step_target, {ahead} AS n{extra} FROM (SELECT * FROM qa{tag} UNION ALL SELECT * FROM qc{tag})"),
    ]


def sweep(first: int, spread: int, settings: list[tuple[int, int]], n: int) -> list[tuple[str, str]]:
    """One batch of the queries of many settings (steps ahead, window), numbered by setting."""
    out = []
    for i, (ahead, window) in enumerate(settings):
        out += queries(first, spread, ahead, n, window, f"_{i}", f", {window} AS window_m")
    each = [f"SELECT query_id + {1000 * i} AS query_id, x_lo, y_lo, x_hi, y_hi, step_now, step_target, n, window_m FROM q_{i}" for i in range(len(settings))]
    return [*out, ("q", " UNION ALL ".join(each))]


def rho_each() -> list[tuple[str, str]]:
    """The order-1 recurrence of a batch whose queries look different numbers of steps ahead."""
    first = "SELECT 1 AS i, query_id, m.s0, sum(m.p * l.p) AS p FROM m1 m JOIN qv l ON m.s1 = l.cell GROUP BY ALL"
    more = "SELECT any_value(l.i) + 1 AS i, l.query_id, m.s0, sum(m.p * l.p) AS p FROM rho_at l JOIN m1 m ON m.s1 = l.s0 JOIN q USING (query_id) WHERE l.i < q.n GROUP BY l.query_id, m.s0"
    return [("rho_at", f"{first} UNION ALL {more}"), ("cand_markov", "SELECT b.query_id, oid FROM b1 b SEMI JOIN (SELECT r.query_id, s0 FROM rho_at r JOIN q USING (query_id) WHERE i = n AND p > 0.01) r ON b.query_id = r.query_id AND b.s0 = r.s0")]


def region(g: int = 32) -> tuple[str, str]:
    ax = lambda v: f"least({g - 1}, ({v}) * {g} // {SIDE})"
    return ("qv", f"SELECT query_id, CAST(r * {g} + c AS BIGINT) AS cell, 1.0::DOUBLE AS p FROM (SELECT query_id, c, unnest(range({ax('y_lo')}, {ax('y_hi - 1')} + 1)) AS r FROM (SELECT *, unnest(range({ax('x_lo')}, {ax('x_hi - 1')} + 1)) AS c FROM q))")


def rho(k: int, n: int) -> list[tuple[str, str]]:
    out = [(f"rho{k}_1", f"SELECT query_id, {cols(st(k), 'm.')}, sum(m.p * l.p) AS p FROM m{k} m JOIN qv l ON m.s{k} = l.cell GROUP BY ALL")]
    for i in range(2, n + 1):
        on = " AND ".join(f"m.s{j + 1} = l.s{j}" for j in range(k))
        out.append((f"rho{k}_{i}", f"SELECT query_id, {cols(st(k), 'm.')}, sum(m.p * l.p) AS p FROM m{k} m JOIN rho{k}_{i - 1} l ON {on} GROUP BY ALL"))
    return out


def base(k: int) -> tuple[str, str]:
    return (f"b{k}", f"SELECT query_id, oid, {cols(st(k))} FROM ({grams(k, 'test')}) JOIN q ON step = step_now")


TRUTH = ("truth", "SELECT query_id, oid FROM test JOIN q ON step = step_target WHERE x >= x_lo AND x < x_hi AND y >= y_lo AND y < y_hi")
PRESENT = ("present", "SELECT query_id, oid, cell, x, y, x_lo, y_lo, x_hi, y_hi, n FROM test JOIN q ON step = step_now")


def candidates(k: int, n: int, eps: float, name: str = "cand") -> tuple[str, str]:
    on = " AND ".join(f"b.s{j} = r.s{j}" for j in range(k))
    return (name, f"SELECT b.query_id, oid FROM b{k} b SEMI JOIN (SELECT * FROM rho{k}_{n} WHERE p > {eps!r}) r ON b.query_id = r.query_id AND {on}")


def score(cand: str) -> str:
    """Metrics of a candidate set, one row a query."""
    return f"""SELECT q.query_id, CAST(coalesce(o, 0) AS BIGINT) AS objects, CAST(coalesce(c, 0) AS BIGINT) AS candidates, CAST(coalesce(t, 0) AS BIGINT) AS truth, CAST(coalesce(h, 0) AS BIGINT) AS hits,
  c / nullif(o, 0) AS selectivity, h / nullif(c, 0) AS precision, h / nullif(t, 0) AS recall
FROM q LEFT JOIN (SELECT query_id, count(*) AS o FROM present GROUP BY ALL) USING (query_id)
LEFT JOIN (SELECT query_id, coalesce(c, 0) AS c, coalesce(t, 0) AS t, coalesce(h, 0) AS h FROM (SELECT query_id FROM q)
  LEFT JOIN (SELECT query_id, count(*) AS c FROM {cand} GROUP BY ALL) USING (query_id) LEFT JOIN (SELECT query_id, count(*) AS t FROM truth GROUP BY ALL) USING (query_id)
  LEFT JOIN (SELECT query_id, count(*) AS h FROM {cand} JOIN truth USING (query_id, oid) GROUP BY ALL) USING (query_id)) USING (query_id)"""


def gap(a_lo: str, a_hi: str, b_lo: str, b_hi: str) -> str:
    return f"greatest(0, {b_lo} - ({a_hi}) + 1, {a_lo} - ({b_hi}) + 1)"


def bound(v: str, g: int) -> str:
    return f"CAST(ceil(({v}) * {SIDE}.0 / {g}) AS BIGINT)"


SPEEDS = ("speeds", "SELECT cell, v2 FROM (SELECT cell, step, lead(step) OVER w AS nx, (lead(x) OVER w - x) ** 2 + (lead(y) OVER w - y) ** 2 AS v2 FROM train WINDOW w AS (PARTITION BY oid ORDER BY step)) WHERE nx = step + 1")


def max_speed() -> list[tuple[str, str]]:
    far = f"{gap('x', 'x + 1', 'x_lo', 'x_hi')} ** 2 + {gap('y', 'y + 1', 'y_lo', 'y_hi')} ** 2"
    return [SPEEDS, ("cand_max_speed", f"SELECT query_id, oid FROM present, (SELECT max(v2) AS top FROM speeds) WHERE {far} <= top * n * n")]


def velocity(g: int = 32) -> list[tuple[str, str]]:
    dx = gap(bound(f"cell % {g}", g), bound(f"cell % {g} + 1", g), "x_lo", "x_hi")
    dy = gap(bound(f"cell // {g}", g), bound(f"cell // {g} + 1", g), "y_lo", "y_hi")
    return [SPEEDS, ("hist", "SELECT cell, max(v2) AS v2 FROM speeds GROUP BY ALL"), ("cand_velocity", f"SELECT query_id, oid FROM present LEFT JOIN hist USING (cell) WHERE {dx} ** 2 + {dy} ** 2 <= coalesce(v2, 0) * n * n")]


def travel_times(lag: int) -> list[tuple[str, str]]:
    return [
        ("arrive", "SELECT oid, step AS j, cell AS cell_to FROM (SELECT *, lag(cell) OVER w AS pc, lag(step) OVER w AS ps FROM train WINDOW w AS (PARTITION BY oid ORDER BY step)) WHERE ps = step - 1 AND pc <> cell"),
        ("left_", f"SELECT a.oid, j, cell_to, t.cell AS cell_from, j - max(t.step) AS steps FROM arrive a JOIN train t ON t.oid = a.oid AND t.step BETWEEN j - {lag} AND j - 1 WHERE t.cell <> cell_to GROUP BY a.oid, j, cell_to, t.cell"),
        ("times", "SELECT cell_from, cell_to, avg(steps) AS mean_steps, count(*) AS n FROM left_ GROUP BY ALL"),
    ]


def travel_time(lag: int) -> list[tuple[str, str]]:
    return [
        *travel_times(lag),
        ("best", "SELECT query_id, cell, min(t) AS t FROM (SELECT query_id, cell_from AS cell, mean_steps AS t FROM times JOIN qv ON cell_to = cell UNION ALL SELECT query_id, cell, 0.0 FROM qv) GROUP BY ALL"),
        ("cand_travel_time", "SELECT query_id, oid FROM present JOIN best USING (query_id, cell) WHERE t <= n"),
    ]
