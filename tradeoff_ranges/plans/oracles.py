"""The same results in plain SQL, by other means where there are any."""

from __future__ import annotations

LAG = "date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE))"
SOLD = "lineitem JOIN orders ON l_orderkey = o_orderkey"


def g1(unit: str = "month") -> str:
    return f"g AS (SELECT DISTINCT date_trunc('{unit}', o_orderdate) AS t, CAST({LAG} AS BIGINT) AS x, CAST(round(l_extendedprice * 100) AS BIGINT) AS y FROM {SOLD} WHERE {LAG} >= 0)"


G2 = "g AS (SELECT DISTINCT date_trunc('day', ts) AS t, CAST(round(value * 100) AS BIGINT) AS x, CAST(regexp_extract(props, '\"k\": *([0-9]+)', 1) AS BIGINT) AS y FROM events WHERE value IS NOT NULL AND regexp_matches(props, '\"k\": *[0-9]+'))"


def low(keys: str) -> str:
    return f"min(y) OVER (PARTITION BY {keys} ORDER BY x ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)"


def covers(name: str, source: str, keys: str) -> str:
    """CTEs: <name>_f the frontier of every group of source, <name> its cover."""
    return (
        f"{name}_a AS (SELECT {keys}, x, min(y) AS y FROM {source} GROUP BY {keys}, x), {name}_b AS (SELECT *, {low(keys)} AS pm FROM {name}_a), "
        f"{name}_f AS (SELECT * FROM {name}_b WHERE pm IS NULL OR y < pm), "
        f"{name} AS (SELECT {keys}, CAST(sum((bx - x) * (coalesce(pm, by_) - y)) AS BIGINT) AS cover, min(x) AS xmin, min(y) AS ymin, count(*) AS n_pts FROM {name}_f, bd GROUP BY {keys})"
    )


POS = "p AS (SELECT t, CAST(row_number() OVER (ORDER BY t) AS BIGINT) AS pos FROM (SELECT DISTINCT t FROM g))"
FR = "f AS (SELECT t, pos, x, y FROM g JOIN p USING (t) WHERE NOT EXISTS (SELECT 1 FROM g AS q WHERE q.t = g.t AND q.x <= g.x AND q.y <= g.y AND (q.x < g.x OR q.y < g.y)))"
BOUND = "bd AS (SELECT CAST(max(x) + 1 AS BIGINT) AS bx, CAST(max(y) + 1 AS BIGINT) AS by_ FROM g)"


def base(g: str) -> str:
    return f"WITH {g}, {POS}, {FR}, {BOUND}"


MATRIX = (
    "r AS (SELECT a.pos AS j, b.pos AS i FROM p AS a JOIN p AS b ON a.pos <= b.pos), rm AS (SELECT j, i, x, y FROM r JOIN f ON f.pos BETWEEN j AND i), "
    + covers("mc", "rm", "j, i") + ", " + covers("oc", "f", "pos")
    + ", own AS (SELECT j, i, CAST(sum(cover) AS BIGINT) AS owned FROM r JOIN oc ON oc.pos BETWEEN j AND i GROUP BY j, i)"
    + ", L AS (SELECT j, i, i - j + 1 AS n_members, cover, (i - j + 1) * cover - owned AS loss FROM mc JOIN own USING (j, i))"
)


def layers(b: int, L: str = "L", allowed: str = "TRUE") -> str:
    """CTEs q1 .. qb: for every end i the least cost with k ranges and its cut list."""
    out = [f"q1 AS (SELECT i, loss AS cost, CAST(i AS VARCHAR) AS cuts FROM {L} WHERE j = 1 AND {allowed})"]
    for k in range(2, b + 1):
        out.append(f"q{k} AS (SELECT i, cost, cuts FROM (SELECT m.i, q.cost + m.loss AS cost, q.cuts || ',' || m.i AS cuts, row_number() OVER (PARTITION BY m.i ORDER BY q.cost + m.loss, q.i DESC) AS rn FROM q{k - 1} AS q JOIN {L} AS m ON m.j = q.i + 1 WHERE {allowed.replace('i ', 'm.i ')}) WHERE rn = 1)")
    return ", ".join(out)


def optimum(g: str, b: int) -> str:
    return f"{base(g)}, {MATRIX}, {layers(b)} SELECT CAST({b} AS INTEGER) AS b, CAST(cost AS BIGINT) AS total_loss, cuts FROM q{b} WHERE i = (SELECT max(pos) FROM p)"


DIST_ADJ = (
    "pair AS (SELECT pos, 0 AS side, x, y FROM f WHERE pos < (SELECT max(pos) FROM p) UNION ALL SELECT pos - 1, 1, x, y FROM f WHERE pos > 1), "
    "st AS (SELECT pos, x, min(CASE WHEN side = 0 THEN y END) AS ya, min(CASE WHEN side = 1 THEN y END) AS yb FROM pair GROUP BY pos, x), "
    "hh AS (SELECT pos, x, coalesce(min(ya) OVER w, by_) AS ha, coalesce(min(yb) OVER w, by_) AS hb, coalesce(lead(x) OVER (PARTITION BY pos ORDER BY x), bx) - x AS step FROM st, bd WINDOW w AS (PARTITION BY pos ORDER BY x ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)), "
    "adj AS (SELECT pos, CAST(sum(abs(ha - hb) * step) AS BIGINT) AS dist FROM hh GROUP BY pos)"
)


def cand(m: int) -> str:
    return f"{DIST_ADJ}, cs AS (SELECT pos, dist FROM adj ORDER BY dist DESC, pos LIMIT {m - 1}), ca AS (SELECT pos, dist FROM cs UNION ALL SELECT max(pos), NULL FROM p)"


def of_cuts(cuts: str, name: str = "rg") -> str:
    """CTE of ranges (range_id, lo_pos, hi_pos) from a subquery that gives one cut list text."""
    return f"{name} AS (SELECT CAST(row_number() OVER (ORDER BY hi_pos) AS INTEGER) AS range_id, coalesce(lag(hi_pos) OVER (ORDER BY hi_pos), 0) + 1 AS lo_pos, hi_pos FROM (SELECT CAST(unnest(string_split(({cuts}), ',')) AS BIGINT) AS hi_pos))"


def loss_of_ranges() -> str:
    """CTE rl: range_id, lo_pos, hi_pos, n_members, loss, from rg."""
    return f"rgm AS (SELECT range_id, pos, x, y FROM rg JOIN f ON pos BETWEEN lo_pos AND hi_pos), {covers('rc', 'rgm', 'range_id')}, {covers('pc', 'rgm', 'range_id, pos')}, rl AS (SELECT range_id, lo_pos, hi_pos, hi_pos - lo_pos + 1 AS n_members, CAST((hi_pos - lo_pos + 1) * rc.cover - (SELECT sum(cover) FROM pc WHERE pc.range_id = rg.range_id) AS BIGINT) AS loss FROM rg JOIN rc USING (range_id))"


def distortion(cuts: str) -> str:
    """delta and n_undefined of a cut list, after base()."""
    return f"{of_cuts(cuts)}, {loss_of_ranges()}, each AS (SELECT pc.pos, rc.cover - pc.cover AS d, pc.cover - 1 AS gg FROM pc JOIN rc USING (range_id)) SELECT round(avg(CASE WHEN d = 0 THEN 0.0 WHEN gg > 0 THEN d / gg END), 6) AS delta, count(*) FILTER (WHERE d <> 0 AND gg <= 0) AS n_undefined FROM each"


def uniform(b: int) -> str:
    return f"SELECT string_agg(CAST(c AS VARCHAR), ',' ORDER BY c) FROM (SELECT DISTINCT c FROM (SELECT unnest(range(1, {b + 1})) * ((SELECT max(pos) FROM p) // {b}) AS c UNION ALL SELECT max(pos) FROM p))"


def u(t: str, k: int) -> str:
    p = 2147483647
    z1 = f"((({t} + 1) * 1103515245 + {12345 * k}) % {p})"
    z2 = f"(({z1} * {z1} + {7919 * k} + {t}) % {p})"
    return f"(((({z2} * {z2} + 104729) % {p}) * 48271) % {p})"


def family(kind: str, law: str = "none") -> str:
    """G3 by month as CTE g (t, x, y)."""
    v = lambda k: f"({u('t', k)} // 2147484)"
    normal = f"(({v(1)} + {v(2)} + {v(3)} + {v(4)}) // 2)"
    shift = {"none": "0", "normal": normal, "zipf": f"(4000 // ({v(1)} + 1))", "exponential": f"((4000 * {v(1)} * {v(1)} * {v(1)}) // 1000000000)", "normal_shift": f"({normal} + ((t // 20) % 4) * 1000)"}
    shift["random_shift"] = f"(CASE WHEN {u('(t // 20)', 9)} % 2 = 0 THEN {normal} ELSE {shift['exponential']} END)"
    other = {"independent": "u2", "correlated": "u1 + (u2 - 5000) // 5", "anticorrelated": "9999 - u1 + (u2 - 5000) // 5"}[kind]
    return (
        f"src AS (SELECT CAST((year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1 AS BIGINT) AS t, CAST(least(greatest(floor((l_extendedprice - 900) / 10.41), 0), 9999) AS BIGINT) AS u1, CAST(least(greatest((date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE)) * 10000) // 2500, 0), 9999) AS BIGINT) AS u2 FROM {SOLD}), "
        f"g AS (SELECT DISTINCT t, CAST(least(greatest(u1 + {shift[law]}, 0), 9999) AS BIGINT) AS x, CAST(least(greatest({other} + {shift[law]}, 0), 9999) AS BIGINT) AS y FROM src)"
    )


def synthetic(kind: str, n: int) -> str:
    """Frontiers of one outcome a line, in n even blocks of order numbers."""
    side = "CAST(floor((u2 - 5000) / 5.0) AS BIGINT)"
    other = {"independent": "u2", "correlated": f"u1 + {side}", "anticorrelated": f"9999 - u1 + {side}"}[kind]
    return (
        f"WITH src AS (SELECT CAST(l_orderkey AS BIGINT) * {n} // (SELECT max(l_orderkey) + 1 FROM lineitem) AS t, CAST(least(greatest(floor((l_extendedprice - 900) / 10.41), 0), 9999) AS BIGINT) AS u1, CAST(least(greatest((date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE)) * 10000) // 2500, 0), 9999) AS BIGINT) AS u2 FROM lineitem), "
        f"a AS (SELECT t, u1 AS x, min(least(greatest({other}, 0), 9999)) AS y FROM src GROUP BY t, u1), b AS (SELECT *, {low('t')} AS pm FROM a) "
        f"SELECT '{kind}' AS ds, CAST(t AS BIGINT) AS t, x, CAST(y AS BIGINT) AS y FROM b WHERE pm IS NULL OR y < pm"
    )
