"""SQL texts that check registered queries in another engine: plain graphs and pieces, searches as unrolled relaxations."""

from __future__ import annotations

from ..sources.generate import hashed_sql as h

T = 2048
MILLI = "CAST(floor(({}) * 1000 + 0.5) AS BIGINT)"


def milli(x: str) -> str:
    return MILLI.format(x)


def grid(side: int | None, bumps: int = 4, steps: int = 4, seed: int = 1) -> list[str]:
    """CTEs arcs, pts, tp, wp of the dyadic lattice."""
    inside = f" AND u.k % width < {side} AND u.k // width < {side} AND v.k % width < {side} AND v.k // width < {side}" if side else ""
    slot, toll = T // bumps, T // steps
    return [
        "c AS (SELECT c_custkey AS k, CAST(round(c_acctbal * 100) AS BIGINT) AS cents FROM customer)",
        "dim AS (SELECT CAST(ceil(sqrt(count(*))) AS BIGINT) AS width FROM customer)",
        "way(code, dx, dy) AS (VALUES (0, 1, 0), (1, -1, 0), (2, 0, 1), (3, 0, -1))",
        f"arcs AS MATERIALIZED (SELECT u.k * 8 + code AS arc, u.k AS u, v.k AS v, 8 + abs(u.cents - v.cents) % 56 AS base FROM c u CROSS JOIN dim CROSS JOIN way JOIN c v ON v.k = u.k + dx + dy * width WHERE u.k % width + dx >= 0 AND u.k % width + dx < width{inside})",
        f"bump AS (SELECT arc, base, b * {slot} + 1 + {h('arc', 'b', '1', seed)} % {slot // 4} AS st, least(4 + {h('arc', 'b', '2', seed)} % {slot // 8 - 4}, {slot // 4 - 1}) AS rise FROM arcs, range({bumps}) r(b))",
        f"pts AS (SELECT arc, 0 AS t, base AS f FROM arcs UNION ALL SELECT arc, st, base FROM bump UNION ALL SELECT arc, st + rise, base + rise FROM bump UNION ALL SELECT arc, st + 3 * rise, base FROM bump UNION ALL SELECT arc, {T}, base FROM arcs)",
        *pieces(T),
        f"ws AS (SELECT arc, j, CASE WHEN j = 0 THEN 0 ELSE j * {toll} + {h('arc', 'j', '5', seed + 4)} % {toll // 2} END AS t, 1 + {h('arc', 'j', '6', seed + 4)} % 20 AS w FROM arcs, range({steps}) r(j))",
        f"wp AS MATERIALIZED (SELECT arc, CAST(j AS INT) AS seq, CAST(t AS DOUBLE) AS lo, CAST(coalesce(lead(t) OVER (PARTITION BY arc ORDER BY t), {T}) AS DOUBLE) AS hi, CAST(w AS BIGINT) AS w FROM ws)",
    ]


def pieces(period: int) -> list[str]:
    return [
        "tp0 AS (SELECT arc, row_number() OVER (PARTITION BY arc ORDER BY t) - 1 AS seq, t AS lo, lead(t) OVER (PARTITION BY arc ORDER BY t) AS hi, f AS f0, lead(f) OVER (PARTITION BY arc ORDER BY t) AS f1 FROM pts)",
        "tp AS MATERIALIZED (SELECT arc, CAST(seq AS INT) AS seq, CAST(lo AS DOUBLE) AS lo, CAST(hi AS DOUBLE) AS hi, CAST(f0 AS DOUBLE) AS f0, CAST(f1 AS DOUBLE) AS f1 FROM tp0 WHERE hi IS NOT NULL)",
    ]


def trade() -> list[str]:
    """CTEs arcs, pts, tp, wp of the trade graph: monthly means, repaired over two periods."""
    return [
        "j AS (SELECT s_nationkey * 25 + c_nationkey AS arc, CAST(s_nationkey AS BIGINT) AS u, CAST(c_nationkey AS BIGINT) AS v, month(l_shipdate) - 1 AS m, CAST(l_quantity AS BIGINT) AS qty, CAST(floor(l_tax * 100 + 0.5) AS BIGINT) AS tax FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey WHERE c_nationkey <> s_nationkey)",
        "arcs AS MATERIALIZED (SELECT CAST(arc AS BIGINT) AS arc, u, v, floor(sum(qty) / count(*)) AS af, floor(sum(tax) / count(*)) AS aw FROM j GROUP BY ALL)",
        "mon AS (SELECT arc, m, floor(sum(qty) / count(*)) AS f FROM j GROUP BY ALL)",
        "raw AS (SELECT a.arc, k.m * 64 AS t, coalesce(mon.f, a.af) AS f FROM arcs a CROSS JOIN range(12) k(m) LEFT JOIN mon ON mon.arc = a.arc AND mon.m = k.m)",
        "twice AS (SELECT arc, t, k, max(t + k * 768 + f) OVER (PARTITION BY arc ORDER BY t + k * 768 ROWS UNBOUNDED PRECEDING) AS best FROM raw, range(2) r(k))",
        "fixed AS (SELECT arc, t, best - t - 768 AS f FROM twice WHERE k = 1)",
        "pts AS (SELECT arc, t, f FROM fixed UNION ALL SELECT arc, 768, f FROM fixed WHERE t = 0)",
        *pieces(768),
        "qua AS (SELECT arc, m // 3 AS q, floor(sum(tax) / count(*)) AS w FROM j GROUP BY ALL)",
        "wp AS MATERIALIZED (SELECT a.arc, CAST(k.q AS INT) AS seq, CAST(k.q * 192 AS DOUBLE) AS lo, CAST(k.q * 192 + 192 AS DOUBLE) AS hi, CAST(coalesce(qua.w, a.aw) AS BIGINT) AS w FROM arcs a CROSS JOIN range(4) k(q) LEFT JOIN qua ON qua.arc = a.arc AND qua.q = k.q)",
    ]


def trip(places: int, cap: int = 240, busiest: int | None = None) -> list[str]:
    """CTEs arcs, pts, tp, wp of the trip graph over hops hp(u, v, minute, seconds, toll): hourly and six-hour means."""
    keep = f"kp AS (SELECT u, v FROM (SELECT u, v, row_number() OVER (PARTITION BY u ORDER BY count(*) DESC, v) AS r FROM hp GROUP BY u, v) WHERE r <= {busiest} OR v = (u + 1) % {places})" if busiest else "kp AS (SELECT DISTINCT u, v FROM hp)"
    return [
        keep,
        f"hm AS (SELECT CAST(u * {places} + v AS BIGINT) AS arc, u, v, minute, least(CAST(ceil(seconds / 60) AS BIGINT), {cap}) AS m, toll FROM hp JOIN kp USING (u, v))",
        "arcs AS MATERIALIZED (SELECT arc, u, v, floor(sum(m) / count(*)) AS af, floor(sum(toll) / count(*)) AS aw FROM hm GROUP BY ALL)",
        "hr AS (SELECT arc, minute // 60 AS b, floor(sum(m) / count(*)) AS f FROM hm GROUP BY ALL)",
        "raw AS (SELECT a.arc, k.b * 60 AS t, coalesce(hr.f, a.af) AS f FROM arcs a CROSS JOIN range(24) k(b) LEFT JOIN hr ON hr.arc = a.arc AND hr.b = k.b)",
        "twice AS (SELECT arc, t, k, max(t + k * 1440 + f) OVER (PARTITION BY arc ORDER BY t + k * 1440 ROWS UNBOUNDED PRECEDING) AS best FROM raw, range(2) r(k))",
        "fixed AS (SELECT arc, t, best - t - 1440 AS f FROM twice WHERE k = 1)",
        "pts AS (SELECT arc, t, f FROM fixed UNION ALL SELECT arc, 1440, f FROM fixed WHERE t = 0)",
        *pieces(1440),
        "sx AS (SELECT arc, minute // 360 AS q, floor(sum(toll) / count(*)) AS w FROM hm GROUP BY ALL)",
        "wp AS MATERIALIZED (SELECT a.arc, CAST(k.q AS INT) AS seq, CAST(k.q * 360 AS DOUBLE) AS lo, CAST(k.q * 360 + 360 AS DOUBLE) AS hi, CAST(coalesce(sx.w, a.aw) AS BIGINT) AS w FROM arcs a CROSS JOIN range(4) k(q) LEFT JOIN sx ON sx.arc = a.arc AND sx.q = k.q)",
    ]


def sql(ctes: list[str], body: str) -> str:
    return f"WITH {', '.join(ctes)} {body}"


def wrapped(x: str, period: int) -> str:
    return f"({x} - floor({x} / {period}) * {period})"


def arrive(x: str, period: int) -> str:
    return f"({x} + p.f0 + (p.f1 - p.f0) * ({wrapped(x, period)} - p.lo) / (p.hi - p.lo))"


def forward(tasks: str, rounds: int, period: int = T, name: str = "r") -> list[str]:
    """CTEs {name}0..{name}rounds: earliest arrivals (task, node, arr); tasks is a SELECT of that shape."""
    w = wrapped("r.arr", period)
    out = [f"{name}0 AS MATERIALIZED ({tasks})"]
    for i in range(rounds):
        out.append(f"{name}{i + 1} AS MATERIALIZED (SELECT task, node, min(arr) AS arr FROM (SELECT task, node, arr FROM {name}{i} UNION ALL SELECT r.task, a.v, {arrive('r.arr', period)} FROM {name}{i} r JOIN arcs a ON a.u = r.node JOIN tp p ON p.arc = a.arc AND {w} >= p.lo AND {w} < p.hi) GROUP BY ALL)")
    return out


def backward(tasks: str, rounds: int, period: int = T, name: str = "b") -> list[str]:
    """CTEs of latest departures (task, node, dep): inverse pieces over the periods around."""
    y = f"(r.dep - k.k * {period})"
    alo, ahi = "(p.lo + p.f0)", "(p.hi + p.f1)"
    out = [f"{name}0 AS MATERIALIZED ({tasks})"]
    for i in range(rounds):
        out.append(f"{name}{i + 1} AS MATERIALIZED (SELECT task, node, max(dep) AS dep FROM (SELECT task, node, dep FROM {name}{i} UNION ALL SELECT r.task, a.u, k.k * {period} + p.lo + ({y} - {alo}) * (p.hi - p.lo) / ({ahi} - {alo}) FROM {name}{i} r JOIN arcs a ON a.v = r.node CROSS JOIN (SELECT unnest([-2, -1, 0, 1, 2]) AS k) k JOIN tp p ON p.arc = a.arc AND {y} >= {alo} AND {y} < {ahi}) GROUP BY ALL)")
    return out


def static(tasks: str, rounds: int, cost: str) -> list[str]:
    """CTEs s0..srounds of static distances (task, node, cost); cost is an aggregate over an arc's points."""
    out = [f"price AS MATERIALIZED (SELECT arc, CAST({cost} AS DOUBLE) AS price FROM pts GROUP BY arc)", f"s0 AS MATERIALIZED ({tasks})"]
    for i in range(rounds):
        out.append(f"s{i + 1} AS MATERIALIZED (SELECT task, node, min(cost) AS cost FROM (SELECT task, node, cost FROM s{i} UNION ALL SELECT s.task, a.v, s.cost + price FROM s{i} s JOIN arcs a ON a.u = s.node JOIN price USING (arc)) GROUP BY ALL)")
    return out


def labels(tasks: str, rounds: int, period: int = T) -> list[str]:
    """CTEs l0..: budgeted labels (task, node, arr, wgh, delta), one per arrival, and `lab`, all labels of all rounds."""
    w = wrapped("r.arr", period)
    out = [f"l0 AS MATERIALIZED ({tasks})"]
    for i in range(rounds):
        out.append(f"l{i + 1} AS MATERIALIZED (SELECT task, node, arr, min(wgh) AS wgh, delta FROM (SELECT r.task, a.v AS node, {arrive('r.arr', period)} AS arr, r.wgh + q.w AS wgh, r.delta FROM l{i} r JOIN arcs a ON a.u = r.node JOIN tp p ON p.arc = a.arc AND {w} >= p.lo AND {w} < p.hi JOIN wp q ON q.arc = a.arc AND {w} >= q.lo AND {w} < q.hi) WHERE delta IS NULL OR wgh <= delta GROUP BY ALL)")
    out.append("lab AS (" + " UNION ALL ".join(f"SELECT * FROM l{i}" for i in range(rounds + 1)) + ")")
    return out


def routes_back(tasks: str, rounds: int, period: int, name: str) -> list[str]:
    """As `backward`, with the arcs of the route; ties go to the smaller route."""
    y, alo, ahi = f"(r.dep - k.k * {period})", "(p.lo + p.f0)", "(p.hi + p.f1)"
    out = [f"{name}0 AS MATERIALIZED ({tasks})"]
    for i in range(rounds):
        step = f"SELECT r.task, a.u, k.k * {period} + p.lo + ({y} - {alo}) * (p.hi - p.lo) / ({ahi} - {alo}), list_prepend(a.arc, r.path) FROM {name}{i} r JOIN arcs a ON a.v = r.node CROSS JOIN (SELECT unnest([-1, 0, 1]) AS k) k JOIN tp p ON p.arc = a.arc AND {y} >= {alo} AND {y} < {ahi}"
        out.append(f"{name}{i + 1} AS MATERIALIZED (SELECT task, node, -m.k AS dep, m.p AS path FROM (SELECT task, node, min({{'k': -dep, 'p': path}}) AS m FROM (SELECT task, node, dep, path FROM {name}{i} UNION ALL {step}) GROUP BY ALL))")
    return out


def routes_on(tasks: str, rounds: int, period: int, name: str) -> list[str]:
    """As `forward`, with tolls and the arcs of the route; ties go to the smaller toll, then route."""
    w = wrapped("r.arr", period)
    out = [f"{name}0 AS MATERIALIZED ({tasks})"]
    for i in range(rounds):
        step = f"SELECT r.task, a.v, {arrive('r.arr', period)}, r.wgh + q.w, list_append(r.path, a.arc) FROM {name}{i} r JOIN arcs a ON a.u = r.node JOIN tp p ON p.arc = a.arc AND {w} >= p.lo AND {w} < p.hi JOIN wp q ON q.arc = a.arc AND {w} >= q.lo AND {w} < q.hi"
        out.append(f"{name}{i + 1} AS MATERIALIZED (SELECT task, node, m.a AS arr, m.w AS wgh, m.p AS path FROM (SELECT task, node, min({{'a': arr, 'w': wgh, 'p': path}}) AS m FROM (SELECT task, node, arr, wgh, path FROM {name}{i} UNION ALL {step}) GROUP BY ALL))")
    return out


def walk(tasks: str, rounds: int, period: int, name: str) -> list[str]:
    """CTEs of rows (key, arr, wgh, path) that follow their path hop by hop."""
    w = wrapped("r.arr", period)
    out = [f"{name}0 AS MATERIALIZED ({tasks})"]
    for i in range(rounds):
        out.append(f"{name}{i + 1} AS MATERIALIZED (SELECT * FROM {name}{i} WHERE len(path) <= {i} UNION ALL SELECT r.key, {arrive('r.arr', period)}, r.wgh + q.w, r.path FROM {name}{i} r JOIN tp p ON len(r.path) > {i} AND p.arc = r.path[{i + 1}] AND {w} >= p.lo AND {w} < p.hi JOIN wp q ON q.arc = r.path[{i + 1}] AND {w} >= q.lo AND {w} < q.hi)")
    return out


def found(rounds: int, period: int, source: str, name: str) -> list[str]:
    """CTE {name}: the candidates of all breakpoints in tp or wp, over queries qq(query, s, d, t1, t2, delta) on any small graph."""
    none = "CAST([] AS BIGINT[])"
    n = name
    return [
        *routes_on(f"SELECT query * 2 AS task, s AS node, t1 AS arr, CAST(0 AS BIGINT) AS wgh, {none} AS path FROM qq UNION ALL SELECT query * 2 + 1, s, t2, 0, {none} FROM qq", rounds, period, f"{n}r"),
        f"{n}b AS MATERIALIZED (SELECT row_number() OVER (ORDER BY q.query, a.arc, p.seq, k.k) AS id, q.query, a.arc, a.u, a.v, p.seq, p.lo + k.k * {period} AS t FROM qq q JOIN {n}r{rounds} x ON x.task = q.query * 2 JOIN {n}r{rounds} y ON y.task = q.query * 2 + 1 AND y.node = x.node JOIN arcs a ON a.u = x.node JOIN {source} p ON p.arc = a.arc CROSS JOIN range(0, 3) k(k) WHERE p.lo + k.k * {period} BETWEEN x.arr AND y.arr)",
        *routes_back(f"SELECT id AS task, u AS node, t AS dep, {none} AS path FROM {n}b", rounds, period, f"{n}l"),
        f"{n}s AS (SELECT id AS task, b.v AS node, {arrive('b.t', period)} AS arr, CAST(0 AS BIGINT) AS wgh, {none} AS path FROM {n}b b JOIN tp p ON p.arc = b.arc AND {wrapped('b.t', period)} >= p.lo AND {wrapped('b.t', period)} < p.hi)",
        *routes_on(f"SELECT * FROM {n}s", rounds, period, f"{n}e"),
        f"{n}c AS MATERIALIZED (SELECT b.id, b.query, b.arc, b.seq, b.t, l.dep AS lst, e.arr AS eat, list_concat(list_append(l.path, b.arc), e.path) AS path FROM {n}b b JOIN qq ON qq.query = b.query JOIN {n}l{rounds} l ON l.task = b.id AND l.node = qq.s JOIN {n}e{rounds} e ON e.task = b.id AND e.node = qq.d WHERE l.dep BETWEEN qq.t1 AND qq.t2)",
        *walk(f"SELECT id AS key, lst AS arr, CAST(0 AS BIGINT) AS wgh, path FROM {n}c", 2 * rounds + 1, period, f"{n}w"),
        f"{name} AS MATERIALIZED (SELECT c.*, w.wgh FROM {n}c c JOIN {n}w{2 * rounds + 1} w ON w.key = c.id)",
    ]


def valid(rounds: int, period: int, name: str, worse: str = "w.arr < c.eat AND w.wgh < c.wgh") -> list[str]:
    """CTE {name}v: candidates that no other path of their query beats at the same departure."""
    n = name
    return [
        f"{n}g AS MATERIALIZED (SELECT DISTINCT query, path FROM {n})",
        f"{n}p AS MATERIALIZED (SELECT row_number() OVER () AS key, * FROM (SELECT DISTINCT c.query, c.lst, g.path FROM {n} c JOIN {n}g g USING (query)))",
        *walk(f"SELECT key, lst AS arr, CAST(0 AS BIGINT) AS wgh, path FROM {n}p", 2 * rounds + 1, period, f"{n}x"),
        f"{n}v AS MATERIALIZED (SELECT c.* FROM {n} c WHERE NOT EXISTS (SELECT 1 FROM {n}p o JOIN {n}x{2 * rounds + 1} w ON w.key = o.key WHERE o.query = c.query AND o.lst = c.lst AND o.path <> c.path AND {worse}))",
    ]


def answered(rounds: int, period: int, times: str) -> list[str]:
    """CTE ans(query, t, arr): the paths of valid candidates tv and wv evaluated at times(query, t), the best within the budget."""
    return [
        "live AS MATERIALIZED (SELECT DISTINCT query, path FROM (SELECT query, path FROM tcv UNION ALL SELECT query, path FROM wcv))",
        f"ev AS MATERIALIZED (SELECT row_number() OVER () AS key, t.query, t.t, l.path FROM ({times}) t JOIN live l USING (query))",
        *walk("SELECT key, t AS arr, CAST(0 AS BIGINT) AS wgh, path FROM ev", 2 * rounds + 1, period, "ew"),
        f"ans AS (SELECT ev.query, ev.t, min(w.arr) AS arr FROM ew{2 * rounds + 1} w JOIN ev USING (key) JOIN qq ON qq.query = ev.query WHERE qq.delta IS NULL OR w.wgh <= qq.delta GROUP BY ev.query, ev.t)",
    ]
