"""DuckDB SQL for the engine's queries, put together from common table expressions."""

from __future__ import annotations

_W = "PARTITION BY uid ORDER BY {o} ROWS UNBOUNDED PRECEDING"


def _walk(rows: str, order: str, world: int) -> str:
    """CTEs from rows(uid, s, turn, <order>) to pt(uid, x, y, <all columns>)."""
    w = _W.format(o=order)
    fold = lambda c: f"CASE WHEN {c} < {world} THEN {c} ELSE {2 * world - 1} - {c} END"
    return f"""
src AS ({rows}),
hd AS (SELECT *, ((uid % 8 + sum(turn) OVER ({w})) % 8 + 8) % 8 AS h FROM src),
st AS (SELECT *, CASE WHEN h IN (0, 1, 7) THEN s WHEN h IN (3, 4, 5) THEN -s ELSE 0 END AS dx,
              CASE WHEN h IN (1, 2, 3) THEN s WHEN h IN (5, 6, 7) THEN -s ELSE 0 END AS dy FROM hd),
rw AS (SELECT *, CAST(sum(dx) OVER ({w}) + (uid * 7919) % {world} AS BIGINT) AS rx, CAST(sum(dy) OVER ({w}) + (uid * 104729) % {world} AS BIGINT) AS ry FROM st),
md AS (SELECT *, (rx % {2 * world} + {2 * world}) % {2 * world} AS ax, (ry % {2 * world} + {2 * world}) % {2 * world} AS ay FROM rw),
pt AS (SELECT *, CAST({fold("ax")} AS BIGINT) AS x, CAST({fold("ay")} AS BIGINT) AS y FROM md)"""


def events_points(world: int = 64000) -> str:
    rows = """SELECT user_id AS uid, ts, event_id, CAST(floor(epoch(ts)) AS BIGINT) AS t, CAST(round(value * 100) AS BIGINT) AS s,
       CASE WHEN k < 15 THEN -1 WHEN k < 30 THEN 1 ELSE 0 END AS turn
       FROM (SELECT *, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events)"""
    return _walk(rows, "ts, event_id", world)


def events(world: int = 64000) -> str:
    return events_points(world) + """,
traj AS (SELECT uid, tid, CAST(row_number() OVER (PARTITION BY uid, tid ORDER BY ts, event_id) AS INTEGER) AS pos, x, y
         FROM (SELECT *, CAST(floor(t / 604800) AS BIGINT) AS tid FROM pt))"""


def orders(by_year: bool = False) -> str:
    tid = "CAST(year(o_orderdate) AS BIGINT)" if by_year else "CAST(0 AS BIGINT)"
    order = "l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey"
    rows = f"""SELECT o_custkey AS uid, {tid} AS tid, {order},
       CAST(round(l_quantity * 100) AS BIGINT) * CASE l_returnflag WHEN 'N' THEN 1 WHEN 'A' THEN 2 ELSE 6 END AS s,
       CASE WHEN round(l_discount * 100) <= 1 THEN -1 WHEN round(l_discount * 100) <= 3 THEN 1 ELSE 0 END AS turn
       FROM lineitem JOIN orders ON l_orderkey = o_orderkey"""
    return _walk(rows, order, 200000) + f""",
traj AS (SELECT uid, tid, CAST(row_number() OVER (PARTITION BY uid, tid ORDER BY {order}) AS INTEGER) AS pos, x, y FROM pt)"""


M = 6
SIDES = {"events": [2000 << i for i in range(M)], "orders": [1000 << i for i in range(M)]}
WORLD = {"events": 64000, "orders": 200000}


def _legal(v: int, metric: str = "chebyshev") -> str:
    dx, dy = f"abs(x // {v} - px // {v})", f"abs(y // {v} - py // {v})"
    return f"({dx} <= 1 AND {dy} <= 1)" if metric == "chebyshev" else f"({dx} * {dx} + {dy} * {dy} <= 1)"


def _finest(sides: list[int], keep=None, metric: str = "chebyshev") -> str:
    return "CASE " + " ".join(f"WHEN {_legal(sides[m - 1], metric)} THEN {m}" for m in keep or range(1, M + 1)) + " END"


def mapped(data: str = "events", keep=None, hysteresis: int = 3, after_third: bool = False, emit: str = "hinge") -> str:
    """CTEs traj -> tok: the state of a trip (its grid) walks along the points by recursion."""
    sides, first = SIDES[data], (keep or [1])[0]
    w = "PARTITION BY uid, tid ORDER BY pos"
    late = 1 if after_third else 0
    lags = ", ".join(f"coalesce(lag(x, {i}) OVER ({w}), first_value(x) OVER ({w})) AS x{i}, coalesce(lag(y, {i}) OVER ({w}), first_value(y) OVER ({w})) AS y{i}" for i in range(1, hysteresis + late))
    names = [("x", "y") if i == 0 else (f"x{i}", f"y{i}") for i in range(hysteresis + late)][late:]
    if len(names) > 1:
        same = lambda v: " AND ".join(f"{a} // {v} = {names[0][0]} // {v} AND {b} // {v} = {names[0][1]} // {v}" for a, b in names[1:])
        stay = "CASE " + " ".join(f"WHEN {same(sides[m - 1])} THEN {m}" for m in range(1, M + 1)) + f" ELSE {M + 1} END"
    else:
        stay = "0"
    base = f"""
sp AS (SELECT *, lag(x) OVER ({w}) AS px, lag(y) OVER ({w}) AS py{', ' + lags if lags else ''} FROM traj),
fs AS (SELECT uid, tid, pos, x, y, px IS NULL AS head, CASE WHEN px IS NOT NULL THEN {_finest(sides, keep)} END AS fine, {stay} AS stay FROM sp),
fp AS (SELECT *, CAST(sum(CASE WHEN NOT head AND fine IS NULL THEN 1 ELSE 0 END) OVER ({w} ROWS UNBOUNDED PRECEDING) AS INTEGER) AS part FROM fs),
fq AS (SELECT *, row_number() OVER (PARTITION BY uid, tid, part ORDER BY pos) AS n FROM fp),
gs AS (SELECT uid, tid, part, n, pos, x, y, {first} AS g FROM fq WHERE n = 1
       UNION ALL
       SELECT f.uid, f.tid, f.part, f.n, f.pos, f.x, f.y, CASE WHEN f.fine >= g.g OR g.g >= f.stay THEN f.fine ELSE g.g END
       FROM gs g JOIN fq f ON f.uid = g.uid AND f.tid = g.tid AND f.part = g.part AND f.n = g.n + 1),
nx AS (SELECT *, lead(g) OVER (PARTITION BY uid, tid, part ORDER BY pos) AS nx FROM gs),
g2 AS (SELECT uid, tid, part, pos, x, y, nx, CASE WHEN n = 1 AND nx IS NOT NULL THEN nx ELSE g END AS g FROM nx),
tn AS (SELECT *, CASE WHEN g <> lag(g) OVER (PARTITION BY uid, tid, part ORDER BY pos) THEN 1 ELSE 0 END AS turn FROM g2),
rn AS (SELECT *, CAST(1 + sum(turn) OVER (PARTITION BY uid, tid, part ORDER BY pos ROWS UNBOUNDED PRECEDING) AS INTEGER) AS seg FROM tn),"""
    if emit == "hinge":
        rows = """
rr AS (SELECT uid, tid, part, seg, g AS rs, pos, x, y, CASE WHEN nx IS NULL THEN 0 WHEN nx <> g THEN nx END AS tail FROM rn
       UNION ALL SELECT uid, tid, part, seg + 1, nx, pos, x, y, NULL FROM rn WHERE nx <> g),"""
    else:
        rows = """
r0 AS (SELECT uid, tid, part, CASE WHEN nx <> g THEN seg + 1 ELSE seg END AS seg, CASE WHEN nx <> g THEN nx ELSE g END AS rs, pos, x, y FROM rn),
r1 AS (SELECT DISTINCT uid, tid, part, seg, rs FROM r0),
r2 AS (SELECT uid, tid, part, seg, coalesce(lead(rs) OVER (PARTITION BY uid, tid, part ORDER BY seg), 0) AS tail FROM r1),
rr AS (SELECT r0.*, r2.tail FROM r0 JOIN r2 USING (uid, tid, part, seg)),"""
    side = "CASE rs " + " ".join(f"WHEN {m} THEN {sides[m - 1]}" for m in range(1, M + 1)) + " END"
    return base + rows + f"""
tok AS (SELECT uid, tid, part, seg, rs, CAST(row_number() OVER (PARTITION BY uid, tid, part, seg ORDER BY pos) AS INTEGER) AS i,
        x // ({side}) AS cx, y // ({side}) AS cy, CASE WHEN seg > 1 THEN 2 ELSE 1 END AS start,
        max(tail) OVER (PARTITION BY uid, tid, part, seg) AS tail FROM rr)"""


KEYS = "rs, level, start, first, moves, tail"


def grams(k: int, tok: str = "tok") -> str:
    """CTEs -> gr(uid, KEYS)."""
    seg = "PARTITION BY uid, tid, part, seg"
    w = f"{seg} ORDER BY i"
    leads = ", ".join(f"lead(m, {j}) OVER ({w}) AS m{j}" for j in range(1, max(2, k - 1)))
    mv = ["0"]
    for c in range(2, k + 1):
        mv.append(f"({mv[-1]}) * 16 + {'m' if c == 2 else f'm{c - 2}'}")
    parts = ["SELECT uid, rs, 1 AS level, start, -1 AS first, 0 AS moves, -1 AS tail FROM mm WHERE i = 1"]
    for c in range(1, k + 1):
        parts.append(f"SELECT uid, rs, {c}, 0, cx * 1048576 + cy, {mv[c - 1]}, -1 FROM mm WHERE lft >= {c}")
        if c + 1 <= k:
            parts.append(f"SELECT uid, rs, {c + 1}, 0, cx * 1048576 + cy, {mv[c - 1]}, tail FROM mm WHERE lft = {c}")
            parts.append(f"SELECT uid, rs, {c + 1}, start, cx * 1048576 + cy, {mv[c - 1]}, -1 FROM mm WHERE lft >= {c} AND i = 1")
        if c + 2 <= k:
            parts.append(f"SELECT uid, rs, {c + 2}, start, cx * 1048576 + cy, {mv[c - 1]}, tail FROM mm WHERE lft = {c} AND i = 1")
    return f"""
m0 AS (SELECT *, (lead(cy) OVER ({w}) - cy + 1) * 3 + lead(cx) OVER ({w}) - cx + 2 AS m, count(*) OVER ({seg}) - i + 1 AS lft FROM {tok}),
mm AS (SELECT *, {leads} FROM m0),
gr AS ({' UNION ALL '.join(parts)})"""


LEN = "ln AS (SELECT uid, count(*) + count(*) FILTER (WHERE i = 1) AS n FROM tok GROUP BY uid)"
WEIGHTED = f"{LEN},\nfo AS (SELECT {KEYS}, count(*) AS cnt, sum(1.0 / n) AS weight FROM gr JOIN ln USING (uid) GROUP BY {KEYS})"
COUNTED = f"fo AS (SELECT {KEYS}, count(*) AS cnt, CAST(count(*) AS DOUBLE) AS weight FROM gr GROUP BY {KEYS})"
CELLS = "(level - CASE WHEN start > 0 THEN 1 ELSE 0 END - CASE WHEN tail >= 0 THEN 1 ELSE 0 END)"
LONE = f"(tail < 0 AND {CELLS} = 0)"
PARENT = f"CASE WHEN {LONE} THEN 0 ELSE start END AS p_start, CASE WHEN {LONE} OR (tail < 0 AND {CELLS} = 1) THEN -1 ELSE first END AS p_first, CASE WHEN tail >= 0 THEN moves ELSE moves // 16 END AS p_moves"


def with_(*ctes: str, final: str) -> str:
    return "WITH RECURSIVE " + ",".join(c.strip().rstrip(",") for c in ctes) + "\n" + final


def uniform(seed: str, parts: str) -> str:
    """The keyed uniform: 52 bits of an md5."""
    return f"((CAST('0x' || substr(md5('{seed}|' || {parts}), 1, 13) AS BIGINT) + 0.5) / 4503599627370496.0)"


def laplace(scale: str, seed: str, parts: str) -> str:
    u = uniform(seed, parts)
    return f"(-({scale}) * sign({u} - 0.5) * ln(1 - 2 * abs({u} - 0.5)))"


NODE_KEY = "concat_ws('|', rs, level, start, first, moves, tail)"


def budget(eps: str, k: int) -> str:
    return f"bu AS (SELECT CAST(i AS INTEGER) AS level, {eps} * (pow(2, 1 / 3.0) - 1) / (pow(2, {k + 1} / 3.0) - 1) * pow(2, i / 3.0) AS eps FROM range(0, {k + 1}) r(i))"


def _grid_rows(data: str) -> str:
    return "(VALUES " + ", ".join(f"({m}, {-(-WORLD[data] // SIDES[data][m - 1])})" for m in range(1, M + 1)) + ")"


def shape(data: str, k: int) -> str:
    """sh(rs, level, nodes) of full trees up to height k."""
    return f"""gn AS (SELECT rs, CAST(n * n AS DOUBLE) AS n FROM {_grid_rows(data)} g(rs, n)),
sh AS (SELECT rs, CAST(l AS INTEGER) AS level, CASE WHEN l = 0 THEN 1 WHEN l = 1 THEN n + 2
       ELSE n * pow(9, l - 1) + 2 * n * pow(9, l - 2) + {M} * (n * pow(9, l - 2) + CASE WHEN l > 2 THEN 2 * n * pow(9, l - 3) ELSE 0 END) END AS nodes
       FROM gn, range(0, {k + 1}) r(l))"""


def theta(data: str, k: int, eps: str, delta: float | None = None) -> str:
    """th(rs, level, kind, theta) from the budgets bu."""
    desc = f"""CASE WHEN kind = 'cell' THEN pow(9, j) + {M} * pow(9, j - 1)
      WHEN kind = 'start' THEN CASE WHEN j = 1 THEN n ELSE n * (pow(9, j - 1) + {M} * pow(9, j - 2)) END
      ELSE CASE WHEN j = 1 THEN n + 2 ELSE n * (pow(9, j - 1) + {M} * pow(9, j - 2)) + 2 * CASE WHEN j = 2 THEN n ELSE n * (pow(9, j - 2) + {M} * pow(9, j - 3)) END END END"""
    slack = f" - ln(1 / {delta}) / o.eps" if delta else ""
    return f"""{budget(eps, k)},
kg AS (SELECT rs, CAST(n * n AS DOUBLE) AS n FROM {_grid_rows(data)} g(rs, n)),
kn AS (SELECT CAST(l AS INTEGER) AS level, kind FROM range(0, {k}) r(l), (VALUES ('root'), ('start'), ('cell')) x(kind)
       WHERE (kind = 'root') = (l = 0) AND (kind <> 'start' OR l = 1)),
th AS (SELECT rs, kn.level, kind, sqrt(greatest(0, 2.0 / ({k} - kn.level + 1) * (sum(({desc}) / (b.eps * b.eps)) + 1 / (o.eps * o.eps) - 1 / pow(sum(b.eps), 2)))){slack} AS theta
       FROM kg, kn JOIN bu o ON o.level = kn.level JOIN (SELECT *, level AS bl FROM bu) b ON b.bl > kn.level, LATERAL (SELECT b.bl - kn.level AS j) q
       GROUP BY rs, kn.level, kind, o.eps)"""


def noisy(rule: str, k: int = 2, eps: float = 8.0, keep=(3, 4, 5), renoise: str = "") -> str:
    """CTEs fo -> lv0..lvk and al: candidates level by level with noise, threshold and survival."""
    grids = "(VALUES " + ", ".join(f"({m}, {-(-64000 // SIDES['events'][m - 1])})" for m in keep) + ")"
    fan = 9 + M
    ngram = rule == "ngram"
    out = [theta("events", k, str(eps), 0.1), f"kp AS (SELECT rs, n FROM {grids} g(rs, n))"]
    for level in range(k + 1):
        if level == 0:
            src = f"""SELECT kp.rs, 0 AS level, 0 AS start, -1 AS first, 0 AS moves, -1 AS tail, -1 AS lx, -1 AS ly, coalesce(c.w, 0) AS cnt, {eps} AS left_, {eps} / {k + 1} AS own
              FROM kp LEFT JOIN (SELECT rs, sum(weight) AS w FROM fo WHERE level = 1 GROUP BY rs) c ON c.rs = kp.rs"""
        else:
            p = f"(SELECT s.*, kp.n FROM lv{level - 1} s JOIN kp ON kp.rs = s.rs WHERE kept)"
            anywhere = "SELECT p.rs, p.start, a * 1048576 + b AS first, 0 AS moves, -1 AS tail, a AS lx, b AS ly, p.left2, p.next FROM {p} p, range(0, p.n) r(a), range(0, p.n) q(b) WHERE p.lx < 0"
            kids = [anywhere.format(p=p)]
            if level == 1:
                kids.append(f"SELECT p.rs, z AS start, -1, 0, -1, -1, -1, p.left2, p.next FROM {p} p, (VALUES (1), (2)) v(z)")
            kids.append(f"SELECT * FROM (SELECT p.rs, p.start, p.first, p.moves * 16 + z, -1, p.lx + (z - 1) % 3 - 1 AS lx, p.ly + (z - 1) // 3 - 1 AS ly, p.left2, p.next FROM {p} p, range(1, 10) r(z) WHERE p.lx >= 0) t JOIN (SELECT rs AS r2, n AS n2 FROM kp) k2 ON k2.r2 = t.rs AND t.lx >= 0 AND t.ly >= 0 AND t.lx < n2 AND t.ly < n2".replace("SELECT * FROM (", "SELECT t.* FROM (", 1))
            kids.append(f"SELECT p.rs, p.start, p.first, p.moves, z, -1, -1, p.left2, p.next FROM {p} p, range(0, {M + 1}) r(z) WHERE p.lx >= 0 AND z <> p.rs")
            src = f"""SELECT c.rs, {level} AS level, c.start, c.first, c.moves, c.tail, c.lx, c.ly, coalesce(f.weight, 0) AS cnt, c.left2 AS left_, c.next AS own
              FROM ({' UNION ALL '.join(kids)}) c LEFT JOIN (SELECT * FROM fo WHERE level = {level}) f
              ON f.rs = c.rs AND f.start = c.start AND f.first = c.first AND f.moves = c.moves AND f.tail = c.tail"""
        own = "own" if ngram else f"(SELECT eps FROM bu WHERE level = {level})"
        kind = "CASE WHEN level = 0 THEN 'root' WHEN start > 0 AND first < 0 THEN 'start' ELSE 'cell' END"
        if rule == "adaptive":
            th = f"(SELECT t.theta FROM th t WHERE t.rs = b.rs AND t.level = b.level AND t.kind = {kind})"
        else:
            th = {"fixed": "0.0", "none": "CAST('-inf' AS DOUBLE)", "ngram": f"ln({fan} / 2.0) / eps"}[rule]
        go = "kept0" if level else "TRUE"
        height = f"greatest(1, least({k - level}, ceil(ln(greatest(noisy / theta, 1.000001)) / ln({fan}))))" if ngram else "1"
        re = ""
        if renoise and level and level < k:
            un = f"(SELECT sum(eps) FROM bu WHERE level > {level})"
            a = f"(cnt + {laplace('1 / ' + un, '3-again', NODE_KEY)})"
            if renoise == "combine":
                e1, e2 = f"pow({own}, 2)", f"pow({un}, 2)"
                a = f"((noisy * {e1} + {a} * {e2}) / ({e1} + {e2}))"
            re = f"CASE WHEN NOT kept AND {un} > {own} THEN {a} ELSE noisy END"
        out.append(f"c{level} AS ({src})")
        out.append(f"e{level} AS (SELECT *, {own} AS eps FROM c{level})")
        out.append(f"n{level} AS (SELECT *, cnt + {laplace('1 / eps', '3-count', NODE_KEY)} AS noisy FROM e{level})")
        out.append(f"t{level} AS (SELECT *, {th} AS theta FROM n{level} b)")
        out.append(f"k{level} AS (SELECT *, coalesce(noisy >= theta, FALSE) AS kept0 FROM t{level})")
        leaf = "FALSE" if level == k else f"(tail < 0 AND {go}{' AND left_ - eps > 1e-12' if ngram else ''})"
        out.append(f"h{level} AS (SELECT *, {leaf} AS kept, left_ - eps AS left2, (left_ - eps) / {height} AS next FROM k{level})")
        out.append(f"lv{level} AS (SELECT * EXCLUDE (noisy), {re or 'noisy'} AS noisy FROM h{level})")
    out.append("al AS (" + " UNION ALL ".join(f"SELECT {KEYS}, cnt, noisy, kept, theta FROM lv{i}" for i in range(k + 1)) + ")")
    return ",\n".join(out)


def _jsd(a: str, b: str, keys: str) -> str:
    on = " AND ".join(f"a.{k} = b.{k}" for k in keys.split(", "))
    cols = ", ".join(f"coalesce(a.{k}, b.{k}) AS {k}" for k in keys.split(", "))
    return f"(SELECT {cols}, coalesce(a.p, 0) AS a, coalesce(b.p, 0) AS b FROM {a} a FULL JOIN {b} b ON {on})"


JS = "(CASE WHEN a > 0 THEN a * ln(a / ((a + b) / 2)) ELSE 0 END + CASE WHEN b > 0 THEN b * ln(b / ((a + b) / 2)) ELSE 0 END) / 2"
DIAM = "di AS (SELECT a.uid, a.tid, max((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y)) AS d2 FROM traj a JOIN traj b USING (uid, tid) GROUP BY 1, 2)"


def _hist(where: str, name: str, width: int) -> str:
    return f"""{name}_n AS (SELECT CAST(least(floor(sqrt(d2) / {width}), 24) AS INTEGER) AS bucket, count(*) AS n FROM di WHERE {where} GROUP BY 1),
{name} AS (SELECT CAST(r.i AS INTEGER) AS bucket, coalesce(n / (SELECT sum(n) FROM {name}_n), 0) AS p FROM range(0, 25) r(i) LEFT JOIN {name}_n h ON h.bucket = r.i)"""


def _ends(v: int) -> str:
    return f"en AS (SELECT uid, tid, min_by(x, pos) // {v} AS sx, min_by(y, pos) // {v} AS sy, max_by(x, pos) // {v} AS ex, max_by(y, pos) // {v} AS ey FROM traj GROUP BY uid, tid)"


def _trips(where: str, name: str, regions: str) -> str:
    return f"""{name}_n AS (SELECT rg.rx, rg.ry, ex, ey, count(*) AS n FROM en JOIN {regions} rg ON abs(sx - rg.rx) <= 1 AND abs(sy - rg.ry) <= 1 WHERE {where} GROUP BY 1, 2, 3, 4),
{name} AS (SELECT rx, ry, ex, ey, n / sum(n) OVER (PARTITION BY rx, ry) AS p FROM {name}_n)"""


def _crossed(v: int, traj: str = "traj", pre: str = "") -> str:
    w = "PARTITION BY uid, tid ORDER BY pos"
    cuts = lambda a, b: f"list_transform(range(least({a} // {v}, {b} // {v}) + 1, greatest({a} // {v}, {b} // {v}) + 1), lambda g: CAST(g * {v} - {a} AS DOUBLE) / CAST({b} - {a} AS DOUBLE))"
    return f"""{pre}l0 AS (SELECT uid, tid, pos, x, y, coalesce(lead(x) OVER ({w}), x) AS x2, coalesce(lead(y) OVER ({w}), y) AS y2 FROM {traj}),
{pre}l1 AS (SELECT *, list_sort(list_distinct(list_concat([CAST(0 AS DOUBLE), CAST(1 AS DOUBLE)], list_concat({cuts('x', 'x2')}, {cuts('y', 'y2')})))) AS t FROM {pre}l0),
{pre}l2 AS (SELECT *, unnest(range(1, len(t))) AS j FROM {pre}l1),
{pre}l3 AS (SELECT uid, tid, pos, (t[j] + t[j + 1]) / 2 AS m, x, y, x2, y2 FROM {pre}l2),
{pre}l4 AS (SELECT uid, tid, pos, m, CAST(floor((x + m * (x2 - x)) / {v}) AS BIGINT) AS cx, CAST(floor((y + m * (y2 - y)) / {v}) AS BIGINT) AS cy FROM {pre}l3),
{pre}l5 AS (SELECT *, coalesce(lag(cx) OVER (PARTITION BY uid, tid ORDER BY pos, m) = cx AND lag(cy) OVER (PARTITION BY uid, tid ORDER BY pos, m) = cy, FALSE) AS same FROM {pre}l4),
{pre}cr AS (SELECT uid, tid, CAST(row_number() OVER (PARTITION BY uid, tid ORDER BY pos, m) AS INTEGER) AS i, cx, cy FROM {pre}l5 WHERE NOT same)"""


def _patterns(n: int, pre: str = "") -> str:
    leads = ", ".join(f"lead(c, {j}) OVER (PARTITION BY uid, tid ORDER BY i) AS c{j}" for j in range(1, 6))
    parts = " UNION ALL ".join(f"SELECT c || ' ' || {' || \' \' || '.join(f'c{j}' for j in range(1, k))} AS pattern FROM {pre}p1 WHERE c{k - 1} IS NOT NULL" for k in range(2, 7))
    return f"""{pre}p0 AS (SELECT *, cx || '_' || cy AS c FROM {pre}cr),
{pre}p1 AS (SELECT *, {leads} FROM {pre}p0),
{pre}tp AS (SELECT pattern, count(*) AS cnt FROM ({parts}) GROUP BY pattern ORDER BY cnt DESC, pattern LIMIT {n})"""


def _markov(order: int, where: str = "TRUE", name: str = "mk") -> str:
    back = "sym" if order == 1 else "CASE WHEN i = 1 THEN '^ ' || sym ELSE b1 || ' ' || sym END"
    return f"""{name}_s AS (SELECT user_id AS uid, event_type AS sym, row_number() OVER w AS i, lead(event_type) OVER w AS nxt, lag(event_type) OVER w AS b1 FROM events WHERE {where} WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
{name}_c AS (SELECT ctx, next, count(*) AS cnt FROM (SELECT {back} AS ctx, coalesce(nxt, '$') AS next FROM {name}_s UNION ALL SELECT '^', sym FROM {name}_s WHERE i = 1) GROUP BY 1, 2),
{name} AS (SELECT ctx, next, cnt, round(cnt / sum(cnt) OVER (PARTITION BY ctx), 6) AS p FROM {name}_c)"""


STEPS = "sx AS (SELECT * FROM (SELECT *, lag(x) OVER (PARTITION BY uid, tid ORDER BY pos) AS px, lag(y) OVER (PARTITION BY uid, tid ORDER BY pos) AS py FROM traj) WHERE px IS NOT NULL)"
MOVE = lambda v: f"CASE WHEN {_legal(v)} THEN (y // {v} - py // {v} + 1) * 3 + x // {v} - px // {v} + 2 END"
TOK = "SELECT uid, tid, part, seg, rs, i, cx, cy, start, tail FROM tok"
EVT = events()
TOKENS = (EVT, mapped())
OTOK = (orders(), mapped("orders"))
ROOTS = "ro AS (SELECT rs, sum(weight) AS weight FROM fo WHERE level = 1 GROUP BY rs)"


def _noisy_roots(scale: str, data: str = "orders") -> str:
    return f"""nr AS (SELECT g.rs, coalesce(r.weight, 0) AS weight, coalesce(r.weight, 0) + {laplace(scale, '5-roots', "CAST(g.rs AS VARCHAR)")} AS noisy FROM {_grid_rows(data)} g(rs, n) LEFT JOIN ro r ON r.rs = g.rs)"""


def _variance(eps: str, k: int, data: str = "orders") -> str:
    """va(rs, k, v) for heights 2..k."""
    return f"""{shape(data, k)},
va AS (SELECT rs, CAST(kk AS INTEGER) AS k, sum(nodes * 2 / pow({eps} * (pow(2, 1 / 3.0) - 1) / (pow(2, (kk + 1) / 3.0) - 1) * pow(2, level / 3.0), 2)) AS v
       FROM sh JOIN range(2, {k + 1}) r(kk) ON level <= kk GROUP BY rs, kk)"""


def _select(eps: float) -> str:
    """All subsets by bit mask: the greatest height with a non-empty best subset; plus the coarsest admissible grid."""
    es, er = 0.1 * eps, eps - 0.1 * eps
    return with_(*OTOK, grams(2), WEIGHTED, ROOTS, _noisy_roots(f"1 / {es}"), _variance(str(er), 8), f"""
top AS (SELECT coalesce(max(rs) FILTER (WHERE noisy * abs(noisy) >= 2 / pow({es}, 2)), min(rs)) AS t FROM nr),
pool AS (SELECT nr.* FROM nr, top WHERE rs <= t),
er AS (SELECT k, mask, sum(CASE WHEN (mask >> (p.rs - 1)) & 1 = 1 THEN v ELSE k * pow(greatest(noisy, 0), 2) END) AS e
       FROM pool p JOIN va USING (rs), range(0, {1 << M}) r(mask), top WHERE mask < (1 << t) GROUP BY k, mask),
be AS (SELECT k, arg_min(mask, e) AS mask FROM er GROUP BY k),
ch AS (SELECT coalesce(max(k) FILTER (WHERE mask > 0), 2) AS k FROM be)""",
        final=f"""SELECT string_agg(CAST(rs AS VARCHAR), ',' ORDER BY rs) AS grids, CAST(max(c) AS INTEGER) AS k FROM
(SELECT g.rs, ch.k AS c FROM {_grid_rows('orders')} g(rs, n), ch, top, be WHERE be.k = ch.k AND (g.rs = t OR ((be.mask >> (g.rs - 1)) & 1) = 1))""")  # fmt: skip


PCTX = "PARTITION BY rs, level, start, first, moves"
KIDS = f"kd AS (SELECT rs, level - 1 AS level, p_start AS start, p_first AS first, p_moves AS moves, tail AS t, moves AS mv, cnt FROM (SELECT *, {PARENT} FROM fo) WHERE level > 1 AND NOT (tail < 0 AND moves = 0))"
F3 = (*TOKENS, grams(3), COUNTED)
N2 = (*TOKENS, grams(2), WEIGHTED)
PRUNED = f"SELECT {KEYS}, round(noisy, 6) AS noisy, kept FROM al"
BASE_EPS = "8.0"


def _baseline(width: int, l_max: int = 20) -> str:
    v = SIDES["events"][4]
    leads = ", ".join(f"lead(sym, {j}) OVER (PARTITION BY uid, tid ORDER BY pos) AS s{j}" for j in range(1, width))
    parts = " UNION ALL ".join(f"SELECT {k} AS level, sym{''.join(f' || \' \' || s{j}' for j in range(1, k))} AS gram FROM bl{' WHERE s' + str(k - 1) + ' IS NOT NULL' if k > 1 else ''}" for k in range(1, width + 1))
    return f"""bp AS (SELECT uid, tid, pos, (x // {v}) || '_' || (y // {v}) AS sym FROM traj WHERE pos <= {l_max}),
bs AS (SELECT * FROM bp UNION ALL SELECT uid, tid, 0, '^' FROM bp WHERE pos = 1 UNION ALL SELECT uid, tid, max(pos) + 1, '$' FROM bp GROUP BY uid, tid),
bl AS (SELECT *, {leads} FROM bs),
pf AS (SELECT level, gram, count(*) AS cnt FROM ({parts}) GROUP BY 1, 2)"""


ORACLE_SQL = {
    "q_traj_events": with_(EVT, final="SELECT * FROM traj"),
    "q_traj_events_wide": with_(events(640000), final="SELECT * FROM traj"),
    "q_traj_orders": with_(orders(), final="SELECT * FROM traj"),
    "q_traj_orders_year": with_(orders(True), final="SELECT * FROM traj"),
    "q_resample": with_(events_points(), """
pq AS (SELECT uid, t, max({'x': x, 'y': y}) AS p FROM pt GROUP BY uid, t),
pn AS (SELECT uid, t, p.x AS x, p.y AS y, lead(t) OVER w AS t2, lead(p.x) OVER w AS x2, lead(p.y) OVER w AS y2 FROM pq WINDOW w AS (PARTITION BY uid ORDER BY t)),
tk AS (SELECT *, unnest(range(CAST(ceil(t / 21600) AS BIGINT), CAST(floor(coalesce(t2 - 1, t) / 21600) AS BIGINT) + 1)) * 21600 AS a FROM pn),
ga AS (SELECT *, (x2 - x) * (a - t) AS gx, (y2 - y) * (a - t) AS gy, t2 - t AS sp FROM tk)""",
        final="SELECT uid, a AS t, CASE WHEN t2 IS NULL THEN x ELSE x + (gx - (gx % sp + sp) % sp) // sp END AS x, CASE WHEN t2 IS NULL THEN y ELSE y + (gy - (gy % sp + sp) % sp) // sp END AS y FROM ga"),
    "q_asof_position": with_(events_points(), """
pq AS (SELECT uid, t, max({'x': x, 'y': y}) AS p FROM pt GROUP BY uid, t),
ak AS (SELECT uid, unnest(range(min(t) - 50000, max(t) + 1, 500000)) AS t FROM pt GROUP BY uid)""",
        final="SELECT a.uid, a.t, q.p.x AS x, q.p.y AS y FROM ak a ASOF LEFT JOIN pq q ON a.uid = q.uid AND a.t >= q.t"),
    "q_session_trips": with_(events_points(), """
fr AS (SELECT uid, t, CASE WHEN t - lag(t) OVER (PARTITION BY uid ORDER BY t) > 43200 THEN 1 ELSE 0 END AS f FROM pt),
tr AS (SELECT uid, t, CAST(sum(f) OVER (PARTITION BY uid ORDER BY t ROWS UNBOUNDED PRECEDING) AS BIGINT) AS tid FROM fr)""",
        final="SELECT uid, tid, count(*) AS n, min(t) AS start FROM tr GROUP BY uid, tid"),
    "q_grid_cells": with_(EVT, final=" UNION ALL ".join(f"SELECT {m} AS rs, x // {v} AS cx, y // {v} AS cy, count(*) AS n FROM traj GROUP BY 1, 2, 3" for m, v in enumerate(SIDES["events"], 1))),
    "q_nearest_anchor": """WITH a AS (SELECT label AS anchor, round(avg(CAST(embedding[1] AS DOUBLE)), 9) AS ax, round(avg(CAST(embedding[2] AS DOUBLE)), 9) AS ay FROM embeddings GROUP BY label),
p AS (SELECT vec_id, CAST(embedding[1] AS DOUBLE) AS x, CAST(embedding[2] AS DOUBLE) AS y FROM embeddings)
SELECT vec_id, arg_min(anchor, {'d': (x - ax) * (x - ax) + (y - ay) * (y - ay), 'a': anchor}) AS anchor FROM p, a GROUP BY vec_id""",
    "q_parent_child": with_(EVT, "c1 AS (SELECT DISTINCT x // 2000 AS cx, y // 2000 AS cy FROM traj)", final=" UNION ALL ".join(f"SELECT {m} AS rs, cx // {1 << (m - 1)} AS px, cy // {1 << (m - 1)} AS py, count(*) AS used, CAST({4 ** (m - 1)} AS BIGINT) AS children FROM c1 GROUP BY 1, 2, 3" for m in range(2, M + 1))),
    "q_moves": with_(EVT, STEPS, final=f"SELECT coalesce({MOVE(8000)}, 0) AS move, count(*) AS n FROM sx GROUP BY 1"),
    "q_children": with_(EVT, "c4 AS (SELECT DISTINCT x // 16000 AS cx, y // 16000 AS cy FROM traj)", final="SELECT cx, cy, cx * 4 + i AS x, cy * 4 + j AS y FROM c4, range(0, 4) r(i), range(0, 4) q(j)"),
    "q_latlon": """SELECT uid, CAST(floor((lon - 116.1) * 111194.92664455873 * cos(radians((39.6 + 40.2) / 2)) / 1.0) AS BIGINT) AS x, CAST(floor((lat - 39.6) * 111194.92664455873 / 1.0) AS BIGINT) AS y
FROM (SELECT c_custkey AS uid, 39.5::DOUBLE + (c_custkey % 100) / 100.0::DOUBLE AS lat, 116.0::DOUBLE + c_nationkey / 20.0::DOUBLE AS lon FROM customer) WHERE lat BETWEEN 39.6 AND 40.2 AND lon BETWEEN 116.1 AND 116.9""",
    "q_sql_functions": with_(EVT, STEPS, final=f"SELECT move, count(*) AS n, round({laplace('1.5', '9', 'CAST(move AS VARCHAR)')}, 6) AS noise FROM (SELECT {MOVE(8000)} AS move FROM sx) WHERE move IS NOT NULL GROUP BY move"),
    "q_prune_precision": with_(*N2, noisy("adaptive"), final="SELECT level, count(*) AS pruned, round(avg(CASE WHEN cnt < theta + ln(10) / (SELECT eps FROM bu WHERE bu.level = al.level) THEN 1.0 ELSE 0.0 END), 6) AS justified FROM al WHERE NOT kept AND tail < 0 AND level > 0 AND theta IS NOT NULL GROUP BY level"),
    "q_finest_grid": with_(EVT, STEPS, final=f"SELECT coalesce({_finest(SIDES['events'])}, 0) AS rs, count(*) AS steps FROM sx GROUP BY 1"),
    "q_finest_grid_orders": with_(orders(), STEPS, final=f"SELECT coalesce({_finest(SIDES['orders'])}, 0) AS rs, count(*) AS steps FROM sx GROUP BY 1"),
    "q_finest_grid_euclid": with_(EVT, STEPS, final=f"SELECT coalesce({_finest(SIDES['events'], None, 'euclid')}, 0) AS rs, count(*) AS steps FROM sx GROUP BY 1"),
    "q_mapped_tokens": with_(*TOKENS, final=TOK),
    "q_mapped_orders": with_(*OTOK, final=TOK),
    "q_mapped_greedy": with_(EVT, mapped(hysteresis=1), final=TOK),
    "q_mapped_hysteresis4": with_(EVT, mapped(hysteresis=4), final=TOK),
    "q_mapped_after_third": with_(EVT, mapped(after_third=True), final=TOK),
    "q_mapped_single": with_(EVT, mapped(emit="single"), final=TOK),
    "q_mapped_subset": with_(EVT, mapped(keep=[3, 4]), final=TOK),
    "q_segments": with_(*TOKENS, final="SELECT uid, tid, part, seg, rs, start, tail, count(*) AS n FROM tok GROUP BY ALL"),
    "q_segment_stats": with_(*TOKENS, final="SELECT rs, count(*) AS segments, round(avg(n), 6) AS mean_length, max(n) AS longest FROM (SELECT uid, tid, part, seg, rs, count(*) AS n FROM tok GROUP BY ALL) GROUP BY rs"),
    "q_gram_counts": with_(*F3, final="SELECT * FROM fo"),
    "q_weighted_counts": with_(*TOKENS, grams(3), WEIGHTED, final=f"SELECT {KEYS}, cnt, round(weight, 6) AS weight FROM fo"),
    "q_weighted_counts_orders": with_(*OTOK, grams(3), WEIGHTED, final=f"SELECT {KEYS}, cnt, round(weight, 6) AS weight FROM fo"),
    "q_truncated_counts": with_(*TOKENS, "t5 AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY uid ORDER BY tid, part, seg, i) AS rk FROM tok) WHERE rk <= 5)", grams(3, "t5"), COUNTED, final="SELECT * FROM fo"),
    "q_sampled_counts": with_(*TOKENS, grams(3), f"al_ AS (SELECT uid, count(*) AS n FROM gr WHERE level = 1 GROUP BY uid)", final=f"SELECT {KEYS}, count(*) AS cnt, round(sum(least(1.0, 20.0 / n)), 6) AS weight FROM gr JOIN al_ USING (uid) GROUP BY {KEYS}"),
    "q_switch_probs": with_(*F3, KIDS, final=f"SELECT rs, level, start, first, moves, target, round(v / sum(v) OVER ({PCTX}), 6) AS p FROM (SELECT rs, level, start, first, moves, CASE WHEN t >= 0 THEN t ELSE rs END AS target, sum(cnt) AS v FROM kd GROUP BY ALL)"),
    "q_move_probs": with_(*F3, KIDS, final=f"SELECT rs, level, start, first, moves, CAST(mv % 16 AS INTEGER) AS move, round(cnt / sum(cnt) OVER ({PCTX}), 6) AS p FROM kd WHERE t < 0"),
    "q_move_probs_printed": with_(*F3, KIDS, final="SELECT k.rs, k.level, k.start, k.first, k.moves, CAST(mv % 16 AS INTEGER) AS move, round(k.cnt / CAST(f.cnt AS DOUBLE), 6) AS p FROM kd k JOIN fo f ON f.rs = k.rs AND f.level = k.level AND f.start = k.start AND f.first = k.first AND f.moves = k.moves AND f.tail < 0 WHERE t < 0"),
    "q_starts": with_(*TOKENS, grams(2), COUNTED, final="SELECT rs, first, round(sum(cnt) OVER (PARTITION BY rs) / sum(cnt) OVER (), 6) AS p_grid, round(cnt / sum(cnt) OVER (PARTITION BY rs), 6) AS p_cell FROM fo WHERE start = 1 AND first >= 0 AND moves = 0 AND tail < 0"),
    "q_forest_profile": with_(*F3, final="SELECT rs, level, count(*) AS nodes, CAST(sum(cnt) AS BIGINT) AS cnt FROM fo GROUP BY CUBE (rs, level)"),
    "q_markov_k1": "WITH " + _markov(1) + " SELECT * FROM mk",
    "q_markov_k2": "WITH " + _markov(2) + " SELECT * FROM mk",
    "q_markov_backoff": "WITH " + _markov(1, "user_id % 2 = 0", "m1") + ", " + _markov(2, "user_id % 2 = 0", "m2") + """,
sy AS (SELECT DISTINCT event_type AS s FROM events),
cx AS (SELECT a.s || ' ' || b.s AS ctx, b.s AS last FROM (SELECT s FROM sy UNION ALL SELECT 'none') a, sy b)
SELECT c.ctx, 2 AS "order", m.next, m.p FROM cx c JOIN m2 m ON m.ctx = c.ctx
UNION ALL SELECT c.ctx, 1, m.next, m.p FROM cx c JOIN m1 m ON m.ctx = c.last WHERE c.ctx NOT IN (SELECT ctx FROM m2)""",
    "q_prefix_tree": with_(EVT, "cs AS (SELECT *, (x // 16000) || '_' || (y // 16000) AS s FROM traj), cl AS (SELECT s, lead(s) OVER w AS s1, lead(s, 2) OVER w AS s2 FROM cs WINDOW w AS (PARTITION BY uid, tid ORDER BY pos))", final="SELECT level, gram, count(*) AS cnt FROM (SELECT 1 AS level, s AS gram FROM cl UNION ALL SELECT 2, s || ' ' || s1 FROM cl WHERE s1 IS NOT NULL UNION ALL SELECT 3, s || ' ' || s1 || ' ' || s2 FROM cl WHERE s2 IS NOT NULL) GROUP BY ALL"),
    "q_sensitivity": with_(*TOKENS, grams(3), WEIGHTED, f"fb AS (SELECT {KEYS}, sum(1.0 / n) AS b FROM gr JOIN ln USING (uid) WHERE uid <> 7 GROUP BY {KEYS})", final=f"SELECT level, round(sum(abs(weight - coalesce(b, 0))), 6) AS change FROM fo LEFT JOIN fb USING ({KEYS}) GROUP BY level"),
    "q_laplace": f"SELECT uid, round({laplace('2.0', '7', 'CAST(uid AS VARCHAR)')}, 6) AS noise FROM (SELECT DISTINCT user_id AS uid FROM events)",
    "q_budget_geometric": f"WITH {budget('0.9', 4)} SELECT level, round(eps, 6) AS eps FROM bu",
    "q_budget_uniform": "SELECT CAST(i AS INTEGER) AS level, round(0.9 / 5, 6) AS eps FROM range(0, 5) r(i)",
    "q_tree_shape": f"WITH {shape('events', 4)} SELECT rs, level, CAST(nodes AS BIGINT) AS nodes FROM sh",
    "q_root_counts": with_(*OTOK, grams(2), WEIGHTED, ROOTS, _noisy_roots("1 / 0.1"), final="SELECT rs, round(weight, 6) AS weight, round(noisy, 6) AS noisy FROM nr"),
    "q_model_error": with_(*OTOK, grams(2), WEIGHTED, ROOTS, _variance("0.9", 5), final="SELECT va.rs, k, round(v, 2) AS variance, round(k * pow(round(weight, 6), 2), 2) AS bias FROM va JOIN ro ON ro.rs = va.rs"),
    "q_select_eps1": _select(1.0),
    "q_select_eps4": _select(4.0),
    "q_select_eps16": _select(16.0),
    "w5_selection_table": with_(*OTOK, grams(2), WEIGHTED, ROOTS, f"""{shape('orders', 8)},
ep AS (SELECT * FROM (VALUES (16.0), (8.0), (4.0), (2.0), (1.0), (0.5), (0.3), (0.1)) e(eps), (VALUES (2), (3), (4), (5), (8)) k(k)),
vr AS (SELECT rs, k, CAST(eps AS DOUBLE) AS eps, sum(nodes * 2 / pow(0.9 * eps * (pow(2, 1 / 3.0) - 1) / (pow(2, (k + 1) / 3.0) - 1) * pow(2, level / 3.0), 2)) AS v FROM sh JOIN ep ON level <= k GROUP BY ALL)""",
        final="SELECT k, eps, coalesce(string_agg(CAST(vr.rs AS VARCHAR), ',' ORDER BY vr.rs) FILTER (WHERE v < k * weight * weight), '') AS grids FROM vr LEFT JOIN ro ON ro.rs = vr.rs GROUP BY k, eps"),
    "q_theta": f"WITH {theta('events', 4, '0.9')} SELECT rs, level, kind, round(theta, 6) AS theta FROM th",
    "q_pruned_adaptive": with_(*N2, noisy("adaptive"), final=PRUNED),
    "q_pruned_fixed": with_(*N2, noisy("fixed"), final=PRUNED),
    "q_pruned_ngram": with_(*N2, noisy("ngram"), final=PRUNED),
    "q_pruned_none": with_(*N2, noisy("none"), final=PRUNED),
    "q_renoised": with_(*N2, noisy("adaptive", renoise="again"), final=PRUNED),
    "q_renoised_combined": with_(*N2, noisy("adaptive", renoise="combine"), final=PRUNED),
    "q_false_nodes": with_(*N2, noisy("fixed"), final="SELECT rs, level, count(*) AS nodes, count(*) FILTER (WHERE cnt = 0) AS false_nodes FROM al WHERE kept AND level > 0 GROUP BY rs, level"),
    "q_tree_error": with_(*N2, noisy("adaptive"), f"a1 AS (SELECT {KEYS}, noisy FROM al WHERE level > 0), b1 AS (SELECT {KEYS}, weight FROM fo WHERE rs IN (3, 4, 5))", final=f"SELECT rs, round(sum(pow(coalesce(noisy, 0) - coalesce(weight, 0), 2)), 6) AS error FROM a1 FULL JOIN b1 USING ({KEYS}) GROUP BY rs"),
    "q_probabilities": with_(*N2, noisy("adaptive"), f"""
ap AS (SELECT *, {PARENT}, greatest(noisy, 0) AS v FROM al),
q0 AS (SELECT {KEYS}, CAST(1 AS DOUBLE) AS prob, v AS value FROM ap WHERE level = 0),
s1 AS (SELECT *, sum(v) OVER (PARTITION BY rs, p_start, p_first, p_moves) AS sm FROM ap WHERE level = 1),
q1 AS (SELECT s.rs, s.level, s.start, s.first, s.moves, s.tail, CASE WHEN q.value > 0 AND sm > 0 THEN v / sm ELSE 0 END AS prob, q.value * CASE WHEN q.value > 0 AND sm > 0 THEN v / sm ELSE 0 END AS value FROM s1 s JOIN q0 q ON q.rs = s.rs AND q.start = p_start AND q.first = p_first AND q.moves = p_moves),
s2 AS (SELECT *, sum(v) OVER (PARTITION BY rs, p_start, p_first, p_moves) AS sm FROM ap WHERE level = 2),
q2 AS (SELECT s.rs, s.level, s.start, s.first, s.moves, s.tail, CASE WHEN q.value > 0 AND sm > 0 THEN v / sm ELSE 0 END AS prob, q.value * CASE WHEN q.value > 0 AND sm > 0 THEN v / sm ELSE 0 END AS value FROM s2 s JOIN q1 q ON q.rs = s.rs AND q.start = p_start AND q.first = p_first AND q.moves = p_moves AND q.tail < 0)""",
        final=" UNION ALL ".join(f"SELECT {KEYS}, round(prob, 6) AS prob, round(value, 6) AS value FROM q{i}" for i in range(3))),
    "q_direction_step": with_(EVT, STEPS, f"mv AS (SELECT * FROM (SELECT uid, tid, pos, {MOVE(16000)} AS move FROM sx) WHERE move IS NOT NULL), mo AS (SELECT *, row_number() OVER (PARTITION BY uid, tid ORDER BY pos) AS r FROM mv)", final="SELECT a.uid, a.tid, a.pos, CAST(any_value(a.move) AS INTEGER) AS move, round(CASE WHEN any_value(a.move) = 5 THEN 1 ELSE pow(1.2, count(*) FILTER (WHERE b.move = a.move)) END, 6) AS weight FROM mo a LEFT JOIN mo b ON a.uid = b.uid AND a.tid = b.tid AND b.r BETWEEN a.r - 6 AND a.r - 1 GROUP BY a.uid, a.tid, a.pos"),
    "q_diameter": with_(EVT, DIAM, final="SELECT uid, tid, d2, round(sqrt(CAST(d2 AS DOUBLE)), 6) AS d FROM di"),
    "q_diameter_hist": with_(EVT, DIAM, _hist("TRUE", "ha", 4000), final="SELECT bucket, round(p, 6) AS p FROM ha"),
    "q_jsd_diameter": with_(EVT, DIAM, _hist("uid % 2 = 0", "ha", 4000), _hist("uid % 2 = 1", "hb", 4000), final=f"SELECT round(sum({JS}), 6) AS jsd FROM {_jsd('ha', 'hb', 'bucket')}"),
    "q_trip_dist": with_(EVT, _ends(8000), "rg AS (SELECT DISTINCT sx AS rx, sy AS ry FROM en)", _trips("TRUE", "td", "rg"), final="SELECT rx, ry, ex, ey, round(p, 6) AS p FROM td"),
    "q_jsd_trip": with_(EVT, _ends(8000), "rg AS (SELECT DISTINCT sx AS rx, sy AS ry FROM en WHERE uid % 2 = 0)", _trips("uid % 2 = 0", "ta", "rg"), _trips("uid % 2 = 1", "tb", "rg"), f"""
je AS (SELECT rx, ry, sum({JS}) AS j, sum(a) AS sa, sum(b) AS sb FROM {_jsd('ta', 'tb', 'rx, ry, ex, ey')} GROUP BY rx, ry)""",
        final="SELECT round(avg(CASE WHEN je.rx IS NULL THEN 0 WHEN sa = 0 OR sb = 0 THEN ln(2) ELSE j END), 6) AS e_trip FROM rg LEFT JOIN je ON je.rx = rg.rx AND je.ry = rg.ry"),
    "q_cells_crossed": with_(EVT, _crossed(8000), final="SELECT * FROM cr"),
    "q_top_patterns": with_(EVT, _crossed(8000), _patterns(200), final="SELECT * FROM tp"),
    "q_f1": with_(EVT, "te AS (SELECT * FROM traj WHERE uid % 2 = 0), tf AS (SELECT * FROM traj WHERE uid % 2 = 1)", _crossed(16000, "te", "a"), _patterns(100, "a"), _crossed(16000, "tf", "b"), _patterns(100, "b"),
        final="SELECT round(h / na, 6) AS precision, round(h / nb, 6) AS recall, round(2 * h / (na + nb), 6) AS f1 FROM (SELECT (SELECT count(*) FROM atp JOIN btp USING (pattern)) AS h, (SELECT count(*) FROM atp) AS na, (SELECT count(*) FROM btp) AS nb)"),
    "q_turns": with_(EVT, "ct AS (SELECT uid, tid, pos, x // 8000 - lag(x // 8000) OVER w AS dx, y // 8000 - lag(y // 8000) OVER w AS dy FROM traj WINDOW w AS (PARTITION BY uid, tid ORDER BY pos)), cv AS (SELECT *, dx * lag(dx) OVER w + dy * lag(dy) OVER w AS dot FROM ct WHERE dx <> 0 OR dy <> 0 WINDOW w AS (PARTITION BY uid, tid ORDER BY pos))", final="SELECT count(*) AS moves, count(*) FILTER (WHERE dot < 0) AS sharp FROM cv WHERE dot IS NOT NULL"),
    "q_trips_by_region": with_(orders(True), final="SELECT r_name AS region, n_name AS nation, count(*) AS trips, CAST(sum(n) AS BIGINT) AS points FROM (SELECT uid, tid, count(*) AS n FROM traj GROUP BY uid, tid) JOIN customer ON c_custkey = uid JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY ROLLUP (r_name, n_name)"),
    "q_cells_cube": with_(EVT, final="SELECT cx, cy, count(*) AS points, count(DISTINCT uid) AS users FROM (SELECT uid, x // 16000 AS cx, y // 16000 AS cy FROM traj) GROUP BY CUBE (cx, cy)"),
    "q_baseline_join": with_(EVT, _baseline(3), """
t3 AS (SELECT gram, cnt, split_part(gram, ' ', 2) || ' ' || split_part(gram, ' ', 3) AS mid, split_part(gram, ' ', 1) || ' ' || split_part(gram, ' ', 2) AS head, split_part(gram, ' ', 3) AS last FROM pf WHERE level = 3)""",
        final="SELECT a.gram || ' ' || b.last AS gram, round(a.cnt * b.cnt / greatest(m.cnt, 1.0), 6) AS cnt FROM t3 a JOIN t3 b ON b.head = a.mid JOIN pf m ON m.level = 2 AND m.gram = a.mid"),
    "q_baseline_tree": with_(EVT, _baseline(2), budget(BASE_EPS, 2), """
sc AS (SELECT level, 22 / eps AS s FROM bu),
dm AS (SELECT (a || '_' || b) AS sym FROM range(0, 2) r(a), range(0, 2) q(b)),""" + f"""
b1_ AS (SELECT c.gram, coalesce(p.cnt, 0) + {laplace('s', '3', "c.gram || '|1'")} AS cnt, s FROM (SELECT sym AS gram FROM dm UNION ALL SELECT '^') c LEFT JOIN pf p ON p.level = 1 AND p.gram = c.gram JOIN sc ON sc.level = 1),
k1_ AS (SELECT 1 AS level, gram, cnt FROM b1_ WHERE cnt >= s * sqrt(2)),
b2_ AS (SELECT c.gram, coalesce(p.cnt, 0) + {laplace('s', '3', "c.gram || '|2'")} AS cnt, s FROM (SELECT gram || ' ' || sym AS gram FROM k1_, (SELECT sym FROM dm UNION ALL SELECT '$') z) c LEFT JOIN pf p ON p.level = 2 AND p.gram = c.gram JOIN sc ON sc.level = 2)""",
        final="SELECT level, gram, round(cnt, 6) AS cnt FROM k1_ UNION ALL SELECT 2, gram, round(cnt, 6) FROM b2_ WHERE cnt >= s * sqrt(2)"),
    "w1_summary_events": with_(EVT, final="SELECT count(DISTINCT uid) AS individuals, count(*) AS trips, CAST(sum(n) AS BIGINT) AS points, max(n) AS longest, round(avg(n), 6) AS mean_length, any_value((SELECT count(DISTINCT (x // 2000) * 1000000 + y // 2000) FROM traj)) AS cells FROM (SELECT uid, tid, count(*) AS n FROM traj GROUP BY uid, tid)"),
    "w1_summary_orders": with_(orders(), final="SELECT count(DISTINCT uid) AS individuals, count(*) AS trips, CAST(sum(n) AS BIGINT) AS points, max(n) AS longest, round(avg(n), 6) AS mean_length, any_value((SELECT count(DISTINCT (x // 1000) * 1000000 + y // 1000) FROM traj)) AS cells FROM (SELECT uid, tid, count(*) AS n FROM traj GROUP BY uid, tid)"),
    "w11_model_size": f"SELECT rs, n * n AS cells, pow(n * n, 4) AS plain, pow(9, 3) * n * n AS restricted FROM {_grid_rows('events')} g(rs, n)",
}
