"""The same answers in plain SQL for DuckDB: brute force over points and pieces, no index, no
bounds. Used by the correctness gate and the tests."""

from __future__ import annotations

from .functions.walk import PLANS, Dialect

DUCK = Dialect(lambda a, b: f"(({a}) // ({b}))", lambda x: f"CAST({float(x)} AS DOUBLE)")
D = "CAST({} AS DOUBLE)".format


def readers(plan: str, r: float) -> str:
    if plan == "corridor":
        x = "CASE WHEN i < 100 THEN 8 * (i % 50) + 4 ELSE 8 * (i - 96) END"
        y = "CASE WHEN i < 50 THEN 8 WHEN i < 100 THEN 14 ELSE 11 END"
    else:
        x = "CASE WHEN i < 100 THEN 22 * ((i // 4) % 5) + 7 + 8 * (i % 2) WHEN i < 136 THEN 22 * ((i - 100) % 6) ELSE 22 * ((5 * (i - 136)) % 6) END"
        y = "CASE WHEN i < 100 THEN 22 * (i // 20) + 3 + 16 * ((i // 2) % 2) WHEN i < 136 THEN 22 * ((i - 100) // 6) ELSE 22 * ((2 * (i - 136)) % 5) + 11 END"
    return f"SELECT CAST(i AS INTEGER) AS device_id, {D(f'({x})')} AS cx, {D(f'({y})')} AS cy, {D(r)} AS r FROM range(143) g(i)"


def places(plan: str, share: float | None) -> str:
    chosen = f" AND (p_partkey * 7919) % 375 < {3.75 * share}" if share else ""
    if plan == "corridor":
        rx, ry, up = "8 * (q % 50)", "CASE WHEN q < 50 THEN 0 ELSE 14 END", "true"
        hx, hy = "12 + 5 * (i - 300)", "8"
    else:
        rx, ry, up = "22 * ((q // 4) % 5) + 3 + 8 * (q % 2)", "22 * (q // 20) + 3 + 16 * ((q // 2) % 2)", "(q // 2) % 2 = 0"
        hx, hy = "22 * (((i - 300) // 3) % 5) + 3.5 + 5 * ((i - 300) % 3)", "22 * ((i - 300) // 15) - 3"
    return f"""SELECT i AS poi_id, CAST(CASE WHEN i < 300 THEN q ELSE -1 END AS INTEGER) AS partition_id, name, brand,
        {D(f'(CASE WHEN i < 300 THEN {rx} ELSE {hx} END)')} AS x0, {D(f'(CASE WHEN i >= 300 THEN {hy} WHEN {up} THEN ({ry}) + near ELSE ({ry}) - far END)')} AS y0,
        {D(f'(CASE WHEN i < 300 THEN ({rx}) + 8 ELSE ({hx}) + 5 END)')} AS x1, {D(f'(CASE WHEN i >= 300 THEN ({hy}) + 6 WHEN {up} THEN ({ry}) + far ELSE ({ry}) - near END)')} AS y1
      FROM (SELECT p_partkey AS i, p_partkey // 3 AS q, p_name AS name, p_brand AS brand, [0, 2, 5][p_partkey % 3 + 1] AS near, [2, 5, 8][p_partkey % 3 + 1] AS far
            FROM part WHERE p_partkey < 375{chosen})"""


def times(source: str, divisor: int) -> str:
    if source == "events":
        return f"SELECT user_id AS object_id, (epoch_us(ts) - 1704067200000000) // {divisor} AS t_ms, event_id AS reading_id FROM events"
    return """SELECT o_custkey AS object_id, ((epoch_us(l_shipdate) // 1000000 - 788918400 + (7919 * l_orderkey + 12347 * l_linenumber) % 86400) * 1000) // 60000 AS t_ms,
        l_orderkey * 8 + l_linenumber AS reading_id FROM lineitem JOIN orders ON l_orderkey = o_orderkey"""


def base(plan: str = "corridor", r: float = 1.5, source: str = "events", divisor: int = 720_000, share: float | None = None, gap: int = 20_000, of: int | None = None, where: str | None = None) -> str:
    """WITH dev, poi, pts, sight, rec, span."""
    x, y = PLANS[plan]("object_id", "t_ms", DUCK)
    # materialised before the filter: pushed into the scan, it has DuckDB break off with an internal
    # error of its dictionary cache
    where = f"object_id % 100 < {of}" if of else where
    some = f" WHERE {where}" if where else ""
    return f"""WITH dev AS ({readers(plan, r)}), poi0 AS ({places(plan, share)}),
    poi AS (SELECT *, CAST(round((x1 - x0) / 0.5) * round((y1 - y0) / 0.5) AS BIGINT) AS n_points, (x1 - x0) * (y1 - y0) AS area FROM poi0),
    pts AS (SELECT poi_id, partition_id, n_points, x0 + (i + {D(0.5)}) * {D(0.5)} AS px, y0 + (j + {D(0.5)}) * {D(0.5)} AS py
            FROM poi, range(20) a(i), range(20) b(j) WHERE i < round((x1 - x0) / 0.5) AND j < round((y1 - y0) / 0.5)),
    raw0 AS {'MATERIALIZED' if where else ''} ({times(source, divisor)}), raw AS (SELECT * FROM raw0{some}), pos AS (SELECT *, {x} AS x, {y} AS y FROM raw),
    sight AS (SELECT object_id, device_id, t_ms, reading_id FROM pos JOIN dev ON (x - cx) * (x - cx) + (y - cy) * (y - cy) <= r * r),
    brk AS (SELECT *, CASE WHEN lag(device_id) OVER w IS DISTINCT FROM device_id OR t_ms - lag(t_ms) OVER w > {gap} THEN 1 ELSE 0 END AS b
            FROM sight WINDOW w AS (PARTITION BY object_id ORDER BY t_ms, device_id)),
    runs AS (SELECT *, sum(b) OVER (PARTITION BY object_id ORDER BY t_ms, device_id) AS run FROM brk),
    rec AS (SELECT object_id, device_id, min(t_ms) AS t_start, max(t_ms) AS t_end, count(*) AS n_readings,
                   row_number() OVER (PARTITION BY object_id ORDER BY min(t_ms), max(t_ms), device_id) AS rec_no FROM runs GROUP BY object_id, run, device_id),
    lagged AS (SELECT *, lag(device_id) OVER w AS prev_device, lag(t_start) OVER w AS prev_start, lag(t_end) OVER w AS prev_end,
                   max(t_end) OVER (PARTITION BY object_id ORDER BY t_start, t_end, device_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS latest
            FROM rec WINDOW w AS (PARTITION BY object_id ORDER BY t_start, t_end, device_id)),
    span AS (SELECT * EXCLUDE (latest), coalesce(latest, t_start - 1) AS span_lo, greatest(coalesce(latest, t_end), t_end) AS span_hi FROM lagged),
    both_ AS (SELECT s.*, d.cx AS c2x, d.cy AS c2y, d.r AS r2, p.cx AS c1x, p.cy AS c1y, p.r AS r1 FROM span s JOIN dev d USING (device_id) LEFT JOIN dev p ON p.device_id = s.prev_device)"""


def two_floors(flows: str, k: int, share: float | None = None) -> str:
    """The k busiest places of two floors: even objects walk on the first, odd ones on the second,
    whose places go on from 375. `flows` are the CTEs that make them."""
    chosen = f" AND (p_partkey * 7919) % 375 < {3.75 * share}" if share else ""
    every = " UNION ALL ".join(f"SELECT poi_id + {375 * f} AS poi_id, flow FROM ({base(share=share, where=f'object_id % 2 = {f}') + flows} SELECT poi_id, flow FROM flows)" for f in (0, 1))
    return f"WITH flows AS ({every}), poi AS (SELECT p_partkey AS poi_id FROM part WHERE p_partkey < 750{chosen}) " + top(k)


def snap(t: int, v: float = 1.1, ring: str = "annulus", active: str = "disc", slack: int = 0) -> str:
    hole1, hole2 = ("r1", "r2") if ring == "annulus" else (D(-1), D(-1))
    act1 = "r1" if active == "literal" else D(-1)
    act2 = f"CASE WHEN n_readings > 1 THEN r2 + {D(v)} * {slack} / {D(1000)} / 2 ELSE r2 END" if slack else "r2"
    return f""", reg AS (SELECT object_id, t_start <= {t} AS active, coalesce(c1x, c2x) AS c1x, coalesce(c1y, c2y) AS c1y,
        CASE WHEN prev_device IS NULL THEN {D(-1)} WHEN t_start <= {t} THEN {act1} ELSE {hole1} END AS in1,
        CASE WHEN prev_device IS NULL THEN r2 ELSE r1 + {D(v)} * ({t} - prev_end) / {D(1000)} END AS out1, c2x, c2y,
        CASE WHEN t_start <= {t} THEN {D(-1)} ELSE {hole2} END AS in2,
        CASE WHEN t_start <= {t} THEN {act2} ELSE r2 + {D(v)} * (t_start - {t}) / {D(1000)} END AS out2
      FROM both_ WHERE span_lo < {t} AND span_hi >= {t})"""


def _ring(n: int) -> str:
    d2 = f"((px - c{n}x) * (px - c{n}x) + (py - c{n}y) * (py - c{n}y))"
    return f"({d2} <= out{n} * out{n} AND (in{n} < 0 OR {d2} > in{n} * in{n}))"


SNAP_PRESENCE = f""", pres AS (SELECT object_id, poi_id, count(*) AS hits, any_value(n_points) AS n_points, CAST(count(*) AS DOUBLE) / any_value(n_points) AS presence
      FROM reg, pts WHERE {_ring(1)} AND {_ring(2)} GROUP BY object_id, poi_id)"""


def pieces(ts: int, te: int, v: float = 1.1, case4: str = "exact") -> str:
    if case4 == "literal":  # what lies inside one gap comes once for each end
        whole = pieces(ts, te, v)
        both = "kind = 'gap' AND clip1 IS NOT NULL AND clip2 IS NOT NULL"
        return whole.replace("piece AS (SELECT *, kind", "once AS (SELECT * FROM piece0), twice AS (SELECT * REPLACE (CASE WHEN " + both + " THEN NULL ELSE clip2 END AS clip2) FROM once UNION ALL SELECT * REPLACE (NULL AS clip1) FROM once WHERE " + both + "),\n    piece AS (SELECT *, kind").replace("infeasible FROM piece0", "infeasible FROM twice")
    kinds = f"""SELECT object_id, 'circle' AS kind, c2x AS c1x, c2y AS c1y, r2 AS r1, c2x, c2y, r2, {D(0)} AS budget, CAST(NULL AS DOUBLE) AS clip1, CAST(NULL AS DOUBLE) AS clip2
      FROM live WHERE t_start <= {te} AND t_end >= {ts} UNION ALL
      SELECT object_id, 'gap', c1x, c1y, r1, c2x, c2y, r2, {D(v)} * (t_start - prev_end) / {D(1000)},
        CASE WHEN t_start > {te} THEN {D(v)} * ({te} - prev_end) / {D(1000)} END, CASE WHEN prev_end < {ts} THEN {D(v)} * (t_start - {ts}) / {D(1000)} END
      FROM live WHERE prev_device IS NOT NULL AND prev_end < {te} AND t_start > {ts} AND t_start > prev_end"""
    return f""", live AS (SELECT * FROM both_ WHERE span_hi >= {ts} AND span_lo < {te}), piece0 AS ({kinds}),
    piece AS (SELECT *, kind = 'gap' AND sqrt((c1x - c2x) * (c1x - c2x) + (c1y - c2y) * (c1y - c2y)) - r1 - r2 > budget AS infeasible FROM piece0)"""


def _edge(n: int) -> str:
    return f"greatest(sqrt((px - c{n}x) * (px - c{n}x) + (py - c{n}y) * (py - c{n}y)) - r{n}, {D(0)})"


IN_PIECE = f"{_edge(1)} + {_edge(2)} <= budget AND (clip1 IS NULL OR {_edge(1)} <= clip1) AND (clip2 IS NULL OR {_edge(2)} <= clip2)"


def interval_presence(exclude_ranges: bool = False) -> str:
    open_ = f" AND (kind = 'circle' OR ({_edge(1)} > 0 AND {_edge(2)} > 0))" if exclude_ranges else ""
    return f""", inside AS (SELECT DISTINCT object_id, poi_id, n_points, px, py FROM piece, pts WHERE {IN_PIECE}{open_}),
    pres AS (SELECT object_id, poi_id, count(*) AS hits, any_value(n_points) AS n_points, CAST(count(*) AS DOUBLE) / any_value(n_points) AS presence FROM inside GROUP BY object_id, poi_id)"""


INTERVAL_PRESENCE = interval_presence()
FLOW = ", flows AS (SELECT poi_id, CAST(sum(hits) AS DOUBLE) / any_value(n_points) AS flow FROM pres GROUP BY poi_id)"


def top(k: int) -> str:
    return f"""SELECT CAST(row_number() OVER (ORDER BY flow DESC, poi_id) AS INTEGER) AS rank, poi_id, flow
      FROM (SELECT poi_id, coalesce(flow, {D(0)}) AS flow FROM poi LEFT JOIN flows USING (poi_id)) QUALIFY row_number() OVER (ORDER BY flow DESC, poi_id) <= {k}"""


def snapshot_top(t: int, k: int, **how) -> str:
    return base(**how) + snap(t) + SNAP_PRESENCE + FLOW + " " + top(k)


def interval_top(ts: int, te: int, k: int, **how) -> str:
    return base(**how) + pieces(ts, te) + INTERVAL_PRESENCE + FLOW + " " + top(k)


SNAP_BOX = {
    "meet": "greatest(c1x - out1, c2x - out2) AS x0, greatest(c1y - out1, c2y - out2) AS y0, least(c1x + out1, c2x + out2) AS x1, least(c1y + out1, c2y + out2) AS y1",
    "merge": "CASE WHEN active THEN c2x - out2 ELSE least(c1x - out1, c2x - out2) END AS x0, CASE WHEN active THEN c2y - out2 ELSE least(c1y - out1, c2y - out2) END AS y0, "
    "CASE WHEN active THEN c2x + out2 ELSE greatest(c1x + out1, c2x + out2) END AS x1, CASE WHEN active THEN c2y + out2 ELSE greatest(c1y + out1, c2y + out2) END AS y1",
}


def snap_boxes(kind: str) -> str:
    return f", box AS (SELECT * FROM (SELECT object_id, {SNAP_BOX[kind]} FROM reg) WHERE x0 <= x1 AND y0 <= y1)"


def piece_boxes() -> str:
    """Boxes of pieces, step by step in the order of operations that doubles need."""
    def side(c: str, sign: str, pick: str, cut: str) -> str:
        op = "-" if sign == "-" else "+"
        own = f"{pick}((c1{c} + c2{c}) / 2 {op} h{c}, c1{c} {op} r1, c2{c} {op} r2)"
        return f"CASE WHEN kind = 'circle' THEN c2{c} {op} r2 ELSE {cut}({own}, c1{c} {op} k1, c2{c} {op} k2) END"

    return f""", e1 AS (SELECT *, c2x - c1x AS dx, c2y - c1y AS dy FROM piece WHERE NOT infeasible), e2 AS (SELECT *, dx * dx + dy * dy AS d2, (budget + r1 + r2) / 2 AS a FROM e1),
    e3 AS (SELECT *, a * a AS a2, CASE WHEN d2 > 0 THEN dx * dx / d2 ELSE {D(1)} END AS cos2, greatest(a * a - d2 / 4, {D(0)}) AS b2 FROM e2),
    e4 AS (SELECT *, sqrt(a2 * cos2 + b2 * (1 - cos2)) AS hx, sqrt(a2 * (1 - cos2) + b2 * cos2) AS hy, r1 + coalesce(clip1, {D(1e9)}) AS k1, r2 + coalesce(clip2, {D(1e9)}) AS k2 FROM e3),
    box AS (SELECT * FROM (SELECT object_id, kind, {side('x', '-', 'least', 'greatest')} AS x0, {side('y', '-', 'least', 'greatest')} AS y0,
            {side('x', '+', 'greatest', 'least')} AS x1, {side('y', '+', 'greatest', 'least')} AS y1 FROM e4) WHERE x0 <= x1 AND y0 <= y1)"""


COARSE = ", wide AS (SELECT object_id, min(x0) AS x0, min(y0) AS y0, max(x1) AS x1, max(y1) AS y1 FROM box GROUP BY object_id)"


def lists(box: str = "box", name: str = "lst") -> str:
    return f", {name} AS (SELECT DISTINCT p.poi_id, b.object_id FROM poi p, {box} b WHERE p.x0 <= b.x1 AND b.x0 <= p.x1 AND p.y0 <= b.y1 AND b.y0 <= p.y1)"


def sizes(name: str) -> str:
    return f"SELECT poi_id, count(object_id) AS list_size FROM poi LEFT JOIN {name} USING (poi_id) GROUP BY poi_id"


_CELL = "CAST(floor((x0 + x1) / 2 / 16) * 1048576 + floor((y0 + y1) / 2 / 16) + 1099511627776 AS BIGINT)"
GROUPS = f""", poi_nodes AS (SELECT node, min(x0) AS x0, min(y0) AS y0, max(x1) AS x1, max(y1) AS y1 FROM (SELECT *, {_CELL} AS node FROM poi) GROUP BY node),
    object_nodes AS (SELECT node, min(x0) AS x0, min(y0) AS y0, max(x1) AS x1, max(y1) AS y1, count(*) AS n FROM (SELECT *, {_CELL} AS node FROM box) GROUP BY node)"""


def rank_overlap(a: str, b: str) -> str:
    return f"""WITH a_ AS ({a}), b_ AS ({b}), both_ AS (SELECT poi_id, a_.rank AS i, b_.rank AS j FROM a_ FULL JOIN b_ USING (poi_id)), pair AS (SELECT * FROM both_ WHERE i IS NOT NULL AND j IS NOT NULL),
    k AS (SELECT avg(sign((x.i - y.i) * (x.j - y.j))) AS kendall FROM pair x JOIN pair y ON x.poi_id < y.poi_id)
    SELECT count(*) FILTER (i IS NOT NULL AND j IS NOT NULL) AS shared, count(*) FILTER (i IS NOT NULL AND j IS NOT NULL) / CAST(count(i) AS DOUBLE) AS precision,
      count(*) FILTER (i IS NOT NULL AND j IS NOT NULL) / CAST(count(*) AS DOUBLE) AS jaccard, any_value(kendall) AS kendall FROM both_, k"""


def contained(ts: int, te: int, step: int = 60_000) -> str:
    x, y = PLANS["corridor"]("object_id", "t_ms", DUCK)
    return base() + pieces(ts, te) + f""", known AS (SELECT object_id, min(t_start) AS a, max(t_end) AS b FROM span GROUP BY object_id),
    truth AS (SELECT object_id, t_ms, {x} AS px, {y} AS py FROM known, (SELECT range AS t_ms FROM range({ts}, {te} + 1, {step})) WHERE t_ms BETWEEN a AND b),
    held AS (SELECT object_id, t_ms, coalesce(bool_or({IN_PIECE}), false) AS ok FROM truth LEFT JOIN piece USING (object_id) GROUP BY object_id, t_ms)
    SELECT count(*) AS samples, count(*) FILTER (NOT ok) AS violations FROM held"""


def envelope(step: float) -> str:
    h = step / 2 * 2**0.5

    def ring(n: int, slack: float) -> str:
        d = f"sqrt((px - c{n}x) * (px - c{n}x) + (py - c{n}y) * (py - c{n}y))"
        return f"({d} <= out{n} - {D(slack)} AND (in{n} < 0 OR {d} >= in{n} + {D(slack)}))"

    sure, able = (" AND ".join(ring(n, s) for n in (1, 2)) for s in (h, -h))
    return f""" SELECT object_id, poi_id, count(*) FILTER ({sure}) / CAST(any_value(n_points) AS DOUBLE) AS presence_lo, count(*) / CAST(any_value(n_points) AS DOUBLE) AS presence_hi
    FROM reg, pts WHERE {able} GROUP BY object_id, poi_id"""


def true_visits(ts: int, te: int, k: int, **how) -> str:
    return base(**how) + f""", seen AS (SELECT poi_id, count(DISTINCT object_id) AS n FROM pos JOIN poi ON x >= x0 AND x < x1 AND y >= y0 AND y < y1 WHERE t_ms BETWEEN {ts} AND {te} GROUP BY poi_id),
    flows AS (SELECT poi_id, CAST(n AS DOUBLE) AS flow FROM seen) """ + top(k)


# walking distances in the corridor have a closed form: one convex hallway, one door a room
WALKS = f""", room AS (SELECT CAST(i AS INTEGER) AS partition_id, {D('(8 * (i % 50) + 4)')} AS door_x, {D('(CASE WHEN i < 50 THEN 8 ELSE 14 END)')} AS door_y FROM range(100) g(i)),
    walk AS (SELECT device_id, poi_id, p.partition_id, px, py, cx, cy, CASE WHEN p.partition_id < 0 THEN sqrt((px - cx) * (px - cx) + (py - cy) * (py - cy))
              ELSE sqrt((px - door_x) * (px - door_x) + (py - door_y) * (py - door_y)) + sqrt((cx - door_x) * (cx - door_x) + (cy - door_y) * (cy - door_y)) END AS walk
             FROM pts p CROSS JOIN dev LEFT JOIN room USING (partition_id))"""


def _legs(a: str, b: str) -> str:
    """Straight walks between two tables of places (id, x, y) that share a hallway rectangle."""
    near = " AND ".join(f"{t}.x >= h.x0 AND {t}.x <= h.x1 AND {t}.y >= h.y0 AND {t}.y <= h.y1" for t in ("a", "b"))
    return f"SELECT a.id AS a_id, b.id AS b_id, min(sqrt((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y))) AS w FROM {a} a, {b} b, hall h WHERE {near} GROUP BY a.id, b.id"


def _doubled(n: int) -> str:
    """Walks of up to 2^n legs, by joining walks with themselves."""
    steps = [f"leg{i + 1} AS MATERIALIZED (SELECT p.a_id, q.b_id, min(p.w + q.w) AS w FROM leg{i} p JOIN leg{i} q ON p.b_id = q.a_id GROUP BY p.a_id, q.b_id)" for i in range(n)]
    return ", ".join(steps)


# in the lattice, shortest paths over doors and hallway corners, doubled until no path has more legs
LATTICE_DOORS = f"""hall AS (SELECT {D('(22 * i - 3)')} AS x0, {D(-3)} AS y0, {D('(22 * i + 3)')} AS x1, {D(113)} AS y1 FROM range(6) g(i) UNION ALL SELECT {D(-3)}, {D('(22 * i - 3)')}, {D(113)}, {D('(22 * i + 3)')} FROM range(6) g(i)),
    place AS (SELECT i AS id, {D('(22 * ((i // 4) % 5) + 7 + 8 * (i % 2))')} AS x, {D('(22 * (i // 20) + 3 + 16 * ((i // 2) % 2))')} AS y FROM range(100) g(i)
      UNION ALL SELECT 100 + i, {D('(22 * ((i // 4) % 5) + 3 + 16 * (i % 2))')}, {D('(22 * (i // 20) + 3 + 16 * ((i // 2) % 2))')} FROM range(100) g(i)),
    leg0 AS MATERIALIZED ({_legs('place', 'place')}), {_doubled(5)}, door_walk AS (SELECT * FROM leg5)"""
LATTICE_WALKS = f""", {LATTICE_DOORS}, room AS (SELECT CAST(id AS INTEGER) AS partition_id, x AS door_x, y AS door_y FROM place WHERE id < 100),
    eye AS (SELECT device_id AS id, cx AS x, cy AS y FROM dev), spot AS (SELECT row_number() OVER () AS id, px AS x, py AS y, poi_id, n_points FROM pts WHERE partition_id < 0),
    out_ AS MATERIALIZED (SELECT e.a_id, d.b_id, min(e.w + d.w) AS w FROM ({_legs('eye', 'place')}) e JOIN door_walk d ON e.b_id = d.a_id GROUP BY e.a_id, d.b_id),
    to_spot AS (SELECT a_id, b_id, min(w) AS w FROM (SELECT o.a_id, l.b_id, o.w + l.w AS w FROM out_ o JOIN ({_legs('place', 'spot')}) l ON o.b_id = l.a_id UNION ALL {_legs('eye', 'spot')}) GROUP BY a_id, b_id),
    walk AS (SELECT device_id, poi_id, partition_id, px, py, cx, cy, sqrt((px - door_x) * (px - door_x) + (py - door_y) * (py - door_y)) + w AS walk
               FROM pts JOIN room USING (partition_id) JOIN out_ ON b_id = partition_id JOIN dev ON device_id = a_id
             UNION ALL SELECT device_id, poi_id, -1, s.x, s.y, cx, cy, w FROM spot s JOIN to_spot ON b_id = s.id JOIN dev ON device_id = a_id)"""


def walks(plan: str) -> str:
    return WALKS if plan == "corridor" else LATTICE_WALKS


def snapshot_checked(mode: str, plan: str = "corridor") -> str:
    hit = f""", hit AS (SELECT r.*, p.poi_id, p.partition_id, p.n_points, p.px, p.py, a.walk AS w1, b.walk AS w2 FROM reg r JOIN pts p ON {_ring(1)} AND {_ring(2)}
        JOIN walk a ON a.px = p.px AND a.py = p.py AND a.poi_id = p.poi_id AND a.cx = c1x AND a.cy = c1y JOIN walk b ON b.px = p.px AND b.py = p.py AND b.poi_id = p.poi_id AND b.cx = c2x AND b.cy = c2y)"""
    if mode == "point":
        kept = ", kept AS (SELECT * FROM hit WHERE w1 <= out1 AND w2 <= out2)"
    else:
        kept = ", kept AS (SELECT * FROM hit QUALIFY min(w1) OVER (PARTITION BY object_id, partition_id) <= out1 AND min(w2) OVER (PARTITION BY object_id, partition_id) <= out2)"
    return walks(plan) + hit + kept + ", flows AS (SELECT poi_id, CAST(count(*) AS DOUBLE) / any_value(n_points) AS flow FROM kept GROUP BY poi_id)"


def interval_checked(mode: str, plan: str = "corridor") -> str:
    hit = f""", numbered AS (SELECT *, row_number() OVER () AS piece_no FROM piece WHERE NOT infeasible),
      hit AS (SELECT i.*, p.poi_id, p.partition_id, p.n_points, p.px, p.py, greatest(a.walk - r1, {D(0)}) AS w1, greatest(b.walk - r2, {D(0)}) AS w2 FROM numbered i JOIN pts p ON {IN_PIECE}
        JOIN walk a ON a.px = p.px AND a.py = p.py AND a.poi_id = p.poi_id AND a.cx = c1x AND a.cy = c1y JOIN walk b ON b.px = p.px AND b.py = p.py AND b.poi_id = p.poi_id AND b.cx = c2x AND b.cy = c2y)"""
    if mode == "point":
        kept = "SELECT * FROM hit WHERE w1 + w2 <= budget AND (clip1 IS NULL OR w1 <= clip1) AND (clip2 IS NULL OR w2 <= clip2)"
    else:
        w = "OVER (PARTITION BY piece_no, partition_id)"
        kept = f"SELECT * FROM hit QUALIFY min(w1 + w2) {w} <= budget AND (clip1 IS NULL OR min(w1) {w} <= clip1) AND (clip2 IS NULL OR min(w2) {w} <= clip2)"
    return walks(plan) + hit + f", kept AS ({kept}), inside AS (SELECT DISTINCT object_id, poi_id, n_points, px, py FROM kept), flows AS (SELECT poi_id, CAST(count(*) AS DOUBLE) / any_value(n_points) AS flow FROM inside GROUP BY poi_id)"
