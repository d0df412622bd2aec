"""DuckDB SQL of the line maps and of exact geometry, written independently of the Spark side."""

from __future__ import annotations


def fold(e: str) -> str:
    q = f"((({e}) % 32768 + 32768) % 32768)"
    return f"CASE WHEN {q} < 16384 THEN {q} ELSE 32767 - {q} END"


def _pairs(src: str, more: str = "") -> str:
    return f"SELECT line_id, x1, y1, x2, y2{more} FROM ({src}) WHERE NOT (x1 = x2 AND y1 = y2)"


_POLY = "SELECT line_id, {} AS x1, {} AS y1, {} AS x2, {} AS y2 FROM (SELECT *, CAST(sum(dx) OVER w AS BIGINT) AS sx, CAST(sum(dy) OVER w AS BIGINT) AS sy FROM ({}) WINDOW w AS (PARTITION BY key ORDER BY nr ROWS UNBOUNDED PRECEDING))"


def _poly(steps: str) -> str:
    return _pairs(_POLY.format(fold("ax + sx - dx"), fold("ay + sy - dy"), fold("ax + sx"), fold("ay + sy"), steps))


ROAD = _poly(
    """SELECT l_orderkey AS key, l_linenumber AS nr, CAST(l_orderkey * 8 + l_linenumber AS BIGINT) AS line_id,
       (7*q + 3*sk) % 201 - 100 AS dx, (13*pk + 5*q) % 201 - 100 AS dy, (48271*l_orderkey) % 16381 AS ax, (69621*l_orderkey) % 16369 AS ay
       FROM (SELECT l_orderkey, l_linenumber, min(l_partkey) AS pk, min(l_suppkey) AS sk, min(CAST(floor(l_quantity) AS BIGINT)) AS q FROM lineitem GROUP BY ALL)"""
)
RAIL = _poly(
    """SELECT CAST(c_nationkey AS BIGINT) AS key, c_custkey AS nr, CAST(c_custkey AS BIGINT) AS line_id,
       ((CAST(round(100 * c_acctbal) AS BIGINT) % 401) + 401) % 401 - 200 AS dx, (137 * c_custkey) % 401 - 200 AS dy,
       1000 + 3500 * (CAST(c_nationkey AS BIGINT) % 5) AS ax, 1000 + 3500 * (CAST(c_nationkey AS BIGINT) // 5) AS ay
       FROM customer WHERE c_mktsegment = 'BUILDING'"""
)
# The lattice follows the number of orders.
_K = "(SELECT CASE WHEN count(*) < 5000 THEN 16 WHEN count(*) < 50000 THEN 64 WHEN count(*) < 500000 THEN 256 WHEN count(*) < 5000000 THEN 512 ELSE 1024 END FROM orders)"
_VX = "s//2 + {i}*s + (73*{i} + 179*{j}) % (s//4) - s//8"
_VY = "s//2 + {j}*s + (151*{i} + 37*{j}) % (s//4) - s//8"
_I2, _J2 = "(i + CASE WHEN kind = 1 THEN 0 ELSE 1 END)", "(j + CASE WHEN kind = 0 THEN 0 ELSE 1 END)"
PARCEL = _pairs(
    f"""SELECT line_id, CAST({_VX.format(i='i', j='j')} AS BIGINT) AS x1, CAST({_VY.format(i='i', j='j')} AS BIGINT) AS y1,
        CAST({_VX.format(i=_I2, j=_J2)} AS BIGINT) AS x2, CAST({_VY.format(i=_I2, j=_J2)} AS BIGINT) AS y2
        FROM (SELECT line_id, k, 16384 // k AS s, kind, CASE WHEN kind = 1 THEN (line_id - nh) % k WHEN kind = 0 THEN line_id % (k-1) ELSE (line_id - 2*nh) % (k-1) END AS i,
              CASE WHEN kind = 1 THEN (line_id - nh) // k WHEN kind = 0 THEN line_id // (k-1) ELSE (line_id - 2*nh) // (k-1) END AS j
              FROM (SELECT *, CASE WHEN line_id < nh THEN 0 WHEN line_id < 2*nh THEN 1 ELSE 2 END AS kind
                    FROM (SELECT DISTINCT k, k*(k-1) AS nh, CASE WHEN o_orderpriority = '1-URGENT' THEN 2*k*(k-1) + (48271*o_orderkey) % ((k-1)*(k-1)) ELSE (69621*o_orderkey) % (2*k*(k-1)) END AS line_id
                          FROM orders, (SELECT CAST({_K} AS BIGINT) AS k))))"""
)
_LAG = "SELECT {id} AS line_id, lag(x) OVER w AS x1, lag(y) OVER w AS y1, x AS x2, y AS y2{more} FROM ({src}) WINDOW w AS (PARTITION BY {key} ORDER BY {order})"
TRAIL = _pairs(
    "SELECT * FROM (" + _LAG.format(id="event_id", more=", event_type AS theme", key="user_id", order="ts, event_id", src="""SELECT event_id, user_id, ts, event_type,
        ((epoch_us(ts) - lo) * 16383) // (hi - lo) AS x, CAST(floor(value * 16383 / top) AS BIGINT) AS y
        FROM events, (SELECT epoch_us(min(ts)) AS lo, epoch_us(max(ts)) AS hi, max(value) AS top FROM events)""") + ") WHERE x1 IS NOT NULL", ", theme")
_HUB = "1000 + 3500 * (CAST(c_nationkey AS BIGINT) % 5)", "1000 + 3500 * (CAST(c_nationkey AS BIGINT) // 5)"
STAR = _pairs(f"SELECT CAST(c_custkey AS BIGINT) AS line_id, {_HUB[0]} AS x1, {_HUB[1]} AS y1, {fold(_HUB[0] + ' + (137*c_custkey) % 401 - 200')} AS x2, {fold(_HUB[1] + ' + (263*c_custkey) % 401 - 200')} AS y2 FROM customer")
_DIM = "least(greatest(CAST(floor((CAST(embedding[{}] AS DOUBLE) + 0.5) * 16383) AS BIGINT), 0), 16383)"
VEC = _pairs("SELECT * FROM (" + _LAG.format(id="vec_id", more="", key="label", order="vec_id", src=f"SELECT vec_id, label, {_DIM.format(1)} AS x, {_DIM.format(2)} AS y FROM embeddings") + ") WHERE x1 IS NOT NULL")
TURN = _pairs("SELECT * FROM (" + _LAG.format(id="conv_id * 16 + turn", more="", key="conv_id", order="turn", src=f"SELECT conv_id, turn, (48271*conv_id) % 16381 AS x, {fold('length(text)')} AS y FROM conversations") + ") WHERE x1 IS NOT NULL")

MAPS = {"road": ROAD, "rail": RAIL, "parcel": PARCEL, "trail": TRAIL, "star": STAR, "vec": VEC, "turn": TURN}


def cross(a: str, p: str) -> str:
    """Cross product of line ``a`` and a point, both given as aliases: ('s', 't.x1,t.y1')."""
    px, py = p.split(",")
    return f"(({a}.x2 - {a}.x1) * ({py} - {a}.y1) - ({a}.y2 - {a}.y1) * ({px} - {a}.x1))"


def touch(s: str, t: str) -> str:
    def sides(a: str, b: str) -> str:
        return f"sign({cross(a, f'{b}.x1,{b}.y1')}) * sign({cross(a, f'{b}.x2,{b}.y2')}) <= 0"

    return f"({near_boxes(s, t, 0)} AND {sides(s, t)} AND {sides(t, s)})"


def near_boxes(s: str, t: str, r: int) -> str:
    return " AND ".join(f"least({s}.{c}1, {s}.{c}2) - {r} <= greatest({t}.{c}1, {t}.{c}2) AND least({t}.{c}1, {t}.{c}2) - {r} <= greatest({s}.{c}1, {s}.{c}2)" for c in "xy")


def point_near(p: str, s: str, r: int) -> str:
    px, py = p.split(",")
    dot = f"(({px} - {s}.x1) * ({s}.x2 - {s}.x1) + ({py} - {s}.y1) * ({s}.y2 - {s}.y1))"
    len2 = f"(({s}.x2 - {s}.x1) * ({s}.x2 - {s}.x1) + ({s}.y2 - {s}.y1) * ({s}.y2 - {s}.y1))"
    d2 = lambda k: f"(({px} - {s}.x{k}) * ({px} - {s}.x{k}) + ({py} - {s}.y{k}) * ({py} - {s}.y{k}))"
    c = cross(s, p)
    return f"(CASE WHEN {dot} <= 0 THEN {d2(1)} <= {r * r} WHEN {dot} >= {len2} THEN {d2(2)} <= {r * r} ELSE CAST({c} AS BIGINT) * {c} <= {r * r} * {len2} END)"


def within(s: str, t: str, r: int) -> str:
    ends = " OR ".join([point_near(f"{t}.x{k},{t}.y{k}", s, r) for k in (1, 2)] + [point_near(f"{s}.x{k},{s}.y{k}", t, r) for k in (1, 2)])
    return f"({near_boxes(s, t, r)} AND ({touch(s, t)}" + (f" OR {ends}))" if r else "))")


def pairs(source: str, target: str, r: int) -> str:
    return f"SELECT s.line_id AS source_id, t.line_id AS target_id FROM ({source}) s JOIN ({target}) t ON {within('s', 't', r)}"


def in_block(e: str, lo_x: str, lo_y: str, size: str) -> str:
    """Line ``e`` (alias) lies in part in the square at (lo_x, lo_y): open overlap, half-open where the line is flat, strictly cut if slanted."""

    def axis(c: str, lo: str) -> str:
        a, b = f"least({e}.{c}1, {e}.{c}2)", f"greatest({e}.{c}1, {e}.{c}2)"
        return f"(CASE WHEN {e}.{c}1 = {e}.{c}2 THEN {a} >= {lo} AND {a} < {lo} + {size} ELSE {a} < {lo} + {size} AND {b} > {lo} END)"

    corner = [cross(e, f"({lo_x} + {i} * {size}),({lo_y} + {j} * {size})") for i in (0, 1) for j in (0, 1)]
    return f"({axis('x', lo_x)} AND {axis('y', lo_y)} AND ({e}.x1 = {e}.x2 OR {e}.y1 = {e}.y2 OR (least({', '.join(corner)}) < 0 AND greatest({', '.join(corner)}) > 0)))"


def quadtree(lines: str, b: int, max_level: int = 14) -> str:
    """WITH list that ends in ``leaf`` (line_id, x1, y1, x2, y2, level, bx, by, n): the q-edges of all leaves, one CTE per level."""
    out = [f"q0 AS MATERIALIZED (SELECT *, count(*) OVER () AS n FROM (SELECT line_id, x1, y1, x2, y2, CAST(0 AS BIGINT) AS bx, CAST(0 AS BIGINT) AS by FROM ({lines})))"]
    for k in range(1, max_level + 1):
        size = 16384 >> k
        out.append(
            f"q{k} AS MATERIALIZED (SELECT *, count(*) OVER (PARTITION BY bx, by) AS n FROM (SELECT e.line_id, e.x1, e.y1, e.x2, e.y2, 2*e.bx + c.i AS bx, 2*e.by + c.j AS by "
            f"FROM q{k - 1} e, (VALUES (0,0),(1,0),(0,1),(1,1)) c(i, j) WHERE e.n > {b} AND {in_block('e', f'((2*e.bx + c.i) * {size})', f'((2*e.by + c.j) * {size})', str(size))}))"
        )
    leaves = " UNION ALL ".join(f"SELECT line_id, x1, y1, x2, y2, CAST({k} AS INTEGER) AS level, bx, by, n FROM q{k}" + ("" if k == max_level else f" WHERE n <= {b}") for k in range(max_level + 1))
    return "WITH " + ", ".join(out) + f", leaf AS MATERIALIZED ({leaves})"
