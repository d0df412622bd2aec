"""DuckDB SQL of splits, wings, faces and block addresses, written independently of the Spark side."""

from __future__ import annotations

from . import base as B


def boxes(lines: str) -> str:
    return f"SELECT line_id AS id, least(x1, x2) AS xlo, least(y1, y2) AS ylo, greatest(x1, x2) AS xhi, greatest(y1, y2) AS yhi, x1, y1, x2, y2 FROM ({lines})"


def rt_prices(lines: str, fill: float, metric: str = "perimeter") -> str:
    """(axis, position, primary, secondary) of all legal splits of one node that holds the whole map."""
    parts = []
    for axis, c in ((0, "x"), (1, "y")):
        parts.append(
            f"""SELECT {axis} AS axis, *, row_number() OVER a AS position, count(*) OVER () AS n,
            min(xlo) OVER up AS a0, min(ylo) OVER up AS a1, max(xhi) OVER up AS a2, max(yhi) OVER up AS a3,
            min(xlo) OVER dn AS b0, min(ylo) OVER dn AS b1, max(xhi) OVER dn AS b2, max(yhi) OVER dn AS b3
            FROM ({boxes(lines)}) WINDOW a AS (ORDER BY {c}lo, id), up AS (ORDER BY {c}lo, id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), dn AS (ORDER BY {c}lo, id ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING)"""
        )
    per = "2*((a2-a0)+(a3-a1)) + 2*((b2-b0)+(b3-b1))"
    area = "(a2-a0)*(a3-a1) + (b2-b0)*(b3-b1)"
    over = "greatest(least(a2,b2)-greatest(a0,b0),0) * greatest(least(a3,b3)-greatest(a1,b1),0)"
    first, second = {"perimeter": (per, area), "area": (area, per), "overlap": (over, per)}[metric]
    need = f"least(n // 2, greatest(1, CAST(ceil(n * CAST({fill} AS DOUBLE)) AS BIGINT)))"
    return f"SELECT CAST(axis AS BIGINT) AS axis, CAST(position AS BIGINT) AS position, CAST({first} AS BIGINT) AS \"primary\", CAST({second} AS BIGINT) AS secondary FROM ({' UNION ALL '.join(parts)}) WHERE position >= {need} AND n - position >= {need} AND position < n"


def rt_first(lines: str, fill: float, metric: str = "perimeter") -> str:
    return f"SELECT axis, position FROM ({rt_prices(lines, fill, metric)}) ORDER BY \"primary\", secondary, axis, position LIMIT 1"


def rp_candidates(lines: str, fill: float) -> str:
    parts = [
        f"SELECT CAST({axis} AS BIGINT) AS axis, c.cut, m.n, (SELECT count(*) FROM b WHERE b.{k}lo < c.cut) AS n_low, (SELECT count(*) FROM b WHERE b.{k}hi > c.cut OR b.{k}lo >= c.cut) AS n_high FROM (SELECT DISTINCT {k}lo AS cut FROM b) c, m"
        for axis, k in ((0, "x"), (1, "y"))
    ]
    need = f"greatest(1, CAST(ceil(n * CAST({fill} AS DOUBLE)) AS BIGINT))"
    return f"WITH b AS ({boxes(lines)}), m AS (SELECT count(*) AS n FROM b), cand AS (SELECT * FROM ({' UNION ALL '.join(parts)}) WHERE n_low >= {need} AND n_high >= {need} AND n_low < n AND n_high < n)"


def rp_prices(lines: str, fill: float) -> str:
    """WITH list that ends in ``price`` (axis, cut, primary, secondary, clips) for one node that holds the whole map."""
    parts = []
    for axis, u, v in ((0, "x", "y"), (1, "y", "x")):
        # Where the carrier crosses the cut, in the other coordinate.
        at = f"b.{v}1 + CAST(c.cut - b.{u}1 AS DOUBLE) * (b.{v}2 - b.{v}1) / (b.{u}2 - b.{u}1)"
        rises = "((b.x2 - b.x1) * (b.y2 - b.y1) >= 0)"
        spans = f"(b.{u}lo < c.cut AND b.{u}hi > c.cut)"
        parts.append(
            f"""SELECT {axis} AS axis, c.cut, b.{u}lo < c.cut AS low, b.{u}hi > c.cut OR b.{u}lo >= c.cut AS high,
            b.{u}lo AS l0, CASE WHEN {spans} THEN c.cut ELSE b.{u}hi END AS l2,
            CASE WHEN {spans} AND NOT {rises} THEN greatest(b.{v}lo, CAST(floor({at}) AS BIGINT)) ELSE b.{v}lo END AS l1,
            CASE WHEN {spans} AND {rises} THEN least(b.{v}hi, CAST(ceil({at}) AS BIGINT)) ELSE b.{v}hi END AS l3,
            CASE WHEN {spans} THEN c.cut ELSE b.{u}lo END AS h0, b.{u}hi AS h2,
            CASE WHEN {spans} AND {rises} THEN greatest(b.{v}lo, CAST(floor({at}) AS BIGINT)) ELSE b.{v}lo END AS h1,
            CASE WHEN {spans} AND NOT {rises} THEN least(b.{v}hi, CAST(ceil({at}) AS BIGINT)) ELSE b.{v}hi END AS h3
            FROM b, cand c WHERE c.axis = {axis}"""
        )
    ends = ", ".join(f"{f}({s}{i}) FILTER ({w}) AS {s}{i}" for s, w in (("l", "low"), ("h", "high")) for i, f in enumerate(("min", "min", "max", "max")))
    return rp_candidates(lines, fill) + (
        f", piece AS ({' UNION ALL '.join(parts)}), got AS (SELECT axis, cut, {ends}, count(*) FILTER (low AND high) AS clips FROM piece GROUP BY axis, cut), "
        "price AS (SELECT CAST(axis AS BIGINT) AS axis, cut, CAST(2*((l2-l0)+(l3-l1)) + 2*((h2-h0)+(h3-h1)) AS BIGINT) AS \"primary\", CAST((l2-l0)*(l3-l1) + (h2-h0)*(h3-h1) AS BIGINT) AS secondary, CAST(clips AS BIGINT) AS clips FROM got)"
    )


HALF = "SELECT 2*line_id AS side, x1 AS vx, y1 AS vy, x2-x1 AS dx, y2-y1 AS dy FROM ({0}) UNION ALL SELECT 2*line_id+1, x2, y2, x1-x2, y1-y2 FROM ({0})"


def around(lines: str) -> str:
    return f"""SELECT side, vx, vy, coalesce(lead(side) OVER w, first_value(side) OVER w) AS ccw,
      coalesce(lag(side) OVER w, last_value(side) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)) AS cw
      FROM ({HALF.format(lines)}) WINDOW w AS (PARTITION BY vx, vy ORDER BY atan2(dy, dx), side)"""


def wings(lines: str) -> str:
    pick = lambda s, c: f"max({c}) FILTER (side % 2 = {s})"
    return f"SELECT side // 2 AS line_id, {pick(0, 'ccw')} AS src_ccw, {pick(0, 'cw')} AS src_cw, {pick(1, 'ccw')} AS dst_ccw, {pick(1, 'cw')} AS dst_cw FROM ({around(lines)}) GROUP BY 1"


def faces(lines: str, rounds: int = 15) -> str:
    """WITH list that ends in ``face`` (line_id, left_id, right_id): least side of each border cycle, by ``rounds`` squarings of the successor."""
    out = [f"f0 AS MATERIALIZED (SELECT xor(side, 1) AS side, cw AS nxt, least(xor(side, 1), cw) AS f FROM ({around(lines)}))"]
    out += [f"f{k} AS MATERIALIZED (SELECT a.side, b.nxt, least(a.f, b.f) AS f FROM f{k - 1} a JOIN f{k - 1} b ON a.nxt = b.side)" for k in range(1, rounds)]
    return "WITH " + ", ".join(out) + f", face AS MATERIALIZED (SELECT side // 2 AS line_id, min(f) FILTER (side % 2 = 0) AS left_id, min(f) FILTER (side % 2 = 1) AS right_id FROM f{rounds - 1} GROUP BY 1)"


def face_table(lines: str) -> str:
    return faces(lines) + (
        f", ln AS ({lines}), hs AS (SELECT left_id AS face_id, x1*y2 - y1*x2 AS c FROM ln JOIN face USING (line_id) UNION ALL SELECT right_id, x2*y1 - y2*x1 FROM ln JOIN face USING (line_id)), "
        "tab AS (SELECT face_id, CAST(count(*) AS BIGINT) AS n_sides, CAST(sum(c) AS BIGINT) AS area2, sum(c) <= 0 AS is_outer FROM hs GROUP BY face_id)"
    )


def morton(bx: str, by: str) -> str:
    return "(" + " + ".join([f"((({bx}) >> {i}) & 1) * {1 << (2 * i)} + ((({by}) >> {i}) & 1) * {1 << (2 * i + 1)}" for i in range(14)]) + ")"


def retire(r: int) -> str:
    """Retirement level of a line aliased s."""
    lo = lambda c: f"greatest(least(s.{c}1, s.{c}2) - {r} - 1, 0)"
    hi = lambda c: f"least(greatest(s.{c}1, s.{c}2) + {r}, 16383)"
    return "CASE " + " ".join(f"WHEN {lo('x')} >> {14 - k} = {hi('x')} >> {14 - k} AND {lo('y')} >> {14 - k} = {hi('y')} >> {14 - k} THEN {k}" for k in range(14, -1, -1)) + " END"


WINDOW = (4000, 4000, 6000, 6000)


def touches_window(e: str, box: tuple[int, int, int, int] = WINDOW) -> str:
    x0, y0, x1, y1 = box
    corner = [B.cross(e, f"{x},{y}") for x in (x0, x1) for y in (y0, y1)]
    return f"(least({e}.x1, {e}.x2) <= {x1} AND greatest({e}.x1, {e}.x2) >= {x0} AND least({e}.y1, {e}.y2) <= {y1} AND greatest({e}.y1, {e}.y2) >= {y0} AND least({', '.join(corner)}) <= 0 AND greatest({', '.join(corner)}) >= 0)"


def merge_cost(lines: str, b: int) -> str:
    """(depth, nodes, rows, duplicates, links, fanin) of all merges over a bucket quadtree; depth -1 stands for the leaves. A vertex closes in the deepest block that holds it strictly inside."""
    strict = lambda c, lo, size: f"{c} > {lo} * {size} AND {c} < ({lo} + 1) * {size}"
    size = "(16384 >> CAST(depth + 1 AS INTEGER))"
    inside = " AND ".join(strict(f"{c}{k}", f"c{c}", size) for k in (1, 2) for c in "xy")
    own = "(16384 >> level)"
    in_leaf = f"(level = 0 OR ({strict('x', 'bx', own)} AND {strict('y', 'by', own)}))"
    closes = "CASE " + " ".join(f"WHEN x % {16384 >> k} <> 0 AND y % {16384 >> k} <> 0 THEN {k}" for k in range(13, 0, -1)) + " ELSE 0 END"
    ends = "SELECT line_id, level, bx, by, x1 AS x, y1 AS y, 0 AS e FROM leaf UNION ALL SELECT line_id, level, bx, by, x2, y2, 1 FROM leaf"
    return B.quadtree(lines, b) + (
        f""", up AS (SELECT DISTINCT d AS depth, line_id, x1, y1, x2, y2, bx >> CAST(level - d - 1 AS INTEGER) AS cx, by >> CAST(level - d - 1 AS INTEGER) AS cy FROM leaf, (SELECT unnest(range(14)) AS d) WHERE level >= d + 1),
        moved AS (SELECT * FROM up WHERE NOT ({inside})),
        per AS (SELECT depth, cx >> 1 AS px, cy >> 1 AS py, count(*) AS n, count(DISTINCT line_id) AS own, count(DISTINCT cx * 16384 + cy) AS kids FROM moved GROUP BY ALL),
        spoke AS (SELECT line_id, x, y, e, bool_or({in_leaf}) AS done FROM ({ends}) GROUP BY line_id, x, y, e),
        wedge AS (SELECT CASE WHEN done THEN -1 ELSE {closes} END AS depth, count(*) AS links FROM spoke GROUP BY 1),
        work AS (SELECT depth, count(*) AS nodes, sum(n) AS rows, sum(n - own) AS duplicates, max(kids) AS fanin FROM per GROUP BY depth
                 UNION ALL SELECT -1, count(DISTINCT (level, bx, by)), count(*), 0, 1 FROM leaf)
        SELECT CAST(work.depth AS BIGINT) AS depth, CAST(nodes AS BIGINT) AS nodes, CAST(rows AS BIGINT) AS rows, CAST(duplicates AS BIGINT) AS duplicates, CAST(coalesce(links, 0) AS BIGINT) AS links, CAST(fanin AS BIGINT) AS fanin
        FROM work LEFT JOIN wedge ON work.depth = wedge.depth"""
    )
