"""Queries of the experiments: the deterministic counters of each workload, with twins where SQL can count them too."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import distance_join as J
from ..operators import polygons as P
from ..operators import rtree as RT
from ..oracles import base as B
from ..oracles import trees as T
from . import ledger
from .catalog import _once, line_map, quad, query, rplus, rtree

CAPACITIES = (5, 15, 25, 35, 50)
RADII = (0, 5, 10, 20, 30, 40, 50)
FILLS = (0.25, 0.30, 0.35, 0.40, 0.45, 0.495, 0.50)


def _all(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def _tagged(df: DataFrame, **labels) -> DataFrame:
    return df.select(*[F.lit(v).alias(k) for k, v in labels.items()], "*")


def _build_sql(b: int) -> str:
    return f"SELECT CAST({b} AS INTEGER) AS capacity, * FROM ({B.quadtree(B.VEC, b)}, per AS (SELECT line_id, count(*) AS n FROM leaf GROUP BY 1) SELECT (SELECT count(*) FROM (SELECT DISTINCT level, bx, by FROM leaf)) AS leaves, (SELECT CAST(max(level) AS BIGINT) FROM leaf) AS height, CAST(sum(n) AS BIGINT) AS qedges, CAST(sum(n - 1) AS BIGINT) AS clones, max(n) AS most_blocks FROM per)"


@query("q_w1_quadtree_by_capacity", " UNION ALL ".join(map(_build_sql, CAPACITIES)))
def _(spark, d):
    return _all([_tagged(ledger.quad_build_cost(quad(spark, d, "vec", b)), capacity=b) for b in CAPACITIES])


@query("q_w1_clips_within_bound", "SELECT 0::BIGINT AS beyond")
def _(spark, d):
    """No line is cut into more than 4 pieces for each level of the tree."""
    index = quad(spark, d, "road", 8)
    height = index.blocks.agg(F.max("level").alias("height"))
    per = index.qedges.groupBy("line_id").agg(F.count("*").alias("n"))
    return per.join(F.broadcast(height)).agg(F.coalesce(F.sum((F.col("n") - 1 > 4 * F.col("height")).cast("long")), F.lit(0)).alias("beyond"))


_RT_TRIED = " UNION ALL ".join(f"SELECT CAST({f} AS DOUBLE) AS fill, 'rtree' AS structure, count(*) AS candidates FROM ({T.rt_prices(B.VEC, f)})" for f in FILLS)
_RP_TRIED = " UNION ALL ".join(f"SELECT CAST({f} AS DOUBLE) AS fill, 'rplus' AS structure, c AS candidates FROM ({T.rp_candidates(B.VEC, f)} SELECT count(*) AS c FROM cand)" for f in FILLS)


@query("q_w2_first_candidates", f"{_RT_TRIED} UNION ALL {_RP_TRIED}")
def _(spark, d):
    """The candidates that the first split of each build has, by least occupancy; at a capacity of all lines but one there is no further split."""
    vec = line_map(spark, d, "vec")
    capacity = max(1, vec.count() - 1)
    out = []
    for f in FILLS:
        for structure in ("rtree", "rplus"):
            log = ledger.split_log(vec, structure, capacity, f, "bounded")
            out.append(log.agg(F.max("candidates").alias("candidates")).select(F.lit(f).alias("fill"), F.lit(structure).alias("structure"), "candidates"))
    return _all(out)


@query("q_w2_rplus_by_occupancy")
def _(spark, d):
    return _all([_tagged(ledger.scans(ledger.split_log(line_map(spark, d, "vec"), "rplus", M, f), "rplus"), capacity=M, fill=f) for f in (0.25, 0.40, 0.495) for M in (10, 30, 50)])


@query("q_w3_scans")
def _(spark, d):
    """R-tree against R+-tree at 49.5 %: rounds, scans, candidates and clips of whole builds."""
    return _all([_tagged(ledger.scans(ledger.split_log(line_map(spark, d, "vec"), s, M, 0.495), s), structure=s, capacity=M) for M in (25, 35, 50) for s in ("rtree", "rplus")])


_CLOSED = "least(s.{c}1, s.{c}2) - {r} <= (l.b{c} + 1) * (16384 >> l.level) AND greatest(s.{c}1, s.{c}2) + {r} >= l.b{c} * (16384 >> l.level)"


def _quad_join_sql(b: int) -> str:
    one = " UNION ALL ".join(f"SELECT CAST({b} AS INTEGER) AS capacity, CAST({r} AS INTEGER) AS r, CAST(coalesce(sum(l.n), 0) AS BIGINT) AS candidate_pairs, count(*) AS leaf_visits FROM ({B.RAIL}) s JOIN bl l ON {_CLOSED.format(c='x', r=r)} AND {_CLOSED.format(c='y', r=r)}" for r in (0, 10, 50))
    return f"SELECT * FROM ({B.quadtree(B.VEC, b)}, bl AS (SELECT level, bx, by, count(*) AS n FROM leaf GROUP BY ALL) {one})"


@query("q_w5_quadtree_join", " UNION ALL ".join(map(_quad_join_sql, (8, 16, 32))))
def _(spark, d):
    """Line pairs sent and leaves visited, by capacity and radius."""
    rail = line_map(spark, d, "rail")
    return _all([_tagged(ledger.quad_join_cost(rail, quad(spark, d, "vec", b), r), capacity=b, r=r) for b in (8, 16, 32) for r in (0, 10, 50)])


@query("q_w6_rtree_join")
def _(spark, d):
    """Node pairs, leaf pairs and line pairs sent by the top-down join, by capacity and radius."""
    rows = [(M, r, *[float(v) for v in ledger.tree_join_cost(rtree(spark, d, "rail", M), rtree(spark, d, "vec", M), r).values()]) for M in (10, 25, 50) for r in (0, 50)]
    names = "node_pairs leaf_pairs bottom_up_tests candidate_pairs conflicts_max conflicts_mean avg_list_len same_leaf_pairs".split()
    return spark.createDataFrame(rows, "capacity int, r int, " + ", ".join(f"{n} double" for n in names))


def _packed(lines: str) -> str:
    return f"SELECT node, min(xlo) AS xlo, min(ylo) AS ylo, max(xhi) AS xhi, max(yhi) AS yhi FROM (SELECT *, (row_number() OVER (ORDER BY {T.morton('(xlo + xhi) // 2', '(ylo + yhi) // 2')}, id) - 1) // 10 AS node FROM ({T.boxes(lines)})) GROUP BY node"


_MEET = "s.xlo - {r} <= t.xhi AND t.xlo <= s.xhi + {r} AND s.ylo - {r} <= t.yhi AND t.ylo <= s.yhi + {r}"


@query("q_w7_node_phase", f"WITH s AS ({_packed(B.RAIL)}), t AS ({_packed(B.VEC)}) " + " UNION ALL ".join(f"SELECT CAST({r} AS INTEGER) AS r, (SELECT count(*) FROM s) * (SELECT count(*) FROM t) AS bottom_up_tests, count(*) AS leaf_pairs, count(*) AS top_down_pairs FROM s JOIN t ON {_MEET.format(r=r)}" for r in (0, 10, 50)))
def _(spark, d):
    """Both node phases end in the same leaf pairs; the simple one tests every pair of leaves."""
    s, t = (_once(spark, (d, "packed", m), lambda m=m: RT.build_rtree_packed(line_map(spark, d, m), 10)) for m in ("rail", "vec"))
    tests = s.leaves().count() * t.leaves().count()
    out = []
    for r in (0, 10, 50):
        up, down = J.node_pairs_bottom_up(s, t, r).agg(F.count("*").alias("leaf_pairs")), J.node_pairs_top_down(s, t, r)[0].agg(F.count("*").alias("top_down_pairs"))
        out.append(up.join(F.broadcast(down)).select(F.lit(r).alias("r"), F.lit(tests).cast("long").alias("bottom_up_tests"), "leaf_pairs", "top_down_pairs"))
    return _all(out)


def _marks(r: int) -> str:
    return f"SELECT count(DISTINCT target_id) FROM ({B.pairs(B.RAIL, B.VEC, r)})"


@query("q_w9_structures", " UNION ALL ".join(f"SELECT '{s}' AS structure, CAST({r} AS INTEGER) AS r, ({_marks(r)}) AS marks" for s in ("quadtree", "rtree", "rplus", "brute") for r in (0, 10, 50)))
def _(spark, d):
    """All structures at capacity 25 mark the same target lines."""
    s, t = line_map(spark, d, "rail"), line_map(spark, d, "vec")
    out = []
    for r in (0, 10, 50):
        trees = [(n, make(spark, d, "rail", 25), make(spark, d, "vec", 25)) for n, make in (("rtree", rtree), ("rplus", rplus))]
        found = {"quadtree": J.quad_ascend_pairs(quad(spark, d, "rail", 25), quad(spark, d, "vec", 25), r), "brute": J.brute_pairs(s, t, r)}
        found |= {n: J.tree_pairs(a, b, J.node_pairs_top_down(a, b, r)[0], r) for n, a, b in trees}
        out += [p.agg(F.count_distinct("target_id").alias("marks")).select(F.lit(n).alias("structure"), F.lit(r).alias("r"), "marks") for n, p in found.items()]
    return _all(out)


@query("q_w9_leaf_ratio")
def _(spark, d):
    """Leaves of the R+-tree for each leaf of the R-tree, at capacity 25."""
    n = {name: make(spark, d, "vec", 25).leaves().count() for name, make in (("rtree", rtree), ("rplus", rplus))}
    return spark.createDataFrame([(n["rtree"], n["rplus"], round(n["rplus"] / max(1, n["rtree"]), 4))], "rtree_leaves long, rplus_leaves long, ratio double")


@query("q_w10_brute_force", " UNION ALL ".join(f"SELECT CAST({r} AS INTEGER) AS r, (SELECT count(*) FROM ({B.RAIL})) * (SELECT count(*) FROM ({B.ROAD})) AS tests, (SELECT count(DISTINCT target_id) FROM ({B.pairs(B.RAIL, B.ROAD, r)})) AS marks" for r in RADII))
def _(spark, d):
    """The number of tests does not depend on the radius; the number of marks does."""
    s, t = line_map(spark, d, "rail"), line_map(spark, d, "road")
    tests = s.count() * t.count()
    return _all([J.brute_pairs(s, t, r).agg(F.count_distinct("target_id").alias("marks")).select(F.lit(r).alias("r"), F.lit(tests).cast("long").alias("tests"), "marks") for r in RADII])


_ERR, _BUY = f"(SELECT * FROM ({B.TRAIL}) WHERE theme = 'error')", f"(SELECT * FROM ({B.TRAIL}) WHERE theme = 'purchase')"


@query("q_w11_single_map", " UNION ALL ".join(f"SELECT CAST({r} AS INTEGER) AS r, count(*) AS pairs FROM ({B.pairs(_ERR, _BUY, r)})" for r in (0, 5, 10)))
def _(spark, d):
    m = line_map(spark, d, "trail")
    return _all([J.distance_join_single(m, F.col("theme") == "error", F.col("theme") == "purchase", r, b=64).agg(F.count("*").alias("pairs")).select(F.lit(r).alias("r"), "pairs") for r in (0, 5, 10)])


@query("q_w12_flat", f"SELECT CAST(4 * (SELECT count(*) FROM ({B.PARCEL})) AS BIGINT) AS broadcasts, faces FROM ({T.face_table(B.PARCEL)} SELECT count(*) AS faces FROM tab)")
def _(spark, d):
    """The index-free method tells two endpoints and two names of every line to all lines."""
    m = line_map(spark, d, "parcel")
    found = P.faces(m, P.polygonize_flat(m)).agg(F.count("*").alias("faces"))
    return found.select(F.lit(4 * m.count()).cast("long").alias("broadcasts"), "faces")
