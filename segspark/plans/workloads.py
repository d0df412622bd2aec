"""The published experiments on the given tables: each function fills a ledger with wall-clock times and deterministic counters. W7, the node phases,
is measured within W6 and W8.

    python -m segspark.plans.workloads W5 /root/testdata/sf0.01
"""

from __future__ import annotations

import json
import sys

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import distance_join as J
from ..operators import merging as M
from ..operators import polygons as P
from ..operators.quadtree import build_quadtree
from ..operators.rplus import build_rplus
from ..operators.rtree import build_rtree
from . import ledger as C
from .catalog import line_map

RADII = (0, 5, 10, 20, 30, 40, 50)
CAPACITIES = tuple(range(5, 51, 5))
FILLS = (0.25, 0.30, 0.35, 0.40, 0.45, 0.495, 0.50)


def _build(row: dict, structure: str, lines: DataFrame, capacity: int, fill: float, search: str = "bounded"):
    if structure == "quadtree":
        index = build_quadtree(lines, capacity)
        row |= {"leaves": index.blocks.count(), "rounds": index.rounds}
        return index
    index = build_rtree(lines, capacity, fill) if structure == "rtree" else build_rplus(lines, capacity, fill, search=search)
    row |= {"leaves": index.leaves().count(), "height": index.height}
    return index


def _per_line(row: dict, n: int) -> None:
    row |= {"lines": n, "us_per_line": round(1e6 * row["seconds"] / max(1, n), 1)}


def w1_build(spark, d, out: C.CostLedger, capacities=CAPACITIES, table: str = "road") -> None:
    """Build time by structure and capacity; R+-trees at 49.5 % from capacity 25 on."""
    lines = line_map(spark, d, table)
    n = lines.count()
    for capacity in capacities:
        for structure, fill in (("quadtree", 0), ("rtree", 0.30), ("rplus", 0.495)):
            if structure != "rplus" or capacity >= 25:
                with out.run(workload="W1", structure=structure, capacity=capacity, fill=fill) as row:
                    index = _build(row, structure, lines, capacity, fill)
                _per_line(row, n)
                row["clips"] = (index.qedges if structure == "quadtree" else index.entries).count() - n


def w2_occupancy(spark, d, out: C.CostLedger, capacities=(10, 30, 50), fills=(0.25, 0.40, 0.50), table: str = "rail") -> None:
    """R+-tree builds of a small map by capacity and least occupancy, with all candidates that were tried."""
    lines = line_map(spark, d, table)
    for fill in fills:
        for capacity in capacities:
            with out.run(workload="W2", structure="rplus", capacity=capacity, fill=fill) as row:
                _build(row, "rplus", lines, capacity, fill, "exhaustive")
            row |= C.scans(C.split_log(lines, "rplus", capacity, fill), "rplus").first().asDict()


def w3_table(spark, d, out: C.CostLedger, capacities=(25, 30, 35, 40, 45, 50), table: str = "road") -> None:
    """R-tree against R+-tree at 49.5 %: time, scans and clips."""
    lines = line_map(spark, d, table)
    for capacity in capacities:
        for structure in ("rtree", "rplus"):
            with out.run(workload="W3", structure=structure, capacity=capacity, fill=0.495) as row:
                _build(row, structure, lines, capacity, 0.495, "exhaustive")
            row |= C.scans(C.split_log(lines, structure, capacity, 0.495), structure).first().asDict()


def w4_polygonize(spark, d, out: C.CostLedger, capacities=(5, 25, 50)) -> None:
    """Polygonization over the three structures; rows, links and updates of the merges are counted."""
    m = line_map(spark, d, "parcel")
    for capacity in capacities:
        for structure in ("quadtree", "rtree", "rplus"):
            index = _build({}, structure, m, capacity, 0.30 if structure == "rtree" else 0.495)
            with out.run(workload="W4", structure=structure, capacity=capacity) as row:
                merging = P.merging_over(index)
                merging.assignment().count()
            cost = [r for r in M.merge_costs(merging).collect() if r["depth"] >= 0]
            row |= {"merge_rounds": len(cost), "fanin": max(r["fanin"] for r in cost), "merge_rows": sum(r["rows"] for r in cost), "links": sum(r["links"] for r in cost), "updates": sum(r["updates"] for r in cost)}


def w5_quad_join(spark, d, out: C.CostLedger, capacities=tuple(range(8, 33, 2)), radii=RADII) -> None:
    rail, road = line_map(spark, d, "rail"), line_map(spark, d, "road")
    for b in capacities:
        s, t = build_quadtree(rail, b), build_quadtree(road, b)
        for r in radii:
            with out.run(workload="W5", structure="quadtree", capacity=b, r=r, strategy="quad_leaf") as row:
                row["marks"] = J.quad_leaf_pairs(rail, t, r).select("target_id").distinct().count()
            out.runs[-1] |= C.quad_join_cost(rail, t, r).first().asDict()
            with out.run(workload="W5", structure="quadtree", capacity=b, r=r, strategy="quad_ascend") as row:
                row["marks"] = J.quad_ascend_pairs(s, t, r).select("target_id").distinct().count()


def _tree_join(spark, d, out, name, structure, capacities, radii, fill) -> None:
    """The join, and the share of its node phase, top-down against bottom-up."""
    rail, road = line_map(spark, d, "rail"), line_map(spark, d, "road")
    for capacity in capacities:
        s, t = (_build({}, structure, m, capacity, fill) for m in (rail, road))
        for r in radii:
            nodes = {}
            for how, phase in (("top_down", lambda: J.node_pairs_top_down(s, t, r)[0]), ("bottom_up", lambda: J.node_pairs_bottom_up(s, t, r))):
                with out.run(workload=name, structure=structure, capacity=capacity, r=r, phase=how) as row:
                    row["leaf_pairs"] = phase().count()
                nodes[how] = row["seconds"]
            with out.run(workload=name, structure=structure, capacity=capacity, r=r, phase="whole") as row:
                row["marks"] = J.tree_pairs(s, t, J.node_pairs_top_down(s, t, r)[0], r).select("target_id").distinct().count()
            row |= {"node_share": round(nodes["top_down"] / row["seconds"], 3), "bottom_up_extra": round(nodes["bottom_up"] / nodes["top_down"] - 1, 3)}
            row |= C.tree_join_cost(s, t, r)


def w6_rtree_join(spark, d, out: C.CostLedger, capacities=(10, 25, 50), radii=(0, 10, 50)) -> None:
    _tree_join(spark, d, out, "W6", "rtree", capacities, radii, 0.30)


def w8_rplus_join(spark, d, out: C.CostLedger, capacities=(25, 35, 50), radii=(0, 10, 50)) -> None:
    _tree_join(spark, d, out, "W8", "rplus", capacities, radii, 0.495)


def w9_table(spark, d, out: C.CostLedger, radii=RADII) -> None:
    """The three structures at capacity 25."""
    w5_quad_join(spark, d, out, (25,), radii)
    w6_rtree_join(spark, d, out, (25,), radii)
    w8_rplus_join(spark, d, out, (25,), radii)


def w10_brute(spark, d, out: C.CostLedger, radii=RADII) -> None:
    rail, road = line_map(spark, d, "rail"), line_map(spark, d, "road")
    for r in radii:
        with out.run(workload="W10", strategy="brute", r=r, tests=rail.count() * road.count()) as row:
            row["marks"] = J.brute_pairs(rail, road, r).select("target_id").distinct().count()


def w11_single_map(spark, d, out: C.CostLedger, radii=(0, 5, 10)) -> None:
    m = line_map(spark, d, "trail")
    for r in radii:
        with out.run(workload="W11", r=r) as row:
            row["pairs"] = J.distance_join_single(m, F.col("theme") == "error", F.col("theme") == "purchase", r, b=64).count()


def w12_flat(spark, d, out: C.CostLedger) -> None:
    m = line_map(spark, d, "parcel")
    with out.run(workload="W12", broadcasts=4 * m.count()) as row:
        row["lines"] = P.polygonize_flat(m).count()


WORKLOADS = {"W1": w1_build, "W2": w2_occupancy, "W3": w3_table, "W4": w4_polygonize, "W5": w5_quad_join, "W6": w6_rtree_join, "W8": w8_rplus_join, "W9": w9_table, "W10": w10_brute, "W11": w11_single_map, "W12": w12_flat}


def main(name: str, folder: str) -> None:
    spark = SparkSession.builder.master("local[*]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    for one in WORKLOADS if name == "all" else name.split(","):
        out = C.CostLedger()
        WORKLOADS[one](spark, folder, out)
        for row in out.runs:
            print(json.dumps(row), flush=True)


if __name__ == "__main__":
    main(*sys.argv[1:3])
