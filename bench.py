"""Headline timings: prints one JSON line. BENCH_SF_DIR (default sf0.1) and BENCH_CPUS choose the tables and the cores."""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import SparkSession  # noqa: E402


def main() -> None:
    folder, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1").rstrip("/"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("segspark-bench")
        .config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from segspark.operators import distance_join as J
    from segspark.operators import polygons as P
    from segspark.operators import quadtree as Q
    from segspark.operators import rplus as RP
    from segspark.operators import rtree as RT
    from segspark.plans.catalog import line_map

    times: dict[str, float] = {}

    def timed(name: str, work):
        began = time.perf_counter()
        out = work()
        times[name] = round(time.perf_counter() - began, 3)
        print(name, times[name], file=sys.stderr, flush=True)
        return out

    small = os.path.join(os.path.dirname(folder), "sf0.01")  # 45 831 roads and 302 rails: the size of the published maps
    road, rail = line_map(spark, small, "road"), line_map(spark, small, "rail")
    road.count(), rail.count(), J.brute_pairs(rail, road.limit(1000), 0).count()
    quad = timed("build_quadtree_b16", lambda: Q.build_quadtree(road, 16))
    tree = timed("build_rtree_M25", lambda: RT.build_rtree(road, 25))
    rail_tree = RT.build_rtree(rail, 25)
    for r in (0, 50):
        timed(f"join_brute_r{r}", lambda r=r: J.brute_pairs(rail, road, r).select("target_id").distinct().count())
        timed(f"join_quad_leaf_r{r}", lambda r=r: J.quad_leaf_pairs(rail, quad, r).select("target_id").distinct().count())
        pairs = J.node_pairs_top_down(rail_tree, tree, r)[0]
        timed(f"join_rtree_top_r{r}", lambda r=r, pairs=pairs: J.tree_pairs(rail_tree, tree, pairs, r).select("target_id").distinct().count())
    rail_quad = Q.build_quadtree(rail, 16)
    timed("join_quad_ascend_r10", lambda: J.quad_ascend_pairs(rail_quad, quad, 10).select("target_id").distinct().count())
    rplus = timed("build_rplus_M50", lambda: RP.build_rplus(road, 50, 0.495))
    rail_rplus = RP.build_rplus(rail, 50, 0.495)
    timed("join_rplus_top_r10", lambda: J.tree_pairs(rail_rplus, rplus, J.node_pairs_top_down(rail_rplus, rplus, 10)[0], 10).select("target_id").distinct().count())
    parcel = line_map(spark, small, "parcel")
    for name, index in (("quadtree", Q.build_quadtree(parcel, 25)), ("rtree", RT.build_rtree(parcel, 25))):
        timed(f"polygonize_{name}_small", lambda index=index: P.polygonize_over(index).count())
    timed("polygonize_parcel", lambda: P.polygonize(line_map(spark, folder, "parcel")).count())
    big, few = line_map(spark, folder, "road"), line_map(spark, folder, "rail")
    index = timed("build_quadtree_b16_big", lambda: Q.build_quadtree(big, 16))
    timed("join_quad_leaf_r10_big", lambda: J.quad_leaf_pairs(few, index, 10).select("target_id").distinct().count())
    print(json.dumps({"metric": "total_seconds", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": os.path.basename(folder)}))
    spark.stop()


if __name__ == "__main__":
    main()
