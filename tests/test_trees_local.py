"""Trees built by rounds over the table equal those finished in one task; every R+-tree tiles the grid and loses no line."""

import os
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from segspark.operators import local as L
from segspark.operators import merging as M
from segspark.operators import polygons as P
from segspark.operators import rplus as RP
from segspark.operators import rtree as RT
from segspark.operators.quadtree import build_quadtree
from segspark.plans.scratch import stored


def some_lines(spark, n, seed, reach=600):
    rng = random.Random(seed)
    rows = []
    for i in range(n):
        x, y = rng.randrange(16385), rng.randrange(16385)
        rows.append((i, x, y, min(16384, max(0, x + rng.randint(-reach, reach))), min(16384, max(0, y + rng.randint(-reach, reach)) + (1 if y < 8000 else -1))))
    rows = [r for r in rows if r[1:3] != r[3:5]]
    return spark.createDataFrame(rows, "line_id long, x1 long, y1 long, x2 long, y2 long").cache()


def lattice(spark, k, drop=0.2, seed=3):
    """A planar map: edges of a k by k lattice with diagonals, some left out."""
    rng, step, rows = random.Random(seed), 16384 // k, []
    at = {(i, j): (i * step + rng.randrange(step // 3), j * step + rng.randrange(step // 3)) for i in range(k) for j in range(k)}
    for i in range(k):
        for j in range(k):
            for a, b in ((1, 0), (0, 1), (1, 1)):
                if (i + a, j + b) in at and rng.random() > drop:
                    rows.append((len(rows), *at[i, j], *at[i + a, j + b]))
    return spark.createDataFrame(rows, "line_id long, x1 long, y1 long, x2 long, y2 long").cache()


def test_rtree_rounds_equal_local_finish(spark):
    m = some_lines(spark, 120, 1)
    groups = lambda local: {frozenset(r["ids"]) for r in RT.split_until_small(RT.boxed(m), 10, 0.3, "perimeter", local).groupBy("node").agg(F.collect_list("id").alias("ids")).collect()}
    assert groups(40) == groups(10**6)


@pytest.mark.parametrize("metric", RT.METRICS)
def test_a_round_finds_the_cheapest_split(spark, metric):
    # Few coordinates, so that many rows begin at one and the cheapest split lies inside such a group.
    rng = random.Random(9)
    for grid, n in ((6, 90), (60, 90)):
        lines = [(i, *[rng.randrange(grid) for _ in range(4)]) for i in range(n)]
        m = spark.createDataFrame([x for x in lines if x[1:3] != x[3:5]], "line_id long, x1 long, y1 long, x2 long, y2 long")
        rows = RT.boxed(m).withColumn("node", 1 + F.col("id") % 2)
        held = rows.orderBy("id").toPandas()
        want = {}
        for node, own in held.groupby("node"):
            want |= dict(zip(own["id"], L.rtree_paths(own["id"].to_numpy(), own[RT.BOX].to_numpy(), node, len(own) - 1, 0.3, metric)))
        made = RT._one_round(rows, 0.3, metric)
        assert {r["id"]: r["node"] for r in made.collect()} == want


def test_rtree_build_keeps_no_round(spark, monkeypatch):
    made = []
    monkeypatch.setattr(RT, "stored", lambda df, tag: (made.append((tag, stored(df, tag))), made[-1][1])[1])
    monkeypatch.setattr(RT.split_until_small, "__defaults__", (20, None))
    m = some_lines(spark, 90, 8)
    index = RT.build_rtree(m, 8)
    left = {tag for tag, df in made if os.path.exists(df.scratch_path.removeprefix("file:"))}
    assert "split1" in {tag for tag, _ in made} and not {x for x in left if x.startswith(("split", "boxed"))} - {"split0"} and "entries" in left
    assert set(RT.rtree_faults(index, 8, 0.3).first().asDict().values()) == {0} and index.entries.count() == m.count()


def test_rplus_rounds_equal_local_finish(spark):
    m = some_lines(spark, 70, 2, 300)
    box = lambda t: {(r["line_id"], r["xlo"], r["ylo"], r["xhi"], r["yhi"], r["rx0"], r["ry0"], r["rx1"], r["ry1"]) for r in t.collect()}
    assert box(RP.split_leaves(m, 8, 0.4, "bounded", 16, 30)[0]) == box(RP.split_leaves(m, 8, 0.4, "exhaustive", 16)[0])


@pytest.mark.parametrize("local", [20, 10**6])
def test_rplus_upward_and_downward_splits(spark, local):
    m = some_lines(spark, 60, 4, 500)
    index = RP.build_rplus(m, 5, 0.45, "bounded", local_rows=local)
    faults = RP.rplus_faults(index, m, 5).first().asDict()
    assert faults == {"overlapping": 0, "not_tiled": 0, "outside": 0, "over_full": 0, "lost_lines": 0} and index.height >= 2


def test_spokes_that_no_cut_divides_stay_over_full(spark):
    rows = [(i, 5000, 5000, 5000 + 40 * dx, 5000 + 40 * dy) for i, (dx, dy) in enumerate((a, b) for a in (-7, -5, -3, 3, 5, 7) for b in (-9, -4, -2, 2, 4, 9))]
    m = spark.createDataFrame(rows, "line_id long, x1 long, y1 long, x2 long, y2 long")
    index = RP.build_rplus(m, 8, 0.4, "exhaustive")
    assert sorted(r["n"] for r in index.leaves().where("n > 8").collect()) == [9, 9, 9, 9] and RP.rplus_faults(index, m, 8).first()["lost_lines"] == 0


def test_faults_are_seen(spark):
    m = some_lines(spark, 60, 4, 200)
    index = RP.build_rplus(m, 10)
    holes = RT.TreeIndex(index.entries.where("line_id <> 7"), index.nodes.where("level > 0 or rx0 > 0"), index.height, 0)
    f = RP.rplus_faults(holes, m, 10).first()
    assert f["lost_lines"] == 1 and f["not_tiled"] == 1


def test_merging_over_all_indexes(spark, monkeypatch):
    m = lattice(spark, 9)
    want = {tuple(r) for r in P.polygonize(m).select("line_id", "left_id", "right_id").collect()}
    for index in (build_quadtree(m, 6), RT.build_rtree(m, 8), RP.build_rplus(m, 8)):
        merging = P.merging_over(index)
        assert {tuple(r) for r in merging.assignment().collect()} == want
        cost = {r["depth"]: r for r in M.merge_costs(merging).collect()}
        assert sum(r["links"] for r in cost.values()) == 2 * m.count() and cost[0]["nodes"] == 1
    assert {tuple(r) for r in P.polygonize_flat(m).select("line_id", "left_id", "right_id").collect()} == want
    monkeypatch.setattr(M, "LARGE_NODE", 4)
    assert {tuple(r) for r in P.polygonize_over(build_quadtree(m, 12)).collect()} == want


def test_composed_chains(spark):
    local = spark.createDataFrame([(1, 9, 7), (2, 5, 8), (3, 7, 7)], "line_id long, left_id long, right_id long")
    renames = spark.createDataFrame([(7, 5, 3), (5, 2, 1), (9, 7, 2), (8, 6, 0)], "old long, new long, depth int")
    assert {tuple(r) for r in M.compose(local, renames).collect()} == {(1, 2, 2), (2, 2, 6), (3, 2, 2)}


def test_straddled_parts_equal_every_piece_at_every_cut(monkeypatch):
    rng = np.random.default_rng(5)
    for grid in (40, 16384):
        seg = rng.integers(0, grid, (150, 4))
        box = np.hstack((np.minimum(seg[:, :2], seg[:, 2:]), np.maximum(seg[:, :2], seg[:, 2:])))
        for axis, at in ((1, grid // 3), (0, grid // 2)):  # pieces whose boxes were cut before
            (i, a), (j, b) = L.part(seg, box, axis, at)
            seg, box = np.concatenate((seg[i], seg[j])), np.concatenate((a, b))
        for axis in (0, 1):
            cuts = np.unique(box[:, axis])
            want, clips = np.tile(np.array(L.NO_ENDS), (len(cuts), 1)), []
            for k, at in enumerate(cuts):
                rows = np.nonzero((box[:, axis] < at) & (box[:, axis + 2] > at))[0]
                clips.append(len(rows))
                if len(rows):
                    a, b = L.cut_pieces(seg[rows], box[rows], axis, int(at))
                    want[k] = [f(axis=0)[i] for x in (a, b) for i, f in enumerate((x.min, x.min, x.max, x.max))]
            for pairs, widths in ((1 << 19, L.BLOCK_CUTS), (30, (9, 3)), (30, ())):
                monkeypatch.setattr(L, "PAIRS", pairs)
                ends, n = L.straddled(seg, box, axis, cuts, widths)
                assert (ends == want).all() and n.tolist() == clips


def test_pricing_meets_no_piece_with_a_cut_in_a_join(spark):
    rows = RT.boxed(some_lines(spark, 200, 6, 9000)).withColumn("node", F.lit(1).cast("long"))
    cuts = RP.candidates(rows, 0.4).select("node", "axis", "cut")
    made = RP._straddling(rows, cuts)
    assert "Join" not in made._jdf.queryExecution().analyzed().toString()
    assert made.agg(F.max("clips")).first()[0] > 20


def test_growing_by_regions_equals_growing_with_pieces():
    """The same levels and the same pieces in every leaf, whether pieces are carried along or cut afterwards."""
    rng = np.random.default_rng(7)
    seg = rng.integers(0, 16384, (300, 4))
    box = np.hstack((np.minimum(seg[:, :2], seg[:, 2:]), np.maximum(seg[:, :2], seg[:, 2:])))
    held = list(L.rplus_leaves(seg, box, (0, 0, 16384, 16384), 20, 0.4, 0.4, "quantile", 16))
    made, height, downward = L.grow([{"ids": [i + 1], "region": tuple(r), "seg": seg[rows], "box": own, "line": rows} for i, (rows, own, r) in enumerate(held)], 4, 0.4)
    ids, region, first, cuts = L.grow_regions(np.array([r for _, _, r in held], np.int64), 4, 0.4)
    assert ids.shape[1] == height + 1 >= 3 and downward and len(region) == len(made)
    groups = lambda leaves, k: {frozenset(x for x, i in leaves if i[k] == j) for j in {i[k] for _, i in leaves}}
    for k in range(height + 1):
        assert groups([(tuple(map(int, x["region"])), x["ids"]) for x in made], k) == groups(list(zip(map(tuple, region.tolist()), ids.tolist())), k)
    want = {(*map(int, x["region"]), i, *b) for x in made for i, b in zip(x["line"].tolist(), x["box"].tolist())}
    got = set()
    for r, f, c in zip(region.tolist(), first.tolist(), cuts):
        rows, own, _ = held[f]
        b, left = L.cut_along(seg[rows], own, [c] * len(rows))
        got |= {(*r, i, *x) for i, x in zip(rows[left].tolist(), b[left].tolist())}
    assert got == want
