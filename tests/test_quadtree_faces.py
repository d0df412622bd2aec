"""Bucket quadtree shapes, edge cases, and faces by every method."""

import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from segspark.operators import polygons as P
from segspark.operators import quadtree as Q
from segspark.operators import local
from segspark.operators.local import grid_counts, in_blocks, quad_counts
from segspark.operators import rtree as RT
from segspark.operators import scans as S
from segspark.operators import winged as W
from segspark.plans.catalog import line_map

SF = "/root/testdata/sf0.001"
SCHEMA = "line_id long, x1 long, y1 long, x2 long, y2 long"


def shape(index):
    return index.blocks.count(), index.qedges.count(), index.blocks.agg(F.max("level")).first()[0]


@pytest.mark.parametrize("b, want", [(16, (819, 6274, 7)), (32, (364, 5414, 6))])
def test_documented_shapes(spark, b, want):
    assert shape(Q.build_quadtree(line_map(spark, SF, "road"), b)) == want


def test_variants_build_the_same_tree(spark):
    rail = line_map(spark, SF, "rail")
    base = {tuple(r) for r in Q.build_quadtree(rail, 4).qedges.select("line_id", "level", "bx", "by").collect()}
    for how in ({"step": 1, "local_rows": 0}, {"step": 4, "local_rows": 0}, {"split": "two_stage", "step": 1, "local_rows": 0}, {"local_rows": 10}, {"step": 1, "local_rows": 6}):
        assert {tuple(r) for r in Q.build_quadtree(rail, 4, **how).qedges.select("line_id", "level", "bx", "by").collect()} == base


def test_leaves_tile_the_grid(spark):
    index = Q.build_quadtree(line_map(spark, SF, "rail"), 4)
    every = index.blocks.select("level").unionAll(Q.empty_leaves(index).select("level"))
    assert sum(4.0 ** -r[0] for r in every.collect()) == 1


def test_edge_maps(spark):
    assert Q.build_quadtree(spark.createDataFrame([], SCHEMA), 2).blocks.count() == 0
    assert shape(Q.build_quadtree(spark.createDataFrame([(1, 0, 0, 5, 5)], SCHEMA), 2)) == (1, 1, 0)
    star = spark.createDataFrame([(i, 100, 100, 100 + 7 * i, 90 + i * i) for i in range(1, 8)], SCHEMA)
    index = Q.build_quadtree(star, 2)
    over = index.blocks.where("overflow")
    assert over.where("level < 14").count() == 0 and index.qedges.select("line_id").distinct().count() == 7


def test_faces_by_every_method(spark):
    m = line_map(spark, SF, "parcel")
    truth = {tuple(r) for r in P.polygonize(m).collect()}
    ids = {i for r in truth for i in r[1:]}
    assert len(ids) == 90
    for found in (P.polygonize_over(Q.build_quadtree(m, 8)), P.polygonize_flat(m), P.polygonize_over(RT.build_rtree(m, 25))):
        assert {tuple(r) for r in found.select("line_id", "left_id", "right_id").collect()} == truth
    table = P.faces(m, P.polygonize(m))
    row = table.agg(F.sum("area2"), F.sum((F.col("area2") > 0).cast("int")), F.sum((F.col("area2") < 0).cast("int")), F.max("n_sides")).first()
    assert tuple(row) == (0, 87, 1, 207)
    edges, vertices = m.count(), W.vertex_degree(m).count()
    assert 90 == edges - vertices + 2 * table.where("is_outer").count()


def test_island_in_a_square(spark):
    square = [(1, 10, 10, 90, 10), (2, 90, 10, 90, 90), (3, 90, 90, 10, 90), (4, 10, 90, 10, 10)]
    island = [(5, 40, 40, 60, 40), (6, 60, 40, 50, 60), (7, 50, 60, 40, 40)]
    m = spark.createDataFrame([*square, *island, (8, 10, 10, 20, 20)], SCHEMA)
    table = {r["face_id"]: r["area2"] for r in P.faces(m, P.polygonize(m)).collect()}
    assert sorted(table.values()) == [-12800, -400, 400, 12800]
    assert [r[0] for r in P.dangling(P.polygonize(m)).collect()] == [8]


def test_overlaps_are_reported(spark):
    m = spark.createDataFrame([(1, 0, 0, 10, 10), (2, 0, 0, 5, 5)], SCHEMA)
    assert P.validate_planar(m).count() == 1


def test_global_scan_equals_window(spark):
    rows = line_map(spark, SF, "rail")
    total, out = 0, {}
    for r in rows.orderBy("line_id").collect():
        out[r["line_id"]] = total
        total += r["x1"]
    got = {r["line_id"]: r["scan"] for r in S.global_scan(rows, "x1", "sum", ["line_id"], inclusive=False).collect()}
    assert got == out


def test_blocks_are_counted_without_an_index(spark):
    """The same leaves and counts as of the built tree, for blocks that fit in a task, that are split in parts there, or that a coarse level leaves whole."""
    lines = line_map(spark, SF, "rail")
    want = {tuple(r) for r in Q.build_quadtree(lines, 4).blocks.select("level", "bx", "by", "n", "overflow").collect()}
    for local_rows in (16, 10**6):
        blocks, n = Q.count_blocks(lines, 4, local_rows=local_rows)
        assert n == lines.count() and sorted(tuple(r) for r in blocks.select("level", "bx", "by", "n", "overflow").collect()) == sorted(want)
    seg = np.array([list(r)[1:5] for r in lines.select("line_id", "x1", "y1", "x2", "y2").collect()], np.int64)
    assert {(*r, r[3] > 4) for r in map(tuple, quad_counts(seg, 0, 0, 0, 4, 14, 8).tolist())} == want
    assert Q.block_stats(blocks, n).first().asDict() == Q.quad_stats(Q.build_quadtree(lines, 4)).first().asDict()


def test_grids_count_what_lies_in_blocks(monkeypatch):
    """Counts by runs of blocks equal the test of every line with every block, on borders, corners and beyond the grid; crowded blocks have the leaves that splitting finds."""
    rng = np.random.default_rng(4)
    near = rng.integers(0, 16, (150, 4)) * 1024 + rng.integers(-1, 2, (150, 4))
    seg = np.concatenate((near, rng.integers(-300, 16700, (150, 4)), np.repeat(rng.integers(0, 16384, (30, 2)), 2, axis=0).reshape(30, 4), [[5, 5, 5, 5], [0, 2048, 9000, 2048], [4096, 0, 4096, 16384]]))
    for k in (0, 4, 9):
        seg[10 * k : 10 * k + 5, 2] = seg[10 * k : 10 * k + 5, 0]
        seg[10 * k + 5 : 10 * k + 10, 3] = seg[10 * k + 5 : 10 * k + 10, 1]
    for level, bx, by, steps in ((0, 0, 0, 4), (2, 1, 3, 3), (13, 4096, 2048, 1)):
        got = grid_counts(seg, level, bx, by, steps)
        for i, j in np.ndindex(got.shape):
            assert got[i, j] == in_blocks(seg, level + steps, np.full(len(seg), (bx << steps) + i), np.full(len(seg), (by << steps) + j)).sum()
    crowd = rng.integers(0, 128, (600, 4)) + 3 * 128
    crowd = crowd[(crowd[:, :2] != crowd[:, 2:]).any(axis=1)]
    made = []
    for cells in (0, 64):
        monkeypatch.setattr(local, "LINE_CELLS", cells)
        made.append(sorted(map(tuple, quad_counts(crowd, 7, 3, 3, 5, 14, 300).tolist())))
    assert made[0] == made[1] and len(made[0]) > 1000


def test_crowded_blocks_are_not_split_one_by_one():
    """Blocks that outgrow the limit of a pass were split one after the other, each by passes of its own."""
    rng = np.random.default_rng(6)
    at = rng.integers(0, 256, (12000, 2))
    seg = np.hstack((at, np.clip(at + rng.integers(-100, 101, (12000, 2)), 0, 256)))
    began = time.process_time()
    made = quad_counts(seg, 6, 0, 0, 8, 14, 400_000)
    assert time.process_time() - began < 2 and made[:, 3].sum() > 12000
