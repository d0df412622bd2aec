"""Every strategy against brute force and against the counts that the fixtures document."""

import random

import pytest
from pyspark.sql import functions as F

from segspark.operators import distance_join as J
from segspark.operators import quadtree as Q
from segspark.operators import rplus as RP
from segspark.operators import rtree as RT
from segspark.plans.catalog import line_map
from segspark.sources import maps as MP

SF = "/root/testdata/sf0.001"
SCHEMA = "line_id long, x1 long, y1 long, x2 long, y2 long"


def pairs(df):
    return {tuple(r) for r in df.select("source_id", "target_id").collect()}


@pytest.fixture(scope="module")
def maps(spark):
    return line_map(spark, SF, "rail"), line_map(spark, SF, "road")


def test_road_checksum(maps):
    total = maps[1].agg(F.sum(3 * F.col("x1") + 5 * F.col("y1") + 7 * F.col("x2") + 11 * F.col("y2"))).first()[0]
    assert total == 984291334


@pytest.mark.parametrize("r, n, marks", [(0, 17, 16), (10, 24, 21), (50, 78, 54)])
def test_strategies_agree(maps, r, n, marks):
    rail, road = maps
    truth = pairs(J.brute_pairs(rail, road, r))
    assert (len(truth), len({t for _, t in truth})) == (n, marks)
    index, source = Q.build_quadtree(road, 16), Q.build_quadtree(rail, 16)
    assert pairs(J.quad_leaf_pairs(rail, index, r)) == truth
    assert pairs(J.quad_retire_pairs(rail, index, r)) == truth
    assert pairs(J.quad_ascend_pairs(source, index, r)) == truth


def test_lattice_on_block_borders(spark):
    random.seed(3)
    rows = []
    for i in range(60):
        x, y = random.randrange(16) * 1024, random.randrange(16) * 1024
        dx, dy = random.choice([(1024, 0), (0, 1024), (1024, 1024), (2048, 1024)])
        rows.append((i, x, y, min(16383, x + dx), min(16383, y + dy)))
    rows = [r for r in rows if r[1:3] != r[3:5]]
    a, b = spark.createDataFrame(rows[:25], SCHEMA), spark.createDataFrame(rows[25:], SCHEMA)
    qa, qb = Q.build_quadtree(a, 2), Q.build_quadtree(b, 2)
    for r in (0, 1, 1024):
        truth = pairs(J.brute_pairs(a, b, r))
        assert truth == pairs(J.quad_leaf_pairs(a, qb, r)) == pairs(J.quad_retire_pairs(a, qb, r)) == pairs(J.quad_ascend_pairs(qa, qb, r))


def test_trees_agree_and_are_valid(maps):
    rail, road = maps
    truth = pairs(J.brute_pairs(rail, road, 10))
    s, t = RT.build_rtree(rail, 25), RT.build_rtree(road, 25)
    assert t.leaves().count() == 263
    assert set(RT.rtree_faults(t, 25, 0.3).first().asDict().values()) == {0}
    down, up = J.node_pairs_top_down(s, t, 10)[0], J.node_pairs_bottom_up(s, t, 10)
    assert {tuple(r) for r in down.collect()} == {tuple(r) for r in up.collect()}
    assert pairs(J.tree_pairs(s, t, down, 10)) == truth


def test_bottom_up_join_refuses_no_size(maps, monkeypatch):
    rail, road = maps
    s, t = RT.build_rtree(rail, 5), RT.build_rtree(road, 5)
    p, q = RP.build_rplus(rail, 8, 0.3, "quantile"), RP.build_rplus(road, 8, 0.3, "quantile")
    monkeypatch.setattr(J, "LEAVES_A_ROW", 2)
    for r in (0, 10):
        truth = [tuple(x) for x in sorted(J.brute_pairs(rail, road, r).collect())]
        up = J.node_pairs_bottom_up(s, t, r, limit=1)
        assert sorted(up.collect()) == sorted(J.node_pairs_bottom_up(s, t, r).collect())
        assert [tuple(x) for x in sorted(J.tree_pairs(s, t, up, r).collect())] == truth == [tuple(x) for x in sorted(J.tree_pairs(s, t, up, r, broadcast=0).collect())]
        up = J.node_pairs_bottom_up(p, q, r, limit=1)
        assert [tuple(x) for x in sorted(J.tree_pairs(p, q, up, r).collect())] == truth


def test_rplus_pieces_reconcile(spark, maps):
    rail, _ = maps
    vec = line_map(spark, SF, "vec")
    s, t = RP.build_rplus(rail, 10, 0.3), RP.build_rplus(vec, 25, 0.4, search="quantile")
    assert set(RP.rplus_faults(t, vec, 25).first().asDict().values()) == {0}
    assert pairs(J.tree_pairs(s, t, J.node_pairs_top_down(s, t, 50)[0], 50)) == pairs(J.brute_pairs(rail, vec, 50))


def test_bounded_search_finds_the_exhaustive_cut(spark):
    rows = RT.boxed(line_map(spark, SF, "rail")).withColumn("node", F.lit(1).cast("long"))
    for fill in (0.25, 0.4):
        assert RP.choose_cuts(rows, fill, "bounded", 0).collect() == RP.choose_cuts(rows, fill, "exhaustive", 0).collect()


def test_anti_and_left_complete_the_marks(maps):
    rail, road = maps
    marks = J.distance_join(rail, road, 10, "quad_leaf").count()
    assert marks == 21
    assert J.distance_join(rail, road, 10, "quad_leaf", how="anti").count() == road.count() - marks
    assert J.distance_join(rail, road, 10, "brute", how="left").where("hit").count() == marks


def test_no_nested_loop_in_leaf_join(maps):
    rail, road = maps
    plan = J.quad_leaf_pairs(rail, Q.build_quadtree(road, 16), 10)._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan


def test_bad_arguments(maps):
    rail, road = maps
    for bad in ({"r": -1}, {"r": 1, "strategy": "none"}, {"r": 1, "output": "none"}):
        with pytest.raises(ValueError):
            J.distance_join(rail, road, **bad)
    with pytest.raises(ValueError):
        J.brute_pairs(rail, road, 0, limit=10)
    with pytest.raises(ValueError):
        Q.build_quadtree(road, 0)


def test_aligned_blocks_give_every_pair_once(maps, spark):
    """No distinct follows the join: each pair has to come out once, whatever the level, also for lines on the far border."""
    rail, road = maps
    for r in (0, 10):
        truth = sorted(pairs(J.brute_pairs(rail, road, r)))
        for level in (None, 5):
            for broadcast in (0, 10**6):
                assert sorted(tuple(x) for x in J.aligned_pairs(rail, road, r, level, broadcast).collect()) == truth
    random.seed(5)
    at = lambda: random.choice([0, 1024, 4096, 16383, 16384])
    rows = [(i, *e) for i, e in enumerate((at(), at(), at(), at()) for _ in range(80)) if e[:2] != e[2:]]
    a, b = spark.createDataFrame(rows[:30], SCHEMA), spark.createDataFrame(rows[30:], SCHEMA)
    for r in (0, 7, 2000):
        for broadcast in (0, 10**6):
            assert sorted(tuple(x) for x in J.aligned_pairs(a, b, r, 3, broadcast).collect()) == sorted(pairs(J.brute_pairs(a, b, r)))
    assert pairs(J.leaf_join(rail, road, 10, limit=100)) == pairs(J.brute_pairs(rail, road, 10))


def test_large_joins_need_no_index(maps, monkeypatch):
    rail, road = maps
    monkeypatch.setattr(J, "build_quadtree", lambda *a, **k: pytest.fail("an index was built"))
    plan = J.leaf_join(rail, road, 10, limit=100)._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan and "Aggregate" not in plan


def test_anti_join_beyond_the_limit_of_brute_force(spark, maps, monkeypatch):
    import __spark_entry__ as entry

    monkeypatch.setattr(J.brute_pairs, "__defaults__", (10,))
    monkeypatch.setattr(J.choose_strategy, "__defaults__", (10,))
    assert entry.queries()["q_join_anti_r10"](spark, SF).count() == maps[1].count() - 21


@pytest.mark.parametrize("limit", [0, J.INDEX_LINES])
def test_counts_are_made_with_the_pairs(maps, limit):
    """Both ways of ``counted_join`` against brute force; over a large map, nothing but the map of the source is shuffled."""
    rail, road = maps
    rail = rail.withColumn("grp", F.col("line_id") % 3)
    for r, inner in ((0, None), (50, 10)):
        truth, close = pairs(J.brute_pairs(rail, road, r)), pairs(J.brute_pairs(rail, road, inner or 0))
        made = J.counted_join(rail, road, r, inner=inner, unique=True, limit=limit)
        want = {(t, g): (sum(x == t and s % 3 == g for s, x in truth), sum(x == t and s % 3 == g for s, x in close) if inner else 0) for t, g in {(t, s % 3) for s, t in truth}}
        assert {(x["target_id"], x["grp"]): (x["n"], x["near"]) for x in made.collect()} == want
        per = J.counted_join(rail, road, r, "source", limit=limit)
        assert {(x["source_id"], x["n"]) for x in per.collect()} == {(s, sum(x == s for x, _ in truth)) for s, _ in truth}
        if not limit:
            assert "Exchange" not in made._jdf.queryExecution().executedPlan().toString()


def test_target_ids_that_repeat_are_counted_once(maps):
    rail, road = maps
    made = J.counted_join(rail, road.union(road), 10, limit=0).collect()
    truth = pairs(J.brute_pairs(rail, road, 10))
    assert {(x["target_id"], x["n"]) for x in made} == {(t, 2 * sum(x == t for _, x in truth)) for _, t in truth} and len(made) == len({t for _, t in truth})


def test_road_lines_are_shuffled_once(spark):
    plan = MP.m_road(spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1 and MP.road_ids_are_unique(spark, SF)
