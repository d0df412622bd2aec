"""Validation, bucketed tables and scratch storage."""

import os
import time

import pytest
from pyspark.sql import functions as F

from segspark.model import valid_lines
from segspark.plans import catalog_surface as C
from segspark.plans import scratch
from segspark.sources import maps

SF = "/root/testdata/sf0.001"


def test_bad_lines_are_refused(spark):
    make = lambda rows: spark.createDataFrame(rows, "line_id long, x1 long, y1 long, x2 long, y2 long")
    good = make([(1, 0, 0, 16384, 5), (2, 3, 3, 4, 4)])
    assert valid_lines(good).count() == 2
    for rows in ([(1, 0, 0, 16385, 5)], [(1, -1, 0, 3, 5)], [(1, 2, 2, 2, 2)], [(1, None, 0, 3, 5)], [(None, 1, 0, 3, 5)], [(1, 0, 0, 1, 1), (1, 0, 0, 2, 2)]):
        with pytest.raises(ValueError):
            valid_lines(make(rows))
    with pytest.raises(ValueError):
        valid_lines(good.drop("y2"))


def test_bucketed_join_has_no_exchange(spark):
    plan = C.bucketed_pairs(spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "SortMergeJoin" in plan


def test_lattice_follows_the_rows():
    assert [maps.lattice_size(n) for n in (10, 5_000, 50_000, 499_999, 500_000, 10**9)] == [16, 64, 256, 256, 512, 1024]


def test_scratch_is_deleted(spark):
    mark = scratch.made()
    kept = scratch.stored(spark.range(3).toDF("a"), "kept")
    path = kept.inputFiles()[0].removeprefix("file:").rpartition("/")[0]
    assert os.path.isdir(path) and scratch.forget(spark, mark) == 1 and not os.path.exists(path)


def test_trail_places_are_not_rounded_up(spark, tmp_path):
    """A place just below a whole number stays below it: of a span of 2 ** 34 us, one us short of a third of the way."""
    span = 3 * 2**34
    rows = [(i, 1, "view", us, 1.0) for i, us in enumerate((0, span // 3 - 1, span // 3, span))]
    frame = spark.createDataFrame(rows, "event_id long, user_id long, event_type string, us long, value double")
    frame.selectExpr("event_id", "user_id", "event_type", "timestamp_micros(us) AS ts", "value").write.parquet(f"{tmp_path}/events.parquet")
    got = {r["line_id"]: r["x2"] for r in maps.m_trail(spark, str(tmp_path)).collect()}
    assert got == {1: 5460, 2: 5461, 3: 16383}


def test_lattice_source_is_met_with_orders(spark):
    import __spark_entry__ as entry

    got = entry.queries()["q_lattice_source"](spark, SF)
    picked = spark.read.parquet(f"{SF}/orders.parquet").selectExpr("o_orderkey % 72 AS line_id").groupBy("line_id").count()
    want = {r[0]: r[1] for r in picked.collect()}
    assert {r["line_id"]: r["orders"] for r in got.collect()} == {r["line_id"]: want.get(r["line_id"], 0) for r in got.collect()}
    assert sum(want.values()) >= got.agg({"orders": "sum"}).first()[0] > 0


def test_scratch_tables_leave_no_shuffle_files(spark):
    files = lambda: sum(f.getName().startswith("shuffle_") for f in spark._jvm.scala.jdk.javaapi.CollectionConverters.asJava(spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles()))
    before = files()
    kept = scratch.stored(spark.range(1000).groupBy((F.col("id") % 7).alias("k")).count(), "counted")
    for _ in range(50):  # Spark deletes them beside the driver
        if files() <= before:
            break
        time.sleep(0.1)
    assert files() <= before and kept.count() == 7
    path = kept.inputFiles()[0].removeprefix("file:").rpartition("/")[0]
    mark = scratch.made()
    scratch.release(kept)
    assert not os.path.exists(path) and scratch.made() == mark
