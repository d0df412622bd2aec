"""The stream of events gives the same lines and counts as the batch."""

from pyspark.sql import functions as F

from segspark.operators import quadtree as Q
from segspark.operators.distance_join import quad_leaf_pairs
from segspark.plans.catalog import line_map
from segspark.streaming import trails as T

SF = "/root/testdata/sf0.001"


def folder_of_events(spark, path):
    spark.read.parquet(f"{SF}/events.parquet").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value", "props").orderBy("ts").coalesce(1).write.parquet(path)
    return path


def bounds(spark):
    e = spark.read.parquet(f"{SF}/events.parquet").select(F.unix_micros(F.col("ts").cast("timestamp")).alias("us"), "value")
    return tuple(e.agg(F.min("us"), F.max("us"), F.max("value")).first())


def test_state_makes_the_trail_map(spark, tmp_path):
    at = T.points(T.event_stream(spark, folder_of_events(spark, str(tmp_path / "in"))), *bounds(spark))
    q = T.lines_of_users(at).writeStream.format("memory").queryName("trail_lines").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination(120)
    got = {tuple(r) for r in spark.sql("select line_id, x1, y1, x2, y2, theme from trail_lines").collect()}
    assert got == {tuple(r) for r in line_map(spark, SF, "trail").select("line_id", "x1", "y1", "x2", "y2", "theme").collect()}


def test_block_counts_and_static_join(spark, tmp_path):
    trail, rail = line_map(spark, SF, "trail"), line_map(spark, SF, "rail")
    trail.write.parquet(str(tmp_path / "lines"))
    stream = spark.readStream.schema(trail.schema).parquet(str(tmp_path / "lines"))
    index = Q.build_quadtree(rail, 8)
    T.join_stream(stream, index, 5, str(tmp_path / "out"), str(tmp_path / "cp")).awaitTermination(120)
    got = {tuple(r) for r in spark.read.parquet(str(tmp_path / "out")).select("source_id", "target_id").collect()}
    assert got == {tuple(r) for r in quad_leaf_pairs(trail, index, 5).collect()}
    q = T.block_counts(stream.select(F.col("x2").alias("x"), F.col("y2").alias("y"))).writeStream.format("memory").queryName("blocks_so_far").outputMode("complete").trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert spark.sql("select sum(n) from blocks_so_far").first()[0] == trail.count()


def test_replayed_batch_leaves_its_pairs_once(spark, tmp_path):
    trail, rail = line_map(spark, SF, "trail"), line_map(spark, SF, "rail")
    trail.write.parquet(str(tmp_path / "lines"))
    index = Q.build_quadtree(rail, 8)
    for again in ("a", "b"):  # a lost checkpoint makes the stream replay its batches
        T.join_stream(spark.readStream.schema(trail.schema).parquet(str(tmp_path / "lines")), index, 5, str(tmp_path / "out"), str(tmp_path / again)).awaitTermination(120)
    assert spark.read.parquet(str(tmp_path / "out")).count() == quad_leaf_pairs(trail, index, 5).count()


def test_windows_sessions_and_late_data(spark, tmp_path):
    schema = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
    import datetime as dt

    at = lambda h, m: dt.datetime(2024, 1, 1, h, m)
    batches = [
        [(1, at(1, 0), 7, "a", 2.0, ""), (2, at(1, 10), 7, "a", 4.0, ""), (1, at(1, 0), 7, "a", 2.0, "")],
        [(3, at(5, 0), 7, "a", 1.0, ""), (4, at(5, 20), 8, "b", 1.0, "")],
        [(7, at(6, 0), 9, "c", 1.0, "")],
        [(5, at(1, 5), 7, "a", 100.0, ""), (6, at(9, 0), 9, "c", 1.0, "")],  # the first comes hours late
    ]
    for i, rows in enumerate(batches):
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        import time

        time.sleep(1.1)  # files are taken in order of their times

    def run(make, name):
        q = make(T.event_stream(spark, str(tmp_path / "in"))).writeStream.format("memory").queryName(name).outputMode("append").trigger(availableNow=True).start()
        q.awaitTermination(180)
        return spark.table(name).collect()

    got = {(r["window"]["start"].hour, r["event_type"]): (r["n"], r["mean_value"]) for r in run(T.windowed, "hours")}
    assert got[1, "a"] == (3, 8 / 3) and got[5, "a"] == (1, 1.0) and all(n < 100 for _, n in got.values())
    kept = {(r["session_window"]["start"].hour, r["user_id"]): r["n"] for r in run(T.sessions, "visits")}
    assert kept[1, 7] == 3 and kept[5, 7] == 1 and kept[5, 8] == 1
    assert {r["event_id"] for r in run(T.distinct_events, "once")} == {1, 2, 3, 4, 6, 7}
