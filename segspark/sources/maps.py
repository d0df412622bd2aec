"""Line maps derived from the given tables: all arithmetic is integer, all coordinates lie on the grid, zero-length lines are dropped."""

from __future__ import annotations


from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..model import GRID, LINE


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def fold(v: Column) -> Column:
    """An unbounded coordinate folded into the grid as by mirrors at its borders."""
    q = F.pmod(v, F.lit(2 * GRID))
    return F.when(q < GRID, q).otherwise(2 * GRID - 1 - q)


def _long(name: str) -> Column:
    return F.col(name).cast("long")


def _lines(df: DataFrame, *more: str) -> DataFrame:
    return df.where((F.col("x1") != F.col("x2")) | (F.col("y1") != F.col("y2"))).select(*LINE, *more)


def _polylines(steps: DataFrame, key: str, order: str) -> DataFrame:
    """Lines between running sums of steps (dx, dy) from an anchor (ax, ay), along ``order`` within ``key``."""
    upto = Window.partitionBy(key).orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
    at = steps.withColumns({"sx": F.sum("dx").over(upto), "sy": F.sum("dy").over(upto)})
    return _lines(
        at.select(
            "line_id",
            fold(F.col("ax") + F.col("sx") - F.col("dx")).alias("x1"),
            fold(F.col("ay") + F.col("sy") - F.col("dy")).alias("y1"),
            fold(F.col("ax") + F.col("sx")).alias("x2"),
            fold(F.col("ay") + F.col("sy")).alias("y2"),
        )
    )


def m_road(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Streets: one polyline per order, one line per order line."""
    # Dealt by order once, for the lines of an order and for the running sums along them; else both would shuffle all lines.
    rows = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", _long("l_quantity").alias("q")).repartition("l_orderkey")
    items = rows.groupBy("l_orderkey", "l_linenumber").agg(F.min("l_partkey").alias("pk"), F.min("l_suppkey").alias("sk"), F.min("q").alias("q"))
    ok = _long("l_orderkey")
    steps = items.select(
        ok.alias("key"), F.col("l_linenumber").alias("nr"), (ok * 8 + _long("l_linenumber")).alias("line_id"),
        ((7 * F.col("q") + 3 * F.col("sk")) % 201 - 100).alias("dx"), ((13 * F.col("pk") + 5 * F.col("q")) % 201 - 100).alias("dy"),
        ((48271 * ok) % 16381).alias("ax"), ((69621 * ok) % 16369).alias("ay"),
    )
    return _polylines(steps, "key", "nr")


def road_ids_are_unique(spark: SparkSession, sf_dir: str) -> bool:
    """Whether no two lines of ``m_road`` have one id: ids are 8 to an order, so they are if all line numbers lie in 0 to 7."""
    ends = read(spark, sf_dir, "lineitem").agg(F.min("l_linenumber"), F.max("l_linenumber"), F.count_if(F.col("l_linenumber").isNull())).first()
    return not ends[2] and (ends[0] is None or (ends[0] >= 0 and ends[1] <= 7))


def m_rail(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Railways: one polyline per nation, over its customers of the segment BUILDING."""
    ck, nk = _long("c_custkey"), _long("c_nationkey")
    steps = read(spark, sf_dir, "customer").where("c_mktsegment = 'BUILDING'").select(
        nk.alias("key"), ck.alias("line_id"),
        (F.pmod(F.round(100 * F.col("c_acctbal")).cast("long"), F.lit(401)) - 200).alias("dx"), ((137 * ck) % 401 - 200).alias("dy"),
        (1000 + 3500 * (nk % 5)).alias("ax"), (1000 + 3500 * F.floor(nk / 5)).alias("ay"),
    )
    return _polylines(steps, "key", "line_id")


def lattice_size(orders: int) -> int:
    """Vertices per side of the parcel lattice, by the number of orders; 1024 is the most that the grid has room for."""
    return next((k for most, k in ((5_000, 16), (50_000, 64), (500_000, 256), (5_000_000, 512)) if orders < most), 1024)


def m_parcel(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Planar map: edges of a jittered lattice that orders pick, diagonals for urgent ones."""
    k = lattice_size(read(spark, sf_dir, "orders").count())
    s, nh = GRID // k, k * (k - 1)
    ok = _long("o_orderkey")
    urgent = F.col("o_orderpriority") == "1-URGENT"
    edges = read(spark, sf_dir, "orders").select(F.when(urgent, 2 * nh + (48271 * ok) % ((k - 1) * (k - 1))).otherwise((69621 * ok) % (2 * nh)).alias("line_id")).distinct()
    e = F.col("line_id")
    kind = F.when(e < nh, 0).when(e < 2 * nh, 1).otherwise(2)
    rest = e - F.when(e < nh, 0).when(e < 2 * nh, nh).otherwise(2 * nh)
    width = F.when(kind == 1, k).otherwise(k - 1)
    at = edges.select("line_id", kind.alias("kind"), (rest % width).alias("i"), F.floor(rest / width).alias("j"))
    i, j = F.col("i"), F.col("j")
    i2, j2 = i + F.when(F.col("kind") == 1, 0).otherwise(1), j + F.when(F.col("kind") == 0, 0).otherwise(1)

    def vertex(i: Column, j: Column) -> tuple[Column, Column]:
        return s // 2 + i * s + ((73 * i + 179 * j) % (s // 4)) - s // 8, s // 2 + j * s + ((151 * i + 37 * j) % (s // 4)) - s // 8

    (x1, y1), (x2, y2) = vertex(i, j), vertex(i2, j2)
    return _lines(at.select("line_id", x1.cast("long").alias("x1"), y1.cast("long").alias("y1"), x2.cast("long").alias("x2"), y2.cast("long").alias("y2")))


def m_trail(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Trails: from each event of a user to the next, in a plane of time and value; ``theme`` is the later event's type."""
    events = read(spark, sf_dir, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"), "value")
    ends = events.agg(F.min("us").alias("t0"), F.max("us").alias("t1"), F.max("value").alias("top"))
    # Whole-number division: a decimal quotient is rounded at its last digit, which lifts one just below a whole number onto it.
    span = F.nullif(F.col("t1") - F.col("t0"), F.lit(0)).cast("decimal(20,0)")
    x = F.call_function("div", (F.col("us") - F.col("t0")).cast("decimal(20,0)") * 16383, span).cast("long")
    at = events.join(F.broadcast(ends)).select("event_id", "user_id", "us", "event_type", x.alias("x2"), F.floor(F.col("value") * 16383 / F.col("top")).cast("long").alias("y2"))
    return between(at, "user_id", ["us", "event_id"], "event_id", F.col("event_type").alias("theme"))


def between(at: DataFrame, key: str, order: list[str], line_id: str, *more: Column) -> DataFrame:
    """Lines from each point (x2, y2) of a key back to its previous point."""
    by = Window.partitionBy(key).orderBy(*order)
    both = at.withColumns({"x1": F.lag("x2").over(by), "y1": F.lag("y2").over(by)}).where("x1 is not null")
    made = both.select(_long(line_id).alias("line_id"), "x1", "y1", "x2", "y2", *more)
    return _lines(made, *[c for c in made.columns if c not in LINE])


def m_star(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Spokes from each nation's hub: many lines through one point."""
    ck, nk = _long("c_custkey"), _long("c_nationkey")
    hx, hy = 1000 + 3500 * (nk % 5), 1000 + 3500 * F.floor(nk / 5)
    return _lines(read(spark, sf_dir, "customer").select(ck.alias("line_id"), hx.alias("x1"), hy.alias("y1"), fold(hx + (137 * ck) % 401 - 200).alias("x2"), fold(hy + (263 * ck) % 401 - 200).alias("y2")))


def m_vec(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Small clustered map: between consecutive vectors of a label, in their first two dimensions."""

    def coordinate(n: int) -> Column:
        v = F.floor((F.element_at("embedding", n).cast("double") + 0.5) * 16383).cast("long")
        return F.least(F.greatest(v, F.lit(0)), F.lit(GRID - 1)).cast("long")

    at = read(spark, sf_dir, "embeddings").select("vec_id", "label", coordinate(1).alias("x2"), coordinate(2).alias("y2"))
    return between(at, "label", ["vec_id"], "vec_id")


def m_turn(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Vertical lines: from each turn of a conversation to the next, at heights of their lengths."""
    cid = _long("conv_id")
    at = read(spark, sf_dir, "conversations").select("conv_id", "turn", (cid * 16 + _long("turn")).alias("id"), ((48271 * cid) % 16381).alias("x2"), fold(F.char_length("text").cast("long")).alias("y2"))
    return between(at, "conv_id", ["turn"], "id")


MAPS = {"road": m_road, "rail": m_rail, "parcel": m_parcel, "trail": m_trail, "star": m_star, "vec": m_vec, "turn": m_turn}
