"""Queries of the surface that users of line maps need: sources, filters, joins, aggregates, windows, sets, functions, windows of time."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import geom
from ..functions.sqlfuncs import register_functions
from ..operators import distance_join as J
from ..operators import quadtree as Q
from ..oracles import base as B
from ..oracles import trees as T
from ..sources import lineio
from ..sources.maps import read
from .catalog import as_long, line_map, quad, quad_blocks, query, road_hits
from .scratch import scratch_dir, stored

for _name, _sql in B.MAPS.items():

    @query(f"q_map_{_name}", _sql)
    def _(spark, d, name=_name):
        return line_map(spark, d, name)


def _len2():
    return (F.col("x2") - F.col("x1")) * (F.col("x2") - F.col("x1")) + (F.col("y2") - F.col("y1")) * (F.col("y2") - F.col("y1"))


_LEN2_SQL = "((x2-x1)*(x2-x1) + (y2-y1)*(y2-y1))"


def road(spark, d):
    return line_map(spark, d, "road")


def trail(spark, d):
    return line_map(spark, d, "trail")


# --- sources and sinks -------------------------------------------------------------------------------------------
@query("q_scan_filter", "SELECT o_orderkey, o_totalprice FROM orders WHERE o_orderdate >= TIMESTAMP '1995-01-01' AND o_orderpriority = '1-URGENT'")
def _(spark, d):
    return read(spark, d, "orders").where("o_orderdate >= timestamp'1995-01-01' and o_orderpriority = '1-URGENT'").select("o_orderkey", "o_totalprice")


@query("q_index_roundtrip", B.quadtree(B.RAIL, 8) + " SELECT line_id, CAST(level AS BIGINT) AS level, bx, by FROM leaf")
def _(spark, d):
    path = f"{scratch_dir(spark)}/segspark-index-{uuid.uuid4().hex}"
    lineio.save_index(quad(spark, d, "rail", 8), path)
    return as_long(lineio.load_index(spark, path, 8).qedges.select("line_id", "level", "bx", "by"))


@query("q_wkt_roundtrip", B.RAIL)
def _(spark, d):
    return lineio.from_wkt(lineio.to_wkt(line_map(spark, d, "rail")))


@query("q_csv_roundtrip", B.RAIL)
def _(spark, d):
    path = f"{scratch_dir(spark)}/segspark-csv-{uuid.uuid4().hex}"
    lineio.write_lines(line_map(spark, d, "rail"), path, "csv")
    return lineio.read_lines(spark, path, "csv")


_LATTICE = "SELECT CAST(2*(j*6+i) + k AS BIGINT) AS line_id, CAST(i*16 AS BIGINT) AS x1, CAST(j*16 AS BIGINT) AS y1, CAST((i + 1 - k)*16 AS BIGINT) AS x2, CAST((j + k)*16 AS BIGINT) AS y2 FROM range(6) a(i), range(6) b(j), range(2) c(k) WHERE CASE WHEN k = 0 THEN i < 5 ELSE j < 5 END"


@query("q_lattice_source", f"SELECT s.*, coalesce(n, 0) AS orders FROM ({_LATTICE}) s LEFT JOIN (SELECT o_orderkey % 72 AS line_id, count(*) AS n FROM orders GROUP BY 1) USING (line_id)")
def _(spark, d):
    lineio.register_sources(spark)
    # As in the parcel map, orders pick edges of the lattice.
    picked = read(spark, d, "orders").groupBy((F.col("o_orderkey") % 72).cast("long").alias("line_id")).agg(F.count("*").alias("n"))
    return spark.read.format("linegrid").option("k", 6).load().join(picked, "line_id", "left").withColumn("orders", F.coalesce("n", F.lit(0)).cast("long")).drop("n")


@query("q_sql_surface", f"SELECT line_id, {T.morton('x1 // 128', 'y1 // 128')} AS code, {B.point_near('8000,8000', 's', 3000)} AS near FROM ({B.ROAD}) s")
def _(spark, d):
    register_functions(spark)
    name = f"road_{uuid.uuid4().hex}"
    road(spark, d).createOrReplaceTempView(name)
    return spark.sql(f"SELECT line_id, morton(x1 div 128, y1 div 128) AS code, point_within(x1, y1, x2, y2, 8000L, 8000L, 3000L) AS near FROM {name}")


@query("q_udf_kernels", f"SELECT x1 // 2048 AS bx, round(max(sqrt(CAST((x1-8000)*(x1-8000) + (y1-8000)*(y1-8000) AS DOUBLE))), 6) AS far, CAST((max(x1) - min(x1)) * (max(y1) - min(y1)) AS DOUBLE) AS area FROM ({B.RAIL}) GROUP BY 1")
def _(spark, d):
    from ..functions.sqlfuncs import bbox_area, seg_dist

    at = F.lit(8000)
    rows = line_map(spark, d, "rail").withColumn("far", seg_dist("x1", "y1", "x1", "y1", at, at)).withColumn("bx", F.floor(F.col("x1") / 2048))
    far = rows.groupBy("bx").agg(F.round(F.max("far"), 6).alias("far"))
    return far.join(rows.groupBy("bx").agg(bbox_area("x1", "y1").alias("area")), "bx")


@query("q_udtf_cover", f"SELECT line_id, count(*) AS blocks FROM (SELECT line_id, unnest(range(least(x1,x2) // 512, greatest(x1,x2) // 512 + 1)) AS bx, greatest(y1,y2) // 512 - least(y1,y2) // 512 + 1 AS rows FROM ({B.RAIL})), LATERAL (SELECT unnest(range(rows))) GROUP BY line_id")
def _(spark, d):
    register_functions(spark)
    name = f"rail_{uuid.uuid4().hex}"
    line_map(spark, d, "rail").createOrReplaceTempView(name)
    return spark.sql(f"SELECT line_id, count(*) AS blocks FROM {name}, LATERAL quad_cover(x1, y1, x2, y2, 5) GROUP BY line_id")


# --- filters and projections -------------------------------------------------------------------------------------
@query("q_filter_window", f"SELECT line_id, x1, y1, x2, y2 FROM ({B.ROAD}) WHERE least(x1,x2) <= 6000 AND greatest(x1,x2) >= 4000 AND least(y1,y2) <= 6000 AND greatest(y1,y2) >= 4000")
def _(spark, d):
    return road(spark, d).where(geom.boxes_touch(geom.seg_bbox(geom.line()), tuple(map(F.lit, T.WINDOW))))


@query("q_filter_theme", f"SELECT * FROM ({B.TRAIL}) WHERE theme IN ('error', 'purchase') AND line_id BETWEEN 100 AND 900")
def _(spark, d):
    return trail(spark, d).where(F.col("theme").isin("error", "purchase") & F.col("line_id").between(100, 900))


@query("q_long_lines", f"SELECT line_id, {_LEN2_SQL} AS len2 FROM ({B.TRAIL}) WHERE {_LEN2_SQL} > 25000000")
def _(spark, d):
    return trail(spark, d).select("line_id", _len2().alias("len2")).where("len2 > 25000000")


@query("q_case_quadrant", f"SELECT CASE WHEN x1 < 8192 AND y1 < 8192 THEN 'SW' WHEN x1 < 8192 THEN 'NW' WHEN y1 < 8192 THEN 'SE' ELSE 'NE' END AS quadrant, count(*) AS n FROM ({B.ROAD}) GROUP BY 1")
def _(spark, d):
    west, south = F.col("x1") < 8192, F.col("y1") < 8192
    name = F.when(west & south, "SW").when(west, "NW").when(south, "SE").otherwise("NE")
    return road(spark, d).groupBy(name.alias("quadrant")).agg(F.count("*").alias("n"))


@query("q_names_like", "SELECT CAST(n_nationkey AS BIGINT) AS n_nationkey, n_name FROM nation WHERE n_name LIKE '%A%1%' OR n_name LIKE 'NATION_2%' OR n_name LIKE '%A%'")
def _(spark, d):
    n = F.col("n_name")
    return as_long(read(spark, d, "nation").where(n.like("%A%1%") | n.like("NATION_2%") | n.like("%A%")).select("n_nationkey", "n_name"))


# --- joins -------------------------------------------------------------------------------------------------------
_HITS10 = f"(SELECT DISTINCT source_id AS c_custkey, target_id FROM ({B.pairs(B.RAIL, B.ROAD, 10)}))"


def _near_road(spark, d, r):
    return J.leaf_join(line_map(spark, d, "rail"), road(spark, d), r, 8, index=lambda: quad(spark, d, "road", 8))


def _hits(spark, d, r=10):
    return _near_road(spark, d, r).select(F.col("source_id").alias("c_custkey"), "target_id")


def _star(spark, d, hits):
    """``hits``, or what they are summed up to, with the customer's nation and region."""
    c = read(spark, d, "customer").select("c_custkey", "c_nationkey")
    n = read(spark, d, "nation").select(F.col("n_nationkey").alias("c_nationkey"), "n_name", "n_regionkey")
    r = read(spark, d, "region").select(F.col("r_regionkey").alias("n_regionkey"), "r_name")
    return hits.join(c, "c_custkey").join(n, "c_nationkey").join(r, "n_regionkey")


def _star_counts(spark, d):
    """Hits of each customer, counted before the joins that only name them."""
    return _star(spark, d, road_hits(spark, d, 10, by="source").withColumnRenamed("source_id", "c_custkey"))


_STAR = f"{_HITS10} h JOIN customer USING (c_custkey) JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey"


@query("q_rail_hits_by_region", f"SELECT r_name, count(*) AS hits, count(DISTINCT target_id) AS roads FROM {_STAR} GROUP BY r_name")
def _(spark, d):
    # Rail lines are few beside their hits: regions come to the lines, and hits are counted by region and road where they are made.
    rails = line_map(spark, d, "rail")
    named = stored(_star(spark, d, rails.select(F.col("line_id").alias("c_custkey"))).select("c_custkey", "n_regionkey", "r_name"), "rail-regions")
    of = rails.join(named.select(F.col("c_custkey").alias("line_id"), F.col("n_regionkey").cast("long").alias("grp")), "line_id")
    per = road_hits(spark, d, 10, of)
    regions = per.groupBy(F.col("grp").alias("n_regionkey")).agg(F.sum("n").alias("hits"), F.count("*").alias("roads"))
    return regions.join(named.select("n_regionkey", "r_name").distinct(), "n_regionkey").groupBy("r_name").agg(F.sum("hits").alias("hits"), F.sum("roads").alias("roads"))


@query("q_outer_rail_counts", f"SELECT line_id, count(target_id) AS roads FROM ({B.RAIL}) LEFT JOIN {_HITS10} ON c_custkey = line_id GROUP BY line_id")
def _(spark, d):
    per = _hits(spark, d).groupBy("c_custkey").agg(F.count("*").alias("n"))
    return line_map(spark, d, "rail").join(per, F.col("line_id") == F.col("c_custkey"), "left").select("line_id", F.coalesce("n", F.lit(0)).cast("long").alias("roads"))


@query("q_asof_event_order", "SELECT e.event_id, epoch_us(max(o.o_orderdate)) AS last_order_us FROM (SELECT event_id, user_id, ts FROM events) e LEFT JOIN orders o ON o.o_custkey = e.user_id AND o.o_orderdate <= e.ts GROUP BY e.event_id")
def _(spark, d):
    # As-of join: both sides in one ordered run per key, the last order so far filled down.
    e = read(spark, d, "events").select(F.col("user_id").cast("long").alias("k"), F.col("ts").cast("timestamp_ntz").alias("t"), "event_id", F.lit(None).cast("timestamp_ntz").alias("o"), F.lit(1).alias("kind"))
    o = read(spark, d, "orders").select(F.col("o_custkey").cast("long").alias("k"), F.col("o_orderdate").cast("timestamp_ntz").alias("t"), F.lit(None).cast("long").alias("event_id"), F.col("o_orderdate").cast("timestamp_ntz").alias("o"), F.lit(0).alias("kind"))
    run = Window.partitionBy("k").orderBy("t", "kind").rowsBetween(Window.unboundedPreceding, 0)
    return e.unionAll(o).withColumn("last_order", F.last("o", ignorenulls=True).over(run)).where("event_id is not null").select("event_id", F.unix_micros(F.col("last_order").cast("timestamp")).alias("last_order_us"))


# --- aggregates --------------------------------------------------------------------------------------------------
for _kind in ("rollup", "cube"):

    @query(f"q_{_kind}_hits", f"SELECT r_name, n_name, count(*) AS hits FROM {_STAR} GROUP BY {_kind.upper()} (r_name, n_name)")
    def _(spark, d, kind=_kind):
        return getattr(_star_counts(spark, d), kind)("r_name", "n_name").agg(F.sum("n").alias("hits"))


@query("q_grouping_sets", f"SELECT r_name, n_name, count(*) AS hits FROM {_STAR} GROUP BY GROUPING SETS ((r_name), (n_name))")
def _(spark, d):
    return _star_counts(spark, d).groupingSets([["r_name"], ["n_name"]], "r_name", "n_name").agg(F.sum("n").alias("hits"))


@query("q_pyramid_counts", f"SELECT CAST(k AS BIGINT) AS level, x1 >> (14 - k) AS bx, y1 >> (14 - k) AS by, count(*) AS n FROM ({B.ROAD}), (SELECT CAST(unnest(range(6)) AS INTEGER) AS k) GROUP BY ALL")
def _(spark, d):
    # One count at the deepest level, rolled up: each coarser level sums the finer one.
    deep = road(spark, d).groupBy(F.shiftright("x1", 9).alias("bx"), F.shiftright("y1", 9).alias("by")).agg(F.count("*").alias("n"))
    up = deep.withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(5))))
    shift = lambda c: F.call_function("shiftright", F.col(c), 5 - F.col("level"))
    return as_long(up.groupBy("level", shift("bx").alias("bx"), shift("by").alias("by")).agg(F.sum("n").alias("n")))


@query("q_occupancy_hist", B.quadtree(B.ROAD, 8) + ", bl AS (SELECT level, bx, by, count(*) AS n FROM leaf GROUP BY ALL) SELECT n, CAST(count(*) FILTER (level <= 5) AS BIGINT) AS shallow, CAST(count(*) FILTER (level > 5) AS BIGINT) AS deep FROM bl GROUP BY n")
def _(spark, d):
    rows = quad_blocks(spark, d, "road", 8)[0].select("n", F.when(F.col("level") <= 5, "shallow").otherwise("deep").alias("depth"))
    return rows.groupBy("n").pivot("depth", ["shallow", "deep"]).agg(F.count(F.lit(1))).na.fill(0).select("n", "shallow", "deep")


@query("q_overflow_blocks", f"SELECT x1 >> 9 AS bx, y1 >> 9 AS by, count(*) AS n FROM ({B.ROAD}) GROUP BY ALL HAVING count(*) > 8")
def _(spark, d):
    return road(spark, d).groupBy(F.shiftright("x1", 9).alias("bx"), F.shiftright("y1", 9).alias("by")).agg(F.count("*").alias("n")).where("n > 8")


@query("q_min_max_by", f"SELECT x1 >> 11 AS bx, min_by(line_id, (y1, line_id)) AS lowest, max_by(line_id, (y1, line_id)) AS highest, bool_or(y2 > 16000) AS reaches_top FROM ({B.ROAD}) GROUP BY 1")
def _(spark, d):
    key = F.struct("y1", "line_id")
    return road(spark, d).groupBy(F.shiftright("x1", 11).alias("bx")).agg(F.min_by("line_id", key).alias("lowest"), F.max_by("line_id", key).alias("highest"), F.bool_or(F.col("y2") > 16000).alias("reaches_top"))


@query("q_approx_blocks")
def _(spark, d):
    return road(spark, d).agg(F.approx_count_distinct(F.struct(F.shiftright("x1", 7), F.shiftright("y1", 7))).alias("blocks"), F.percentile_approx("x1", 0.5).alias("median_x"))


# --- windows -----------------------------------------------------------------------------------------------------
_WB = "(PARTITION BY x1 >> 10, y1 >> 10 ORDER BY x1, line_id)"


@query("q_rank_lines_in_block", f"SELECT line_id, CAST(row_number() OVER {_WB} AS BIGINT) AS rn, CAST(rank() OVER (PARTITION BY x1 >> 10, y1 >> 10 ORDER BY x1) AS BIGINT) AS rk, CAST(dense_rank() OVER (PARTITION BY x1 >> 10, y1 >> 10 ORDER BY x1) AS BIGINT) AS dr, CAST(ntile(4) OVER {_WB} AS BIGINT) AS quarter, round(percent_rank() OVER (PARTITION BY x1 >> 10, y1 >> 10 ORDER BY x1), 6) AS pr FROM ({B.ROAD})")
def _(spark, d):
    part = Window.partitionBy(F.shiftright("x1", 10), F.shiftright("y1", 10))
    whole, by_x = part.orderBy("x1", "line_id"), part.orderBy("x1")
    return as_long(road(spark, d).select("line_id", F.row_number().over(whole).alias("rn"), F.rank().over(by_x).alias("rk"), F.dense_rank().over(by_x).alias("dr"), F.ntile(4).over(whole).alias("quarter"), F.round(F.percent_rank().over(by_x), 6).alias("pr")))


@query("q_trail_lag", f"SELECT line_id, lag(x2) OVER w AS before, lead(x2, 2) OVER w AS after, first_value(line_id) OVER w AS first_id, nth_value(line_id, 2) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second_id FROM ({B.TRAIL}) WINDOW w AS (PARTITION BY theme ORDER BY line_id)")
def _(spark, d):
    w = Window.partitionBy("theme").orderBy("line_id")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return trail(spark, d).select("line_id", F.lag("x2").over(w).alias("before"), F.lead("x2", 2).over(w).alias("after"), F.first("line_id").over(w).alias("first_id"), F.nth_value("line_id", 2).over(whole).alias("second_id"))


@query("q_moving_len", f"SELECT line_id, round(avg(CAST({_LEN2_SQL} AS DOUBLE)) OVER (PARTITION BY theme ORDER BY line_id ROWS BETWEEN 3 PRECEDING AND 3 FOLLOWING), 4) AS mean_len2 FROM ({B.TRAIL})")
def _(spark, d):
    w = Window.partitionBy("theme").orderBy("line_id").rowsBetween(-3, 3)
    return trail(spark, d).select("line_id", F.round(F.avg(_len2().cast("double")).over(w), 4).alias("mean_len2"))


@query("q_range_frame_x", f"SELECT line_id, count(*) OVER (PARTITION BY y1 >> 9 ORDER BY x1 RANGE BETWEEN 100 PRECEDING AND 100 FOLLOWING) AS near FROM ({B.ROAD})")
def _(spark, d):
    return road(spark, d).select("line_id", F.count("*").over(Window.partitionBy(F.shiftright("y1", 9)).orderBy("x1").rangeBetween(-100, 100)).alias("near"))


# --- sort, top-k, sets -------------------------------------------------------------------------------------------
@query("q_top_blocks", f"SELECT x1 >> 9 AS bx, y1 >> 9 AS by, count(*) AS n FROM ({B.ROAD}) GROUP BY ALL ORDER BY n DESC, bx, by LIMIT 12")
def _(spark, d):
    return road(spark, d).groupBy(F.shiftright("x1", 9).alias("bx"), F.shiftright("y1", 9).alias("by")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "bx", "by").limit(12)


def _p2(p: str, s: str) -> str:
    px, py = p.split(",")
    dot = f"(({px}-{s}.x1)*({s}.x2-{s}.x1) + ({py}-{s}.y1)*({s}.y2-{s}.y1))"
    len2 = f"(({s}.x2-{s}.x1)*({s}.x2-{s}.x1) + ({s}.y2-{s}.y1)*({s}.y2-{s}.y1))"
    d = lambda k: f"CAST(({px}-{s}.x{k})*({px}-{s}.x{k}) + ({py}-{s}.y{k})*({py}-{s}.y{k}) AS DOUBLE)"
    c = f"CAST({B.cross(s, p)} AS DOUBLE)"
    return f"CASE WHEN {dot} <= 0 THEN {d(1)} WHEN {dot} >= {len2} THEN {d(2)} ELSE {c}*{c}/CAST({len2} AS DOUBLE) END"


_D2 = f"CASE WHEN {B.touch('s', 't')} THEN 0.0 ELSE least({_p2('t.x1,t.y1', 's')}, {_p2('t.x2,t.y2', 's')}, {_p2('s.x1,s.y1', 't')}, {_p2('s.x2,s.y2', 't')}) END"
_NEAR = f"SELECT s.line_id AS rail_id, t.line_id AS line_id, round(CAST({_D2} AS DOUBLE), 6) AS d2 FROM ({B.RAIL}) s JOIN ({B.ROAD}) t ON {B.within('s', 't', 50)}"


def _measured(spark, d, r=50):
    pairs = _near_road(spark, d, r)
    s, t = J.prefixed(line_map(spark, d, "rail"), "s_"), J.prefixed(road(spark, d), "t_")
    met = pairs.join(s, F.col("source_id") == F.col("s_line_id")).join(t, F.col("target_id") == F.col("t_line_id"))
    return met.select(F.col("source_id").alias("rail_id"), F.col("target_id").alias("line_id"), F.round(geom.dist2(geom.line("s_"), geom.line("t_")), 6).alias("d2"))


@query("q_nearest_rail", f"SELECT line_id, rail_id, d2 FROM ({_NEAR}) QUALIFY row_number() OVER (PARTITION BY line_id ORDER BY d2, rail_id) = 1")
def _(spark, d):
    near = _measured(spark, d).groupBy("line_id").agg(F.min(F.struct("d2", "rail_id")).alias("k"))
    return near.select("line_id", "k.rail_id", "k.d2")


@query("q_topk_roads_per_rail", f"SELECT rail_id, line_id, d2 FROM ({_NEAR}) QUALIFY row_number() OVER (PARTITION BY rail_id ORDER BY d2, line_id) <= 3")
def _(spark, d):
    w = Window.partitionBy("rail_id").orderBy("d2", "line_id")
    return _measured(spark, d).withColumn("rn", F.row_number().over(w)).where("rn <= 3").select("rail_id", "line_id", "d2")


@query("q_ring_5_10", f"SELECT DISTINCT target_id AS line_id FROM ({B.pairs(B.RAIL, B.ROAD, 10)}) EXCEPT SELECT target_id FROM ({B.pairs(B.RAIL, B.ROAD, 5)})")
def _(spark, d):
    return road_hits(spark, d, 10, inner=5).where("near = 0").select(F.col("target_id").alias("line_id"))


@query("q_common_blocks", f"SELECT x1 >> 9 AS bx, y1 >> 9 AS by FROM ({B.ROAD}) INTERSECT SELECT x1 >> 9, y1 >> 9 FROM ({B.RAIL})")
def _(spark, d):
    at = lambda m: m.select(F.shiftright("x1", 9).alias("bx"), F.shiftright("y1", 9).alias("by"))
    return at(road(spark, d)).intersect(at(line_map(spark, d, "rail")))


@query("q_map_union", f"SELECT line_id, 'road' AS theme FROM ({B.ROAD}) UNION SELECT line_id, 'rail' FROM ({B.RAIL})")
def _(spark, d):
    return road(spark, d).select("line_id", F.lit("road").alias("theme")).unionByName(line_map(spark, d, "rail").select("line_id", F.lit("rail").alias("theme"))).distinct()


# --- scalar functions --------------------------------------------------------------------------------------------
@query("q_math", f"SELECT line_id, abs(x2-x1) AS adx, least(x1,x2) AS lo, greatest(y1,y2) AS hi, ((x1-8192) % 360 + 360) % 360 AS m, x1 >> 3 AS r, x1 << 2 AS l, x1 & y1 AS a, x1 | y1 AS o, xor(x1, y1) AS x, round(sqrt(CAST({_LEN2_SQL} AS DOUBLE)), 6) AS len, round(atan2(CAST(y2-y1 AS DOUBLE), CAST(x2-x1 AS DOUBLE)), 6) AS ang, CAST(sign(x2-x1) AS BIGINT) AS sg FROM ({B.ROAD})")
def _(spark, d):
    dx, dy = F.col("x2") - F.col("x1"), F.col("y2") - F.col("y1")
    a, b = F.col("x1"), F.col("y1")
    return road(spark, d).select(
        "line_id", F.abs(dx).alias("adx"), F.least("x1", "x2").alias("lo"), F.greatest("y1", "y2").alias("hi"), F.pmod(a - 8192, F.lit(360)).alias("m"), F.shiftright(a, 3).alias("r"), F.shiftleft(a, 2).alias("l"),
        a.bitwiseAND(b).alias("a"), a.bitwiseOR(b).alias("o"), a.bitwiseXOR(b).alias("x"), F.round(F.sqrt(_len2().cast("double")), 6).alias("len"), F.round(F.atan2(dy.cast("double"), dx.cast("double")), 6).alias("ang"), F.signum(dx).cast("long").alias("sg"),
    )


@query("q_strings", f"SELECT line_id, upper(theme) AS up, lpad(CAST(line_id AS VARCHAR), 8, '0') AS padded, theme || '-' || CAST(line_id AS VARCHAR) AS name, substring(theme, 1, 3) AS head, CAST(length(theme) AS BIGINT) AS n, split_part(theme || '/' || CAST(x1 AS VARCHAR), '/', 2) AS tail FROM ({B.TRAIL})")
def _(spark, d):
    key = F.col("line_id").cast("string")
    return trail(spark, d).select(
        "line_id", F.upper("theme").alias("up"), F.lpad(key, 8, "0").alias("padded"), F.concat_ws("-", "theme", key).alias("name"), F.substring("theme", 1, 3).alias("head"), F.length("theme").cast("long").alias("n"),
        F.element_at(F.split(F.concat_ws("/", "theme", F.col("x1").cast("string")), "/"), 2).alias("tail"),
    )


@query("q_trail_by_day", "SELECT CAST(CAST(date_trunc('day', ts) AS DATE) AS VARCHAR) AS day, CAST(year(ts) AS BIGINT) AS y, CAST(month(ts) AS BIGINT) AS m, count(*) AS n, CAST(max(hour(ts)) AS BIGINT) AS last_hour, CAST(max(epoch_us(ts)) AS BIGINT) AS last_us, CAST(date_diff('day', DATE '2024-01-01', CAST(date_trunc('day', ts) AS DATE)) AS BIGINT) AS days FROM events GROUP BY ALL")
def _(spark, d):
    ts = F.col("ts").cast("timestamp")
    rows = read(spark, d, "events").select(F.date_trunc("day", ts).cast("date").alias("day"), F.year(ts).alias("y"), F.month(ts).alias("m"), F.hour(ts).alias("h"), F.unix_micros(ts).alias("us"))
    return as_long(rows.groupBy("day", "y", "m").agg(F.count("*").alias("n"), F.max("h").alias("last_hour"), F.max("us").alias("last_us")).withColumn("days", F.datediff("day", F.lit("2024-01-01").cast("date"))).withColumn("day", F.col("day").cast("string")))


@query("q_arrays", f"SELECT x1 >> 11 AS bx, array_to_string(list_sort(list(DISTINCT theme)), '|') AS themes, CAST(len(list(line_id)) AS BIGINT) AS n, CAST(list_sum(list_transform(list_filter(list(line_id), lambda v: v % 2 = 0), lambda v: v * 2)) AS BIGINT) AS doubled FROM ({B.TRAIL}) GROUP BY 1")
def _(spark, d):
    rows = trail(spark, d).groupBy(F.shiftright("x1", 11).alias("bx")).agg(F.collect_set("theme").alias("t"), F.collect_list("line_id").alias("ids"))
    even = F.transform(F.filter("ids", lambda v: v % 2 == 0), lambda v: v * 2)
    total = F.when(F.size(even) > 0, F.aggregate(even, F.lit(0).cast("long"), lambda a, v: a + v))
    return rows.select("bx", F.array_join(F.array_sort("t"), "|").alias("themes"), F.size("ids").cast("long").alias("n"), total.alias("doubled"))


@query("q_level_map", B.quadtree(B.RAIL, 8) + ", m AS (SELECT CAST(level AS BIGINT) AS level, count(*) AS n FROM (SELECT DISTINCT level, bx, by FROM leaf) GROUP BY 1) SELECT level, n FROM m")
def _(spark, d):
    per = quad(spark, d, "rail", 8).blocks.groupBy("level").agg(F.count("*").alias("n"))
    one = per.agg(F.map_from_entries(F.collect_list(F.struct("level", "n"))).alias("m"))
    return one.select(F.explode(F.array_sort(F.map_keys("m"))).alias("level"), "m").select(F.col("level").cast("long").alias("level"), F.element_at("m", F.col("level")).alias("n"))


@query("q_props_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, coalesce(CAST(json_extract_string(props, '$.none') AS BIGINT), -1) AS none, CAST(value AS DOUBLE) / nullif(CAST(json_extract_string(props, '$.k') AS BIGINT), 0) AS ratio FROM events")
def _(spark, d):
    k = F.from_json("props", "k long").getField("k")
    return read(spark, d, "events").select("event_id", k.alias("k"), F.coalesce(F.get_json_object("props", "$.none").cast("long"), F.lit(-1)).cast("long").alias("none"), F.try_divide(F.col("value"), F.nullif(k, F.lit(0))).alias("ratio"))


# --- windows of time: the batch twins of the stream --------------------------------------------------------------
_EV = "(SELECT *, CAST(epoch_us(ts) AS BIGINT) AS us FROM events)"


@query("q_tumbling", f"SELECT us // 3600000000 AS hour, event_type, count(*) AS n, round(sum(value), 4) AS total FROM {_EV} GROUP BY ALL")
def _(spark, d):
    w = F.window(F.col("ts").cast("timestamp"), "1 hour")
    rows = read(spark, d, "events").groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))
    return rows.select(F.floor(F.unix_micros("w.start") / 3600000000).alias("hour"), "event_type", "n", "total")


@query("q_sliding", f"SELECT us // 1800000000 - k AS half_hour, count(*) AS n FROM {_EV}, (SELECT unnest(range(2)) AS k) GROUP BY ALL")
def _(spark, d):
    w = F.window(F.col("ts").cast("timestamp"), "1 hour", "30 minutes")
    return read(spark, d, "events").groupBy(w.alias("w")).agg(F.count("*").alias("n")).select(F.floor(F.unix_micros("w.start") / 1800000000).alias("half_hour"), "n")


@query("q_session", f"SELECT user_id, min(us) AS start_us, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY us, event_id ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT *, CASE WHEN us - lag(us) OVER (PARTITION BY user_id ORDER BY us, event_id) < 21600000000 THEN 0 ELSE 1 END AS fresh FROM {_EV})) GROUP BY user_id, s")
def _(spark, d):
    w = F.session_window(F.col("ts").cast("timestamp"), "6 hours")
    return read(spark, d, "events").groupBy(w.alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.unix_micros("w.start").alias("start_us"), "n")


@query("q_block_growth", f"SELECT x2 >> 9 AS bx, y2 >> 9 AS by, count(*) AS n FROM ({B.TRAIL}) GROUP BY ALL")
def _(spark, d):
    from ..streaming.trails import block_counts

    return block_counts(trail(spark, d).select(F.col("x2").alias("x"), F.col("y2").alias("y")), 5)


def _cells(lines: str, level: int = 5) -> str:
    size = 16384 >> level
    wide = f"SELECT *, unnest(range(least(y1,y2)//{size}, greatest(y1,y2)//{size} + 1)) AS by FROM (SELECT *, unnest(range(least(x1,x2)//{size}, greatest(x1,x2)//{size} + 1)) AS bx FROM ({lines}))"
    return f"SELECT line_id, bx, by FROM ({wide}) e WHERE {B.in_block('e', f'(e.bx*{size})', f'(e.by*{size})', str(size))}"


def bucketed_pairs(spark, d):
    """Rail and road lines that share a block, from two tables bucketed by block: the join has no exchange."""
    held = {}
    for name in ("rail", "road"):
        path = f"{scratch_dir(spark)}/segspark-bucketed-{uuid.uuid4().hex}/{name}"
        table = f"segspark_{name}_{uuid.uuid4().hex[:12]}"
        held[name] = lineio.save_bucketed(Q.at_level(line_map(spark, d, name), 5), table, path)
    rail = held["rail"].select(F.col("line_id").alias("a"), *Q.BLOCK)
    return rail.hint("merge").join(held["road"].select(F.col("line_id").alias("b"), *Q.BLOCK), Q.BLOCK).select("a", "b")


@query("q_bucketed_join", f"SELECT s.line_id AS a, count(DISTINCT t.line_id) AS n FROM ({_cells(B.RAIL)}) s JOIN ({_cells(B.ROAD)}) t USING (bx, by) GROUP BY s.line_id")
def _(spark, d):
    return bucketed_pairs(spark, d).groupBy("a").agg(F.count_distinct("b").alias("n"))
