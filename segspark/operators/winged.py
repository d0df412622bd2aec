"""Partial winged edge and side keys of a planar map.

A side key is ``2 * line_id + side`` with side 0 left and 1 right of the line from source to destination. It also names a directed
half-edge: side 0 runs from source to destination, side 1 back; a face lies to the left of its half-edges. Angles only order
the half-edges around a vertex; two directions of this grid differ by more than double precision loses.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..model import LINE, MAX_LEVEL, require_schema


def half_edges(lines: DataFrame) -> DataFrame:
    """(side, vx, vy, dx, dy): each line leaving either of its endpoints."""
    require_schema(lines, LINE, "a line map")
    out = F.array(
        F.struct((2 * F.col("line_id")).alias("side"), F.col("x1").alias("vx"), F.col("y1").alias("vy"), (F.col("x2") - F.col("x1")).alias("dx"), (F.col("y2") - F.col("y1")).alias("dy")),
        F.struct((2 * F.col("line_id") + 1).alias("side"), F.col("x2").alias("vx"), F.col("y2").alias("vy"), (F.col("x1") - F.col("x2")).alias("dx"), (F.col("y1") - F.col("y2")).alias("dy")),
    )
    return lines.select(F.explode(out).alias("h")).select("h.*")


def around(lines: DataFrame) -> DataFrame:
    """(side, vx, vy, ccw, cw): of each half-edge leaving a vertex, the next ones counter-clockwise and clockwise there; itself if alone."""
    at = Window.partitionBy("vx", "vy").orderBy(F.atan2("dy", "dx"), "side")
    whole = at.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    rows = half_edges(lines)
    return rows.select(
        "side", "vx", "vy",
        F.coalesce(F.lead("side").over(at), F.first("side").over(whole)).alias("ccw"),
        F.coalesce(F.lag("side").over(at), F.last("side").over(whole)).alias("cw"),
    )


def twin(side: Column) -> Column:
    return side.bitwiseXOR(F.lit(1).cast("long"))


def winged_edge(lines: DataFrame) -> DataFrame:
    """(line_id, src_ccw, src_cw, dst_ccw, dst_cw): the half-edges of minimal and of maximal angle at both endpoints."""
    a = around(lines).withColumn("line_id", F.floor(F.col("side") / 2))
    at = lambda side, col: F.max(F.when(F.col("side") % 2 == side, F.col(col)))
    return a.groupBy("line_id").agg(at(0, "ccw").alias("src_ccw"), at(0, "cw").alias("src_cw"), at(1, "ccw").alias("dst_ccw"), at(1, "cw").alias("dst_cw"))


def initial_ids(wing: DataFrame) -> DataFrame:
    """(line_id, left_id, right_id): the least side key among a line's own and those that face it across its four wedges.

    A half-edge that leaves the vertex counter-clockwise faces with its right side, that is with its twin; one clockwise with its own.
    """
    own = 2 * F.col("line_id")
    return wing.select(
        "line_id",
        F.least(own, twin(F.col("src_ccw")), F.col("dst_cw")).alias("left_id"),
        F.least(own + 1, F.col("src_cw"), twin(F.col("dst_ccw"))).alias("right_id"),
    )


def next_side(lines: DataFrame) -> DataFrame:
    """(side, next): the half-edge that follows along the face: first clockwise, at the head, from the way back."""
    return around(lines).select(twin(F.col("side")).alias("side"), F.col("cw").alias("next"), "vx", "vy")


def trailing_zeros(v: Column) -> Column:
    """Number of trailing zero bits; for 0, of the whole grid."""
    return F.when(v == 0, F.lit(MAX_LEVEL)).otherwise(F.length(F.bin(v.bitwiseAND(-v))) - 1)


def closing_level(vx: Column, vy: Column) -> Column:
    """The deepest quadtree level with a block that holds the vertex strictly inside; 0 on the grid's border."""
    least = lambda v: F.when(v == 0, F.lit(0)).otherwise(F.greatest(F.lit(0), F.lit(MAX_LEVEL - 1) - trailing_zeros(v)))
    return F.least(least(vx), least(vy)).cast("int")


def vertex_degree(lines: DataFrame) -> DataFrame:
    return half_edges(lines).groupBy("vx", "vy").agg(F.count("*").alias("degree"))


def edges_at_vertex(lines: DataFrame, x: int, y: int) -> DataFrame:
    """(place, side): half-edges that leave a vertex, counted from 1 in counter-clockwise order of direction."""
    at = Window.orderBy(F.atan2("dy", "dx"), "side")  # the lines of one vertex
    return half_edges(lines).where((F.col("vx") == x) & (F.col("vy") == y)).select(F.row_number().over(at).cast("long").alias("place"), "side")
