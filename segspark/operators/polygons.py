"""Polygonization: the faces of a planar map, each named by the least side key on its border.

``polygonize`` follows each side to the next along its face and doubles the reach in every round. ``polygonize_over`` works inside
the leaves of an index and merges siblings upward (``merging``). ``polygonize_flat`` is the index-free baseline: lines meet at
their endpoints, and names spread from line to line over the whole map. All give the same names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import LINE
from ..plans.graph import components
from ..plans.scratch import stored
from .merging import REGION, Merging, over_quadtree, over_tree
from .quadtree import QuadIndex
from .rtree import BOX, TreeIndex
from .winged import half_edges, next_side

MAX_DOUBLINGS = 64


def validate_planar(lines: DataFrame) -> DataFrame:
    """Vertices at which two lines leave in one direction: such overlaps make faces ambiguous. Empty for a planar map."""
    return half_edges(lines).groupBy("vx", "vy", F.atan2("dy", "dx").alias("direction")).agg(F.count("*").alias("n")).where("n > 1")


def as_assignment(labels: DataFrame) -> DataFrame:
    """(line_id, left_id, right_id) from (side, face)."""
    line_id = F.floor(F.col("side") / 2).alias("line_id")
    side = lambda s: F.min(F.when(F.col("side") % 2 == s, F.col("face")))
    return labels.groupBy(line_id).agg(side(0).alias("left_id"), side(1).alias("right_id"))


def polygonize(lines: DataFrame) -> DataFrame:
    """(line_id, left_id, right_id), by pointer doubling: about log2 of the longest border in rounds, one self-join each."""
    state = stored(next_side(lines).select("side", "next", F.least("side", "next").alias("face")), "sides")
    for _ in range(MAX_DOUBLINGS):
        ahead = state.select(F.col("side").alias("n"), F.col("next").alias("next2"), F.col("face").alias("face2"))
        state = stored(state.join(ahead, F.col("next") == F.col("n")).select("side", F.col("next2").alias("next"), F.least("face", "face2").alias("face"), (F.col("face2") < F.col("face")).alias("moved")), "doubled")
        if state.where("moved").isEmpty():
            return as_assignment(state)
        state = state.drop("moved")
    raise RuntimeError("faces did not settle")


def merging_over(index: QuadIndex | TreeIndex) -> Merging:
    """The merges of siblings over a built index: what leaves know, renames and costs."""
    if isinstance(index, QuadIndex):
        return over_quadtree(index)
    return over_tree(index, REGION if "rx0" in index.nodes.columns else list(BOX))


def polygonize_over(index: QuadIndex | TreeIndex) -> DataFrame:
    """(line_id, left_id, right_id) by hierarchical merging over a quadtree, R-tree or R+-tree."""
    return merging_over(index).assignment()


def polygonize_flat(lines: DataFrame) -> DataFrame:
    """The index-free baseline: each line tells its names to all that share an endpoint with it, over the whole map, until no name changes."""
    wedges = stored(next_side(lines).select(F.col("side").alias("a"), F.col("next").alias("b")), "wedges")
    found = components(wedges.where("a <> b"), "a", "b").select(F.col("node").alias("a"), F.col("component").alias("face"))
    return as_assignment(wedges.select("a").distinct().join(found, "a", "left").select(F.col("a").alias("side"), F.coalesce("face", "a").alias("face")))


def face_sides(lines: DataFrame, assignment: DataFrame) -> DataFrame:
    """(face_id, side, ax, ay, bx, by): the directed half-edges of each face."""
    both = lines.select(*LINE).join(assignment, "line_id")
    out = F.array(
        F.struct(F.col("left_id").alias("face_id"), (2 * F.col("line_id")).alias("side"), F.col("x1").alias("ax"), F.col("y1").alias("ay"), F.col("x2").alias("bx"), F.col("y2").alias("by")),
        F.struct(F.col("right_id").alias("face_id"), (2 * F.col("line_id") + 1).alias("side"), F.col("x2").alias("ax"), F.col("y2").alias("ay"), F.col("x1").alias("bx"), F.col("y1").alias("by")),
    )
    return both.select(F.explode(out).alias("h")).select("h.*")


def faces(lines: DataFrame, assignment: DataFrame) -> DataFrame:
    """(face_id, n_sides, area2, is_outer): twice the signed area is positive for bounded faces."""
    sides = face_sides(lines, assignment)
    area2 = F.sum(F.col("ax") * F.col("by") - F.col("ay") * F.col("bx"))
    return sides.groupBy("face_id").agg(F.count("*").alias("n_sides"), area2.alias("area2")).withColumn("is_outer", F.col("area2") <= 0)


def face_rings(lines: DataFrame, assignment: DataFrame) -> DataFrame:
    """(face_id, position, x, y): border vertices in order from the face's own side; places come from list ranking by doubling."""
    state = next_side(lines).select("side", "next").join(face_sides(lines, assignment), "side")
    state = stored(state.select("side", "face_id", "ax", "ay", F.when(F.col("next") == F.col("face_id"), F.lit(None).cast("long")).otherwise(F.col("next")).alias("next"), F.when(F.col("next") == F.col("face_id"), 0).otherwise(1).cast("long").alias("left")), "rings")
    for _ in range(MAX_DOUBLINGS):
        ahead = state.select(F.col("side").alias("n"), F.col("next").alias("next2"), F.col("left").alias("left2"))
        if state.where("next is not null").isEmpty():
            break
        state = stored(state.join(ahead, F.col("next") == F.col("n"), "left").select("side", "face_id", "ax", "ay", F.col("next2").alias("next"), (F.col("left") + F.coalesce("left2", F.lit(0))).alias("left")), "ranked")
    sizes = state.groupBy("face_id").agg(F.count("*").alias("size"))
    return state.join(sizes, "face_id").select("face_id", (F.col("size") - 1 - F.col("left")).alias("position"), F.col("ax").alias("x"), F.col("ay").alias("y"))


def face_adjacency(assignment: DataFrame) -> DataFrame:
    """(face_a, face_b): pairs of different faces that share a line."""
    return assignment.where("left_id <> right_id").select(F.least("left_id", "right_id").alias("face_a"), F.greatest("left_id", "right_id").alias("face_b")).distinct()


def dangling(assignment: DataFrame) -> DataFrame:
    """Lines with one face on both sides."""
    return assignment.where("left_id = right_id").select("line_id")


def edges_of_face(assignment: DataFrame, face_id: int) -> DataFrame:
    return assignment.where((F.col("left_id") == face_id) | (F.col("right_id") == face_id)).select("line_id")


def corridor(lines: DataFrame, assignment: DataFrame, face_id: int, target: DataFrame, r: int) -> DataFrame:
    """Target lines within ``r`` of the border of one face."""
    from .distance_join import distance_join

    border = lines.join(edges_of_face(assignment, face_id), "line_id", "left_semi")
    return distance_join(border, target, r, strategy="quad_leaf")
