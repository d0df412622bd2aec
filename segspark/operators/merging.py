"""Hierarchical polygonization: faces inside each leaf first, then siblings merged into their parents up to the root.

A row is a line in a node, with the names of the faces on its two sides as far as the node knows them; a name is the least side
key known of a face. A node works on its own rows alone. It brings together the copies of a line that its children hold, and
joins sides across the wedges of those vertices that it closes, that is where no line outside the node can still come between;
names found equal become the least of them. Only rows that a line or vertex outside may still change move up, and of what
changed only the pairs of old and new names are kept. The pairs are composed once, after the root.

A node's rows above the leaves are those of its children's borders, so a task holds borders, not interiors. A level of which one
node has more than ``LARGE_NODE`` rows is merged by distributed joins instead.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from math import atan2

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import geom
from ..model import LINE
from ..plans.graph import components
from ..plans.scratch import stored
from .quadtree import QuadIndex
from .rtree import BOX, TreeIndex
from .winged import closing_level, half_edges

LARGE_NODE = 500_000
SMALL_LEVEL = 200_000
REGION = ["rx0", "ry0", "rx1", "ry1"]
ENDS = ["now1", "now2", "open1", "open2"]
KIND = "kind int, node string, line_id long, x1 long, y1 long, x2 long, y2 long, c1 int, c2 int, left_id long, right_id long, is_open boolean, a long, b long"
ROW, RENAME, COST = 0, 1, 2


@dataclass
class Merging:
    """``local``: (line_id, left_id, right_id) as the leaves know them; ``renames``: (old, new, depth); ``cost``: (depth, nodes, rows, duplicates, links, updates, children)."""

    local: DataFrame
    renames: DataFrame
    cost: DataFrame

    def assignment(self) -> DataFrame:
        return compose(self.local, self.renames)


def compose(local: DataFrame, renames: DataFrame) -> DataFrame:
    """(line_id, left_id, right_id) with the names that all renames, taken together, lead to; chains of any length and order."""
    final = stored(components(renames, "old", "new", small=SMALL_LEVEL), "composed")
    one = local.groupBy("line_id").agg(F.min("left_id").alias("left_id"), F.min("right_id").alias("right_id"))
    for side in ("left_id", "right_id"):
        renamed = final.select(F.col("node").alias(side), F.col("component").alias("to"))
        one = one.join(renamed, side, "left").withColumn(side, F.coalesce("to", side)).drop("to")
    return one.select("line_id", "left_id", "right_id")


def _merge_node(rows: list[tuple], leaf: bool):
    """What one node does. Rows: (line, x1, y1, x2, y2, c1, c2, left, right, now1, now2, open1, open2, child)."""
    up: dict[int, int] = {}

    def find(x: int) -> int:
        while up.setdefault(x, x) != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    def union(x: int, y: int) -> None:
        x, y = find(x), find(y)
        up[max(x, y)] = min(x, y)

    lines: dict[int, list] = {}
    duplicates = 0
    for r in rows:
        held = lines.get(r[0])
        if held is None:
            lines[r[0]] = [r, r[11] or r[12]]
            find(r[7])
            find(r[8])
        else:  # a line that several children hold has one pair of names
            duplicates += 1
            union(r[7], held[0][7])
            union(r[8], held[0][8])
            held[1] = held[1] or r[11] or r[12]
    spokes: dict[tuple, list] = {}
    for line, (r, _) in lines.items():
        _, x1, y1, x2, y2, _, _, left, right, now1, now2 = r[:11]
        if now1:
            spokes.setdefault((x1, y1), []).append((atan2(y2 - y1, x2 - x1), 2 * line, left, right))
        if now2:
            spokes.setdefault((x2, y2), []).append((atan2(y1 - y2, x1 - x2), 2 * line + 1, right, left))
    links = 0
    for around in spokes.values():  # across each wedge: the right of a half-edge and the left of the next one clockwise
        around.sort()
        links += len(around)
        for i, (_, _, _, behind) in enumerate(around):
            union(behind, around[i - 1][2])
    names = {x: find(x) for x in list(up)}
    changed = [(x, y) for x, y in names.items() if x != y]
    kept = [(*r[:7], names[r[7]], names[r[8]], is_open) for r, is_open in lines.values() if leaf or is_open]
    return kept, changed, (len(rows), duplicates, links)


def _merge_small(rows: DataFrame, leaf: bool) -> DataFrame:
    """All nodes of a level, each in one task, streamed in order."""

    def run(batches):
        node, held = None, []
        out: list[list] = [[] for _ in range(14)]

        def put(*row) -> None:
            for col, v in zip(out, row):
                col.append(v)

        def close() -> None:
            kept, changed, (n, dup, links) = _merge_node(held, leaf)
            for k in kept:
                put(ROW, node, *k, None, None)
            if not leaf:
                for old, new in changed:
                    put(RENAME, node, *[None] * 10, old, new)
            put(COST, node, n, dup, links, len(changed), len({r[13] for r in held}), *[None] * 7)

        kinds = [pa.int32(), pa.string(), *[pa.int64()] * 5, pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.bool_(), *[pa.int64()] * 2]
        names = [c.split()[0] for c in KIND.split(", ")]

        def batch() -> pa.RecordBatch:
            made = pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds)], names)
            for c in out:
                c.clear()
            return made

        for b in batches:
            cols = [c.to_pylist() for c in b.columns]
            for key, *r in zip(*cols):
                if key != node:
                    if held:
                        close()
                        if len(out[0]) > 20_000:
                            yield batch()
                    node, held = key, []
                held.append(tuple(r))
        if held:
            close()
        yield batch()

    dealt = rows.repartition("node").sortWithinPartitions("node", "line_id", "child")
    return dealt.select("node", *LINE, "c1", "c2", "left_id", "right_id", *ENDS, "child").mapInArrow(run, KIND)


def _merge_large(rows: DataFrame, leaf: bool) -> DataFrame:
    """The same by joins and windows on vertices and lines, so that no task holds a node. Names are global: equal names are one face anywhere."""
    one = rows.groupBy("node", *LINE, "c1", "c2").agg(F.min("left_id").alias("l"), F.min("right_id").alias("r"), *[F.bool_or(c).alias(c) for c in ENDS], F.count("*").alias("copies"))
    one = stored(one, "lines-of-level")
    same = rows.join(one.select("node", "line_id", "l", "r"), ["node", "line_id"])
    edges = same.select(F.col("left_id").alias("x"), F.col("l").alias("y")).unionAll(same.select("right_id", "r"))
    out = F.array(
        F.struct(F.col("now1").alias("now"), F.col("x1").alias("vx"), F.col("y1").alias("vy"), F.atan2(F.col("y2") - F.col("y1"), F.col("x2") - F.col("x1")).alias("angle"), (2 * F.col("line_id")).alias("side"), F.col("l").alias("ahead"), F.col("r").alias("behind")),
        F.struct(F.col("now2").alias("now"), F.col("x2").alias("vx"), F.col("y2").alias("vy"), F.atan2(F.col("y1") - F.col("y2"), F.col("x1") - F.col("x2")).alias("angle"), (2 * F.col("line_id") + 1).alias("side"), F.col("r").alias("ahead"), F.col("l").alias("behind")),
    )
    spokes = one.select("node", F.explode(out).alias("h")).where("h.now").select("node", "h.*")
    at = Window.partitionBy("node", "vx", "vy").orderBy("angle", "side")
    whole = at.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    wedges = stored(spokes.select("node", F.col("behind").alias("x"), F.coalesce(F.lag("ahead").over(at), F.last("ahead").over(whole)).alias("y")), "wedges")
    found = stored(components(edges.unionAll(wedges.select("x", "y")), "x", "y"), "names").where("node <> component")
    kept = one.withColumn("is_open", F.col("open1") | F.col("open2"))
    kept = kept if leaf else kept.where("is_open")
    for c in ("l", "r"):
        kept = kept.join(found.select(F.col("node").alias(c), F.col("component").alias("to")), c, "left").withColumn(c, F.coalesce("to", c)).drop("to")
    null = lambda kind: F.lit(None).cast(kind)
    as_rows = kept.select(F.lit(ROW).alias("kind"), "node", *LINE, "c1", "c2", F.col("l").alias("left_id"), F.col("r").alias("right_id"), "is_open", *[null("long").alias(c) for c in "ab"])
    renamed = found.select(F.lit(RENAME).alias("kind"), null("string").alias("node"), *[null("long").alias(c) for c in LINE], null("int").alias("c1"), null("int").alias("c2"), null("long").alias("left_id"), null("long").alias("right_id"), null("boolean").alias("is_open"), F.col("node").alias("a"), F.col("component").alias("b"))
    sums = rows.groupBy("node").agg(F.count("*").alias("n"), F.count_distinct("line_id").alias("own"), F.count_distinct("child").alias("kids"))
    linked = wedges.groupBy(F.col("node").alias("at")).agg(F.count("*").alias("links"))
    cost = sums.join(linked, F.col("node") == F.col("at"), "left").select(F.lit(COST).alias("kind"), "node", F.col("n").alias("line_id"), (F.col("n") - F.col("own")).alias("x1"), F.coalesce("links", F.lit(0)).alias("y1"), null("long").alias("x2"), F.col("kids").alias("y2"), null("int").alias("c1"), null("int").alias("c2"), null("long").alias("left_id"), null("long").alias("right_id"), null("boolean").alias("is_open"), *[null("long").alias(c) for c in "ab"])
    return as_rows.unionByName(renamed if not leaf else renamed.limit(0)).unionByName(cost)


def _states(rows: DataFrame, depth: Column, leaf: bool) -> DataFrame:
    """``rows`` with now1, now2 (the node closes the line's endpoint here) and open1, open2 (it is closed further up or elsewhere)."""
    box = [F.col(c) for c in REGION]
    for k in "12":
        x, y, c = F.col(f"x{k}"), F.col(f"y{k}"), F.col(f"c{k}")
        inside = (x >= box[0]) & (x <= box[2]) & (y >= box[1]) & (y <= box[3])
        rows = rows.withColumns({f"now{k}": inside & ((c >= depth) if leaf else (c == depth)), f"open{k}": ~(inside & (c >= depth))})
    return rows


def merge_upward(leaves: DataFrame, height: int, parents) -> Merging:
    """``leaves``: (node, depth, line, c1, c2, region); ``parents(rows, depth)`` gives rows with a ``child`` of depth + 1 their parent at ``depth``, with its region."""
    carried = [*LINE, "c1", "c2", "left_id", "right_id"]
    renames, costs = [], []

    def merged(rows: DataFrame, leaf: bool, depth: int) -> DataFrame:
        rows = stored(rows.select("node", "child", *carried, *ENDS), f"level{depth}")
        most = rows.groupBy("node").count().agg(F.max("count")).first()[0] or 0
        out = stored((_merge_large if most > LARGE_NODE else _merge_small)(rows, leaf), f"merged{depth}")
        cost = [F.col("line_id").alias("rows"), F.col("x1").alias("duplicates"), F.col("y1").alias("links"), F.col("x2").alias("updates"), F.col("y2").alias("children")]
        costs.append(out.where(F.col("kind") == COST).select(F.lit(depth).alias("depth"), "node", *cost))
        if not leaf:
            renames.append(out.where(F.col("kind") == RENAME).select(F.col("a").alias("old"), F.col("b").alias("new"), F.lit(depth).alias("depth")))
        return out.where(F.col("kind") == ROW).select("node", *carried, "is_open")

    own = leaves.withColumns({"left_id": 2 * F.col("line_id"), "right_id": 2 * F.col("line_id") + 1, "child": F.col("node")})
    named = merged(_states(own, F.col("depth"), True), True, -1)
    started = stored(named.where("is_open").join(leaves.select("node", "depth").distinct(), "node"), "opened")
    moving = None
    for depth in range(height - 1, -1, -1):
        entering = started.where(F.col("depth") == depth + 1).drop("depth")
        entering = entering if moving is None else entering.unionByName(moving)
        rows = parents(entering.withColumnRenamed("node", "child"), depth)
        moving = merged(_states(rows, F.lit(depth), False), False, depth).where("is_open")
    log = reduce(DataFrame.unionByName, renames) if renames else leaves.sparkSession.createDataFrame([], "old long, new long, depth int")
    return Merging(named.select("line_id", "left_id", "right_id"), log, reduce(DataFrame.unionByName, costs))


def over_quadtree(index: QuadIndex) -> Merging:
    """Blocks merge by fours: a parent's address is arithmetic, and so is where a vertex closes."""
    key = F.concat_ws("/", "level", "bx", "by")
    block = geom.block_box(F.col("level"), F.col("bx"), F.col("by"))
    rows = index.qedges.select(key.alias("node"), F.col("level").alias("depth"), *LINE, *[closing_level(F.col(f"x{k}"), F.col(f"y{k}")).alias(f"c{k}") for k in "12"], *[c.alias(n) for c, n in zip(block, REGION)])
    height = index.blocks.agg(F.max("level")).first()[0] or 0

    def parents(rows: DataFrame, depth: int) -> DataFrame:
        at = F.split("child", "/")
        px, py = (F.shiftright(at[i].cast("long"), 1) for i in (1, 2))
        b = geom.block_box(F.lit(depth), px, py)
        return rows.withColumns({"node": F.concat_ws("/", F.lit(depth), px, py), **{n: c for n, c in zip(REGION, b)}})

    return merge_upward(rows, height, parents)


def closing_in_tree(lines: DataFrame, index: TreeIndex, region: list[str] = BOX) -> DataFrame:
    """(vx, vy, depth): a vertex closes at the lowest node that holds it alone on its level, found by descent from the root, which has depth 0."""
    at = half_edges(lines).select("vx", "vy").distinct()
    inside = geom.boxes_touch((F.col("vx"), F.col("vy"), F.col("vx"), F.col("vy")), tuple(F.col(c) for c in region))
    nodes = index.nodes.select("node_id", F.col("level").alias("nl"), F.col("parent").alias("np"), *region)
    held = at.join(F.broadcast(nodes.where(F.col("nl") == index.height).select("node_id", *region)), inside).select("vx", "vy", "node_id")  # the one root
    known = at.withColumn("depth", F.lit(0))
    for nl in range(index.height - 1, -1, -1):
        kids = nodes.where(F.col("nl") == nl).select(F.col("node_id").alias("kid"), "np", *region)
        held = stored(held.join(kids, F.col("node_id") == F.col("np")).where(inside).select("vx", "vy", F.col("kid").alias("node_id")), f"held{nl}")
        alone = held.groupBy("vx", "vy").agg(F.count("*").alias("n")).where("n = 1").select("vx", "vy", F.lit(index.height - nl).alias("depth"))
        known = known.unionByName(alone)
    return known.groupBy("vx", "vy").agg(F.max("depth").alias("depth"))


def over_tree(index: TreeIndex, region: list[str] = BOX) -> Merging:
    """R-tree and R+-tree nodes merge up to their capacity at once; which nodes meet a vertex has to be looked up."""
    lines = index.entries.select(*LINE).distinct()
    closing = stored(closing_in_tree(lines, index, region), "closing")
    boxes = index.nodes.where("level = 0").select(F.col("node_id").alias("leaf"), *[F.col(c).alias(n) for c, n in zip(region, REGION)])
    rows = index.entries.select(*LINE, "leaf").join(boxes, "leaf")
    for k in "12":
        rows = rows.join(closing.select(F.col("vx").alias(f"x{k}"), F.col("vy").alias(f"y{k}"), F.col("depth").alias(f"c{k}")), [f"x{k}", f"y{k}"])
    name = F.concat_ws("/", F.lit(index.height), F.col("leaf"))
    rows = rows.select(name.alias("node"), F.lit(index.height).alias("depth"), *LINE, "c1", "c2", *REGION)

    def parents(rows: DataFrame, depth: int) -> DataFrame:
        level = index.height - depth
        kids = index.nodes.where(F.col("level") == level - 1).select("node_id", "parent")
        own = index.nodes.where(F.col("level") == level).select(F.col("node_id").alias("pid"), *[F.col(c).alias(n) for c, n in zip(region, REGION)])
        table = kids.join(own, F.col("parent") == F.col("pid")).select(F.concat_ws("/", F.lit(depth + 1), F.col("node_id")).alias("child"), F.concat_ws("/", F.lit(depth), F.col("parent")).alias("node"), *REGION)
        return rows.join(table, "child")

    return merge_upward(rows, index.height, parents)


def merge_costs(merging: Merging) -> DataFrame:
    """(depth, nodes, rows, duplicates, links, updates, fanin) of each round of merges; depth -1 is the work inside the leaves."""
    sums = [F.sum(c).cast("long").alias(c) for c in ("rows", "duplicates", "links", "updates")]
    return merging.cost.groupBy(F.col("depth").cast("long").alias("depth")).agg(F.count("*").alias("nodes"), *sums, F.max("children").cast("long").alias("fanin"))
