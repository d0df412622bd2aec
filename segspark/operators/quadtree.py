"""Bucket quadtree: regular, disjoint blocks, split while they hold more than ``b`` lines.

A block's address is arithmetic, so the tree is a set of (level, bx, by) rows and a set of (line, block) rows; a block splits if its
own count exceeds ``b``, so the shape depends on nothing else, and a round may look several levels ahead. Each round
is one count per block with map-side combine and one join of the counts back; only blocks over capacity go on. Blocks of at most
``local_rows`` lines are finished in one task each, so the number of rounds follows the map's size over that number, not its depth.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import geom
from ..functions.morton import morton
from ..model import GRID, LINE, MAX_LEVEL, require_schema
from ..plans.scratch import stored
from .local import LOCAL_ROWS, column_spans, grid_counts, quad_counts, quad_leaves

BLOCK = ["level", "bx", "by"]
BROADCAST_BLOCKS = 1_000_000
#: The deepest level whose blocks every task counts in a table of its own.
COUNTED_LEVEL = 11


@dataclass
class QuadIndex:
    """``qedges``: one row per line and leaf it meets; ``blocks``: the leaves that hold lines, with their counts."""

    qedges: DataFrame
    blocks: DataFrame
    b: int
    max_level: int
    rounds: int


def children(rows: DataFrame, split: str = "four_way") -> DataFrame:
    """Each line of a block once for every child block it meets; ``two_stage`` splits on x first, then on y."""
    level = F.col("level") + 1
    if split == "four_way":
        made = F.array(*[F.struct((2 * F.col("bx") + i).alias("bx"), (2 * F.col("by") + j).alias("by")) for i in (0, 1) for j in (0, 1)])
        out = rows.withColumn("c", F.explode(made)).withColumns({"level": level.cast("int"), "bx": F.col("c.bx"), "by": F.col("c.by")}).drop("c")
        return out.where(geom.line_in_box(geom.line(), geom.block_box(F.col("level"), F.col("bx"), F.col("by"))))
    if split != "two_stage":
        raise ValueError("split is four_way or two_stage")
    halves = rows.withColumn("i", F.explode(F.array(F.lit(0), F.lit(1))))
    xlo, ylo, xhi, yhi = geom.block_box(level, 2 * F.col("bx") + F.col("i"), 2 * F.col("by"))
    up = geom.block_box(F.col("level"), F.col("bx"), F.col("by"))[3]
    halves = halves.where(geom.line_in_box(geom.line(), (xlo, ylo, xhi, up)))
    quarters = halves.withColumn("j", F.explode(F.array(F.lit(0), F.lit(1))))
    quarters = quarters.withColumns({"level": level.cast("int"), "bx": 2 * F.col("bx") + F.col("i"), "by": 2 * F.col("by") + F.col("j")}).drop("i", "j")
    return quarters.where(geom.line_in_box(geom.line(), geom.block_box(F.col("level"), F.col("bx"), F.col("by"))))


def descend(live: DataFrame, at: int, steps: int, split: str) -> DataFrame:
    """Lines with the blocks that they meet on each of the ``steps`` levels below ``at``, in one narrow pass."""
    if split == "two_stage":
        layers = [live]
        for _ in range(steps):
            layers.append(children(layers[-1], split))
        return reduce(DataFrame.unionByName, layers[1:])
    rows = live
    for level in range(at, at + steps):
        kids = [
            F.when((F.col("level") == level) & geom.line_in_box(geom.line(), geom.block_box(F.lit(level + 1), 2 * F.col("bx") + i, 2 * F.col("by") + j)), F.struct(F.lit(level + 1).alias("l"), (2 * F.col("bx") + i).alias("x"), (2 * F.col("by") + j).alias("y")))
            for i in (0, 1)
            for j in (0, 1)
        ]
        own = [] if level == at else [F.struct(F.col("level").alias("l"), F.col("bx").alias("x"), F.col("by").alias("y"))]
        # Compacting before the explode keeps the tests from being pushed down and evaluated once more.
        rows = rows.withColumn("c", F.explode(F.array_compact(F.array(*own, *kids)))).withColumns({"level": F.col("c.l"), "bx": F.col("c.x"), "by": F.col("c.y")}).drop("c")
    return rows


def _finished(rows: DataFrame, b: int, max_level: int, limit: int) -> DataFrame:
    """The leaves below each block of ``rows``, a block in a task; a block whose rows grow beyond ``limit`` comes back part split."""
    names = [*LINE, *BLOCK, "n"]

    def finish(held: pa.Table) -> pa.Table:
        own = np.column_stack([held.column(c).to_numpy() for c in LINE])
        level, bx, by = (held.column(c)[0].as_py() for c in BLOCK)
        parts = [np.column_stack((own[r], np.full(len(r), lv), x, y, n)) for r, lv, x, y, n in quad_leaves(own[:, 1:], level, bx, by, b, max_level, limit)]
        made = np.concatenate(parts)
        return pa.table({c: pa.array(made[:, i], pa.int32() if c == "level" else pa.int64()) for i, c in enumerate(names)})

    schema = ", ".join(f"`{c}` {'int' if c == 'level' else 'long'}" for c in names)
    return rows.select(names).groupBy(*BLOCK).applyInArrow(finish, schema)


def build_quadtree(lines: DataFrame, b: int = 8, max_level: int = MAX_LEVEL, step: int = 2, split: str = "four_way", local_rows: int = LOCAL_ROWS) -> QuadIndex:
    """``step`` 1 is the level-synchronous build; a larger step takes that many levels in one round. With ``local_rows`` 0 all is done by rounds."""
    if b < 1 or not 0 <= max_level <= MAX_LEVEL or step < 1 or local_rows < 0:
        raise ValueError("b and step are 1 or more, max_level 0 to 14, local_rows 0 or more")
    require_schema(lines, LINE, "a line map")
    live = lines.select(*[F.col(c).cast("long").alias(c) for c in LINE], F.lit(0).alias("level"), F.lit(0).cast("long").alias("bx"), F.lit(0).cast("long").alias("by"))
    live = stored(live, "lines")
    total = live.count()
    first = live.withColumn("n", F.lit(total).cast("long"))
    done, small, rounds, at = [], [], 0, 0
    if total <= b or max_level == 0:
        done.append(first)
    elif total <= local_rows:
        small.append(first)
    else:
        while True:
            ahead = min(step, max_level - at)
            rows = stored(descend(live, at, ahead, split), f"descended{rounds}")
            counts = rows.groupBy(*BLOCK).agg(F.count("*").alias("n"))
            parents = counts.select((F.col("level") + 1).alias("pl"), F.col("bx").alias("px"), F.col("by").alias("py"), F.col("n").alias("above"))
            over = counts.join(
                parents, (F.col("level") == F.col("pl")) & (F.floor(F.col("bx") / 2) == F.col("px")) & (F.floor(F.col("by") / 2) == F.col("py")), "left"
            ).select(*BLOCK, "n", F.coalesce("above", F.lit(b + 1)).alias("above"))
            over = over.where(F.col("above") > b)  # of the blocks looked at, those that are in the tree
            rounds, at = rounds + 1, at + ahead
            frozen = (F.col("n") <= b) | (F.col("level") == max_level)
            keep = stored(over.where(frozen | (F.col("level") == at)).drop("above"), f"blocks{rounds}")
            if keep.count() <= BROADCAST_BLOCKS:  # else both sides are shuffled by block
                keep = F.broadcast(keep)
            found = stored(rows.join(keep, BLOCK), f"round{rounds}")
            done.append(found.where(frozen))
            if at == max_level:
                break
            if local_rows:
                small.append(found.where(~frozen & (F.col("n") <= local_rows)))
            live = found.where(~frozen & (F.col("n") > local_rows)).drop("n")
            if live.isEmpty():
                break
    if small:
        open_blocks = (F.col("n") > b) & (F.col("level") < max_level)
        left = reduce(DataFrame.unionByName, small)
        while not left.isEmpty():
            rounds += 1
            found = stored(_finished(left, b, max_level, 2 * local_rows), f"finished{rounds}")
            done.append(found.where(~open_blocks))
            left = found.where(open_blocks)
    rows = reduce(DataFrame.unionByName, done)
    blocks = rows.groupBy(*BLOCK).agg(F.count("*").alias("n")).withColumns({"morton": morton(F.col("bx"), F.col("by")), "overflow": F.col("n") > b})
    return QuadIndex(rows.drop("n"), blocks, b, max_level, rounds)


def count_blocks(lines: DataFrame, b: int = 8, max_level: int = MAX_LEVEL, local_rows: int = LOCAL_ROWS) -> tuple[DataFrame, int]:
    """The ``blocks`` of ``build_quadtree``, and the number of lines, without the rows of lines and leaves, of which a dense map has far more than lines.

    Lines go once to the blocks of a level where a block fits in a task; blocks above that level that need no split are found by their counts.
    """
    require_schema(lines, LINE, "a line map")
    spark, ends = lines.sparkSession, LINE[1:]
    live = lines.select(*[F.col(c).cast("long").alias(c) for c in ends])
    total, top = live.count(), 0
    while total > b and top < min(max_level, COUNTED_LEVEL) and total > local_rows // 16 * 4**top:
        top += 1
    coordinates = lambda held: np.column_stack([held.column(c).to_numpy() for c in ends])

    def count(batches):
        grids = [np.zeros((1 << k, 1 << k), np.int64) for k in range(top + 1)]
        for batch in batches:
            for k in range(1, top + 1):
                grids[k] += grid_counts(coordinates(batch), 0, 0, 0, k)
            grids[0] += batch.num_rows
        for k, n in enumerate(grids):
            i, j = np.nonzero(n)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(i), k), pa.int32()), pa.array(i, pa.int64()), pa.array(j, pa.int64()), pa.array(n[i, j])], [*BLOCK, "n"])

    held = live.mapInArrow(count, "level int, bx long, `by` long, n long")
    counts = stored(held.groupBy(*BLOCK).agg(F.sum("n").alias("n")), "block-counts")
    parents = counts.select((F.col("level") + 1).alias("pl"), F.col("bx").alias("px"), F.col("by").alias("py"), F.col("n").alias("above"))
    up = (F.col("level") == F.col("pl")) & (F.floor(F.col("bx") / 2) == F.col("px")) & (F.floor(F.col("by") / 2) == F.col("py"))
    tree = counts.join(parents, up, "left").where(F.coalesce("above", F.lit(b + 1)) > b).select(*BLOCK, "n")
    frozen = (F.col("n") <= b) | (F.col("level") == max_level)
    deep = stored(tree.where(~frozen & (F.col("level") == top)).select("bx", "by"), "deep")

    def deal(batches):
        for batch in batches:
            seg = coordinates(batch)
            for row, x, low, high in column_spans(seg, GRID >> top, (0, 0), 1 << top):
                n = high - low + 1
                row, x, y = np.repeat(row, n), np.repeat(x, n), np.arange(n.sum()) + np.repeat(low - np.cumsum(n) + n, n)
                yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(c)) for c in (*seg[row].T, x, y)], [*ends, "bx", "by"])

    def finish(held: pa.Table) -> pa.Table:
        made = quad_counts(coordinates(held), top, held.column("bx")[0].as_py(), held.column("by")[0].as_py(), b, max_level, 2 * LOCAL_ROWS)
        return pa.table({c: pa.array(np.ascontiguousarray(made[:, i]), pa.int32() if c == "level" else pa.int64()) for i, c in enumerate([*BLOCK, "n"])})

    dealt = live.mapInArrow(deal, ", ".join(f"`{c}` long" for c in (*ends, "bx", "by"))) if top else live.withColumns({"bx": F.lit(0).cast("long"), "by": F.lit(0).cast("long")})
    dealt = dealt.join(F.broadcast(deep) if deep.count() <= BROADCAST_BLOCKS else deep, ["bx", "by"], "left_semi")
    # Splitting takes far longer than reading, so the number of tasks follows the lines and not the bytes shuffled.
    dealt = dealt.repartition(max(spark.sparkContext.defaultParallelism, -(-total // LOCAL_ROWS)), "bx", "by")
    below = dealt.groupBy("bx", "by").applyInArrow(finish, "level int, bx long, `by` long, n long")
    blocks = tree.where(frozen).unionByName(below).where("n > 0")
    return stored(blocks, "counted-blocks").withColumns({"morton": morton(F.col("bx"), F.col("by")), "overflow": F.col("n") > b}), total


def empty_leaves(index: QuadIndex) -> DataFrame:
    """Children of split blocks that hold no line."""
    every = _with_ancestors(index.blocks.select(*BLOCK))
    inner = every.join(index.blocks.select(*BLOCK), BLOCK, "left_anti")
    made = F.array(*[F.struct((2 * F.col("bx") + i).alias("x"), (2 * F.col("by") + j).alias("y")) for i in (0, 1) for j in (0, 1)])
    kids = inner.select((F.col("level") + 1).cast("int").alias("level"), F.explode(made).alias("c")).select("level", F.col("c.x").alias("bx"), F.col("c.y").alias("by"))
    return kids.join(every, BLOCK, "left_anti")


def _with_ancestors(blocks: DataFrame) -> DataFrame:
    up = blocks.withColumn("at", F.explode(F.sequence(F.lit(0), F.col("level"))))
    shift = lambda c: F.call_function("shiftright", F.col(c), F.col("level") - F.col("at"))
    return up.select(F.col("at").alias("level"), shift("bx").alias("bx"), shift("by").alias("by")).distinct()


def quad_stats(index: QuadIndex) -> DataFrame:
    """One row: leaves, q-edges, clones, height, occupancy, blocks over capacity."""
    lines = index.qedges.agg(F.count("*").alias("qedges"), F.count_distinct("line_id").alias("lines"))
    return index.blocks.agg(
        F.count("*").alias("leaves"), F.max("level").cast("long").alias("height"), F.round(F.avg("n"), 6).alias("mean_occupancy"), F.max("n").alias("max_occupancy"), F.sum(F.col("overflow").cast("long")).alias("overflow_blocks")
    ).join(F.broadcast(lines)).withColumn("clones", F.col("qedges") - F.col("lines"))


def block_stats(blocks: DataFrame, lines: int) -> DataFrame:
    """``quad_stats`` from blocks and the number of lines alone: every line has a leaf, so q-edges are the sum of the counts."""
    return blocks.agg(
        F.count("*").alias("leaves"), F.max("level").cast("long").alias("height"), F.round(F.avg("n"), 6).alias("mean_occupancy"), F.max("n").alias("max_occupancy"), F.sum(F.col("overflow").cast("long")).alias("overflow_blocks"),
        F.coalesce(F.sum("n"), F.lit(0)).alias("qedges"), F.lit(lines).cast("long").alias("lines"),
    ).withColumn("clones", F.col("qedges") - F.col("lines"))


def blocks_for_window(index: QuadIndex, box: tuple[int, int, int, int]) -> DataFrame:
    """Leaves whose closed square touches the rectangle."""
    b = geom.block_box(F.col("level"), F.col("bx"), F.col("by"))
    return index.blocks.where(geom.boxes_touch(b, tuple(map(F.lit, box))))


def line_touches_rectangle(box: tuple[int, int, int, int]) -> Column:
    """The closed segment shares a point with the closed rectangle."""
    s, b = geom.line(), tuple(F.lit(v).cast("long") for v in box)
    corners = [geom.cross(*s, x, y) for x in (b[0], b[2]) for y in (b[1], b[3])]
    return geom.boxes_touch(geom.seg_bbox(s), b) & (F.least(*corners) <= 0) & (F.greatest(*corners) >= 0)


def lines_in_window(index: QuadIndex, box: tuple[int, int, int, int], r: int = 0) -> DataFrame:
    """Distinct lines that touch the rectangle, or come within ``r`` of one of its sides; the filters reach the scan of a saved index."""
    wide = (box[0] - r, box[1] - r, box[2] + r, box[3] + r)
    near = index.qedges.where(geom.boxes_touch(geom.block_box(F.col("level"), F.col("bx"), F.col("by")), tuple(map(F.lit, wide))))
    hit = line_touches_rectangle(box)
    if r:
        sides = [(box[i], box[j], box[k], box[m]) for i, j, k, m in ((0, 1, 2, 1), (2, 1, 2, 3), (2, 3, 0, 3), (0, 3, 0, 1))]
        for side in sides:
            hit = hit | geom.within_distance(geom.line(), tuple(F.lit(v).cast("long") for v in side), r)
    return near.where(hit).select(*LINE).distinct()


def at_level(lines: DataFrame, level: int) -> QuadIndex:
    """All lines under the blocks of one level that they meet: the aligned grid that two maps share whatever their lines."""
    if not 1 <= level <= MAX_LEVEL:
        raise ValueError("level is 1 to 14")
    live = lines.select(*[F.col(c).cast("long").alias(c) for c in LINE], F.lit(0).alias("level"), F.lit(0).cast("long").alias("bx"), F.lit(0).cast("long").alias("by"))
    rows = stored(descend(live, 0, level, "four_way").where(F.col("level") == level), "level")
    blocks = rows.groupBy(*BLOCK).agg(F.count("*").alias("n")).withColumns({"morton": morton(F.col("bx"), F.col("by")), "overflow": F.lit(False)})
    return QuadIndex(rows, blocks, 0, level, 0)
