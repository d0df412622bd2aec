"""R+-tree: irregular, disjoint regions; lines are cut where regions end.

A piece is a line with the box of its part in a region, rounded outward to the grid; the line itself is never recomputed. In
every round each over-full leaf tries cut coordinates on both axes; each candidate is priced by clipping the pieces that
straddle it, and the cheapest pair of boxes wins. The level above starts as one node that holds all leaves; while a node has more than
``M`` children it is split by the cut that prices best among their edges. A child that such an upward split straddles is
split downward: it, its descendants and their lines are cut in two. So siblings are disjoint on every level.

``search``: ``exhaustive`` prices every distinct low edge; ``bounded`` first bounds each price by whole pieces and clips only
for candidates that can still win, with the same result; ``quantile`` tries a few quantiles of the low edges. Bounds and the
boxes of whole pieces come from one sweep over the sorted edges, not from meeting every piece with every cut.
"""

from __future__ import annotations

import math
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import geom
from ..model import GRID, LINE
from ..plans.scratch import stored
from .local import LOCAL_ROWS, NO_ENDS, cut_along, grow_regions, rplus_leaves, straddled
from .rtree import BOX, TreeIndex, boxed

REGION = ["rx0", "ry0", "rx1", "ry1"]
SEARCH = ("exhaustive", "bounded", "quantile")
#: Pieces that a task prices at once.
PRICED_ROWS = 200_000
#: Parts that a single node is split into, so that they are split further by as many tasks.
PARTS = 32
AXES = ((0, "x", "xlo", "xhi"), (1, "y", "ylo", "yhi"))


def candidates(rows: DataFrame, min_fill: Column | float, search: str = "exhaustive", c: int = 16) -> DataFrame:
    """(node, axis, cut, n, n_low, n_high): the legal cuts of each node of ``rows`` (node, box); ranks alone decide, nothing is clipped."""
    sizes = rows.groupBy("node").agg(F.count("*").alias("n"), *([F.max("fill").alias("fill")] if "fill" in rows.columns else []))
    fill = F.col("fill") if "fill" in rows.columns else (min_fill if isinstance(min_fill, Column) else F.lit(min_fill))
    out = []
    for axis, _, lo, hi in AXES:
        if search == "quantile":
            places = [i / (c + 1) for i in range(1, c + 1)]
            cuts = rows.groupBy("node").agg(F.percentile_approx(lo, places, 10000).alias("q"))
            cuts = cuts.select("node", F.explode(F.array_distinct("q")).alias("cut")).join(rows.groupBy("node").agg(F.min(lo).alias("least")), "node").where(F.col("cut") > F.col("least")).select("node", "cut")
            sides = cuts.join(rows.select("node", lo, hi), "node").groupBy("node", "cut")
            counted = sides.agg(F.sum((F.col(lo) < F.col("cut")).cast("long")).alias("n_low"), F.sum(((F.col(hi) > F.col("cut")) | (F.col(lo) >= F.col("cut"))).cast("long")).alias("n_high"))
        else:
            # Ends that do not pass the cut are counted by a running sum over all low and high edges.
            edge = rows.select("node", F.col(lo).alias("cut"), F.lit(1).alias("lows"), F.lit(0).alias("ends"), (F.col(lo) == F.col(hi)).cast("int").alias("flat")).unionAll(
                rows.select("node", F.col(hi).alias("cut"), F.lit(0), F.lit(1), F.lit(0))
            )
            per = edge.groupBy("node", "cut").agg(F.sum("lows").alias("lows"), F.sum("ends").alias("ends"), F.sum("flat").alias("flat"))
            run = Window.partitionBy("node").orderBy("cut")
            before = run.rowsBetween(Window.unboundedPreceding, -1)
            per = per.withColumns({"n_low": F.coalesce(F.sum("lows").over(before), F.lit(0)), "gone": F.sum("ends").over(run.rowsBetween(Window.unboundedPreceding, 0))})
            counted = per.where("lows > 0").join(rows.groupBy("node").agg(F.count("*").alias("m")), "node").select("node", "cut", F.col("n_low").cast("long").alias("n_low"), (F.col("m") - F.col("gone") + F.col("flat")).cast("long").alias("n_high"))
        legal = counted.join(sizes, "node").withColumn("axis", F.lit(axis))
        need = F.greatest(F.lit(1), F.ceil(F.col("n") * fill))
        legal = legal.where((F.col("n_low") >= need) & (F.col("n_high") >= need) & (F.col("n_low") < F.col("n")) & (F.col("n_high") < F.col("n")))
        out.append(legal.select("node", "axis", "cut", "n", "n_low", "n_high"))
    return out[0].unionByName(out[1])


def _own(cols: list[str]) -> tuple[Column, ...]:
    return tuple(F.col(c) for c in cols)


def _clipped(cut: Column) -> dict[str, Column]:
    """a0..a3 and b0..b3: the boxes of a piece's parts on both sides of ``cut`` on its ``axis``; null where there is none."""
    parts = {axis: geom.clip_axis(_own(BOX), geom.line(), name, cut) for axis, name, _, _ in AXES}
    pick = lambda f: F.when(F.col("axis") == 0, f(parts[0])).otherwise(f(parts[1]))
    low, high = pick(lambda p: p[2]), pick(lambda p: p[3])
    cols = {f"a{i}": F.when(low, pick(lambda p, i=i: p[0][i])) for i in range(4)}
    return cols | {f"b{i}": F.when(high, pick(lambda p, i=i: p[1][i])) for i in range(4)}


def sweep(rows: DataFrame, cuts: DataFrame) -> DataFrame:
    """``cuts`` with four boxes, from running minima and maxima over sorted edges: a0..a3 of pieces wholly on the low side, b of those
    wholly on the high side, c and d of whole pieces that reach the low and the high side. Null where there are none."""
    out = []
    for axis, _, lo, hi in AXES:
        own = cuts.where(F.col("axis") == axis)
        box = [F.col(c) for c in BOX]
        ends = rows.select("node", (2 * F.col(hi) + (F.col(lo) == F.col(hi)).cast("int")).alias("pos"), *box)
        begins = rows.select("node", F.col(lo).alias("pos"), *box)
        null = [F.lit(None).cast("long").alias(c) for c in BOX]
        tables = {}
        for name, events, scale in (("ends", ends, 2), ("begins", begins, 1)):
            # Edges at one place count together, so that a node's windows hold a row for each coordinate and not for each piece.
            events = events.groupBy("node", "pos").agg(*[f(c).alias(c) for f, c in zip((F.min, F.min, F.max, F.max), BOX)])
            both = events.withColumn("cut", F.lit(None).cast("long")).unionByName(own.select("node", (scale * F.col("cut")).cast("long").alias("pos"), *null, "cut"))
            tables[name] = both.withColumn("is_cut", F.col("cut").isNotNull().cast("int"))
        run = Window.partitionBy("node")
        orders = {
            "a": ("ends", run.orderBy("pos", "is_cut")),
            "d": ("ends", run.orderBy(F.desc("pos"), F.desc("is_cut"))),
            "c": ("begins", run.orderBy("pos", F.desc("is_cut"))),
            "b": ("begins", run.orderBy(F.desc("pos"), "is_cut")),
        }
        halves = []
        for name in ("ends", "begins"):
            cols = {}
            for tag, (table, order) in orders.items():
                if table == name:
                    w = order.rowsBetween(Window.unboundedPreceding, Window.currentRow)
                    cols |= {f"{tag}{i}": f(c).over(w) for i, (f, c) in enumerate(zip((F.min, F.min, F.max, F.max), BOX))}
            halves.append(tables[name].withColumns(cols).where("is_cut = 1").select("node", "cut", *cols))
        out.append(own.join(halves[0], ["node", "cut"]).join(halves[1], ["node", "cut"]))
    return out[0].unionByName(out[1])


def _straddling(rows: DataFrame, cuts: DataFrame) -> DataFrame:
    """(node, axis, cut, s.., t.., clips): the boxes of the clipped parts on both sides of each cut; cuts that no piece straddles are left out.

    Pieces stay where they are: every task is told the cuts (at most one for each coordinate of a node) and says once for each what its own pieces make of it.
    """
    ends = [f"{to}{i}" for to in "st" for i in range(4)]
    held = cuts.select("node", "axis", "cut").toArrow()
    told = rows.sparkSession.sparkContext.broadcast([held.column(c).to_numpy().astype(np.int64) for c in ("node", "axis", "cut")])

    def run(batches):
        node, axis, cut = told.value
        order = np.lexsort((cut, axis, node))
        node, axis, cut = node[order], axis[order], cut[order]
        found, clips = np.tile(np.array(NO_ENDS, np.int64), (len(cut), 1)), np.zeros(len(cut), np.int64)
        waiting, n = [], 0

        def price():
            mat = np.concatenate(waiting)
            mat = mat[np.argsort(mat[:, 0], kind="stable")]
            for own in np.split(mat, np.nonzero(np.diff(mat[:, 0]))[0] + 1):
                a, b = np.searchsorted(node, own[0, 0], "left"), np.searchsorted(node, own[0, 0], "right")
                middle = a + int(np.searchsorted(axis[a:b], 1))
                for way, i, j in ((0, a, middle), (1, middle, b)):
                    if i < j:
                        made, k = straddled(own[:, 1:5], own[:, 5:9], way, cut[i:j])
                        for side in (0, 4):
                            np.minimum(found[i:j, side : side + 2], made[:, side : side + 2], out=found[i:j, side : side + 2])
                            np.maximum(found[i:j, side + 2 : side + 4], made[:, side + 2 : side + 4], out=found[i:j, side + 2 : side + 4])
                        clips[i:j] += k

        for batch in batches:
            waiting.append(np.column_stack([c.to_numpy(zero_copy_only=False) for c in batch.columns]).astype(np.int64))
            n += batch.num_rows
            if n >= PRICED_ROWS:
                price()
                waiting, n = [], 0
        if n:
            price()
        hit = np.nonzero(clips)[0]
        yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(x[hit])) for x in (node, axis, cut, *found.T, clips)], ["node", "axis", "cut", *ends, "clips"])

    made = rows.select("node", *LINE[1:], *BOX).mapInArrow(run, "node long, axis long, cut long, " + ", ".join(f"{e} long" for e in ends) + ", clips long")
    least = [(F.min if int(e[1]) < 2 else F.max)(e).alias(e) for e in ends]
    return made.groupBy("node", F.col("axis").cast("int").alias("axis"), "cut").agg(*least, F.sum("clips").alias("clips"))


def prices(rows: DataFrame, cuts: DataFrame, swept: DataFrame | None = None) -> DataFrame:
    """``cuts`` (node, axis, cut) with primary, the perimeters, and secondary, the areas, of the two boxes of clipped pieces, and clips."""
    swept = sweep(rows, cuts.select("node", "axis", "cut")) if swept is None else swept
    clipped = _straddling(rows, cuts).withColumnsRenamed({"node": "sn", "axis": "sa", "cut": "sc"})
    met = swept.join(clipped, (F.col("node") == F.col("sn")) & (F.col("axis") == F.col("sa")) & (F.col("cut") == F.col("sc")), "left")
    both = lambda whole, part: tuple((F.least if i < 2 else F.greatest)(f"{whole}{i}", f"{part}{i}") for i in range(4))
    a, b = both("a", "s"), both("b", "t")
    return met.select("node", "axis", "cut", (geom.box_perimeter(a) + geom.box_perimeter(b)).alias("primary"), (geom.box_area(a) + geom.box_area(b)).alias("secondary"), F.coalesce("clips", F.lit(0)).cast("long").alias("clips"))


def best_cuts(priced: DataFrame) -> DataFrame:
    key = F.struct("primary", "secondary", "axis", "cut")
    return priced.groupBy("node").agg(F.min(key).alias("k")).select("node", F.col("k.axis").alias("axis"), F.col("k.cut").alias("cut"), F.col("k.primary").alias("primary"))


def prune(swept: DataFrame) -> DataFrame:
    """Swept cuts without those whose price is at least, by whole pieces alone, more than what another one costs at most with unclipped pieces."""
    side = lambda t: F.coalesce(geom.box_perimeter(_own([f"{t}{i}" for i in range(4)])), F.lit(0))
    both = swept.withColumns({"least": side("a") + side("b"), "most": side("c") + side("d")})
    return both.withColumn("bound", F.min("most").over(Window.partitionBy("node"))).where(F.col("least") <= F.col("bound")).drop("least", "most", "bound")


def _apply(rows: DataFrame, best: DataFrame) -> DataFrame:
    """Pieces dealt to the two sides of their node's cut; straddling ones become two."""
    met = rows.join(best.select("node", "axis", "cut"), "node").withColumns(_clipped(F.col("cut")))
    side = lambda t, bit: F.when(F.col(f"{t}0").isNotNull(), F.struct((2 * F.col("node") + bit).alias("node"), *[F.col(f"{t}{i}").alias(n) for i, n in enumerate(BOX)], *_side_region(bit)))
    made = met.withColumn("part", F.explode(F.array_compact(F.array(side("a", 0), side("b", 1)))))
    return made.select(*[F.col(f"part.{c}").alias(c) if c in ("node", *BOX, *REGION) else F.col(c) for c in rows.columns])


def _side_region(bit: int) -> list[Column]:
    on_x, cut = F.col("axis") == 0, F.col("cut")
    if bit:
        return [F.when(on_x, cut).otherwise(F.col("rx0")).alias("rx0"), F.when(~on_x, cut).otherwise(F.col("ry0")).alias("ry0"), F.col("rx1"), F.col("ry1")]
    return [F.col("rx0"), F.col("ry0"), F.when(on_x, cut).otherwise(F.col("rx1")).alias("rx1"), F.when(~on_x, cut).otherwise(F.col("ry1")).alias("ry1")]


def choose_cuts(rows: DataFrame, min_fill: float, search: str, c: int) -> DataFrame:
    swept = sweep(rows, candidates(rows, min_fill, search, c).select("node", "axis", "cut"))
    if search == "bounded":
        swept = stored(prune(swept), "survivors")
    return best_cuts(prices(rows, swept.select("node", "axis", "cut"), swept))


def split_leaves(lines: DataFrame, M: int, min_fill: float, search: str, c: int, local_rows: int = LOCAL_ROWS) -> tuple[DataFrame, int]:
    """Pieces (node, line, box, region) of leaves of at most ``M``, and the number of rounds over the whole table. Leaves that no cut can split at ``min_fill`` are tried at half, a quarter and none of it, and stay over-full if that fails too."""
    top, most = F.lit(GRID).cast("long"), max(M, local_rows)
    live = boxed(lines).withColumns({"node": F.lit(1).cast("long"), "rx0": F.lit(0).cast("long"), "ry0": F.lit(0).cast("long"), "rx1": top, "ry1": top, "fill": F.lit(float(min_fill))})
    live = stored(live, "pieces")
    total, done, rounds = live.count(), [], 0
    while total > most:
        rounds += 1
        if rounds > min(61, 4 * math.ceil(math.log2(total)) + 16):
            raise RuntimeError("splitting did not end")
        best = stored(choose_cuts(live, F.col("fill"), search, c), f"cuts{rounds}")
        stuck = live.join(best.select("node"), "node", "left_anti")
        lower = F.when(F.col("fill") >= min_fill / 2, F.col("fill") / 2).otherwise(F.lit(0.0))
        stay = stuck.where(F.col("fill") == 0)
        again = stuck.where(F.col("fill") > 0).withColumn("fill", lower)
        rows = _apply(live, best).withColumn("fill", F.lit(float(min_fill))).unionByName(again)
        rows = stored(rows.join(rows.groupBy("node").agg(F.count("*").alias("size")), "node"), f"round{rounds}")
        done += [rows.where(F.col("size") <= most).drop("size"), stay]
        live = rows.where(F.col("size") > most).drop("size")
        if live.isEmpty():
            break
    rest = reduce(DataFrame.unionByName, done) if done else live
    names = [x for x in rest.columns if x != "fill"]

    def split(held: pa.Table, M: int, bits: int, names: list[str]) -> pa.Table:
        col = lambda cs: np.column_stack([held.column(x).to_numpy() for x in cs]).astype(np.int64)
        seg, box, first = col(LINE[1:]), col(BOX), {x: held.column(x)[0].as_py() for x in ("node", "fill", *REGION)}
        if held.num_rows > most:  # no cut divides it
            return held.set_column(held.column_names.index("node"), "node", pa.array(np.full(held.num_rows, first["node"] << bits), pa.int64())).select(names)
        out = []
        for i, (rows, own, region) in enumerate(rplus_leaves(seg, box, tuple(first[x] for x in REGION), M, min_fill, first["fill"], search, c)):
            made = held.take(pa.array(rows)).select([x for x in names if x not in ("node", *BOX, *REGION)])
            for name, v in [("node", np.full(len(rows), (first["node"] << bits) + i)), *zip(BOX, own.T), *[(x, np.full(len(rows), r)) for x, r in zip(REGION, region)]]:
                made = made.append_column(name, pa.array(np.ascontiguousarray(v), pa.int64()))
            out.append(made.select(names))
        return pa.concat_tables(out)

    spark = lines.sparkSession
    if not rounds and total > PARTS * M:
        # One node: one task makes its first splits only, and its parts go on side by side. A part depends on nothing outside it.
        most_part = -(-total // PARTS)
        rest = stored(rest.groupBy("node").applyInArrow(lambda held: split(held, most_part, 12, names), rest.select(names).schema), "parts")
        rest = rest.withColumn("fill", F.lit(float(min_fill))).repartition(max(2 * PARTS, spark.sparkContext.defaultParallelism), "node")
    made = rest.groupBy("node").applyInArrow(lambda held: split(held, M, 31, names), rest.select(names).schema)
    return stored(made, "leaf-pieces"), rounds


def build_rplus(lines: DataFrame, M: int = 25, min_fill: float = 0.495, search: str = "bounded", c: int = 16, local_rows: int = LOCAL_ROWS) -> TreeIndex:
    """``M``: node capacity; ``min_fill``: the least share of a node's entries on either side of a cut. What fits in a task, of ``local_rows`` pieces, is built in one."""
    if M < 2 or not 0 < min_fill <= 0.5 or search not in SEARCH:
        raise ValueError("M is 2 or more, min_fill in (0, 0.5], search exhaustive, bounded or quantile")
    pieces, rounds = split_leaves(lines, M, min_fill, search, c, local_rows)
    height = 0
    leaves = stored(pieces.groupBy(F.col("node").alias("n0")).agg(*[F.first(x).alias(x) for x in REGION]), "leaf-regions")
    if leaves.count() <= local_rows:
        pieces, leaves, height = _grow_in_one_task(pieces, leaves, M, min_fill)
        return _tree(pieces, leaves, height, rounds)
    while leaves.select(f"n{height}").distinct().count() > 1:
        leaves, pieces = _grow(leaves, pieces, height, M, min_fill)
        height += 1
    return _tree(pieces, leaves, height, rounds)


def _grow_in_one_task(pieces: DataFrame, leaves: DataFrame, M: int, min_fill: float) -> tuple[DataFrame, DataFrame, int]:
    """Pieces, leaf regions with the ids of all levels, and the height, for few leaves; leaves left empty by a downward split keep their region.

    Cuts depend on the regions alone. One task makes them all, and says of each leaf which cuts have made it; pieces are cut where they are.
    """

    def run(held: pa.Table) -> pa.Table:
        held = held.sort_by([("n0", "ascending")])
        ids, region, first, cuts = grow_regions(np.column_stack([held.column(x).to_numpy() for x in REGION]).astype(np.int64), M, min_fill)
        columns = {"origin": pa.array(held.column("n0").to_numpy()[first], pa.int64()), "ids": pa.array(list(ids), pa.list_(pa.int64())), "cuts": pa.array(cuts, pa.list_(pa.int64()))}
        return pa.table(columns | {x: pa.array(np.ascontiguousarray(region[:, k]), pa.int64()) for k, x in enumerate(REGION)})

    ends = ", ".join(f"{x} long" for x in REGION)
    rows = stored(leaves.groupBy(F.lit(1).alias("all")).applyInArrow(run, f"origin long, ids array<long>, cuts array<long>, {ends}"), "grown")
    height = (rows.select(F.max(F.size("ids"))).first()[0] or 1) - 1
    names = ["node", "id", *LINE, *BOX, *REGION]
    met = pieces.drop(*REGION).withColumnRenamed("node", "origin").join(rows.withColumn("node", F.get("ids", F.lit(0))).drop("ids"), "origin").select(*names, "cuts")

    def cut(batches):
        for batch in batches:
            if batch.num_rows:
                held = {c: batch.column(i) for i, c in enumerate(batch.schema.names)}
                col = lambda cs: np.column_stack([held[c].to_numpy(zero_copy_only=False) for c in cs]).astype(np.int64)
                box, left = cut_along(col(LINE[1:]), col(BOX), held["cuts"].to_pylist())
                held |= {c: pa.array(np.ascontiguousarray(box[:, k])) for k, c in enumerate(BOX)}
                yield pa.RecordBatch.from_arrays([held[c] for c in names], names).filter(pa.array(left))

    whole = met.where(F.size("cuts") == 0).select(*names)
    parts = met.where(F.size("cuts") > 0).mapInArrow(cut, whole.schema)
    ids = [F.get("ids", F.lit(k)).alias(f"n{k}") for k in range(height + 1)]
    return stored(whole.unionByName(parts), "grown-pieces"), rows.select(*ids, *REGION), height


def upward_cuts(units: DataFrame, min_fill: float) -> DataFrame:
    """(node, axis, cut): of each node the best cut among its children's edges (``units``: node, region). Children that it straddles count on both sides.

    The regions of a node tile a rectangle, so the perimeters of the two boxes depend on the axis alone; ties go to the cut that
    straddles fewest children, then to the most even one.
    """
    n = units.groupBy("node").agg(F.count("*").alias("n"), F.min("rx0").alias("x0"), F.min("ry0").alias("y0"), F.max("rx1").alias("x1"), F.max("ry1").alias("y1"))
    out = []
    for axis, lo, hi, side in ((0, "rx0", "rx1", F.col("y1") - F.col("y0")), (1, "ry0", "ry1", F.col("x1") - F.col("x0"))):
        edge = units.select("node", F.col(lo).alias("cut"), F.lit(1).alias("begins"), F.lit(0).alias("ends")).unionAll(units.select("node", F.col(hi), F.lit(0), F.lit(1)))
        per = edge.groupBy("node", "cut").agg(F.sum("begins").alias("begins"), F.sum("ends").alias("ends"))
        run = Window.partitionBy("node").orderBy("cut")
        per = per.withColumns({"low": F.coalesce(F.sum("begins").over(run.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)), "gone": F.sum("ends").over(run.rowsBetween(Window.unboundedPreceding, 0))})
        met = per.where("begins > 0").join(n, "node").select("node", F.lit(axis).alias("axis"), "cut", "n", "low", (F.col("n") - F.col("gone")).alias("high"), side.alias("side"))
        out.append(met.where((F.col("low") > 0) & (F.col("high") > 0) & (F.col("low") < F.col("n")) & (F.col("high") < F.col("n"))))
    both = out[0].unionByName(out[1])
    thin = (F.least("low", "high") < F.greatest(F.lit(1), F.ceil(F.col("n") * min_fill))).cast("int")  # an even cut first, any cut rather than none
    key = F.struct(thin.alias("thin"), "side", (F.col("low") + F.col("high") - F.col("n")).alias("straddled"), F.abs(F.col("low") - F.col("high")).alias("uneven"), "axis", "cut")
    return both.groupBy("node").agg(F.min(key).alias("k")).select("node", F.col("k.axis").alias("axis"), F.col("k.cut").alias("cut"))


def _grow(leaves: DataFrame, pieces: DataFrame, height: int, M: int, min_fill: float) -> tuple[DataFrame, DataFrame]:
    """One more level over the nodes n<height>: upward splits until no node has more than ``M`` children, each followed by the downward splits it forces."""
    own = f"n{height}"
    leaves = leaves.withColumn("up", F.lit(1).cast("long"))
    area = [F.min("rx0").alias("rx0"), F.min("ry0").alias("ry0"), F.max("rx1").alias("rx1"), F.max("ry1").alias("ry1")]
    while True:
        units = stored(leaves.groupBy(F.col("up").alias("node"), own).agg(*area), "units")
        over = units.groupBy("node").agg(F.count("*").alias("n")).where(F.col("n") > M).select("node")
        best = stored(upward_cuts(units.join(over, "node", "left_semi"), min_fill), "upward")
        if best.isEmpty():
            return leaves.withColumnRenamed("up", f"n{height + 1}"), pieces
        lo, hi = F.when(F.col("axis") == 0, F.col("rx0")).otherwise(F.col("ry0")), F.when(F.col("axis") == 0, F.col("rx1")).otherwise(F.col("ry1"))
        met = leaves.join(best.withColumnRenamed("node", "up"), "up", "left")
        for k in range(height + 1):  # nodes on the levels below that the cut straddles become two
            reach = Window.partitionBy("up", f"n{k}")
            met = met.withColumn(f"cut{k}", F.coalesce((F.min(lo).over(reach) < F.col("cut")) & (F.max(hi).over(reach) > F.col("cut")), F.lit(False)))
        parts = F.when(F.col("cut").isNull(), F.array(F.lit(-1))).when(F.col("cut0"), F.array(F.lit(0), F.lit(1))).when(lo >= F.col("cut"), F.array(F.lit(1))).otherwise(F.array(F.lit(0)))
        met = stored(met.withColumn("part", F.explode(parts)), "parted")
        straddled = met.where("cut0 and part = 0").select(F.col("n0").alias("node"), "axis", "cut")
        straddled = stored(straddled, "downward")
        if not straddled.isEmpty():
            halves = _apply(pieces.withColumn("was", F.col("node")), straddled).withColumn("node", F.xxhash64("was", F.pmod("node", F.lit(2)).cast("int"))).drop("was")
            pieces = stored(pieces.join(straddled.select("node"), "node", "left_anti").unionByName(halves), "pieces-cut")
        split, on_x, cut = F.col("part") >= 0, F.col("axis") == 0, F.col("cut")
        region = {
            "rx0": F.when(F.col("cut0") & (F.col("part") == 1) & on_x, cut).otherwise(F.col("rx0")), "ry0": F.when(F.col("cut0") & (F.col("part") == 1) & ~on_x, cut).otherwise(F.col("ry0")),
            "rx1": F.when(F.col("cut0") & (F.col("part") == 0) & on_x, cut).otherwise(F.col("rx1")), "ry1": F.when(F.col("cut0") & (F.col("part") == 0) & ~on_x, cut).otherwise(F.col("ry1")),
        }
        ids = {f"n{k}": F.when(F.col(f"cut{k}"), F.xxhash64(f"n{k}", "part")).otherwise(F.col(f"n{k}")) for k in range(height + 1)}
        ids["up"] = F.when(split, 2 * F.col("up") + F.col("part")).otherwise(F.col("up"))
        leaves = stored(met.select(*[(ids | region)[c].cast("long").alias(c) for c in [*ids, *REGION]]), "leaf-regions")


def _tree(pieces: DataFrame, leaves: DataFrame, height: int, rounds: int) -> TreeIndex:
    """Nodes of all levels with boxes, regions and numbers of children; a downward split may leave a leaf without a piece, which stays as an empty node."""
    held = pieces.groupBy(F.col("node").alias("n0")).agg(F.min("xlo").alias("xlo"), F.min("ylo").alias("ylo"), F.max("xhi").alias("xhi"), F.max("yhi").alias("yhi"), F.count("*").alias("n"))
    full = stored(leaves.join(held, "n0", "left").withColumn("n", F.coalesce("n", F.lit(0))), "tree")
    ends = [F.min("xlo").alias("xlo"), F.min("ylo").alias("ylo"), F.max("xhi").alias("xhi"), F.max("yhi").alias("yhi"), F.min("rx0").alias("rx0"), F.min("ry0").alias("ry0"), F.max("rx1").alias("rx1"), F.max("ry1").alias("ry1")]
    out = []
    for level in range(height + 1):
        parent = F.first(f"n{level + 1}") if level < height else F.lit(None).cast("long")
        children = F.sum("n") if not level else F.count_distinct(f"n{level - 1}")
        layer = full.groupBy(F.col(f"n{level}").alias("node_id")).agg(parent.alias("parent"), *ends, children.alias("n"))
        out.append(layer.withColumn("level", F.lit(level)).select("node_id", "level", "parent", *BOX, "n", *REGION))
    entries = pieces.select(*LINE, *BOX, *REGION, F.col("node").alias("leaf"))
    return TreeIndex(entries, stored(reduce(DataFrame.unionByName, out), "nodes"), height, rounds)


def cut_subtree(index: TreeIndex, axis: str, cut: int, region: tuple[int, int, int, int] | None = None) -> DataFrame:
    """The pieces of ``index`` after one more cut of every leaf region inside ``region`` that straddles it; leaf ids are doubled, and the high half of a cut leaf has the next one."""
    number = {"x": 0, "y": 1}[axis]
    lo, hi = (F.col("rx0"), F.col("rx1")) if number == 0 else (F.col("ry0"), F.col("ry1"))
    hit = (lo < cut) & (hi > cut)
    if region:
        hit = hit & (F.col("rx0") >= region[0]) & (F.col("ry0") >= region[1]) & (F.col("rx1") <= region[2]) & (F.col("ry1") <= region[3])
    rows = index.entries.withColumnRenamed("leaf", "node")
    split = rows.where(hit)
    best = split.select("node").distinct().withColumns({"axis": F.lit(number), "cut": F.lit(cut).cast("long")})
    return rows.where(~hit).withColumn("node", 2 * F.col("node")).unionByName(_apply(split, best)).withColumnRenamed("node", "leaf")


def rplus_faults(index: TreeIndex, lines: DataFrame, M: int) -> DataFrame:
    """One row of counts that are all zero for a valid tree: siblings that overlap, area of a level beyond or short of the grid, pieces outside their region, nodes over ``M``, lines without a piece.

    Leaves that no cut can split are over-full and count; inner nodes never may be. Only siblings are met with each other, at most
    ``M`` by ``M`` a node: nodes of different parents are apart if the parents are.
    """
    r = lambda p: tuple(F.col(f"{p}{c}") for c in REGION)
    side = lambda p: index.nodes.where("parent is not null").select(F.col("node_id").alias(f"{p}id"), "level", "parent", *[F.col(c).alias(f"{p}{c}") for c in REGION])
    meet = side("a_").join(side("b_"), ["level", "parent"]).where((F.col("a_id") < F.col("b_id")) & geom.boxes_overlap_open(r("a_"), r("b_")))
    area = index.nodes.groupBy("level").agg(F.sum((F.col("rx1") - F.col("rx0")) * (F.col("ry1") - F.col("ry0"))).alias("tiled"))
    out = index.entries.where((F.col("xlo") < F.col("rx0")) | (F.col("ylo") < F.col("ry0")) | (F.col("xhi") > F.col("rx1")) | (F.col("yhi") > F.col("ry1")))
    lost = lines.join(index.entries.select("line_id").distinct(), "line_id", "left_anti")
    return (
        meet.agg(F.count("*").alias("overlapping"))
        .join(F.broadcast(area.agg(F.sum((F.col("tiled") != GRID * GRID).cast("long")).alias("not_tiled"))))
        .join(F.broadcast(out.agg(F.count("*").alias("outside"))))
        .join(F.broadcast(index.nodes.agg(F.sum((F.col("n") > M).cast("long")).alias("over_full"))))
        .join(F.broadcast(lost.agg(F.count("*").alias("lost_lines"))))
    )
