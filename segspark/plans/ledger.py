"""Deterministic cost counters beside wall-clock time, one row per run."""

from __future__ import annotations

import time
from contextlib import contextmanager
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import GRID, LINE
from ..operators.distance_join import leaf_candidates, node_pairs_bottom_up, node_pairs_top_down
from ..operators.local import LOCAL_ROWS, rplus_leaves, rtree_paths
from ..operators.quadtree import BLOCK, QuadIndex
from ..operators.rtree import BOX, TreeIndex, boxed


@dataclass
class CostLedger:
    """Named counters and timers of runs; ``rows`` gives them as a table."""

    runs: list[dict] = field(default_factory=list)

    @contextmanager
    def run(self, **labels):
        row = dict(labels)
        began = time.perf_counter()
        yield row
        row["seconds"] = round(time.perf_counter() - began, 3)
        self.runs.append(row)

    def rows(self, spark: SparkSession) -> DataFrame:
        flat = [(str(i), k, str(v)) for i, row in enumerate(self.runs) for k, v in row.items()]
        return spark.createDataFrame(flat, "run string, name string, value string")


#: What one round does to all live rows at once, in units of the scan model: a count, a sort, two running boxes and a minimum for each of
#: two axes, and the regrouping; a candidate cut of an R+-tree is told to the node, and clips and boxes the node's lines.
SPLIT_SCANS, CANDIDATE_SCANS = 10, 3


def split_log(lines: DataFrame, structure: str, M: int, min_fill: float, search: str = "exhaustive") -> DataFrame:
    """(depth, size, candidates, priced, clipped): every split that a build makes, as the build counts it. For maps that fit in a task."""

    def run(held: pa.Table) -> pa.Table:
        held = held.sort_by("id")
        col = lambda cs: np.column_stack([held.column(x).to_numpy() for x in cs]).astype(np.int64)
        log: list = []
        if structure == "rtree":
            rtree_paths(held.column("id").to_numpy(), col(BOX), 1, M, min_fill, "perimeter", log)
        else:
            for _ in rplus_leaves(col(LINE[1:]), col(BOX), (0, 0, GRID, GRID), M, min_fill, min_fill, search, 16, log):
                pass
        names = ["depth", "size", "candidates", "priced", "clipped"]
        return pa.table({n: pa.array([r[i] for r in log], pa.int64()) for i, n in enumerate(names)})

    if lines.count() > LOCAL_ROWS:
        raise ValueError(f"split logs are for at most {LOCAL_ROWS} lines")
    return boxed(lines).groupBy(F.lit(1).alias("all")).applyInArrow(run, "depth long, size long, candidates long, priced long, clipped long")


def scans(log: DataFrame, structure: str) -> DataFrame:
    """(rounds, splits, scans, candidates, priced, clips) of a split log: nodes of one depth split together, so a round lasts as long as its longest list of candidates."""
    rounds = log.groupBy("depth").agg(F.count("*").alias("splits"), F.max("priced").alias("longest"), F.sum("candidates").alias("candidates"), F.sum("priced").alias("priced"), F.sum("clipped").alias("clips"))
    cost = F.lit(SPLIT_SCANS) + (F.lit(0) if structure == "rtree" else CANDIDATE_SCANS * F.col("longest"))
    total = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("long")
    return rounds.agg(F.count("*").alias("rounds"), total("splits").alias("splits"), total(cost).alias("scans"), total("candidates").alias("candidates"), total("priced").alias("priced"), total("clips").alias("clips"))


def quad_build_cost(index: QuadIndex) -> DataFrame:
    """(leaves, qedges, clones, height): clones stay within four times the height for each line."""
    lines = index.qedges.groupBy("line_id").agg(F.count("*").alias("n"))
    per = lines.agg(F.sum("n").alias("qedges"), F.sum(F.col("n") - 1).alias("clones"), F.max("n").alias("most_blocks"))
    return index.blocks.agg(F.count("*").alias("leaves"), F.max("level").cast("long").alias("height")).join(F.broadcast(per))


def quad_join_cost(source: DataFrame, index: QuadIndex, r: int) -> DataFrame:
    """(candidate_pairs, leaf_visits): line pairs sent to a test, and source-leaf meetings, of the aligned-leaf join."""
    met = leaf_candidates(source, index, r)
    sized = met.join(index.blocks.select(*BLOCK, "n"), BLOCK)
    return sized.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("candidate_pairs"), F.count("*").alias("leaf_visits"))


def tree_join_cost(source: TreeIndex, target: TreeIndex, r: int) -> dict[str, float]:
    """Node pairs met top-down, leaf pairs, list lengths, line pairs sent, and how many source leaves meet one target leaf."""
    pairs, steps = node_pairs_top_down(source, target, r)
    pairs = pairs.cache()
    s = source.leaves().select(F.col("node_id").alias("s_leaf"), F.col("n").alias("sn"))
    t = target.leaves().select(F.col("node_id").alias("t_leaf"), F.col("n").alias("tn"))
    sent = pairs.join(s, "s_leaf").join(t, "t_leaf").agg(F.sum(F.col("sn") * F.col("tn"))).first()[0] or 0
    per = pairs.groupBy("t_leaf").agg(F.count("*").alias("n")).agg(F.max("n"), F.avg("n")).first()
    lists = pairs.groupBy("s_leaf").agg(F.count("*").alias("n")).agg(F.avg("n")).first()
    out = {"node_pairs": sum(x.count() for x in steps), "leaf_pairs": pairs.count(), "bottom_up_tests": source.leaves().count() * target.leaves().count(), "candidate_pairs": sent}
    out |= {"conflicts_max": per[0] or 0, "conflicts_mean": float(per[1] or 0), "avg_list_len": float(lists[0] or 0), "same_leaf_pairs": node_pairs_bottom_up(source, target, r).count() == pairs.count()}
    pairs.unpersist()
    return out
