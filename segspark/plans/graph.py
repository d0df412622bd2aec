"""Connected components of an edge list."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import stored


def _edge_digest(edges: DataFrame) -> tuple:
    row = edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)"))).first()
    return row[0], row[1]


def _in_one_task(edges: DataFrame) -> DataFrame:
    def run(batches):
        root: dict = {}

        def find(x):
            while root.setdefault(x, x) != x:
                root[x] = root[root[x]]
                x = root[x]
            return x

        for b in batches:
            for u, v in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                u, v = find(u), find(v)
                root[max(u, v)] = min(u, v)
        nodes = list(root)
        yield pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), pa.array([find(x) for x in nodes], pa.int64())], ["node", "component"])

    return edges.coalesce(1).mapInArrow(run, "node long, component long")


def components(edges: DataFrame, a: str, b: str, max_rounds: int = 64, small: int = 0) -> DataFrame:
    """(node, component) for every node that has an edge; ``component`` is the smallest node of its component.

    Alternates two star rewritings (hook every larger neighbour to the least one, then every smaller one) until the
    edge list no longer changes; each round is two aggregations with map-side combine and two joins that AQE can
    split, so neither a hub nor a long chain lands in one task. An edge list of at most ``small`` rows, at the
    start or after some rounds, is done in one task.
    """
    e = stored(edges.select(F.least(a, b).cast("long").alias("u"), F.greatest(a, b).cast("long").alias("v")).where("u < v").distinct(), "edges")
    seen = None
    for _ in range(max_rounds):
        digest = _edge_digest(e)
        if 0 < digest[0] <= small:
            return _in_one_task(e)
        if digest == seen or digest[0] == 0:
            break
        seen = digest
        both = e.select("u", "v").unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        pulled = large.join(low, "u").select(F.col("v").alias("x"), "u", "m")
        e = stored(
            pulled.select(F.col("x"), F.col("m")).unionByName(pulled.select(F.col("u").alias("x"), F.col("m")))
            .where("x <> m").select(F.col("m").alias("u"), F.col("x").alias("v")).distinct(),
            "edges",
        )
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    own = e.select(F.col("u").alias("node"), F.col("u").alias("component")).distinct()
    return e.select(F.col("v").alias("node"), F.col("u").alias("component")).unionByName(own)
