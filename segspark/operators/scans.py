"""Scan-model primitives: prefix operations over ordered runs, and what is built from them.

``seg`` names the columns of a run, ``pos`` those of its order. A scan of one run over the whole table never becomes a
window in one task: ``global_scan`` deals the table by range, scans each partition and adds the partitions before.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.scratch import stored
from .rtree import global_rank

OPS = {"sum": F.sum, "count": F.count, "min": F.min, "max": F.max, "copy_first": lambda c: F.first(c, ignorenulls=True)}


def _frame(seg: list[str], pos: list[str], direction: str, inclusive: bool):
    if direction not in ("up", "down"):
        raise ValueError("direction is up or down")
    order = [F.col(c) for c in pos] if direction == "up" else [F.desc(c) for c in pos]
    return Window.partitionBy(*seg).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0 if inclusive else -1)


def scan(df: DataFrame, value: str, op: str, seg: list[str], pos: list[str], direction: str = "up", inclusive: bool = True, out: str = "scan") -> DataFrame:
    """``df`` with the running ``op`` of ``value``; ``down`` runs from the end."""
    if op not in OPS:
        raise ValueError(f"op is one of {sorted(OPS)}")
    if not seg:
        return global_scan(df, value, op, pos, direction, inclusive, out)
    return df.withColumn(out, OPS[op](value).over(_frame(seg, pos, direction, inclusive)))


def global_scan(df: DataFrame, value: str, op: str, pos: list[str], direction: str = "up", inclusive: bool = True, out: str = "scan") -> DataFrame:
    """One run over the whole table: two passes and one range shuffle; one row per partition is combined centrally."""
    if op not in OPS:
        raise ValueError(f"op is one of {sorted(OPS)}")
    frame = _frame(["__p"], pos, direction, inclusive)
    dealt = stored(df.repartitionByRange(*pos).withColumn("__p", F.spark_partition_id()), "dealt")
    pick = F.min_by if direction == "up" else F.max_by
    whole = pick(value, F.when(F.col(value).isNotNull(), F.struct(*pos))) if op == "copy_first" else OPS[op](value)
    parts = dealt.groupBy("__p").agg(whole.alias("__v"))
    before = Window.orderBy("__q" if direction == "up" else F.desc("__q")).rowsBetween(Window.unboundedPreceding, -1)
    merge = {"count": F.sum}.get(op, OPS[op])
    carried = parts.select(F.col("__p").alias("__q"), "__v").select("__q", merge("__v").over(before).alias("__c"))
    joined = dealt.withColumn("__l", OPS[op](value).over(frame)).join(F.broadcast(carried), F.col("__p") == F.col("__q"))
    both = {"min": F.least("__l", "__c"), "max": F.greatest("__l", "__c"), "copy_first": F.coalesce("__c", "__l")}.get(op)
    if both is None:
        both = F.coalesce("__l", F.lit(0)) + F.coalesce("__c", F.lit(0))
    return joined.withColumn(out, both).drop("__p", "__q", "__l", "__c")


def unshuffle(df: DataFrame, flag: Column, seg: list[str], pos: list[str], out: str = "new_pos") -> DataFrame:
    """``df`` with places from 0 in each run: rows without ``flag`` first, both kinds in their old order."""
    order = Window.partitionBy(*seg).orderBy(flag.cast("int"), *pos)
    return df.withColumn(out, (F.row_number().over(order) - 1).cast("long"))


def clone(df: DataFrame, copies: dict[str, Column], name: str = "copy") -> DataFrame:
    """Each row once for every named condition it meets; narrow."""
    made = F.array_compact(F.array(*[F.when(c, F.lit(k)) for k, c in copies.items()]))
    return df.withColumn(name, F.explode(made))


def mark_duplicates(df: DataFrame, key: list[str], seg: list[str], pos: list[str]) -> DataFrame:
    """``df`` with ``nth``, the place among rows of equal key in the run, and ``copies``, their number."""
    run = Window.partitionBy(*seg, *key)
    return df.withColumns({"nth": F.row_number().over(run.orderBy(*pos)).cast("long"), "copies": F.count("*").over(run)})


def node_broadcast(df: DataFrame, value: str, where: Column, seg: list[str], out: str = "told") -> DataFrame:
    """``df`` with the value of the node's one row that meets ``where``, by an aggregate and an equi-join."""
    told = df.where(where).groupBy(*seg).agg(F.first(value).alias(out))
    return df.join(told, seg, "left")


def node_counts(df: DataFrame, node: list[str]) -> DataFrame:
    return df.groupBy(*node).agg(F.count("*").alias("n"))


def salted_counts(df: DataFrame, node: list[str], by: str, salts: int = 16) -> DataFrame:
    """``node_counts`` in two steps, so that no task holds a hot node's rows."""
    part = df.groupBy(*node, F.pmod(F.xxhash64(by), F.lit(salts)).alias("__salt")).agg(F.count("*").alias("__n"))
    return part.groupBy(*node).agg(F.sum("__n").alias("n"))


def node_bbox(df: DataFrame, node: list[str]) -> DataFrame:
    return df.groupBy(*node).agg(F.min("xlo").alias("xlo"), F.min("ylo").alias("ylo"), F.max("xhi").alias("xhi"), F.max("yhi").alias("yhi"))


def sort_rank(df: DataFrame, order: list[str], out: str = "rank") -> DataFrame:
    return global_rank(df, order, out)
