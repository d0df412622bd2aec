"""The registry of queries with their DuckDB twins, and indexes that several queries share."""

from __future__ import annotations

import re
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from ..operators.distance_join import counted_join
from ..operators.quadtree import QuadIndex, build_quadtree, count_blocks
from ..operators.rplus import build_rplus
from ..operators.rtree import TreeIndex, build_rtree
from ..sources.maps import MAPS, road_ids_are_unique
from .scratch import stored

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
_HELD: dict[tuple, object] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        if name in QUERIES:
            raise ValueError(f"{name} is taken")
        QUERIES[name] = f
        if sql is not None:
            # Keywords are written in capitals; the block coordinate "by" has to be quoted.
            ORACLES[name] = re.sub(r'(?<!")\bby\b(?!")', '"by"', sql)
        return f

    return add


def _once(spark: SparkSession, key: tuple, make):
    """Made once per application; what is held are scratch tables, not data in memory."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _HELD:
        _HELD[key] = make()
    return _HELD[key]


def line_map(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return _once(spark, (sf_dir, "map", name), lambda: stored(MAPS[name](spark, sf_dir), name))


def quad(spark: SparkSession, sf_dir: str, name: str, b: int = 8, **how) -> QuadIndex:
    return _once(spark, (sf_dir, "quad", name, b, *sorted(how.items())), lambda: build_quadtree(line_map(spark, sf_dir, name), b, **how))


def road_hits(spark: SparkSession, sf_dir: str, r: int, source: DataFrame | None = None, **how) -> DataFrame:
    """Rail and road lines within ``r``, counted by the leaf join (``counted_join``)."""
    unique = _once(spark, (sf_dir, "unique", "road"), lambda: road_ids_are_unique(spark, sf_dir))
    rails = line_map(spark, sf_dir, "rail") if source is None else source
    return counted_join(rails, line_map(spark, sf_dir, "road"), r, index=lambda: quad(spark, sf_dir, "road", 8), unique=unique, **how)


def quad_blocks(spark: SparkSession, sf_dir: str, name: str, b: int = 8) -> tuple[DataFrame, int]:
    """The leaves of a map's quadtree with their counts, and the number of lines, without an index of the lines."""
    return _once(spark, (sf_dir, "quad-blocks", name, b), lambda: count_blocks(line_map(spark, sf_dir, name), b))


def rtree(spark: SparkSession, sf_dir: str, name: str, M: int = 25, **how) -> TreeIndex:
    return _once(spark, (sf_dir, "rtree", name, M, *sorted(how.items())), lambda: build_rtree(line_map(spark, sf_dir, name), M, **how))


def rplus(spark: SparkSession, sf_dir: str, name: str, M: int = 25, **how) -> TreeIndex:
    how = {"search": "quantile"} | how
    return _once(spark, (sf_dir, "rplus", name, M, *sorted(how.items())), lambda: build_rplus(line_map(spark, sf_dir, name), M, **how))


def assignment(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ..operators.polygons import polygonize

    return _once(spark, (sf_dir, "faces"), lambda: stored(polygonize(line_map(spark, sf_dir, "parcel")), "faces"))


def as_long(df: DataFrame) -> DataFrame:
    """Integers as LONG, for comparison with BIGINT."""
    return df.select(*[df[c].cast("long").alias(c) if t in ("int", "smallint", "tinyint") else df[c] for c, t in df.dtypes])
