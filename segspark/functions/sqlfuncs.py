"""Functions for SQL users: expressions where possible, Arrow where a kernel is needed."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import DoubleType, IntegerType, LongType, StructField, StructType

from ..model import MAX_LEVEL

_SPREAD = "(({0} & 1) | (({0} & 2) << 1) | (({0} & 4) << 2) | (({0} & 8) << 3) | (({0} & 16) << 4) | (({0} & 32) << 5) | (({0} & 64) << 6) | (({0} & 128) << 7) | (({0} & 256) << 8) | (({0} & 512) << 9) | (({0} & 1024) << 10) | (({0} & 2048) << 11) | (({0} & 4096) << 12) | (({0} & 8192) << 13))"


@pandas_udf(DoubleType())
def seg_dist(x1: pd.Series, y1: pd.Series, x2: pd.Series, y2: pd.Series, px: pd.Series, py: pd.Series) -> pd.Series:
    """Distance of a segment and a point."""
    dx, dy = x2 - x1, y2 - y1
    t = (((px - x1) * dx + (py - y1) * dy) / (dx * dx + dy * dy).replace(0, 1)).clip(0, 1)
    return ((px - x1 - t * dx) ** 2 + (py - y1 - t * dy) ** 2) ** 0.5


@pandas_udf(DoubleType())
def bbox_area(x: pd.Series, y: pd.Series) -> float:
    """Area of the box of a group's points."""
    return float((x.max() - x.min()) * (y.max() - y.min())) if len(x) else 0.0


@udtf(returnType=StructType([StructField("level", IntegerType()), StructField("bx", LongType()), StructField("by", LongType())]))
class QuadCover:
    """Blocks of a level that the closed box of a segment touches."""

    def eval(self, x1: int, y1: int, x2: int, y2: int, level: int):
        s = MAX_LEVEL - level
        for bx in range(min(x1, x2) >> s, (max(x1, x2) >> s) + 1):
            for by in range(min(y1, y2) >> s, (max(y1, y2) >> s) + 1):
                yield level, bx, by


def register_functions(spark: SparkSession) -> None:
    """``morton(bx, by)`` and ``seg_within(...)`` are SQL expressions without a Python row; ``seg_dist``, ``bbox_area`` and ``quad_cover`` are kernels."""
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION morton(bx BIGINT, by BIGINT) RETURNS BIGINT RETURN {_SPREAD.format('bx')} | ({_SPREAD.format('by')} << 1)")
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION point_within(x1 BIGINT, y1 BIGINT, x2 BIGINT, y2 BIGINT, px BIGINT, py BIGINT, r BIGINT) RETURNS BOOLEAN RETURN "
        "CASE WHEN (px-x1)*(x2-x1)+(py-y1)*(y2-y1) <= 0 THEN (px-x1)*(px-x1)+(py-y1)*(py-y1) <= r*r "
        "WHEN (px-x1)*(x2-x1)+(py-y1)*(y2-y1) >= (x2-x1)*(x2-x1)+(y2-y1)*(y2-y1) THEN (px-x2)*(px-x2)+(py-y2)*(py-y2) <= r*r "
        "ELSE ((x2-x1)*(py-y1)-(y2-y1)*(px-x1))*((x2-x1)*(py-y1)-(y2-y1)*(px-x1)) <= r*r*((x2-x1)*(x2-x1)+(y2-y1)*(y2-y1)) END"
    )
    spark.udf.register("seg_dist", seg_dist)
    spark.udf.register("bbox_area", bbox_area)
    spark.udtf.register("quad_cover", QuadCover)


