"""Shared schemas and constants of line maps."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

GRID_BITS = 14
GRID = 1 << GRID_BITS
MAX_LEVEL = GRID_BITS

LINE = ["line_id", "x1", "y1", "x2", "y2"]
QEDGE = [*LINE, "level", "bx", "by"]
NODE = ["node_id", "level", "parent", "xlo", "ylo", "xhi", "yhi", "n"]


def require_schema(df: DataFrame, columns: list[str], what: str) -> None:
    missing = [c for c in columns if c not in df.columns]
    if missing:
        raise ValueError(f"{what} lacks the columns {missing}")


def valid_lines(lines: DataFrame) -> DataFrame:
    """``lines``, or ValueError: a column is missing, a value is null, a line is a point, an end lies off the grid, or an id repeats."""
    require_schema(lines, LINE, "a line map")
    inside = reduce(lambda a, b: a & b, [F.col(c).between(0, GRID) for c in LINE[1:]])
    whole = F.coalesce(F.col("line_id").isNotNull() & inside & ~((F.col("x1") == F.col("x2")) & (F.col("y1") == F.col("y2"))), F.lit(False))
    bad = lines.where(~whole).select(*LINE).take(1)
    if bad:
        raise ValueError(f"not a line on the grid: {tuple(bad[0])}")
    twice = lines.groupBy("line_id").agg(F.count("*").alias("n")).where("n > 1").take(1)
    if twice:
        raise ValueError(f"line id {twice[0][0]} occurs {twice[0][1]} times")
    return lines
