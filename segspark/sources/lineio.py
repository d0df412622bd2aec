"""Reading and writing line maps and indexes: text forms, saved indexes, bucketed tables, a generated lattice."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..functions.morton import morton
from ..model import LINE, valid_lines
from ..operators.quadtree import BLOCK, QuadIndex

PREFIX_LEVEL = 3


def to_wkt(lines: DataFrame) -> DataFrame:
    return lines.select("line_id", F.format_string("LINESTRING (%d %d, %d %d)", "x1", "y1", "x2", "y2").alias("wkt"))


def from_wkt(rows: DataFrame) -> DataFrame:
    """Lines of two points; other texts give null coordinates."""
    pattern = r"^\s*LINESTRING\s*\(\s*(-?\d+)\s+(-?\d+)\s*,\s*(-?\d+)\s+(-?\d+)\s*\)\s*$"
    part = lambda i: F.nullif(F.regexp_extract("wkt", pattern, i), F.lit("")).cast("long")
    return rows.select("line_id", part(1).alias("x1"), part(2).alias("y1"), part(3).alias("x2"), part(4).alias("y2"))


def read_lines(spark: SparkSession, path: str, kind: str = "parquet", check: bool = False) -> DataFrame:
    """A line map from Parquet, ORC, CSV or JSON; the schema is given, never inferred. ``check`` refuses repeated ids and points off the grid."""
    if kind not in ("parquet", "orc", "csv", "json"):
        raise ValueError("kind is parquet, orc, csv or json")
    rows = spark.read.schema(", ".join(f"{c} long" for c in LINE)).format(kind).option("header", "true").load(path)
    return valid_lines(rows) if check else rows


def write_lines(lines: DataFrame, path: str, kind: str = "parquet") -> None:
    if kind not in ("parquet", "orc", "csv", "json"):
        raise ValueError("kind is parquet, orc, csv or json")
    lines.select(*LINE).write.format(kind).option("header", "true").save(path)


def _prefix(rows: DataFrame, level: int) -> DataFrame:
    """Rows with the Z-curve code of their block's lower corner at the deepest level, and its leading bits."""
    up = lambda c: F.call_function("shiftleft", F.col(c), F.lit(14) - F.col("level"))
    code = morton(up("bx"), up("by"))
    return rows.withColumns({"code": code, "prefix": F.shiftright(code, 2 * (14 - level))})


def save_index(index: QuadIndex, path: str, level: int = PREFIX_LEVEL) -> None:
    """Parquet partitioned by block prefix, sorted along the Z curve inside: window filters prune folders and row groups."""
    for name, rows in (("qedges", index.qedges), ("blocks", index.blocks.drop("morton"))):
        _prefix(rows, level).repartition("prefix").sortWithinPartitions("prefix", "code").write.partitionBy("prefix").parquet(f"{path}/{name}")


def load_index(spark: SparkSession, path: str, b: int, max_level: int = 14) -> QuadIndex:
    qedges, blocks = spark.read.parquet(f"{path}/qedges"), spark.read.parquet(f"{path}/blocks")
    return QuadIndex(qedges.select(*LINE, *BLOCK), blocks.select(*BLOCK, "n", morton(F.col("bx"), F.col("by")).alias("morton"), "overflow"), b, max_level, 0)


def save_bucketed(index: QuadIndex, table: str, path: str, buckets: int = 8) -> DataFrame:
    """q-edges as a table bucketed by leaf, with its files at ``path``: joins of two such tables on the leaf need no shuffle."""
    index.qedges.write.bucketBy(buckets, *BLOCK).sortBy(*BLOCK).mode("overwrite").option("path", path).saveAsTable(table)
    return index.qedges.sparkSession.table(table)


class LatticeReader(DataSourceReader):
    def __init__(self, options: dict):
        self.k, self.step, self.parts = int(options.get("k", 4)), int(options.get("step", 16)), int(options.get("partitions", 2))
        if self.k < 2 or self.step < 1 or self.parts < 1:
            raise ValueError("k is 2 or more, step and partitions 1 or more")

    def partitions(self):
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition):
        k, s = self.k, self.step
        for j in range(partition.value, k, self.parts):
            for i in range(k):
                if i + 1 < k:
                    yield (2 * (j * k + i), i * s, j * s, (i + 1) * s, j * s)
                if j + 1 < k:
                    yield (2 * (j * k + i) + 1, i * s, j * s, i * s, (j + 1) * s)


class LatticeSource(DataSource):
    """``spark.read.format("linegrid")``: the edges of a k by k lattice; options k, step, partitions."""

    @classmethod
    def name(cls) -> str:
        return "linegrid"

    def schema(self) -> str:
        return ", ".join(f"{c} long" for c in LINE)

    def reader(self, schema) -> LatticeReader:
        return LatticeReader(self.options)


def register_sources(spark: SparkSession) -> None:
    spark.dataSource.register(LatticeSource)
