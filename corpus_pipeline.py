"""A training corpus from raw documents: quality, line dedup, near-dedup, decontamination, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; all but the last return the columns of ``docs``.

Cases: rows with a null id are never dropped as copies or for a test item, which name rows by id; null and empty texts
are copies of each other for the near-dedup stage and one piece, the end mark, each for packing; repeated rows stay or go
together; very long texts are read whole; further columns of ``documents``, whatever their names, are carried up to the last
stage; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from segspark.llm import decontamination, linededup, packing, quality, simhash
from segspark.llm.common import fresh, stored

#: A document that line dedup leaves with less than this share of its characters is itself a copy, and goes.
LEAST_LEFT = 0.2


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that importance resampling draws, by a model of the labelled documents."""
    return quality.keep_sampled(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without lines that stand elsewhere; short lines (headings, braces) and untouched documents stay as they are."""
    chars, removed = fresh("chars"), fresh("removed")
    cut = linededup.drop_lines(docs.withColumn(chars, F.char_length("text")), shortest=linededup.MIN_CHARS, count_col=removed)
    left = F.char_length(F.trim("text"))
    cut = cut.where((F.col(removed) == 0) | (left >= LEAST_LEFT * F.col(chars)))
    n_chars = F.when(F.col(removed) == 0, F.col("n_chars")).otherwise(F.char_length("text"))
    return cut.withColumn("n_chars", n_chars.cast(dict(docs.dtypes)["n_chars"])).select(*docs.columns)


def near_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group whose sets of five-word shingles are similar by 0.8 or more."""
    return simhash.keep_representatives(docs, shingle=5, similarity=0.8)


def benchmark_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no passage of a test item."""
    return decontamination.drop_contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents' pieces, packed into sequences."""
    return packing.pack(packing.pieces(docs, packing.default_tokenizer()))


STAGES = [("quality classifier", quality_stage), ("line dedup", line_stage), ("SimHash near-dedup", near_stage), ("benchmark decontamination", benchmark_stage), ("best-fit packing", packing_stage)]

#: SQL cannot express tokenization and packing.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; what a stage returns is written as Parquet and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = stored(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return docs
