"""Scratch storage that all executors share: where lineage is cut."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


#: The folders that this process has made, for ``forget``.
_MADE: list[str] = []
#: With it Spark deletes the shuffle files of a query when it ends, not when the driver happens to collect its garbage.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def scratch_dir(spark: SparkSession) -> str:
    """The shared folder named by spark.checkpoint.dir; one of our own only where that is unset on a single machine."""
    named = spark.conf.get("spark.checkpoint.dir", "") or ""
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir has to name a folder that all executors share")
    held = spark.sparkContext._jsc.sc().getCheckpointDir()
    if held.isDefined():
        return held.get().rstrip("/")
    own = tempfile.mkdtemp(prefix="segspark-")
    atexit.register(shutil.rmtree, own, ignore_errors=True)
    spark.sparkContext.setCheckpointDir(own)
    return spark.sparkContext._jsc.sc().getCheckpointDir().get().rstrip("/")


def stored(df: DataFrame, tag: str) -> DataFrame:
    """``df`` written once to the shared scratch folder and read back: later readers survive lost executors and no work is repeated. Its shuffle files go as soon as it is written."""
    spark, path = df.sparkSession, f"{scratch_dir(df.sparkSession)}/segspark-{uuid.uuid4().hex}/{tag}"
    _MADE.append(path.rpartition("/")[0])
    schema, before = df.schema, spark.conf.get(CLEANUP, "false")
    spark.conf.set(CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(CLEANUP, before)
    back = spark.read.schema(schema).parquet(path)
    back.scratch_path = path
    return back


def _delete(spark: SparkSession, path: str) -> None:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def release(*tables: DataFrame) -> None:
    """Deletes scratch tables that ``stored`` has returned: nothing that reads them may be used afterwards."""
    for df in tables:
        path = df.scratch_path.rpartition("/")[0]
        _delete(df.sparkSession, path)
        if path in _MADE:
            _MADE[_MADE.index(path)] = ""  # marks for ``forget`` are places in this list


def forget(spark: SparkSession, since: int = 0) -> int:
    """Deletes the scratch tables that this process has stored, from the ``since``-th on, and says how many there were: nothing that reads them may be used afterwards."""
    gone = _MADE[since:]
    for path in filter(None, gone):
        _delete(spark, path)
    del _MADE[since:]
    return sum(map(bool, gone))


def made() -> int:
    """How many scratch tables there are now: a mark for ``forget``."""
    return len(_MADE)
