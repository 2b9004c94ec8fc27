"""Intermediate tables in the folder that driver and executors share."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

#: Session setting: shuffle files go when the query that made them ends.
CLEAN = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"

_own: list[str] = []
_made: list[tuple[SparkSession, str]] = []


def shared_folder(spark: SparkSession) -> str:
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if not _own:
        _own.append(tempfile.mkdtemp(prefix="series-plans-"))
    return "file://" + _own[0]


def _clean_up() -> None:
    for spark, path in _made:
        try:
            p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)
        except Exception:  # the session has ended
            return


atexit.register(_clean_up)


def keep_until_exit(spark: SparkSession, name: str) -> str:
    """A new path in the shared folder; what is written there goes when the process ends."""
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    _made.append((spark, path))
    return path


def let_go(df: DataFrame) -> None:
    """Delete the files of what ``stored`` returned; for states that a later one has replaced."""
    path, spark = getattr(df, "_stored_at", None), df.sparkSession
    if path:
        _made[:] = [m for m in _made if m[1] != path]
        p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def stored(df: DataFrame, name: str) -> DataFrame:
    """Write and reread: cuts the lineage and survives lost executors."""
    spark = df.sparkSession
    path = keep_until_exit(spark, name)
    before = spark.conf.get(CLEAN, "false")
    spark.conf.set(CLEAN, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(CLEAN, before)
    back = spark.read.schema(df.schema).parquet(path)
    back._stored_at = path
    return back
