"""Helpers that several operators share."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from collections.abc import Iterable, Iterator
from contextlib import contextmanager

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word: a run of characters other than blank, tab, line feed, vertical tab, form feed, return.
WORD = r"[^\x20\x09-\x0D]+"

#: Session setting: shuffle files go when the query that made them ends.
CLEAN = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"

_written: list[tuple[SparkSession, str]] = []
_own_dir: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """Folder that the driver and all executors see: spark.checkpoint.dir, or a temporary one where unset in local mode (tests)."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if not _own_dir:
        _own_dir.append(tempfile.mkdtemp(prefix="series-shared-"))
    return "file://" + _own_dir[0]


def delete_path(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def forget_later(spark: SparkSession, path: str) -> None:
    """Delete a folder when the process ends."""
    _written.append((spark, path))


def _clean_up() -> None:
    for spark, path in _written:
        try:
            delete_path(spark, path)
        except Exception:  # the session has ended before the interpreter
            return


atexit.register(_clean_up)


@contextmanager
def batches_of(spark: SparkSession, rows: int) -> Iterator[None]:
    """Most rows in a batch that goes to Python, for the jobs that run inside."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    spark.conf.set(name, rows)
    try:
        yield
    finally:
        spark.conf.set(name, before)


def store(df: DataFrame, name: str, plain: Iterable[str] = ()) -> DataFrame:
    """Write df as Parquet in the shared folder and read it back.

    Cuts the lineage: what follows survives the loss of any executor without repeating the
    work before it, and its size is known to the planner.  Files go when the process ends; the driver
    holds no table that its caller has dropped.  plain: columns to write without a dictionary.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    before = spark.conf.get(CLEAN, "false")
    spark.conf.set(CLEAN, "true")
    try:
        df.write.options(**{f"parquet.enable.dictionary#{c}": "false" for c in plain}).parquet(path)
    finally:
        spark.conf.set(CLEAN, before)
    _written.append((spark, path))
    back = spark.read.schema(df.schema).parquet(path)
    back._stored_at = path
    return back


def discard(df: DataFrame) -> None:
    """Delete a stored table that nothing reads any more."""
    delete_path(df.sparkSession, df._stored_at)


def utf8(column: pa.Array) -> list[bytes | None]:
    """The UTF-8 bytes of a string column of an Arrow batch."""
    return column.cast(pa.large_binary() if pa.types.is_large_string(column.type) else pa.binary()).to_pylist()


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ascii_lower(column) -> F.Column:
    """Lower-case A to Z only."""
    return F.translate(column, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def free_name(df: DataFrame, name: str) -> str:
    """A column name that df doesn't have, in any case."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def set_aside(df: DataFrame, names: tuple[str, ...]) -> tuple[DataFrame, dict[str, str]]:
    """df with those of its columns renamed that stand in names, and their new names by the old ones."""
    wanted = {n.lower() for n in names}
    moved = {c: free_name(df, f"own_{c}") for c in df.columns if c.lower() in wanted}
    return df.withColumnsRenamed(moved), moved
