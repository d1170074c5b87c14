"""Where intermediate tables go, and how texts reach Python."""

from __future__ import annotations

import contextlib
import functools
import tempfile
import uuid
from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession


#: Deletes the shuffles of an execution when it ends.
SHUFFLE_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@functools.cache
def _local_scratch() -> str:
    return tempfile.mkdtemp(prefix="treepath-")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir, else the warehouse; a temporary folder only in local mode."""
    set_dir = spark.conf.get("spark.checkpoint.dir", None)
    if set_dir:
        return set_dir
    if spark.sparkContext.master.startswith("local") and not spark.sparkContext.master.startswith("local-cluster"):
        return "file://" + _local_scratch()
    return spark.conf.get("spark.sql.warehouse.dir")


#: Paths that are written inside a `scratch` block, innermost last.
_OPEN: list[list[str]] = []


def _place(spark: SparkSession, path: str):
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), where


def remove(spark: SparkSession, path: str) -> None:
    """Deletes a written table that nothing reads any more."""
    files, where = _place(spark, path)
    files.delete(where, True)


@contextlib.contextmanager
def scratch(spark: SparkSession):
    """Tables written inside are deleted at the end: for work whose result is itself stored by then."""
    _OPEN.append(made := [])
    try:
        yield
    finally:
        _OPEN.pop()
        for path in made:
            remove(spark, path)


def written_at(df: DataFrame, name: str) -> tuple[DataFrame, str]:
    """Write df once to the shared folder and read it back: cuts the lineage, survives the loss of executors. What is not deleted before goes when the driver ends.
    The shuffles of the write go with its end, not when the driver's garbage collector comes to them."""
    spark = df.sparkSession
    top = f"{shared_dir(spark)}/treepath-{uuid.uuid4().hex}"
    with _set_for(spark, SHUFFLE_CLEANUP, "true"):
        df.write.option("compression", "zstd").parquet(f"{top}/{name}")
    files, where = _place(spark, top)
    files.deleteOnExit(where)
    if _OPEN:
        _OPEN[-1].append(top)
    return spark.read.schema(df.schema).parquet(f"{top}/{name}"), top


def written(df: DataFrame, name: str) -> DataFrame:
    return written_at(df, name)[0]


def settled(spark: SparkSession, make: Callable[[], DataFrame], name: str) -> DataFrame:
    """make() written, and the tables that it wrote on the way deleted."""
    _OPEN.append(made := [])
    try:
        df = make()
    except BaseException:
        _OPEN.pop()
        raise
    _OPEN.pop()
    out = written(df, name)
    for path in made:
        remove(spark, path)
    return out


@contextlib.contextmanager
def _set_for(spark: SparkSession, name: str, value: str):
    """A setting for the block; the session's own holds again afterwards."""
    before = spark.conf.get(name)
    spark.conf.set(name, value)
    try:
        yield
    finally:
        spark.conf.set(name, before)


def short_batches(spark: SparkSession, rows: int):
    """So many rows in an Arrow batch, for rows that may be wide."""
    return _set_for(spark, "spark.sql.execution.arrow.maxRecordsPerBatch", str(rows))


def documents(spark: SparkSession, sf_dir: str, *columns: str, table: str = "documents") -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet").select(*columns)


def fresh_name(taken, stem: str) -> str:
    """A column name that no column of the input has, whatever its case."""
    low, name = {c.lower() for c in taken}, stem
    while name.lower() in low:
        name += "_"
    return name


def utf8(column: pa.Array) -> list[bytes]:
    """Texts as UTF-8 bytes; null is the empty text."""
    return [x or b"" for x in column.cast(pa.binary()).to_pylist()]
