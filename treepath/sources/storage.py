"""Sinks and sources: file formats, partitioned summaries, XML."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


#: Deletes the shuffles of an execution when it ends.
SHUFFLE_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir, else the warehouse; a temporary folder in local mode only."""
    if found := spark.conf.get("spark.checkpoint.dir", None):
        return found
    if spark.sparkContext.master.startswith("local["):
        return "file://" + tempfile.gettempdir()
    return spark.conf.get("spark.sql.warehouse.dir")


def _path(spark: SparkSession, name: str) -> str:
    return f"{shared_folder(spark)}/treepath-{uuid.uuid4().hex}/{name}"


def stored(df: DataFrame, name: str) -> DataFrame:
    """Written to the shared folder and read back: plans over it do not carry how it came about, and lost executors cost nothing before it. Deleted when the driver ends; the shuffles of the write go with it."""
    spark = df.sparkSession
    path = _path(spark, name)
    before = spark.conf.get(SHUFFLE_CLEANUP)
    spark.conf.set(SHUFFLE_CLEANUP, "true")
    try:
        df.write.option("compression", "zstd").parquet(path)
    finally:
        spark.conf.set(SHUFFLE_CLEANUP, before)
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path.rsplit("/", 1)[0])
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(where)
    return spark.read.schema(df.schema).parquet(path)


def roundtrip(df: DataFrame, fmt: str) -> DataFrame:
    """Written and read again with the schema given."""
    path = _path(df.sparkSession, fmt)
    df.write.format(fmt).save(path)
    return df.sparkSession.read.format(fmt).schema(df.schema).load(path)


def save_summary(df: DataFrame, by: list[str], path: str | None = None, mode: str = "errorifexists") -> str:
    """Partitioned by unit, category or level, so that a look-up reads only its part."""
    path = path or _path(df.sparkSession, "summary")
    df.repartition(*by).write.mode(mode).partitionBy(*by).option("parquet.bloom.filter.enabled#path", "true").parquet(path)
    return path


def read_summary(path: str, spark: SparkSession) -> DataFrame:
    return spark.read.parquet(path)


def docs_to_xml(nodes: DataFrame) -> DataFrame:
    """(doc_id, xml): node classes as flat elements with path and count."""
    item = F.concat(F.lit('<node path="'), "path", F.lit('" n="'), F.col("n").cast("string"), F.lit('"/>'))
    return nodes.groupBy("doc_id").agg(F.concat(F.lit("<doc>"), F.array_join(F.array_sort(F.collect_list(item)), ""), F.lit("</doc>")).alias("xml"))


def xml_to_nodes(docs: DataFrame) -> DataFrame:
    parsed = F.from_xml("xml", "struct<node: array<struct<_path: string, _n: bigint>>>")
    return docs.select("doc_id", F.explode(parsed["node"]).alias("x")).select("doc_id", F.col("x._path").alias("path"), F.col("x._n").alias("n"))
