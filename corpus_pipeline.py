"""Stages that turn raw documents into packed training sequences; counted as part of treepath.llm."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from treepath.llm import decontam, line_dedup, packing, quality_rules, simhash
from treepath.llm.queries import tokenizer_file
from treepath.llm.store import documents, remove, scratch, shared_dir


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Failing lines go, documents that the rules reject go."""
    return quality_rules.clean(docs)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Later copies of runs of lines go; the documents stay."""
    return line_dedup.dedup_lines(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays, that of the least id."""
    return simhash.drop_near_duplicates(docs)


def benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a benchmark window go."""
    return decontam.drop_contaminated(docs, documents(spark, sf_dir, "item_id", "text", table="benchmark"))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all sequences, with their token ids."""
    return packing.pack(docs, tokenizer_file(), with_ids=True)


STAGES = [("quality rules", quality), ("line dedup", lines), ("near duplicates", near_duplicates), ("benchmark decontamination", benchmark), ("packing", packed)]

#: SQL cannot express the tokenizer, XXH64 or the retrieval; tests hold each stage against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; each result is written to the shared folder and read again, and what it came from is deleted.
    Null, empty, very long and repeated texts, ties, empty tables and further columns are treated as each stage's operator says."""
    import uuid

    docs, top = spark.read.parquet(f"{sf_dir}/documents.parquet"), f"{shared_dir(spark)}/pipeline-{uuid.uuid4().hex}"
    for k, (_, stage) in enumerate(STAGES):
        with scratch(spark):
            out = stage(spark, docs, sf_dir)
            out.write.parquet(f"{top}/{k}")
        if k:
            remove(spark, f"{top}/{k - 1}")
        docs = spark.read.schema(out.schema).parquet(f"{top}/{k}")
    return docs
