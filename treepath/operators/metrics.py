"""Accuracy and cost measures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def false_positive_ratio(negatives: DataFrame, estimates: DataFrame) -> DataFrame:
    """Share of queries without an answer for which a summary reports one. negatives: qid; estimates: qid, est above 0."""
    hit = estimates.select("qid").distinct().withColumn("hit", F.lit(1))
    return negatives.join(hit, "qid", "left").agg(F.round(F.avg(F.coalesce("hit", F.lit(0))), 6).alias("fpr"))


def estimation_error(queries: DataFrame, exact: DataFrame, estimates: DataFrame) -> DataFrame:
    """Mean absolute difference of true and estimated counts, and the mean q-error of those that have both."""
    rows = queries.select("qid").join(exact.select("qid", "freq"), "qid", "left").join(estimates.select("qid", "est"), "qid", "left").fillna({"freq": 0, "est": 0.0})
    q = F.when((F.col("freq") > 0) & (F.col("est") > 0), F.greatest(F.col("freq") / F.col("est"), F.col("est") / F.col("freq")))
    return rows.agg(F.round(F.avg(F.abs(F.col("freq") - F.col("est"))), 6).alias("mae"), F.round(F.avg(q), 6).alias("q_error"))


def construction_bytes(sizes: DataFrame, units: int) -> DataFrame:
    """Bytes of all messages that place documents: each summary goes to one unit server and on to the others, scores come back, one notice. sizes: bytes of each document's summary."""
    return sizes.agg((F.sum("bytes") * units + F.count(F.lit(1)) * (8 * (units - 1) + 8)).alias("bytes"))


def topology_hops(spark, units: int, topology: str = "full", ids: DataFrame | None = None) -> DataFrame:
    """(a, b, hops) of all ordered pairs of unit servers that are fully connected, in a ring, or around server 0. A message between two of them counts that often; the table is of units x units rows."""
    # ids: the servers there are, 0 to units - 1 if not given
    ids = spark.range(units) if ids is None else ids
    others = ids.select(F.col("id").cast("int").alias("b"))
    pairs = ids.select(F.col("id").cast("int").alias("a")).crossJoin(F.broadcast(others)).filter("a <> b")
    gap = F.abs(F.col("a") - F.col("b"))
    hops = {"full": F.lit(1), "ring": F.least(gap, F.lit(units) - gap), "star": F.when((F.col("a") == 0) | (F.col("b") == 0), 1).otherwise(2)}[topology]
    return pairs.select("a", "b", hops.cast("int").alias("hops"))


def path_table_bytes(paths: DataFrame) -> DataFrame:
    """(owner, bytes): path texts and 8-byte counts."""
    return paths.groupBy("owner").agg(F.sum(F.octet_length("path") + 8).alias("bytes"))


def path_table_lookups(paths: DataFrame) -> DataFrame:
    """(owner, entries): what one unit looks up in its path table to score the owner's document, an entry for each subpath; times the units for all of them."""
    return paths.groupBy("owner").agg(F.count(F.lit(1)).alias("entries"))


def misled_steps(selected: DataFrame, exact: DataFrame) -> DataFrame:
    """Selected expressions whose true count is none or below the estimate. exact: expr, freq."""
    both = selected.join(exact, "expr", "left").fillna({"freq": 0})
    return both.agg(F.sum(F.when(F.col("freq") == 0, 1).otherwise(0)).alias("empty"), F.sum(F.when(F.col("freq") < F.col("est"), 1).otherwise(0)).alias("inflated"), F.count(F.lit(1)).alias("selected"))


def precision_at_k(found: DataFrame, truth: DataFrame) -> DataFrame:
    """(qid, precision): share of a list's entries that are in the exact list."""
    keys = ["qid", "category", "doc_id", "path"]
    return found.select(*keys).join(truth.select(*keys, F.lit(1).alias("hit")), keys, "left").groupBy("qid").agg(F.round(F.avg(F.coalesce("hit", F.lit(0))), 6).alias("precision"))
