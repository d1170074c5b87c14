"""Queries drawn by a Zipf law over the paths of a collection, and their alterations."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import steps as S
from ..functions.hashing import md5_long, md5_word


@dataclass(frozen=True)
class Defaults:
    documents: int = 250
    units: int = 8
    queries: int = 1000
    k: int = 20
    levels: int = 3
    buckets: int = 4
    hashes: int = 4
    peers: int = 50


DEFAULTS = Defaults()


def draw_zipf(paths: DataFrame, n: int = DEFAULTS.queries, exponent: int = 1, seed: int = 0) -> DataFrame:
    """(qid, path): n draws from paths (path, freq), those of a frequency rank r with the integer weight 10**12 div r**exponent, by 60-bit words, which no total of weights comes near. The draws, n rows, are what is broadcast."""
    rank = F.row_number().over(Window.orderBy(F.col("freq").desc(), "path"))
    ranked = paths.select("path", "freq").withColumn("rank", rank).withColumn("w", F.expr(f"1000000000000 div cast(pow(rank, {exponent}) as bigint)"))
    run = Window.orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)
    table = ranked.withColumn("hi", F.sum("w").over(run)).withColumn("lo", F.col("hi") - F.col("w")).withColumn("total", F.sum("w").over(Window.partitionBy()))
    draws = paths.sparkSession.range(n).select(F.col("id").alias("qid"), md5_long(F.concat(F.lit(f"q{seed}:"), "id")).alias("u"))
    return table.join(F.broadcast(draws), F.expr("u % total >= lo and u % total < hi")).select("qid", "path")


def as_queries(drawn: DataFrame) -> DataFrame:
    return drawn.select("qid", F.concat(F.lit("//"), "path").alias("expr"))


def alter(drawn: DataFrame) -> DataFrame:
    """(qid, expr, alteration): by turns the last step cut, one tag made foreign, another drawn path's tags inserted; places from md5 words."""
    other = drawn.select((F.col("qid") - 1).alias("qid"), F.col("path").alias("piece"))
    rows = drawn.join(other, "qid", "left").withColumns({"t": F.split("path", "/"), "kind": F.col("qid") % 3, "piece": F.coalesce("piece", F.lit("no_such_tag"))})
    at = F.pmod(md5_word(F.concat(F.lit("at:"), "qid")), F.size("t")).cast("int")
    cut = F.when(F.size("t") > 1, F.slice("t", 1, F.size("t") - 1)).otherwise(F.col("t"))
    foreign = F.transform("t", lambda x, i: F.when(i == at, F.lit("no_such_tag")).otherwise(x))
    inserted = F.concat(F.slice("t", F.lit(1), at), F.split("piece", "/"), F.slice("t", at + 1, F.size("t")))
    new = F.when(F.col("kind") == 0, cut).when(F.col("kind") == 1, foreign).otherwise(inserted)
    name = F.element_at(F.array(*map(F.lit, ("cut", "foreign", "insert"))), F.col("kind").cast("int") + 1)
    return rows.select("qid", F.concat(F.lit("//"), F.array_join(new, "/")).alias("expr"), name.alias("alteration"))


def plain_tags(queries: DataFrame) -> DataFrame:
    return queries.withColumn("tags", S.tags(S.parse(F.col("expr"))))
