"""Updates of documents in a unit's summary: the old counters go, the new ones come, bucket values stay."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import paths, summaries

CELL = ["owner", "level", "bucket", "pos"]


def mapped(cells: DataFrame, bucket_map: DataFrame) -> DataFrame:
    """A document's cells under the unit buckets that took them. bucket_map: level, doc_bucket, unit_bucket."""
    to = bucket_map.select("level", F.col("doc_bucket").alias("bucket"), "unit_bucket")
    return cells.join(F.broadcast(to), ["level", "bucket"]).groupBy("owner", "level", F.col("unit_bucket").alias("bucket"), "pos").agg(F.sum("cnt").alias("cnt"))


def local_update(counts: DataFrame, change: DataFrame, **how) -> tuple[DataFrame, tuple[DataFrame, DataFrame]]:
    """(counts, summary) of owners whose trees have changed: the new subpath counts, and their summary built anew with the options of `summaries.build`.
    counts: owner, level, path, freq. change: nodes (owner, path, n), n below zero for what goes; more than is there can't go."""
    moved = paths.subpath_counts(change, "owner")
    now = counts.select("owner", "level", "path", "freq").unionByName(moved.select("owner", "level", "path", "freq"))
    now = now.groupBy("owner", "level", "path").agg(F.sum("freq").alias("freq")).filter("freq > 0")
    return now, summaries.build(now, **how)


def apply_update(unit: DataFrame, old: DataFrame, new: DataFrame) -> DataFrame:
    """Counters of the unit without the old cells (none below zero) and with the new ones; empty tables for either give an insertion or a deletion."""
    minus = old.groupBy(*CELL).agg(F.sum("cnt").alias("gone"))
    plus = new.groupBy(*CELL).agg(F.sum("cnt").alias("more"))
    both = unit.join(minus, CELL, "full_outer").join(plus, CELL, "full_outer")
    left = F.greatest(F.coalesce("cnt", F.lit(0)) - F.coalesce("gone", F.lit(0)), F.lit(0)) + F.coalesce("more", F.lit(0))
    return both.select(*CELL, left.alias("cnt")).filter("cnt > 0")


def update_bytes(summary_size: int, buckets: int = 4, levels: int = 3, integer: int = 4) -> int:
    """Of one update message: both summaries and the bucket map."""
    return 2 * summary_size + buckets * levels * integer
