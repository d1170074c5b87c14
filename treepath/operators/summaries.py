"""Frequency buckets and Bloom filters over paths: flat (one histogram), levelled (one a length), bucket-first.

Rows in: subpath counts (owner, level, path, freq). A summary is two tables: cells (owner, level, bucket, pos, cnt),
counters of which those above zero are the filter's bits, and values (owner, level, bucket, value, n_paths).
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import positions

BUCKETS, BITS, HASHES = 4, 1024, 4
#: log2 policy: bits of frequency per bucket, the same for every summary, so that such summaries merge by adding.
LOG_STEP = 5
#: Lists of frequencies whose buckets a worker remembers.
KNOWN = 20_000


def shape(sp: DataFrame, kind: str) -> tuple[DataFrame, list[str]]:
    """The rows of one kind of summary and what its histograms are kept apart by."""
    if kind == "fhf":
        return sp.withColumn("level", F.lit(-1)), ["owner"]
    return sp, (["owner", "level"] if kind == "lhf" else ["owner"])


def v_optimal(freq: np.ndarray, count: np.ndarray, b: int) -> np.ndarray:
    """Bucket of each distinct frequency (ascending) so that the squared deviation from bucket means is least, by divide and conquer: the best last cut never goes back as more
    frequencies come in, so the middle one halves the search of the others. Exact at every size; of equally good cuts the lowest."""
    n = len(freq)
    w, s, q = (np.append(0.0, np.cumsum(x)) for x in (count, count * freq, count * freq * freq))
    cost = lambda i, j: (q[j] - q[i]) - (s[j] - s[i]) ** 2 / (w[j] - w[i])  # noqa: E731  of frequencies i .. j - 1
    best, cuts, most = np.append(0.0, cost(np.zeros(n, dtype=int), np.arange(1, n + 1))), [], min(b, n)
    for r in range(2, most + 1):
        new, at = np.full(n + 1, np.inf), np.zeros(n + 1, dtype=int)
        todo = [(r, n, r - 1, n - 1)]
        while todo:
            low, high, first, last = todo.pop()
            j = (low + high) // 2
            i = np.arange(first, min(j - 1, last) + 1)
            c = best[i] + cost(i, j)
            at[j], new[j] = i[(k := int(np.argmin(c)))], c[k]
            todo += [(low, j - 1, first, at[j])] * (low < j) + [(j + 1, high, at[j], last)] * (j < high)
        cuts.append(at)
        best = new
    edge, bounds = n, [n]
    for at in reversed(cuts):
        edge = int(at[edge])
        bounds.append(edge)
    ascending = np.searchsorted(sorted(bounds), np.arange(n), side="right")
    return most - 1 - ascending  # bucket 0 has the largest frequencies


def lowest_of(freqs: np.ndarray, b: int, known: dict) -> list[int]:
    """The least frequency of each bucket of v_optimal, the largest first. known: those of the lists that came before."""
    key = np.asarray(freqs, dtype=np.int64).tobytes()
    if key not in known:
        freq, count = np.unique(np.frombuffer(key, dtype=np.int64), return_counts=True)
        bucket = v_optimal(freq.astype(np.float64), count.astype(np.float64), b)
        if len(known) >= KNOWN:
            known.clear()
        known[key] = [int(freq[bucket == x].min()) for x in range(bucket.max() + 1)]
    return known[key]


def assign_buckets(sp: DataFrame, policy: str = "v_optimal", b: int = BUCKETS, kind: str = "lhf") -> DataFrame:
    """Adds bucket; 0 holds the largest frequencies (but under log2, whose buckets are fixed ranges)."""
    rows, by = shape(sp, kind)
    w = Window.partitionBy(*by)
    if policy == "equi_depth":
        return rows.withColumn("bucket", F.ntile(b).over(w.orderBy(F.col("freq").desc(), "path")) - 1)
    if policy == "equi_width":
        low, high = F.min("freq").over(w), F.max("freq").over(w)
        return rows.withColumn("bucket", (F.lit(b - 1) - F.floor((F.col("freq") - low) * b / (high - low + 1))).cast("int"))
    if policy == "log2":
        return rows.withColumn("bucket", F.least(F.lit(b - 1), F.floor((F.length(F.bin("freq")) - 1) / LOG_STEP)).cast("int"))
    if policy == "v_optimal":
        @F.pandas_udf("array<bigint>")
        def lowest(freqs: pd.Series) -> pd.Series:
            return pd.Series([None if f is None else lowest_of(f, b, known) for f in freqs], dtype=object)

        known: dict = {}
        others = [c for c in rows.columns if c not in by]
        held = rows.groupBy(*by).agg(F.collect_list(F.struct(*others)).alias("rows"), F.sort_array(F.collect_list("freq"), asc=False).alias("freqs"))
        # most documents have no more frequencies than buckets: each is a bucket then
        held = held.withColumn("few", F.size(F.array_distinct("freqs")) <= b)
        held = held.withColumn("lows", lowest(F.when(~F.col("few"), F.col("freqs"))))
        held = held.select(*by, F.when(F.col("few"), F.array_distinct("freqs")).otherwise(F.col("lows")).alias("lows"), F.explode("rows").alias("row")).select(*by, "row.*", "lows")
        return held.select(*rows.columns, F.size(F.filter("lows", lambda x: x > F.col("freq"))).alias("bucket"))
    raise ValueError(policy)


def values(assigned: DataFrame, value: str = "mean", kind: str = "lhf") -> DataFrame:
    by = ["owner", "level", "bucket"]
    how = {"mean": F.avg("freq"), "median": F.percentile("freq", F.lit(0.5)), "max": F.max("freq").cast("double")}[value]
    out = assigned.groupBy(*by).agg(how.alias("value"), F.count(F.lit(1)).alias("n_paths"))
    if kind != "blf":
        return out
    whole = assigned.groupBy("owner", "bucket").agg(how.alias("value"))
    return out.drop("value").join(whole, ["owner", "bucket"]).select(*by, "value", "n_paths")


def cells(assigned: DataFrame, m: int = BITS, h: int = HASHES, fast: bool = False) -> DataFrame:
    found = assigned.select("owner", "level", "bucket", F.explode(F.array_distinct(positions(F.col("path"), m, h, fast))).alias("pos"))
    return found.groupBy("owner", "level", "bucket", "pos").agg(F.count(F.lit(1)).alias("cnt"))


def filters(assigned: DataFrame, m: int = BITS, h: int = HASHES) -> DataFrame:
    """(owner, level, bucket, value, n_paths, bits): one row for each filter, with the positions set in it and the mean frequency."""
    at = F.array_distinct(F.flatten(F.collect_list(positions(F.col("path"), m, h))))
    return assigned.groupBy("owner", "level", "bucket").agg(F.avg("freq").alias("value"), F.count(F.lit(1)).alias("n_paths"), at.alias("bits"))


def words(cells_: DataFrame) -> DataFrame:
    """Filters as 64-bit words, for storage and bit arithmetic."""
    bit = F.expr("shiftleft(1L, pos % 64)")
    return cells_.filter("cnt > 0").groupBy("owner", "level", "bucket", F.floor(F.col("pos") / 64).cast("int").alias("word")).agg(F.bit_or(bit).alias("bits"))


def build(sp: DataFrame, kind: str = "lhf", policy: str = "v_optimal", b: int = BUCKETS, m: int = BITS, h: int = HASHES, value: str = "mean") -> tuple[DataFrame, DataFrame]:
    """(cells, values) of a summary: kind 'fhf' flat, 'lhf' by length, 'blf' buckets first."""
    assigned = assign_buckets(sp, policy, b, kind)
    return cells(assigned, m, h), values(assigned, value, kind)


def summary_bytes(values_: DataFrame, m: int = BITS) -> DataFrame:
    """(owner, bytes): m bits and one 8-byte value for each level and bucket."""
    return values_.groupBy("owner").agg((F.count(F.lit(1)) * (m // 8 + 8)).alias("bytes"))


def bits_for_budget(size: int, kind: str = "lhf", levels: int = 3, buckets: int = BUCKETS) -> int:
    """Filter length with which a summary of so many bytes can be built."""
    filters = buckets if kind == "fhf" else levels * buckets
    return max(64, 8 * (size // filters - 8))


def level_filter(sp: DataFrame, m: int = BITS, h: int = HASHES) -> DataFrame:
    """(owner, level, pos): membership only, one filter for each length (or each depth, if that is what level holds)."""
    return sp.select("owner", "level", F.explode(positions(F.col("path"), m, h)).alias("pos")).distinct()


def depth_tags(nodes: DataFrame, *by: str) -> DataFrame:
    """(by..., level, path, freq) of the breadth split: single tags by their depth in the tree."""
    t = F.split("path", "/")
    return nodes.select(*by, (F.size(t) - 1).alias("level"), F.element_at(t, -1).alias("path"), "n").groupBy(*by, "level", "path").agg(F.sum("n").alias("freq"))


# estimates -----------------------------------------------------------------------------------------------------------


def pieces(queries: DataFrame) -> DataFrame:
    """(qid, piece): what a query falls into at wildcards and descendant axes."""
    body = F.regexp_replace("expr", "^/+", "")
    parts = F.filter(F.transform(F.split(body, r"//|/?[*]/?"), lambda x: F.trim(x, F.lit("/"))), lambda x: x != "")
    return queries.select("qid", F.explode(parts).alias("piece"))


def query_subpaths(queries: DataFrame, levels: int = 3) -> DataFrame:
    """(qid, level, path): all runs of up to `levels` tags of the pieces."""
    t = pieces(queries).withColumn("t", F.split("piece", "/"))
    starts = F.sequence(F.lit(1), F.size("t"))
    runs = F.flatten(F.transform(starts, lambda i: F.transform(F.sequence(F.lit(1), F.least(F.lit(levels), F.size("t") - i + 1)), lambda k: F.struct((k - 1).alias("level"), F.array_join(F.slice("t", i, k), "/").alias("path")))))
    return t.select("qid", F.inline(runs)).distinct()


def probe(subpaths: DataFrame, cells_: DataFrame, m: int = BITS, h: int = HASHES) -> DataFrame:
    """(qid, owner, level, path, bucket): filters that hold all positions of a subpath."""
    asked = subpaths.withColumn("p", F.array_distinct(positions(F.col("path"), m, h)))
    one = asked.select("qid", "level", "path", F.size("p").alias("need"), F.explode("p").alias("pos"))
    hit = one.join(cells_.filter("cnt > 0"), ["level", "pos"])
    return hit.groupBy("qid", "owner", "level", "path", "bucket", "need").agg(F.count(F.lit(1)).alias("got")).filter("got = need").drop("got", "need")


def matches_level_filter(queries: DataFrame, level_bits: DataFrame, m: int = BITS, h: int = HASHES, levels: int = 3) -> DataFrame:
    """(qid, owner) whose level filters hold all subpaths of a query; membership only. level_bits: owner, level, pos, as level_filter gives them."""
    asked = query_subpaths(queries, levels)
    need = asked.groupBy("qid").agg(F.count(F.lit(1)).alias("need"))
    hits = probe(asked, level_bits.select("owner", "level", "pos", F.lit(0).alias("bucket"), F.lit(1).alias("cnt")), m, h)
    return hits.groupBy("qid", "owner").agg(F.count(F.lit(1)).alias("got")).join(F.broadcast(need), "qid").filter("got = need").select("qid", "owner")


def estimate(queries: DataFrame, summary: tuple[DataFrame, DataFrame], kind: str = "lhf", m: int = BITS, h: int = HASHES, levels: int = 3) -> DataFrame:
    """(qid, owner, est) with est > 0; what is missing is 0. Values of several hit buckets are averaged, subpaths take the least."""
    cells_, vals = summary
    if kind == "fhf":
        asked = pieces(queries).select("qid", F.lit(-1).alias("level"), F.col("piece").alias("path")).distinct()
    else:
        asked = query_subpaths(queries, levels)
    need = asked.groupBy("qid").agg(F.count(F.lit(1)).alias("need"))
    # queries share many subpaths: each is probed once
    hits = probe(asked.select(F.lit(0).alias("qid"), "level", "path").distinct(), cells_, m, h).drop("qid").join(vals, ["owner", "level", "bucket"])
    if kind == "blf":
        whole = asked.join(hits, ["level", "path"]).groupBy("qid", "owner", "bucket").agg(F.count(F.lit(1)).alias("got"), F.min("value").alias("value")).join(need, "qid").filter("got = need")
        found = whole.groupBy("qid", "owner").agg(F.avg("value").alias("est"))
    else:
        each = asked.join(hits.groupBy("owner", "level", "path").agg(F.avg("value").alias("v")), ["level", "path"])
        found = each.groupBy("qid", "owner").agg(F.count(F.lit(1)).alias("got"), F.min("v").alias("est")).join(need, "qid").filter("got = need").select("qid", "owner", "est")
    wild = queries.join(need, "qid", "left_anti").select("qid")
    total = vals.filter(F.col("level") == (F.lit(-1) if kind == "fhf" else F.lit(0))).groupBy("owner").agg(F.sum(F.col("value") * F.col("n_paths")).alias("est"))
    return found.unionByName(wild.crossJoin(F.broadcast(total)).select("qid", "owner", "est"))
