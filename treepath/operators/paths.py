"""Subpath counts and exact summaries."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import steps as S
from ..functions.hashing import md5_word

LEVELS = 3
PEERS = 50


def root_counts(nodes: DataFrame, *by: str) -> DataFrame:
    """(by..., path, freq) by whole root path."""
    return nodes.groupBy(*by, "path").agg(F.sum("n").alias("freq"))


def subpath_counts(nodes: DataFrame, *by: str, levels: int = LEVELS) -> DataFrame:
    """(by..., level, path, freq): a node counts for each run of up to `levels` tags that ends at it. Root paths are added up first, then cut."""
    rows = root_counts(nodes, *by).withColumn("t", F.split("path", "/"))
    runs = F.transform(F.sequence(F.lit(1), F.least(F.size("t"), F.lit(levels))), lambda k: F.struct((k - 1).alias("level"), F.array_join(F.slice("t", F.size("t") - k + 1, k), "/").alias("sub")))
    cut = rows.select(*by, "freq", F.inline(runs))
    return cut.groupBy(*by, "level", F.col("sub").alias("path")).agg(F.sum("freq").alias("freq"))


def path_sketch(subpaths: DataFrame, eps: float = 0.01, confidence: float = 0.95, seed: int = 1) -> DataFrame:
    """(level, sketch): a count-min sketch of the nodes' subpaths by level, for statistics on which exact counts are not kept. subpaths: a row for each node."""
    return subpaths.groupBy("level").agg(F.count_min_sketch("path", F.lit(eps), F.lit(confidence), F.lit(seed)).alias("sketch"))


def with_peer(nodes: DataFrame, peers: int = PEERS) -> DataFrame:
    """Which owner node holds a document."""
    return nodes.withColumn("peer_id", F.pmod(md5_word(F.concat_ws(":", "category", "doc_id")), F.lit(peers)).cast("int"))


def central_index(nodes: DataFrame, peers: int = PEERS, levels: int = LEVELS) -> DataFrame:
    """(path, freq, peer_ids): every path with its frequency and the peers that hold it; the set is bounded by the number of peers."""
    held = subpath_counts(with_peer(nodes, peers), "peer_id", levels=levels)
    return held.groupBy("path").agg(F.sum("freq").alias("freq"), F.sort_array(F.collect_set("peer_id")).alias("peer_ids"))


def match_paths(asked: DataFrame, found: DataFrame) -> DataFrame:
    """(expr, path): which of the distinct root paths each distinct expression reaches. Expressions meet the paths that hold their anchor by equality, so patterns are
    tried on few of them. found: path, a table of the size of the schema."""
    keyed = found.select("path", F.explode(F.array_append(F.array_distinct(F.split("path", "/")), F.lit(S.WILD))).alias("anchor"))
    rows = asked.select("expr").distinct().select("expr", S.pattern(F.col("expr")).alias("rx"), S.anchor(F.col("expr")).alias("anchor"))
    return rows.join(keyed, (rows["anchor"] == keyed["anchor"]) & F.expr("path rlike rx")).select("expr", "path")


def match_roots(asked: DataFrame, roots: DataFrame, *by: str) -> DataFrame:
    """(expr, by..., path, freq): the root paths that each distinct expression reaches. A path is tried once and not once for each owner; owners are joined by equality."""
    return match_paths(asked, roots.select("path").distinct()).join(roots.select(*by, "path", "freq"), "path").select("expr", *by, "path", "freq")


def exact_matches(queries: DataFrame, roots: DataFrame, *by: str) -> DataFrame:
    """(qid, by..., freq): answers of each query. roots are distinct root paths, a table of the size of the schema."""
    hit = match_roots(queries, roots, *by).groupBy("expr", *by).agg(F.sum("freq").alias("freq"))
    return queries.select("qid", "expr").join(hit, "expr").select("qid", *by, "freq")


def exact_plain(queries: DataFrame, subpaths: DataFrame) -> DataFrame:
    """Queries of child steps only: an equality join on the subpath."""
    plain = queries.filter(S.is_plain(F.col("expr"))).select("qid", F.substring("expr", 3, 1 << 30).alias("path"))
    return plain.join(subpaths.select("path", "freq"), "path", "left").select("qid", F.coalesce("freq", F.lit(0)).alias("freq"))


def route_peers(queries: DataFrame, index: DataFrame) -> DataFrame:
    """(qid, peer_id) that hold answers of plain queries."""
    plain = queries.filter(S.is_plain(F.col("expr"))).select("qid", F.substring("expr", 3, 1 << 30).alias("path"))
    return plain.join(index, "path").select("qid", F.explode("peer_ids").alias("peer_id"))


def matching_docs(queries: DataFrame, nodes: DataFrame) -> DataFrame:
    """(qid, category, docs): documents with at least one answer, by way of the matching root paths."""
    paths = queries.select("qid", "expr").join(match_roots(queries, root_counts(nodes)), "expr").select("qid", "path")
    return nodes.select("category", "doc_id", "path").join(paths, "path").select("qid", "category", "doc_id").distinct().groupBy("qid", "category").agg(F.count(F.lit(1)).alias("docs"))
