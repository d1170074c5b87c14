"""Three-phase distributed top-k, its baselines and its costs.

Phase 1 relaxes a query in every unit and lists its k best entries, an entry being a node class (category, doc_id, path,
n) at the least distance at which an expression reaches it. The distance hangs on the root path alone, so it is settled
on the table of root paths and joined to the documents by equality. Phase 2 exchanges the distance of each unit's k-th
answer and drops what cannot win, phase 3 ranks the rest.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.storage import stored
from . import local_relax
from .paths import match_roots
from .relax import explore_roots, relax, relax_on_filter

K = 20
#: Mean divergence of result lists beyond which a summary is built anew.
MOST_DIVERGENCE = 0.2
ENTRY = ("category", "doc_id", "path")


def path_distances(queries: DataFrame, roots: DataFrame, k: int, by: str, **options) -> DataFrame:
    """(qid, by, path, dist): root paths within what each unit's relaxation selects."""
    roots = stored(roots, "roots")
    summary = options.pop("summary", None)
    chosen = relax_on_filter(queries, summary, k, by, lists=True, **options) if summary else relax(queries, roots, k, by, lists=True, **options)
    return chosen.select("qid", by, "expr", "dist").join(match_roots(chosen, roots, by), ["expr", by]).groupBy("qid", by, "path").agg(F.min("dist").alias("dist"))


def first_entries(nodes: DataFrame, k: int = K, by: str = "unit_id") -> tuple[DataFrame, DataFrame]:
    """The root paths of each unit (by, path, freq), and of each of them the k first entries (by, category, doc_id, path, n). Entries of one path have one distance in every list, where they
    stand in this order, so no list of k has a later one. Both are of the size of the schema. Entries are counted by the binary length of their ids first, and only the lengths that the first k
    reach are read and sorted."""
    length = F.coalesce(F.signum("doc_id") * F.length(F.bin(F.abs("doc_id"))), F.lit(-100)).cast("int").alias("length")
    tally = stored(nodes.groupBy(by, "category", "path", length).agg(F.sum("n").alias("freq"), F.count(F.lit(1)).alias("entries")), "tally")
    w = Window.partitionBy(by, "path").orderBy("category", "length").rowsBetween(Window.unboundedPreceding, -1)
    reached = tally.withColumn("before", F.coalesce(F.sum("entries").over(w), F.lit(0))).filter(F.col("before") < k).select(by, "category", "path", "length")
    low = nodes.withColumn("length", length).join(stored(reached, "reached"), [by, "category", "path", "length"], "left_semi")
    ranked = low.withColumn("rn", F.row_number().over(Window.partitionBy(by, "path").orderBy("category", "doc_id"))).filter(F.col("rn") <= k)
    return stored(tally.groupBy(by, "path").agg(F.sum("freq").alias("freq")), "roots"), stored(ranked.select(by, *ENTRY, "n"), "entries")


def local_lists(queries: DataFrame, nodes: DataFrame, k: int = K, by: str = "unit_id", first: tuple[DataFrame, DataFrame] | None = None, **options) -> DataFrame:
    """(qid, by, category, doc_id, path, n, dist, cum_n): each unit's k best, the last entry cut at k by multiplicity only in the sum. nodes carry column `by`.
    Counts by path say at which distance a unit's list is full; only paths up to there are joined to the nodes. first: first_entries of the nodes, with which each query is relaxed in
    a task's memory (option summary alone) and the nodes are not read again."""
    if first is not None:
        roots, nodes = first
        return _listed(nodes.join(stored(local_relax.near_paths(queries, roots, k, by, **options), "near"), [by, "path"]), k, by)
    roots = stored(nodes.groupBy(by, "path").agg(F.sum("n").alias("freq")), "roots")
    near = path_distances(queries, roots, k, by, **options).join(roots, [by, "path"])
    reach = Window.partitionBy("qid", by).orderBy("dist")
    before = F.sum("freq").over(reach.rangeBetween(Window.unboundedPreceding, -1))
    near = near.withColumn("before", F.coalesce(before, F.lit(0))).filter(F.col("before") < k).select("qid", by, "path", "dist")
    return _listed(nodes.join(near, [by, "path"]), k, by)


def _listed(entries: DataFrame, k: int, by: str) -> DataFrame:
    w = Window.partitionBy("qid", by).orderBy("dist", *ENTRY)
    entries = entries.withColumn("rn", F.row_number().over(w)).filter(F.col("rn") <= k)
    listed = entries.withColumn("cum_n", F.sum("n").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return listed.filter(F.col("cum_n") - F.col("n") < k).select("qid", by, *ENTRY, "n", "dist", "cum_n")


def bounds(partials: DataFrame, k: int = K, by: str = "unit_id", bound: str = "min") -> DataFrame:
    """(qid, bound): least (or, by the other reading, largest) of the units' k-th distances; a list shorter than k says nothing."""
    last = partials.groupBy("qid", by).agg(F.max("dist").alias("kth"), F.max("cum_n").alias("got")).filter(F.col("got") >= k)
    return last.groupBy("qid").agg((F.min if bound == "min" else F.max)("kth").alias("bound"))


def eliminate(partials: DataFrame, k: int = K, by: str = "unit_id", bound: str = "min", rounds: int = 1) -> DataFrame:
    """What is left after the elimination rounds. Further rounds share counts by distance: the least distance that k answers reach in all."""
    left = partials.join(bounds(partials, k, by, bound), "qid", "left").filter("bound is null or dist <= bound").drop("bound")
    for _ in range(1, rounds):
        per = left.groupBy("qid", "dist").agg(F.sum("n").alias("n"))
        reach = per.withColumn("cum", F.sum("n").over(Window.partitionBy("qid").orderBy("dist"))).filter(F.col("cum") >= k).groupBy("qid").agg(F.min("dist").alias("bound"))
        left = left.join(reach, "qid", "left").filter("bound is null or dist <= bound").drop("bound")
    return left


def final_topk(partials: DataFrame, k: int = K) -> DataFrame:
    """(qid, rank, category, doc_id, path, n, dist)."""
    w = Window.partitionBy("qid").orderBy("dist", *ENTRY)
    ranked = partials.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k).withColumn("before", F.sum("n").over(w.rowsBetween(Window.unboundedPreceding, 0)) - F.col("n"))
    return ranked.filter(F.col("before") < k).select("qid", "rank", *ENTRY, "n", "dist")


def pruning_degree(partials: DataFrame, left: DataFrame, units: int, k: int = K, by: str = "unit_id") -> DataFrame:
    """(qid, dropped, avg_entries, degree): answers dropped in all; over the units; over the units and k. Multiplicity counts up to k."""
    held = lambda t: t.groupBy("qid", by).agg(F.least(F.sum("n"), F.lit(k)).alias("n")).groupBy("qid").agg(F.sum("n").alias("n"))
    both = held(partials).join(held(left).withColumnRenamed("n", "kept"), "qid", "left")
    dropped = F.col("n") - F.coalesce("kept", F.lit(0))
    return both.select("qid", dropped.alias("dropped"), (dropped / units).alias("avg_entries"), (dropped / (units * k)).alias("degree"))


def unit_pruning(partials: DataFrame, left: DataFrame, k: int = K, by: str = "unit_id") -> DataFrame:
    """(qid, by, degree): the share of k that each unit's list lost in a round."""
    held = lambda t, c: t.groupBy("qid", by).agg(F.least(F.sum("n"), F.lit(k)).alias(c))
    both = held(partials, "n").join(held(left, "kept"), ["qid", by], "left")
    return both.select("qid", by, ((F.col("n") - F.coalesce("kept", F.lit(0))) / k).alias("degree"))


def elimination_by_settings(partials: DataFrame, k: int = K, by: str = "unit_id", most: int = 3) -> DataFrame:
    """(bound, rounds, dropped, entries): what eliminate drops and leaves in all, for both readings of the bound and 1 to `most` rounds. Lists are counted by distance first, and
    each round is a window over a query's counts, so that all settings share one pass."""
    per = partials.groupBy("qid", by, "dist").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("entries"), F.max("cum_n").alias("cum"))
    list_, query = Window.partitionBy("qid", by), Window.partitionBy("qid")
    last = F.when(F.col("got") >= k, F.col("kth"))
    rows = per.withColumn("kth", F.max("dist").over(list_)).withColumn("got", F.max("cum").over(list_)).withColumn("least", F.min(last).over(query)).withColumn("most", F.max(last).over(query))
    rows = rows.withColumn("bound", F.explode(F.array(F.lit("min"), F.lit("max")))).withColumn("limit", F.when(F.col("bound") == "min", F.col("least")).otherwise(F.col("most")))
    rows = rows.withColumn("kept1", F.col("limit").isNull() | (F.col("dist") <= F.col("limit")))
    whole = Window.partitionBy("qid", "bound")
    for r in range(2, most + 1):
        old = F.col(f"kept{r - 1}")
        rows = rows.withColumn("run", F.sum(F.when(old, F.col("n"))).over(whole.orderBy("dist"))).withColumn("reach", F.min(F.when(old & (F.col("run") >= k), F.col("dist"))).over(whole))
        rows = rows.withColumn(f"kept{r}", old & (F.col("reach").isNull() | (F.col("dist") <= F.col("reach"))))
    settings = F.explode(F.array(*(F.struct(F.lit(r).alias("rounds"), F.col(f"kept{r}").alias("kept")) for r in range(1, most + 1))))
    each = rows.select("qid", by, "bound", "n", "entries", settings.alias("s")).select("qid", by, "bound", "n", "entries", "s.rounds", "s.kept")
    held = each.groupBy("qid", by, "bound", "rounds").agg(F.sum("n").alias("all"), F.sum(F.when(F.col("kept"), F.col("n")).otherwise(0)).alias("left"), F.sum(F.when(F.col("kept"), F.col("entries")).otherwise(0)).alias("entries"))
    lost = F.sum(F.least("all", F.lit(k)) - F.least("left", F.lit(k)))
    return held.groupBy("bound", "rounds").agg(lost.alias("dropped"), F.sum("entries").alias("entries"))


def initiator_load(left: DataFrame) -> DataFrame:
    """(qid, entries, answers): what the unit that got the query has to merge and sort."""
    return left.groupBy("qid").agg(F.count(F.lit(1)).alias("entries"), F.sum("n").alias("answers"))


def degrees_by_counts(reached: DataFrame, k: str, *by: str) -> DataFrame:
    """(qid, by..., dropped): as pruning_degree, from the numbers of answers by distance alone, with no list made. reached: qid, by..., unit_id, dist, n and the column `k`;
    a unit's list is full at the first distance by which k answers came, and what lies beyond the least such distance of all units is dropped."""
    run = F.sum("n").over(Window.partitionBy("qid", *by, "unit_id").orderBy("dist"))
    full = F.min(F.when(F.col("cum") >= F.col(k), F.col("dist"))).over(Window.partitionBy("qid", *by))
    rows = reached.groupBy("qid", *by, "unit_id", "dist").agg(F.sum("n").alias("n")).withColumn("cum", run).withColumn("bound", full)
    per = rows.groupBy("qid", *by, "unit_id").agg(F.sum("n").alias("all"), F.sum(F.when(F.col("bound").isNull() | (F.col("dist") <= F.col("bound")), F.col("n")).otherwise(0)).alias("kept"))
    return per.groupBy("qid", *by).agg(F.sum(F.least("all", k) - F.least("kept", k)).alias("dropped"))


def ideal_pruning_degree(units: int, clustered: bool) -> float:
    return (units - 1) / units if clustered else 0.0


def central_topk(queries: DataFrame, nodes: DataFrame, k: int = K, **options) -> DataFrame:
    """One server that has everything."""
    return final_topk(local_lists(queries, nodes.withColumn("all_units", F.lit(0)), k, "all_units", **options), k)


def peer_topk(queries: DataFrame, nodes_with_peer: DataFrame, k: int = K, **options) -> DataFrame:
    """No index: every peer relaxes on its own data."""
    return final_topk(local_lists(queries, nodes_with_peer, k, "peer_id", **options), k)


def broadcast_relax_cost(queries: DataFrame, roots: DataFrame, peers: int, k: int = K, in_tasks: bool = False) -> DataFrame:
    """(qid, rounds, messages): without an index every expression is sent to all peers, in text order within a cost, until k answers came; each sending is answered. in_tasks: each query in a task's memory."""
    if in_tasks:
        return local_relax.rounds(queries, roots, k).withColumn("messages", F.col("rounds") * 2 * peers)
    every, found = explore_roots(queries, roots, k)
    est = every.join(found.select("qid", "expr", "est"), ["qid", "expr"], "left").fillna({"est": 0})
    w = Window.partitionBy("qid").orderBy("dist", "expr")
    sent = est.withColumn("before", F.coalesce(F.sum("est").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).filter(F.col("before") < k)
    return sent.groupBy("qid").agg(F.count(F.lit(1)).alias("rounds"), (F.count(F.lit(1)) * 2 * peers).alias("messages"))


def incremental(partials: DataFrame, k: int = K, by: str = "unit_id", home: DataFrame | None = None) -> DataFrame:
    """Adds unit_rank: the order in which units answer, best (full lists, least k-th distance, then most answers) first. home (qid, by): the unit that got the query answers before all others."""
    per = partials.groupBy("qid", by).agg(F.max("dist").alias("kth"), F.max("cum_n").alias("got"))
    order = [F.col("got") < k, F.col("kth"), F.col("got").desc(), F.col(by)]
    if home is not None:
        per = per.join(home.select("qid", by, F.lit(True).alias("own")), ["qid", by], "left")
        order = [F.col("own").isNull(), *order]
    rank = per.withColumn("unit_rank", F.row_number().over(Window.partitionBy("qid").orderBy(*order))).select("qid", by, "unit_rank")
    return partials.join(rank, ["qid", by])


def incremental_overlap(partials: DataFrame, final: DataFrame, k: int = K, by: str = "unit_id", home: DataFrame | None = None) -> DataFrame:
    """(qid, share): of the first unit's entries, those that are among the best k of all."""
    first = incremental(partials, k, by, home).filter("unit_rank = 1").select("qid", *ENTRY)
    hit = final.select("qid", *ENTRY, F.lit(1).alias("hit"))
    return first.join(hit, ["qid", *ENTRY], "left").groupBy("qid").agg(F.round(F.avg(F.coalesce("hit", F.lit(0))), 6).alias("share"))


def fetch_documents(final: DataFrame, nodes: DataFrame) -> DataFrame:
    """All node classes of the ranked documents."""
    docs = final.select("category", "doc_id").distinct()
    return nodes.join(docs, ["category", "doc_id"], "left_semi")


def retrieval_cost(partials: DataFrame, left: DataFrame, units: int) -> DataFrame:
    """(qid, forwards, scores, shipped, answers): messages of one query over the units."""
    n = lambda t, c: t.groupBy("qid").agg(F.count(F.lit(1)).alias(c))
    return n(partials, "listed").join(n(left, "shipped"), "qid", "left").select("qid", F.lit(units - 1).alias("forwards"), F.lit(units * (units - 1)).alias("scores"), "listed", F.coalesce("shipped", F.lit(0)).alias("shipped"))


def list_divergence(a: DataFrame, b: DataFrame, k: int = K) -> DataFrame:
    """(qid, divergence): one less the share of entries that two result lists have in common."""
    one = a.select("qid", *ENTRY, F.lit(1).alias("x")).join(b.select("qid", *ENTRY, F.lit(1).alias("y")), ["qid", *ENTRY], "full_outer")
    return one.groupBy("qid").agg(F.round(1 - F.sum(F.when(F.col("x").isNotNull() & F.col("y").isNotNull(), 1).otherwise(0)) / F.greatest(F.count("x"), F.count("y")), 6).alias("divergence"))


def rebuild_needed(a: DataFrame, b: DataFrame, k: int = K, max_divergence: float = MOST_DIVERGENCE) -> bool:
    """Whether two summaries' results have drifted too far apart on average."""
    return (list_divergence(a, b, k).agg(F.avg("divergence")).first()[0] or 0.0) > max_divergence
