"""Registered queries of the variants: settings of the methods against each other, and the smaller measures."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import steps as S
from ..operators import metrics, paths, relax, summaries, topk, units
from ..sources.corpus import publish, read_table
from ..sources.storage import stored
from . import experiments, workload
from . import catalog as C

QUERIES: dict = {}
SQL: dict[str, str] = {}


def register(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return keep


# relaxation ----------------------------------------------------------------------------------------------------------

_BLANKS = C._SUCC.replace("'loosen_axis'", "'insert_blank'").replace("list_transform(steps, lambda s, j: CASE WHEN j = i THEN '/' || s ELSE s END)", "list_concat(steps[1:i - 1], ['/*'], steps[i:])")
#: No answer is deeper than the deepest path.
_ROOM = "len(m.steps) <= (SELECT max(len(string_split(path, '/'))) FROM roots)"
_GAP_BASE = f"{C.R}{C.NODES}, {C.ROOTS}, {C.ASKED_SQL}, {C.lattice_sql(_BLANKS, _ROOM)}, {C.est_sql()}"


@register("relax_per_match_gap", f"{_GAP_BASE}, {C.rank_sql(2000)} SELECT * FROM chosen")
def relax_per_match_gap(spark, d):
    return relax.relax(C.asked(spark), paths.root_counts(publish(spark, d)), 2000, gap_mode="per_match")


_TO = "list_transform(range(1, len(b.s) + 1), lambda i: i <= len(a.s) AND (ends_with(b.s[i], '*') OR regexp_replace(a.s[i], '^/+', '') = regexp_replace(b.s[i], '^/+', '')) AND (regexp_extract(a.s[i], '^/+') = regexp_extract(b.s[i], '^/+') OR (i > 1 AND starts_with(b.s[i], '//'))))"


@register("reachable_pairs", f"WITH {C.TABLE_ASKED_SQL}, p AS (SELECT qid, regexp_extract_all(expr, '//?[^/]+') AS s FROM q) SELECT a.qid AS a, b.qid AS b, len(b.s) <= len(a.s) AND coalesce(list_bool_and({_TO}), false) AS reachable FROM p a JOIN p b ON true")
def reachable_pairs(spark, d):
    """Which of the queries that the tables give are relaxations of which."""
    p = C.table_asked(spark, d).select("qid", S.parse(F.col("expr")).alias("s"))
    both = p.select(F.col("qid").alias("a"), F.col("s").alias("sa")).crossJoin(F.broadcast(p.select(F.col("qid").alias("b"), F.col("s").alias("sb"))))
    return both.select("a", "b", S.reachable(F.col("sa"), F.col("sb")).alias("reachable"))


_NEST = "q AS (SELECT 1 AS qid, '//order/line/r' AS expr)"


@register(
    "swapped_nesting",
    f"{C.R}{C.NODES}, {C.ROOTS}, {_NEST}, {C.lattice_sql()}, {C.est_sql()}, {C.rank_sql(1000000)}, near AS (SELECT path, min(dist) AS dist FROM chosen JOIN roots ON regexp_matches(path, {C.rx_sql('expr')}) GROUP BY path) SELECT split_part(path, '/', 1) AS source, dist, sum(freq)::BIGINT AS answers FROM near JOIN roots USING (path) GROUP BY ALL",
)
def swapped_nesting(spark, d):
    """Two sources nest the same facts in opposite order; at which distance each one answers a query written for one of them."""
    roots = paths.root_counts(publish(spark, d)).withColumn("unit_id", F.lit(0))
    q = spark.createDataFrame([(1, "//order/line/r")], "qid int, expr string")
    near = topk.path_distances(q, roots, 1000000, "unit_id")
    return near.join(F.broadcast(roots), ["unit_id", "path"]).groupBy(F.substring_index("path", "/", 1).alias("source"), "dist").agg(F.sum("freq").alias("answers"))


_MODES = [(g, a, t) for g in ("fixed", "per_match") for a in ("sum", "last") for t in ("estimate", "lexical")]


def _rules_sql() -> str:
    parts = []
    for g, a, t in _MODES:
        gain, order = ("sum(est)" if a == "sum" else "max(est)"), ("dist, est DESC, expr" if t == "estimate" else "dist, expr")
        w = f"OVER (PARTITION BY qid ORDER BY {order} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)"
        parts.append(f"SELECT '{g}' AS gap_mode, '{a}' AS accumulate, '{t}' AS tie, count(*) AS selected, max(dist)::INTEGER AS farthest, sum(est)::BIGINT AS answers FROM (SELECT *, coalesce({gain} {w}, 0) AS before FROM {'est' if g == 'fixed' else 'est_gap'}) WHERE before < 2000")
    cand = C.lattice_sql(_BLANKS, _ROOM).replace("lat AS", "lat_gap AS", 1).replace("FROM lat)", "FROM lat_gap)").replace("FROM lat ", "FROM lat_gap ").replace("cand AS", "cand_gap AS")
    est = C.est_sql().replace("est AS", "est_gap AS", 1).replace("FROM cand ", "FROM cand_gap ")
    return f"{C._BASE}, {cand}, {est} " + " UNION ALL ".join(parts)


@register("ablation_rules", _rules_sql())
def ablation_rules(spark, d):
    """What each stop rule, tie rule and price of an axis selects, with one matching for each price."""
    roots = paths.root_counts(publish(spark, d))
    deepest = relax.deepest_path(roots)
    est = reduce(DataFrame.unionByName, [relax.with_estimates(relax.lattice(C.asked(spark), gap_mode=g, deepest=deepest), roots).withColumn("gap_mode", F.lit(g)) for g in ("fixed", "per_match")])
    total = lambda t: t.groupBy("gap_mode").agg(F.count(F.lit(1)).alias("selected"), F.max("dist").alias("farthest"), F.sum("est").alias("answers"))
    runs = [total(relax.select(est, 2000, "gap_mode", accumulate=a, tie=t)).select("gap_mode", F.lit(a).alias("accumulate"), F.lit(t).alias("tie"), "selected", "farthest", "answers") for a in ("sum", "last") for t in ("estimate", "lexical")]
    return reduce(DataFrame.unionByName, runs)


# retrieval -----------------------------------------------------------------------------------------------------------


def _elimination_sql() -> str:
    ctes, parts = [], []
    for how in ("min", "max"):
        ctes.append(f"kth_{how} AS (SELECT qid, {how}(kth) AS bound FROM (SELECT qid, unit_id, max(dist) AS kth, max(cum_n) AS got FROM partials GROUP BY ALL) WHERE got >= 20 GROUP BY qid), kept_{how}_1 AS (SELECT p.* FROM partials p LEFT JOIN kth_{how} b ON p.qid = b.qid WHERE bound IS NULL OR dist <= bound)")
        for r in (2, 3):
            old = f"kept_{how}_{r - 1}"
            ctes.append(f"reach_{how}_{r} AS (SELECT qid, min(dist) AS bound FROM (SELECT qid, dist, sum(sum(n)) OVER (PARTITION BY qid ORDER BY dist) AS cum FROM {old} GROUP BY qid, dist) WHERE cum >= 20 GROUP BY qid), kept_{how}_{r} AS (SELECT p.* FROM {old} p LEFT JOIN reach_{how}_{r} b ON p.qid = b.qid WHERE bound IS NULL OR dist <= bound)")
        for r in (1, 2, 3):
            held = lambda t: f"(SELECT sum(m) FROM (SELECT qid, unit_id, least(sum(n), 20) AS m FROM {t} GROUP BY ALL))"
            parts.append(f"SELECT '{how}' AS bound, {r} AS rounds, ({held('partials')} - {held(f'kept_{how}_{r}')})::BIGINT AS dropped, (SELECT count(*) FROM kept_{how}_{r}) AS entries")
    return f"{C._LISTS}, {', '.join(ctes)} " + " UNION ALL ".join(parts)


@register("ablation_elimination", _elimination_sql())
def ablation_elimination(spark, d):
    """Answers dropped over all queries and entries left, by reading of the bound and number of rounds."""
    return topk.elimination_by_settings(C.partial_lists(spark, d))


@register("unit_pruning", f"{C._LISTS}, {C.bound_sql('min')}, a AS (SELECT qid, unit_id, least(sum(n), 20) AS m FROM partials GROUP BY ALL), b AS (SELECT qid, unit_id, least(sum(n), 20) AS m FROM kept GROUP BY ALL) SELECT a.qid, a.unit_id, round((a.m - coalesce(b.m, 0)) / 20, 6) AS degree FROM a LEFT JOIN b ON a.qid = b.qid AND a.unit_id = b.unit_id")
def unit_pruning(spark, d):
    partials = C.partial_lists(spark, d)
    return topk.unit_pruning(partials, topk.eliminate(partials)).withColumn("degree", F.round("degree", 6))


@register("initiator_load", f"{C._LISTS}, {C.bound_sql('min')} SELECT qid, count(*) AS entries, sum(n)::BIGINT AS answers FROM kept GROUP BY qid")
def initiator_load(spark, d):
    return topk.initiator_load(topk.eliminate(C.partial_lists(spark, d)))


@register("fetch_documents", f"{C._LISTS}, {C.bound_sql('min')}, {C._FINAL.format(t='kept')} SELECT category, doc_id, path, n FROM nodes SEMI JOIN final USING (category, doc_id)")
def fetch_documents(spark, d):
    return topk.fetch_documents(topk.final_topk(topk.eliminate(C.partial_lists(spark, d))), publish(spark, d))


_SERVERS = "servers AS (SELECT DISTINCT (('0x' || substr(md5('order:' || o_orderkey || ':0'), 1, 8))::BIGINT % 8)::INTEGER AS unit_id FROM orders)"


@register("topology_hops", f"WITH {_SERVERS} " + " UNION ALL ".join(f"SELECT '{t}' AS topology, x.unit_id AS a, y.unit_id AS b, ({h})::INTEGER AS hops FROM servers x, servers y WHERE x.unit_id <> y.unit_id" for t, h in (("full", "1"), ("ring", "least(abs(x.unit_id - y.unit_id), 8 - abs(x.unit_id - y.unit_id))"), ("star", "CASE WHEN x.unit_id = 0 OR y.unit_id = 0 THEN 1 ELSE 2 END"))))
def topology_hops(spark, d):
    """Between the unit servers that hold orders, under random placement."""
    orders = read_table(spark, d, "orders", "o_orderkey").select(F.lit("order").alias("category"), F.col("o_orderkey").alias("doc_id"))
    ids = units.assign_random(orders).select(F.col("unit_id").alias("id")).distinct()
    return reduce(DataFrame.unionByName, [metrics.topology_hops(spark, 8, t, ids).withColumn("topology", F.lit(t)) for t in ("full", "ring", "star")])


def _filters_by_unit(held: DataFrame) -> tuple[DataFrame, DataFrame]:
    return summaries.build(paths.subpath_counts(held.select(F.col("unit_id").alias("owner"), "path", "n"), "owner"))


@register("precision_at_k")
def precision_at_k(spark, d):
    """Lists driven by filters against those driven by exact counts."""
    nodes = stored(publish(spark, d), "nodes")
    held = nodes.join(F.broadcast(units.category_units(nodes)), "category")
    first = topk.first_entries(held)
    by_filter = topk.local_lists(C.asked(spark), held, first=first, summary=_filters_by_unit(first[0].withColumnRenamed("freq", "n")))
    return metrics.precision_at_k(topk.final_topk(by_filter), topk.final_topk(topk.local_lists(C.asked(spark), held, first=first)))


@register("misled_steps")
def misled_steps(spark, d):
    """Expressions that a central filter selects though it counts too much there."""
    nodes = publish(spark, d)
    one = summaries.build(paths.subpath_counts(nodes).withColumn("owner", F.lit(0)))
    chosen = relax.relax_on_filter(C.asked(spark), tuple(t.persist() for t in one), 2000)
    exact = paths.match_roots(chosen, paths.root_counts(nodes)).groupBy("expr").agg(F.sum("freq").alias("freq"))
    return metrics.misled_steps(chosen, exact)


# summaries and units -------------------------------------------------------------------------------------------------


@register("level_filter_matches", f"WITH {C._OWN}, {C.ASKED_SQL}, {C._PIECES}, {C._RUNS}, bits AS (SELECT DISTINCT owner, level, ({C._POS})::INTEGER AS pos FROM sp, range(4) AS r(i)), ask AS (SELECT DISTINCT qid, level, path, ({C._POS})::INTEGER AS pos FROM runs, range(4) AS r(i)), want AS (SELECT qid, count(*) AS want FROM ask GROUP BY qid) SELECT a.qid, owner FROM ask a JOIN bits b ON a.level = b.level AND a.pos = b.pos JOIN want w ON a.qid = w.qid GROUP BY a.qid, owner, want HAVING count(*) = want")
def level_filter_matches(spark, d):
    return summaries.matches_level_filter(C.asked(spark), summaries.level_filter(C.owned(spark, d)))


_RANDOM_BITS = f"ubits AS (SELECT DISTINCT unit_id, level, ({C._POS})::INTEGER AS pos FROM ({C.cut_sql('(SELECT unit_id, path, n FROM nodes JOIN place USING (category, doc_id))', 'unit_id')}), range(4) AS r(i))"


@register("needs_relocation", f"WITH {C._DOCS}, {C._BUCKETED['lhf']}, {C._CELLS}, {C._VALUES}, {C._RANDOM}, {_RANDOM_BITS}, {C._SCORE}, best AS (SELECT owner, unit_id, row_number() OVER (PARTITION BY owner ORDER BY round(score, 3) DESC, unit_id) AS r FROM score) SELECT b.owner, p.unit_id, b.unit_id AS best_unit FROM best b JOIN place p ON b.owner = p.category || ':' || p.doc_id WHERE r = 1 AND b.unit_id <> p.unit_id")
def needs_relocation(spark, d):
    """Documents in random units that resemble another unit more than their own."""
    s = C.shaped(spark, d)
    # a row of s.docs is a document, so its unit needs no join
    place = s.docs.withColumn("unit_id", units.random_unit())
    best = stored(units.best_rounded(C._shape_scores(s, place)), "best")
    found = place.join(best.withColumnRenamed("owner", "shape"), "shape").filter("best_unit <> unit_id")
    return found.select(F.concat_ws(":", "category", "doc_id").alias("owner"), "unit_id", "best_unit")


@register("path_sketches")
def path_sketches(spark, d):
    rows = publish(spark, d).select(F.explode(F.sequence(F.lit(1), "n")), (F.size(F.split("path", "/")) - 1).alias("level"), "path")
    return paths.path_sketch(rows)


@register("ablation_buckets")
def ablation_buckets(spark, d):
    """Estimation error on the asked queries by bucket policy and representative value. Each setting is an owner of its own, so all are probed at once."""
    sub = paths.subpath_counts(publish(spark, d)).persist()
    built = [summaries.build(sub.withColumn("owner", F.lit(f"{p} {v}")), policy=p, value=v) for p in ("equi_depth", "equi_width", "log2", "v_optimal") for v in ("mean", "median", "max")]
    est = summaries.estimate(C.asked(spark), tuple(reduce(DataFrame.unionByName, side) for side in zip(*built)))
    exact = paths.exact_matches(C.asked(spark), paths.root_counts(publish(spark, d)))
    grid = built[0][1].sparkSession.createDataFrame([(f"{p} {v}",) for p in ("equi_depth", "equi_width", "log2", "v_optimal") for v in ("mean", "median", "max")], "owner string")
    rows = C.asked(spark).select("qid").crossJoin(F.broadcast(grid)).join(est, ["qid", "owner"], "left").join(F.broadcast(exact), "qid", "left").fillna({"est": 0.0, "freq": 0})
    return rows.groupBy(F.substring_index("owner", " ", 1).alias("policy"), F.substring_index("owner", " ", -1).alias("value")).agg(F.round(F.avg(F.abs(F.col("est") - F.col("freq"))), 6).alias("mae"))


@register("ablation_similarity")
def ablation_similarity(spark, d):
    """Purity of the sequential clustering by kind of filter similarity, on an experiment's collection."""
    c, rows = experiments.Collection(spark, d), []
    docs = units.gather(*c.summary)
    for kind in ("share", "jaccard", "overlap"):
        placed, _ = units.cluster_sequential(docs, c.seeds(workload.DEFAULTS.units), kind=kind)
        count: dict = {}
        for owner, u in placed.items():
            count.setdefault(u, {}).setdefault(owner.split(":")[0], []).append(owner)
        rows.append((kind, round(sum(max(map(len, x.values())) for x in count.values()) / len(placed), 4)))
    return spark.createDataFrame(rows, "kind string, purity double")


