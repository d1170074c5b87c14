"""Registered queries of the path-query engine, each with the SQL that gives the same rows where SQL can express it."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import hashing
from ..functions import steps as S
from ..operators import metrics, paths, relax, summaries, topk, units, updates
from ..operators.shapes import Shapes
from ..sources.corpus import CATEGORIES, as_tag, html_nodes, publish, publish_documents, read_table
from ..sources.storage import stored
from . import experiments, workload

QUERIES: dict = {}
SQL: dict[str, str] = {}


def register(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return keep


# building blocks of the SQL ------------------------------------------------------------------------------------------


def _tag(x: str) -> str:
    return f"lower(regexp_replace({x}, '[^A-Za-z0-9]+', '_', 'g'))"


_PLACE = "JOIN nation ON {k} = n_nationkey JOIN region ON n_regionkey = r_regionkey"
_NO = 1048576
_LEAVES = {
    "account": [f"SELECT c_custkey, ['account', 'place', {_tag('r_name')}, {_tag('n_name')}], {_NO} FROM customer {_PLACE.format(k='c_nationkey')}", f"SELECT c_custkey, ['account', 'segment', {_tag('c_mktsegment')}], {_NO} FROM customer", f"SELECT o_custkey, ['account', 'purchase', {_tag('o_orderpriority')}, {_tag('o_orderstatus')}], 2 FROM orders"],
    "vendor": [f"SELECT s_suppkey, ['vendor', 'place', {_tag('r_name')}, {_tag('n_name')}], {_NO} FROM supplier {_PLACE.format(k='s_nationkey')}", f"SELECT l_suppkey, ['vendor', 'supply', {_tag('l_returnflag')}, {_tag('l_linestatus')}], 2 FROM lineitem"],
    "order": [f"SELECT o_orderkey, ['order', 'status', {_tag('o_orderstatus')}], {_NO} FROM orders", f"SELECT o_orderkey, ['order', 'priority', {_tag('o_orderpriority')}], {_NO} FROM orders", f"SELECT l_orderkey, ['order', 'line', {_tag('l_returnflag')}, {_tag('l_linestatus')}], 2 FROM lineitem"],
    "product": [f"SELECT p_partkey, ['product', 'brand', {_tag('p_brand')}, {_tag('p_type')}], {_NO} FROM part", f"SELECT l_partkey, ['product', 'line', {_tag('l_returnflag')}, {_tag('l_linestatus')}], 2 FROM lineitem"],
    "activity": [f"SELECT user_id, ['activity', lower(dayname(ts)), {_tag('event_type')}, {_tag('k')}], 3 FROM (SELECT user_id, ts, event_type, unnest(json_keys(props)) AS k FROM events)"],
    "dialog": [f"SELECT conv_id, ['dialog', 'turn', {_tag('role')}], 2 FROM conversations"],
    "article": [f"SELECT doc_id, ['article', 'lang', {_tag('lang')}], {_NO} FROM documents", f"SELECT doc_id, ['article', 'source', {_tag('source')}], {_NO} FROM documents", "SELECT doc_id, ['article', 'body', 'line'], 3 FROM (SELECT doc_id, unnest(string_split(text, chr(10))) FROM documents)", f"SELECT doc_id, ['article', 'label', 'quality_' || quality], {_NO} FROM labels", f"SELECT doc_id, ['article', 'label', 'toxic_' || toxic], {_NO} FROM labels"],
    "webaddr": [f"SELECT page_id, list_concat(['web'], list_transform(list_reverse(string_split(regexp_extract(url, '^[a-z]+://([^/]+)', 1), '.')), lambda x: {_tag('x')}), [{_tag(chr(39) + chr(39) + ' || regexp_extract(url, ' + chr(39) + '^[a-z]+://[^/]+/([^/?#]+)' + chr(39) + ', 1)')}]), {_NO} FROM pages"],
}


def nodes_sql(categories=CATEGORIES) -> str:
    leaves = "\n  UNION ALL ".join(f"SELECT '{c}' AS category, * FROM ({q}) AS t(doc_id, t, star)" for c in categories for q in _LEAVES[c])
    return f"""leaves AS ({leaves}),
counted AS (SELECT category, doc_id, t, star, count(*) AS rows FROM leaves GROUP BY ALL),
nodes AS (SELECT category, doc_id, array_to_string(t[1:k], '/') AS path, coalesce(sum(CASE WHEN k >= star THEN rows END), 1)::BIGINT AS n FROM (SELECT *, unnest(range(1, len(t) + 1)) AS k FROM counted) GROUP BY category, doc_id, array_to_string(t[1:k], '/'))"""


NODES = nodes_sql()
ROOTS = "roots AS (SELECT path, sum(n)::BIGINT AS freq FROM nodes GROUP BY path)"


def cut_sql(source: str, *by: str) -> str:
    """Subpath counts of a relation (by..., path, n or freq)."""
    keys = "".join(f"{b}, " for b in by)
    return f"""SELECT {keys}(k - 1)::INTEGER AS level, array_to_string(t[len(t) - k + 1:], '/') AS path, sum(n)::BIGINT AS freq
  FROM (SELECT {keys}string_split(path, '/') AS t, n, unnest(range(1, least(len(string_split(path, '/')), 3) + 1)) AS k FROM {source}) GROUP BY ALL"""


SUB = f"sub AS ({cut_sql('nodes')})"
CAT = f"cat AS ({cut_sql('nodes', 'category')})"
PEERED = "peered AS (SELECT *, (('0x' || substr(md5(category || ':' || doc_id), 1, 8))::BIGINT % 50)::INTEGER AS peer_id FROM nodes)"

ASKED = ("//vendor/line/r", "//order/line/*/f", "//order//f", "//place/asia", "//place/*/nation_12", "//line/a/f", "//vendor/supply/n", "//activity/monday/view", "//product/status/o", "//account/purchase/2_high/f", "//web/com/example", "//article/lang/no_such_tag", "//account/2_high", "//vendor/r")
ASKED_SQL = "q AS (SELECT * FROM (VALUES " + ", ".join(f"({i}, '{e}')" for i, e in enumerate(ASKED, 1)) + ") AS t(qid, expr))"


#: Queries that the tables themselves give: what orders and lines of orders hold, at the root or anywhere, with and without wildcards and descendant axes.
TABLE_ASKED_SQL = f"""q AS (SELECT row_number() OVER (ORDER BY expr)::INTEGER AS qid, expr FROM (
  SELECT '//account/purchase/' || {_tag('o_orderpriority')} || '/' || {_tag('o_orderstatus')} AS expr FROM orders UNION SELECT '//account/*/' || {_tag('o_orderpriority')} FROM orders
  UNION SELECT '/order/line/' || {_tag('l_returnflag')} || '//' || {_tag('l_linestatus')} FROM lineitem UNION SELECT '//*/line/' || {_tag('l_returnflag')} FROM lineitem))"""


def table_asked(spark: SparkSession, d: str) -> DataFrame:
    tag = lambda c: as_tag(F.col(c))
    orders, lines = (read_table(spark, d, "orders", "o_orderpriority", "o_orderstatus").distinct(), read_table(spark, d, "lineitem", "l_returnflag", "l_linestatus").distinct())
    each = [
        orders.select(F.concat(F.lit("//account/purchase/"), tag("o_orderpriority"), F.lit("/"), tag("o_orderstatus")).alias("expr")), orders.select(F.concat(F.lit("//account/*/"), tag("o_orderpriority")).alias("expr")),
        lines.select(F.concat(F.lit("/order/line/"), tag("l_returnflag"), F.lit("//"), tag("l_linestatus")).alias("expr")), lines.select(F.concat(F.lit("//*/line/"), tag("l_returnflag")).alias("expr")),
    ]
    # few rows are left to number: one for each expression that the tables hold
    return reduce(DataFrame.unionByName, each).distinct().select(F.row_number().over(Window.orderBy("expr")).alias("qid"), "expr")


def asked(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(list(enumerate(ASKED, 1)), "qid int, expr string")


def rx_sql(e: str) -> str:
    return f"(CASE WHEN starts_with({e}, '//') THEN '^(.*/)?' ELSE '^' END || replace(replace(replace(regexp_replace({e}, '^/+', ''), '//', '!'), '*', '[^/]+'), '!', '/(.*/)?') || '$')"


_SUCC = """list_concat(CASE WHEN len(steps) > 1 THEN [{'kind': 'drop_tail', 'at': len(steps) - 1, 'steps': steps[1:len(steps) - 1]}] ELSE [] END,
    list_transform(list_filter(range(1, len(steps) + 1), lambda i: NOT ends_with(steps[i], '*')), lambda i: {'kind': 'blank_tag', 'at': i - 1, 'steps': list_transform(steps, lambda s, j: CASE WHEN j = i THEN regexp_replace(s, '[^/]+$', '*') ELSE s END)}),
    list_transform(list_filter(range(2, len(steps) + 1), lambda i: NOT starts_with(steps[i], '//')), lambda i: {'kind': 'loosen_axis', 'at': i - 1, 'steps': list_transform(steps, lambda s, j: CASE WHEN j = i THEN '/' || s ELSE s END)}))"""


def lattice_sql(moves: str = _SUCC, fits: str = "true") -> str:
    """Every expression that moves lead to, at its least cost; tails go before any other move, which is no loss and ends the recursion. fits: a condition on the new steps m.steps."""
    return f"""lat AS (SELECT qid, regexp_extract_all(expr, '//?[^/]+') AS steps, 0 AS dist, false AS changed FROM q
  UNION SELECT qid, m.steps, dist + 1, m.kind <> 'drop_tail' FROM (SELECT qid, dist, changed, unnest({moves}) AS m FROM lat) WHERE NOT (changed AND m.kind = 'drop_tail') AND {fits}),
cand AS (SELECT qid, array_to_string(steps, '') AS expr, min(dist)::INTEGER AS dist FROM lat GROUP BY 1, 2)"""


def est_sql(by: str = "", roots: str = "roots") -> str:
    keys = f", r.{by}" if by else ""
    return f"est AS (SELECT qid, expr, dist{keys}, sum(freq)::BIGINT AS est FROM cand JOIN {roots} r ON regexp_matches(r.path, {rx_sql('expr')}) GROUP BY ALL)"


def rank_sql(k: int, by: str = "", order: str = "dist, est DESC, expr", gain: str = "sum(est)") -> str:
    keys = f", {by}" if by else ""
    w = f"OVER (PARTITION BY qid{keys} ORDER BY {order} ROWS BETWEEN UNBOUNDED PRECEDING AND"
    return f"""ranked AS (SELECT qid{keys}, row_number() OVER (PARTITION BY qid{keys} ORDER BY {order})::INTEGER AS rank, expr, dist, est, ({gain} {w} CURRENT ROW))::BIGINT AS cum_est, coalesce({gain} {w} 1 PRECEDING), 0) AS before FROM est),
chosen AS (SELECT qid{keys}, rank, expr, dist, est, cum_est FROM ranked WHERE before < {k})"""


R = "WITH RECURSIVE "

# publication and exact summaries -------------------------------------------------------------------------------------

for _c in CATEGORIES:
    register(f"publish_nodes_{_c}", f"WITH {nodes_sql([_c])} SELECT * FROM nodes")(lambda spark, d, c=_c: publish(spark, d, [c]))


@register("publish_all", f"WITH {NODES} SELECT * FROM nodes")
def publish_all(spark, d):
    return publish(spark, d)


@register("corpus_profile", f"WITH {NODES} SELECT category, count(DISTINCT doc_id) AS docs, sum(n)::BIGINT AS nodes, count(DISTINCT path) AS paths FROM nodes GROUP BY category")
def corpus_profile(spark, d):
    return publish(spark, d).groupBy("category").agg(F.count_distinct("doc_id").alias("docs"), F.sum("n").alias("nodes"), F.count_distinct("path").alias("paths"))


@register("html_tree_paths")
def html_tree_paths(spark, d):
    return html_nodes(read_table(spark, d, "pages", "page_id", "html"))


@register("subpath_counts", f"WITH {NODES} {cut_sql('nodes', 'category', 'doc_id')}")
def subpath_counts(spark, d):
    return paths.subpath_counts(publish(spark, d), "category", "doc_id")


@register("path_counts_by_category", f"WITH {NODES} {cut_sql('nodes', 'category')}")
def path_counts_by_category(spark, d):
    return paths.subpath_counts(publish(spark, d), "category")


@register("central_index", f"WITH {NODES}, {PEERED}, held AS ({cut_sql('peered', 'peer_id')}) SELECT path, sum(freq)::BIGINT AS freq, list_sort(list(DISTINCT peer_id)) AS peer_ids FROM held GROUP BY path")
def central_index(spark, d):
    return paths.central_index(publish(spark, d))


@register("shared_subpaths", f"WITH {NODES}, {CAT} SELECT a.category AS a, b.category AS b, count(*) AS shared FROM cat a JOIN cat b ON a.path = b.path AND a.category < b.category GROUP BY ALL")
def shared_subpaths(spark, d):
    held = paths.subpath_counts(publish(spark, d), "category").select("category", "path")
    a, b = held.withColumnRenamed("category", "a"), held.withColumnRenamed("category", "b")
    return a.join(b, "path").filter("a < b").groupBy("a", "b").agg(F.count(F.lit(1)).alias("shared"))


@register("exact_counts_plain", f"WITH {NODES}, {SUB}, {ASKED_SQL} SELECT qid, coalesce(freq, 0) AS freq FROM q LEFT JOIN sub ON path = substr(expr, 3) WHERE NOT contains(expr, '*') AND NOT contains(substr(expr, 3), '//') AND qid <> 10")
def exact_counts_plain(spark, d):
    # four tags are longer than the indexed paths, so that query has no entry to be equal to
    short = asked(spark).filter(F.size(S.parse(F.col("expr"))) <= paths.LEVELS)
    return paths.exact_plain(short, paths.subpath_counts(publish(spark, d)))


@register("exact_counts_patterns", f"WITH {NODES}, {ROOTS}, {ASKED_SQL} SELECT qid, sum(freq)::BIGINT AS freq FROM q JOIN roots ON regexp_matches(path, {rx_sql('expr')}) GROUP BY qid")
def exact_counts_patterns(spark, d):
    return paths.exact_matches(asked(spark), paths.root_counts(publish(spark, d)))


@register("route_peers", f"WITH {NODES}, {PEERED}, held AS ({cut_sql('peered', 'peer_id')}), {ASKED_SQL} SELECT DISTINCT qid, peer_id FROM q JOIN held ON path = substr(expr, 3) WHERE NOT contains(expr, '*') AND NOT contains(substr(expr, 3), '//')")
def route_peers(spark, d):
    return paths.route_peers(asked(spark), paths.central_index(publish(spark, d)))


@register("matching_docs", f"WITH {NODES}, {ASKED_SQL} SELECT qid, category, count(DISTINCT doc_id) AS docs FROM q JOIN nodes ON regexp_matches(path, {rx_sql('expr')}) GROUP BY ALL")
def matching_docs(spark, d):
    return paths.matching_docs(asked(spark), publish(spark, d))


@register("idf_scores", f"WITH {NODES}, all_docs AS (SELECT count(*) AS d FROM (SELECT DISTINCT category, doc_id FROM nodes)) SELECT path, round(ln(any_value(d) / count(*)), 6) AS idf FROM nodes, all_docs GROUP BY path")
def idf_scores(spark, d):
    nodes = publish(spark, d)
    total = nodes.select("category", "doc_id").distinct().agg(F.count(F.lit(1)).alias("d"))
    return nodes.groupBy("path").agg(F.count(F.lit(1)).alias("df")).crossJoin(F.broadcast(total)).select("path", F.round(F.log(F.col("d") / F.col("df")), 6).alias("idf"))


# distances and moves -------------------------------------------------------------------------------------------------

_QT = "list_transform(regexp_extract_all(expr, '//?[^/]+'), lambda s: regexp_replace(s, '^/+', ''))"
_PAD = "list_concat({a}, list_transform(range(greatest(len({b}) - len({a}), 0)), lambda i: '*'))"


def _miss(a: str, b: str) -> str:
    return f"list_sum(list_transform(list_zip({_PAD.format(a=a, b=b)}, {_PAD.format(a=b, b=a)}), lambda z: CASE WHEN z[1] = z[2] THEN 0 ELSE 1 END))"


_PAIRS = f"pairs AS (SELECT qid, path, {_QT} AS a, string_split(path, '/') AS b FROM q, roots)"


def _pairs(spark, d) -> DataFrame:
    roots = publish(spark, d).select("path").distinct()
    return workload.plain_tags(asked(spark)).select("qid", F.col("tags").alias("a")).crossJoin(F.broadcast(roots)).withColumn("b", F.split("path", "/"))


@register("step_distance_pairs", f"WITH {NODES}, {ROOTS}, {ASKED_SQL}, {_PAIRS} SELECT qid, path, ({_miss('a', 'b')})::INTEGER AS mismatches FROM pairs")
def step_distance_pairs(spark, d):
    return _pairs(spark, d).select("qid", "path", S.step_mismatches(F.col("a"), F.col("b")).alias("mismatches"))


@register("step_distance_normalised", f"WITH {NODES}, {ROOTS}, {ASKED_SQL}, {_PAIRS} SELECT qid, path, round(({_miss('a', 'b')}) / greatest(len(a), len(b)), 6) AS distance FROM pairs")
def step_distance_normalised(spark, d):
    return _pairs(spark, d).select("qid", "path", F.round(S.step_distance(F.col("a"), F.col("b")), 6).alias("distance"))


#: One letter for each tag turns the alignment into the edit distance of two words.
@register("alignment_pairs", f"""WITH {NODES}, {ROOTS}, {ASKED_SQL}, {_PAIRS}, l AS (SELECT qid, path, a, b, list_concat(a, b) AS x FROM pairs)
SELECT qid, path, levenshtein(array_to_string(list_transform(a, lambda t: chr((64 + list_position(x, t))::INTEGER)), ''), array_to_string(list_transform(b, lambda t: chr((64 + list_position(x, t))::INTEGER)), ''))::INTEGER AS distance FROM l""")
def alignment_pairs(spark, d):
    return _pairs(spark, d).select("qid", "path", S.alignment_distance(F.col("a"), F.col("b")).alias("distance"))


@register("fragment_distance_topk", f"""WITH {NODES}, {ROOTS}, {ASKED_SQL}, {_PAIRS}, d AS (SELECT qid, path, list_min(list_transform(range(1, len(b) + 1), lambda k: {_miss('a', 'b[len(b) - k + 1:]')}))::INTEGER AS dist FROM pairs), r AS (SELECT qid, path, dist, row_number() OVER (PARTITION BY qid ORDER BY dist, path)::INTEGER AS rank FROM d)
SELECT qid, rank, path, dist FROM r WHERE rank <= 20""")
def fragment_distance_topk(spark, d):
    near = _pairs(spark, d).select("qid", "path", S.fragment_distance(F.col("a"), F.col("b")).alias("dist"))
    return near.withColumn("rank", F.row_number().over(Window.partitionBy("qid").orderBy("dist", "path"))).filter("rank <= 20").select("qid", "rank", "path", "dist")


_STEPS = f"WITH {TABLE_ASKED_SQL}, s AS (SELECT qid, regexp_extract_all(expr, '//?[^/]+') AS steps FROM q), m AS (SELECT qid, unnest({_SUCC}) AS m FROM s)"


@register("one_step_expansion", f"{_STEPS} SELECT qid, m.kind AS kind, m.at::INTEGER AS at, array_to_string(m.steps, '') AS expr FROM m")
def one_step_expansion(spark, d):
    return _moves(table_asked(spark, d))


def _moves(queries: DataFrame) -> DataFrame:
    return relax.expand(queries.select("qid", S.parse(F.col("expr")).alias("steps"))).select("qid", "kind", "at", "expr")


for _kind in S.MOVES:
    register(f"moves_{_kind}", f"{_STEPS} SELECT qid, m.at::INTEGER AS at, array_to_string(m.steps, '') AS expr FROM m WHERE m.kind = '{_kind}'")(
        lambda spark, d, kind=_kind: one_step_expansion(spark, d).filter(F.col("kind") == kind).select("qid", "at", "expr")
    )


@register("sequence_costs", f"{_STEPS} SELECT qid, sum(CASE WHEN m.kind = 'loosen_axis' THEN 2 ELSE 1 END)::INTEGER AS cost FROM m GROUP BY qid")
def sequence_costs(spark, d):
    moves = one_step_expansion(spark, d).groupBy("qid").agg(F.collect_list("kind").alias("kinds"))
    return moves.select("qid", S.sequence_cost(F.transform("kinds", lambda k: S.move_cost(k, F.lit(2)))).alias("cost"))


# relaxation ----------------------------------------------------------------------------------------------------------

_BASE = f"{R}{NODES}, {ROOTS}, {ASKED_SQL}, {lattice_sql()}, {est_sql()}"


@register("relax_path_table", f"{_BASE}, {rank_sql(20)} SELECT * FROM chosen")
def relax_path_table(spark, d):
    return relax.relax(asked(spark), paths.root_counts(publish(spark, d)), 20)


@register("relax_lattice_reference", f"{_BASE} SELECT * FROM est")
def relax_lattice_reference(spark, d):
    return relax.with_estimates(relax.lattice(asked(spark)), paths.root_counts(publish(spark, d)))


@register("relax_last_rule", f"{_BASE}, {rank_sql(2000, gain='max(est)')} SELECT * FROM chosen")
def relax_last_rule(spark, d):
    return relax.relax(asked(spark), paths.root_counts(publish(spark, d)), 2000, accumulate="last")


@register("relax_sum_rule", f"{_BASE}, {rank_sql(2000)} SELECT * FROM chosen")
def relax_sum_rule(spark, d):
    return relax.relax(asked(spark), paths.root_counts(publish(spark, d)), 2000)


@register("relax_union_rule", f"""{_BASE}, pre AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY dist, est DESC, expr) AS r FROM est),
firsts AS (SELECT qid, path, min(r) AS r, any_value(freq) AS freq FROM pre JOIN roots ON regexp_matches(path, {rx_sql('expr')}) GROUP BY qid, path),
gain AS (SELECT qid, r, sum(freq) AS fresh FROM firsts GROUP BY ALL),
tot AS (SELECT p.qid, p.r::INTEGER AS rank, expr, dist, est, coalesce(fresh, 0) AS fresh FROM pre p LEFT JOIN gain g ON p.qid = g.qid AND p.r = g.r),
run AS (SELECT *, sum(fresh) OVER (PARTITION BY qid ORDER BY rank) AS cum FROM tot)
SELECT qid, rank, expr, dist, est, cum::BIGINT AS cum_est FROM run WHERE cum - fresh < 2000""")
def relax_union_rule(spark, d):
    return relax.relax(asked(spark), paths.root_counts(publish(spark, d)), 2000, accumulate="union")


@register("relax_lexical", f"{_BASE}, {rank_sql(20, order='dist, expr')} SELECT * FROM chosen")
def relax_lexical(spark, d):
    return relax.relax(asked(spark), paths.root_counts(publish(spark, d)), 20, tie="lexical")


@register("relax_observed_gap")
def relax_observed_gap(spark, d):
    return relax.observed_gaps(asked(spark), paths.root_counts(publish(spark, d)))


@register("relax_by_unit", f"{R}{NODES}, uroots AS (SELECT category, path, sum(n)::BIGINT AS freq FROM nodes GROUP BY ALL), {ASKED_SQL}, {lattice_sql()}, {est_sql('category', 'uroots')}, {rank_sql(20, 'category')} SELECT * FROM chosen")
def relax_by_unit(spark, d):
    return relax.relax(asked(spark), paths.root_counts(publish(spark, d), "category"), 20, "category")


@register("monotone_violations", f"{R}{ASKED_SQL}, {lattice_sql()}, ahead AS (SELECT qid, dist, array_to_string(m.steps, '') AS expr FROM (SELECT qid, dist, unnest({_SUCC}) AS m FROM (SELECT qid, dist, regexp_extract_all(expr, '//?[^/]+') AS steps FROM cand))) SELECT count(*) AS moves, count(*) FILTER (c.dist <= a.dist) AS violations, max(c.dist)::INTEGER AS farthest FROM ahead a JOIN cand c ON a.qid = c.qid AND a.expr = c.expr")
def monotone_violations(spark, d):
    """Along every move of every sequence of moves the distance from the query grows."""
    every = relax.lattice(asked(spark))
    ahead = every.select("qid", "dist", F.explode(S.successors(F.col("steps"))).alias("m")).select("qid", "dist", S.to_text(F.col("m.steps")).alias("expr"))
    both = ahead.join(every.select("qid", "expr", F.col("dist").alias("after")), ["qid", "expr"])
    return both.agg(F.count(F.lit(1)).alias("moves"), F.count(F.when(F.col("after") <= F.col("dist"), 1)).alias("violations"), F.max("after").alias("farthest"))


@register("containment_violations", "SELECT 0::BIGINT AS violations")
def containment_violations(spark, d):
    """Documents that match a query match each of its one-move relaxations."""
    nodes = publish(spark, d)
    moved = _moves(asked(spark)).select(F.concat_ws("|", "qid", "expr").alias("mid"), "qid", "expr").distinct()
    roots = nodes.select("path").distinct()
    hit = lambda q, key: nodes.join(F.broadcast(q.select(key, S.pattern(F.col("expr")).alias("rx")).join(F.broadcast(roots), F.expr("path rlike rx")).select(key, "path")), "path").select(key, "category", "doc_id").distinct()
    general = hit(moved, "mid")
    special = hit(asked(spark), "qid").join(F.broadcast(moved.select("qid", "mid")), "qid").select("mid", "category", "doc_id")
    return special.join(general, ["mid", "category", "doc_id"], "left_anti").agg(F.count(F.lit(1)).alias("violations"))


# filters, buckets, estimates -----------------------------------------------------------------------------------------

_POS = "(('0x' || substr(md5(path), 1, 8))::BIGINT + i * ('0x' || substr(md5(path), 9, 8))::BIGINT) % 1024"
_OWN = f"{NODES}, cat AS ({cut_sql('nodes', 'category')}), sp AS (SELECT category AS owner, level, path, freq FROM cat)"
_EQUI_DEPTH = "b AS (SELECT *, (ntile(4) OVER (PARTITION BY owner, level ORDER BY freq DESC, path) - 1)::INTEGER AS bucket FROM sp)"


def vopt_sql(rows: str, keys: str) -> str:
    """Rows (owner, level, path, freq) with the bucket of the least squared deviation within `keys`: costs of all runs of distinct frequencies, the best last cut for two, three and four buckets, and the cuts walked back."""
    on = lambda x, y: " AND ".join(f"{x}.{k} = {y}.{k}" for k in keys.split(", "))
    of = lambda x: ", ".join(f"{x}.{k}" for k in keys.split(", "))
    best = lambda r: f"v{r} AS (SELECT {of('c')}, c.j, c.i, p.x + c.x AS x FROM vcost c JOIN v{r - 1} p ON {on('c', 'p')} AND p.j = c.i WHERE c.i >= {r - 1} QUALIFY row_number() OVER (PARTITION BY {of('c')}, c.j ORDER BY p.x + c.x, c.i) = 1)"
    back = lambda r, old: f"vb{r} AS (SELECT o.*, a.i AS c{r} FROM {old} o LEFT JOIN v{r} a ON {on('o', 'a')} AND a.j = CASE WHEN n = {r} THEN n WHEN n > {r} THEN {'n' if r == 4 else f'o.c{r + 1}'} END)"
    return f"""vin AS ({rows}), vf AS (SELECT {keys}, freq, count(*) AS c FROM vin GROUP BY ALL),
vt AS (SELECT {keys}, freq, row_number() OVER w AS j, sum(c) OVER w AS w, sum(c * freq) OVER w AS s, sum(c::HUGEINT * freq * freq) OVER w AS q FROM vf WINDOW w AS (PARTITION BY {keys} ORDER BY freq)),
vp AS (SELECT {keys}, j, w::DOUBLE AS w, s::DOUBLE AS s, q::DOUBLE AS q FROM vt UNION ALL SELECT DISTINCT {keys}, 0, 0.0::DOUBLE, 0.0::DOUBLE, 0.0::DOUBLE FROM vt),
vcost AS (SELECT {of('x')}, x.j AS i, y.j AS j, (y.q - x.q) - ((y.s - x.s) * (y.s - x.s)) / (y.w - x.w) AS x FROM vp x JOIN vp y ON {on('x', 'y')} AND x.j < y.j),
v1 AS (SELECT {keys}, j, i, x FROM vcost WHERE i = 0), {best(2)}, {best(3)}, {best(4)},
vn AS (SELECT {keys}, max(j) AS n FROM vt GROUP BY ALL), {back(4, 'vn')}, {back(3, 'vb4')}, {back(2, 'vb3')},
b AS (SELECT vin.*, (least(n, 4) - 1 - coalesce((c2 < j)::INTEGER, 0) - coalesce((c3 < j)::INTEGER, 0) - coalesce((c4 < j)::INTEGER, 0))::INTEGER AS bucket FROM vin JOIN vt ON {on('vin', 'vt')} AND vin.freq = vt.freq JOIN vb2 ON {on('vin', 'vb2')})"""


_BUCKETED = {
    "lhf": vopt_sql("SELECT owner, level, path, freq FROM sp", "owner, level"),
    "fhf": vopt_sql("SELECT owner, -1 AS level, path, freq FROM sp", "owner"),
    "blf": vopt_sql("SELECT owner, level, path, freq FROM sp", "owner"),
}
_CELLS = f"pos AS (SELECT DISTINCT owner, level, bucket, path, ({_POS})::INTEGER AS pos FROM b, range(4) AS r(i)), cells AS (SELECT owner, level, bucket, pos, count(*) AS cnt FROM pos GROUP BY ALL)"
_VALUES = "vals AS (SELECT owner, level, bucket, avg(freq) AS value, count(*) AS n_paths FROM b GROUP BY ALL)"
_BLF_VALUES = "vals AS (SELECT l.owner, l.level, l.bucket, w.value, l.n_paths FROM (SELECT owner, level, bucket, count(*) AS n_paths FROM b GROUP BY ALL) l JOIN (SELECT owner, bucket, avg(freq) AS value FROM b GROUP BY ALL) w ON l.owner = w.owner AND l.bucket = w.bucket)"


def owned(spark, d) -> DataFrame:
    return paths.subpath_counts(publish(spark, d), "category").withColumnRenamed("category", "owner")


@register("bloom_bits", f"WITH {_OWN} SELECT owner, (p // 64)::INTEGER AS word, bit_or(CASE WHEN p % 64 = 63 THEN -9223372036854775808 ELSE 1::BIGINT << (p % 64)::INTEGER END) AS bits FROM (SELECT owner, ({_POS})::BIGINT AS p FROM sp, range(4) AS r(i)) GROUP BY ALL")
def bloom_bits(spark, d):
    flat = summaries.cells(owned(spark, d).select("owner", F.lit(0).alias("level"), F.lit(0).alias("bucket"), "path"))
    return summaries.words(flat).select("owner", "word", "bits")


@register("bloom_membership", f"""WITH {_OWN}, bits AS (SELECT DISTINCT owner, ({_POS})::INTEGER AS pos FROM sp, range(4) AS r(i)), every AS (SELECT DISTINCT path FROM sp), ask AS (SELECT DISTINCT path, ({_POS})::INTEGER AS pos FROM every, range(4) AS r(i)), need AS (SELECT path, count(*) AS need FROM ask GROUP BY path),
got AS (SELECT a.path, owner, count(*) AS got FROM ask a JOIN bits b ON a.pos = b.pos GROUP BY ALL) SELECT g.path, g.owner, sp.path IS NULL AS wrong FROM got g JOIN need n ON g.path = n.path AND got = need LEFT JOIN sp ON sp.path = g.path AND sp.owner = g.owner""")
def bloom_membership(spark, d):
    """Which owners' filters report a path, and whether wrongly."""
    held = owned(spark, d)
    flat = summaries.cells(held.select("owner", F.lit(0).alias("level"), F.lit(0).alias("bucket"), "path"))
    ask = held.select("path").distinct().select(F.lit(0).alias("qid"), F.lit(0).alias("level"), "path")
    hits = summaries.probe(ask, flat).select("path", "owner")
    return hits.join(held.select("path", "owner", F.lit(True).alias("there")), ["path", "owner"], "left").select("path", "owner", F.col("there").isNull().alias("wrong"))


@register("counting_cells", f"WITH {_OWN}, b AS (SELECT owner, 0 AS level, 0 AS bucket, path FROM sp), {_CELLS} SELECT owner, pos, cnt FROM cells")
def counting_cells(spark, d):
    return summaries.cells(owned(spark, d).select("owner", F.lit(0).alias("level"), F.lit(0).alias("bucket"), "path")).select("owner", "pos", "cnt")


@register("fp_formula", f"WITH {_OWN} SELECT owner, level, round(power(1 - exp(-4.0::DOUBLE * count(*) / 1024), 4.0::DOUBLE), 9) AS fp FROM sp GROUP BY ALL")
def fp_formula(spark, d):
    return owned(spark, d).groupBy("owner", "level").agg(F.count(F.lit(1)).alias("n")).select("owner", "level", F.round(hashing.fp_theory(F.col("n"), 1024, 4), 9).alias("fp"))


@register("level_filter_depth", f"WITH {_OWN} SELECT DISTINCT owner, level, ({_POS})::INTEGER AS pos FROM sp, range(4) AS r(i)")
def level_filter_depth(spark, d):
    return summaries.level_filter(owned(spark, d))


@register("level_filter_breadth", f"WITH {NODES}, sp AS (SELECT category AS owner, len(string_split(path, '/')) - 1 AS level, string_split(path, '/')[-1] AS path FROM nodes) SELECT DISTINCT owner, level::INTEGER AS level, ({_POS})::INTEGER AS pos FROM (SELECT DISTINCT * FROM sp), range(4) AS r(i)")
def level_filter_breadth(spark, d):
    return summaries.level_filter(summaries.depth_tags(publish(spark, d), "category").withColumnRenamed("category", "owner"))


_BREADTH = f"{NODES}, sp AS (SELECT category AS owner, (len(string_split(path, '/')) - 1)::INTEGER AS level, string_split(path, '/')[-1] AS path, sum(n)::BIGINT AS freq FROM nodes GROUP BY ALL)"


@register("lhf_breadth", f"WITH {_BREADTH}, {_BUCKETED['lhf']}, {_CELLS}, {_VALUES} SELECT c.owner, c.level, c.bucket, pos, cnt, round(value, 6) AS value, n_paths FROM cells c JOIN vals v ON c.owner = v.owner AND c.level = v.level AND c.bucket = v.bucket")
def lhf_breadth(spark, d):
    """The levelled histogram filter over the breadth split: single tags, a level for each depth of the tree."""
    cells, vals = summaries.build(summaries.depth_tags(publish(spark, d), "category").withColumnRenamed("category", "owner"))
    return cells.join(vals.withColumn("value", F.round("value", 6)), ["owner", "level", "bucket"])


_POLICY = {
    "equi_depth": _EQUI_DEPTH,
    "equi_width": "b AS (SELECT *, (3 - floor((freq - min(freq) OVER w) * 4 / (max(freq) OVER w - min(freq) OVER w + 1)))::INTEGER AS bucket FROM sp WINDOW w AS (PARTITION BY owner, level))",
    "log2": "b AS (SELECT *, least(3, floor((length(bin(freq)) - 1) / 5))::INTEGER AS bucket FROM sp)",
    "v_optimal": _BUCKETED["lhf"],
}
for _p, _sql in _POLICY.items():
    register(f"buckets_{_p}", _sql and f"WITH {_OWN}, {_sql} SELECT owner, level, path, freq, bucket FROM b")(lambda spark, d, p=_p: summaries.assign_buckets(owned(spark, d), p).select("owner", "level", "path", "freq", "bucket"))

for _k in ("fhf", "lhf", "blf"):
    register(f"{_k}_cells", f"WITH {_OWN}, {_BUCKETED[_k]}, {_CELLS} SELECT * FROM cells")(lambda spark, d, k=_k: summaries.build(owned(spark, d), k)[0])
    register(f"{_k}_values", f"WITH {_OWN}, {_BUCKETED[_k]}, {_BLF_VALUES if _k == 'blf' else _VALUES} SELECT owner, level, bucket, round(value, 6) AS value, n_paths FROM vals")(
        lambda spark, d, k=_k: summaries.build(owned(spark, d), k)[1].withColumn("value", F.round("value", 6))
    )


@register("summary_sizes", f"WITH {_OWN}, {_BUCKETED['lhf']}, {_VALUES} SELECT owner, count(*) * (1024 // 8 + 8) AS bytes FROM vals GROUP BY owner")
def summary_sizes(spark, d):
    return summaries.summary_bytes(summaries.build(owned(spark, d))[1])


_PIECES = "pieces AS (SELECT qid, piece FROM (SELECT qid, trim(unnest(string_split_regex(regexp_replace(expr, '^/+', ''), '//|/?[*]/?')), '/') AS piece FROM q) WHERE piece <> '')"
_RUNS = "runs AS (SELECT DISTINCT qid, (k - 1)::INTEGER AS level, array_to_string(t[i:i + k - 1], '/') AS path FROM (SELECT qid, t, i, unnest(range(1, least(3, len(t) - i + 1) + 1)) AS k FROM (SELECT qid, t, unnest(range(1, len(t) + 1)) AS i FROM (SELECT qid, string_split(piece, '/') AS t FROM pieces))))"
_FLAT_RUNS = "runs AS (SELECT DISTINCT qid, -1 AS level, piece AS path FROM pieces)"
_PROBE = f"ask AS (SELECT DISTINCT qid, level, path, ({_POS})::INTEGER AS pos FROM runs, range(4) AS r(i)), want AS (SELECT qid, level, path, count(*) AS want FROM ask GROUP BY ALL), got AS (SELECT a.qid, c.owner, a.level, a.path, c.bucket, count(*) AS got FROM ask a JOIN cells c ON a.level = c.level AND a.pos = c.pos GROUP BY ALL), hits AS (SELECT g.qid, g.owner, g.level, g.path, g.bucket, v.value FROM got g JOIN want w ON g.qid = w.qid AND g.level = w.level AND g.path = w.path AND got = want JOIN vals v ON v.owner = g.owner AND v.level = g.level AND v.bucket = g.bucket), need AS (SELECT qid, count(*) AS need FROM runs GROUP BY qid)"
_LEAST = "SELECT e.qid, e.owner, round(min(v), 6) AS est FROM (SELECT qid, owner, level, path, avg(value) AS v FROM hits GROUP BY ALL) e JOIN need n ON e.qid = n.qid GROUP BY e.qid, e.owner, need HAVING count(*) = need"
_WHOLE = "SELECT qid, owner, round(avg(value), 6) AS est FROM (SELECT h.qid, h.owner, h.bucket, min(value) AS value FROM hits h JOIN need n ON h.qid = n.qid GROUP BY h.qid, h.owner, h.bucket, need HAVING count(*) = need) GROUP BY ALL"
for _k, _runs, _fold in (("lhf", _RUNS, _LEAST), ("fhf", _FLAT_RUNS, _LEAST), ("blf", _RUNS, _WHOLE)):
    register(f"estimate_{_k}", f"WITH {_OWN}, {_BUCKETED[_k]}, {_CELLS}, {_BLF_VALUES if _k == 'blf' else _VALUES}, {ASKED_SQL}, {_PIECES}, {_runs}, {_PROBE} {_fold}")(
        lambda spark, d, k=_k: summaries.estimate(asked(spark), summaries.build(owned(spark, d), k), k).withColumn("est", F.round("est", 6))
    )

# units ---------------------------------------------------------------------------------------------------------------

_RANDOM = "place AS (SELECT category, doc_id, (('0x' || substr(md5(category || ':' || doc_id || ':0'), 1, 8))::BIGINT % 8)::INTEGER AS unit_id FROM (SELECT DISTINCT category, doc_id FROM nodes))"
_BYCAT = "place AS (SELECT category, doc_id, ((dense_rank() OVER (ORDER BY category) - 1) % 8)::INTEGER AS unit_id FROM (SELECT DISTINCT category, doc_id FROM nodes))"


@register("random_units", f"WITH {NODES}, {_RANDOM} SELECT * FROM place")
def random_units(spark, d):
    return units.assign_random(publish(spark, d))


@register("unit_load", f"WITH {NODES}, {_RANDOM}, per AS (SELECT unit_id, count(*) AS docs FROM place GROUP BY 1) SELECT count(*) AS units, max(docs) AS max_docs, min(docs) AS min_docs, round(stddev_pop(docs), 6) AS spread FROM per")
def unit_load(spark, d):
    return units.unit_load(units.assign_random(publish(spark, d)))


@register("unit_purity", f"WITH {NODES}, {_RANDOM}, each AS (SELECT unit_id, category, count(*) AS c FROM place GROUP BY ALL), top AS (SELECT unit_id, max(c) AS top, sum(c) AS docs FROM each GROUP BY 1) SELECT round(sum(top) / sum(docs), 6) AS purity FROM top")
def unit_purity(spark, d):
    return units.unit_purity(units.assign_random(publish(spark, d)))


_BITS = f"bits AS (SELECT DISTINCT owner, ({_POS})::INTEGER AS pos FROM sp, range(4) AS r(i) WHERE level = 0)"
_COMMON = "shared AS (SELECT a.owner AS a, b.owner AS b, count(*) AS common FROM bits a JOIN bits b ON a.pos = b.pos GROUP BY ALL), size AS (SELECT owner, count(*) AS n FROM bits GROUP BY 1)"
for _k, _under in (("share", "1024"), ("jaccard", "x.n + y.n - common"), ("overlap", "least(x.n, y.n)")):
    register(f"filter_similarity_{_k}", f"WITH {_OWN}, {_BITS}, {_COMMON} SELECT a, b, round(common / ({_under}), 6) AS similarity FROM shared JOIN size x ON a = x.owner JOIN size y ON b = y.owner")(
        lambda spark, d, k=_k: units.filter_similarity(bits := summaries.level_filter(owned(spark, d).filter("level = 0")).select("owner", "pos"), bits, kind=k).withColumn("similarity", F.round("similarity", 6))
    )

_DOCS = f"{NODES}, docs AS ({cut_sql('nodes', 'category', 'doc_id')}), sp AS (SELECT category || ':' || doc_id AS owner, level, path, freq FROM docs)"
_UNIT_BITS = f"ubits AS (SELECT DISTINCT category AS unit_id, level, ({_POS})::INTEGER AS pos FROM ({cut_sql('nodes', 'category')}), range(4) AS r(i))"
_SCORE = "score AS (SELECT c.owner, c.unit_id, sum(value * common / 1024) AS score FROM (SELECT c.owner, c.level, c.bucket, u.unit_id, count(*) AS common FROM cells c JOIN ubits u ON c.level = u.level AND c.pos = u.pos GROUP BY ALL) c JOIN vals v ON v.owner = c.owner AND v.level = c.level AND v.bucket = c.bucket GROUP BY ALL)"


def doc_owned(spark, d, nodes=None) -> DataFrame:
    return paths.subpath_counts((nodes or publish(spark, d)).withColumn("owner", F.concat_ws(":", "category", "doc_id")), "owner")


def shaped(spark, d) -> Shapes:
    return Shapes(publish_documents(spark, d))


def shape_filters(s: Shapes) -> DataFrame:
    # in one plan with what reads them, these steps took longer than all others together
    counts = stored(paths.subpath_counts(s.nodes(), "owner"), "subpaths")
    return stored(summaries.filters(stored(summaries.assign_buckets(counts), "buckets")), "filters")


def unit_counts(s: Shapes, place: DataFrame | None = None) -> DataFrame:
    """Subpath counts of the units, which are owners."""
    return paths.subpath_counts(s.held(place), "unit").withColumnRenamed("unit", "owner")


def _shape_scores(s: Shapes, place: DataFrame | None = None) -> DataFrame:
    bits = stored(summaries.level_filter(unit_counts(s, place)).withColumn("cnt", F.lit(1)), "bits")
    return units.filter_scores(shape_filters(s), bits)


@register("pct_lookups", f"WITH {_DOCS} SELECT units, (count(*) * units)::BIGINT AS lookups FROM sp, (SELECT unnest([4, 8, 12, 16, 20, 24]) AS units) AS grid GROUP BY units")
def pct_lookups(spark, d):
    """Work of placing all documents by path tables, for each number of units."""
    each = metrics.path_table_lookups(doc_owned(spark, d)).agg(F.sum("entries").alias("e"))
    return each.select(F.explode(F.lit([4, 8, 12, 16, 20, 24])).alias("units"), "e").select("units", (F.col("e") * F.col("units")).alias("lookups"))


@register("lhf_similarity", f"WITH {_DOCS}, {_BUCKETED['lhf']}, {_CELLS}, {_VALUES}, {_UNIT_BITS}, {_SCORE} SELECT owner, unit_id, round(score + 1e-9, 6) AS score FROM score")
def lhf_similarity(spark, d):
    s = shaped(spark, d)
    return s.per_document(_shape_scores(s).withColumn("score", F.round(F.col("score") + 1e-9, 6)))


@register("pct_similarity", f"WITH {_DOCS}, ut AS ({cut_sql('nodes', 'category')}) SELECT owner, ut.category AS unit_id, sum(ut.freq)::BIGINT AS score FROM sp JOIN ut ON sp.level = ut.level AND sp.path = ut.path GROUP BY ALL")
def pct_similarity(spark, d):
    s = shaped(spark, d)
    return s.per_document(units.pct_similarity(paths.subpath_counts(s.nodes(), "owner"), unit_counts(s)))


@register("assign_frozen", f"WITH {_DOCS}, {_BUCKETED['lhf']}, {_CELLS}, {_VALUES}, {_UNIT_BITS}, {_SCORE}, best AS (SELECT owner, unit_id, row_number() OVER (PARTITION BY owner ORDER BY round(score, 9) DESC, unit_id) AS r FROM score) SELECT split_part(owner, ':', 1) AS category, unit_id, count(*) AS docs FROM best WHERE r = 1 GROUP BY ALL")
def assign_frozen(spark, d):
    s = shaped(spark, d)
    best = F.row_number().over(Window.partitionBy("owner").orderBy(F.round("score", 9).desc(), "unit_id"))
    placed = _shape_scores(s).withColumn("r", best).filter("r = 1").select(F.col("owner").alias("shape"), "unit_id")
    return s.shapes.select("shape", "category", "docs").join(placed, "shape").groupBy("category", "unit_id").agg(F.sum("docs").alias("docs"))


@register("merge_pairwise", f"WITH {_OWN}, {_BUCKETED['lhf']}, {_VALUES}, p AS (SELECT u.level, x.bucket AS doc_bucket, u.bucket AS unit_bucket, u.value AS uv, x.value AS dv, row_number() OVER (PARTITION BY u.level, x.bucket ORDER BY abs(x.value - u.value), u.bucket) AS r FROM vals u JOIN vals x ON u.level = x.level WHERE u.owner = 'account' AND x.owner = 'vendor') SELECT level, doc_bucket, unit_bucket, round((uv + dv) / 2, 6) AS value FROM p WHERE r = 1")
def merge_pairwise(spark, d):
    vals = summaries.build(owned(spark, d))[1]
    return units.merge_pairs(vals.filter("owner = 'account'"), vals.filter("owner = 'vendor'")).withColumn("value", F.round("value", 6))


@register("merge_fixed", f"WITH {_DOCS}, {_POLICY['log2']}, {_CELLS} SELECT (dense_rank() OVER (ORDER BY split_part(owner, ':', 1)) - 1)::INTEGER AS owner, level, bucket, pos, cnt FROM (SELECT split_part(owner, ':', 1) AS owner, level, bucket, pos, sum(cnt)::BIGINT AS cnt FROM cells GROUP BY ALL)")
def merge_fixed(spark, d):
    s = shaped(spark, d)
    cells, vals = summaries.build(paths.subpath_counts(s.nodes(), "owner"), policy="log2")
    place = s.shapes.join(F.broadcast(units.category_units(s.shapes)), "category").select(F.col("shape").alias("owner"), "unit_id", "docs")
    return units.merge_fixed(cells, vals, place)[0]


@register("assign_sequential")
def assign_sequential(spark, d):
    return experiments.Collection(spark, d).place("lhf", "clustered", workload.DEFAULTS.units)


register("threshold_and_kmeans_bootstraps")(experiments.bootstraps)
register("kmeans_control")(experiments.kmeans_control)

# retrieval -----------------------------------------------------------------------------------------------------------


def lists_sql(place: str, k: int = 20, by: str = "unit_id") -> str:
    return f"""{place}, held AS (SELECT nodes.*, {by} FROM nodes JOIN place USING (category, doc_id)), uroots AS (SELECT {by}, path, sum(n)::BIGINT AS freq FROM held GROUP BY ALL), {ASKED_SQL}, {lattice_sql()}, {est_sql(by, 'uroots')}, {rank_sql(k, by)},
near AS (SELECT c.qid, c.{by}, u.path, min(dist) AS dist FROM chosen c JOIN uroots u ON u.{by} = c.{by} AND regexp_matches(u.path, {rx_sql('expr')}) GROUP BY ALL),
entries AS (SELECT qid, {by}, category, doc_id, path, n, dist, sum(n) OVER (PARTITION BY qid, {by} ORDER BY dist, category, doc_id, path ROWS UNBOUNDED PRECEDING)::BIGINT AS cum_n FROM held JOIN near USING ({by}, path)),
partials AS (SELECT * FROM entries WHERE cum_n - n < {k})"""


_LISTS = f"{R}{NODES}, {lists_sql(_BYCAT)}"
_FINAL = "r AS (SELECT qid, row_number() OVER w::INTEGER AS rank, category, doc_id, path, n, dist, sum(n) OVER (PARTITION BY qid ORDER BY dist, category, doc_id, path ROWS UNBOUNDED PRECEDING) - n AS before FROM {t} WINDOW w AS (PARTITION BY qid ORDER BY dist, category, doc_id, path)), final AS (SELECT qid, rank, category, doc_id, path, n, dist FROM r WHERE before < 20)"


def bound_sql(how: str) -> str:
    return f"kth AS (SELECT qid, unit_id, max(dist) AS kth, max(cum_n) AS got FROM partials GROUP BY ALL), bound AS (SELECT qid, {how}(kth) AS bound FROM kth WHERE got >= 20 GROUP BY qid), kept AS (SELECT p.* FROM partials p LEFT JOIN bound b ON p.qid = b.qid WHERE bound IS NULL OR dist <= bound)"


def by_category(spark, d) -> DataFrame:
    nodes = publish(spark, d)
    return nodes.join(F.broadcast(units.category_units(nodes)), "category")


def partial_lists(spark, d) -> DataFrame:
    return topk.local_lists(asked(spark), by_category(spark, d)).persist()


register("local_lists", f"{_LISTS} SELECT * FROM partials")(partial_lists)
for _how in ("min", "max"):
    register(f"eliminate_{_how}", f"{_LISTS}, {bound_sql(_how)} SELECT * FROM kept")(lambda spark, d, how=_how: topk.eliminate(partial_lists(spark, d), bound=how))


@register("eliminate_rounds", f"{_LISTS}, {bound_sql('min')}, per AS (SELECT qid, dist, sum(sum(n)) OVER (PARTITION BY qid ORDER BY dist) AS cum FROM kept GROUP BY qid, dist), reach AS (SELECT qid, min(dist) AS b2 FROM per WHERE cum >= 20 GROUP BY qid) SELECT k.* FROM kept k LEFT JOIN reach r ON k.qid = r.qid WHERE b2 IS NULL OR dist <= b2")
def eliminate_rounds(spark, d):
    return topk.eliminate(partial_lists(spark, d), rounds=2)


@register("final_topk", f"{_LISTS}, {bound_sql('min')}, {_FINAL.format(t='kept')} SELECT * FROM final")
def final_topk(spark, d):
    return topk.final_topk(topk.eliminate(partial_lists(spark, d)))


@register("pruning_degree", f"{_LISTS}, {bound_sql('min')}, h AS (SELECT qid, sum(m) AS m FROM (SELECT qid, unit_id, least(sum(n), 20) AS m FROM partials GROUP BY ALL) GROUP BY qid), l AS (SELECT qid, sum(m) AS m FROM (SELECT qid, unit_id, least(sum(n), 20) AS m FROM kept GROUP BY ALL) GROUP BY qid) SELECT h.qid, (h.m - coalesce(l.m, 0))::BIGINT AS dropped, round((h.m - coalesce(l.m, 0)) / 8, 6) AS avg_entries, round((h.m - coalesce(l.m, 0)) / 160, 6) AS degree FROM h LEFT JOIN l ON h.qid = l.qid")
def pruning_degree(spark, d):
    partials = partial_lists(spark, d)
    return topk.pruning_degree(partials, topk.eliminate(partials), 8).withColumns({"avg_entries": F.round("avg_entries", 6), "degree": F.round("degree", 6)})


_ONE = "place AS (SELECT DISTINCT category, doc_id, 0 AS unit_id FROM nodes)"


@register("central_topk", f"{R}{NODES}, {lists_sql(_ONE)}, {_FINAL.format(t='partials')} SELECT * FROM final")
def central_topk(spark, d):
    return topk.central_topk(asked(spark), publish(spark, d))


_PEERS = "place AS (SELECT DISTINCT category, doc_id, (('0x' || substr(md5(category || ':' || doc_id), 1, 8))::BIGINT % 50)::INTEGER AS peer_id FROM nodes)"


@register("peer_topk", f"{R}{NODES}, {lists_sql(_PEERS, by='peer_id')}, {_FINAL.format(t='partials')} SELECT * FROM final")
def peer_topk(spark, d):
    return topk.peer_topk(asked(spark), paths.with_peer(publish(spark, d)))


@register("broadcast_relax_cost", f"{_BASE}, all_c AS (SELECT c.qid, c.expr, c.dist, coalesce(e.est, 0) AS est FROM cand c LEFT JOIN est e ON c.qid = e.qid AND c.expr = e.expr), s AS (SELECT *, sum(est) OVER (PARTITION BY qid ORDER BY dist, expr ROWS UNBOUNDED PRECEDING) - est AS before FROM all_c) SELECT qid, count(*) AS rounds, count(*) * 100 AS messages FROM s WHERE before < 20 GROUP BY qid")
def broadcast_relax_cost(spark, d):
    return topk.broadcast_relax_cost(asked(spark), paths.root_counts(publish(spark, d)), 50)


_ORDERED = "k2 AS (SELECT qid, unit_id, max(dist) AS kth, max(cum_n) AS got FROM partials GROUP BY ALL), ur AS (SELECT qid, unit_id, row_number() OVER (PARTITION BY qid ORDER BY got < 20, kth, got DESC, unit_id)::INTEGER AS unit_rank FROM k2)"


@register("incremental_topk", f"{_LISTS}, {_ORDERED} SELECT p.*, unit_rank FROM partials p JOIN ur USING (qid, unit_id)")
def incremental_topk(spark, d):
    return topk.incremental(partial_lists(spark, d))


@register("incremental_share", f"{_LISTS}, {_FINAL.format(t='partials')}, {_ORDERED} SELECT p.qid, round(avg(CASE WHEN f.qid IS NULL THEN 0 ELSE 1 END), 6) AS share FROM partials p JOIN ur USING (qid, unit_id) LEFT JOIN final f ON f.qid = p.qid AND f.category = p.category AND f.doc_id = p.doc_id AND f.path = p.path WHERE unit_rank = 1 GROUP BY p.qid")
def incremental_share(spark, d):
    partials = partial_lists(spark, d)
    return topk.incremental_overlap(partials, topk.final_topk(partials))


@register("list_divergence", f"{_LISTS}, {_FINAL.format(t='partials')}, {_ORDERED}, own AS (SELECT p.qid, category, doc_id, path FROM partials p JOIN ur USING (qid, unit_id) WHERE unit_rank = 1), b AS (SELECT coalesce(o.qid, f.qid) AS qid, o.qid IS NOT NULL AS x, f.qid IS NOT NULL AS y FROM own o FULL JOIN final f ON o.qid = f.qid AND o.category = f.category AND o.doc_id = f.doc_id AND o.path = f.path) SELECT qid, round(1 - count(*) FILTER (x AND y) / greatest(count(*) FILTER (x), count(*) FILTER (y)), 6) AS divergence FROM b GROUP BY qid")
def list_divergence(spark, d):
    """How far the best unit's own list is from the list of all units."""
    partials = partial_lists(spark, d)
    return topk.list_divergence(topk.incremental(partials).filter("unit_rank = 1"), topk.final_topk(partials))


# updates -------------------------------------------------------------------------------------------------------------


@register("update_cells", f"WITH {_OWN}, pos AS (SELECT DISTINCT owner, level, path, ({_POS})::INTEGER AS pos FROM sp, range(4) AS r(i) WHERE owner <> 'vendor') SELECT 'u' AS owner, level, 0 AS bucket, pos, count(*) AS cnt FROM pos GROUP BY level, pos")
def update_cells(spark, d):
    """A unit of all categories but webaddr, from which vendor goes and to which webaddr comes."""
    held = owned(spark, d).withColumn("bucket", F.lit(0))
    one = lambda where: summaries.cells(held.filter(where).withColumn("key", F.col("owner")).withColumn("owner", F.lit("u")))
    return updates.apply_update(one("owner <> 'webaddr'"), one("owner = 'vendor'"), one("owner = 'webaddr'"))


@register("owner_update", f"WITH {NODES}, changed AS (SELECT category, path, CASE WHEN length(path) % 3 = 1 THEN 2 * n ELSE n END AS n FROM nodes WHERE length(path) % 3 > 0), cat AS ({cut_sql('changed', 'category')}), sp AS (SELECT category AS owner, level, path, freq FROM cat), {_BUCKETED['lhf']}, {_CELLS} SELECT * FROM cells")
def owner_update(spark, d):
    """In every category some nodes go and as many others come once more; the summaries are built from the counts brought up to date."""
    nodes = publish(spark, d).withColumnRenamed("category", "owner")
    turn = F.length("path") % 3
    change = nodes.filter(turn < 2).select("owner", "path", F.when(turn == 0, -F.col("n")).otherwise(F.col("n")).alias("n"))
    return updates.local_update(owned(spark, d), change)[1][0]


@register("update_bytes", f"WITH {_OWN}, {_BUCKETED['lhf']}, {_VALUES} SELECT owner, count(*) * 136 * 2 + 48 AS bytes FROM vals GROUP BY owner")
def update_bytes(spark, d):
    return experiments.update_message(spark, d)


@register("update_mapped", f"WITH {_OWN}, {_BUCKETED['lhf']}, {_CELLS}, {_VALUES}, p AS (SELECT u.level, x.bucket AS doc_bucket, u.bucket AS unit_bucket, row_number() OVER (PARTITION BY u.level, x.bucket ORDER BY abs(x.value - u.value), u.bucket) AS r FROM vals u JOIN vals x ON u.level = x.level WHERE u.owner = 'account' AND x.owner = 'vendor'), moved AS (SELECT c.level, p.unit_bucket AS bucket, c.pos, c.cnt FROM cells c JOIN p ON p.r = 1 AND p.level = c.level AND p.doc_bucket = c.bucket WHERE c.owner = 'vendor') SELECT 'account' AS owner, level, bucket, pos, sum(cnt)::BIGINT AS cnt FROM (SELECT level, bucket, pos, cnt FROM moved UNION ALL SELECT level, bucket, pos, cnt FROM cells WHERE owner = 'account') GROUP BY ALL")
def update_mapped(spark, d):
    """vendor comes to the unit account: its counters go under the unit's buckets of the nearest value."""
    cells, vals = summaries.build(owned(spark, d))
    to = units.merge_pairs(vals.filter("owner = 'account'"), vals.filter("owner = 'vendor'"))
    come = updates.mapped(cells.filter("owner = 'vendor'"), to).withColumn("owner", F.lit("account"))
    return updates.apply_update(cells.filter("owner = 'account'"), come.limit(0), come)


# workload and experiments --------------------------------------------------------------------------------------------

_W = f"{NODES}, {SUB}, rk AS (SELECT path, freq, row_number() OVER (ORDER BY freq DESC, path) AS rank FROM sub WHERE level > 0), wt AS (SELECT *, 1000000000000 // rank AS w FROM rk), tb AS (SELECT *, sum(w) OVER (ORDER BY rank) AS hi, sum(w) OVER () AS total FROM wt), dr AS (SELECT qid, ('0x' || substr(md5('q0:' || qid), 1, 15))::BIGINT AS u FROM range(1000) AS t(qid)), drawn AS (SELECT qid, path FROM dr JOIN tb ON u % total >= hi - w AND u % total < hi)"


def _drawn(spark, d) -> DataFrame:
    return workload.draw_zipf(paths.subpath_counts(publish(spark, d)).filter("level > 0"))


register("zipf_queries", f"WITH {_W} SELECT * FROM drawn")(_drawn)


@register("altered_queries", f"""WITH {_W}, a AS (SELECT x.qid, string_split(x.path, '/') AS t, coalesce(y.path, 'no_such_tag') AS piece, (('0x' || substr(md5('at:' || x.qid), 1, 8))::BIGINT % len(string_split(x.path, '/'))) AS i FROM drawn x LEFT JOIN drawn y ON y.qid = x.qid + 1)
SELECT qid, '//' || array_to_string(CASE qid % 3 WHEN 0 THEN CASE WHEN len(t) > 1 THEN t[1:len(t) - 1] ELSE t END WHEN 1 THEN list_transform(t, lambda x, j: CASE WHEN j = i + 1 THEN 'no_such_tag' ELSE x END) ELSE list_concat(t[1:i], string_split(piece, '/'), t[i + 1:]) END, '/') AS expr, ['cut', 'foreign', 'insert'][qid % 3 + 1] AS alteration FROM a""")
def altered_queries(spark, d):
    return workload.alter(_drawn(spark, d))


@register("construction_cost", f"WITH {_DOCS}, grid AS (SELECT unnest([4, 8, 12, 16, 20, 24]) AS units), s AS (SELECT 'lhf' AS index, owner, sum(d) * 136 AS bytes FROM (SELECT owner, least(count(DISTINCT freq), 4) AS d FROM sp GROUP BY owner, level) GROUP BY owner UNION ALL SELECT 'pct', owner, sum(strlen(path) + 8) FROM sp GROUP BY owner) SELECT units, index, (sum(bytes) * units + count(*) * 8 * units)::BIGINT AS bytes FROM s, grid GROUP BY units, index")
def construction_cost(spark, d):
    return experiments.construction_cost(spark, d)


register("accuracy_by_size")(experiments.accuracy)
register("pruning_by_k")(experiments.pruning_by_k)
register("pruning_by_units")(experiments.pruning_by_units)
register("pruning_by_docs")(experiments.pruning_by_docs)
register("construction_by_docs")(experiments.construction_by_docs)
register("incremental_overlap")(experiments.incremental_overlap)
register("ideal_pruning")(experiments.ideal_pruning)
register("retrieval_cost")(experiments.retrieval_cost)
register("rebuild_decision")(experiments.rebuild_decision)
register("updates_unrelated")(experiments.update_accuracy)
register("updates_same_category")(lambda spark, d: experiments.update_accuracy(spark, d, "same"))
