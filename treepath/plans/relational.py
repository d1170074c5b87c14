"""Relational operations around the methods, each with SQL for the same rows."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import steps as S
from ..operators import paths
from ..sources import storage
from ..sources.corpus import publish, read_table
from ..streaming import streams
from .catalog import ASKED_SQL, CAT, NODES, ROOTS, SUB, TABLE_ASKED_SQL, _QT, asked, rx_sql, table_asked

QUERIES: dict = {}
SQL: dict[str, str] = {}


def rel(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return keep


T = read_table

rel("rel_scan_columns", "SELECT o_orderkey, o_orderstatus FROM orders")(lambda s, d: T(s, d, "orders", "o_orderkey", "o_orderstatus"))
rel("rel_projection", "SELECT o_orderkey, o_orderstatus || '/' || o_orderpriority AS tags, year(o_orderdate)::INTEGER AS y FROM orders")(lambda s, d: T(s, d, "orders").select("o_orderkey", F.concat_ws("/", "o_orderstatus", "o_orderpriority").alias("tags"), F.year("o_orderdate").alias("y")))
rel("rel_filters", "SELECT p_partkey FROM part WHERE (p_brand LIKE '%1' OR p_type IN (SELECT min(p_type) FROM part)) AND p_partkey BETWEEN 5 AND 1500 AND NOT regexp_matches(p_brand, '3[0-9]$')")(
    lambda s, d: T(s, d, "part", "p_partkey", "p_brand", "p_type").filter(((F.col("p_brand").like("%1")) | (F.col("p_type") == F.lit(T(s, d, "part", "p_type").agg(F.min("p_type")).first()[0]))) & F.col("p_partkey").between(5, 1500) & ~F.col("p_brand").rlike("3[0-9]$")).select("p_partkey")
)
rel("rel_array_predicates", f"WITH {NODES}, {ROOTS} SELECT path, list_contains(string_split(path, '/'), 'line') AS has_line, len(list_filter(string_split(path, '/'), lambda x: len(x) > 8)) = 0 AS all_short FROM roots")(
    lambda s, d: paths.root_counts(publish(s, d)).select("path", F.exists(F.split("path", "/"), lambda x: x == "line").alias("has_line"), F.forall(F.split("path", "/"), lambda x: F.length(x) <= 8).alias("all_short"))
)

_CN = "SELECT n_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name"
rel("rel_broadcast_join", _CN)(lambda s, d: T(s, d, "customer", "c_nationkey").join(F.broadcast(T(s, d, "nation", "n_nationkey", "n_name")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("customers")))
_OL = "SELECT o_orderpriority, count(*) AS lines FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderpriority"
for _h, _n in (("SHUFFLE_HASH", "rel_shuffle_hash_join"), ("MERGE", "rel_merge_join")):
    rel(_n, _OL)(lambda s, d, h=_h: T(s, d, "lineitem", "l_orderkey").join(T(s, d, "orders", "o_orderkey", "o_orderpriority").hint(h), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("lines")))
rel("rel_pattern_join", f"WITH {NODES}, {ROOTS}, {ASKED_SQL} SELECT qid, path FROM q JOIN roots ON regexp_matches(path, {rx_sql('expr')})")(
    lambda s, d: asked(s).select("qid", S.pattern(F.col("expr")).alias("rx")).join(F.broadcast(paths.root_counts(publish(s, d))), F.expr("path rlike rx")).select("qid", "path")
)
rel("rel_range_join", "SELECT event_id, b.name FROM events JOIN (VALUES ('low', -1e9, 20.0), ('mid', 20.0, 60.0), ('high', 60.0, 1e9)) AS b(name, lo, hi) ON value >= lo AND value < hi")(
    lambda s, d: T(s, d, "events", "event_id", "value").join(F.broadcast(s.createDataFrame([("low", -1e9, 20.0), ("mid", 20.0, 60.0), ("high", 60.0, 1e9)], "name string, lo double, hi double")), F.expr("value >= lo and value < hi")).select("event_id", "name")
)


@rel("rel_asof_join", "SELECT e.event_id, (SELECT max(p.event_id) FROM events p WHERE p.user_id = e.user_id AND p.event_type = 'purchase' AND p.ts = (SELECT max(ts) FROM events x WHERE x.user_id = e.user_id AND x.event_type = 'purchase' AND x.ts <= e.ts)) AS last_purchase FROM events e WHERE e.event_type = 'view'")
def rel_asof_join(s, d):
    e = T(s, d, "events", "event_id", "user_id", "ts", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts", (F.col("event_type") != "purchase").cast("int"), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    seen = e.withColumn("last_purchase", F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(w))
    return seen.filter("event_type = 'view'").select("event_id", "last_purchase")


rel("rel_interval_join", "SELECT v.event_id AS view_id, p.event_id AS purchase_id FROM events v JOIN events p ON v.user_id = p.user_id AND p.ts BETWEEN v.ts AND v.ts + INTERVAL 6 HOURS WHERE v.event_type = 'view' AND p.event_type = 'purchase'")(
    lambda s, d: T(s, d, "events").filter("event_type = 'view'").select("user_id", F.col("event_id").alias("view_id"), F.col("ts").alias("vt")).join(T(s, d, "events").filter("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase_id"), F.col("ts").alias("pt")), "user_id").filter("pt between vt and vt + interval 6 hours").select("view_id", "purchase_id")
)
rel("rel_semi_join", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_orderstatus = 'P')")(lambda s, d: T(s, d, "customer", "c_custkey").join(T(s, d, "orders").filter("o_orderstatus = 'P'").select(F.col("o_custkey").alias("c_custkey")), "c_custkey", "left_semi"))
rel("rel_anti_join", "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_orderstatus = 'P')")(lambda s, d: T(s, d, "customer", "c_custkey").join(T(s, d, "orders").filter("o_orderstatus = 'P'").select(F.col("o_custkey").alias("c_custkey")), "c_custkey", "left_anti"))
rel("rel_full_outer", f"WITH {NODES}, {CAT} SELECT coalesce(a.path, b.path) AS path, coalesce(a.freq, 0) - coalesce(b.freq, 0) AS diff FROM (SELECT * FROM cat WHERE category = 'order') a FULL JOIN (SELECT * FROM cat WHERE category = 'product') b ON a.path = b.path")(
    lambda s, d: (c := paths.subpath_counts(publish(s, d, ["order", "product"]), "category")).filter("category = 'order'").select("path", F.col("freq").alias("x")).join(c.filter("category = 'product'").select("path", F.col("freq").alias("y")), "path", "full_outer").select("path", (F.coalesce("x", F.lit(0)) - F.coalesce("y", F.lit(0))).alias("diff"))
)
rel("rel_bucket_pairs", "SELECT a.r_name AS a, b.r_name AS b FROM region a, region b")(lambda s, d: T(s, d, "region").select(F.col("r_name").alias("a")).crossJoin(F.broadcast(T(s, d, "region").select(F.col("r_name").alias("b")))))
rel("rel_hash_agg", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS q FROM lineitem GROUP BY ALL")(lambda s, d: T(s, d, "lineitem", "l_returnflag", "l_linestatus", "l_quantity").groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("q")))
rel("rel_sort_agg", f"WITH {NODES}, {SUB} SELECT level, arg_max(path, (freq, path)) AS top, string_agg(path, ',' ORDER BY path) AS all_paths FROM sub GROUP BY level")(
    lambda s, d: paths.subpath_counts(publish(s, d)).groupBy("level").agg(F.max_by("path", F.struct("freq", "path")).alias("top"), F.array_join(F.array_sort(F.collect_list("path")), ",").alias("all_paths"))
)
rel("rel_count_distinct", "SELECT count(DISTINCT o_custkey) AS custs, count(DISTINCT o_orderpriority) AS prios FROM orders")(lambda s, d: T(s, d, "orders").agg(F.count_distinct("o_custkey").alias("custs"), F.count_distinct("o_orderpriority").alias("prios")))
rel("rel_approx_distinct")(lambda s, d: T(s, d, "orders").agg(F.approx_count_distinct("o_custkey", 0.02).alias("custs")))
for _g, _sql in (("cube", "CUBE (l_returnflag, l_linestatus)"), ("rollup", "ROLLUP (l_returnflag, l_linestatus)")):
    rel(f"rel_{_g}", f"SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY {_sql}")(lambda s, d, g=_g: getattr(T(s, d, "lineitem", "l_returnflag", "l_linestatus"), g)("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n")))
rel("rel_grouping_sets", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")(lambda s, d: T(s, d, "lineitem").groupingSets([[F.col("l_returnflag")], [F.col("l_linestatus")], []], "l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n")))
rel("rel_pivot", "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS f, count(*) FILTER (o_orderstatus = 'O') AS o FROM orders GROUP BY 1")(lambda s, d: T(s, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O"]).agg(F.count(F.lit(1))).select("o_orderpriority", F.coalesce("F", F.lit(0)).alias("f"), F.coalesce("O", F.lit(0)).alias("o")))
rel("rel_unpivot", "SELECT c_custkey, unnest(['nation', 'segment']) AS k, unnest([c_nationkey::VARCHAR, c_mktsegment]) AS v FROM customer")(lambda s, d: T(s, d, "customer").select("c_custkey", F.col("c_nationkey").cast("string").alias("nation"), F.col("c_mktsegment").alias("segment")).unpivot("c_custkey", ["nation", "segment"], "k", "v"))
rel("rel_bit_aggs", "SELECT o_orderstatus, bit_or(o_orderkey) AS bo, bit_and(o_orderkey) AS ba, bit_xor(o_orderkey) AS bx FROM orders GROUP BY 1")(lambda s, d: T(s, d, "orders").groupBy("o_orderstatus").agg(F.bit_or("o_orderkey").alias("bo"), F.bit_and("o_orderkey").alias("ba"), F.bit_xor("o_orderkey").alias("bx")))
rel("rel_stats", "SELECT o_orderpriority, round(quantile_cont(o_totalprice, 0.5), 4) AS med, round(stddev_pop(o_totalprice), 2) AS sd, count(*) FILTER (o_orderstatus = 'F') AS f FROM orders GROUP BY 1")(lambda s, d: T(s, d, "orders").groupBy("o_orderpriority").agg(F.round(F.percentile("o_totalprice", F.lit(0.5)), 4).alias("med"), F.round(F.stddev_pop("o_totalprice"), 2).alias("sd"), F.count_if(F.col("o_orderstatus") == "F").alias("f")))
rel("rel_having", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1 HAVING count(*) > 12")(lambda s, d: T(s, d, "orders", "o_custkey").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n")).filter("n > 12"))


@rel("rel_ranking", f"WITH {NODES}, {SUB} SELECT level, path, row_number() OVER w::INTEGER AS rn, rank() OVER f::INTEGER AS rk, dense_rank() OVER f::INTEGER AS dr, round(percent_rank() OVER f, 6) AS pr, ntile(4) OVER w::INTEGER AS nt FROM sub WINDOW w AS (PARTITION BY level ORDER BY freq DESC, path), f AS (PARTITION BY level ORDER BY freq DESC)")
def rel_ranking(s, d):
    p = Window.partitionBy("level")
    w, f = p.orderBy(F.col("freq").desc(), "path"), p.orderBy(F.col("freq").desc())
    return paths.subpath_counts(publish(s, d)).select("level", "path", F.row_number().over(w).alias("rn"), F.rank().over(f).alias("rk"), F.dense_rank().over(f).alias("dr"), F.round(F.percent_rank().over(f), 6).alias("pr"), F.ntile(4).over(w).alias("nt"))


@rel("rel_analytic", f"WITH {NODES}, {SUB} SELECT level, path, lag(freq) OVER w AS before, lead(freq) OVER w AS after, first_value(path) OVER w AS top, nth_value(path, 2) OVER w AS second FROM sub WINDOW w AS (PARTITION BY level ORDER BY freq DESC, path)")
def rel_analytic(s, d):
    w = Window.partitionBy("level").orderBy(F.col("freq").desc(), "path")
    return paths.subpath_counts(publish(s, d)).select("level", "path", F.lag("freq").over(w).alias("before"), F.lead("freq").over(w).alias("after"), F.first("path").over(w).alias("top"), F.nth_value("path", 2).over(w).alias("second"))


@rel("rel_frames", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS so_far, max(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS recent, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS hour_back FROM events")
def rel_frames(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    r = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-3_600_000_000, 0)
    return T(s, d, "events", "event_id", "user_id", "ts").select("event_id", F.count(F.lit(1)).over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("so_far"), F.max("event_id").over(w.rowsBetween(-2, 0)).alias("recent"), F.count(F.lit(1)).over(r).alias("hour_back"))


rel("rel_topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")(lambda s, d: T(s, d, "orders", "o_orderkey", "o_totalprice").orderBy(F.col("o_totalprice").desc(), "o_orderkey").limit(20))
rel("rel_offset", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 20")(lambda s, d: T(s, d, "orders", "o_orderkey", "o_totalprice").orderBy(F.col("o_totalprice").desc(), "o_orderkey").offset(20).limit(20))
rel("rel_group_topk", "SELECT o_orderpriority, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 3")(lambda s, d: T(s, d, "orders", "o_orderkey", "o_orderpriority", "o_totalprice").withColumn("r", F.row_number().over(Window.partitionBy("o_orderpriority").orderBy(F.col("o_totalprice").desc(), "o_orderkey"))).filter("r <= 3").select("o_orderpriority", "o_orderkey"))
for _m, _op in (("unionByName", "UNION ALL"), ("intersectAll", "INTERSECT ALL"), ("exceptAll", "EXCEPT ALL")):
    rel("rel_" + {"unionByName": "union", "intersectAll": "intersect", "exceptAll": "except"}[_m], f"WITH {NODES}, {CAT} SELECT path FROM cat WHERE category = 'account' {_op} SELECT path FROM cat WHERE category = 'vendor'")(
        lambda s, d, m=_m: getattr((c := paths.subpath_counts(publish(s, d, ["account", "vendor"]), "category")).filter("category = 'account'").select("path"), m)(c.filter("category = 'vendor'").select("path"))
    )
rel("rel_strings", "SELECT p_partkey, upper(p_brand) AS u, reverse(p_type) AS r, strlen(p_type)::INTEGER AS n, regexp_replace(p_type, '[AEIOU]', '', 'g') AS c, string_split(p_type, ' ')[1] AS f FROM part")(lambda s, d: T(s, d, "part").select("p_partkey", F.upper("p_brand").alias("u"), F.reverse("p_type").alias("r"), F.octet_length("p_type").alias("n"), F.regexp_replace("p_type", "[AEIOU]", "").alias("c"), F.get(F.split("p_type", " "), F.lit(0)).alias("f")))
rel("rel_dates", "SELECT event_id, dayname(ts) AS day, date_trunc('hour', ts) AS h, date_diff('day', DATE '2024-01-01', ts::DATE)::INTEGER AS n FROM events")(lambda s, d: T(s, d, "events").select("event_id", F.date_format("ts", "EEEE").alias("day"), F.date_trunc("hour", "ts").alias("h"), F.datediff(F.to_date("ts"), F.lit("2024-01-01")).alias("n")))
rel("rel_math", "SELECT o_orderkey, (o_orderkey % 7)::BIGINT AS m, round(sqrt(o_totalprice), 6) AS q, round(ln(o_totalprice + 1), 6) AS l, floor(o_totalprice)::BIGINT AS f FROM orders")(lambda s, d: T(s, d, "orders").select("o_orderkey", F.pmod("o_orderkey", F.lit(7)).cast("bigint").alias("m"), F.round(F.sqrt("o_totalprice"), 6).alias("q"), F.round(F.log(F.col("o_totalprice") + 1), 6).alias("l"), F.floor("o_totalprice").alias("f")))
rel("rel_arrays", f"WITH {TABLE_ASKED_SQL} SELECT qid, i::INTEGER AS i, t[i + 1] AS tag FROM (SELECT qid, {_QT} AS t FROM q), range(9) AS r(i) WHERE i < len(t)")(lambda s, d: table_asked(s, d).select("qid", F.posexplode(S.tags(S.parse(F.col("expr")))).alias("i", "tag")))
rel("rel_maps", "SELECT o_custkey, o_orderstatus AS k, count(*) AS v FROM orders GROUP BY ALL")(lambda s, d: T(s, d, "orders").groupBy("o_custkey", "o_orderstatus").agg(F.count(F.lit(1)).alias("n")).groupBy("o_custkey").agg(F.map_from_entries(F.collect_list(F.struct("o_orderstatus", "n"))).alias("m")).select("o_custkey", F.explode("m").alias("k", "v")))
rel("rel_json", "SELECT event_id, (props->>'k')::BIGINT AS k FROM events")(lambda s, d: T(s, d, "events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k")))
rel("rel_casts", "SELECT o_orderkey, try_cast(o_orderpriority[1] AS INTEGER) AS p, try_cast(o_orderstatus AS INTEGER) AS bad FROM orders")(lambda s, d: T(s, d, "orders").select("o_orderkey", F.col("o_orderpriority").substr(1, 1).try_cast("int").alias("p"), F.col("o_orderstatus").try_cast("int").alias("bad")))
rel("rel_nulls", "SELECT d.doc_id, coalesce(quality, -1)::INTEGER AS q, nullif(toxic, 0)::INTEGER AS t FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")(lambda s, d: T(s, d, "documents", "doc_id").join(T(s, d, "labels"), "doc_id", "left").select("doc_id", F.coalesce("quality", F.lit(-1)).cast("int").alias("q"), F.nullif("toxic", F.lit(0)).cast("int").alias("t")))
rel("rel_case", "SELECT o_orderkey, CASE WHEN o_totalprice > 200000 THEN 'high' WHEN o_totalprice > 50000 THEN 'mid' ELSE 'low' END AS band FROM orders")(lambda s, d: T(s, d, "orders").select("o_orderkey", F.when(F.col("o_totalprice") > 200000, "high").when(F.col("o_totalprice") > 50000, "mid").otherwise("low").alias("band")))


def _sql(s, d, text: str, *tables: str):
    """SQL over temporary views of the tables, under names of this call alone."""
    tail = uuid.uuid4().hex[:8]
    for t in tables:
        T(s, d, t).createOrReplaceTempView(f"{t}_{tail}")
        text = text.replace("{" + t + "}", f"{t}_{tail}")
    return s.sql(text)


_SUBQ = "WITH big AS (SELECT o_custkey, count(*) AS n FROM {orders} GROUP BY o_custkey) SELECT c_custkey, n FROM {customer} JOIN big ON c_custkey = o_custkey WHERE n > (SELECT avg(n) FROM big) AND EXISTS (SELECT 1 FROM {orders} o WHERE o.o_custkey = c_custkey AND o_orderstatus = 'P')"
rel("rel_subqueries", _SUBQ.replace("{orders}", "orders").replace("{customer}", "customer"))(lambda s, d: _sql(s, d, _SUBQ, "orders", "customer"))
_TAILS = "WITH RECURSIVE t(n, e) AS (SELECT 4, concat('/account/purchase/', o_orderpriority, '/', o_orderstatus) FROM (SELECT DISTINCT o_orderpriority, o_orderstatus FROM {orders}) o UNION ALL SELECT n - 1, regexp_replace(e, '/[^/]+$', '') FROM t WHERE n > 1) SELECT n, e FROM t"
rel("rel_recursive_lattice", _TAILS.replace("{orders}", "orders"))(lambda s, d: _sql(s, d, _TAILS, "orders"))
rel("rel_lateral", "SELECT p_partkey, unnest(string_split(p_type, ' ')) AS w FROM part")(lambda s, d: _sql(s, d, "SELECT p_partkey, w FROM {part} LATERAL VIEW explode(split(p_type, ' ')) v AS w", "part"))
rel("rel_hash_sample", "SELECT o_orderkey FROM orders WHERE ('0x' || substr(md5(o_orderkey::VARCHAR), 1, 8))::BIGINT % 10 = 0")(lambda s, d: T(s, d, "orders", "o_orderkey").filter(F.conv(F.substring(F.md5(F.col("o_orderkey").cast("string")), 1, 8), 16, 10).cast("bigint") % 10 == 0))


@rel("rel_udf_distance", f"WITH {NODES}, {ROOTS} SELECT path, len(string_split(path, '/'))::INTEGER AS steps FROM roots")
def rel_udf_distance(s, d):
    @F.pandas_udf("int")
    def steps(p):
        return p.str.count("/") + 1

    return paths.root_counts(publish(s, d)).select("path", steps("path").alias("steps"))


@rel("rel_udtf_parse", f"WITH {TABLE_ASKED_SQL} SELECT qid, unnest(regexp_extract_all(expr, '//?[^/]+')) AS step FROM q")
def rel_udtf_parse(s, d):
    import re

    @F.udtf(returnType="step string")
    class ParsePath:
        def eval(self, text: str):
            for x in re.findall(r"//?[^/]+", text):
                yield (x,)

    s.udtf.register("parse_path_query", ParsePath)
    view = f"asked_{uuid.uuid4().hex[:8]}"
    table_asked(s, d).createOrReplaceTempView(view)
    return s.sql(f"SELECT qid, step FROM {view}, LATERAL parse_path_query(expr)")


@rel("rel_udaf_or", "SELECT c_mktsegment, bit_or(c_custkey) AS bits FROM customer GROUP BY 1")
def rel_udaf_or(s, d):
    import numpy as np
    import pandas as pd

    def fold(part: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"c_mktsegment": part["c_mktsegment"].iloc[:1], "bits": [int(np.bitwise_or.reduce(part["c_custkey"].to_numpy()))]})

    return T(s, d, "customer", "c_mktsegment", "c_custkey").groupBy("c_mktsegment").applyInPandas(fold, "c_mktsegment string, bits bigint")


for _f in ("json", "csv", "orc", "parquet"):
    rel(f"rel_roundtrip_{_f}", f"WITH {NODES}, {ROOTS} SELECT * FROM roots")(lambda s, d, f=_f: storage.roundtrip(paths.root_counts(publish(s, d)), f))
rel("rel_saved_summary", f"WITH {NODES}, {CAT} SELECT * FROM cat WHERE level = 1 AND category = 'order'")(lambda s, d: storage.read_summary(storage.save_summary(paths.subpath_counts(publish(s, d), "category"), ["category", "level"]), s).filter("level = 1 and category = 'order'"))
rel("rel_xml_roundtrip", f"WITH {NODES} SELECT doc_id, path, n FROM nodes WHERE category = 'dialog'")(lambda s, d: storage.xml_to_nodes(storage.docs_to_xml(publish(s, d, ["dialog"]))))



@rel("rel_self_join", "SELECT a.o_custkey, count(*) AS pairs FROM orders a JOIN orders b ON a.o_custkey = b.o_custkey AND a.o_orderpriority = b.o_orderpriority AND a.o_orderkey < b.o_orderkey GROUP BY 1")
def rel_self_join(s, d):
    """Pairs of one customer's orders of the same priority."""
    o = T(s, d, "orders", "o_custkey", "o_orderkey", "o_orderpriority")
    both = o.alias("a").join(o.alias("b"), F.expr("a.o_custkey = b.o_custkey and a.o_orderpriority = b.o_orderpriority and a.o_orderkey < b.o_orderkey"))
    return both.groupBy("a.o_custkey").agg(F.count(F.lit(1)).alias("pairs"))


@rel("rel_partition_pruned", "SELECT o_orderpriority, count(*) AS n FROM orders WHERE o_orderstatus = 'F' GROUP BY 1")
def rel_partition_pruned(s, d):
    """Orders written by status; the filter reads one of the folders."""
    place = storage.save_summary(T(s, d, "orders", "o_orderkey", "o_orderstatus", "o_orderpriority"), ["o_orderstatus"])
    return storage.read_summary(place, s).filter("o_orderstatus = 'F'").groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


@rel("html_nodes_udtf")
def html_nodes_udtf(s, d):
    """Tags of each page with their number, by a table function over the standard library's parser."""
    from collections import Counter
    from html.parser import HTMLParser

    @F.udtf(returnType="tag string, n bigint")
    class Tags:
        def eval(self, html: str):
            seen: Counter = Counter()
            reader = HTMLParser()
            reader.handle_starttag = lambda tag, _: seen.update([tag])
            reader.handle_startendtag = lambda tag, _: seen.update([tag])
            reader.feed(html or "")
            yield from sorted(seen.items())

    pages = T(s, d, "pages", "page_id", "html")
    return pages.lateralJoin(Tags(F.col("html").outer())).select("page_id", "tag", "n")


rel("stream_path_rate_batch", "SELECT date_trunc('day', ts) AS day, event_type, count(*) AS n FROM events GROUP BY ALL")(lambda s, d: streams.path_rate(T(s, d, "events")).select(F.col("window.start").alias("day"), "event_type", "n"))
rel("stream_sessions_batch", "WITH g AS (SELECT user_id, ts, CASE WHEN lag(ts) OVER w IS NULL OR ts >= lag(ts) OVER w + INTERVAL 30 MINUTES THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), h AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT user_id, min(ts) AS start, count(*) AS nodes FROM h GROUP BY user_id, k")(
    lambda s, d: streams.session_docs(T(s, d, "events")).select("user_id", F.col("session_window.start").alias("start"), "nodes")
)
rel("stream_updates_batch", "SELECT user_id, event_id AS version, event_type FROM (SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY event_id DESC) AS r FROM events) WHERE r = 1")(lambda s, d: streams.latest_versions(T(s, d, "events").select("user_id", F.col("event_id").alias("version"), "event_type")))
