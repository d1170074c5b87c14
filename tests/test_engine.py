"""The path-query engine against fixtures, plain references, stated properties and SQL."""

import itertools
import random
import re

import numpy as np
import pytest
from conftest import SF, duck, same_rows
from pyspark.sql import Window
from pyspark.sql import functions as F

from treepath.functions import hashing
from treepath.functions import steps as S
from treepath.operators import local_relax, paths, relax, summaries, topk, units, updates
from treepath.plans import catalog, experiments, relational, variants, workload
from treepath.sources.corpus import CATEGORIES, Leaf, Raw, html_nodes, publish, publish_documents, quota_corpus
from treepath.streaming import streams

D = SF["0.001"]


@pytest.fixture(scope="module")
def nodes(spark):
    return publish(spark, D).persist()


@pytest.fixture(scope="module")
def roots(nodes):
    return paths.root_counts(nodes).persist()


@pytest.mark.parametrize("name", sorted(catalog.SQL | variants.SQL | relational.SQL))
def test_sql(spark, name):
    same_rows((catalog.QUERIES | variants.QUERIES | relational.QUERIES)[name](spark, D), duck(D), (catalog.SQL | variants.SQL | relational.SQL)[name])
    spark.catalog.clearCache()


def test_corpus_sizes(nodes):
    got = {r[0]: tuple(r[1:]) for r in nodes.groupBy("category").agg(F.count_distinct("doc_id"), F.sum("n"), F.count_distinct("path")).collect()}
    assert got == {"account": (150, 5400, 59), "vendor": (10, 18040, 27), "order": (1500, 25500, 21), "product": (200, 18800, 143), "activity": (15, 2120, 78), "dialog": (20, 194, 5), "article": (200, 3290, 34), "webaddr": (50, 288, 103)}


def test_exact_counts(spark, roots):
    want = {"//order/line/a/f": 977, "//line/a/f": 1954, "//order/line/*/f": 3010, "//order//f": 3503, "//line/r": 3936, "//place/asia": 27, "//place/*/nation_12": 5, "//vendor//r": 1968, "//vendor/*/r": 1968, "//*/line/r": 3936}
    q = spark.createDataFrame([(e, e) for e in [*want, "//vendor/line"]], "qid string, expr string")
    assert {r["qid"]: r["freq"] for r in paths.exact_matches(q, roots).collect()} == want


def test_html_trees(spark):
    pages = spark.createDataFrame([(1, "<html><body><p>a<br>b</p><ul><li>x</li><li>y</ul><script type=\"module\">var t='</p>';</script></body></html>"), (2, None), (3, "no tags")], "page_id bigint, html string")
    assert {(r["path"], r["n"]) for r in html_nodes(pages).collect()} == {("html", 1), ("html/body", 1), ("html/body/p", 1), ("html/body/p/br", 1), ("html/body/ul", 1), ("html/body/ul/li", 2), ("html/body/script", 1)}


def test_hash_positions(spark):
    row = spark.range(1).select(hashing.md5_word(F.lit("line/a/f")).alias("a"), hashing.md5_word(F.lit("line/a/f"), 1).alias("c"), hashing.positions(F.lit("line/a/f"), 1024, 4).alias("p")).first()
    assert (row["a"], row["c"], row["p"]) == (1441133795, 111537246, [227, 321, 415, 509])


def test_distances(spark):
    rng = random.Random(4)
    pairs = [(["a", "*", "b"], ["a", "c", "b"]), (["a", "b"], ["a", "b", "c"])] + [([rng.choice("abc*") for _ in range(rng.randint(1, 5))], [rng.choice("abc*") for _ in range(rng.randint(1, 5))]) for _ in range(60)]
    a, b = F.col("a"), F.col("b")
    got = spark.createDataFrame(pairs, "a array<string>, b array<string>").select("a", "b", S.step_mismatches(a, b).alias("m"), S.step_distance(a, b).alias("d"), S.alignment_distance(a, b).alias("e"), S.step_mismatches(a, b, True).alias("s")).collect()
    assert (got[0]["m"], round(got[0]["d"], 9)) == (1, round(1 / 3, 9)) and got[1]["m"] == 1
    for r in got:
        x, y = r["a"], r["b"]
        z = list(itertools.zip_longest(x, y, fillvalue="*"))
        assert r["m"] == sum(p != q for p, q in z) and r["s"] == sum(p != q or p == "*" for p, q in z)
        t = list(range(len(y) + 1))
        for i, p in enumerate(x, 1):
            t = [i] + list(itertools.accumulate(range(1, len(y) + 1), lambda new, j: min(new + 1, t[j] + 1, t[j - 1] + (y[j - 1] != p)), initial=i))[1:]
        assert r["e"] == t[-1], (x, y)


def test_first_relaxation(spark, roots):
    q = spark.createDataFrame([(1, "//vendor/line/r")], "qid int, expr string")
    ones = {r["expr"] for r in relax.expand(q.select("qid", S.parse(F.col("expr")).alias("steps"))).collect()}
    assert ones == {"//vendor/line", "//*/line/r", "//vendor/*/r", "//vendor/line/*", "//vendor//line/r", "//vendor/line//r"}
    got = relax.relax(q, roots, 20).collect()
    assert [(r["expr"], r["dist"], r["est"]) for r in got] == [("//*/line/r", 1, 3936)]


def test_level_rounds_equal_single_selections(spark, roots):
    table = {r["path"]: r["freq"] for r in roots.collect()}

    def estimate(e):
        body = re.sub("^/+", "", e).replace("//", "!").replace("*", "[^/]+").replace("!", "/(.*/)?")
        return sum(f for p, f in table.items() if re.search(f"^(.*/)?{body}$", p))

    asked = catalog.asked(spark)
    for k in (20, 3000):
        got = relax.relax(asked, roots, k).orderBy("qid", "rank").collect()
        for i, e in enumerate(catalog.ASKED, 1):
            mine = [(r["expr"], r["dist"], r["est"]) for r in got if r["qid"] == i]
            assert mine == relax.relax_reference(e, estimate, k), e


@pytest.mark.parametrize("b", [1, 2, 4])
def test_v_optimal_is_least(b):
    rng = np.random.default_rng(b)
    for _ in range(12):
        freq = np.unique(rng.integers(1, 60, rng.integers(1, 9))).astype(float)
        count = rng.integers(1, 5, len(freq)).astype(float)

        def cost(bucket):
            return sum((count[bucket == x] * (freq[bucket == x] - np.average(freq[bucket == x], weights=count[bucket == x])) ** 2).sum() for x in set(bucket.tolist()))

        best = min(cost(np.searchsorted(c, np.arange(len(freq)), side="right")) for r in range(min(b, len(freq))) for c in itertools.combinations(range(1, len(freq)), r))
        assert cost(summaries.v_optimal(freq, count, b)) == pytest.approx(best, abs=1e-9)


@pytest.mark.parametrize("kind", ["lhf", "fhf"])
def test_filters_lose_no_path(nodes, kind):
    held = paths.subpath_counts(nodes).withColumn("owner", F.lit(0))
    q = held.select(F.col("path").alias("qid"), F.concat(F.lit("//"), "path").alias("expr"))
    assert summaries.estimate(q, summaries.build(held, kind), kind).filter("est > 0").count() == q.count()


def test_large_filter_with_a_bucket_for_each_frequency_is_exact(spark):
    held = spark.createDataFrame([(0, 0, "a", 7), (0, 0, "b", 3), (0, 1, "a/b", 3), (0, 0, "c", 1)], "owner int, level int, path string, freq bigint")
    q = spark.createDataFrame([(1, "//a/b"), (2, "//a"), (3, "//c"), (4, "//a/c"), (5, "//*"), (6, "//a/*/b")], "qid int, expr string")
    got = {r["qid"]: r["est"] for r in summaries.estimate(q, summaries.build(held, m=65536), m=65536).collect()}
    assert got == {1: 3.0, 2: 7.0, 3: 1.0, 5: 11.0, 6: 3.0}


def test_insert_then_delete_restores_the_cells(nodes):
    held = paths.subpath_counts(nodes, "category").select(F.col("category").alias("cat"), F.lit("u").alias("owner"), "level", "path").withColumn("bucket", F.lit(0))
    unit, doc = summaries.cells(held.filter("cat <> 'vendor'")), summaries.cells(held.filter("cat = 'vendor'"))
    none = doc.limit(0)
    back = updates.apply_update(updates.apply_update(unit, none, doc), doc, none)
    assert sorted(map(tuple, back.collect())) == sorted(map(tuple, unit.collect()))


def test_merge_of_two_levels():
    unit, doc = units.Summary({(0, 0): {1: 1}, (0, 1): {2: 1}}, {(0, 0): 40.0, (0, 1): 10.0}), units.Summary({(0, 0): {3: 1}, (0, 1): {2: 2}}, {(0, 0): 36.0, (0, 1): 4.0})
    took = unit.merge(doc)
    assert unit.value == {(0, 0): 38.0, (0, 1): 7.0} and unit.counters == {(0, 0): {1: 1, 3: 1}, (0, 1): {2: 3}}
    unit.subtract(doc, took)
    assert unit.counters == {(0, 0): {1: 1, 3: 0}, (0, 1): {2: 1}}


def lists(spark, by_unit):
    rows = [(1, u, "c", 100 * u + i, "p", 1, d, i + 1) for u, ds in enumerate(by_unit) for i, d in enumerate(ds)]
    return spark.createDataFrame(rows, "qid int, unit_id int, category string, doc_id bigint, path string, n bigint, dist int, cum_n bigint")


def test_elimination(spark):
    a = lists(spark, [[0, 0], [1, 1], [1, 2]])
    left = topk.eliminate(a, 2)
    assert left.count() == 2 and topk.pruning_degree(a, left, 3, 2).first()["degree"] == pytest.approx(2 / 3)
    b = lists(spark, [[0, 1], [0, 1], [0, 1]])
    assert topk.pruning_degree(b, topk.eliminate(b, 2), 3, 2).first()["degree"] == 0
    short = lists(spark, [[0], [2, 3]])
    assert topk.bounds(short, 2).first()["bound"] == 3 and topk.eliminate(short, 2).count() == 3
    assert topk.eliminate(b, 2, rounds=2).filter("dist > 0").count() == 0
    assert topk.eliminate(a, 2, bound="max").count() == 6


def test_degrees_by_counts_equal_those_of_lists(spark):
    rng, k = random.Random(5), 6
    rows = [(q, u, "c", i, "p", rng.randint(1, 4), rng.randint(0, 3)) for q in range(6) for u in range(4) for i in range(rng.randint(0, 6))]
    entries = spark.createDataFrame(rows, "qid int, unit_id int, category string, doc_id int, path string, n bigint, dist int")
    w = Window.partitionBy("qid", "unit_id").orderBy("dist", *topk.ENTRY).rowsBetween(Window.unboundedPreceding, 0)
    partials = entries.withColumn("cum_n", F.sum("n").over(w)).filter(F.col("cum_n") - F.col("n") < k)
    lists = {r["qid"]: r["dropped"] for r in topk.pruning_degree(partials, topk.eliminate(partials, k), 4, k).collect()}
    counts = {r["qid"]: r["dropped"] for r in topk.degrees_by_counts(entries.withColumn("k", F.lit(k)), "k", "k").collect()}
    assert counts == lists and any(lists.values())


def test_zipf_shares(spark):
    n, draws = 1500, 60_000
    table = spark.createDataFrame([(f"p{i:04}", 10_000 - i) for i in range(n)], "path string, freq bigint")
    got = {r["path"]: r["count"] for r in workload.draw_zipf(table, draws).groupBy("path").count().collect()}
    harmonic = sum(1 / r for r in range(1, n + 1))
    for low, high in ((1, 2), (2, 5), (5, 20), (20, 42), (42, 200), (200, 700), (700, n + 1)):
        share, want = sum(got.get(f"p{r - 1:04}", 0) for r in range(low, high)) / draws, sum(1 / r for r in range(low, high)) / harmonic
        assert abs(share - want) < 5 * (want * (1 - want) / draws) ** 0.5, (low, high, share, want)
    assert sum(got.values()) == draws and max(int(p[1:]) for p in got) > 1400


def test_anchored_matches_are_all_matches(spark, roots):
    asked = spark.createDataFrame([(e,) for e in ("//line/r", "//*/f", "//order//f", "//*", "/account/*", "//place/*/nation_12", "//no_such_tag")], "expr string")
    every = asked.withColumn("rx", S.pattern(F.col("expr"))).join(F.broadcast(roots), F.expr("path rlike rx")).select("expr", "path", "freq")
    found = paths.match_roots(asked, roots)
    assert sorted(map(tuple, found.select("expr", "path", "freq").collect())) == sorted(map(tuple, every.collect()))


def test_ideal_partitions(spark):
    got = {r["part"]: r["degree"] for r in experiments.ideal_pruning(spark, D).collect()}
    assert got["category"] == topk.ideal_pruning_degree(4, True) == 0.75 and got["random"] == topk.ideal_pruning_degree(4, False) == 0


def test_quota(spark):
    small = quota_corpus(publish(spark, SF["0.01"]), 250).select("category", "doc_id").distinct().groupBy("category").count().collect()
    assert {r["category"]: r["count"] for r in small if r["category"] in ("dialog", "webaddr")} == {"dialog": 29, "webaddr": 29} and sum(r["count"] for r in small) == 250


def test_streams_equal_their_batch_twins(spark, tmp_path):
    events = spark.read.parquet(f"{D}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    events.repartition(3).write.parquet(str(tmp_path / "in"))
    stream = streams.open_stream(spark, str(tmp_path / "in"), events.schema)
    for name, make in (("rate", streams.path_rate), ("sessions", streams.session_docs)):
        run = make(stream).writeStream.format("memory").queryName(name).outputMode("complete" if name == "rate" else "append").option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
        run.awaitTermination()
        if name == "rate":
            assert sorted(map(str, spark.table(name).collect())) == sorted(map(str, make(events).collect()))


def test_unit_state_is_the_sum_of_changes(spark, tmp_path):
    schema = "unit_id int, level int, bucket int, pos int, change bigint"
    rows = [[(0, 1, 2, 3, 2), (0, 1, 2, 3, 1), (1, 0, 0, 5, 1)], [(0, 1, 2, 3, -1), (1, 0, 0, 5, -1)]]
    for i, part in enumerate(rows):
        spark.createDataFrame(part, schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        run = streams.unit_state(streams.open_stream(spark, str(tmp_path / "in"), spark.createDataFrame(part, schema).schema))
        seen: list = []
        started = run.writeStream.foreachBatch(lambda b, _, seen=seen: seen.extend(map(tuple, b.collect()))).outputMode("update").option("checkpointLocation", str(tmp_path / "state")).trigger(availableNow=True).start()
        started.awaitTermination()
        assert sorted(seen) == ([(0, 1, 2, 3, 3), (1, 0, 0, 5, 1)] if i == 0 else [(0, 1, 2, 3, 2), (1, 0, 0, 5, 0)])
    assert sorted(map(tuple, streams.unit_state(spark.read.parquet(str(tmp_path / "in"))).collect())) == [(0, 1, 2, 3, 2), (1, 0, 0, 5, 0)]


def test_answers_pay_their_own_gap(spark):
    roots = spark.createDataFrame([("a/b", 1), ("a/x/b", 10), ("a/x/y/b", 100)], "path string, freq bigint")
    q = spark.createDataFrame([(1, "//a/b")], "qid int, expr string")
    dist = {g: {r["path"]: r["dist"] for r in paths.match_roots(every, roots).join(every, "expr").groupBy("path").agg(F.min("dist").alias("dist")).collect()} for g in ("fixed", "per_match") for every in [relax.lattice(q.withColumn("x", F.lit(0)), gap_mode=g, deepest=4)]}
    assert dist["fixed"] == {"a/b": 0, "a/x/b": 1, "a/x/y/b": 1}
    assert dist["per_match"]["a/b"] == 0 and dist["per_match"]["a/x/b"] == 1


def test_elimination_by_settings_equals_eliminate(spark):
    rng = random.Random(3)
    rows, run = [], {}
    for u in range(3):
        for i, dist in enumerate(sorted(rng.randint(0, 3) for _ in range(12))):
            n = rng.randint(1, 4)
            run[u] = run.get(u, 0) + n
            rows.append((1, u, "c", i, "p", n, dist, run[u]))
    partials = spark.createDataFrame(rows, "qid int, unit_id int, category string, doc_id int, path string, n bigint, dist int, cum_n bigint").persist()
    got = {(r["bound"], r["rounds"]): (r["dropped"], r["entries"]) for r in topk.elimination_by_settings(partials, 9).collect()}
    for how in ("min", "max"):
        for rounds in (1, 2, 3):
            left = topk.eliminate(partials, 9, bound=how, rounds=rounds)
            assert got[how, rounds] == (topk.pruning_degree(partials, left, 3, 9).first()["dropped"], left.count())


def test_plans_have_no_cartesian_product_of_large_sides(spark, nodes):
    plan = topk.local_lists(catalog.asked(spark), nodes.withColumn("unit_id", F.lit(0)))._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan


def test_scores_by_shape_are_those_of_documents(spark, nodes):
    s = catalog.shaped(spark, D)
    assert s.docs.count() == 2145 and s.shapes.count() < 2145 and s.shapes.agg(F.sum("docs")).first()[0] == 2145
    held = paths.subpath_counts(nodes.withColumn("owner", F.concat_ws(":", "category", "doc_id")), "owner")
    unit = summaries.build(paths.subpath_counts(nodes, "category").withColumnRenamed("category", "owner"))
    want = {(r[0], r[1]): r[2] for r in units.lhf_similarity(summaries.build(held), unit).collect()}
    got = {(r["owner"], r["unit_id"]): r["score"] for r in catalog.lhf_similarity(spark, D).collect()}
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-5 for k in want)


def test_a_summary_that_stands_for_several_documents(spark):
    rows = [("a", 0, "x", 3), ("b", 0, "x", 3), ("c", 0, "y", 40)]
    build = lambda r: summaries.build(spark.createDataFrame(r, "owner string, level int, path string, freq bigint"), policy="log2")
    each = units.merge_fixed(*build(rows), spark.createDataFrame([("a", 0), ("b", 0), ("c", 0)], "owner string, unit_id int"))
    once = units.merge_fixed(*build(rows[1:]), spark.createDataFrame([("b", 0, 2), ("c", 0, 1)], "owner string, unit_id int, docs bigint"))
    for x, y in zip(each, once):
        assert sorted(map(tuple, x.collect())) == sorted(map(tuple, y.collect()))


@pytest.mark.parametrize("name", ["moves_blank_tag", "moves_drop_tail", "moves_loosen_axis", "one_step_expansion", "reachable_pairs", "rel_arrays", "rel_recursive_lattice", "rel_udtf_parse", "sequence_costs", "topology_hops"])
def test_tables_are_read(spark, name):
    plan = (catalog.QUERIES | variants.QUERIES | relational.QUERIES)[name](spark, D)._jdf.queryExecution().optimizedPlan().toString()
    assert "parquet" in plan


def test_collection_of_the_lowest_ids(spark, nodes):
    docs = nodes.select("category", "doc_id").distinct()
    w = Window.partitionBy("category").orderBy("doc_id")
    want = docs.withColumn("r", F.row_number().over(w)).filter(F.expr("r <= if(category in ('dialog', 'webaddr'), 29, 32)")).select("category", "doc_id")
    assert sorted(map(tuple, quota_corpus(nodes).select("category", "doc_id").distinct().collect())) == sorted(map(tuple, want.collect()))


def test_construction_by_docs_counts_the_summaries_of_the_collection(spark, nodes):
    held = paths.subpath_counts(quota_corpus(nodes).withColumn("owner", F.concat_ws(":", "category", "doc_id")), "owner")
    sizes = {"lhf": summaries.summary_bytes(summaries.build(held)[1]), "pct": held.groupBy("owner").agg(F.sum(F.length("path") + 8).alias("bytes"))}
    want = {i: (r["b"] * 8 + r["n"] * 64) for i, t in sizes.items() for r in t.agg(F.sum("bytes").alias("b"), F.count(F.lit(1)).alias("n")).collect()}
    got = {r["index"]: r["bytes"] for r in experiments.construction_by_docs(spark, D, grid=(250,)).collect()}
    assert got == want


def test_documents_carry_coded_leaves_and_shapes_their_classes(spark, nodes):
    """a row of a document is its leaves as a short text; classes come from that text, once for each shape, and are those of publish."""
    rows, classes = publish_documents(spark, D)
    assert rows.columns == ["category", "doc_id", "leaves"]
    want = sorted(map(tuple, nodes.select("category", "doc_id", "path", "n").collect()))
    assert sorted(map(tuple, classes(rows, "category", "doc_id").collect())) == want
    assert sorted(map(tuple, catalog.shaped(spark, D).per_document(catalog.shaped(spark, D).nodes().drop("category", "docs")).collect())) == sorted((f"{c}:{i}", p, n) for c, i, p, n in want)


def test_coded_leaves_keep_nulls_and_separators(spark):
    odd = spark.createDataFrame([(1, "a\x1f\x1db", None), (1, "a b", None), (2, "", "x\x1c"), (2, None, "é")], "doc int, v string, w string")
    leaf = Leaf(odd, "doc", ["root", Raw(F.col("v")), Raw(F.col("w"))], 2)
    got = leaf.coded(0).select("doc_id", leaf.decoded(F.split("leaf", "\x1f")).alias("t")).select("doc_id", "t.tags", "t.star")
    assert sorted(map(tuple, got.collect()), key=repr) == sorted(map(tuple, leaf.frame().collect()), key=repr)


def test_scores_make_no_row_for_a_position(spark):
    """Positions are looked up, not exploded, and only filters with a common position score."""
    docs = spark.createDataFrame([("a", 0, 0, 3.0, [1, 2, 9]), ("a", 1, 0, 2.0, [4]), ("b", 0, 0, 5.0, [7])], "owner string, level int, bucket int, value double, bits array<int>")
    cells = spark.createDataFrame([("u", 0, 0, 1, 2), ("u", 0, 1, 2, 1), ("u", 0, 1, 1, 1), ("v", 0, 0, 9, 1), ("v", 0, 0, 7, 0), ("v", 1, 0, 4, 1)], "owner string, level int, bucket int, pos int, cnt bigint")
    got = units.filter_scores(docs, cells, 16)
    assert "explode" not in got._jdf.queryExecution().optimizedPlan().toString()
    assert sorted(map(tuple, got.collect())) == [("a", "u", 3.0 * 2 / 16), ("a", "v", (3.0 + 2.0) / 16)]


def test_collections_are_published_alone(spark, tmp_path, monkeypatch):
    """the documents of the collections are found by the keys, and only they are published; a null key and a page without an address change nothing."""
    for t in "region nation customer supplier part orders lineitem events documents labels pages conversations".split():
        (tmp_path / f"{t}.parquet").symlink_to(f"{D}/{t}.parquet")
    for t, key, change in (("orders", "o_custkey", "if(o_orderkey % 7 = 0, null, o_custkey)"), ("pages", "url", "if(page_id % 3 = 0, null, url)")):
        (tmp_path / f"{t}.parquet").unlink()
        spark.read.parquet(f"{D}/{t}.parquet").withColumn(key, F.expr(change)).write.parquet(str(tmp_path / f"{t}.parquet"))
    whole = publish(spark, str(tmp_path)).persist()
    want = [sorted(map(tuple, quota_corpus(whole, n).collect())) for n in (20, 250)]
    monkeypatch.setattr(experiments, "publish", None)
    got = [sorted(map(tuple, c.nodes.select("category", "doc_id", "path", "n").collect())) for c in experiments.Collection.of_sizes(spark, str(tmp_path), (20, 250), 10)]
    assert got == want and not any(r[:2] == ("webaddr", 3) for r in got[1])


def test_relaxation_in_a_task_is_that_of_the_joins(spark):
    """the same answers are dropped as by rounds of joins over all queries, for counts and filters, several k, tags that are empty or no plain words, and wildcards alone."""
    rng, by = random.Random(11), ["index", "part", "units", "unit_id"]
    tree = ["a", "a/b", "a/b/c", "a/b/c/d", "a/x", "a/x/b", "a/x/b/c", "e", "e/b", "e/b/", "e/b//c", "e/q-r", "e/q-r/c", "e/q-r/c/d/f"]
    rows = [(i, "p", n, u, p, rng.randint(1, 9)) for i in ("pct", "lhf") for n in (2, 3) for u in range(n) for p in tree if rng.random() < 0.6]
    held = spark.createDataFrame(rows, "index string, part string, units int, unit_id int, path string, freq bigint").persist()
    texts = ["//b/c", "//a/b/c/z", "//x/b/c/d", "//no/b", "//e/b//c", "//b/", "///c", "//b///c", "//q-r/c", "//*", "/a/b", "//b/no/c/q-r"]
    asked = spark.createDataFrame(list(enumerate(texts)), "qid bigint, expr string").persist()
    counts = paths.subpath_counts(held.filter("index = 'lhf'").select(F.concat_ws(" ", *by).alias("owner"), "path", F.col("freq").alias("n")), "owner")
    summary = tuple(t.persist() for t in summaries.build(counts))
    exact, key, ks = held.filter("index = 'pct'"), F.split("owner", " "), (3, 9)

    def estimates(level):
        est = paths.match_roots(level, exact, *by).groupBy("expr", *by).agg(F.sum("freq").cast("double").alias("est"))
        guess = summaries.estimate(level.select(F.col("expr").alias("qid"), "expr").distinct(), summary)
        est = est.unionByName(guess.select(F.col("qid").alias("expr"), *(key[j].cast(held.schema[c].dataType).alias(c) for j, c in enumerate(by)), "est"))
        return level.select("qid", "expr", "dist").join(est, "expr")

    _, found = relax.explore(asked, max(ks), tuple(by), held.select(*by).distinct().count(), estimates, lists=True)
    chosen = relax.select(found, max(ks), *by).persist()
    near = chosen.join(paths.match_paths(chosen, held.select("path").distinct()), "expr").join(held, [*by, "path"]).withColumn("k", F.explode(F.lit(list(ks)))).filter("cum_est - est < k")
    near = near.groupBy("qid", "k", *by, "path").agg(F.min("dist").alias("dist"), F.first("freq").alias("n"))
    columns = ("qid", "k", "index", "part", "units", "dropped")
    want = sorted(map(tuple, topk.degrees_by_counts(near, "k", "k", "index", "part", "units").select(*columns).collect()))

    owned = [[(tuple(r["owner"].split(" ")), *r[1:]) for r in t.collect()] for t in summary]
    typed = [[((i, p, int(n), int(u)), *x) for (i, p, n, u), *x in t] for t in owned]
    tables = local_relax.Tables([(r[:4], *r[4:]) for r in rows], [c[:-1] for c in typed[0]], typed[1])
    got = sorted(map(tuple, local_relax.degrees(asked, tables, ks).select(*columns).collect()))
    assert got == want and sum(r[-1] for r in got) > 0 and {r[2] for r in got} == {"pct", "lhf"}


def test_lists_from_first_entries_are_those_of_all_nodes(spark):
    """lists, filter lists and the cost of blind sending are those of joins over all nodes, though at most k entries of a path are kept; ids that are null, negative or far apart."""
    rng, k = random.Random(3), 4
    tree = ["a", "a/b", "a/b/c", "a/b/c/d", "a/x", "a/x/b/c", "e", "e/b", "e/q-r/c"]
    ids = [None, -9, -2, 0, 1, 2, 3, 5, 8, 9, 40, 41, 42, 1 << 40]
    rows = [(u, c, i, p, rng.randint(1, 3)) for u, c in ((0, "m"), (0, "l"), (1, "n"), (2, "o")) for i in ids for p in tree if rng.random() < 0.5]
    held = spark.createDataFrame(rows, "unit_id int, category string, doc_id bigint, path string, n bigint").persist()
    texts = ["//a/b/c", "//b/c/z", "//no/b", "//e/b//c", "//q-r/c", "//*", "/a/b", "//b/no/c", "//no"]
    asked = spark.createDataFrame(list(enumerate(texts)), "qid int, expr string").persist()
    summary = tuple(t.persist() for t in variants._filters_by_unit(held))
    first = topk.first_entries(held, k)
    assert first[1].groupBy("unit_id", "path").count().agg(F.max("count")).first()[0] == k
    rows_of = lambda t: sorted(map(tuple, t.collect()), key=repr)
    for options in ({}, {"summary": summary}):
        whole, few = topk.local_lists(asked, held, k, **options), topk.local_lists(asked, held, k, first=first, **options)
        assert few.schema.simpleString() == whole.schema.simpleString() and rows_of(few) == rows_of(whole)
    counts = paths.root_counts(held)
    for most in (k, 10_000):
        assert rows_of(topk.broadcast_relax_cost(asked, counts, 50, most, in_tasks=True)) == rows_of(topk.broadcast_relax_cost(asked, counts, 50, most))


def test_ideal_partitions_hold_all_categories(spark, monkeypatch):
    """no category is left out, and the degrees are still those of the analysis."""
    held, lists = [], topk.local_lists
    monkeypatch.setattr(topk, "local_lists", lambda q, nodes, *a, **o: held.append({r[0] for r in nodes.select("category").distinct().collect()}) or lists(q, nodes, *a, **o))
    got = {r["part"]: tuple(r)[1:] for r in experiments.ideal_pruning(spark, D).collect()}
    assert held == [set(CATEGORIES)] * 2 and got == {"category": (0.75, 0.75), "random": (0, 0)}
