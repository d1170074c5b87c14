"""The experiments on the given tables. Collections are of the size the experiments state; the loops run over parameter grids."""

from __future__ import annotations

from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.hashing import md5_word, python_positions
from ..operators import local_relax, metrics, paths, summaries, topk, units
from ..operators.shapes import Shapes
from ..operators.updates import update_bytes
from ..sources.corpus import publish, publish_chosen, publish_documents, quota_corpus, quota_documents, quota_ids
from ..sources.storage import stored
from .workload import DEFAULTS, alter, as_queries, draw_zipf

SYSTEMS = (("pct", "random"), ("lhf", "random"), ("pct", "clustered"), ("lhf", "clustered"))


def _union(frames: list[DataFrame]) -> DataFrame:
    """Measures of each setting, a row or two, taken four settings at a time: one plan for all of a grid would not end planning."""
    with ThreadPoolExecutor(4) as pool:
        rows = [r for got in pool.map(DataFrame.collect, frames) for r in got]
    return frames[0].sparkSession.createDataFrame(rows, frames[0].schema)


def _settled(frame: DataFrame) -> DataFrame:
    """The rows as a table of its own. For what is of an experiment's size (250 documents, 1000 queries): plans over it do not carry how it came about, which costs
    more to plan again for each of many settings than to run."""
    return frame.sparkSession.createDataFrame(frame.toArrow(), frame.schema).cache()


class Collection:
    """Documents of an experiment with their subpaths, per-document summaries and queries."""

    def __init__(self, spark: SparkSession, sf_dir: str, total: int = DEFAULTS.documents, queries: int = DEFAULTS.queries, altered: bool = True, nodes: DataFrame | None = None):
        """nodes: those of the collection's documents, if they are known."""
        self.spark, self.all_nodes = spark, publish(spark, sf_dir) if nodes is None else nodes
        self.nodes = (quota_corpus(self.all_nodes, total) if nodes is None else nodes).withColumn("owner", F.concat_ws(":", "category", "doc_id"))
        self.nodes = _settled(self.nodes)
        self.subpaths = _settled(paths.subpath_counts(self.nodes))
        self.drawn = _settled(draw_zipf(self.subpaths.filter("level > 0"), queries))
        self.queries = _settled(alter(self.drawn).select("qid", "expr") if altered else as_queries(self.drawn))
        self.by_doc = _settled(paths.subpath_counts(self.nodes, "owner"))
        self.summary = tuple(_settled(x) for x in summaries.build(self.by_doc))

    @classmethod
    def of_sizes(cls, spark: SparkSession, sf_dir: str, totals, queries: int = DEFAULTS.queries) -> Iterator[Collection]:
        """A collection of each size, one held at a time. Which documents they hold is settled first, by the keys, and what any of them holds is published once for all."""
        chosen = quota_ids(spark, sf_dir, totals)
        nodes = _settled(publish_chosen(spark, sf_dir, set().union(*chosen)))
        for total, ids in zip(totals, chosen):
            own = spark.createDataFrame(sorted(ids), "category string, doc_id bigint")
            c = cls(spark, sf_dir, total, queries, nodes=nodes.join(F.broadcast(own), ["category", "doc_id"], "left_semi"))
            yield c
            for t in (c.nodes, c.subpaths, c.drawn, c.queries, c.by_doc, *c.summary):
                t.unpersist()
        nodes.unpersist()

    def seeds(self, n: int) -> list[str]:
        """Unit i is opened by a document of category i mod 8."""
        rows = self.nodes.select("category", "doc_id", "owner").distinct().orderBy("doc_id").collect()
        by: dict[str, list[str]] = {}
        for r in rows:
            by.setdefault(r["category"], []).append(r["owner"])
        names = sorted(by)
        return [by[names[i % len(names)]][i // len(names)] for i in range(n)]

    def place(self, index: str, part: str, n: int) -> DataFrame:
        """(owner, unit_id)."""
        docs = self.nodes.select("owner", "category", "doc_id").distinct()
        if part == "random":
            return docs.join(units.assign_random(self.nodes, n), ["category", "doc_id"]).select("owner", "unit_id")
        if part == "category":
            return docs.join(units.assign_by_category(self.nodes, n), ["category", "doc_id"]).select("owner", "unit_id")
        if index == "lhf":
            placed, _ = units.cluster_sequential(units.gather(*self.summary), self.seeds(n))
        else:
            table: dict[str, dict] = {}
            for r in self.by_doc.collect():
                table.setdefault(r["owner"], {})[r["path"]] = r["freq"]
            placed, held = {}, []
            for s in self.seeds(n):
                placed[s] = len(held)
                held.append(dict(table[s]))
            for o in sorted(table):
                if o not in placed:
                    u = max(range(n), key=lambda i: (sum(held[i].get(p, 0) for p in table[o]), -i))
                    placed[o] = u
                    for p, f in table[o].items():
                        held[u][p] = held[u].get(p, 0) + f
        return self.spark.createDataFrame(sorted(placed.items()), "owner string, unit_id int")

    def run(self, index: str, part: str, n: int, k: int) -> tuple[DataFrame, DataFrame]:
        """(partials, what is left after elimination)."""
        held = self.nodes.join(F.broadcast(self.place(index, part, n)), "owner").drop("owner")
        options = {}
        if index == "lhf":
            options["summary"] = summaries.build(paths.subpath_counts(held.withColumn("owner", F.col("unit_id")), "owner"))
        # equal queries have equal lists: the first of them stands for all
        asked = _settled(self.queries.groupBy("expr").agg(F.min("qid").alias("qid")))
        partials = topk.local_lists(asked, held, k, **options)
        return partials, topk.eliminate(partials, k)

    def degrees(self, grid, systems=SYSTEMS, ks=(DEFAULTS.k,)) -> DataFrame:
        """(units, index, part, k, degree), the mean over all queries. A query is relaxed once for all settings, whose units are columns of one table: its lattice and its matches with root
        paths are the same in each. Equal queries are answered once and weigh as often as they were drawn."""
        by = ["index", "part", "units", "unit_id"]
        placed = [self.place(i, p, n).select("owner", "unit_id", F.lit(i).alias("index"), F.lit(p).alias("part"), F.lit(n).alias("units")) for n in grid for i, p in systems]
        rows = [tuple(r) for f in placed for r in f.collect()]
        held = _settled(self.nodes.join(F.broadcast(self.spark.createDataFrame(rows, placed[0].schema)), "owner").groupBy(*by, "path").agg(F.sum("n").alias("freq")))
        asked = _settled(self.queries.groupBy("expr").agg(F.count(F.lit(1)).alias("weight"), F.min("qid").alias("qid")))
        filters: list = []
        if any(i == "lhf" for i, _ in systems):
            counts = paths.subpath_counts(held.filter("index = 'lhf'").select(F.struct(*by).alias("owner"), "path", F.col("freq").alias("n")), "owner")
            filters = [[(tuple(o), *x) for o, *x in t.collect()] for t in summaries.build(counts)]
            filters[0] = [c[:-1] for c in filters[0] if c[-1] > 0]
        tables = local_relax.Tables([(tuple(r[:4]), *r[4:]) for r in held.collect()], *filters)
        dropped = local_relax.degrees(asked, tables, tuple(ks))
        total = self.queries.count()
        mean = F.sum(F.col("dropped") * F.col("weight")) / (F.col("units") * F.col("k") * F.lit(total))
        return dropped.join(F.broadcast(asked.select("qid", "weight")), "qid").groupBy("units", "index", "part", "k").agg(F.round(mean, 4).alias("degree"))


def accuracy(spark: SparkSession, sf_dir: str, sizes=(0.25, 0.5, 1.0, 2.0, 5.0, 10.0, 20.0, 40.0, 80.0, 160.0)) -> DataFrame:
    """False positives and estimation error by size and structure, unaltered queries; negatives are paths of documents outside the collection.
    The published sizes are 5 KB and more; the collections here have few hundred paths, which collide in smaller filters only, so smaller sizes come before them. lvf is the filter by length without a
    histogram: its errors are not defined."""
    c = Collection(spark, sf_dir, altered=False)
    whole = c.subpaths.withColumn("owner", F.lit(0)).cache()
    exact = c.drawn.join(whole, "path").select("qid", "freq")
    outside = paths.subpath_counts(c.all_nodes).filter("level > 0").join(whole.select("path"), "path", "left_anti").select("path")
    foreign = whole.filter("level = 2").select(F.concat("path", F.lit("/no_such_tag")).alias("path"))
    negatives = outside.unionByName(foreign).select(F.col("path").alias("qid"), F.concat(F.lit("//"), "path").alias("expr")).cache()
    out = []
    for kb in sizes:
        # levels without buckets: one filter for each length takes the whole budget
        plain = summaries.bits_for_budget(int(kb * 1024), "fhf", buckets=3)
        hit = summaries.matches_level_filter(negatives, summaries.level_filter(whole, m=plain), m=plain)
        none = F.lit(None).cast("double")
        out.append(metrics.false_positive_ratio(negatives, hit).select(F.lit(kb).alias("size_kb"), F.lit("lvf").alias("structure"), "fpr", none.alias("mae"), none.alias("q_error")))
        for kind in ("fhf", "lhf", "blf"):
            m = summaries.bits_for_budget(int(kb * 1024), kind)
            s = tuple(_settled(t) for t in summaries.build(whole, kind, m=m))
            fpr = metrics.false_positive_ratio(negatives, summaries.estimate(negatives, s, kind, m=m))
            err = metrics.estimation_error(c.queries, exact, summaries.estimate(c.queries, s, kind, m=m))
            out.append(fpr.crossJoin(err).select(F.lit(kb).alias("size_kb"), F.lit(kind).alias("structure"), "fpr", "mae", "q_error"))
    return _union(out)


def pruning_by_units(spark: SparkSession, sf_dir: str, grid=(4, 8, 12, 16, 20, 24), systems=SYSTEMS, queries: int = DEFAULTS.queries) -> DataFrame:
    """(units, index, part, degree)."""
    return Collection(spark, sf_dir, queries=queries).degrees(grid, systems).drop("k")


def pruning_by_k(spark: SparkSession, sf_dir: str, grid=(10, 20, 30, 40, 50), systems=SYSTEMS, queries: int = DEFAULTS.queries) -> DataFrame:
    """E5: (k, index, part, degree, answers, enough): beside the degree the mean number of exact answers of a query, and the share of queries that have k of them, which is what the fall with k hangs on.
    Relaxation for the largest k holds that for the others, which are cut from it."""
    c = Collection(spark, sf_dir, queries=queries)
    exact = c.queries.join(paths.exact_matches(c.queries, paths.root_counts(c.nodes)), "qid", "left").select(F.coalesce("freq", F.lit(0)).alias("freq"))
    true = exact.withColumn("k", F.explode(F.lit(list(grid)))).groupBy("k").agg(F.round(F.avg("freq"), 4).alias("answers"), F.round(F.avg((F.col("freq") >= F.col("k")).cast("int")), 4).alias("enough"))
    return c.degrees((DEFAULTS.units,), systems, grid).drop("units").join(true, "k")


def pruning_by_docs(spark: SparkSession, sf_dir: str, grid=(250, 500, 1000), systems=SYSTEMS, queries: int = DEFAULTS.queries) -> DataFrame:
    """(docs, index, part, degree)."""
    rows = []
    for c, docs in zip(Collection.of_sizes(spark, sf_dir, grid, queries), grid):
        found = c.degrees((DEFAULTS.units,), systems).select(F.lit(docs).alias("docs"), "index", "part", "degree")
        rows += found.collect()
    return spark.createDataFrame(rows, found.schema)


def filter_bytes(subpaths: DataFrame) -> DataFrame:
    """(owner, bytes) of levelled filters: a level has a bucket for each of its distinct frequencies, up to BUCKETS."""
    buckets = subpaths.groupBy("owner", "level").agg(F.least(F.count_distinct("freq"), F.lit(summaries.BUCKETS)).alias("buckets"))
    return buckets.groupBy("owner").agg((F.sum("buckets") * (summaries.BITS // 8 + 8)).alias("bytes"))


def construction_cost(spark: SparkSession, sf_dir: str, grid=(4, 8, 12, 16, 20, 24)) -> DataFrame:
    """Bytes to build the clustered index from filters and from path tables, over all documents."""
    s = Shapes(publish_documents(spark, sf_dir))
    many = s.shapes.select(F.col("shape").alias("owner"), "docs")
    by_shape = stored(paths.subpath_counts(s.nodes(), "owner"), "subpaths")
    size = {"lhf": filter_bytes(by_shape), "pct": metrics.path_table_bytes(by_shape)}
    total = [t.join(many, "owner").agg(F.sum(F.col("bytes") * F.col("docs")).alias("b"), F.sum("docs").alias("n")).withColumn("index", F.lit(i)) for i, t in size.items()]
    by_grid = total[0].unionByName(total[1]).withColumn("units", F.explode(F.lit(list(grid))))
    return by_grid.select("units", "index", (F.col("b") * F.col("units") + F.col("n") * 8 * F.col("units")).alias("bytes"))


def construction_by_docs(spark: SparkSession, sf_dir: str, grid=(250, 500, 1000), units_: int = DEFAULTS.units) -> DataFrame:
    """E4 by documents: (docs, index, bytes) at a fixed number of units, over collections of the lowest ids."""
    s, out = Shapes(publish_documents(spark, sf_dir)), []
    for docs in grid:
        chosen = _settled(quota_documents(s.docs, docs).select(F.concat_ws(":", "category", "doc_id").alias("owner"), "shape"))
        nodes = s.shapes.select("shape", "classes").join(F.broadcast(chosen), "shape").select("owner", F.inline("classes"))
        held = _settled(paths.subpath_counts(nodes, "owner"))
        out += [metrics.construction_bytes(t, units_).select(F.lit(docs).alias("docs"), F.lit(i).alias("index"), "bytes") for i, t in (("lhf", filter_bytes(held)), ("pct", metrics.path_table_bytes(held)))]
    return _union(out)


def incremental_overlap(spark: SparkSession, sf_dir: str, queries: int = DEFAULTS.queries) -> DataFrame:
    """(first, share): how much of the first unit's list is in the global list, clustered filters. first: the best unit, or the home unit, a random one that got the query."""
    c = Collection(spark, sf_dir, queries=queries)
    partials, left = c.run("lhf", "clustered", DEFAULTS.units, DEFAULTS.k)
    partials = stored(partials, "partials")
    final = stored(topk.final_topk(left), "final")
    weight = c.queries.groupBy("expr").agg(F.count(F.lit(1)).alias("weight"), F.min("qid").alias("qid")).select("qid", "weight")
    home = c.queries.select("qid", F.pmod(md5_word(F.concat(F.lit("home:"), "qid")), F.lit(DEFAULTS.units)).cast("int").alias("unit_id"))
    mean = F.round(F.sum(F.col("share") * F.col("weight")) / F.sum("weight"), 4).alias("share")
    each = [topk.incremental_overlap(partials, final, home=h).join(weight, "qid").agg(mean).select(F.lit(name).alias("first"), "share") for name, h in (("best", None), ("home", home))]
    return _union(each)


def update_accuracy(spark: SparkSession, sf_dir: str, kind: str = "unrelated", steps=(0, 20, 40, 60, 80, 100), m: int = summaries.BITS) -> DataFrame:
    """A central summary maintained over updates; false positives, error, and divergence from a rebuilt one."""
    nodes = publish(spark, sf_dir).withColumn("owner", F.concat_ws(":", "category", "doc_id"))
    if kind == "unrelated":
        inside = quota_corpus(nodes).cache()
        old = ("account", "vendor", "order", "product")
        fresh = nodes.filter("category = 'webaddr'")
    else:
        nodes = nodes.filter("category = 'product'")
        inside, old, fresh = quota_corpus(nodes, DEFAULTS.documents).cache(), ("product",), nodes
    have = inside.select("owner").distinct()
    gone = [r["owner"] for r in inside.filter(F.col("category").isin(*old)).select("doc_id", "owner").distinct().orderBy("doc_id", "owner").limit(max(steps)).collect()]
    come = [r["owner"] for r in fresh.join(have, "owner", "left_anti").select("doc_id", "owner").distinct().orderBy("doc_id", "owner").limit(len(gone)).collect()]
    by_doc = _settled(paths.subpath_counts(nodes.filter(F.col("owner").isin(*come)).unionByName(inside), "owner"))
    present = {r["owner"] for r in have.collect()}
    # the index is built on the collection, its counters by document, so that a document can go again
    whole = _settled(by_doc.filter(F.col("owner").isin(*present)).groupBy("level", "path").agg(F.sum("freq").alias("freq")).withColumn("owner", F.lit(0)))
    bucket = {(r["level"], r["path"]): r["bucket"] for r in summaries.assign_buckets(whole).collect()}
    central = units.Summary(value={(r["level"], r["bucket"]): r["value"] for r in summaries.build(whole, m=m)[1].collect()})
    first: dict[str, units.Summary] = {}
    for r in by_doc.filter(F.col("owner").isin(*present)).collect():
        cells = first.setdefault(r["owner"], units.Summary()).counters.setdefault((r["level"], bucket[r["level"], r["path"]]), {})
        for p in python_positions(r["path"], m, summaries.HASHES):
            cells[p] = cells.get(p, 0) + 1
    for doc in first.values():
        central.absorb(doc, {k: k[1] for k in doc.counters})
    docs = units.gather(*(_settled(t) for t in summaries.build(by_doc, m=m)))
    out = []
    for u in range(max(steps) + 1):
        if u and u <= min(len(gone), len(come)):
            o, n = gone[u - 1], come[u - 1]
            central.subtract(first[o], {})
            central.absorb(docs[n], central.bucket_map(docs[n]))
            present = present - {o} | {n}
        if u in steps:
            now = _settled(by_doc.filter(F.col("owner").isin(*present)).groupBy("level", "path").agg(F.sum("freq").alias("freq")))
            cells = spark.createDataFrame([(0, lv, b, p, c) for (lv, b), x in central.counters.items() for p, c in x.items() if c > 0], "owner int, level int, bucket int, pos int, cnt bigint")
            vals = spark.createDataFrame([(0, lv, b, float(v), 0) for (lv, b), v in central.value.items()], "owner int, level int, bucket int, value double, n_paths bigint")
            drawn = _settled(draw_zipf(now.filter("level > 0")).join(now, "path").groupBy("path").agg(F.count(F.lit(1)).alias("weight"), F.first("freq").alias("freq")))
            q = as_queries(drawn.withColumnRenamed("path", "p").select(F.col("p").alias("qid"), F.col("p").alias("path")))
            neg = now.filter("level > 0").select(F.concat(F.lit("x"), "path").alias("qid"), F.concat(F.lit("//"), "path", F.lit("/no_such_tag")).alias("expr"))
            mean = lambda s: drawn.join(summaries.estimate(q, s, m=m).select(F.col("qid").alias("path"), "est"), "path", "left").fillna({"est": 0.0}).agg(F.round(F.sum(F.abs(F.col("freq") - F.col("est")) * F.col("weight")) / F.sum("weight"), 6).alias("mae"))  # noqa: E731, B023
            rebuilt = mean(summaries.build(now.withColumn("owner", F.lit(0)), m=m)).select(F.col("mae").alias("mae_rebuilt"))
            fpr = metrics.false_positive_ratio(neg, summaries.estimate(neg, (cells, vals), m=m))
            out.append(fpr.crossJoin(mean((cells, vals))).crossJoin(rebuilt).select(F.lit(u).alias("updates"), "fpr", "mae", "mae_rebuilt"))
    return _union(out)


def rebuild_decision(spark: SparkSession, sf_dir: str, steps=(0, 50, 100), k: int = DEFAULTS.k) -> DataFrame:
    """(updates, divergence, rebuild): the unit's lists driven by a summary that was maintained over updates against those driven by a rebuilt one, on the asked relaxations of one category.
    The category's documents go one by one and those of another come; bucket values stay as they were."""
    nodes = publish(spark, sf_dir, ("order", "product"))
    docs = _settled(quota_corpus(nodes, 2 * max(steps)).withColumn("n", F.col("n")))
    rank = docs.select("category", "doc_id").distinct().withColumn("r", F.row_number().over(Window.partitionBy("category").orderBy("doc_id")))
    ranked = _settled(docs.join(rank, ["category", "doc_id"]))
    before = ranked.filter("category = 'order'")
    old = summaries.assign_buckets(paths.subpath_counts(before).withColumn("owner", F.lit(0)))
    stale = _settled(old.groupBy("level", "bucket").agg(F.avg("freq").alias("value"), F.min("freq").alias("low"), F.max("freq").alias("high")))
    asked = _settled(alter(draw_zipf(paths.subpath_counts(ranked).filter("level > 0"), 100)).groupBy("expr").agg(F.min("qid").alias("qid")))
    out = []
    for u in steps:
        now = _settled(ranked.filter(F.expr(f"(category = 'order' and r > {u}) or (category = 'product' and r <= {u})")).drop("r").withColumn("unit_id", F.lit(0)))
        sub = _settled(paths.subpath_counts(now).withColumn("owner", F.lit(0)))
        rebuilt = summaries.build(sub)
        # a path goes to the old bucket whose value is nearest; values are those of before
        near = sub.join(stale.select("level", "bucket", "value"), "level").groupBy("owner", "level", "path", "freq").agg(F.min(F.struct(F.abs(F.col("freq") - F.col("value")).alias("d"), "bucket", "value")).alias("x"))
        kept = near.select("owner", "level", "path", "freq", F.col("x.bucket").alias("bucket"))
        maintained = summaries.cells(kept), stale.select(F.lit(0).alias("owner"), "level", "bucket", "value").join(kept.groupBy("level", "bucket").agg(F.count(F.lit(1)).alias("n_paths")), ["level", "bucket"]).select("owner", "level", "bucket", "value", "n_paths")
        a, b = (stored(topk.final_topk(topk.local_lists(asked, now, k, summary=s), k), "lists") for s in (maintained, rebuilt))
        out.append(topk.list_divergence(a, b, k).agg(F.round(F.avg("divergence"), 6).alias("divergence")).select(F.lit(u).alias("updates"), "divergence", (F.col("divergence") > topk.MOST_DIVERGENCE).alias("rebuild")))
    return _union(out)


def ideal_pruning(spark: SparkSession, sf_dir: str, k: int = DEFAULTS.k) -> DataFrame:
    """All categories in four units, by category and round-robin; plain queries that documents of one category alone answer, with so many exact answers that each random unit has k."""
    nodes = stored(publish(spark, sf_dir), "nodes")
    sub = paths.subpath_counts(nodes, "category").filter("level = 1").groupBy("path").agg(F.count(F.lit(1)).alias("categories"), F.sum("freq").alias("freq")).filter(f"categories = 1 and freq > {50 * k}")
    q = stored(sub.select(F.col("path").alias("qid"), F.concat(F.lit("//"), "path").alias("expr")), "queries")
    out = []
    for part, place in (("category", units.assign_by_category(nodes, 4)), ("random", units.assign_random(nodes, 4))):
        held = stored(nodes.join(place, ["category", "doc_id"]), "held")
        partials = stored(topk.local_lists(q, held, k, first=topk.first_entries(held, k)), "partials")
        deg = topk.pruning_degree(partials, topk.eliminate(partials, k), 4, k)
        out.append(deg.agg(F.round(F.avg("degree"), 4).alias("degree"), F.round(F.max("degree"), 4).alias("best")).select(F.lit(part).alias("part"), "degree", "best"))
    return _union(out)


def retrieval_cost(spark: SparkSession, sf_dir: str, queries: int = DEFAULTS.queries) -> DataFrame:
    """(strategy, messages, bytes) of each strategy, averaged over altered queries on all documents; a query is sent as its text, a score as 8 bytes, an answer as its path, id and distance (12 bytes)."""
    nodes = stored(publish(spark, sf_dir), "nodes")
    roots = stored(paths.root_counts(nodes, "category"), "roots")
    sub = paths.subpath_counts(roots.select("path", F.col("freq").alias("n")))
    drawn = stored(alter(draw_zipf(sub.filter("level > 0"), queries)).select("qid", "expr"), "queries")
    q = stored(drawn.groupBy("expr").agg(F.count(F.lit(1)).alias("weight"), F.min("qid").alias("qid")), "asked")
    n, p, k = DEFAULTS.units, DEFAULTS.peers, DEFAULTS.k
    blind = topk.broadcast_relax_cost(q, roots.groupBy("path").agg(F.sum("freq").alias("freq")), p, k, in_tasks=True).select("qid", "messages", F.lit(0).alias("answers"))
    by_unit = nodes.join(F.broadcast(units.category_units(roots)), "category")
    partials = stored(topk.local_lists(q, by_unit, k, first=topk.first_entries(by_unit, k)), "partials")
    costs = topk.retrieval_cost(partials, topk.eliminate(partials, k), n).select("qid", (F.col("forwards") + F.col("scores") + F.lit(n)).alias("messages"), F.col("shipped").alias("answers"))
    flat = lambda x: q.select("qid", F.lit(x).alias("messages"), F.lit(k).alias("answers"))
    size = F.col("messages") * (F.octet_length("expr") + 8) + F.col("answers") * (F.octet_length("expr") + 12)
    mean = lambda x: F.round(F.sum(x * F.col("weight")) / F.sum("weight"), 4)
    each = (("central", flat(2)), ("peers", flat(2 * p)), ("blind", blind), ("units", costs))
    return _union([f.join(q, "qid").agg(mean(F.col("messages")).alias("messages"), mean(size).alias("bytes")).select(F.lit(name).alias("strategy"), "messages", "bytes") for name, f in each])


def bootstraps(spark: SparkSession, sf_dir: str, thetas=(0.05, 0.5, 5.0, 50.0)) -> DataFrame:
    """Units and purity by threshold, and by K-means."""
    c = Collection(spark, sf_dir)
    docs, rows = units.gather(*c.summary), []

    def audit(name, placed):
        count: dict = {}
        for o, u in placed.items():
            count.setdefault(u, {}).setdefault(o.split(":")[0], []).append(o)
        rows.append((name, len(count), round(sum(max(map(len, x.values())) for x in count.values()) / len(placed), 4)))

    for t in thetas:
        audit(f"threshold {t}", units.bootstrap_threshold(docs, t))
    audit("tuned threshold", units.tune_threshold(docs, max(thetas))[1])
    audit("seeded", units.cluster_sequential(docs, c.seeds(8))[0])
    for eps in (0.0, 2.0):
        audit(f"k-means eps {eps}", {r["owner"]: r["unit_id"] for r in units.bootstrap_kmeans(*c.summary, eps=eps).collect()})
    return spark.createDataFrame(rows, "method string, units int, purity double")


def kmeans_control(spark: SparkSession, sf_dir: str, clusters: int = 10) -> DataFrame:
    """K-means on the given embeddings against their labels."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    data = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("label", array_to_vector(F.col("embedding").cast("array<double>")).alias("features"))
    found = KMeans(k=clusters, seed=1, maxIter=20).fit(data).transform(data).groupBy("prediction", "label").count()
    return found.groupBy("prediction").agg(F.max("count").alias("top"), F.sum("count").alias("rows")).agg(F.count(F.lit(1)).alias("clusters"), F.round(F.sum("top") / F.sum("rows"), 4).alias("purity"))


def update_message(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(owner, bytes) of an update message for a document of each category."""
    nodes = publish(spark, sf_dir)
    by = paths.subpath_counts(nodes.withColumn("owner", F.col("category")), "owner")
    sizes = summaries.summary_bytes(summaries.values(summaries.assign_buckets(by)))
    return sizes.select("owner", (F.col("bytes") * 2 + F.lit(update_bytes(0))).alias("bytes"))
