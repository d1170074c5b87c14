"""Documents of eight categories published from tables as node classes: (category, doc_id, path, n).

`path` is the tag sequence from the root, joined by '/', `n` how many nodes of the document have it. Only tags count;
categorical columns become tags, others are left out.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

CATEGORIES = ("account", "vendor", "order", "product", "activity", "dialog", "article", "webaddr")

SCHEMA = T.StructType([T.StructField("category", T.StringType()), T.StructField("doc_id", T.LongType()), T.StructField("path", T.StringType()), T.StructField("n", T.LongType())])


def read_table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """Only the columns asked for reach the scan."""
    table = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return table.select(*columns) if columns else table


def as_tag(value: Column) -> Column:
    return F.lower(F.regexp_replace(value, "[^A-Za-z0-9]+", "_"))


@dataclass
class Raw:
    """A value that becomes a tag by as_tag."""

    value: Column


#: Between the parts of a coded leaf; for a null part; between a leaf and its number; between leaves.
PART, NULL, TIMES, NEXT = "\x1f", "\x1e", "\x1d", "\x1c"


@dataclass
class Leaf:
    """Leaves of one template: from tag `star` (1 is the root; 0: none) on there is a node for each row, before it one for each document. tags: texts, columns and raw values, or one column of all tags."""

    rows: DataFrame
    doc: str
    tags: list | Column
    star: int = 0

    def frame(self) -> DataFrame:
        """(doc_id, tags, star)."""
        made = {str: F.lit, Raw: lambda t: as_tag(t.value)}
        tags = F.array(*(made.get(type(t), lambda t: t)(t) for t in self.tags)) if isinstance(self.tags, list) else self.tags
        return self.rows.select(F.col(self.doc).cast("bigint").alias("doc_id"), tags.alias("tags"), F.lit(self.star or 1 << 20).alias("star"))

    def coded(self, name: int) -> DataFrame:
        """(doc_id, leaf): the template's name and what varies in it as a short text. Raw values become tags when all leaves are counted; what a separator would be is no part of a tag anyway."""
        if isinstance(self.tags, list):
            bare = lambda t: F.translate(t.value.cast("string"), PART + NULL + TIMES + NEXT, "____") if isinstance(t, Raw) else t
            parts = [F.coalesce(bare(t), F.lit(NULL)) for t in self.tags if not isinstance(t, str)]
        else:
            parts = [F.array_join(self.tags, "/")]
        return self.rows.select(F.col(self.doc).cast("bigint").alias("doc_id"), F.concat_ws(PART, F.lit(str(name)), *parts).alias("leaf"))

    def decoded(self, parts: Column) -> Column:
        """(tags, star) of the parts of a coded leaf."""
        if isinstance(self.tags, list):
            tags, k = [], 0
            for t in self.tags:
                k += not isinstance(t, str)
                part = F.nullif(F.get(parts, F.lit(k)), F.lit(NULL))
                tags.append(F.lit(t) if isinstance(t, str) else as_tag(part) if isinstance(t, Raw) else part)
            tags = F.array(*tags)
        else:
            tags = F.split(F.get(parts, F.lit(1)), "/")
        return F.struct(tags.alias("tags"), F.lit(self.star or 1 << 20).alias("star"))


def _leaf(rows: DataFrame, doc: str, *tags: Column | Raw | str, star: int = 0) -> Leaf:
    return Leaf(rows, doc, list(tags), star)


def _leaves(table, category: str) -> list[Leaf]:
    """Leaves of a category; table(name, columns...) reads."""
    tag = lambda c: Raw(F.col(c))

    def place(rows: DataFrame, key: str, root: str) -> Leaf:
        nations = table("nation", "n_nationkey", "n_name", "n_regionkey").join(F.broadcast(table("region", "r_regionkey", "r_name")), F.col("n_regionkey") == F.col("r_regionkey"))
        prefix = key.split("_")[0]
        return _leaf(rows.join(F.broadcast(nations), F.col(f"{prefix}_nationkey") == F.col("n_nationkey")), key, root, "place", tag("r_name"), tag("n_name"))

    if category == "account":
        customers = table("customer", "c_custkey", "c_nationkey", "c_mktsegment")
        return [place(customers, "c_custkey", "account"), _leaf(customers, "c_custkey", "account", "segment", tag("c_mktsegment")), _leaf(table("orders", "o_custkey", "o_orderpriority", "o_orderstatus"), "o_custkey", "account", "purchase", tag("o_orderpriority"), tag("o_orderstatus"), star=2)]
    if category == "vendor":
        return [place(table("supplier", "s_suppkey", "s_nationkey"), "s_suppkey", "vendor"), _leaf(table("lineitem", "l_suppkey", "l_returnflag", "l_linestatus"), "l_suppkey", "vendor", "supply", tag("l_returnflag"), tag("l_linestatus"), star=2)]
    if category == "order":
        orders = table("orders", "o_orderkey", "o_orderstatus", "o_orderpriority")
        return [_leaf(orders, "o_orderkey", "order", "status", tag("o_orderstatus")), _leaf(orders, "o_orderkey", "order", "priority", tag("o_orderpriority")), _leaf(table("lineitem", "l_orderkey", "l_returnflag", "l_linestatus"), "l_orderkey", "order", "line", tag("l_returnflag"), tag("l_linestatus"), star=2)]
    if category == "product":
        return [_leaf(table("part", "p_partkey", "p_brand", "p_type"), "p_partkey", "product", "brand", tag("p_brand"), tag("p_type")), _leaf(table("lineitem", "l_partkey", "l_returnflag", "l_linestatus"), "l_partkey", "product", "line", tag("l_returnflag"), tag("l_linestatus"), star=2)]
    if category == "activity":
        events = table("events", "user_id", "ts", "event_type", "props").withColumn("key", F.explode(F.json_object_keys("props")))
        return [_leaf(events, "user_id", "activity", F.lower(F.date_format("ts", "EEEE")), tag("event_type"), tag("key"), star=3)]
    if category == "dialog":
        return [_leaf(table("conversations", "conv_id", "role"), "conv_id", "dialog", "turn", tag("role"), star=2)]
    if category == "article":
        docs, labels = table("documents", "doc_id", "lang", "source", "text"), table("labels", "doc_id", "quality", "toxic")
        lines = docs.select("doc_id", F.explode(F.sequence(F.lit(1), F.length("text") - F.length(F.replace("text", F.lit("\n"), F.lit(""))) + 1)).alias("i"))
        return [
            _leaf(docs, "doc_id", "article", "lang", tag("lang")), _leaf(docs, "doc_id", "article", "source", tag("source")), _leaf(lines, "doc_id", "article", "body", "line", star=3),
            _leaf(labels, "doc_id", "article", "label", F.concat(F.lit("quality_"), "quality")), _leaf(labels, "doc_id", "article", "label", F.concat(F.lit("toxic_"), "toxic")),
        ]
    if category == "webaddr":
        pages = table("pages", "page_id", "url").withColumn("host", F.regexp_extract("url", "^[a-z]+://([^/]+)", 1)).withColumn("lang", F.regexp_extract("url", "^[a-z]+://[^/]+/([^/?#]+)", 1))
        labels = F.transform(F.reverse(F.split("host", "[.]")), as_tag)
        return [Leaf(pages, "page_id", F.concat(F.array(F.lit("web")), labels, F.array(as_tag(F.col("lang")))))]
    raise ValueError(category)


def _opened(spark: SparkSession, sf_dir: str):
    opened: dict[str, DataFrame] = {}

    def table(name: str, *columns: str) -> DataFrame:
        # opening a table reads a footer, so each is opened once
        if name not in opened:
            opened[name] = read_table(spark, sf_dir, name)
        return opened[name].select(*columns)

    return table


def _classes(leaves: DataFrame, *by: str) -> DataFrame:
    """(by..., path, n) of leaves (by..., tags, star, rows)."""
    prefixes = F.transform(F.sequence(F.lit(1), F.size("tags")), lambda k: F.struct(F.array_join(F.slice("tags", 1, k), "/").alias("path"), (k >= F.col("star")).alias("each")))
    return leaves.select(*by, "rows", F.inline(prefixes)).groupBy(*by, "path").agg(F.coalesce(F.sum(F.when(F.col("each"), F.col("rows"))), F.lit(1)).alias("n"))


def publish(spark: SparkSession, sf_dir: str, categories=CATEGORIES) -> DataFrame:
    """Node classes of the documents. Leaves are counted before their prefixes are taken, so that a shuffle carries classes, not rows."""
    table, parts = _opened(spark, sf_dir), []
    for category in categories:
        leaves = reduce(DataFrame.unionByName, [x.frame() for x in _leaves(table, category)])
        leaves = leaves.groupBy("doc_id", "tags", "star").agg(F.count(F.lit(1)).alias("rows"))
        parts.append(_classes(leaves, "doc_id").select(F.lit(category).alias("category"), "doc_id", "path", "n"))
    return reduce(DataFrame.unionByName, parts)


def publish_documents(spark: SparkSession, sf_dir: str, categories=CATEGORIES) -> tuple[DataFrame, Callable[[DataFrame], DataFrame]]:
    """(category, doc_id, leaves): each document's leaves with their numbers as one short text, with one shuffle of short texts; and what makes node classes (by..., path, n) of
    rows (by..., leaves), to be used once for documents with the same leaves."""
    table, parts, names = _opened(spark, sf_dir), [], []
    for category in categories:
        held = _leaves(table, category)
        coded = reduce(DataFrame.unionByName, [x.coded(len(names) + i) for i, x in enumerate(held)])
        names += held
        counted = coded.repartition("doc_id").groupBy("doc_id", "leaf").agg(F.count(F.lit(1)).alias("rows"))
        text = F.array_join(F.sort_array(F.collect_list(F.concat_ws(TIMES, "leaf", "rows"))), NEXT)
        parts.append(counted.groupBy("doc_id").agg(text.alias("leaves")).select(F.lit(category).alias("category"), "doc_id", "leaves"))

    def classes(rows: DataFrame, *by: str) -> DataFrame:
        one = rows.select(*by, F.explode(F.split("leaves", NEXT)).alias("leaf"))
        one = one.select(*by, F.split(F.substring_index("leaf", TIMES, 1), PART).alias("parts"), F.substring_index("leaf", TIMES, -1).cast("bigint").alias("rows"))
        name, found = F.get("parts", F.lit(0)), None
        for i, x in enumerate(names):
            found = F.when(name == str(i), x.decoded(F.col("parts"))) if found is None else found.when(name == str(i), x.decoded(F.col("parts")))
        # raw values that become one tag are one leaf
        one = one.select(*by, "rows", found.alias("t")).groupBy(*by, "t.tags", "t.star").agg(F.sum("rows").alias("rows"))
        return _classes(one, *by)

    return reduce(DataFrame.unionByName, parts), classes


def publish_chosen(spark: SparkSession, sf_dir: str, chosen: set[tuple[str, int]]) -> DataFrame:
    """Node classes as publish gives them, of the documents chosen (category, doc_id) alone: few enough to be broadcast, so no row of the others is shuffled."""
    table, parts = _opened(spark, sf_dir), []
    for category in sorted({c for c, _ in chosen}):
        ids = F.broadcast(spark.createDataFrame(sorted((i,) for c, i in chosen if c == category), "doc_id bigint"))
        leaves = reduce(DataFrame.unionByName, [x.frame().join(ids, "doc_id", "left_semi") for x in _leaves(table, category)])
        leaves = leaves.groupBy("doc_id", "tags", "star").agg(F.count(F.lit(1)).alias("rows"))
        parts.append(_classes(leaves, "doc_id").select(F.lit(category).alias("category"), "doc_id", "path", "n"))
    return reduce(DataFrame.unionByName, parts)


def quota_ids(spark: SparkSession, sf_dir: str, totals, categories=CATEGORIES) -> list[set[tuple[str, int]]]:
    """(category, doc_id) of the collections of so many documents that quota_corpus makes, from the keys of leaves alone, before anything is published."""
    table, parts = _opened(spark, sf_dir), []
    for category in categories:
        # a leaf without tags makes no node and so no document
        keys = reduce(DataFrame.unionByName, [x.frame().filter(F.col("tags").isNotNull()).select("doc_id") for x in _leaves(table, category)])
        parts.append(keys.distinct().orderBy("doc_id").limit(max(totals)).select(F.lit(category).alias("category"), "doc_id"))
    low: dict[str, list] = {}
    for r in reduce(DataFrame.unionByName, parts).collect():
        low.setdefault(r["category"], []).append(r["doc_id"])
    # a null key comes first and takes a place, though no document is joined to it
    ranked = {c: sorted(low[c], key=lambda i: (i is not None, i)) for c in sorted(low)}
    sizes = [quota_sizes(list(ranked), t) for t in totals]
    return [{(c, i) for c, ids in ranked.items() for r, i in enumerate(ids) if r < s[c] and i is not None} for s in sizes]


VOID = ("area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr")


def html_nodes(pages: DataFrame) -> DataFrame:
    """Tag trees of HTML pages by a fold with a stack: void tags do not nest, script and style bodies are raw, a closing tag pops to its match."""
    bare = F.regexp_replace(F.regexp_replace("html", r"(?s)<!--.*?-->", ""), r"(?is)(<(script|style)\b[^>]*>).*?(</\2\s*>)", "$1$3")
    tokens = F.regexp_extract_all(bare, F.lit(r"<(/?[a-zA-Z][a-zA-Z0-9]*)[^>]*?(?:/?)>"), F.lit(1))
    fold = f"""aggregate(t, named_struct('stack', cast(array() as array<string>), 'out', cast(array() as array<string>)), (a, x) -> case
        when x like '/%' then named_struct('stack', if(array_contains(a.stack, substr(x, 2)), slice(a.stack, 1, size(a.stack) - array_position(reverse(a.stack), substr(x, 2))), a.stack), 'out', a.out)
        when x in ({", ".join(repr(v) for v in VOID)}) then named_struct('stack', a.stack, 'out', concat(a.out, array(array_join(concat(a.stack, array(x)), '/'))))
        else named_struct('stack', concat(a.stack, array(x)), 'out', concat(a.out, array(array_join(concat(a.stack, array(x)), '/')))) end, a -> a.out)"""
    found = pages.select(F.col("page_id").cast("bigint").alias("doc_id"), F.transform(tokens, F.lower).alias("t")).select("doc_id", F.explode(F.expr(fold.replace("size(a.stack) - array_position", "cast(size(a.stack) - array_position").replace("substr(x, 2))), a.stack)", "substr(x, 2)) as int)), a.stack)"))).alias("path"))
    return found.groupBy("doc_id", "path").agg(F.count(F.lit(1)).alias("n")).select(F.lit("webtree").alias("category"), "doc_id", "path", "n")


def quota_sizes(names: list[str], total: int) -> dict[str, int]:
    """How many documents of each category (names, sorted) an experiment's collection has: equal shares."""
    # 250 over eight is 32 for six categories and 29 for the two smallest
    low = [c for c in names if c in ("dialog", "webaddr")]
    share, more = -(-total // len(names)), len(names) * -(-total // len(names)) - total
    return {c: share - (-(-more // len(low)) if c in low else 0) for c in names} if low else {c: share - (i < more) for i, c in enumerate(names)}


def quota_documents(docs: DataFrame, total: int = 250) -> DataFrame:
    """The rows of an experiment's collection: of docs (category, doc_id, ...), one row for each document, those of the lowest ids of each category by equal shares."""
    sizes = quota_sizes([r["category"] for r in docs.select("category").distinct().orderBy("category").collect()], total)
    # each task keeps its lowest ids, so no category is sorted in one task
    return reduce(DataFrame.unionByName, [docs.filter(F.col("category") == c).orderBy("doc_id").limit(k) for c, k in sizes.items()])


def quota_corpus(nodes: DataFrame, total: int = 250) -> DataFrame:
    """The experiments' collection: `total` documents, the lowest ids of each category by equal shares."""
    chosen = quota_documents(nodes.select("category", "doc_id").distinct(), total)
    return nodes.join(chosen, ["category", "doc_id"], "left_semi")
