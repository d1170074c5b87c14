"""Index units: placing documents, merging summaries, clustering and its start.

Scores come from shared filter positions: an equality join of the documents' cells with the units' positions, so no
pair without a common position is ever made.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import md5_word
from .summaries import BITS

UNITS = 8


def random_unit(units: int = UNITS, seed: int = 0) -> Column:
    """The unit of a document (category, doc_id)."""
    return F.pmod(md5_word(F.concat_ws(":", "category", "doc_id", F.lit(str(seed)))), F.lit(units)).cast("int")


def assign_random(nodes: DataFrame, units: int = UNITS, seed: int = 0) -> DataFrame:
    return nodes.select("category", "doc_id").distinct().withColumn("unit_id", random_unit(units, seed))


def assign_by_category(nodes: DataFrame, units: int = UNITS) -> DataFrame:
    """Unit i takes the categories whose alphabetical rank leaves i; with 8 units and 8 categories the ideal clustering."""
    docs = nodes.select("category", "doc_id").distinct()
    rank = docs.select("category").distinct().withColumn("unit_id", ((F.row_number().over(Window.orderBy("category")) - 1) % units).cast("int"))
    return docs.join(F.broadcast(rank), "category")


def category_units(nodes: DataFrame, units: int = UNITS) -> DataFrame:
    """(category, unit_id): the placement of assign_by_category as a table of a row for each category, to be broadcast instead of joined document by document."""
    return nodes.select("category").distinct().withColumn("unit_id", ((F.row_number().over(Window.orderBy("category")) - 1) % units).cast("int"))


def best_rounded(scores: DataFrame) -> DataFrame:
    """(owner, best_unit): the most similar unit. Scores of many thousands that agree to three decimals are a tie, which sums taken in different orders do not break."""
    best = Window.partitionBy("owner").orderBy(F.round("score", 3).desc(), "unit_id")
    return scores.withColumn("r", F.row_number().over(best)).filter("r = 1").select("owner", F.col("unit_id").alias("best_unit"))


def needs_relocation(scores: DataFrame, place: DataFrame) -> DataFrame:
    """(owner, unit_id, best_unit): documents whose most similar unit is another than the one that holds them. scores: owner, unit_id, score; place: owner, unit_id."""
    return place.join(best_rounded(scores), "owner").filter("best_unit <> unit_id").select("owner", "unit_id", "best_unit")


def unit_load(assignment: DataFrame) -> DataFrame:
    per = assignment.groupBy("unit_id").agg(F.count(F.lit(1)).alias("docs"))
    return per.agg(F.count(F.lit(1)).alias("units"), F.max("docs").alias("max_docs"), F.min("docs").alias("min_docs"), F.round(F.stddev_pop("docs"), 6).alias("spread"))


def unit_purity(assignment: DataFrame) -> DataFrame:
    """Share of documents that are in the main category of their unit."""
    each = assignment.groupBy("unit_id", "category").agg(F.count(F.lit(1)).alias("c"))
    top = each.groupBy("unit_id").agg(F.max("c").alias("top"), F.sum("c").alias("docs"))
    return top.agg(F.round(F.sum("top") / F.sum("docs"), 6).alias("purity"))


def filter_similarity(a: DataFrame, b: DataFrame, m: int = BITS, kind: str = "share") -> DataFrame:
    """(a, b, similarity) of filters given as (owner, pos): common positions over m, over the union ('jaccard') or over the smaller filter ('overlap')."""
    size = lambda t, n, o: t.groupBy(F.col("owner").alias(o)).agg(F.count(F.lit(1)).alias(n))
    both = a.select(F.col("owner").alias("a"), "pos").join(b.select(F.col("owner").alias("b"), "pos"), "pos").groupBy("a", "b").agg(F.count(F.lit(1)).alias("common"))
    if kind == "share":
        return both.select("a", "b", (F.col("common") / m).alias("similarity"))
    sized = both.join(size(a, "na", "a"), "a").join(size(b, "nb", "b"), "b")
    under = F.col("na") + F.col("nb") - F.col("common") if kind == "jaccard" else F.least("na", "nb")
    return sized.select("a", "b", (F.col("common") / under).alias("similarity"))


def lhf_similarity(doc: tuple[DataFrame, DataFrame], unit: tuple[DataFrame, DataFrame], m: int = BITS) -> DataFrame:
    """(owner, unit_id, score): over levels and the document's buckets, value times the share of positions common with the unit's level."""
    level_bits = unit[0].filter("cnt > 0").select(F.col("owner").alias("unit_id"), "level", "pos").distinct()
    common = doc[0].filter("cnt > 0").join(level_bits, ["level", "pos"]).groupBy("owner", "unit_id", "level", "bucket").agg(F.count(F.lit(1)).alias("common"))
    return common.join(doc[1], ["owner", "level", "bucket"]).groupBy("owner", "unit_id").agg(F.sum(F.col("value") * F.col("common") / m).alias("score"))


def filter_scores(docs: DataFrame, unit_cells: DataFrame, m: int = BITS) -> DataFrame:
    """As lhf_similarity, of documents' filters with their positions in one row (summaries.filters): each filter meets the units' level, a table of the size of one summary for each unit, and counts
    its positions there by looking them up, so that no row is made for a position."""
    held = unit_cells.filter("cnt > 0").groupBy("level", F.col("owner").alias("unit_id")).agg(F.collect_set("pos").alias("at"))
    table = held.select("level", "unit_id", F.transform(F.sequence(F.lit(0), F.lit(m - 1)), lambda p: F.array_contains("at", p).cast("int")).alias("held"))
    common = F.aggregate("bits", F.lit(0), lambda n, p: n + F.get("held", p))
    met = docs.join(F.broadcast(table), "level").select("owner", "unit_id", "value", common.alias("common")).filter("common > 0")
    return met.groupBy("owner", "unit_id").agg(F.sum(F.col("value") * F.col("common") / m).alias("score"))


def pct_similarity(doc_paths: DataFrame, unit_paths: DataFrame) -> DataFrame:
    """(owner, unit_id, score): appearances of the document's paths in the unit's path table."""
    table = unit_paths.select(F.col("owner").alias("unit_id"), "level", "path", F.col("freq").alias("held"))
    return doc_paths.join(table, ["level", "path"]).groupBy("owner", "unit_id").agg(F.sum("held").alias("score"))


def best_unit(scores: DataFrame) -> DataFrame:
    """Largest score, ties to the least unit."""
    best = F.max(F.struct(F.round("score", 9).alias("s"), (-F.col("unit_id")).alias("u")))
    return scores.groupBy("owner").agg(best.alias("b")).select("owner", (-F.col("b.u")).alias("unit_id"), F.col("b.s").alias("score"))


def merge_pairs(unit: DataFrame, doc: DataFrame) -> DataFrame:
    """(level, doc_bucket, unit_bucket, value): each of the document's buckets joins the unit bucket of the nearest value, the lower one of two; values are averaged. Tables of at most buckets x buckets rows a level."""
    pairs = doc.select("level", F.col("bucket").alias("doc_bucket"), F.col("value").alias("dv")).join(unit.select("level", F.col("bucket").alias("unit_bucket"), F.col("value").alias("uv")), "level")
    near = pairs.groupBy("level", "doc_bucket").agg(F.min(F.struct(F.abs(F.col("dv") - F.col("uv")).alias("d"), "unit_bucket", "uv", "dv")).alias("m"))
    return near.select("level", "doc_bucket", F.col("m.unit_bucket").alias("unit_bucket"), ((F.col("m.uv") + F.col("m.dv")) / 2).alias("value"))


def merge_fixed(cells: DataFrame, values: DataFrame, assignment: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Summaries with the same fixed buckets (log2) added up by unit: associative, one shuffle. assignment: owner, unit_id, and docs if a summary stands for so many documents."""
    if "docs" not in assignment.columns:
        assignment = assignment.withColumn("docs", F.lit(1))
    paths = F.sum(F.col("n_paths") * F.col("docs"))
    c = cells.join(assignment, "owner").groupBy(F.col("unit_id").alias("owner"), "level", "bucket", "pos").agg(F.sum(F.col("cnt") * F.col("docs")).alias("cnt"))
    v = values.join(assignment, "owner").groupBy(F.col("unit_id").alias("owner"), "level", "bucket").agg((F.sum(F.col("value") * F.col("n_paths") * F.col("docs")) / paths).alias("value"), paths.alias("n_paths"))
    return c, v


@dataclass
class Summary:
    """A levelled summary in memory: (level, bucket) to counters by position and to a value. For the order-dependent folds."""

    counters: dict = field(default_factory=dict)
    value: dict = field(default_factory=dict)
    _bits: dict | None = field(default=None, repr=False)

    def level_bits(self) -> dict:
        """Level to the positions set in any of its buckets."""
        if self._bits is None:
            self._bits = {}
            for (level, _), cells in self.counters.items():
                self._bits.setdefault(level, set()).update(p for p, c in cells.items() if c > 0)
        return self._bits

    def score(self, unit: Summary, m: int = BITS, kind: str = "share") -> float:
        total, level_bits = 0.0, unit.level_bits()
        for (level, bucket), cells in self.counters.items():
            own, other = {p for p, c in cells.items() if c > 0}, level_bits.get(level, set())
            common = len(own & other)
            under = {"share": m, "jaccard": len(own | other) or 1, "overlap": min(len(own), len(other)) or 1}[kind]
            total += self.value[level, bucket] * common / under
        return total

    def merge(self, doc: Summary) -> dict:
        """Adds doc to this; returns which bucket took each of its buckets."""
        took = {}
        for (level, bucket), v in sorted(doc.value.items()):
            mine = sorted(b for lv, b in self.value if lv == level)
            to = min(mine, key=lambda b: (abs(self.value[level, b] - v), b)) if mine else bucket
            took[level, bucket] = to
            held = self.counters.setdefault((level, to), {})
            for p, c in doc.counters[level, bucket].items():
                held[p] = held.get(p, 0) + c
            self.value[level, to] = (self.value[level, to] + v) / 2 if mine else v
            if self._bits is not None:
                self._bits.setdefault(level, set()).update(p for p, c in doc.counters[level, bucket].items() if c > 0)
        return took

    def bucket_map(self, doc: Summary) -> dict:
        """(level, bucket) of doc to the bucket here whose value is nearest, the lower one of two."""
        return {(level, b): min((abs(v - w), x) for (lv, x), w in self.value.items() if lv == level)[1] for (level, b), v in doc.value.items() if any(lv == level for lv, _ in self.value)}

    def absorb(self, doc: Summary, took: dict) -> None:
        """Adds the counters of doc under the buckets that `took` names; values stay."""
        self._bits = None
        for (level, bucket), cells in doc.counters.items():
            held = self.counters.setdefault((level, took.get((level, bucket), bucket)), {})
            for p, c in cells.items():
                held[p] = held.get(p, 0) + c

    def subtract(self, doc: Summary, took: dict) -> None:
        self._bits = None
        for (level, bucket), cells in doc.counters.items():
            held = self.counters.get((level, took.get((level, bucket), bucket)), {})
            for p, c in cells.items():
                held[p] = max(0, held.get(p, 0) - c)

    def holds(self, level: int, positions: set) -> list[float]:
        """Values of the buckets whose filter has all positions."""
        return [self.value[k] for k, cells in self.counters.items() if k[0] == level and all(cells.get(p, 0) > 0 for p in positions)]


def gather(cells: DataFrame, values: DataFrame) -> dict:
    """Owner to Summary on the driver: for collections of the size of a bootstrap sample or of the units, never for a corpus."""
    out: dict = {}
    for r in values.collect():
        s = out.setdefault(r["owner"], Summary())
        s.value[r["level"], r["bucket"]] = r["value"]
        s.counters.setdefault((r["level"], r["bucket"]), {})
    for r in cells.collect():
        out[r["owner"]].counters[r["level"], r["bucket"]][r["pos"]] = r["cnt"]
    return out


def cluster_sequential(docs: dict, seeds: list, m: int = BITS, kind: str = "share", theta_late: float | None = None) -> tuple[dict, list[Summary]]:
    """Owners one by one to the most similar unit; seeds open the units. theta_late: a score below opens a new unit."""
    units: list[Summary] = []
    placed = {}
    for s in seeds:
        unit = Summary()
        unit.merge(docs[s])
        placed[s] = len(units)
        units.append(unit)
    for o in sorted(docs):
        if o in placed:
            continue
        scores = [docs[o].score(u, m, kind) for u in units]
        best = max(range(len(units)), key=lambda i: (scores[i], -i)) if units else -1
        if best < 0 or theta_late is not None and scores[best] < theta_late:
            units.append(Summary())
            best = len(units) - 1
        units[best].merge(docs[o])
        placed[o] = best
    return placed, units


def bootstrap_threshold(docs: dict, theta: float, m: int = BITS) -> dict:
    """Owners join the unit of the best score above theta or open a new one."""
    return cluster_sequential(docs, [], m, theta_late=theta)[0]


def tune_threshold(docs: dict, theta: float, min_size: int = 2, share: float = 0.5, m: int = BITS, tries: int = 12) -> tuple[float, dict]:
    """Halves theta while more than `share` of the units are smaller than min_size."""
    for _ in range(tries):
        placed = bootstrap_threshold(docs, theta, m)
        sizes: dict = {}
        for u in placed.values():
            sizes[u] = sizes.get(u, 0) + 1
        if sum(s < min_size for s in sizes.values()) <= share * len(sizes):
            break
        theta /= 2
    return theta, placed


def bootstrap_kmeans(cells: DataFrame, values: DataFrame, clusters: int = UNITS, m: int = BITS, levels: int = 3, eps: float = 0.0, delta: float | None = None, seed: int = 1) -> DataFrame:
    """(owner, unit_id): K-means on vectors of bucket values at (level, position). eps merges centroids closer than that, delta moves documents farther than that from their centroid into a cluster of their own."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector
    from pyspark.ml.linalg import Vectors

    at = F.col("level") * m + F.col("pos")
    flat = cells.filter("cnt > 0").join(values, ["owner", "level", "bucket"]).groupBy("owner", at.alias("i")).agg(F.max(F.log1p("value")).alias("v"))
    packed = flat.groupBy("owner").agg(F.map_from_entries(F.collect_list(F.struct("i", "v"))).alias("d"))
    dense = packed.select("owner", array_to_vector(F.transform(F.sequence(F.lit(0), F.lit(levels * m - 1)), lambda i: F.coalesce(F.element_at("d", i), F.lit(0.0)))).alias("features"))
    model = KMeans(k=clusters, seed=seed, maxIter=20).fit(dense)
    centers, joined = model.clusterCenters(), {}
    for i in range(len(centers)):
        joined[i] = next((joined[j] for j in range(i) if Vectors.squared_distance(Vectors.dense(centers[i]), Vectors.dense(centers[j])) < eps * eps), i)
    name = F.create_map(*(F.lit(x) for i, j in joined.items() for x in (i, j)))
    out = model.transform(dense).withColumn("unit_id", name[F.col("prediction")])
    if delta is not None:
        from pyspark.ml.functions import vector_to_array

        shared = out.sparkSession.createDataFrame([(i, Vectors.dense(c)) for i, c in enumerate(centers)], ["prediction", "center"])
        off = F.aggregate(F.zip_with(vector_to_array("features"), vector_to_array("center"), lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda t, x: t + x)
        out = out.join(F.broadcast(shared), "prediction").withColumn("unit_id", F.when(F.sqrt(off) > delta, F.lit(clusters)).otherwise(F.col("unit_id")))
    return out.select("owner", "unit_id")
