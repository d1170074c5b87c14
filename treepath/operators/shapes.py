"""Documents with the same leaves, and so the same node classes, are one shape. Summaries, sizes and scores of a document hang on its shape alone: they are made once
for each shape and go to the documents by an equality join, or are weighed by how many documents have the shape."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.storage import stored


class Shapes:
    """docs (category, doc_id, shape); shapes (shape, category, docs: how many, classes)."""

    def __init__(self, published: tuple[DataFrame, Callable[..., DataFrame]]):
        """published: as publish_documents gives it."""
        rows, classes = published
        whole, name = stored(rows, "documents"), F.unhex(F.md5("leaves")).alias("shape")
        self.docs = whole.select("category", "doc_id", name)
        # leaves name their template, so a shape is of one category; classes are made once a shape
        each = stored(whole.groupBy("category", "leaves").agg(F.count(F.lit(1)).alias("docs")).select(name, "category", "docs", "leaves"), "leaves")
        made = classes(each, "shape", "category", "docs").groupBy("shape", "category", "docs").agg(F.sort_array(F.collect_list(F.struct("path", "n"))).alias("classes"))
        self.shapes = stored(made, "shapes")

    def nodes(self) -> DataFrame:
        """(owner, category, docs, path, n): the node classes of each shape, which is the owner."""
        return self.shapes.select(F.col("shape").alias("owner"), "category", "docs", F.inline("classes"))

    def held(self, place: DataFrame | None = None) -> DataFrame:
        """(unit, path, n): the node classes of all documents of a unit added up. place: (category, doc_id, unit_id), or the documents themselves with unit_id (with `shape` too); without it units are the categories."""
        if place is None:
            return self.nodes().groupBy(F.col("category").alias("unit"), "path").agg(F.sum(F.col("n") * F.col("docs")).alias("n"))
        placed = place if "shape" in place.columns else self.docs.join(place, ["category", "doc_id"])
        many = placed.groupBy("unit_id", "shape").agg(F.count(F.lit(1)).alias("many"))
        rows = many.join(self.shapes.select("shape", "classes"), "shape").select("unit_id", "many", F.inline("classes"))
        return rows.groupBy(F.col("unit_id").alias("unit"), "path").agg(F.sum(F.col("n") * F.col("many")).alias("n"))

    def per_document(self, by_shape: DataFrame) -> DataFrame:
        """Rows of shapes (owner, ...) as rows of the documents that have them, owner being category:doc_id."""
        others = [c for c in by_shape.columns if c != "owner"]
        packed = stored(by_shape.groupBy(F.col("owner").alias("shape")).agg(F.collect_list(F.struct(*others)).alias("rows")), "by_shape")
        return self.docs.join(packed, "shape").select(F.concat_ws(":", "category", "doc_id").alias("owner"), F.inline("rows"))
