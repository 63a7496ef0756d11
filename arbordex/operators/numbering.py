"""Tag numbers of documents from a stream of tags."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def number_tags(tags: DataFrame) -> DataFrame:
    """Elements from ``p, d, pos, label, step, text`` (step +1 opens, -1 closes; pos orders the tags of a document).

    The number of a tag is its rank, the depth a running sum; an end tag is the next tag of the document at the same depth.
    All windows share the partitioning by document.
    """
    doc = Window.partitionBy("p", "d").orderBy("pos")
    depth = F.sum("step").over(doc.rowsBetween(Window.unboundedPreceding, 0)) + F.when(F.col("step") < 0, 1).otherwise(0)
    ranked = tags.select("p", "d", "pos", "label", "step", "text", F.row_number().over(doc).alias("n"), depth.cast("int").alias("lev"))
    level = Window.partitionBy("p", "d", "lev").orderBy("n")
    return ranked.withColumn("end_tag", F.lead("n").over(level)).where("step > 0").select("p", "d", F.col("n").alias("start_tag"), "end_tag", "lev", "label", "text")


def tag_violations(elements: DataFrame) -> DataFrame:
    """Elements that break the numbering: start not below end, or regions that neither nest nor lie apart."""
    doc = Window.partitionBy("p", "d").orderBy("start_tag").rowsBetween(Window.unboundedPreceding, -1)
    open_end = F.max("end_tag").over(doc)
    bad = F.col("start_tag") >= F.col("end_tag")
    parent = Window.partitionBy("p", "d").orderBy("start_tag")
    previous = F.lag("end_tag").over(parent)
    crossing = (previous > F.col("start_tag")) & (previous < F.col("end_tag"))
    return elements.withColumn("open_end", open_end).withColumn("bad", bad | F.coalesce(crossing, F.lit(False)) | ((F.col("lev") > 1) & (F.col("open_end") < F.col("end_tag")))).where("bad").drop("bad", "open_end")
