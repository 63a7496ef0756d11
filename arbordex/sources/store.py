"""The keyed store of posting lists: Parquet partitioned by the term's bucket, sorted by (kind, term, p, d, start).

``append`` adds files (linear cost); ``put`` reads, merges and rewrites the buckets it touches, as a store without append has to
(quadratic over many batches, the baseline). ``get`` is lazy and so pipelined; ``blocking=True`` materialises the list
first. Deletions are tombstones that readers take out and ``compact`` applies.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, Row, SparkSession, Window
from pyspark.sql import functions as F

from arbordex.lineage import cut

ORDER = ("kind", "term", "p", "d", "start_tag")


def digest(*parts: Column) -> Column:
    """A hash that other engines can work out too: 32 bits of an MD5."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", *parts)), 1, 8), 16, 10).cast("long")


def locate(kind: Column, term: Column, buckets: int, portable: bool = False) -> Column:
    """The bucket that owns a term's list."""
    return F.pmod(digest(kind, term) if portable else F.xxhash64(kind, term), F.lit(buckets)).cast("int")


class Store:
    """Posting lists under ``path``; ``layout='unsorted'`` is the baseline of compressed JSON files in no order."""

    def __init__(self, spark: SparkSession, path: str, buckets: int = 64, layout: str = "clustered"):
        self.spark, self.path, self.buckets, self.layout = spark, path, buckets, layout

    def _placed(self, postings: DataFrame) -> DataFrame:
        return postings.withColumn("term_bucket", locate(F.col("kind"), F.col("term"), self.buckets))

    def _write(self, postings: DataFrame, mode: str) -> None:
        if self.layout == "unsorted":
            self._placed(postings).repartition(F.rand(1)).write.mode(mode).option("compression", "gzip").partitionBy("term_bucket").json(self.path)
            return
        # Ranges by term and document: a hot list spreads over tasks and files, rare lists share them.
        rows = self._placed(postings).repartitionByRange("term_bucket", *ORDER).sortWithinPartitions("term_bucket", *ORDER)
        rows.write.mode(mode).option("partitionOverwriteMode", "dynamic").partitionBy("term_bucket").parquet(self.path)

    def build(self, postings: DataFrame) -> Store:
        self._write(postings, "overwrite")
        return self

    def append(self, batch: DataFrame) -> None:
        self._write(batch, "append")

    def put(self, batch: DataFrame) -> None:
        touched = self._placed(batch).select("term_bucket").distinct()
        old = self.rows().join(F.broadcast(touched), "term_bucket", "left_semi")  # at most as many rows as there are buckets
        self._write(cut(old.drop("term_bucket").unionByName(batch)), "overwrite")

    def rows(self) -> DataFrame:
        reader = self.spark.read
        rows = reader.json(self.path) if self.layout == "unsorted" else reader.parquet(self.path)
        gone = self._tombstones()
        return rows if gone is None else rows.join(gone, ["p", "d"], "left_anti")

    def _tombstones(self) -> DataFrame | None:
        try:
            return self.spark.read.parquet(f"{self.path}.deleted").distinct()
        except AnalysisException as e:
            if "PATH_NOT_FOUND" in str(e):
                return None
            raise

    def get(self, kind: str, term: str, blocking: bool = False) -> DataFrame:
        bucket = locate(F.lit(kind), F.lit(term), self.buckets)
        out = self.rows().where((F.col("term_bucket") == bucket) & (F.col("kind") == kind) & (F.col("term") == term))
        return cut(out) if blocking else out

    def get_stream(self, kind: str, term: str) -> Iterator[Row]:
        return self.get(kind, term).toLocalIterator(prefetchPartitions=True)

    def delete_docs(self, docs: DataFrame) -> None:
        docs.select("p", "d").distinct().write.mode("append").parquet(f"{self.path}.deleted")

    def compact(self, path: str) -> Store:
        """What is left, in a new place; readers switch by taking the new store."""
        return Store(self.spark, path, self.buckets, self.layout).build(self.rows().drop("term_bucket"))


def replace_docs(versions: DataFrame) -> DataFrame:
    """Rows of the newest version of each document."""
    newest = versions.groupBy("p", "d").agg(F.max("version").alias("version"))
    return versions.join(newest, ["p", "d", "version"], "left_semi")


def delete_docs(rows: DataFrame, docs: DataFrame) -> DataFrame:
    return rows.join(docs.select("p", "d"), ["p", "d"], "left_anti")


def plan_messages(postings: DataFrame, batch_rows: int, packing: str = "term", buckets: int = 64, portable: bool = False) -> DataFrame:
    """Messages that publishing sends: one per batch of a term, or (``packing='owner'``) small lists packed by owner."""
    if packing == "term":
        counts = postings.groupBy("kind", "term").agg(F.count("*").alias("n_postings"))
        return counts.withColumn("n_messages", F.ceil(F.col("n_postings") / batch_rows).cast("long"))
    counts = postings.groupBy(locate(F.col("kind"), F.col("term"), buckets, portable).alias("owner")).agg(F.count("*").alias("n_postings"))
    return counts.withColumn("n_messages", F.ceil(F.col("n_postings") / batch_rows).cast("long"))


def publish_cost(postings: DataFrame, batches: int) -> DataFrame:
    """``batch_no, touched_put, touched_append``: entries handled when documents arrive in equal batches (by document number)."""
    counts = postings.groupBy("kind", "term", F.pmod(F.col("d"), F.lit(batches)).cast("int").alias("batch_no")).agg(F.count("*").alias("n"))
    before = Window.partitionBy("kind", "term").orderBy("batch_no").rowsBetween(Window.unboundedPreceding, 0)
    touched = counts.withColumn("rewritten", F.sum("n").over(before))
    return touched.groupBy("batch_no").agg(F.sum("rewritten").cast("long").alias("touched_put"), F.sum("n").cast("long").alias("touched_append"))
