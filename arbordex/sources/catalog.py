"""Tables, and the directories of publishers and documents."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def source_number(column: str | Column = "source") -> Column:
    return F.regexp_extract(F.col(column) if isinstance(column, str) else column, r"(\d+)$", 1).cast("int")


def host_of(url: Column) -> Column:
    return F.regexp_extract(url, r"://([^/?#]+)", 1)


def register_docs(elements: DataFrame, doc_type: str | None = None) -> DataFrame:
    """``p, d, doc_type, n_tags``. Without a type in the elements or as an argument it is inferred: a digest of the labels down to depth two."""
    agg = [F.max("end_tag").alias("n_tags")]
    if doc_type is not None:
        agg.append(F.lit(doc_type).alias("doc_type"))
    elif "doc_type" in elements.columns:
        agg.append(F.max("doc_type").alias("doc_type"))
    else:
        shape = F.concat_ws(",", F.array_sort(F.collect_set(F.when(F.col("lev") <= 2, F.concat_ws(":", "lev", "label")))))
        agg.append(F.hex(F.xxhash64(shape)).alias("doc_type"))
    return elements.groupBy("p", "d").agg(*agg).select("p", "d", "doc_type", "n_tags")


def peers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``collection, p, uri`` of the publishers of the order, page and text collections."""
    nations = table(spark, sf_dir, "nation").select(F.lit("order").alias("collection"), F.col("n_nationkey").alias("p"), F.col("n_name").alias("uri"))
    hosts = page_hosts(spark, sf_dir).select(F.lit("page").alias("collection"), "p", F.col("host").alias("uri"))
    sources = table(spark, sf_dir, "documents").select(F.lit("text").alias("collection"), source_number().alias("p"), F.col("source").alias("uri")).distinct()
    return nations.unionByName(hosts).unionByName(sources)


def page_hosts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``host, p``: hosts numbered in order. The window runs over the distinct hosts only."""
    from pyspark.sql import Window

    hosts = table(spark, sf_dir, "pages").select(host_of(F.col("url")).alias("host")).distinct()
    return hosts.select("host", (F.row_number().over(Window.orderBy("host")) - 1).alias("p"))


def resolve(answers: DataFrame, docs: DataFrame) -> DataFrame:
    """Answers with the uri and type of their documents."""
    return answers.join(docs, ["p", "d"])
