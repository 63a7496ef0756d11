"""Small helpers shared by the corpus operators."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space of the byte contracts: space and the controls tab to carriage return.
BLANK = " \t\n\x0b\x0c\r"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cut_lineage(df: DataFrame) -> DataFrame:
    """Write ``df`` to the shared checkpoint folder, so that a lost executor costs no recomputation.

    The folder is the session's ``spark.checkpoint.dir``; only where none is set (tests) a local one is made.
    """
    spark = df.sparkSession
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="checkpoints_"))
    return df.checkpoint(eager=True)


def written(df: DataFrame) -> DataFrame:
    """``df`` as a Parquet table in the shared checkpoint folder: like ``cut_lineage``, but columnar and compressed, for large tables of numbers.

    The table goes when the driver ends.
    """
    spark = df.sparkSession
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="checkpoints_"))
    at = f"{context.getCheckpointDir()}/tables/{uuid.uuid4().hex}"
    df.write.parquet(at)
    path = spark._jvm.org.apache.hadoop.fs.Path(at)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(path)
    return spark.read.schema(df.schema).parquet(at)


def lean(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """``run`` for ``mapInArrow``; when a task ends, its worker gives back the memory that it no longer uses.

    Spark keeps workers for later tasks, and the allocators keep what the largest task so far had freed.
    """

    def leaner(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            pa.default_memory_pool().release_unused()
            if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):  # glibc's
                trim(0)

    return leaner


#: A key is hot beyond so many rows and this share of all rows: at most 1 / ``HOT_SHARE`` keys are, so they can be broadcast.
HOT_ROWS, HOT_SHARE = 10_000, 1 / 20_000


def spread_join(rows: DataFrame, keyed: DataFrame, keys: list[str], n: str) -> DataFrame:
    """Inner join of ``rows`` with ``keyed``, which has one row a key and in ``n`` the number of (or a bound in proportion to) its rows.

    The few hot keys are broadcast (at most 20,000 by the choice of the limit); their rows are then dealt out at random, the others
    by their key. ``rows`` is worked out once.
    """
    total = keyed.agg(F.sum(n)).first()[0] or 0
    limit = max(HOT_ROWS, total * HOT_SHARE)
    if total <= limit or keyed.where(F.col(n) > limit).isEmpty():
        return rows.join(keyed, keys)
    rest = [c for c in keyed.columns if c not in keys]
    known = lambda name: F.struct(*rest).alias(name)
    hot = cut_lineage(keyed.where(F.col(n) > limit).select(*keys, known("_hot")))
    cold = keyed.where(F.col(n) <= limit).select(*[F.col(k).alias(f"_{k}") for k in keys], known("_cold"))
    spread = rows.join(F.broadcast(hot), keys, "left")
    # A hot row meets nothing by its key any more: the first key becomes a digest of the whole row.
    first, *others = keys
    dealt = F.when(F.col("_hot").isNull(), F.col(first)).otherwise(F.xxhash64(*rows.columns).cast(rows.schema[first].dataType))
    met = spread.withColumn("_dealt", dealt).join(cold, [F.col("_dealt") == F.col(f"_{first}"), *[F.col(k) == F.col(f"_{k}") for k in others]], "left")
    both = met.withColumn("_both", F.coalesce("_hot", "_cold")).where("_both IS NOT NULL")
    return both.select(*keys, *[c for c in rows.columns if c not in keys], "_both.*")


def packed(df: DataFrame) -> DataFrame:
    """The rows as one struct column ``row``: names of an operator's own columns can't clash with it."""
    return df.select(F.struct(*[F.col(f"`{c}`") for c in df.columns]).alias("row"))


def unpacked(df: DataFrame) -> DataFrame:
    return df.select("row.*")


def text_of(column: str | Column = "text") -> Column:
    """The text; null counts as empty."""
    return F.coalesce(F.col(column) if isinstance(column, str) else column, F.lit(""))
