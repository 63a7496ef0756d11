"""Cost and accuracy measures."""

from __future__ import annotations

import time
from collections.abc import Callable
from statistics import median

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from arbordex.functions import dyadic
from arbordex.operators.structfilter import POSTING_BYTES
from arbordex.sources.store import locate


def time_query(fn: Callable[[], DataFrame], repeats: int = 5) -> dict[str, float]:
    """Seconds until all rows are there: the median, and the first (cold) run."""
    took = []
    for _ in range(repeats):
        began = time.perf_counter()
        fn().write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - began)
    return {"median_s": median(took), "first_s": took[0]}


def time_publish(fn: Callable[[], None], publishers: int, sites: int) -> dict[str, float]:
    began = time.perf_counter()
    fn()
    return {"publishers": publishers, "sites": sites, "seconds": time.perf_counter() - began}


def first_answer(waves: Callable[[], object]) -> float:
    """Seconds until some wave yields a row."""
    began = time.perf_counter()
    for wave in waves():
        if not wave.limit(1).isEmpty():
            break
    return time.perf_counter() - began


def bytes_shipped(counts: dict[str, int], filters: dict[str, int] | None = None) -> dict[str, int]:
    """Modelled bytes of an index query: postings at their fixed size, filters at theirs; results not counted."""
    return {k: n * POSTING_BYTES for k, n in counts.items()} | (filters or {})


def normalized_volume(volumes: DataFrame) -> DataFrame:
    """``strategy, component, share``: bytes over those of the conventional strategy."""
    base = volumes.where("strategy = 'conventional'").agg(F.sum("bytes").alias("base"))
    return volumes.crossJoin(F.broadcast(base)).select("strategy", "component", F.round(F.col("bytes") / F.col("base"), 6).alias("share"))


def empirical_fp(kept: DataFrame, exact: DataFrame, universe: DataFrame, denom: str = "nonmembers") -> DataFrame:
    """``wrong, nonmembers, kept, rate``: what a filter let pass wrongly, over true non-members or over all that it kept."""
    key = ["p", "d", "start_tag"]
    wrong = kept.join(exact.select(*key), key, "left_anti").agg(F.count("*").alias("wrong"))
    n_kept = kept.agg(F.count("*").alias("kept"))
    non = universe.join(exact.select(*key), key, "left_anti").agg(F.count("*").alias("nonmembers"))
    one = wrong.crossJoin(n_kept).crossJoin(non)
    return one.withColumn("rate", F.col("wrong") / F.greatest(F.col(denom), F.lit(1)))


def cover_stats(elements: DataFrame, l: int) -> DataFrame:
    """``n, pieces, two_l``: elements, cover pieces over all of them, and the worst case of one cover."""
    return elements.agg(F.count("*").alias("n"), F.sum(dyadic.cover_size(F.col("start_tag"), F.col("end_tag"), l)).cast("long").alias("pieces")).withColumn("two_l", F.lit(2 * l))


def list_sizes(postings: DataFrame, top: int | None = None) -> DataFrame:
    sizes = postings.groupBy("kind", "term").agg(F.count("*").alias("n"))
    return sizes if top is None else sizes.orderBy(F.col("n").desc(), "kind", "term").limit(top)


def quality(candidates: DataFrame, truth: DataFrame) -> DataFrame:
    """``tp, fp, fn`` over documents."""
    key = ["p", "d"]
    tp = candidates.join(truth, key, "left_semi").agg(F.count("*").alias("tp"))
    fp = candidates.join(truth, key, "left_anti").agg(F.count("*").alias("fp"))
    fn = truth.join(candidates, key, "left_anti").agg(F.count("*").alias("fn"))
    return tp.crossJoin(fp).crossJoin(fn)


def owner_skew(rows: DataFrame, sites: int, key: Column | None = None, portable: bool = False) -> DataFrame:
    """``owner, rows``: postings per site, by term or (``key``) by block."""
    owner = locate(F.col("kind"), F.col("term") if key is None else key, sites, portable)
    return rows.groupBy(owner.alias("owner")).agg(F.count("*").alias("rows"))


def block_usage(pruned: DataFrame) -> DataFrame:
    """``blocks, fetched, pruned`` of a pruned directory."""
    return pruned.agg(F.count("*").alias("blocks"), F.count_if("kept").alias("fetched"), F.count_if(~F.col("kept")).alias("pruned"))


def index_size(by_mode: dict[str, DataFrame]) -> DataFrame:
    """``mode, rows``."""
    out = None
    for mode, rows in by_mode.items():
        one = rows.agg(F.count("*").alias("rows")).select(F.lit(mode).alias("mode"), "rows")
        out = one if out is None else out.unionByName(one)
    return out


def traffic(arrivals: DataFrame, window: str = "5 minutes") -> DataFrame:
    """``window_start, bytes`` of queries with ``ts`` and ``bytes``."""
    return arrivals.groupBy(F.window("ts", window).alias("w")).agg(F.sum("bytes").alias("bytes")).select(F.col("w.start").alias("window_start"), "bytes")


def speedup(spark: SparkSession, run: dict[str, float], base: str) -> DataFrame:
    return spark.createDataFrame([(k, v, run[base] / v) for k, v in run.items()], "variant string, seconds double, speedup double")
