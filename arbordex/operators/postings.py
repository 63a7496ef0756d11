"""Postings: where a label or a word occurs. ``kind`` keeps the two apart ('L', 'W')."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from arbordex.sources.publish import WORD

POSTING = ("kind", "term", "p", "d", "start_tag", "end_tag", "lev", "doc_type")
SID = ("p", "d", "start_tag", "end_tag", "lev")


def words_of(text: Column) -> Column:
    return F.array_distinct(F.regexp_extract_all(F.lower(text), F.lit(WORD), F.lit(0)))


def label_postings(elements: DataFrame) -> DataFrame:
    """One posting per element."""
    return elements.select(F.lit("L").alias("kind"), F.col("label").alias("term"), "p", "d", "start_tag", "end_tag", "lev", "doc_type")


def word_postings(elements: DataFrame, stop_words: Iterable[str] = (), only_under: Iterable[str] | None = None) -> DataFrame:
    """One posting per distinct word and directly enclosing element; optionally only below given labels."""
    rows = elements.where("text IS NOT NULL")
    if only_under is not None:
        from arbordex.operators.twig import has_ancestor

        rows = has_ancestor(rows, elements.where(F.col("label").isin(list(only_under))), or_self=True)
    words = rows.select(F.lit("W").alias("kind"), F.explode(words_of(F.col("text"))).alias("term"), "p", "d", "start_tag", "end_tag", "lev", "doc_type")
    stop = list(stop_words)
    return words.where(~F.col("term").isin(stop)) if stop else words


def all_postings(elements: DataFrame, stop_words: Iterable[str] = ()) -> DataFrame:
    return label_postings(elements).unionByName(word_postings(elements, stop_words))


def top_words(words: DataFrame, k: int) -> DataFrame:
    """The k words with most postings."""
    return words.groupBy("term").count().orderBy(F.col("count").desc(), "term").limit(k)


def without_stop_words(words: DataFrame, stop: DataFrame) -> DataFrame:
    return words.join(F.broadcast(stop.select("term")), "term", "left_anti")


def select_term(postings: DataFrame, kind: str, term: str) -> DataFrame:
    return postings.where((F.col("kind") == kind) & (F.col("term") == term))


def in_range(postings: DataFrame, lo: tuple[int, int], hi: tuple[int, int]) -> DataFrame:
    """Postings of documents from ``lo`` to ``hi`` (publisher, document); the bounds on p reach the scan."""
    doc = F.struct("p", "d")
    bound = lambda x: F.struct(F.lit(x[0]).alias("p"), F.lit(x[1]).cast("long").alias("d"))
    return postings.where(F.col("p").between(lo[0], hi[0]) & (doc >= bound(lo)) & (doc <= bound(hi)))


def coarsen(postings: DataFrame) -> DataFrame:
    """The imprecise index that knows documents only."""
    return postings.select("kind", "term", "p", "d").distinct()


def list_sizes(postings: DataFrame) -> DataFrame:
    return postings.groupBy("kind", "term").agg(F.count("*").alias("n"))
