"""The SQL surface: functions, table functions and views."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Row, SparkSession
from pyspark.sql.functions import AnalyzeArgument, AnalyzeResult, OrderingColumn, PartitioningColumn, udtf
from pyspark.sql.types import IntegerType, LongType, StructType

from arbordex.sources.markup import html_elements


@udtf(returnType="start_tag int, end_tag int, lev int, label string, text string")
class HtmlTags:
    """``html_tags(html)``: elements of one page."""

    def eval(self, html: str) -> Iterator[tuple]:
        yield from html_elements(html)


@udtf
class TwigMatch:
    """``twig_match(TABLE(postings), 'a//b')``: answers of a path over label postings with columns p, d, start_tag, end_tag, lev, term."""

    @staticmethod
    def analyze(rows: AnalyzeArgument, pattern: AnalyzeArgument) -> AnalyzeResult:
        from arbordex.plans.pattern import flatten, parse

        n = len(flatten(parse(pattern.value)))
        schema = StructType().add("p", IntegerType()).add("d", LongType())
        for k in range(n):
            schema = schema.add(f"s{k}", IntegerType())
        return AnalyzeResult(schema=schema, partitionBy=[PartitioningColumn("p"), PartitioningColumn("d")], orderBy=[OrderingColumn("start_tag")])

    def __init__(self):
        self.rows: list[tuple] = []
        self.nodes = None

    def eval(self, row: Row, pattern: str) -> None:
        from arbordex.plans.pattern import flatten, parse

        if self.nodes is None:
            self.nodes = flatten(parse(pattern))
        self.rows.append((row["p"], row["d"], row["start_tag"], row["end_tag"], row["lev"], row["term"]))

    def terminate(self) -> Iterator[tuple]:
        if not self.rows:
            return
        partial = [()]
        for f in self.nodes:
            mine = [r for r in self.rows if r[5] == f.term]
            partial = [(*t, r) for t in partial for r in mine if f.parent is None or (t[f.parent][2] < r[2] < t[f.parent][3] and (f.axis != "child" or t[f.parent][4] + 1 == r[4]))]
        for t in partial:
            yield (self.rows[0][0], self.rows[0][1], *(r[2] for r in t))


def cover_udf(l: int):
    """The Arrow alternative to the cover column: the number of pieces, worked out in numpy."""
    from pyspark.sql.functions import arrow_udf

    import numpy as np

    from arbordex.operators.structfilter import np_cover

    @arrow_udf("int")
    def pieces(start: pa.Array, end: pa.Array) -> pa.Array:
        row, _, _ = np_cover(start.to_numpy().astype(np.int64), end.to_numpy().astype(np.int64), l)
        return pa.array(np.bincount(row, minlength=len(start)).astype(np.int32))

    return pieces


def register(spark: SparkSession) -> None:
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION is_ancestor(a_start INT, a_end INT, b_start INT) RETURNS BOOLEAN RETURN a_start < b_start AND b_start < a_end")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION is_parent(a_start INT, a_end INT, a_lev INT, b_start INT, b_lev INT) RETURNS BOOLEAN RETURN a_start < b_start AND b_start < a_end AND a_lev + 1 = b_lev")
    spark.udtf.register("html_tags", HtmlTags)
    spark.udtf.register("twig_match", TwigMatch)


def views(frames: dict[str, DataFrame]) -> None:
    for name, frame in frames.items():
        frame.createOrReplaceTempView(name)
