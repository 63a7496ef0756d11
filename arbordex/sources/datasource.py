"""A stored index as a Spark data source: ``spark.read.format("arbordex")``, one partition per bucket, filters pushed."""

from __future__ import annotations

import os
from collections.abc import Iterable, Iterator

import pyarrow.dataset as ds
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, GreaterThanOrEqual, In, InputPartition, LessThanOrEqual


class Bucket(InputPartition):
    def __init__(self, folder: str):
        super().__init__(folder)


class PostingSource(DataSource):
    """Reads what ``Store`` wrote. Options: ``path``. Equality and range filters on kind, term, p and d reach the files."""

    @classmethod
    def name(cls) -> str:
        return "arbordex"

    def schema(self) -> str:
        return "kind string, term string, p int, d bigint, start_tag int, end_tag int, lev int, doc_type string"

    def reader(self, schema) -> PostingReader:
        return PostingReader(self.options["path"], schema.fieldNames())


class PostingReader(DataSourceReader):
    def __init__(self, path: str, names: list[str]):
        self.path, self.names, self.filters = path, names, []

    def pushFilters(self, filters: list[Filter]) -> Iterable[Filter]:
        for f in filters:
            if isinstance(f, (EqualTo, In, GreaterThanOrEqual, LessThanOrEqual)) and f.attribute[0] in ("kind", "term", "p", "d"):
                self.filters.append(f)
            else:
                yield f

    def _condition(self):
        out = None
        for f in self.filters:
            column = ds.field(f.attribute[0])
            one = column == f.value if isinstance(f, EqualTo) else column.isin(list(f.value)) if isinstance(f, In) else column >= f.value if isinstance(f, GreaterThanOrEqual) else column <= f.value
            out = one if out is None else out & one
        return out

    def partitions(self) -> list[Bucket]:
        return [Bucket(os.path.join(self.path, x)) for x in sorted(os.listdir(self.path)) if x.startswith("term_bucket=")]

    def read(self, partition: Bucket) -> Iterator:
        yield from ds.dataset(partition.value, format="parquet").scanner(columns=self.names, filter=self._condition()).to_batches()


def register(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")  # a session setting, needed for pushFilters
    spark.dataSource.register(PostingSource)
