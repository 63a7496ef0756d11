"""Publication as a stream: event times with a watermark, repeated publications dropped, versions, windows and state."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle, StreamingQuery

from arbordex.operators.postings import all_postings, label_postings
from arbordex.sources.publish import event_rows, utc
from arbordex.sources.store import Store, replace_docs


def read_events(spark: SparkSession, sf_dir: str, schema=None) -> DataFrame:
    """The events table as a file stream."""
    path = f"{sf_dir}/events.parquet"
    schema = schema or spark.read.parquet(path).schema
    # A file stream wants a folder; a single file is named by a pattern over its folder.
    return spark.readStream.schema(schema).parquet(f"{sf_dir}/event[s].parquet")


def publish(events: DataFrame, delay: str = "10 minutes") -> DataFrame:
    """Elements of each event once: repeats of a document's version inside the watermark are dropped, late ones too."""
    timed = events.withColumn("ts", utc("ts").cast("timestamp")).withWatermark("ts", delay)
    once = timed.dropDuplicatesWithinWatermark(["user_id", "event_id"])
    return event_rows(once)


def late_rows(events: DataFrame, seen_until) -> DataFrame:
    """Rows of a batch that are older than what is already final, for a side table."""
    return events.where(utc("ts") < F.lit(seen_until))


def traffic(events: DataFrame, size: str, slide: str | None = None, delay: str = "10 minutes") -> DataFrame:
    """``window_start, n`` publications per tumbling or sliding window."""
    timed = events.select(utc("ts").alias("ts")).withWatermark("ts", delay)
    return timed.groupBy(F.window("ts", size, slide or size).alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("window_start"), "n")


def sessions(events: DataFrame, gap: str, delay: str = "10 minutes") -> DataFrame:
    timed = events.select(utc("ts").alias("ts"), "user_id").withWatermark("ts", delay)
    return timed.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", "n")


def upsert(events: DataFrame, store: Callable[[DataFrame], None], modulo: int = 1000) -> Callable[[DataFrame, int], None]:
    """A ``foreachBatch`` function: of each batch the newest version of a document goes to ``store``, which replaces."""

    def one(batch: DataFrame, _: int) -> None:
        store(replace_docs(event_rows(batch).withColumn("d", F.col("d") % modulo)))

    return one


def append_to(store: Store) -> Callable[[DataFrame, int], None]:
    """A ``foreachBatch`` function that appends the postings of a batch of elements."""
    return lambda batch, _: store.append(all_postings(batch).select("kind", "term", "p", "d", "start_tag", "end_tag", "lev", "doc_type"))


def match_new(elements: DataFrame, run: Callable[[DataFrame], DataFrame], sink: Callable[[DataFrame, int], None]) -> StreamingQuery:
    """A standing pattern: patterns are about single documents, so each batch answers for its own documents."""
    return elements.writeStream.foreachBatch(lambda batch, i: sink(run(batch), i)).trigger(availableNow=True).start()


class TermCounts(StatefulProcessor):
    """Postings per term, block fill and a signal when a block is full; counts live in keyed state."""

    def __init__(self, bound: int = 1000):
        self.bound = bound

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.count = handle.getValueState("count", "n long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer_values) -> Iterator[pd.DataFrame]:
        before = self.count.get()[0] if self.count.exists() else 0
        now = before + sum(len(r) for r in rows)
        self.count.update((now,))
        yield pd.DataFrame({"term": [key[0]], "n": [now], "split": [now // self.bound > before // self.bound]})

    def close(self) -> None:
        pass


def term_state(elements: DataFrame, bound: int = 1000) -> DataFrame:
    """``term, n, split`` per term and batch (needs a state store with column families)."""
    postings = label_postings(elements)
    return postings.groupBy("term").transformWithStateInPandas(TermCounts(bound), "term string, n long, split boolean", "Update", "None")


def run_once(stream: DataFrame, name: str, mode: str, checkpoint: str) -> DataFrame:
    """Everything that is there now: appended rows through files beside the checkpoint, other modes through a memory table (aggregates only)."""
    spark = stream.sparkSession
    writer = stream.writeStream.queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True)
    key = "spark.sql.shuffle.partitions"
    before = spark.conf.get(key)
    # The state has one store a partition, each with files of its own in every batch; the number is fixed when the query starts.
    spark.conf.set(key, str(min(int(before), 4 * spark.sparkContext.defaultParallelism)))
    try:
        if mode == "append":
            started = writer.format("parquet").option("path", f"{checkpoint}_rows").start()
        else:
            started = writer.format("memory").start()
    finally:
        spark.conf.set(key, before)
    started.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{checkpoint}_rows") if mode == "append" else spark.table(name)
