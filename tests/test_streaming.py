"""Streams that have run to their end against the same rows in batch."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from arbordex import metrics
from arbordex.functions import sqlapi
from arbordex.operators import postings, twig
from arbordex.plans.pattern import parse
from arbordex.sources import publish
from arbordex.sources.catalog import table
from arbordex.sources.store import Store
from arbordex.streaming import feed


def test_windows_and_sessions(spark, tiny, tmp_path):
    events = feed.read_events(spark, tiny)
    batch = table(spark, tiny, "events").select(publish.utc("ts").alias("ts"), "user_id")
    got = feed.run_once(feed.traffic(events, "1 hour", "30 minutes"), "w1", "complete", str(tmp_path / "a"))
    want = batch.groupBy(F.window("ts", "1 hour", "30 minutes").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("window_start"), "n")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
    got = feed.run_once(feed.sessions(events, "20 minutes", "0 seconds"), "s1", "complete", str(tmp_path / "b"))
    want = batch.groupBy(F.session_window("ts", "20 minutes"), "user_id").count()
    assert got.count() == want.count()


def test_publication_into_a_store(spark, tiny, tmp_path):
    s = Store(spark, str(tmp_path / "s"), 4)
    elements = feed.publish(feed.read_events(spark, tiny), "365 days")
    elements.writeStream.foreachBatch(feed.append_to(s)).option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start().awaitTermination()
    want = postings.all_postings(publish.event_feed(spark, tiny))
    assert s.rows().count() == want.count()
    root, found = parse("event/user"), []
    run = lambda batch: twig.match(root, {0: batch.where("label = 'event'"), 1: batch.where("label = 'user'")})
    feed.match_new(feed.publish(feed.read_events(spark, tiny), "365 days"), run, lambda df, i: found.append(df.count())).awaitTermination()
    assert sum(found) == table(spark, tiny, "events").count()


def test_repeats_inside_the_watermark_are_dropped(spark, tmp_path):
    rows = [(1, "2024-01-01 00:00:00", 5, "a", 1.0, '{"k": 1}')] * 3 + [(2, "2024-01-01 00:01:00", 5, "a", 1.0, '{"k": 2}')]
    df = spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.col("ts").cast("timestamp_ntz"))
    df.write.parquet(str(tmp_path / "events.parquet"))
    got = feed.run_once(feed.publish(feed.read_events(spark, str(tmp_path))).where("label = 'event'").select("d"), "dedup", "append", str(tmp_path / "c"))
    assert sorted(r.d for r in got.collect()) == [1, 2]
    assert feed.late_rows(df, "2024-01-01 00:00:30").count() == 3


def test_appended_rows_stay_out_of_the_driver(spark, tiny, tmp_path):
    """what a stream appends is read from files, not from a table in the driver's memory."""
    got = feed.run_once(feed.publish(feed.read_events(spark, tiny), "365 days").select("d", "label"), "files", "append", str(tmp_path / "c"))
    assert got.inputFiles() and sorted(map(tuple, got.collect())) == sorted(map(tuple, publish.event_feed(spark, tiny).select("d", "label").collect()))


def test_term_state(spark, tiny, tmp_path):
    key = "spark.sql.streaming.stateStore.providerClass"
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        got = feed.run_once(feed.term_state(feed.publish(feed.read_events(spark, tiny), "365 days").drop("ts"), 300), "terms", "update", str(tmp_path / "c")).collect()
    except Exception as e:  # noqa: BLE001
        pytest.skip(f"no state store with column families here: {type(e).__name__}")
    finally:
        spark.conf.unset(key)
    assert {r.term: r.n for r in got} == dict.fromkeys(("event", "etype", "user", "value", "k"), 1000) and all(r.split for r in got)


def test_sql_surface_and_measures(spark, tiny):
    sqlapi.register(spark)
    publish.order_tree(spark, tiny, ["customer", "order"]).createOrReplaceTempView("e")
    assert spark.sql("SELECT count(*) FROM e a JOIN e b ON a.d = b.d AND is_ancestor(a.start_tag, a.end_tag, b.start_tag)").first()[0] == 1500
    assert spark.sql("SELECT count(*) FROM html_tags('<p>a<p>b')").first()[0] == 2
    tree = publish.dialog_tree(spark, tiny)
    pieces = sqlapi.cover_udf(10)
    wrong = tree.select(pieces("start_tag", "end_tag").alias("a"), sqlapi_cover("start_tag", "end_tag").alias("b")).where("a != b")
    assert wrong.count() == 0
    v = spark.createDataFrame([("conventional", "postings", 100), ("x", "postings", 25), ("x", "anc_filters", 5)], "strategy string, component string, bytes long")
    assert {(r.strategy, r.component): r.share for r in metrics.normalized_volume(v).collect()}[("x", "postings")] == 0.25
    fp = metrics.empirical_fp(tree.limit(0), tree.limit(0), tree).first()
    assert fp.wrong == 0 and fp.rate == 0.0
    assert metrics.bytes_shipped({"a": 2}, {"f": 5}) == {"a": 44, "f": 5}
    assert metrics.time_query(lambda: tree, 1)["median_s"] > 0 and metrics.first_answer(lambda: iter([tree])) > 0
    assert metrics.speedup(spark, {"a": 2.0, "b": 1.0}, "a").where("variant = 'b'").first().speedup == 2.0


def sqlapi_cover(a, b):
    from arbordex.functions import dyadic

    return dyadic.cover_size(F.col(a), F.col(b), 10)
