"""The experiments, on the collections that the given tables make."""

from __future__ import annotations

import tempfile
from collections import Counter
from collections.abc import Iterable
from random import Random

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from arbordex import metrics
from arbordex.lineage import cut
from arbordex.operators import blocks, calls, postings, reducers, structfilter, twig
from arbordex.operators.postings import SID
from arbordex.plans.pattern import Flat, Node, flatten, labels, parse
from arbordex.sources import publish
from arbordex.sources.catalog import table
from arbordex.sources.publish import ORDER_HEADER, ORDER_LINE

#: A rare word (one supplier, and one customer), and the levels that cover the documents of two collections.
RARE = "000000007"
L_ORDER, L_GEO = 10, 20
TEXTS = tuple(x[0] for x in (*ORDER_HEADER, *ORDER_LINE) if x[4])


def order_postings(spark: SparkSession, sf_dir: str, only_labels: Iterable[str] | None = None, only_words: Iterable[str] | None = None) -> DataFrame:
    """Label and word postings of the orders; restricted lists are cut down before anything is exploded."""
    tree = publish.order_tree(spark, sf_dir, only_labels)
    out = postings.label_postings(tree)
    if only_words is None:
        return out.unionByName(postings.word_postings(publish.order_tree(spark, sf_dir, TEXTS)))
    words = list(only_words)
    if words:
        # A text without the word as a substring has no posting of it: most texts are dropped before they are cut into words.
        hit = F.lit(False)
        for w in words:
            hit = hit | F.contains(F.lower("text"), F.lit(w))
        found = postings.word_postings(publish.order_tree(spark, sf_dir, TEXTS).where(hit))
        out = out.unionByName(found.where(F.col("term").isin(words)))
    return out


def order_lists(spark: SparkSession, sf_dir: str, pattern: Node) -> dict[int, DataFrame]:
    """The list of each node of a pattern over the orders."""
    nodes = flatten(pattern)
    rows = cut(order_postings(spark, sf_dir, labels(pattern), {f.term for f in nodes if f.kind == "W"}))  # as a store would hold them
    return {f.n: rows.where((F.col("kind") == f.kind) & (F.col("term") == f.term)).select(*SID) for f in nodes}


def order_blocks(spark: SparkSession, sf_dir: str, pattern: Node, max_rows: int = 1000, **how) -> DataFrame:
    rows = cut(order_postings(spark, sf_dir, labels(pattern), {f.term for f in flatten(pattern) if f.kind == "W"}))  # as a store would hold them
    return cut(blocks.build(rows, max_rows, **how))


def by_waves(spark: SparkSession, sf_dir: str, pattern: Node, degree: int = 4, wave: int = 64) -> DataFrame:
    """The block-vector join with ``degree`` parts at work, put together again."""
    b = order_blocks(spark, sf_dir, pattern)
    out = None
    for part in blocks.match_in_waves(pattern, b, cut(blocks.directory(b)), degree, wave):
        out = part if out is None else out.unionByName(part)
    if out is None:
        return by_blocks(spark, sf_dir, pattern)
    return twig.project(out, pattern)


def by_blocks(spark: SparkSession, sf_dir: str, pattern: Node) -> DataFrame:
    b = order_blocks(spark, sf_dir, pattern)
    return twig.project(blocks.match(pattern, b, cut(blocks.directory(b))), pattern)


def flagship(spark: SparkSession, sf_dir: str, text: str = f"order//supplier[word({RARE})]") -> DataFrame:
    """A long-list keyword path: ordered blocks pruned by their vectors, a bottom-up reducer, the holistic join."""
    root = parse(text)
    nodes = flatten(root)
    b = order_blocks(spark, sf_dir, root)
    d = cut(blocks.directory(b))
    terms = sorted({(f.kind, f.term) for f in nodes})
    kept = blocks.prune(d, terms, "vector").where("kept").select("kind", "term", "block_no")
    rows = b.join(kept, ["kind", "term", "block_no"], "left_semi")
    lists = {f.n: rows.where((F.col("kind") == f.kind) & (F.col("term") == f.term)).select(*SID) for f in nodes}
    reduced = reducers.reduce_bottomup(nodes, lists, L_ORDER)
    return twig.project(reducers.evaluate(nodes, reduced), root)


def corpus(spark: SparkSession, sf_dir: str, copies: int = 1) -> DataFrame:
    return publish.copies(publish.order_tree(spark, sf_dir), copies)


def long_lists(spark: SparkSession, sf_dir: str, top: int = 20) -> DataFrame:
    return metrics.list_sizes(order_postings(spark, sf_dir), top)


def indexing_time(spark: SparkSession, sf_dir: str, publishers: int, sites: int, with_blocks: bool, path: str) -> dict[str, float]:
    """Seconds to publish the orders into a store of so many sites from so many publishers at once."""
    from arbordex.sources.store import Store

    def run() -> None:
        rows = order_postings(spark, sf_dir).repartition(publishers)
        if with_blocks:
            rows = blocks.build(rows).drop("block_no")
        Store(spark, path, sites).build(rows)

    return metrics.time_publish(run, publishers, sites)


def response_time(spark: SparkSession, sf_dir: str, with_blocks: bool = True, repeats: int = 3) -> dict[str, float]:
    root = parse(f"order//supplier[word({RARE})]")
    run = (lambda: by_blocks(spark, sf_dir, root)) if with_blocks else (lambda: twig.project(twig.match(root, order_lists(spark, sf_dir, root)), root))
    return metrics.time_query(run, repeats)


def random_vs_ordered(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``placement, blocks, fetched``: what a three-list query has to fetch under either placement."""
    rows = order_postings(spark, sf_dir, ["order", "supplier"], [RARE])
    terms = [("L", "order"), ("L", "supplier"), ("W", RARE)]
    out = None
    for name, b in (("ordered", blocks.build(rows)), ("random", blocks.at_random(rows, 16))):
        use = metrics.block_usage(blocks.prune(blocks.directory(b), terms)).select(F.lit(name).alias("placement"), "blocks", "fetched")
        out = use if out is None else out.unionByName(use)
    return out


def range_pruning(spark: SparkSession, sf_dir: str, nation: int = 3) -> DataFrame:
    """``blocks, fetched, pruned`` when one list lies in a single publisher."""
    rows = order_postings(spark, sf_dir, ["order", "supplier"], [])
    rows = rows.where((F.col("term") == "supplier") | (F.col("p") == nation))
    return metrics.block_usage(blocks.prune(blocks.directory(blocks.build(rows)), [("L", "order"), ("L", "supplier")]))


def type_pruning(spark: SparkSession, sf_dir: str, words: tuple[str, str] = ("der", "the")) -> DataFrame:
    """``term, rows_before, rows_after``: postings left once lists of types that the other word never has are skipped."""
    found = postings.word_postings(publish.text_tree(spark, sf_dir, ["lang", "source", "sent"])).where(F.col("term").isin(list(words)))
    types = found.select("term", "doc_type").distinct().groupBy("doc_type").count().where(F.col("count") == len(words)).select("doc_type", F.lit(True).alias("both"))
    return found.join(F.broadcast(types), "doc_type", "left").groupBy("term").agg(F.count("*").alias("rows_before"), F.count("both").alias("rows_after"))


def mix_patterns(n: int = 50, seed: int = 42) -> list[str]:
    """Seeded paths; each has a long list (lines, parts, suppliers) at its end."""
    rng = Random(seed)
    long = ["line", "part", "supplier", "quantity", "shipdate", "brand", "sname", "nname"]
    return [f"order//{rng.choice(long)}[word({rng.choice(['000000007', 'brand', 'economy', 'nation', 'africa', '1997'])})]" for _ in range(n)]


def query_mix(spark: SparkSession, sf_dir: str, n: int = 50, seed: int = 42) -> DataFrame:
    """``window_start, bytes``: all lists of n queries shipped, one query each six seconds, by minute."""
    from datetime import datetime, timedelta

    sizes = metrics.list_sizes(order_postings(spark, sf_dir))
    rows = [(i, f.kind, f.term, datetime(2024, 1, 1) + timedelta(seconds=6 * i)) for i, text in enumerate(mix_patterns(n, seed)) for f in flatten(parse(text))]
    asked = spark.createDataFrame(rows, "q int, kind string, term string, ts timestamp_ntz")
    shipped = F.broadcast(asked).join(sizes, ["kind", "term"], "left").select("ts", (F.coalesce("n", F.lit(0)) * structfilter.POSTING_BYTES).alias("bytes"))
    return metrics.traffic(shipped, "1 minute")


def query_mix_volumes(spark: SparkSession, sf_dir: str, volumes: tuple[int, ...] = (1, 2, 3, 4), n: int = 50, seed: int = 42) -> DataFrame:
    """``volume, postings, bytes``: the same mix over the collection copied so many times."""
    asked = Counter((f.kind, f.term) for text in mix_patterns(n, seed) for f in flatten(parse(text)))
    rows = cut(order_postings(spark, sf_dir, [t for k, t in asked if k == "L"], [t for k, t in asked if k == "W"]))
    times = F.broadcast(spark.createDataFrame([(*key, c) for key, c in asked.items()], "kind string, term string, times long"))
    out = None
    for volume in volumes:
        sizes = metrics.list_sizes(publish.copies(rows, volume)).join(times, ["kind", "term"])
        one = sizes.agg(F.sum("n").alias("postings"), F.sum(F.col("n") * F.col("times") * structfilter.POSTING_BYTES).alias("bytes")).select(F.lit(volume).alias("volume"), "postings", "bytes")
        out = one if out is None else out.unionByName(one)
    return out


def cover_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for name, tree, l in (("order", publish.order_tree, L_ORDER), ("text", publish.text_tree, 14), ("dialog", publish.dialog_tree, 12), ("geo", publish.geo_tree, L_GEO)):
        one = metrics.cover_stats(tree(spark, sf_dir), l).select(F.lit(name).alias("collection"), "n", "pieces", "two_l")
        out = one if out is None else out.unionByName(one)
    return out


def filter_sensitivity(spark: SparkSession, sf_dir: str, fps: tuple[float, ...] = (0.01, 0.05, 0.2, 0.3)) -> DataFrame:
    """``side, fp, wrong, nonmembers``: two lists that never nest, so all that passes is wrong."""
    t = publish.order_tree(spark, sf_dir, ["part", "sname"])
    a, b = (cut(t.where(F.col("label") == x).select(*SID)) for x in ("part", "sname"))
    n_a, n_b = a.count(), b.count()
    anc = structfilter.hashed(structfilter.anc_keys(a, L_ORDER), "anc", L_ORDER, 4)
    desc = structfilter.hashed(structfilter.desc_keys(b, L_ORDER), "desc", L_ORDER, None)
    rows = []
    for fp in fps:
        rows.append(("anc", fp, structfilter.probe(b, structfilter.one_array(anc, fp)).count(), n_b))
        rows.append(("desc", fp, structfilter.probe(a, structfilter.one_array(desc, fp)).count(), n_a))
    return spark.createDataFrame(rows, "side string, fp double, wrong long, nonmembers long")


def trace_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``c, n_bits, kept, wrong``: one trace per key against more traces at higher levels, at equal bits.

    Segments and order states never nest, so everything that a filter lets pass is wrong.
    """
    t = publish.geo_tree(spark, sf_dir)
    a, b = (cut(t.where(F.col("label") == x).select(*SID)) for x in ("segment", "status"))
    exact = cut(twig.has_ancestor(b, a))
    plain = structfilter.build_anc(a, 0.2, L_GEO, None, 1)
    rows = []
    for c in (0, 8, 4, 2):
        f = plain if not c else structfilter.build_anc(a, 0.2, L_GEO, c, 1, plain.n_bits)
        kept = structfilter.probe(b, f)
        wrong = kept.join(exact.select("p", "d", "start_tag"), ["p", "d", "start_tag"], "left_anti").count()
        rows.append((c, f.n_bits, kept.count(), wrong))
    return spark.createDataFrame(rows, "c int, n_bits long, kept long, wrong long")


def volumes(spark: SparkSession, sf_dir: str, text: str, subset: list[int] | None = None) -> DataFrame:
    root = parse(text)
    nodes, lists = flatten(root), order_lists(spark, sf_dir, root)
    if subset:
        named = {"conventional": reducers.conventional(nodes, lists), "sub_bottomup": reducers.reduce_subquery(nodes, lists, subset, L_ORDER)}
    else:
        named = {s: f(nodes, lists, L_ORDER) for s, f in reducers.STRATEGIES.items()}
    return reducers.volume_rows(spark, named)


def reduce_mixed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A label that occurs under several kinds of documents: here the top-down filter has something to remove."""
    trees = [publish.order_tree(spark, sf_dir, ["line"]), publish.text_tree(spark, sf_dir, ["line"]), publish.dialog_tree(spark, sf_dir, ["conv", "line"])]
    rows = publish.mixed(trees)
    lists = {0: cut(rows.where("label = 'conv'").select(*SID)), 1: cut(rows.where("label = 'line'").select(*SID))}
    nodes = [Flat(0, "L", "conv", None, "desc"), Flat(1, "L", "line", 0, "desc")]
    return reducers.volume_rows(spark, {s: f(nodes, lists, 14) for s, f in reducers.STRATEGIES.items()})


def choices(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``pattern, model, strategy, nodes``."""
    rows = []
    for text in (f"order[word({RARE})]", f"order//supplier[word({RARE})]", f"order[//part]//supplier[word({RARE})]"):
        root = parse(text)
        sizes = {n: r.count() for n, r in order_lists(spark, sf_dir, root).items()}
        for model in ("sizes", "bytes"):
            strategy, keep = reducers.choose(flatten(root), sizes, L_ORDER, model)
            rows.append((text, model, strategy, ",".join(map(str, keep))))
    return spark.createDataFrame(rows, "pattern string, model string, strategy string, nodes string")


def calls_quality(spark: SparkSession, sf_dir: str, text: str) -> DataFrame:
    c = calls.doc_calls(spark, sf_dir)
    root = parse(text)
    truth = calls.match(root, c["host"], c["virtual"], c["sites"], "inline")
    out = None
    for mode in ("naive", "brute", "call_index"):
        one = metrics.quality(calls.match(root, c["host"], c["virtual"], c["sites"], mode), truth).select(F.lit(mode).alias("mode"), "tp", "fp", "fn")
        out = one if out is None else out.unionByName(one)
    return out


def index_size_tradeoff(spark: SparkSession, sf_dir: str) -> DataFrame:
    full = order_postings(spark, sf_dir)
    host = postings.all_postings(publish.order_tree(spark, sf_dir, calls=True))
    return metrics.index_size({"full": full, "coarse": postings.coarsen(full), "host_only": host})


def stream_postings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events published as a stream that has run to its end: the postings must be those of the batch."""
    from arbordex.streaming import feed

    name = f"stream_postings_{Random().randrange(1 << 40)}"
    rows = postings.label_postings(feed.publish(feed.read_events(spark, sf_dir), "365 days")).select("term", "p", "d", "start_tag")
    return feed.run_once(rows, name, "append", tempfile.mkdtemp() if not _shared(spark) else f"{_shared(spark)}/{name}")


def stream_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Publications per hour, counted by the stream that has run to its end."""
    from arbordex.streaming import feed

    name = f"stream_windows_{Random().randrange(1 << 40)}"
    rows = feed.traffic(feed.read_events(spark, sf_dir), "1 hour", delay="365 days")
    return feed.run_once(rows, name, "complete", tempfile.mkdtemp() if not _shared(spark) else f"{_shared(spark)}/{name}")


def stream_upsert(spark: SparkSession, sf_dir: str) -> DataFrame:
    from arbordex.sources.store import replace_docs
    from arbordex.streaming import feed

    state: list[DataFrame] = []

    def put(batch: DataFrame) -> None:
        whole = batch if not state else state[-1].unionByName(batch)
        state.append(cut(replace_docs(whole)))

    events = feed.read_events(spark, sf_dir)
    name = f"upsert_{Random().randrange(1 << 40)}"
    where = f"{_shared(spark)}/{name}" if _shared(spark) else tempfile.mkdtemp()
    events.writeStream.foreachBatch(feed.upsert(events, put)).option("checkpointLocation", where).trigger(availableNow=True).start().awaitTermination()
    return state[-1].where("label = 'event'").select("p", "d", "version")


def _shared(spark: SparkSession) -> str | None:
    return spark.conf.get("spark.checkpoint.dir", None)
