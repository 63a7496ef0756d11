"""Runs the experiments at one scale and prints a line of JSON for each: ``python experiments.py [sf_dir] [name ...]``."""

from __future__ import annotations

import json
import sys
import tempfile
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from arbordex import metrics, workloads
from arbordex.operators import calls, twig
from arbordex.plans.pattern import parse
from arbordex.sources import publish, store
from arbordex.workloads import RARE


def shares(df) -> dict[str, float]:
    """Each strategy's bytes over the conventional ones, the filters' part in brackets."""
    rows = df.collect()
    base = sum(r.bytes for r in rows if r.strategy == "conventional")
    out: dict[str, list[float]] = {}
    for r in rows:
        x = out.setdefault(r.strategy, [0.0, 0.0])
        x[0] += r.bytes / base
        x[1] += r.bytes / base * (r.component != "postings")
    return {s: f"{a:.3f} ({b:.3f})" for s, (a, b) in out.items()}


def publishing(spark, sf):
    """Entries touched by rewriting and by appending, and messages with and without batches."""
    rows = workloads.order_postings(spark, sf)
    cost = store.publish_cost(rows, 10).agg(F.sum("touched_put").alias("put"), F.sum("touched_append").alias("append")).first()
    sent = store.plan_messages(rows, 1000).agg(F.sum("n_postings").alias("single"), F.sum("n_messages").alias("batched")).first()
    return cost.asDict() | sent.asDict() | {"put_over_append": round(cost["put"] / cost["append"], 2)}


def indexing(spark, sf):
    out = {}
    for publishers, sites, with_blocks in ((1, 16, False), (8, 16, False), (8, 64, False), (8, 16, True)):
        got = workloads.indexing_time(spark, sf, publishers, sites, with_blocks, tempfile.mkdtemp())
        out[f"publishers {publishers}, sites {sites}{', blocks' if with_blocks else ''}"] = round(got["seconds"], 1)
    return out


def response(spark, sf):
    """Seconds over a stored index, with and without blocks, and the largest fragment that one owner holds."""
    root = parse(f"order//supplier[word({RARE})]")
    rows = workloads.order_postings(spark, sf, ["order", "supplier"], [RARE]).cache()
    rows.count()
    from arbordex.operators import blocks
    from arbordex.plans.pattern import flatten

    lists = {f.n: rows.where((F.col("kind") == f.kind) & (F.col("term") == f.term)) for f in flatten(root)}
    tagged = blocks.build(rows).cache()
    directory = blocks.directory(tagged).cache()
    directory.count()
    timed = lambda fn: round(metrics.time_query(fn, 3)["median_s"], 2)
    out = {m: timed(lambda m=m: twig.project(twig.match(root, lists, m), root)) for m in ("reduced", "cascade", "stack")}
    out["blocks"] = timed(lambda: twig.project(blocks.match(root, tagged, directory), root))
    plain = metrics.owner_skew(rows, 16).agg(F.max("rows")).first()[0]
    spread = metrics.owner_skew(tagged, 16, blocks.block_key(F.col("term"), F.col("block_no"))).agg(F.max("rows")).first()[0]
    return out | {"largest fragment, plain": plain, "largest fragment, blocks": spread}


def placement(spark, sf):
    return {r.placement: f"{r.fetched} of {r.blocks} blocks fetched" for r in workloads.random_vs_ordered(spark, sf).collect()}


def pruning(spark, sf):
    return workloads.range_pruning(spark, sf).first().asDict()


def traffic(spark, sf):
    """Bytes that 50 queries ship, at growing volumes."""
    total = workloads.query_mix(spark, sf).agg(F.sum("bytes")).first()[0]
    return {"mb": round(total / 1e6, 1), "rows_indexed": workloads.order_postings(spark, sf).count()}


def covers(spark, sf):
    return {r.collection: f"{r.pieces / r.n:.2f} of {r.two_l}" for r in workloads.cover_sizes(spark, sf).collect()}


def sensitivity(spark, sf):
    return {f"{r.side} {r.fp}": round(r.wrong / r.nonmembers, 4) for r in workloads.filter_sensitivity(spark, sf).collect()}


def traces(spark, sf):
    return {f"c={r.c or 'one trace'}": r.wrong for r in workloads.trace_ablation(spark, sf).collect()}


def reduction(spark, sf):
    return {name: shares(workloads.volumes(spark, sf, text, subset)) for name, text, subset in (
        ("two nodes", f"order[word({RARE})]", None), ("long list", f"order//supplier[word({RARE})]", None), ("branch", f"order[//part]//supplier[word({RARE})]", None),
        ("sub-query", f"order[//part]//supplier[word({RARE})]", [0, 2, 3]), ("star", "line[//quantity][//part][//supplier]", None))} | {"mixed": shares(workloads.reduce_mixed(spark, sf))}


def split_collection(spark, sf):
    c = {k: v.cache() for k, v in calls.doc_calls(spark, sf).items()}
    root = parse("article[/title word(the)][/abstract word(of)]")
    out = {}
    for mode in ("naive", "brute", "call_index", "inline", "skeleton"):
        began = time.perf_counter()
        n = calls.match(root, c["host"], c["virtual"], c["sites"], mode).count()
        out[mode] = f"{n} documents, {time.perf_counter() - began:.1f} s"
    return out


def volumes_grow(spark, sf):
    """Index rows and modelled traffic at one and two copies."""
    root = publish.order_tree(spark, sf, ["supplier"])
    return {f"copies {k}": publish.copies(root, k).count() for k in (1, 2)}


EXPERIMENTS = {f.__name__: f for f in (publishing, indexing, response, placement, pruning, traffic, covers, sensitivity, traces, reduction, split_collection, volumes_grow)}


def main(args: list[str]) -> None:
    sf = args[0] if args else "/root/testdata/sf0.1"
    spark = (
        SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "12g").config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    for name in args[1:] or EXPERIMENTS:
        began = time.perf_counter()
        print(json.dumps({"experiment": name, "sf": sf, "result": EXPERIMENTS[name](spark, sf), "seconds": round(time.perf_counter() - began, 1)}), flush=True)


if __name__ == "__main__":
    main(sys.argv[1:])
