"""Dyadic intervals, patterns, markup and filters in plain Python against brute force."""

from __future__ import annotations

import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from arbordex.functions import bloom, dyadic
from arbordex.operators import reducers, structfilter
from arbordex.plans.index_plan import plan
from arbordex.plans.pattern import flatten, parse
from arbordex.sources.markup import html_elements


def test_cover_of_all_intervals(spark):
    l = 5
    rows = [(x, y) for x in range(1, 33) for y in range(x, 33)]
    got = spark.createDataFrame(rows, "x int, y int").select("x", "y", dyadic.cover(F.col("x"), F.col("y"), l).alias("c")).collect()
    for r in got:
        pieces = sorted((p.lvl, p.idx) for p in r.c)
        assert pieces == dyadic.cover_of(r.x, r.y, l)
        assert len(pieces) <= 2 * l
        assert sum(1 << j for j, _ in pieces) == r.y - r.x + 1
    row, lvl, idx = structfilter.np_cover(np.array([x for x, _ in rows]), np.array([y for _, y in rows]), l)
    for k, (x, y) in enumerate(rows):
        assert sorted(zip(lvl[row == k].tolist(), idx[row == k].tolist(), strict=True)) == dyadic.cover_of(x, y, l)


@pytest.mark.parametrize("l", [0, 3, 10])
def test_covers_beyond_the_top_level(spark, l):
    rows = [(1, 3016), (5, 9), (2900, 2901), (1025, 4096), (7, 7)]
    got = spark.createDataFrame(rows, "x int, y int").select("x", "y", dyadic.cover(F.col("x"), F.col("y"), l).alias("c"), dyadic.cover_size(F.col("x"), F.col("y"), l).alias("n")).collect()
    row, lvl, idx = structfilter.np_cover(*(np.array(v) for v in zip(*rows, strict=True)), l)
    for k, r in enumerate(got):
        for pieces in ([(c.lvl, c.idx) for c in r.c], list(zip(lvl[row == k].tolist(), idx[row == k].tolist(), strict=True)), dyadic.cover_of(r.x, r.y, l)):
            assert sorted(at for j, i in pieces for at in range((i << j) + 1, ((i + 1) << j) + 1)) == list(range(r.x, r.y + 1))
            assert len(pieces) == r.n


def test_filters_are_complete_beyond_the_top_level(spark):
    a = spark.createDataFrame([(1, 1, 1, 3016, 0)], "p int, d long, start_tag int, end_tag int, lev int")
    b = spark.createDataFrame([(1, 1, s, s + 1, 1) for s in range(2, 3015, 2)], a.schema)
    late = b.where("start_tag = 2500")
    assert structfilter.probe(a, structfilter.build_desc(late, 0.01, 10)).count() == structfilter.probe_desc_exact(a, late, 10).count() == 1
    assert structfilter.probe(b, structfilter.build_anc(a, 0.2, 10)).count() == structfilter.probe_anc_exact(b, a, 10).count() == b.count()


def test_worked_intervals(spark):
    assert dyadic.cover_of(3, 6, 3) == [(1, 1), (1, 2)]
    assert dyadic.cover_of(1, 7, 3) == [(0, 6), (1, 2), (2, 0)]
    got = spark.range(1).select(dyadic.enclosing(F.lit(4), F.lit(5), 3).alias("c")).first().c
    assert [(p.lvl, p.idx) for p in got] == [(3, 0)]


def test_patterns():
    nodes = flatten(parse("order[//part]//supplier[word(x)]"))
    assert [(f.kind, f.term, f.parent, f.axis) for f in nodes] == [("L", "order", None, "desc"), ("L", "part", 0, "desc"), ("L", "supplier", 0, "desc"), ("W", "x", 2, "or_self")]
    assert parse("a//word(B)") == parse("a[word(b)]")
    assert flatten(parse("turn[role='user']/line"))[1].value == "user"
    with pytest.raises(ValueError):
        parse("a[b")
    with pytest.raises(ValueError):
        parse("a]")


def test_plans():
    p = plan(parse("a[word(the)]/b"), stop_words=["the"])
    assert p.is_complete and not p.is_precise and p.terms == [("L", "a"), ("L", "b")]
    p = plan(parse("a/*/b"))
    assert [(f.term, f.parent, f.axis) for f in p.nodes] == [("a", None, "desc"), ("b", 0, "desc")]
    p = plan(parse("t[='New York']"))
    assert ("W", "york") in p.terms and not p.is_precise


def test_html_rules():
    rows = html_elements("<html><p class=a>one<p>two<br><b>x</p><script>var t='</p>';</script></i></html>")
    labels = [r[3] for r in rows]
    assert labels == ["html", "p", "@class", "p", "br", "b", "script"]
    assert rows[-1][4] == "var t='</p>';"
    tags = sorted(t for r in rows for t in r[:2])
    assert tags == list(range(1, 2 * len(rows) + 1))
    assert html_elements(None) == [] and html_elements("") == [] and html_elements("plain") == []


def test_bloom_sizes():
    n, k = bloom.size(1000, 0.01)
    assert 9585 <= n <= 9586 and k == 7
    assert abs(bloom.expected_fp(1000, n, k) - 0.01) < 0.001


def test_bounds():
    for fp in (0.05, 0.2):
        for c in (4, 8, None):
            assert structfilter.bound_conjunctive(fp, 20, c) <= structfilter.bound_printed(fp, 20, c) + 1e-12
    for c in (2, 4):
        for j, e in enumerate(structfilter.level_effect(2**-c, c, 20)):
            assert e <= 2**-c + 1e-12 or j == 0


def test_choice_is_never_worse_than_shipping_everything():
    nodes = flatten(parse("a[//b]//c[word(w)]"))
    sizes = {0: 15000, 1: 60000, 2: 60000, 3: 700}
    strategy, keep = reducers.choose(nodes, sizes, 10)
    assert strategy == "bottomup" and 3 in keep
    part = reducers.sub_pattern(nodes, keep)
    assert reducers.estimate(part, {n: sizes[n] for n in keep}, strategy, 10) + sum(22 * sizes[n] for n in sizes if n not in keep) <= 22 * sum(sizes.values())
    assert reducers.choose(nodes, dict.fromkeys(range(4), 1000), 10)[0] in ("conventional", "topdown")
    assert reducers.choose(nodes, sizes, 10, "sizes") == ("bottomup", [0, 2, 3])


def test_hash_is_the_same_in_columns_and_numpy(spark):
    rng = random.Random(3)
    rows = [tuple(rng.randrange(1 << 30) for _ in range(5)) for _ in range(200)]
    cols = "p long, d long, lvl long, idx long, trace long"
    got = [r.h for r in spark.createDataFrame(rows, cols).select(bloom.hash1(*(F.col(c) for c in ("p", "d", "lvl", "idx", "trace"))).alias("h")).collect()]
    want = bloom.hash1(*(np.array([r[k] for r in rows], dtype=np.int64) for k in range(5)))
    assert sorted(got) == sorted(want.tolist()) and math.prod(x < bloom.M for x in got)
