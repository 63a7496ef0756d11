"""Structural joins, filters, blocks and calls on random trees against brute force."""

from __future__ import annotations

import random
from functools import reduce

import pytest
from pyspark.sql import functions as F

from arbordex.operators import blocks, calls, numbering, postings, structfilter, twig
from arbordex.plans.pattern import flatten, parse
from arbordex.sources import publish
from arbordex.sources.markup import from_xml_text
from arbordex.sources.store import Store

ELEMENTS = "p int, d long, start_tag int, end_tag int, lev int, label string, text string, doc_type string"


def tree(rng: random.Random, d: int) -> list[tuple]:
    out, tag = [], 0
    left = rng.randrange(3, 40)

    def grow(lev: int) -> None:
        nonlocal tag, left
        left -= 1
        tag += 1
        at = len(out)
        start = tag
        out.append(None)
        while left > 0 and lev < 8 and rng.random() < 0.6:
            grow(lev + 1)
        tag += 1
        out[at] = (d % 3, d, start, tag, lev, rng.choice("abc"), rng.choice(["x y", "z", None]), "t")

    grow(1)
    return out


@pytest.fixture(scope="module")
def forest(spark):
    rng = random.Random(7)
    rows = [e for d in range(120) for e in tree(rng, d)]
    return rows, spark.createDataFrame(rows, ELEMENTS).cache()


def below(a, b, axis):
    if a[:2] != b[:2]:
        return False
    if axis == "or_self":
        return a[2] <= b[2] < a[3]
    return a[2] < b[2] < a[3] and (axis != "child" or a[4] + 1 == b[4])


def starts(df):
    return sorted((r.p, r.d, r.start_tag) for r in df.collect())


@pytest.mark.parametrize("axis", ["desc", "child", "or_self"])
def test_semi_joins(forest, axis):
    rows, df = forest
    la, lb = [r for r in rows if r[5] == "a"], [r for r in rows if r[5] in "ab"]
    a, b = df.where("label = 'a'").select(*postings.SID), df.where("label IN ('a', 'b')").select(*postings.SID)
    assert starts(twig.keep_below(b, a, axis)) == sorted(y[:3] for y in lb if any(below(x, y, axis) for x in la))
    assert starts(twig.keep_above(a, b, axis)) == sorted(x[:3] for x in la if any(below(x, y, axis) for y in lb))
    if axis == "desc":
        assert starts(twig.has_ancestor(b, a, anti=True)) == sorted(y[:3] for y in lb if not any(below(x, y, axis) for x in la))
        assert starts(twig.has_ancestor(b, a, slices=5)) == sorted(y[:3] for y in lb if any(below(x, y, axis) for x in la))
        assert twig.has_ancestor(b, a.limit(0)).count() == 0


@pytest.mark.parametrize("text", ["a//b", "a/b", "a[//b][/c]//a", "a[word(x)]//b", "a//a"])
def test_methods_agree(forest, text):
    rows, df = forest
    root = parse(text)
    nodes = flatten(root)
    words = postings.word_postings(df)
    lists = {f.n: (df.where(F.col("label") == f.term) if f.kind == "L" else words.where(F.col("term") == f.term)).select(*postings.SID) for f in nodes}
    brute = [()]
    for f in nodes:
        mine = [r for r in rows if (r[5] == f.term if f.kind == "L" else r[6] is not None and f.term in r[6].split())]
        brute = [(*t, r) for t in brute for r in mine if f.parent is None or below(t[f.parent], r, f.axis)]
    keep = [f.n for f in nodes if f.kind == "L"]
    want = sorted({(*t[0][:2], *(t[n][2] for n in keep)) for t in brute})
    for method in ("reduced", "cascade", "stack", "nested_loop"):
        got = sorted(tuple(r) for r in twig.project(twig.match(root, lists, method), root).collect())
        assert got == want, method
    tagged = postings.all_postings(df)
    b = blocks.build(tagged, 10)
    got = sorted(tuple(r) for r in twig.project(blocks.match(root, b, blocks.directory(b)), root).collect())
    assert got == want


def test_filters_lose_nothing_and_exact_forms_are_exact(forest):
    rows, df = forest
    a, b = df.where("label = 'a'").select(*postings.SID), df.where("label = 'b'").select(*postings.SID)
    la, lb = [r for r in rows if r[5] == "a"], [r for r in rows if r[5] == "b"]
    under = sorted(y[:3] for y in lb if any(below(x, y, "or_self") for x in la))
    over = sorted(x[:3] for x in la if any(below(x, y, "or_self") for y in lb))
    assert starts(structfilter.probe_anc_exact(b, a, 7)) == under
    assert starts(structfilter.probe_anc_exact(b, a, 7, "start")) == under
    assert starts(structfilter.probe_desc_exact(a, b, 7)) == over
    assert set(over) <= set(starts(structfilter.probe_desc_exact(a, b, 7, "pieces")))
    for shards in (1, 3):
        for test in ("cover", "start"):
            kept = set(starts(structfilter.probe(b, structfilter.build_anc(a, 0.2, 7, shards=shards), test)))
            assert set(under) <= kept
        kept = set(starts(structfilter.probe(a, structfilter.build_desc(b, 0.05, 7, shards=shards))))
        assert set(over) <= kept
        assert len(kept - set(over)) <= 0.5 * max(1, len(la) - len(over))


def test_literal_descendant_reading_loses_an_answer(spark):
    rows = [(0, 1, 1, 8, 1, "r", None, "t"), (0, 1, 2, 7, 2, "x", None, "t"), (0, 1, 3, 6, 3, "a", None, "t"), (0, 1, 4, 5, 4, "b", None, "t")]
    df = spark.createDataFrame(rows, ELEMENTS)
    a, b = df.where("label = 'a'").select(*postings.SID), df.where("label = 'b'").select(*postings.SID)
    assert structfilter.probe_desc_exact(a, b, 3, "enclosing").count() == 0
    assert structfilter.probe_desc_exact(a, b, 3, "start").count() == 1


def test_blocks_keep_their_promises(forest):
    _, df = forest
    rows = postings.all_postings(df)
    for cut in ("document", "posting"):
        b = blocks.build(rows, 16, cut)
        d = blocks.directory(b)
        assert all(r.n == 0 for r in blocks.validate(b, d, rows).collect())
    terms = [("L", "a"), ("L", "b"), ("W", "z")]
    b = blocks.build(rows, 16)
    bound = blocks.bounds_of(blocks.directory(b), terms).first()
    assert bound.n_vectors <= bound.sum_m - len(terms) + 1
    after = blocks.insert(blocks.build(rows.where("d % 4 != 0"), 16, "posting"), rows.where("d % 4 = 0"), 16)
    assert after.groupBy("kind", "term", "block_no", "part").count().where("count > 16").count() == 0
    assert after.count() == rows.count()


def test_text_round_trip(forest):
    rows, df = forest
    back = from_xml_text(publish.to_xml_text(df), "xml")
    got = sorted((r.p, r.d, r.start_tag, r.end_tag, r.lev, r.label, r.text) for r in back.collect())
    assert [x[:6] for x in got] == sorted(r[:6] for r in rows)
    assert [x[6] for x in got] == [r[6] for r in sorted(rows)]
    assert numbering.tag_violations(df).count() == 0


def test_store(spark, forest, tmp_path):
    _, df = forest
    rows = postings.all_postings(df)
    s = Store(spark, str(tmp_path / "s"), 4).build(rows.where("d < 60"))
    s.append(rows.where("d >= 60 AND d < 90"))
    s.put(rows.where("d >= 90"))
    assert s.rows().count() == rows.count()
    assert s.get("L", "a").count() == df.where("label = 'a'").count()
    s.delete_docs(df.where("d = 5").select("p", "d"))
    assert s.rows().where("d = 5").count() == 0
    assert s.compact(str(tmp_path / "t")).rows().count() == rows.where("d != 5").count()
    assert Store(spark, str(tmp_path / "u"), 4, "unsorted").build(rows).get("W", "z").count() == rows.where("kind = 'W' AND term = 'z'").count()
    from arbordex.sources import datasource

    datasource.register(spark)
    got = spark.read.format("arbordex").option("path", str(tmp_path / "t")).load().where("kind = 'L' AND term = 'b'")
    assert got.count() == df.where("label = 'b' AND d != 5").count()


def test_calls_with_cycle_and_nesting(spark):
    v = calls.VIRTUAL
    host = spark.createDataFrame([(0, 1, 1, 4, 1, "h", None, "t"), (0, 1, 2, 3, 2, "k", None, "t")], ELEMENTS)
    virtual = spark.createDataFrame([(v, 10, 1, 2, 1, "x", None, "x"), (v, 11, 1, 2, 1, "y", "deep", "y")], ELEMENTS)
    site = "call_p int, call_d long, fn string, arg string, p int, d long, start_tag int, end_tag int, lev int"
    rows = [(v, 10, "x", "1", 0, 1, 2, 3, 2), (v, 11, "y", "1", v, 10, 1, 2, 1)]
    sites = spark.createDataFrame(rows, site)
    match = lambda text, s, mode="call_index": calls.match(parse(text), host, virtual, s, mode).count()
    assert match("h//y[word(deep)]", sites) == 1 and match("h//y[word(deep)]", sites, "inline") == 1
    assert match("k/x/y", sites) == 1 and match("h/x", sites) == 0
    assert match("h//y[word(deep)]", sites, "naive") == 0 and match("h//y", sites, "brute") == 1
    cyclic = spark.createDataFrame([*rows, (v, 10, "x", "1", v, 11, 1, 2, 1)], site)
    assert match("h//y[word(deep)]", cyclic) == 1
    with pytest.raises(ValueError):
        calls.inline(host, cyclic, virtual).count()


def rows_written(monkeypatch):
    """Counts the rows of what ``calls`` writes on its way."""
    written = []
    real = calls.cut
    monkeypatch.setattr(calls, "cut", lambda df: written.append((out := real(df)).count()) or out)
    return written


def test_orders_are_spliced_line_by_line(spark, tiny, tmp_path, monkeypatch):
    """The elements of ``inline`` with calls that lead nowhere and orders without lines; neither hosts nor results are written."""
    for name in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem"):
        rows = spark.read.parquet(f"{tiny}/{name}.parquet")
        odd = {"part": "p_partkey % 3 > 0", "supplier": "s_suppkey % 4 > 0", "orders": "o_orderkey % 10 = 0", "lineitem": "l_orderkey % 20 = 0"}
        rows.where(odd.get(name, "true")).write.parquet(f"{tmp_path}/{name}.parquet")
    c = calls.order_calls(spark, str(tmp_path))
    columns = [*postings.SID, "label"]
    want = sorted(map(tuple, calls.inline(c["host"], c["sites"], c["virtual"]).select(*columns).collect()))
    assert sorted(map(tuple, calls.inline_orders(spark, str(tmp_path)).select(*columns).collect())) == want
    some = calls.inline_orders(spark, str(tmp_path), {"nname", "line"}, {"7"}).select(*columns, "text").collect()
    assert {tuple(r)[:6] for r in some if r.label in ("nname", "line")} == {r for r in want if r[5] in ("nname", "line")}
    assert all("7" in (r.text or "7") and (r.text or r.label in ("nname", "line")) for r in some)
    lines = spark.read.parquet(f"{tiny}/lineitem.parquet").count()
    from arbordex import queries

    written = rows_written(monkeypatch)
    assert queries.QUERIES["calls_inline_elements"](spark, tiny).count() > lines and sum(written) < lines


def test_lists_in_one_frame_match_like_lists_apart(spark, forest):
    all_lists = postings.all_postings(forest[1])
    for text in ("a//b[word(z)]", "a[/b][//c]", "a//a/b[word(y)]"):
        nodes = flatten(parse(text))
        of = {f.n: all_lists.where((F.col("kind") == f.kind) & (F.col("term") == f.term)).select(*postings.SID) for f in nodes}
        rows = reduce(lambda x, y: x.unionByName(y), [of[f.n].withColumn("node", F.lit(f.n)) for f in nodes])
        want = sorted(calls.matched(nodes, of, None, None)[0].distinct().collect())
        assert want and sorted(calls.matched_at_once(nodes, rows).distinct().collect()) == want


def test_inlined_pattern_writes_no_list(spark, tiny, monkeypatch):
    from arbordex import queries

    suppliers, line = (spark.read.parquet(f"{tiny}/{name}.parquet") for name in ("supplier", "lineitem"))
    nation = suppliers.agg(F.min("s_nationkey")).first()[0]
    want = line.join(suppliers.where(F.col("s_nationkey") == nation), F.col("l_suppkey") == F.col("s_suppkey")).select("l_orderkey").distinct()
    monkeypatch.setattr(queries, "_SHARED", f"order//supplier//nname[word({nation})]")
    written = rows_written(monkeypatch)
    assert sorted(r.d for r in queries.QUERIES["calls_inline"](spark, tiny).collect()) == sorted(r.l_orderkey for r in want.collect()) != []
    assert sum(written) < line.count()


def test_closure_has_calls_at_any_depth(spark):
    rows = [(calls.VIRTUAL, k + 1, "body", f"x{k}", 1 if k == 0 else calls.VIRTUAL, k, 1, 2, 1) for k in range(11)]
    sites = spark.createDataFrame(rows, "call_p int, call_d long, fn string, arg string, p int, d long, start_tag int, end_tag int, lev int")
    assert calls.close(sites).where("p = 1").agg(F.count("*").alias("n"), F.max("depth").alias("depth")).first() == (11, 11)
    with pytest.raises(ValueError):
        calls.close(sites, 3)


def test_slices_on_both_sides(spark):
    """Whatever the width of the ranges, the semi-joins from above and from below are those of whole documents."""
    rng = random.Random(5)
    for _ in range(4):
        a, b = (lists(spark, rng) for _ in range(2))
        for axis in ("desc", "child"):
            for or_self in (False, True):
                for anti in (False, True):
                    want = starts(twig.has_descendant(a, b, axis, or_self, anti)), starts(twig.has_ancestor(b, a, axis, or_self, anti))
                    for slices in (3, 1000):
                        assert starts(twig.has_descendant(a, b, axis, or_self, anti, slices)) == want[0]
                        assert starts(twig.has_ancestor(b, a, axis, or_self, anti, slices)) == want[1]


def lists(spark, rng):
    """Some elements of three random trees."""
    rows = []
    for d in range(3):
        at = 0

        def grow(lev):
            nonlocal at
            at += 1
            start = at
            for _ in range(rng.randrange(4) if lev < 5 else 0):
                grow(lev + 1)
            at += 1
            if rng.random() < 0.5:
                rows.append((0, d, start, at, lev))  # noqa: B023

        grow(1)
    return spark.createDataFrame(rows, "p int, d long, start_tag int, end_tag int, lev int")


def test_filters_are_cut_into_shards_by_their_size(spark, monkeypatch):
    from arbordex.operators import structfilter

    rng = random.Random(6)
    a, b = lists(spark, rng), lists(spark, rng)
    one = {side: starts(structfilter.probe(x, f)) for side, x, f in (("anc", b, structfilter.build_anc(a, 0.2, 7)), ("desc", a, structfilter.build_desc(b, 0.05, 7)))}
    monkeypatch.setattr(structfilter, "SHARD_BYTES", 4)
    anc, desc = structfilter.build_anc(a, 0.2, 7), structfilter.build_desc(b, 0.05, 7)
    assert anc.shards > 1 and desc.shards > 1 and one
    exact = starts(twig.has_ancestor(b, a)), starts(twig.has_descendant(a, b))
    assert set(exact[0]) <= set(starts(structfilter.probe(b, anc))) and set(exact[1]) <= set(starts(structfilter.probe(a, desc)))


def test_reducers_do_not_depend_on_the_size_of_shards(spark, monkeypatch):
    """a reducer's filter is one array of bits, as in the SQL, whether it goes along with the tasks or ahead of the postings."""
    from arbordex.operators import reducers, structfilter
    from arbordex.plans.pattern import Flat

    rng = random.Random(8)
    rows = {n: lists(spark, rng).cache() for n in (0, 1)}
    nodes = [Flat(0, "L", "a", None, "desc"), Flat(1, "L", "b", 0, "desc")]

    def run():
        r = reducers.reduce_hybrid(nodes, rows, 7)
        return r.anc_bytes, r.desc_bytes, r.counts, {n: starts(x) for n, x in r.lists.items()}

    one = run()
    for name in ("SHARD_BYTES", "SENT_BYTES"):
        monkeypatch.setattr(structfilter, name, 4, raising=False)
    assert run() == one


def test_bits_by_ranges_and_tasks(spark, monkeypatch):
    """the bits of a filter do not depend on how many tasks and ranges set them."""
    from arbordex.functions import bloom
    from arbordex.operators import structfilter

    keys = spark.range(0, 5000, 1, 4).selectExpr("cast(id % 3 AS int) AS p", "id AS d", "cast(id % 11 AS int) AS lvl", "id % 5 AS idx")
    one = structfilter._built(keys, "anc", 0.01, 10, 4, 1)
    whole = sorted(tuple(r) for r in one.words.collect())
    want = bloom.build(keys.withColumn("trace", F.explode(F.sequence(F.lit(1), structfilter.psi_column(F.col("lvl"), 4)))), one.k, one.n_bits, 1)
    assert whole == sorted(tuple(r) for r in want.collect())
    monkeypatch.setattr(structfilter, "SHARD_BYTES", 2048)
    monkeypatch.setattr(structfilter, "PIECE_BYTES", 1024)
    assert sorted(tuple(r) for r in structfilter._built(keys, "anc", 0.01, 10, 4, 1).words.collect()) == whole


def test_sweep_in_ranges(spark):
    """Block vectors do not depend on how many ranges the sweep is cut into; blocks that share a document are refused."""
    rows = [("L", t, n, {"p": 0, "d": lo, "start_tag": 1}, {"p": 0, "d": hi, "start_tag": 9}, 5) for t, cuts in (("a", [(1, 3), (4, 6), (7, 9)]), ("b", [(2, 5), (8, 8)])) for n, (lo, hi) in enumerate(cuts)]
    schema = "kind string, term string, block_no int, lo struct<p:int,d:long,start_tag:int>, hi struct<p:int,d:long,start_tag:int>, rows long"
    directory = spark.createDataFrame(rows, schema)
    before = spark.conf.get("spark.sql.shuffle.partitions")
    for n in ("1", "2", "7"):
        spark.conf.set("spark.sql.shuffle.partitions", n)
        got = sorted((r.b0, r.b1) for r in blocks.vectors(directory, [("L", "a"), ("L", "b")]).collect())
        assert got == [(0, 0), (1, 0), (2, 1)]
    spark.conf.set("spark.sql.shuffle.partitions", before)
    with pytest.raises(ValueError, match="documents"):
        blocks.vectors(spark.createDataFrame([rows[0], (*rows[1][:3], {"p": 0, "d": 3, "start_tag": 2}, *rows[1][4:]), rows[3]], schema), [("L", "a"), ("L", "b")])
    levels = blocks.inner_levels(directory, 2)
    assert sorted((r.term, r.level, r.node) for r in levels.collect()) == [("a", 0, 0), ("a", 0, 1), ("a", 0, 2), ("a", 1, 0), ("a", 1, 1), ("a", 2, 0), ("b", 0, 0), ("b", 0, 1), ("b", 1, 0)]
    assert sorted(tuple(r) for r in blocks.descend(levels, 2, "L", "a", (0, 5), (0, 5)).collect()) == [(0, 1), (1, 0), (2, 0)]


def test_descent_reads_each_level_once(spark):
    """the plan of a descent holds one frame a level, not all levels at each level."""
    rows = [("L", "a", n, {"p": 0, "d": n, "start_tag": 1}, {"p": 0, "d": n, "start_tag": 9}, 5) for n in range(8)]
    directory = spark.createDataFrame(rows, "kind string, term string, block_no int, lo struct<p:int,d:long,start_tag:int>, hi struct<p:int,d:long,start_tag:int>, rows long")
    got = blocks.descend(blocks.inner_levels(directory, 2), 2, "L", "a", (0, 5), (0, 6))
    assert sorted(map(tuple, got.collect())) == [(0, 5), (0, 6), (1, 2), (1, 3), (2, 1), (3, 0)]
    assert got._jdf.queryExecution().optimizedPlan().collectLeaves().size() == 4


def test_waves_grow(spark):
    """every part reads all blocks, so later parts take more block vectors."""
    rows = [("L", t, 0, d, s, e, lev, "t") for d in range(12) for t, s, e, lev in (("a", 1, 4, 1), ("b", 2, 3, 2))]
    b = blocks.build(spark.createDataFrame(rows, "kind string, term string, p int, d long, start_tag int, end_tag int, lev int, doc_type string"), 1).cache()
    root, d = parse("a/b"), blocks.directory(b)
    parts = list(blocks.match_in_waves(root, b, d, 1, 1))
    assert len(parts) == 4
    assert sorted(r.d for part in parts for r in part.collect()) == list(range(12))


def test_a_filter_goes_along_packed(spark, monkeypatch):
    """a prober takes a filter's bytes, not its words as rows; filters of several rates share their keys' hashes."""
    from pyspark.sql.classic.dataframe import DataFrame

    rng = random.Random(9)
    a, b = lists(spark, rng), lists(spark, rng)
    monkeypatch.setattr(DataFrame, "toPandas", lambda self: pytest.fail("rows of words in the driver"))
    h = structfilter.hashed(structfilter.desc_keys(b, 7), "desc", 7, None)
    for fp in (0.01, 0.3):
        f = structfilter.build_desc(b, fp, 7, shards=1)
        assert starts(structfilter.probe(a, structfilter.one_array(h, fp))) == starts(structfilter.probe(a, f))
        assert structfilter.one_array(h, fp).n_bits == f.n_bits
