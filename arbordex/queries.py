"""Named queries over the given tables, each with the SQL that it is held against (none where SQL can't express it)."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from arbordex import lineage, metrics, oracles, workloads
from arbordex.functions import bloom, dyadic
from arbordex.operators import blocks, calls, postings, reducers, structfilter, twig
from arbordex.plans import index_plan
from arbordex.plans.pattern import Flat, flatten, labels, parse
from arbordex.sources import catalog, publish, store
from arbordex.sources.catalog import table
from arbordex.workloads import L_GEO, L_ORDER, RARE, order_lists, order_postings

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}

C1, C3, C4, C5, C6 = oracles.order_tree(), oracles.text_tree(), oracles.dialog_tree(), oracles.event_feed(), oracles.geo_tree()
W1, W3, W4 = oracles.words("c1", "w1"), oracles.words("c3", "w3"), oracles.words("c4", "w4")
SID = "p, d, start_tag, end_tag, lev"
ELEMENTS = ["p", "d", "start_tag", "end_tag", "lev", "label"]


def query(name: str, sql: str | None = None):
    def add(fn):
        QUERIES[name] = fn
        if sql is not None:
            ORACLE_SQL[name] = sql
        return fn

    return add


def shared(names: dict[str, Callable[[SparkSession, str], DataFrame]], sql: str) -> None:
    """Methods that must agree share one SQL."""
    for name, fn in names.items():
        query(name, sql)(fn)


# Collections ---------------------------------------------------------------------------------------------------------------

for _name, _tree, _sql in (("order", publish.order_tree, C1), ("text", publish.text_tree, C3), ("dialog", publish.dialog_tree, C4), ("geo", publish.geo_tree, C6), ("event", publish.event_feed, C5)):
    _cte = {"order": "c1", "text": "c3", "dialog": "c4", "geo": "c6", "event": "c5"}[_name]
    query(f"{_name}_elements", f"WITH {_sql} SELECT p, d, start_tag, end_tag, lev, label FROM {_cte}")(lambda spark, sf, t=_tree: t(spark, sf).select(*ELEMENTS))


@query("array_elements", "SELECT vec_id AS d, (2 * i)::INT AS start_tag, (2 * i + 1)::INT AS end_tag, floor(embedding[i]::DOUBLE * 1000)::BIGINT::VARCHAR AS text FROM (SELECT vec_id, embedding, unnest(range(1, len(embedding) + 1)) AS i FROM embeddings)")
def array_elements(spark, sf):
    return publish.array_tree(spark, sf).where("label = 'x'").select("d", "start_tag", "end_tag", "text")


@query("page_elements")
def page_elements(spark, sf):
    return publish.page_tree(spark, sf).select(*ELEMENTS, "text")


@query("page_tag_counts", "SELECT page_id, label, len(regexp_extract_all(regexp_replace(html, '(?is)<script.*?</script>|<style.*?</style>|<!--.*?-->', '', 'g'), '<' || label || '[\\s>]'))::BIGINT AS n FROM pages, (VALUES ('li'), ('a'), ('h1')) l(label) WHERE len(regexp_extract_all(html, '<' || label || '[\\s>]')) > 0")
def page_tag_counts(spark, sf):
    return publish.page_tree(spark, sf).where(F.col("label").isin("li", "a", "h1")).groupBy(F.col("d").alias("page_id"), "label").agg(F.count("*").alias("n"))


@query("renumbered_orders", f"WITH {C1} SELECT p, d, start_tag, end_tag, lev, label FROM c1")
def renumbered_orders(spark, sf):
    """Trees written out as text, cut into tags and numbered by windows give the closed-form numbers."""
    from arbordex.sources.markup import from_xml_text

    return from_xml_text(publish.to_xml_text(publish.order_tree(spark, sf)), "xml").select(*ELEMENTS)


@query("json_elements", "SELECT event_id AS d, 2 AS start_tag, 3 AS end_tag, 'k' AS label, json_extract_string(props, '$.k') AS text FROM events")
def json_elements(spark, sf):
    from arbordex.sources.markup import from_json

    rows = table(spark, sf, "events").select(F.lit(0).alias("p"), F.col("event_id").alias("d"), "props")
    return from_json(rows, "props").where("lev = 2").select("d", "start_tag", "end_tag", "label", "text")


@query("doc_directory", f"WITH {C1}, {C3}, {C4} SELECT p, d, 'order' AS doc_type, max(end_tag) AS n_tags FROM c1 GROUP BY p, d UNION ALL SELECT p + 1000, d, max(doc_type), max(end_tag) FROM c3 GROUP BY p, d UNION ALL SELECT p + 2000, d, 'dialog', max(end_tag) FROM c4 GROUP BY p, d")
def doc_directory(spark, sf):
    roots = [publish.order_tree(spark, sf, ["order"]), publish.text_tree(spark, sf, ["doc"]), publish.dialog_tree(spark, sf, ["conv"])]
    return catalog.register_docs(publish.mixed(roots))


@query("peer_directory", "SELECT 'order' AS collection, n_nationkey AS p, n_name AS uri FROM nation UNION ALL SELECT 'page', (row_number() OVER (ORDER BY host) - 1)::INT, host FROM (SELECT DISTINCT regexp_extract(url, '://([^/?#]+)', 1) AS host FROM pages) UNION ALL SELECT DISTINCT 'text', regexp_extract(source, '(\\d+)$', 1)::INT, source FROM documents")
def peer_directory(spark, sf):
    return catalog.peers(spark, sf)


@query("resolve_answers", f"WITH {C1}, {W1} SELECT DISTINCT c1.p AS p, c1.d AS d, 'order/' || c1.d AS uri, 'order' AS doc_type FROM c1 JOIN w1 ON w1.p = c1.p AND w1.d = c1.d AND w1.term = '{RARE}' WHERE label = 'order'")
def resolve_answers(spark, sf):
    docs = catalog.register_docs(publish.order_tree(spark, sf, ["order"])).select("p", "d", F.concat(F.lit("order/"), F.col("d")).alias("uri"), "doc_type")
    root = parse(f"order[word({RARE})]")
    return catalog.resolve(twig.project(twig.match(root, order_lists(spark, sf, root)), root, []), docs)


# Postings and store --------------------------------------------------------------------------------------------------------


@query("label_postings", f"WITH {C1} SELECT label AS term, {SID} FROM c1")
def label_postings(spark, sf):
    return postings.label_postings(publish.order_tree(spark, sf)).select("term", *postings.SID)


@query("word_postings", f"WITH {C1}, {W1} SELECT term, {SID} FROM w1")
def word_postings(spark, sf):
    return postings.word_postings(publish.order_tree(spark, sf)).select("term", *postings.SID)


_SIZES = "s AS (SELECT 'L' AS kind, label AS term, count(*) AS n FROM c1 GROUP BY ALL UNION ALL SELECT 'W', term, count(*) FROM w1 GROUP BY ALL)"


@query("posting_list_sizes", f"WITH {C1}, {W1}, {_SIZES} SELECT * FROM s")
def posting_list_sizes(spark, sf):
    return metrics.list_sizes(order_postings(spark, sf))


@query("top_terms", f"WITH {C1}, {W1}, {_SIZES} SELECT * FROM s ORDER BY n DESC, kind, term LIMIT 20")
def top_terms(spark, sf):
    return workloads.long_lists(spark, sf, 20)


@query("term_rollup", f"WITH {C1} SELECT coalesce(p, -1) AS p, coalesce(label, '') AS term, count(*) AS n, grouping(p, label)::INT AS level FROM c1 GROUP BY ROLLUP (p, label)")
def term_rollup(spark, sf):
    rows = postings.label_postings(publish.order_tree(spark, sf))
    return rows.rollup("p", "term").agg(F.count("*").alias("n"), F.grouping_id().cast("int").alias("level")).fillna({"p": -1, "term": ""})


@query("stop_word_plan", f"WITH {C3}, {W3}, s AS (SELECT term, count(*) AS n FROM w3 GROUP BY 1) SELECT term, n, row_number() OVER (ORDER BY n DESC, term) <= 10 AS is_stop FROM s")
def stop_word_plan(spark, sf):
    words = postings.word_postings(publish.text_tree(spark, sf, ["lang", "source", "sent"]))
    stop = postings.top_words(words, 10).select("term").withColumn("is_stop", F.lit(True))
    sizes = words.groupBy("term").agg(F.count("*").alias("n"))
    return sizes.join(F.broadcast(stop), "term", "left").withColumn("is_stop", F.coalesce("is_stop", F.lit(False)))


@query("without_stop_words", f"WITH {C3}, {W3}, s AS (SELECT term, count(*) AS n FROM w3 GROUP BY 1) SELECT count(*) AS n FROM w3 WHERE term NOT IN (SELECT term FROM s ORDER BY n DESC, term LIMIT 10)")
def without_stop_words(spark, sf):
    words = postings.word_postings(publish.text_tree(spark, sf, ["lang", "source", "sent"]))
    return postings.without_stop_words(words, postings.top_words(words, 10)).agg(F.count("*").alias("n"))


_POSTS = "k AS (SELECT 'L' AS kind, label AS term, p, d, start_tag, end_tag, lev FROM c1 UNION ALL SELECT 'W', term, p, d, start_tag, end_tag, lev FROM w1)"


@query("put_vs_append_cost", f"WITH {C1}, {W1}, {_POSTS}, n AS (SELECT kind, term, (d % 10)::INT AS batch_no, count(*) AS n FROM k GROUP BY ALL), r AS (SELECT *, sum(n) OVER (PARTITION BY kind, term ORDER BY batch_no) AS rewritten FROM n) SELECT batch_no, sum(rewritten)::BIGINT AS touched_put, sum(n)::BIGINT AS touched_append FROM r GROUP BY 1")
def put_vs_append_cost(spark, sf):
    return store.publish_cost(order_postings(spark, sf), 10)


@query("message_batching", f"WITH {C1}, {W1}, {_SIZES} SELECT kind, term, n AS n_postings, ceil(n / 1000.0)::BIGINT AS n_messages FROM s")
def message_batching(spark, sf):
    return store.plan_messages(order_postings(spark, sf), 1000)


def _owner(kind: str, term: str, n: int = 16) -> str:
    return f"(('0x' || substr(md5({kind} || ':' || {term}), 1, 8))::BIGINT % {n})::INT"


@query("message_packing", f"WITH {C1}, {W1}, {_SIZES}, o AS (SELECT {_owner('kind', 'term')} AS owner, sum(n)::BIGINT AS n_postings FROM s GROUP BY 1) SELECT owner, n_postings, ceil(n_postings / 1000.0)::BIGINT AS n_messages FROM o")
def message_packing(spark, sf):
    return store.plan_messages(order_postings(spark, sf), 1000, "owner", 16, portable=True)


@query("owner_skew_plain", f"WITH {C1}, {W1}, {_SIZES} SELECT {_owner('kind', 'term')} AS owner, sum(n)::BIGINT AS rows FROM s GROUP BY 1")
def owner_skew_plain(spark, sf):
    return metrics.owner_skew(order_postings(spark, sf), 16, portable=True)


_NEWEST = "v AS (SELECT (user_id % 16)::INT AS p, event_id % 1000 AS d, event_type AS doc_type, epoch_us(ts) AS version FROM events), b AS (SELECT p, d, max(version) AS version FROM v GROUP BY ALL)"


@query("replace_docs_latest", f"WITH {_NEWEST} SELECT p, d, version, doc_type FROM v JOIN b USING (p, d, version)")
def replace_docs_latest(spark, sf):
    rows = publish.event_rows(table(spark, sf, "events")).withColumn("d", F.col("d") % 1000).where("label = 'event'")
    return store.replace_docs(rows).select("p", "d", "version", "doc_type")


@query("delete_docs", f"WITH {C5} SELECT p, d, start_tag FROM c5 WHERE doc_type <> 'error'")
def delete_docs(spark, sf):
    rows = publish.event_feed(spark, sf)
    return store.delete_docs(rows, rows.where("doc_type = 'error'").select("p", "d").distinct()).select("p", "d", "start_tag")


@query("coarse_candidates", f"WITH {C1}, {W1} SELECT DISTINCT c1.p AS p, c1.d AS d FROM c1 JOIN w1 ON c1.p = w1.p AND c1.d = w1.d WHERE label = 'supplier' AND term = '{RARE}'")
def coarse_candidates(spark, sf):
    rows = postings.coarsen(order_postings(spark, sf).where(F.col("term").isin("supplier", RARE)))
    a, b = postings.select_term(rows, "L", "supplier"), postings.select_term(rows, "W", RARE)
    return a.select("p", "d").join(b.select("p", "d"), ["p", "d"], "left_semi")


@query("selective_words", f"WITH {C3}, {W3} SELECT term, count(*) AS n FROM w3 WHERE lev = 3 GROUP BY 1")
def selective_words(spark, sf):
    tree = publish.text_tree(spark, sf)
    return postings.word_postings(tree, only_under=["line"]).groupBy("term").agg(F.count("*").alias("n"))


# Structural joins ----------------------------------------------------------------------------------------------------------


def _pairs(a: str, b: str, axis: str, cte: str = C1, source: str = "c1") -> str:
    return f"WITH {cte} SELECT a.p AS p, a.d AS d, a.start_tag AS a_start, b.start_tag AS b_start FROM {source} a JOIN {source} b ON {oracles._edge(axis, 'a', 'b')} WHERE a.label = '{a}' AND b.label = '{b}'"


def _flat_pairs(df: DataFrame) -> DataFrame:
    return df.select("p", "d", F.col("a.start_tag").alias("a_start"), F.col("b.start_tag").alias("b_start"))


def _of(tree: DataFrame, label: str) -> DataFrame:
    return tree.where(F.col("label") == label)


@query("pairs_desc", _pairs("line", "sname", "desc"))
def pairs_desc(spark, sf):
    t = publish.order_tree(spark, sf, ["line", "sname"])
    return _flat_pairs(twig.pairs(_of(t, "line"), _of(t, "sname")))


@query("pairs_child", _pairs("customer", "order", "child", C6, "c6"))
def pairs_child(spark, sf):
    t = publish.geo_tree(spark, sf)
    return _flat_pairs(twig.pairs(_of(t, "customer"), _of(t, "order"), "child"))


@query("self_nested_pairs")
def self_nested_pairs(spark, sf):
    t = _of(publish.page_tree(spark, sf), "div")
    return _flat_pairs(twig.pairs(t, t))


def _semi(keep: str, other: str, edge: str, cte: str = C1, source: str = "c1", anti: bool = False) -> str:
    up, down = ("o", "k") if edge.startswith("up") else ("k", "o")
    join = oracles._edge("child" if edge.endswith("child") else "desc", up, down)
    return f"WITH {cte} SELECT k.p AS p, k.d AS d, k.start_tag AS start_tag FROM {source} k WHERE k.label = '{keep}' AND {'NOT ' if anti else ''}EXISTS (SELECT 1 FROM {source} o WHERE o.label = '{other}' AND {join})"


def _start(df: DataFrame) -> DataFrame:
    return df.select("p", "d", "start_tag")


for _name, _keep, _other, _fn, _edge_kind, _args in (
    ("has_ancestor", "nname", "supplier", twig.has_ancestor, "up", {}),
    ("has_parent", "nname", "nation", twig.has_ancestor, "up_child", {"axis": "child"}),
    ("has_descendant", "line", "nname", twig.has_descendant, "down", {}),
    ("has_child", "order", "line", twig.has_descendant, "down_child", {"axis": "child"}),
    ("no_descendant", "order", "line", twig.has_descendant, "down", {"anti": True}),
    ("no_ancestor", "cname", "line", twig.has_ancestor, "up", {"anti": True}),
):

    def _run(spark, sf, keep=_keep, other=_other, fn=_fn, args=_args):
        t = publish.order_tree(spark, sf, [keep, other])
        return _start(fn(_of(t, keep).select(*postings.SID), _of(t, other).select(*postings.SID), **args))

    query(_name, _semi(_keep, _other, _edge_kind, anti="anti" in _args))(_run)


@query("has_ancestor_giant", _semi("order", "customer", "up", C6, "c6"))
def has_ancestor_giant(spark, sf):
    """Giant documents are cut into ranges of tags; an ancestor goes to every range that it reaches."""
    t = publish.geo_tree(spark, sf)
    return _start(twig.has_ancestor(_of(t, "order").select(*postings.SID), _of(t, "customer").select(*postings.SID), slices=4096))


_PATTERNS = {
    "twig_path": "order//supplier//nname",
    "twig_branch": f"order[//part]//supplier[word({RARE})]",
    "twig_star": "line[/quantity][//brand][/supplier]",
    "twig_keyword": f"order//supplier[word({RARE})]",
    "twig_two_node": f"order[word({RARE})]",
}
for _name, _text in _PATTERNS.items():
    _root = parse(_text)
    _sql = f"WITH {C1}, {W1} {oracles.twig(_root)}"
    shared(
        {f"{_name}{'' if m == 'reduced' else '_' + m}": (lambda spark, sf, r=_root, m=m: twig.project(twig.match(r, order_lists(spark, sf, r), m), r)) for m in ("reduced", "cascade", "stack")},
        _sql,
    )
    if _name != "twig_star":
        query(f"{_name}_blocks", _sql)(lambda spark, sf, r=_root: workloads.by_blocks(spark, sf, r))
    if _name == "twig_keyword":
        query(f"{_name}_waves", _sql)(lambda spark, sf, r=_root: workloads.by_waves(spark, sf, r))
        query(f"{_name}_slices", _sql)(lambda spark, sf, r=_root: twig.project(twig.match(r, order_lists(spark, sf, r), slices=256), r))


@query("has_descendant_giant", _semi("customer", "order", "down", C6, "c6"))
def has_descendant_giant(spark, sf):
    """Giant documents are cut into ranges of tags, from below."""
    t = publish.geo_tree(spark, sf)
    return _start(twig.has_descendant(_of(t, "customer").select(*postings.SID), _of(t, "order").select(*postings.SID), slices=4096))


@query("streamed_answers", f"WITH {C4} {oracles.twig(parse('conv//line'), 'c4')}")
def streamed_answers(spark, sf):
    """Waves over ranges of documents; all of them together are the answers."""
    root = parse("conv//line")
    t = publish.dialog_tree(spark, sf, labels(root))
    waves = twig.stream_match(root, {f.n: _of(t, f.term) for f in flatten(root)}, [((k, 0), (k + 1, 1 << 60)) for k in range(0, 8, 2)])
    return twig.project(reduce(DataFrame.unionByName, waves), root)


@query("twig_dialog_star", f"WITH {C4} {oracles.twig(parse('conv[//role][//turn]'), 'c4')}")
def twig_dialog_star(spark, sf):
    root = parse("conv[//role][//turn]")
    t = publish.dialog_tree(spark, sf, labels(root))
    return twig.project(twig.match(root, {f.n: _of(t, f.term) for f in flatten(root)}), root)


@query("twig_nested_loop", f"WITH {C4} {oracles.twig(parse('conv//role'), 'c4')}")
def twig_nested_loop(spark, sf):
    """The baseline that compares everything with everything."""
    root = parse("conv//role")
    t = publish.dialog_tree(spark, sf, labels(root))
    return twig.project(twig.match(root, {f.n: _of(t, f.term) for f in flatten(root)}, "nested_loop"), root)


@query("wildcard_interior", f"WITH {C1} {oracles.twig(parse('line/*/sname'), 'c1', keep=[0, 2])}")
def wildcard_interior(spark, sf):
    root = parse("line/*/sname")
    rows = postings.label_postings(publish.order_tree(spark, sf))
    p = index_plan.plan(root, wildcard="expand")
    return twig.project(twig.match(p.nodes, index_plan.fetch(p, rows)), p.nodes, [0, 2])


@query("wildcard_leaf_index", f"WITH {C4} SELECT DISTINCT p, d FROM c4 WHERE label = 'role'")
def wildcard_leaf_index(spark, sf):
    """``role/*``: the index can't tell childless roles, all documents with one are candidates."""
    rows = postings.label_postings(publish.dialog_tree(spark, sf))
    return index_plan.run(parse("role/*"), rows)[0]


@query("wildcard_leaf_exact", f"WITH {C1} SELECT p, d, start_tag FROM c1 WHERE label = 'order' AND end_tag - start_tag > 1")
def wildcard_leaf_exact(spark, sf):
    """The gap between an element's tags tells that it has children."""
    return _start(publish.order_tree(spark, sf, ["order"]).where(F.col("end_tag") - F.col("start_tag") > 1))


@query("wildcard_root_keyword", f"WITH {C3}, {W3} {oracles.twig(parse('*[word(der)]/sent'), 'c3', 'w3')}")
def wildcard_root_keyword(spark, sf):
    root = parse("*[word(der)]/sent")
    tree = publish.text_tree(spark, sf)
    p = index_plan.plan(root, wildcard="expand")
    lists = index_plan.fetch(p, postings.all_postings(tree))
    return twig.project(twig.match(p.nodes, lists), p.nodes)


_VALUE = parse("turn[role='user']/line")


@query("value_condition", f"WITH {C4} {oracles.twig(_VALUE, 'c4')}")
def value_condition(spark, sf):
    from arbordex.plans import verify

    root = parse("turn[role='user']/line")
    return twig.project(verify.scan_all(root, publish.dialog_tree(spark, sf)), root)


@query("value_index_superset", f"WITH {C4}, {W4} SELECT DISTINCT t.p AS p, t.d AS d FROM c4 t JOIN w4 r ON {oracles._edge('or_self', 't', 'r')} JOIN c4 x ON {oracles._edge('or_self', 'x', 'r')} JOIN c4 l ON {oracles._edge('child', 't', 'l')} WHERE t.label = 'turn' AND r.term = 'user' AND x.label = 'role' AND {oracles._edge('child', 't', 'x')} AND l.label = 'line'")
def value_index_superset(spark, sf):
    return index_plan.run(parse("turn[role='user']/line"), postings.all_postings(publish.dialog_tree(spark, sf)))[0]


@query("stop_word_superset", f"WITH {C3} SELECT DISTINCT p, d FROM c3 WHERE label = 'line'")
def stop_word_superset(spark, sf):
    return index_plan.run(parse("doc/line[word(the)]"), postings.all_postings(publish.text_tree(spark, sf)), stop_words=["the"])[0]


@query("partial_answers_flag", f"WITH {C1}, {W1}, o AS (SELECT {_owner(chr(39) + 'L' + chr(39), chr(39) + 'supplier' + chr(39))} AS gone), t AS ({oracles.twig(parse(f'order//supplier[word({RARE})]'))}) SELECT DISTINCT p, d, false AS is_complete FROM t, o WHERE gone <> 3 AND {_owner(chr(39) + 'L' + chr(39), chr(39) + 'order' + chr(39))} <> 3 AND {_owner(chr(39) + 'W' + chr(39), chr(39) + RARE + chr(39))} <> 3")
def partial_answers_flag(spark, sf):
    root = parse(f"order//supplier[word({RARE})]")
    found, p = index_plan.run(root, order_postings(spark, sf), unavailable=[3], buckets=16, portable=True)
    return found.withColumn("is_complete", F.lit(p.is_complete))


_TRUTH = "SELECT DISTINCT c_nationkey AS p, o_orderkey AS d FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey WHERE l_suppkey = 7"


def _two_phase(spark, sf):
    from arbordex.plans import verify

    root = parse(f"order//supplier[word({RARE})]")
    tree = publish.order_tree(spark, sf)
    found, _ = index_plan.run(root, order_postings(spark, sf))
    return twig.project(verify.finish(root, found, tree), root, [])


def _scan_all(spark, sf):
    from arbordex.plans import verify

    root = parse(f"order//supplier[word({RARE})]")
    return twig.project(verify.scan_all(root, publish.order_tree(spark, sf)), root, [])


shared({"two_phase_docs": _two_phase, "scan_all_docs": _scan_all}, _TRUTH)


@query("first_k_answers")
def first_k_answers(spark, sf):
    """Ten answers in whatever order they come (the limit is the feature)."""
    root = parse(f"order//supplier[word({RARE})]")
    return twig.project(twig.match(root, order_lists(spark, sf, root)), root).limit(10)


@query("join_placement_bytes", f"WITH {C1}, {W1}, n AS (SELECT (SELECT count(*) FROM c1 WHERE label = 'order') AS a, (SELECT count(*) FROM c1 WHERE label = 'supplier') AS b, (SELECT count(*) FROM w1 WHERE term = '{RARE}') AS c) SELECT 'query_site' AS placement, 22 * (a + b + c) AS bytes FROM n UNION ALL SELECT 'longest_owner', 22 * (a + b + c - greatest(a, b, c)) FROM n")
def join_placement_bytes(spark, sf):
    root = parse(f"order//supplier[word({RARE})]")
    lists = order_lists(spark, sf, root)
    return spark.createDataFrame(list(index_plan.place({n: r.count() for n, r in lists.items()}).items()), "placement string, bytes long")


# Ordered blocks ------------------------------------------------------------------------------------------------------------

_BLOCKS = f"""{C1}, {W1}, b0 AS (SELECT 'L' AS kind, label AS term, p, d, start_tag FROM c1 WHERE label IN ('order', 'supplier') UNION ALL SELECT 'W', term, p, d, start_tag FROM w1 WHERE term = '{RARE}'),
b1 AS (SELECT *, row_number() OVER (PARTITION BY kind, term ORDER BY p, d, start_tag) - 1 AS pos FROM b0)"""
_DOC_CUT = "b AS (SELECT *, (min(pos) OVER (PARTITION BY kind, term, p, d) // 1000)::INT AS block_no FROM b1)"
_POST_CUT = "b AS (SELECT *, (pos // 1000)::INT AS block_no FROM b1)"
_DIR = "dir AS (SELECT kind, term, block_no, min(row(p, d, start_tag)) AS lo, max(row(p, d, start_tag)) AS hi, min(row(p, d)) AS lod, max(row(p, d)) AS hid, count(*) AS rows, count(DISTINCT (p, d)) AS docs FROM b GROUP BY ALL)"
_DIR_OUT = "SELECT kind, term, block_no, lo[1] AS lo_p, lo[2] AS lo_d, lo[3] AS lo_start, hi[1] AS hi_p, hi[2] AS hi_d, hi[3] AS hi_start, rows, docs FROM dir"
TERMS = [("L", "order"), ("L", "supplier"), ("W", RARE)]


def _blocks(spark, sf, cut="document"):
    rows = lineage.cut(order_postings(spark, sf, ["order", "supplier"], [RARE]))  # as a store would hold them
    return blocks.build(rows, 1000, cut)


def _dir_out(d: DataFrame) -> DataFrame:
    ends = [F.col(f"{e}.{c}").alias(f"{e}_{n}") for e in ("lo", "hi") for c, n in (("p", "p"), ("d", "d"), ("start_tag", "start"))]
    return d.select("kind", "term", "block_no", *ends, "rows", "docs")


query("block_directory", f"WITH {_BLOCKS}, {_DOC_CUT}, {_DIR} {_DIR_OUT}")(lambda spark, sf: _dir_out(blocks.directory(_blocks(spark, sf))))
query("block_directory_posting_cut", f"WITH {_BLOCKS}, {_POST_CUT}, {_DIR} {_DIR_OUT}")(lambda spark, sf: _dir_out(blocks.directory(_blocks(spark, sf, "posting"))))


@query("owner_skew_blocks", f"WITH {_BLOCKS}, {_DOC_CUT} SELECT {_owner('kind', chr(39) + 'overflow:' + chr(39) + ' || block_no || ' + chr(39) + ':' + chr(39) + ' || term')} AS owner, count(*) AS rows FROM b GROUP BY 1")
def owner_skew_blocks(spark, sf):
    return metrics.owner_skew(_blocks(spark, sf), 16, blocks.block_key(F.col("term"), F.col("block_no")), portable=True)


@query("block_tree_levels", f"WITH RECURSIVE {_BLOCKS}, {_DOC_CUT}, {_DIR}, t AS (SELECT kind, term, 0 AS level, count(*)::BIGINT AS n_blocks FROM dir GROUP BY ALL UNION ALL SELECT kind, term, level + 1, ceil(n_blocks / 4.0)::BIGINT FROM t WHERE n_blocks > 1) SELECT * FROM t")
def block_tree_levels(spark, sf):
    return blocks.tree_levels(blocks.directory(_blocks(spark, sf)), 4)


_LEVELS = "x AS (SELECT kind, term, j::INT AS level, (block_no // (1 << (2 * j)))::INT AS node, min(lo) AS lo, max(hi) AS hi, sum(rows)::BIGINT AS rows FROM dir, range(0, 12) r(j) GROUP BY ALL), n AS (SELECT kind, term, level, count(*) AS c FROM x GROUP BY ALL), lv AS (SELECT x.* FROM x LEFT JOIN n ON n.kind = x.kind AND n.term = x.term AND n.level = x.level - 1 WHERE x.level = 0 OR n.c > 1)"


@query("block_inner_levels", f"WITH {_BLOCKS}, {_DOC_CUT}, {_DIR}, {_LEVELS} SELECT kind, term, level, node, lo[1] AS lo_p, lo[2] AS lo_d, lo[3] AS lo_start, hi[1] AS hi_p, hi[2] AS hi_d, hi[3] AS hi_start, rows FROM lv")
def block_inner_levels(spark, sf):
    levels = blocks.inner_levels(blocks.directory(_blocks(spark, sf)), 4)
    ends = [F.col(f"{e}.{c}").alias(f"{e}_{n}") for e in ("lo", "hi") for c, n in (("p", "p"), ("d", "d"), ("start_tag", "start"))]
    return levels.select("kind", "term", "level", "node", *ends, "rows")


@query("block_descent", f"WITH {_BLOCKS}, {_DOC_CUT}, {_DIR}, {_LEVELS} SELECT level, node FROM lv WHERE term = 'supplier' AND lo[1] <= 3 AND hi[1] >= 3")
def block_descent(spark, sf):
    """Nodes that a search for one publisher's documents meets on its way down."""
    levels = blocks.inner_levels(blocks.directory(_blocks(spark, sf)), 4)
    return blocks.descend(levels, 4, "L", "supplier", (3, 0), (3, (1 << 63) - 1))


@query("block_random_ablation", f"WITH {_BLOCKS}, {_DOC_CUT}, r AS (SELECT *, (('0x' || substr(md5(p || ':' || d || ':' || start_tag), 1, 8))::BIGINT % 16)::INT AS x FROM b0), a AS (SELECT kind, term, block_no, min(row(p, d)) AS lod, max(row(p, d)) AS hid FROM b GROUP BY ALL), q AS (SELECT kind, term, x, min(row(p, d)) AS lod, max(row(p, d)) AS hid FROM r GROUP BY ALL), g AS (SELECT max(lo) AS f, min(hi) AS t FROM (SELECT min(row(p, d)) AS lo, max(row(p, d)) AS hi FROM b0 GROUP BY kind, term)) SELECT 'ordered' AS placement, count(*) AS blocks, count(*) FILTER (WHERE lod <= t AND hid >= f) AS fetched FROM a, g UNION ALL SELECT 'random', count(*), count(*) FILTER (WHERE lod <= t AND hid >= f) FROM q, g")
def block_random_ablation(spark, sf):
    return workloads.random_vs_ordered(spark, sf)


@query("block_prune_interval", f"WITH {_BLOCKS}, {_DOC_CUT}, {_DIR}, g AS (SELECT max(lo) AS f, min(hi) AS t FROM (SELECT min(lod) AS lo, max(hid) AS hi FROM dir GROUP BY kind, term)) SELECT kind, term, block_no, lod <= t AND hid >= f AS kept FROM dir, g")
def block_prune_interval(spark, sf):
    return blocks.prune(blocks.directory(_blocks(spark, sf)), TERMS).select("kind", "term", "block_no", "kept")


_VECTORS = "pts AS (SELECT DISTINCT lod AS pt FROM dir), vec AS (SELECT pt, x.block_no AS b0, y.block_no AS b1, z.block_no AS b2, least(x.hid, y.hid, z.hid) AS till FROM pts JOIN dir x ON x.term = 'order' AND x.lod <= pt AND pt <= x.hid JOIN dir y ON y.term = 'supplier' AND y.lod <= pt AND pt <= y.hid JOIN dir z ON z.kind = 'W' AND z.lod <= pt AND pt <= z.hid)"


@query("block_vectors", f"WITH {_BLOCKS}, {_DOC_CUT}, {_DIR}, {_VECTORS} SELECT b0, b1, b2 FROM vec")
def block_vectors(spark, sf):
    return blocks.vectors(blocks.directory(_blocks(spark, sf)), TERMS).select("b0", "b1", "b2")


@query("block_vector_bound", f"WITH {_BLOCKS}, {_DOC_CUT}, {_DIR}, {_VECTORS}, m AS (SELECT count(*) AS m FROM dir GROUP BY kind, term) SELECT (SELECT count(*) FROM vec) AS n_vectors, (SELECT sum(m)::BIGINT FROM m) AS sum_m, (SELECT product(m)::BIGINT FROM m) AS product")
def block_vector_bound(spark, sf):
    return blocks.bounds_of(blocks.directory(_blocks(spark, sf)), TERMS)


@query("block_prune_vector", f"WITH {_BLOCKS}, {_DOC_CUT}, {_DIR}, {_VECTORS} SELECT kind, term, block_no, CASE WHEN kind = 'W' THEN block_no IN (SELECT b2 FROM vec) WHEN term = 'order' THEN block_no IN (SELECT b0 FROM vec) ELSE block_no IN (SELECT b1 FROM vec) END AS kept FROM dir")
def block_prune_vector(spark, sf):
    return blocks.prune(blocks.directory(_blocks(spark, sf)), TERMS, "vector").select("kind", "term", "block_no", "kept")


@query("block_trim", f"WITH {_BLOCKS}, g AS (SELECT max(lo) AS f, min(hi) AS t FROM (SELECT min(row(p, d)) AS lo, max(row(p, d)) AS hi FROM b0 GROUP BY kind, term)) SELECT kind, term, count(*) AS rows_kept FROM b0, g WHERE row(p, d) BETWEEN f AND t GROUP BY ALL")
def block_trim(spark, sf):
    b = _blocks(spark, sf)
    return blocks.trim(b, blocks.directory(b), TERMS).groupBy("kind", "term").agg(F.count("*").alias("rows_kept"))


@query("block_validate", "SELECT * FROM (VALUES ('overlap', 0::BIGINT), ('outside', 0), ('lost', 0), ('added', 0)) v(violation, n)")
def block_validate(spark, sf):
    rows = order_postings(spark, sf, ["order", "supplier"], [RARE])
    b = blocks.build(rows, 1000)
    return blocks.validate(b, blocks.directory(b), rows)


@query("block_insert_split", f"""WITH {C1}, o AS (SELECT 'L' AS kind, label AS term, p, d, start_tag FROM c1 WHERE label = 'order'), o1 AS (SELECT *, (row_number() OVER (ORDER BY p, d, start_tag) - 1) // 1000 AS block_no FROM o WHERE d % 5 <> 0),
lo AS (SELECT block_no, min(row(p, d, start_tag)) AS lo FROM o1 GROUP BY 1), n AS (SELECT o.*, coalesce((SELECT max(block_no) FROM lo WHERE lo.lo <= row(o.p, o.d, o.start_tag)), 0) AS block_no FROM o WHERE d % 5 = 0),
a AS (SELECT * FROM o1 UNION ALL SELECT * FROM n), z AS (SELECT *, row_number() OVER (PARTITION BY block_no ORDER BY p, d, start_tag) - 1 AS nth, count(*) OVER (PARTITION BY block_no) AS size FROM a)
SELECT block_no::INT AS block_no, floor(nth * ceil(size / 1000.0) / size)::INT AS part, count(*) AS rows FROM z GROUP BY ALL""")
def block_insert_split(spark, sf):
    rows = order_postings(spark, sf, ["order"], [])
    built = blocks.build(rows.where("d % 5 != 0"), 1000, "posting")
    return blocks.insert(built, rows.where("d % 5 = 0"), 1000).groupBy("block_no", "part").agg(F.count("*").alias("rows"))


_CUT_100 = "b AS (SELECT *, (min(pos) OVER (PARTITION BY kind, term, p, d) // 100)::INT AS block_no FROM b1)"


@query("block_compact", f"WITH {_BLOCKS}, {_CUT_100}, {_DIR}, m AS (SELECT *, rows < 500 AS small, sum((rows >= 500)::INT) OVER (PARTITION BY kind, term ORDER BY block_no) AS run FROM dir), g AS (SELECT *, (sum(CASE WHEN small THEN rows ELSE 0 END) OVER (PARTITION BY kind, term, run ORDER BY block_no) - 1) // 1000 AS bin FROM m) SELECT kind, term, count(*) AS blocks_before, count(DISTINCT CASE WHEN small THEN (run, bin) END) + count(*) FILTER (NOT small) AS blocks_after FROM g GROUP BY ALL")
def block_compact(spark, sf):
    return blocks.compact(blocks.directory(blocks.build(order_postings(spark, sf, ["order", "supplier"], [RARE]), 100)), 1000)


@query("replica_plan", f"WITH {_BLOCKS}, {_DOC_CUT}, {_DIR} SELECT 'overflow:' || block_no || ':' || term AS block_key, (CASE WHEN term = 'order' THEN block_no * 3 ELSE 0 END)::BIGINT AS accesses, least(4, 1 + floor(log2(CASE WHEN term = 'order' THEN block_no * 3 ELSE 0 END + 1))::INT)::INT AS copies FROM dir")
def replica_plan(spark, sf):
    d = blocks.directory(_blocks(spark, sf))
    log = d.where("term = 'order'").select("kind", "term", "block_no", (F.col("block_no") * 3).cast("long").alias("accesses"))
    return blocks.replica_plan(d, log)


@query("type_prune", f"WITH {C3}, {W3}, x AS (SELECT w3.term, w3.p, w3.d, c3.doc_type FROM w3 JOIN c3 ON c3.p = w3.p AND c3.d = w3.d AND c3.label = 'doc' WHERE term IN ('der', 'the')), t AS (SELECT DISTINCT term, doc_type FROM x), ok AS (SELECT doc_type FROM t GROUP BY 1 HAVING count(*) = 2) SELECT term, count(*) AS rows_before, count(*) FILTER (WHERE doc_type IN (SELECT doc_type FROM ok)) AS rows_after FROM x GROUP BY 1")
def type_prune(spark, sf):
    return workloads.type_pruning(spark, sf)


@query("shared_types", f"WITH {C3}, {W3}, x AS (SELECT DISTINCT term, doc_type FROM w3 JOIN c3 ON c3.p = w3.p AND c3.d = w3.d AND c3.label = 'doc' WHERE term IN ('der', 'the')) SELECT doc_type FROM x GROUP BY 1 HAVING count(*) = 2")
def shared_types(spark, sf):
    """Document types that all terms of a plan occur with, from the directory of their blocks."""
    rows = postings.all_postings(publish.text_tree(spark, sf, ["lang", "source", "sent"])).where(F.col("term").isin("sent", "der", "the"))
    plan = index_plan.plan(parse("sent[word(der)][word(the)]"))
    types = index_plan.doc_types(plan, lineage.cut(blocks.directory(blocks.build(lineage.cut(rows)))))
    return spark.createDataFrame([(t,) for t in types], "doc_type string")


# Dyadic intervals and filters ----------------------------------------------------------------------------------------------


@query("dyadic_levels", "SELECT j::INT AS lvl, i::BIGINT AS idx, i * (1 << j) + 1 AS lo, (i + 1) * (1 << j) AS hi FROM range(0, 7) a(j), range(0, 64) b(i) WHERE i < (64 >> j)")
def dyadic_levels(spark, sf):
    out = dyadic.level_intervals(spark, 6, 0)
    for j in range(1, 7):
        out = out.unionByName(dyadic.level_intervals(spark, 6, j))
    return out.select(F.col("lvl"), F.col("idx"), F.col("lo"), F.col("hi"))


_GRID = "g AS (SELECT 0 AS p, 0 AS d, x AS start_tag, y AS end_tag, 1 AS lev FROM range(1, 65) a(x), range(1, 65) b(y) WHERE x <= y)"


def _grid(spark):
    a, b = spark.range(1, 65).withColumnRenamed("id", "start_tag"), spark.range(1, 65).withColumnRenamed("id", "end_tag")
    return a.crossJoin(b).where("start_tag <= end_tag")


@query("dyadic_cover_demo", f"WITH {_GRID}, {oracles.cover('g', 'c', 6)} SELECT start_tag, end_tag, lvl::INT AS lvl, idx FROM c")
def dyadic_cover_demo(spark, sf):
    return _grid(spark).select("start_tag", "end_tag", F.inline(dyadic.cover(F.col("start_tag"), F.col("end_tag"), 6)))


@query("dyadic_ancestors_demo", "SELECT x AS at, j::INT AS lvl, (x - 1) >> j AS idx FROM range(1, 65) a(x), range(0, 7) b(j)")
def dyadic_ancestors_demo(spark, sf):
    return spark.range(1, 65).select(F.col("id").alias("at"), F.inline(dyadic.ancestors(F.lit(0), F.col("id") - 1, 6)))


@query("cover_stats", f"WITH {C1}, {C3}, {C4}, {C6}, " + ", ".join(f"{oracles.cover(c, 'v' + c, l)}" for c, l in (("c1", L_ORDER), ("c3", 14), ("c4", 12), ("c6", L_GEO))) + " " + " UNION ALL ".join(f"SELECT '{n}' AS collection, (SELECT count(*) FROM {c}) AS n, (SELECT count(*) FROM v{c}) AS pieces, {2 * l} AS two_l" for n, c, l in (("order", "c1", L_ORDER), ("text", "c3", 14), ("dialog", "c4", 12), ("geo", "c6", L_GEO))))
def cover_stats(spark, sf):
    return workloads.cover_sizes(spark, sf)


_AB = f"{C1}, la AS (SELECT {SID} FROM c1 WHERE label = 'part'), lb AS (SELECT {SID} FROM c1 WHERE label IN ('brand', 'sname'))"


def _ab(spark, sf):
    t = publish.order_tree(spark, sf, ["part", "brand", "sname"])
    return _of(t, "part").select(*postings.SID), t.where(F.col("label").isin("brand", "sname")).select(*postings.SID)


_BELOW = f"SELECT p, d, start_tag FROM lb WHERE EXISTS (SELECT 1 FROM la WHERE {oracles._edge('or_self', 'la', 'lb')})"
shared(
    {
        "anc_exact": lambda spark, sf: _start(structfilter.probe_anc_exact(_ab(spark, sf)[1], _ab(spark, sf)[0], L_ORDER)),
        "anc_exact_start": lambda spark, sf: _start(structfilter.probe_anc_exact(_ab(spark, sf)[1], _ab(spark, sf)[0], L_ORDER, "start")),
    },
    f"WITH {_AB} {_BELOW}",
)


@query("desc_exact_start", f"WITH {_AB} SELECT p, d, start_tag FROM la WHERE EXISTS (SELECT 1 FROM lb WHERE {oracles._edge('or_self', 'la', 'lb')})")
def desc_exact_start(spark, sf):
    a, b = _ab(spark, sf)
    return _start(structfilter.probe_desc_exact(a, b, L_ORDER))


_CO = f"{C6}, la AS (SELECT {SID} FROM c6 WHERE label = 'customer'), lb AS (SELECT {SID} FROM c6 WHERE label = 'order')"


@query("desc_exact_pieces", f"WITH {_CO}, {oracles.cover('la', 'ca', L_GEO)}, {oracles.cover('lb', 'cb', L_GEO)}, k AS (SELECT DISTINCT p, d, j AS lvl, idx >> (j - lvl) AS idx FROM (SELECT p, d, idx, lvl, unnest(range(lvl, {L_GEO + 1})) AS j FROM cb)) SELECT DISTINCT p, d, start_tag FROM ca SEMI JOIN k USING (p, d, lvl, idx)")
def desc_exact_pieces(spark, sf):
    t = publish.geo_tree(spark, sf)
    return _start(structfilter.probe_desc_exact(_of(t, "customer").select(*postings.SID), _of(t, "order").select(*postings.SID), L_GEO, "pieces"))


@query("desc_exact_enclosing_loss", f"WITH {_CO}, {oracles.cover('la', 'ca', L_GEO)}, k AS (SELECT DISTINCT p, d, j AS lvl, (start_tag - 1) >> j AS idx FROM lb, range(0, {L_GEO + 1}) r(j) WHERE (start_tag - 1) >> j = (end_tag - 1) >> j), f AS (SELECT DISTINCT p, d, start_tag FROM ca SEMI JOIN k USING (p, d, lvl, idx)), t AS (SELECT p, d, start_tag FROM la WHERE EXISTS (SELECT 1 FROM lb WHERE {oracles._edge('desc', 'la', 'lb')})) SELECT (SELECT count(*) FROM t) AS truth, (SELECT count(*) FROM t ANTI JOIN f USING (p, d, start_tag)) AS lost")
def desc_exact_enclosing_loss(spark, sf):
    """Answers that the reading by whole enclosing intervals loses."""
    t = publish.geo_tree(spark, sf)
    a, b = _of(t, "customer").select(*postings.SID), _of(t, "order").select(*postings.SID)
    truth = twig.has_descendant(a, b)
    found = structfilter.probe_desc_exact(a, b, L_GEO, "enclosing")
    key = ["p", "d", "start_tag"]
    lost = truth.join(found.select(*key), key, "left_anti").agg(F.count("*").alias("lost"))
    return truth.agg(F.count("*").alias("truth")).crossJoin(lost)


@query("bloom_bits", f"WITH {_AB}, {oracles.anc_filter('la', 'f', 0.2, 4, L_ORDER)} SELECT (bit - bit)::INT AS shard, (bit // 32)::INT AS word_ix, bit_or(1::BIGINT << (bit % 32)) AS bits FROM f_b GROUP BY ALL")
def bloom_bits(spark, sf):
    return structfilter.build_anc(_ab(spark, sf)[0], 0.2, L_ORDER, shards=1).words.select("shard", "word_ix", "bits")


@query("bloom_sizing", "SELECT n::BIGINT AS n_keys, fp::DOUBLE AS fp, greatest(32, ceil(-n * ln(fp::DOUBLE) / (ln(2) * ln(2))))::BIGINT AS n_bits, greatest(1, round_even(greatest(32, ceil(-n * ln(fp::DOUBLE) / (ln(2) * ln(2)))) / n * ln(2), 0))::INT AS k FROM (VALUES (1000), (100000), (10000000)) a(n), (VALUES (0.3), (0.2), (0.05), (0.01)) b(fp)")
def bloom_sizing(spark, sf):
    rows = [(n, fp, *bloom.size(n, fp)) for n in (1000, 100_000, 10_000_000) for fp in (0.3, 0.2, 0.05, 0.01)]
    return spark.createDataFrame(rows, "n_keys long, fp double, n_bits long, k int")


@query("key_counts", f"WITH {C1}, {oracles.cover('c1', 'v', L_ORDER, 'p, d, start_tag, end_tag, lev, label')} SELECT 'L' AS kind, label AS term, count(*) AS n_keys FROM v GROUP BY ALL")
def key_counts(spark, sf):
    return structfilter.key_counts(postings.label_postings(publish.order_tree(spark, sf)), L_ORDER)


for _name, _test in (("anc_filter_keep", "cover"), ("anc_filter_start_keep", "start")):
    query(_name, f"WITH {_AB}, {oracles.anc_filter('la', 'f', 0.2, 4, L_ORDER)}, {oracles.anc_probe('lb', 'f', 'r', 4, L_ORDER, _test)} SELECT p, d, start_tag FROM r")(
        lambda spark, sf, t=_test: _start(structfilter.probe(_ab(spark, sf)[1], structfilter.build_anc(_ab(spark, sf)[0], 0.2, L_ORDER, shards=1), t))
    )


@query("desc_filter_keep", f"WITH {_AB}, {oracles.desc_filter('lb', 'f', 0.01, L_ORDER)}, {oracles.desc_probe('la', 'f', 'r', L_ORDER)} SELECT p, d, start_tag FROM r")
def desc_filter_keep(spark, sf):
    a, b = _ab(spark, sf)
    return _start(structfilter.probe(a, structfilter.build_desc(b, 0.01, L_ORDER, shards=1)))


@query("doc_bloom_keep", f"WITH {C1}, {W1}, la AS (SELECT {SID} FROM w1 WHERE term = '{RARE}'), lb AS (SELECT {SID} FROM c1 WHERE label = 'order'), f_k AS (SELECT DISTINCT p, d, 0 AS lvl, 0::BIGINT AS idx FROM la), {oracles._filter('f_k', 'f', 0.05, None)}, h AS (SELECT {SID}, {oracles.hash1('p', 'd', '0', '0', '1')} AS h FROM lb) SELECT p, d, start_tag FROM {oracles._bits_of('h', 'f', SID)}")
def doc_bloom_keep(spark, sf):
    root = parse(f"order[word({RARE})]")
    lists = order_lists(spark, sf, root)
    return _start(structfilter.probe(lists[0], structfilter.build_doc(lists[1], 0.05, 1)))


@query("trace_ablation")
def trace_ablation(spark, sf):
    return workloads.trace_ablation(spark, sf)


_RATES = []
for _fp in (0.01, 0.05, 0.2, 0.3):
    _k = f"{int(_fp * 100)}"
    _RATES.append((_fp, oracles.anc_filter("la", f"a{_k}", _fp, 4, L_ORDER) + ", " + oracles.anc_probe("lb", f"a{_k}", f"ra{_k}", 4, L_ORDER) + ", " + oracles.desc_filter("lb", f"d{_k}", _fp, L_ORDER) + ", " + oracles.desc_probe("la", f"d{_k}", f"rd{_k}", L_ORDER), _k))
_PS = f"{C1}, la AS (SELECT {SID} FROM c1 WHERE label = 'part'), lb AS (SELECT {SID} FROM c1 WHERE label = 'sname')"


@query("filter_rates", f"WITH {_PS}, {', '.join(x for _, x, _ in _RATES)} " + " UNION ALL ".join(f"SELECT 'anc' AS side, {fp}::DOUBLE AS fp, (SELECT count(*) FROM ra{k}) AS wrong, (SELECT count(*) FROM lb) AS nonmembers UNION ALL SELECT 'desc', {fp}, (SELECT count(*) FROM rd{k}), (SELECT count(*) FROM la)" for fp, _, k in _RATES))
def filter_rates(spark, sf):
    """Parts and supplier names never nest, so everything that a filter lets pass is wrong."""
    return workloads.filter_sensitivity(spark, sf)


@query("error_bounds", f"""WITH g AS (SELECT fp::DOUBLE AS fp, c FROM (VALUES (0.05), (0.2)) a(fp), (VALUES (1), (4), (8)) b(c)), x AS (SELECT fp, c, unnest(range(0, 21)) AS j FROM g)
SELECT fp, c, round(1 - product(pow(1 - fp, ceil(1 + j / c::DOUBLE))), 9) AS printed, round(1 - product(1 - pow(fp, ceil(1 + j / c::DOUBLE))), 9) AS conjunctive FROM x GROUP BY ALL""")
def error_bounds(spark, sf):
    rows = [(fp, c, round(structfilter.bound_printed(fp, 20, c), 9), round(structfilter.bound_conjunctive(fp, 20, c), 9)) for fp in (0.05, 0.2) for c in (1, 4, 8)]
    return spark.createDataFrame(rows, "fp double, c int, printed double, conjunctive double")


@query("descendant_bounds", "SELECT fp::DOUBLE AS fp, n AS pieces, round(1 - pow(1 - fp::DOUBLE, n), 9) AS bound FROM (VALUES (0.01), (0.05), (0.2)) a(fp), range(1, 41) b(n)")
def descendant_bounds(spark, sf):
    rows = [(fp, n, round(structfilter.bound_desc(fp, n), 9)) for fp in (0.01, 0.05, 0.2) for n in range(1, 41)]
    return spark.createDataFrame(rows, "fp double, pieces long, bound double")


@query("level_effect", "SELECT fp::DOUBLE AS fp, c, j::INT AS lvl, round(pow(2, j) * pow(fp::DOUBLE, ceil(1 + j / c::DOUBLE)), 9) AS effect FROM (VALUES (0.06), (0.2)) a(fp), (VALUES (2), (4)) b(c), range(0, 21) r(j)")
def level_effect(spark, sf):
    rows = [(fp, c, j, round(e, 9)) for fp in (0.06, 0.2) for c in (2, 4) for j, e in enumerate(structfilter.level_effect(fp, c, 20))]
    return spark.createDataFrame(rows, "fp double, c int, lvl int, effect double")


# Reducers ------------------------------------------------------------------------------------------------------------------


def _volume_sql(text: str, subset: list[int] | None = None) -> str:
    nodes = flatten(parse(text))
    ctes = [f"l{f.n} AS (SELECT {SID} FROM {'c1' if f.kind == 'L' else 'w1'} WHERE {'label' if f.kind == 'L' else 'term'} = '{f.term}')" for f in nodes]
    everything = [f.n for f in nodes]
    strategies = {s: everything for s in ("conventional", "topdown", "bottomup", "hybrid")}
    if subset:
        strategies = {"conventional": everything, "sub_bottomup": subset}
    body, select = oracles.volumes(nodes, {f.n: f"l{f.n}" for f in nodes}, (reducers.FP_ANC, reducers.FP_DESC), reducers.LEVELS_PER_TRACE, L_ORDER, strategies)
    return f"WITH {C1}, {W1}, {', '.join(ctes)}, {body} {select}"


for _name, _text, _subset in (
    ("volume_two_node", f"order[word({RARE})]", None),
    ("volume_long_list", f"order//supplier[word({RARE})]", None),
    ("volume_branch", f"order[//part]//supplier[word({RARE})]", None),
    ("volume_subquery", f"order[//part]//supplier[word({RARE})]", [0, 2, 3]),
    ("volume_star", "line[//quantity][//part][//supplier]", None),
):
    query(_name, _volume_sql(_text, _subset))(lambda spark, sf, t=_text, s=_subset: workloads.volumes(spark, sf, t, s))


def _mixed_sql() -> str:
    nodes = [Flat(0, "L", "conv", None, "desc"), Flat(1, "L", "line", 0, "desc")]
    sid = "d, start_tag, end_tag, lev"
    lists = f"l0 AS (SELECT (p + 2000)::INT AS p, {sid} FROM c4 WHERE label = 'conv'), l1 AS (SELECT p, {sid} FROM c1 WHERE label = 'line' UNION ALL SELECT (p + 1000)::INT, {sid} FROM c3 WHERE label = 'line' UNION ALL SELECT (p + 2000)::INT, {sid} FROM c4 WHERE label = 'line')"
    strategies = {s: [0, 1] for s in ("conventional", "topdown", "bottomup", "hybrid")}
    body, select = oracles.volumes(nodes, {0: "l0", 1: "l1"}, (reducers.FP_ANC, reducers.FP_DESC), reducers.LEVELS_PER_TRACE, 14, strategies)
    return f"WITH {C1}, {C3}, {C4}, {lists}, {body} {select}"


@query("volume_mixed", _mixed_sql())
def volume_mixed(spark, sf):
    return workloads.reduce_mixed(spark, sf)


_EXACT = parse(f"order[//part]//supplier[word({RARE})]")


@query("reduce_exact_sizes", f"WITH {C1}, {W1}, t AS ({oracles.twig(_EXACT, keep=[0, 1, 2, 3])}) SELECT 0 AS node, count(DISTINCT (p, d, s0)) AS rows FROM t UNION ALL SELECT 1, count(DISTINCT (p, d, s1)) FROM t UNION ALL SELECT 2, count(DISTINCT (p, d, s2)) FROM t UNION ALL SELECT 3, count(DISTINCT (p, d, s3)) FROM t")
def reduce_exact_sizes(spark, sf):
    r = reducers.reduce_exact(flatten(_EXACT), order_lists(spark, sf, _EXACT))
    return spark.createDataFrame(sorted(r.counts.items()), "node int, rows long")


@query("reducer_choice")
def reducer_choice(spark, sf):
    return workloads.choices(spark, sf)


_KEYWORD = parse(_PATTERNS["twig_keyword"])
shared(
    {f"reducer_answers_{s}": (lambda spark, sf, s=s: twig.project(reducers.evaluate(flatten(_KEYWORD), reducers.STRATEGIES[s](flatten(_KEYWORD), order_lists(spark, sf, _KEYWORD), L_ORDER)), _KEYWORD)) for s in ("topdown", "bottomup", "hybrid")},
    f"WITH {C1}, {W1} {oracles.twig(_KEYWORD)}",
)
query("reducer_blocks_answers", f"WITH {C1}, {W1} {oracles.twig(_KEYWORD)}")(lambda spark, sf: workloads.flagship(spark, sf))


# Intensional data ----------------------------------------------------------------------------------------------------------


def _call(fn: str, arg: str) -> str:
    return f"('0x' || substr(md5('{fn}(' || {arg} || ')'), 1, 15))::BIGINT"


_HOST_SITES = f"k7 AS (SELECT c_nationkey AS p, o_orderkey AS d, l_partkey, l_suppkey, ({publish.HEADER} + 10 * (row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_shipdate, l_extendedprice, l_quantity) - 1))::INT AS start_tag FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey)"


@query("call_sites", f"WITH {_HOST_SITES} SELECT {_call('part', 'l_partkey')} AS call_d, 'part' AS fn, l_partkey::VARCHAR AS arg, p, d, start_tag FROM k7 UNION ALL SELECT {_call('supplier', 'l_suppkey')}, 'supplier', l_suppkey::VARCHAR, p, d, start_tag FROM k7 UNION ALL SELECT {_call('nation', 's_nationkey')}, 'nation', s_nationkey::VARCHAR, {calls.VIRTUAL}, {_call('supplier', 's_suppkey')}, 1 FROM supplier UNION ALL SELECT {_call('region', 'n_regionkey')}, 'region', n_regionkey::VARCHAR, {calls.VIRTUAL}, {_call('nation', 'n_nationkey')}, 1 FROM nation")
def call_sites(spark, sf):
    return calls.order_calls(spark, sf)["sites"].select("call_d", "fn", "arg", "p", "d", "start_tag")


@query("virtual_docs", f"SELECT {_call('part', 'l_partkey')} AS d, 'part' AS fn FROM (SELECT DISTINCT l_partkey FROM lineitem) UNION ALL SELECT {_call('supplier', 'k')}, 'supplier' FROM (SELECT DISTINCT l_suppkey AS k FROM lineitem) UNION ALL SELECT {_call('nation', 'k')}, 'nation' FROM (SELECT DISTINCT s_nationkey AS k FROM supplier) UNION ALL SELECT {_call('region', 'k')}, 'region' FROM (SELECT DISTINCT n_regionkey AS k FROM nation)")
def virtual_docs(spark, sf):
    return calls.new_calls(calls.order_calls(spark, sf)["sites"]).select(F.col("call_d").alias("d"), "fn")


@query("intensional_marks", f"WITH {oracles.order_tree('c7', calls=True)} SELECT p, d, start_tag FROM c7 WHERE label = 'line' UNION ALL SELECT p, d, start_tag FROM c7 WHERE label = 'order' AND end_tag > {publish.HEADER}")
def intensional_marks(spark, sf):
    c = calls.order_calls(spark, sf)
    return _start(calls.mark(c["host"], c["sites"]).where("is_intensional"))


@query("call_closure", f"WITH {_HOST_SITES} SELECT DISTINCT p, d, {_call('part', 'l_partkey')} AS call_d, 1 AS depth FROM k7 UNION ALL SELECT DISTINCT p, d, {_call('supplier', 'l_suppkey')}, 1 FROM k7 UNION ALL SELECT DISTINCT p, d, {_call('nation', 's_nationkey')}, 2 FROM k7 JOIN supplier ON l_suppkey = s_suppkey UNION ALL SELECT DISTINCT p, d, {_call('region', 'n_regionkey')}, 3 FROM k7 JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey")
def call_closure(spark, sf):
    return calls.close(calls.order_calls(spark, sf)["sites"]).where(F.col("p") != calls.VIRTUAL).select("p", "d", "call_d", "depth").distinct()


_SHARED = "order//supplier//nname[word(7)]"
_SHARED_TRUTH = "SELECT DISTINCT c_nationkey AS p, o_orderkey AS d FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey WHERE s_nationkey = 7"


def _by_calls(mode: str, text: str = _SHARED, prune: str | None = None):
    def run(spark, sf):
        c = calls.order_calls(spark, sf)
        return calls.match(parse(text), c["host"], c["virtual"], c["sites"], mode, prune)

    return run


shared({"calls_index": _by_calls("call_index"), "calls_inline": lambda spark, sf: calls.match_orders(parse(_SHARED), spark, sf)}, _SHARED_TRUTH)
query("calls_naive", "SELECT c_nationkey AS p, o_orderkey AS d FROM orders JOIN customer ON o_custkey = c_custkey WHERE false")(_by_calls("naive"))
query("calls_brute", "SELECT DISTINCT c_nationkey AS p, o_orderkey AS d FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey")(_by_calls("brute"))
query("calls_skeleton", "SELECT DISTINCT c_nationkey AS p, o_orderkey AS d FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey")(_by_calls("skeleton", "order//brand[word(17)]"))
query("calls_skeleton_pruned", "SELECT DISTINCT c_nationkey AS p, o_orderkey AS d FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey")(_by_calls("call_index", "order//brand", "skeleton"))


@query("calls_inline_elements", f"WITH {C1} SELECT p, d, start_tag, end_tag, lev, label FROM c1")
def calls_inline_elements(spark, sf):
    """Splicing all calls gives back the orders with everything in them."""
    return calls.inline_orders(spark, sf).select(*ELEMENTS)


_BRAND = "order//brand[word(17)]"
query("calls_word_pruned", "SELECT DISTINCT c_nationkey AS p, o_orderkey AS d FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey WHERE list_contains(regexp_extract_all(lower(p_brand), '[\\p{L}\\p{N}]+'), '17')")(_by_calls("call_index", _BRAND, "skeleton"))


@query("calls_pointers", "SELECT pattern, n FROM (SELECT 'all' AS pattern, 2 * (SELECT count(*) FROM lineitem) + (SELECT count(*) FROM supplier) + (SELECT count(*) FROM nation) AS n UNION ALL SELECT 'order//brand[word(17)]', (SELECT count(*) FROM lineitem) UNION ALL SELECT 'order//nname', (SELECT count(*) FROM lineitem) + (SELECT count(*) FROM supplier) UNION ALL SELECT 'order//line[word(7)]', 2 * (SELECT count(*) FROM lineitem) + (SELECT count(*) FROM supplier) + (SELECT count(*) FROM nation)) x")
def calls_pointers(spark, sf):
    """Pointers that patterns have to follow; a word below a host's label may stand in any content called from there."""
    c = calls.order_calls(spark, sf)
    out = c["sites"].agg(F.count("*").alias("n")).select(F.lit("all").alias("pattern"), "n")
    for text in (_BRAND, "order//nname", "order//line[word(7)]"):
        followed = calls.pointers(flatten(parse(text)), c["host"], c["virtual"], c["sites"])
        out = out.unionByName(followed.agg(F.count("*").alias("n")).select(F.lit(text).alias("pattern"), "n"))
    return out


W_TITLE, W_BODY = "the", "of"
_SPLIT = f"article[/title word({W_TITLE})][/abstract word({W_BODY})]"
_WORDS = "list_distinct(regexp_extract_all(lower({}), '[\\p{{L}}\\p{{N}}]+'))"
_SPLIT_TRUTH = f"x AS (SELECT regexp_extract(source, '(\\d+)$', 1)::INT AS p, doc_id AS d, string_split(text, chr(10)) AS l FROM documents), truth AS (SELECT p, d FROM x WHERE list_contains({_WORDS.format('l[1]')}, '{W_TITLE}') AND list_contains({_WORDS.format('array_to_string(l[2:], chr(10))')}, '{W_BODY}'))"


def _split(mode: str, by: str = "doc_id"):
    def run(spark, sf):
        c = calls.doc_calls(spark, sf, by)
        return calls.match(parse(_SPLIT), c["host"], c["virtual"], c["sites"], mode)

    return run


shared({"calls_split_index": _split("call_index"), "calls_split_inline": _split("inline"), "calls_split_shared": _split("call_index", "content")}, f"WITH {_SPLIT_TRUTH} SELECT p, d FROM truth")
query("calls_split_skeleton", f"WITH {_SPLIT_TRUTH} SELECT p, d FROM x WHERE list_contains({_WORDS.format('l[1]')}, '{W_TITLE}')")(_split("skeleton"))


@query("calls_open_groups", f"WITH {_SPLIT_TRUTH} SELECT p, d, false AS open_title, true AS open_abstract FROM truth")
def calls_open_groups(spark, sf):
    """Partial answers grouped by their open children, each group completed through its own pointers."""
    c = calls.doc_calls(spark, sf)
    found = calls.match_by_open_sets(parse(_SPLIT), c["host"], c["virtual"], c["sites"])
    return found.select("p", "d", F.col("open_nodes")[0].alias("open_title"), F.col("open_nodes")[1].alias("open_abstract"))


@query("calls_quality", f"WITH {_SPLIT_TRUTH}, n AS (SELECT (SELECT count(*) FROM truth) AS t, (SELECT count(*) FROM x) AS a) SELECT 'brute' AS mode, t AS tp, a - t AS fp, 0::BIGINT AS fn FROM n UNION ALL SELECT 'call_index', t, 0, 0 FROM n UNION ALL SELECT 'naive', 0, 0, t FROM n")
def calls_quality(spark, sf):
    return workloads.calls_quality(spark, sf, _SPLIT)


@query("calls_multi_open", "WITH r AS (SELECT DISTINCT doc_id FROM labels) SELECT regexp_extract(source, '(\\d+)$', 1)::INT AS p, doc_id AS d, true AS open_abstract, true AS open_review FROM documents JOIN r USING (doc_id)")
def calls_multi_open(spark, sf):
    c = calls.doc_calls(spark, sf)
    found = calls.open_matches(parse("article[/abstract][/review]"), c["host"], c["virtual"], c["sites"])
    return found.select("p", "d", F.col("open_nodes")[0].alias("open_abstract"), F.col("open_nodes")[1].alias("open_review"))


_C7 = oracles.order_tree("c7", calls=True)


@query("index_size_modes", f"WITH {C1}, {W1}, {_C7}, {oracles.words('c7', 'w7')} SELECT 'full' AS mode, (SELECT count(*) FROM c1) + (SELECT count(*) FROM w1) AS rows UNION ALL SELECT 'coarse', (SELECT count(*) FROM (SELECT DISTINCT p, d, label FROM c1)) + (SELECT count(*) FROM (SELECT DISTINCT p, d, term FROM w1)) UNION ALL SELECT 'host_only', (SELECT count(*) FROM c7) + (SELECT count(*) FROM w7)")
def index_size_modes(spark, sf):
    return workloads.index_size_tradeoff(spark, sf)


# Query mix and streams -----------------------------------------------------------------------------------------------------


_ASKED = [(i, f.kind, f.term) for i, text in enumerate(workloads.mix_patterns()) for f in flatten(parse(text))]
_ASKED_SQL = "asked(q, kind, term) AS (VALUES " + ", ".join(f"({i}, '{k}', '{t}')" for i, k, t in _ASKED) + ")"


@query("query_mix_traffic", f"WITH {C1}, {W1}, {_SIZES}, {_ASKED_SQL} SELECT time_bucket(INTERVAL '1 minute', TIMESTAMP '2024-01-01' + INTERVAL (6 * q) SECOND) AS window_start, sum(22 * coalesce(n, 0))::BIGINT AS bytes FROM asked LEFT JOIN s USING (kind, term) GROUP BY 1")
def query_mix_traffic(spark, sf):
    return workloads.query_mix(spark, sf)


@query("query_mix_volumes", f"WITH {C1}, {W1}, {_SIZES}, {_ASKED_SQL}, t AS (SELECT kind, term, count(*) AS times FROM asked GROUP BY ALL), v AS (SELECT sum(n)::BIGINT AS postings, sum(22 * n * times)::BIGINT AS bytes FROM t JOIN s USING (kind, term)) SELECT volume::INT AS volume, volume * postings AS postings, volume * bytes AS bytes FROM v, range(1, 5) r(volume)")
def query_mix_volumes(spark, sf):
    """The mix at four volumes: what it moves grows in proportion."""
    return workloads.query_mix_volumes(spark, sf)


@query("event_stream_windows", "SELECT time_bucket(INTERVAL '1 hour', ts) AS window_start, count(*) AS n FROM events GROUP BY 1")
def event_stream_windows(spark, sf):
    return workloads.stream_windows(spark, sf)


@query("event_windows", "SELECT time_bucket(INTERVAL '1 hour', ts) AS window_start, count(*) AS n FROM events GROUP BY 1")
def event_windows(spark, sf):
    rows = table(spark, sf, "events").groupBy(F.window(F.col("ts"), "1 hour").alias("w")).agg(F.count("*").alias("n"))
    return rows.select(F.col("w.start").alias("window_start"), "n")


@query("event_stream_postings", f"WITH {C5} SELECT label AS term, p, d, start_tag FROM c5")
def event_stream_postings(spark, sf):
    return workloads.stream_postings(spark, sf)


@query("event_stream_upsert", f"WITH {_NEWEST} SELECT p, d, version FROM v JOIN b USING (p, d, version)")
def event_stream_upsert(spark, sf):
    return workloads.stream_upsert(spark, sf)


@query("sql_functions", f"WITH {C4} SELECT count(*) AS n FROM c4 a JOIN c4 b ON {oracles._edge('child', 'a', 'b')} WHERE a.label = 'turn' AND b.label = 'line'")
def sql_functions(spark, sf):
    """The SQL surface: registered functions over a view."""
    from arbordex.functions import sqlapi

    sqlapi.register(spark)
    publish.dialog_tree(spark, sf).createOrReplaceTempView("dialog_elements")
    return spark.sql("SELECT count(*) AS n FROM dialog_elements a JOIN dialog_elements b ON a.p = b.p AND a.d = b.d AND is_parent(a.start_tag, a.end_tag, a.lev, b.start_tag, b.lev) WHERE a.label = 'turn' AND b.label = 'line'")


@query("sql_twig_match", f"WITH {C4} {oracles.twig(parse('conv//line'), 'c4')}")
def sql_twig_match(spark, sf):
    from arbordex.functions import sqlapi

    sqlapi.register(spark)
    postings.label_postings(publish.dialog_tree(spark, sf)).createOrReplaceTempView("dialog_postings")
    return spark.sql("SELECT * FROM twig_match(TABLE(dialog_postings), 'conv//line')")
