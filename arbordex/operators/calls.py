"""Intensional content: included once, under an id of its own, with pointers back to where it is called.

A call (function, argument) becomes a virtual document. ``call_sites`` has a row per occurrence: the call's id and the
element that encloses it. A pattern's edge may cross a call: the virtual root then stands as a child of the enclosing
element. Modes: ``naive`` ignores calls; ``brute`` takes every document that holds a call; ``call_index`` completes open matches
through the pointers; ``inline`` splices the content in before indexing; ``skeleton`` splices only the labels of the call's
type, and conditions that meet a skeleton are taken as met.
"""

from __future__ import annotations

from collections.abc import Iterable
from functools import reduce
from itertools import count

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from arbordex.lineage import cut
from arbordex.operators.numbering import number_tags
from arbordex.operators.postings import SID, all_postings, words_of
from arbordex.operators.twig import has_ancestor, has_descendant, keep_above
from arbordex.plans.pattern import Flat, Node, flatten
from arbordex.sources.catalog import source_number, table
from arbordex.sources.publish import ELEMENT, order_tree

#: Publisher number of virtual documents; their document number is a digest of the call.
VIRTUAL = 100_000
#: What an order's line calls, in the order in which it stands there.
LINE_CALLS = (("part", "l_partkey"), ("supplier", "l_suppkey"))
#: Calls of a type, and elements of all forms of content, up to which they go to all tasks instead of being joined by an exchange.
MOST_CALLS, MOST_IN_FORMS = 2_000_000, 100_000
SITE = ("call_p", "call_d", "fn", "arg", *SID)


def call_id(fn: Column, arg: Column) -> tuple[Column, Column]:
    """(publisher, document) of a call's content: 60 bits of an MD5 of its text."""
    number = F.conv(F.substring(F.md5(F.concat(fn, F.lit("("), arg, F.lit(")"))), 1, 15), 16, 10).cast("long")
    return F.lit(VIRTUAL), number


def sites(rows: DataFrame, fn: str, arg: str) -> DataFrame:
    p, d = call_id(F.lit(fn), F.col(arg).cast("string"))
    return rows.select(p.alias("call_p"), d.alias("call_d"), F.lit(fn).alias("fn"), F.col(arg).cast("string").alias("arg"), *SID)


def _virtual(rows: DataFrame, fn: str, arg: str, entries: list[tuple[str, int, int, int, str | None]]) -> DataFrame:
    p, d = call_id(F.lit(fn), F.col(arg).cast("string"))
    items = [F.struct(F.lit(a).alias("start_tag"), F.lit(b).alias("end_tag"), F.lit(lev).alias("lev"), F.lit(label).alias("label"), (F.col(text) if text else F.lit(None)).cast("string").alias("text")) for label, a, b, lev, text in entries]
    return rows.select(p.alias("p"), d.alias("d"), F.lit(fn).alias("doc_type"), F.inline(F.array(*items))).select(*ELEMENT)


def _order_content(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """What lines can call, and the calls in there."""
    part, supplier, nation, region = (table(spark, sf_dir, n) for n in ("part", "supplier", "nation", "region"))
    virtual = _virtual(part, "part", "p_partkey", [("part", 1, 8, 1, None), ("pname", 2, 3, 2, "p_name"), ("brand", 4, 5, 2, "p_brand"), ("ptype", 6, 7, 2, "p_type")])
    virtual = virtual.unionByName(_virtual(supplier, "supplier", "s_suppkey", [("supplier", 1, 4, 1, None), ("sname", 2, 3, 2, "s_name")]))
    virtual = virtual.unionByName(_virtual(nation, "nation", "n_nationkey", [("nation", 1, 4, 1, None), ("nname", 2, 3, 2, "n_name")]))
    virtual = virtual.unionByName(_virtual(region, "region", "r_regionkey", [("region", 1, 4, 1, None), ("rname", 2, 3, 2, "r_name")]))

    def inner(rows: DataFrame, fn: str, key: str, callee: str, arg: str) -> DataFrame:
        p, d = call_id(F.lit(fn), F.col(key).cast("string"))
        return sites(rows.withColumns({"p": p, "d": d, "start_tag": F.lit(1), "end_tag": F.lit(4), "lev": F.lit(1)}), callee, arg)

    nested = inner(supplier, "supplier", "s_suppkey", "nation", "s_nationkey").unionByName(inner(nation, "nation", "n_nationkey", "region", "n_regionkey"))
    return virtual, nested


def order_calls(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    """Orders whose lines call their part and supplier; suppliers call their nation, nations their region."""
    from arbordex.sources.publish import CALL_LINE_WIDTH, HEADER, _lines, _orders

    host = order_tree(spark, sf_dir, calls=True)
    lines = _lines(spark, sf_dir).join(_orders(spark, sf_dir).select("p", "d"), "d")
    s = (F.lit(HEADER) + (F.col("k") - 1) * CALL_LINE_WIDTH).cast("int")
    lines = lines.withColumns({"start_tag": s, "end_tag": s + 9, "lev": F.lit(2)})
    host_sites = sites(lines, "part", "l_partkey").unionByName(sites(lines, "supplier", "l_suppkey"))
    virtual, nested = _order_content(spark, sf_dir)
    return {"host": host, "virtual": virtual, "sites": host_sites.unionByName(nested)}


def doc_calls(spark: SparkSession, sf_dir: str, by: str = "doc_id") -> dict[str, DataFrame]:
    """Articles whose title and language are here and whose abstract and review are called. ``by='content'``: equal texts share one call."""
    docs = table(spark, sf_dir, "documents").select(source_number().alias("p"), F.col("doc_id").alias("d"), "lang", F.split("text", "\n").alias("lines"), "text")
    docs = docs.withColumn("key", F.md5("text") if by == "content" else F.col("d").cast("string"))
    labels = table(spark, sf_dir, "labels").groupBy(F.col("doc_id").alias("d")).agg(F.min("quality").alias("quality"), F.max("toxic").alias("toxic"))
    root = docs.withColumns({"start_tag": F.lit(1), "end_tag": F.lit(6), "lev": F.lit(1), "title": F.element_at("lines", 1)})
    items = [F.struct(F.lit(a).alias("start_tag"), F.lit(b).alias("end_tag"), F.lit(lev).alias("lev"), F.lit(label).alias("label"), text.cast("string").alias("text")) for label, a, b, lev, text in (("article", 1, 6, 1, F.lit(None)), ("title", 2, 3, 2, F.col("title")), ("lang", 4, 5, 2, F.col("lang")))]
    host = root.select("p", "d", F.lit("article").alias("doc_type"), F.inline(F.array(*items))).select(*ELEMENT)
    reviewed = root.join(labels, "d").withColumn("rkey", F.col("d").cast("string"))
    found = sites(root, "body", "key").unionByName(sites(reviewed, "review", "rkey"))
    bodies = docs.dropDuplicates(["key"])
    vp, vd = call_id(F.lit("body"), F.col("key"))
    rest = F.slice("lines", 2, F.size("lines"))
    whole = F.array(F.struct(F.lit(1).alias("start_tag"), (2 + 2 * F.size(rest)).alias("end_tag"), F.lit(1).alias("lev"), F.lit("abstract").alias("label"), F.lit(None).cast("string").alias("text")))
    lines = F.transform(rest, lambda t, i: F.struct((2 + 2 * i).alias("start_tag"), (3 + 2 * i).alias("end_tag"), F.lit(2).alias("lev"), F.lit("line").alias("label"), t.alias("text")))
    virtual = bodies.select(vp.alias("p"), vd.alias("d"), F.lit("body").alias("doc_type"), F.inline(F.concat(whole, lines))).select(*ELEMENT)
    virtual = virtual.unionByName(_virtual(reviewed, "review", "rkey", [("review", 1, 6, 1, None), ("quality", 2, 3, 2, "quality"), ("toxic", 4, 5, 2, "toxic")]))
    return {"host": host, "virtual": virtual, "sites": found}


def mark(elements: DataFrame, call_sites: DataFrame) -> DataFrame:
    """Add ``is_intensional``: the element holds a call, itself or below."""
    holders = has_descendant(elements, call_sites.select(*SID).distinct(), or_self=True).select("p", "d", "start_tag").withColumn("is_intensional", F.lit(True))
    return elements.join(holders, ["p", "d", "start_tag"], "left").withColumn("is_intensional", F.coalesce("is_intensional", F.lit(False)))


def new_calls(call_sites: DataFrame, known: DataFrame | None = None) -> DataFrame:
    """Distinct calls that are not indexed yet; a repeated request adds nothing."""
    calls = call_sites.select("call_p", "call_d", "fn", "arg").distinct()
    return calls if known is None else calls.join(known.select("call_p", "call_d"), ["call_p", "call_d"], "left_anti")


def index_calls(call_sites: DataFrame, virtual: DataFrame, known: DataFrame | None = None) -> DataFrame:
    """Postings of the content of each new call, once."""
    calls = new_calls(call_sites, known).select(F.col("call_p").alias("p"), F.col("call_d").alias("d"))
    return all_postings(virtual).join(calls, ["p", "d"], "left_semi")


def close(call_sites: DataFrame, max_depth: int | None = None) -> DataFrame:
    """All (element, call) pairs at any depth: ``p, d, start_tag, end_tag, lev, call_p, call_d, depth``; the least depth of each.

    One join per level; pairs already known are not followed again, so cycles end. Pairs deeper than ``max_depth`` are an error.
    """
    columns = [*SID, "call_p", "call_d"]
    step = call_sites.select(F.col("p").alias("call_p"), F.col("d").alias("call_d"), F.col("call_p").alias("next_p"), F.col("call_d").alias("next_d")).distinct()
    known = cut(call_sites.select(*columns).distinct().withColumn("depth", F.lit(1)))
    front = known
    for depth in count(2):
        nxt = front.join(step, ["call_p", "call_d"]).select(*SID, F.col("next_p").alias("call_p"), F.col("next_d").alias("call_d")).distinct()
        front = cut(nxt.join(known, columns, "left_anti").withColumn("depth", F.lit(depth)))
        if front.isEmpty():
            break
        if max_depth is not None and depth > max_depth:
            raise ValueError(f"calls are nested deeper than {max_depth}")
        known = known.unionByName(front)
    return known


def matched(nodes: list[Flat], elements_of: dict[int, DataFrame], closure: DataFrame | None, direct: DataFrame | None) -> dict[int, DataFrame]:
    """For each node the elements (of host and virtual documents) with a full match below them, crossing calls where given."""
    out = {f.n: elements_of[f.n].select(*SID) for f in nodes}
    for f in reversed(nodes):
        if f.parent is None:
            continue
        up, down = out[f.parent], out[f.n]
        kept = keep_above(up, down, f.axis)
        if closure is not None and f.axis != "self":
            if f.axis == "child":
                roots = down.where("lev = 1").select(F.col("p").alias("call_p"), F.col("d").alias("call_d")).distinct()
                hosts = direct.join(roots, ["call_p", "call_d"], "left_semi").select("p", "d", "start_tag").distinct()
                crossing = up.join(hosts, ["p", "d", "start_tag"], "left_semi")
            else:
                reached = down.select(F.col("p").alias("call_p"), F.col("d").alias("call_d")).distinct()
                hosts = closure.join(reached, ["call_p", "call_d"], "left_semi").select(*SID).distinct()
                crossing = keep_above(up, hosts, "or_self")
            kept = kept.unionByName(crossing).distinct()
        out[f.parent] = cut(kept)  # used by every way up from here
    return out


def lists_of(nodes: list[Flat], postings: DataFrame) -> dict[int, DataFrame]:
    """The list of each node, written once: they are read by several branches."""
    kinds = {(f.kind, f.term) for f in nodes}
    postings = cut(postings.where(reduce(lambda a, b: a | b, [(F.col("kind") == k) & (F.col("term") == t) for k, t in sorted(kinds)])))
    return {f.n: postings.where((F.col("kind") == f.kind) & (F.col("term") == f.term)).select(*SID) for f in nodes}


def skeleton(virtual: DataFrame, call_sites: DataFrame) -> DataFrame:
    """``fn, label, lev``: the label levels of each call's type, without words."""
    return virtual.select(F.col("doc_type").alias("fn"), "label", "lev").distinct()


def reachable_types(call_sites: DataFrame, max_depth: int | None = None) -> DataFrame:
    """``fn, inner``: types that a call of type fn leads to, itself included. Types are few."""
    step = call_sites.where(F.col("p") == VIRTUAL)
    names = call_sites.select("call_p", "call_d", F.col("fn").alias("outer")).distinct()
    step = step.select(F.col("p").alias("call_p"), F.col("d").alias("call_d"), F.col("fn").alias("inner")).join(names, ["call_p", "call_d"]).select("outer", "inner").distinct()
    step = cut(step)
    known = cut(call_sites.select(F.col("fn").alias("outer"), F.col("fn").alias("inner")).distinct())
    front = known
    for depth in count():
        front = cut(front.join(step.select(F.col("outer").alias("inner"), F.col("inner").alias("next")), "inner").select("outer", F.col("next").alias("inner")).distinct().join(known, ["outer", "inner"], "left_anti"))
        if front.isEmpty():
            break
        if max_depth is not None and depth >= max_depth:
            raise ValueError(f"types are nested deeper than {max_depth}")
        known = known.unionByName(front)
    return known.select(F.col("outer").alias("fn"), "inner")


def match(pattern: Node, host: DataFrame, virtual: DataFrame, call_sites: DataFrame, mode: str = "call_index", prune: str | None = None) -> DataFrame:
    """``p, d`` of the host documents that (may) match. ``prune='skeleton'`` follows only pointers whose type has a label of the pattern."""
    nodes = flatten(pattern)
    docs = lambda m: m[0].where(F.col("p") != VIRTUAL).select("p", "d").distinct()
    host_postings = all_postings(host)
    if mode == "naive":
        return docs(matched(nodes, lists_of(nodes, host_postings), None, None))
    if mode == "brute":
        holders = call_sites.where(F.col("p") != VIRTUAL).select("p", "d").distinct()
        return match(pattern, host, virtual, call_sites, "naive").unionByName(holders).distinct()
    if mode == "inline":
        return docs(matched(nodes, lists_of(nodes, all_postings(inline(host, call_sites, virtual))), None, None))
    if mode == "skeleton":
        return docs(_skeleton_match(nodes, host_postings, virtual, call_sites))
    followed = pointers(nodes, host, virtual, call_sites) if prune == "skeleton" else call_sites
    postings = host_postings.unionByName(index_calls(call_sites, virtual))
    return docs(matched(nodes, lists_of(nodes, postings), close(followed), followed))


def pointers(nodes: list[Flat], host: DataFrame, virtual: DataFrame, call_sites: DataFrame) -> DataFrame:
    """The call sites that a pattern has to follow: all others lead to nothing that it could match.

    A call counts if its type leads to a label of the pattern. A word may also stand, by itself, in content called from below an
    element with the label that asks for it: then the calls of all types that such a call leads to count.
    """
    reach = cut(reachable_types(call_sites))
    labels = [f.term for f in nodes if f.kind == "L"]
    types = skeleton(virtual, call_sites).where(F.col("label").isin(labels)).select(F.col("fn").alias("inner")).distinct()
    useful = reach.join(types, "inner", "left_semi").select("fn")
    asking = [f.term for f in nodes if any(g.kind == "W" and g.parent == f.n for g in nodes)]
    if asking:
        holders = host.unionByName(virtual).where(F.col("label").isin(asking)).select(*SID)
        below = has_ancestor(call_sites.select(*SID, "fn"), holders, or_self=True).select("fn").distinct()
        useful = useful.unionByName(reach.join(below, "fn", "left_semi").select(F.col("inner").alias("fn")))
    return call_sites.join(F.broadcast(useful.distinct()), "fn", "left_semi")  # one row per type


def match_by_open_sets(pattern: Node, host: DataFrame, virtual: DataFrame, call_sites: DataFrame) -> DataFrame:
    """``p, d, open_nodes``: host documents that match, their partial answers grouped by which of the root's children are still open.

    Each group is completed through the pointers for its own open children only.
    """
    nodes = flatten(pattern)
    children = [f for f in nodes if f.parent == 0]
    closure = cut(close(call_sites))
    postings = all_postings(host).unionByName(index_calls(call_sites, virtual))
    lists = lists_of(nodes, postings)
    full = matched(nodes, lists, closure, call_sites)
    roots = lists[0].where(F.col("p") != VIRTUAL)
    for f in children:
        met = keep_above(roots.select(*SID), full[f.n], f.axis).select("p", "d", "start_tag").withColumn(f"m{f.n}", F.lit(True))
        roots = roots.join(met, ["p", "d", "start_tag"], "left")
    flags = F.array(*[F.col(f"m{f.n}").isNull() for f in children]) if children else F.array().cast("array<boolean>")
    roots = cut(roots.select(*SID, flags.alias("open_nodes")))
    out = None
    for group in [r.open_nodes for r in roots.select("open_nodes").distinct().collect()]:  # at most 2 to the number of children
        here = roots.where(F.col("open_nodes") == F.array(*map(F.lit, group))) if group else roots
        for f, is_open in zip(children, group, strict=True):
            if is_open:
                hosts = _hosts(full[f.n], f.axis, closure, call_sites)
                here = keep_above(here, hosts, "self" if f.axis == "child" else "or_self")
        out = here if out is None else out.unionByName(here)
    return (roots.limit(0) if out is None else out).select("p", "d", "open_nodes").distinct()


def _hosts(down: DataFrame, axis: str, closure: DataFrame, direct: DataFrame) -> DataFrame:
    """Elements that hold a call, at any depth (child axis: of their own), to content with a match in ``down``."""
    if axis == "child":
        reached = down.where("lev = 1").select(F.col("p").alias("call_p"), F.col("d").alias("call_d")).distinct()
        return direct.join(reached, ["call_p", "call_d"], "left_semi").select(*SID).distinct()
    reached = down.select(F.col("p").alias("call_p"), F.col("d").alias("call_d")).distinct()
    return closure.join(reached, ["call_p", "call_d"], "left_semi").select(*SID).distinct()


def _skeleton_match(nodes: list[Flat], host_postings: DataFrame, virtual: DataFrame, call_sites: DataFrame) -> dict[int, DataFrame]:
    """Labels of a call's type count as present below the call's element; a condition or subtree at or below one is taken as met."""
    lists = lists_of(nodes, host_postings)
    types = reachable_types(call_sites).join(skeleton(virtual, call_sites).withColumnRenamed("fn", "inner"), "inner").select("fn", "label").distinct()
    out: dict[int, DataFrame] = {}
    for f in reversed(nodes):
        here = lists[f.n].select(*SID)
        for g in nodes:
            if g.parent == f.n:
                kept = keep_above(here, out[g.n], g.axis)
                if g.kind == "L":
                    holders = call_sites.where(F.col("p") != VIRTUAL).join(types.where(F.col("label") == g.term).select("fn").distinct(), "fn", "left_semi").select(*SID).distinct()
                    kept = kept.unionByName(keep_above(here, holders, "or_self" if g.axis != "child" else "self")).distinct()
                here = kept
        out[f.n] = cut(here)
    return out


def _nth() -> Column:
    """Place of a call among those of its element, by type."""
    order = {"part": 1, "body": 1}
    return F.coalesce(F.element_at(F.create_map(*[x for k, v in order.items() for x in (F.lit(k), F.lit(v))]), F.col("fn")), F.lit(2))


def _small(rows: DataFrame, n: int, most: int) -> DataFrame:
    """``rows``, sent to all tasks where they are few."""
    return F.broadcast(rows) if n <= most else rows


def inline(host: DataFrame, call_sites: DataFrame, virtual: DataFrame, max_depth: int | None = None) -> DataFrame:
    """Documents with the called content spliced in at the end of the enclosing element, renumbered; nested calls from the inside out."""
    content = contents(virtual, call_sites.where(F.col("p") == VIRTUAL), max_depth)
    return cut(_splice(host, call_sites.where(F.col("p") != VIRTUAL).withColumn("nth", _nth()), content))


def contents(virtual: DataFrame, inner: DataFrame, max_depth: int | None = None) -> DataFrame:
    """``virtual`` with the calls in it (``inner``) spliced in. Content that neither holds such a call nor is called by one is not written."""
    inner = cut(inner.withColumn("nth", _nth()))
    touched = cut(inner.select("p", "d").unionByName(inner.select(F.col("call_p").alias("p"), F.col("call_d").alias("d"))).distinct())
    ids = _small(touched, touched.count(), MOST_CALLS)
    rest = virtual.join(ids, ["p", "d"], "left_anti")
    content = cut(virtual.join(ids, ["p", "d"], "left_semi"))
    for depth in count():
        # Documents without open calls are done; those whose calls are all done can be spliced.
        open_docs = inner.select("p", "d").distinct()
        if open_docs.isEmpty():
            break
        if max_depth is not None and depth >= max_depth:
            raise ValueError(f"calls are nested deeper than {max_depth}")
        ready = inner.join(open_docs.select(F.col("p").alias("call_p"), F.col("d").alias("call_d")), ["call_p", "call_d"], "left_anti")
        blocked = inner.join(ready.select(*SITE), list(SITE), "left_anti").select("p", "d").distinct()
        now = cut(ready.join(blocked, ["p", "d"], "left_anti"))
        if now.isEmpty():
            raise ValueError("calls form a cycle; it can't be spliced")
        changed = cut(now.select("p", "d").distinct())
        spliced = _splice(content.join(changed, ["p", "d"], "left_semi"), now, content)
        content = cut(content.join(changed, ["p", "d"], "left_anti").unionByName(spliced))
        inner = cut(inner.join(changed, ["p", "d"], "left_anti"))
    return rest.unionByName(content)


def inline_orders(spark: SparkSession, sf_dir: str, labels: Iterable[str] | None = None, words: Iterable[str] = ()) -> DataFrame:
    """``inline`` of the host, sites and content of ``order_calls``, line by line: no tag is sorted and no element exchanged.

    What a line calls stands at its end, so all that moves a line is the width of what earlier lines call. ``labels`` restricts the
    rows to those labels and to elements with one of ``words``; ``text`` is null where it has none of the words.
    """
    from arbordex.sources.publish import CALL_LINE, CALL_LINE_WIDTH, HEADER, ORDER_HEADER, SIBLINGS, _orders

    labels, words = None if labels is None else set(labels), sorted(set(words))
    called, forms = _forms(contents(*_order_content(spark, sf_dir)), labels, words)
    sizes = called.groupBy("fn").agg(F.count("*").alias("n"))
    n_called = {r.fn: r.n for r in sizes.collect()}  # one row per type
    n_forms = forms.agg(F.sum(1 + F.size("entries"))).first()[0] or 0

    line = table(spark, sf_dir, "lineitem").withColumn("d", F.col("l_orderkey"))
    for fn, arg in LINE_CALLS:
        known = called.where(F.col("fn") == fn).select(F.col("d").alias(f"{fn}_d"), F.col("width").alias(f"{fn}_w"), F.col("form").alias(f"{fn}_form"))
        line = line.withColumn(f"{fn}_d", call_id(F.lit(fn), F.col(arg).cast("string"))[1])
        line = line.join(_small(known, n_called.get(fn, 0), MOST_CALLS), f"{fn}_d", "left").withColumn(f"{fn}_w", F.coalesce(f"{fn}_w", F.lit(0)))
    host, head = ([x for x in entries if labels is None or x[0] in labels or (words and x[4])] for entries in (CALL_LINE, ORDER_HEADER))
    texts = [x[4] for x in host if x[4] and words]
    flags = [x for x in texts if x not in ("l_qty", "l_day")]
    nth, own = Window.partitionBy("d").orderBy(*SIBLINGS), sum((F.col(f"{fn}_w") for fn, _ in LINE_CALLS[1:]), F.col(f"{LINE_CALLS[0][0]}_w"))
    whole = nth.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    line = line.select("d", *SIBLINGS, *flags, *[f"{fn}_{x}" for fn, _ in LINE_CALLS for x in ("w", "form")])
    before = F.coalesce(F.sum(own).over(nth.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    line = line.withColumns({"k": F.row_number().over(nth), "before": before, "end": F.sum(own + CALL_LINE_WIDTH).over(whole)})
    line = line.withColumns({"l_qty": F.floor("l_quantity").cast("string"), "l_day": F.date_format("l_shipdate", "yyyy-MM-dd")})
    line = line.select("d", "k", (HEADER + (F.col("k") - 1) * CALL_LINE_WIDTH + F.col("before")).cast("int").alias("s"), "end", *texts, *[f"{fn}_{x}" for fn, _ in LINE_CALLS for x in ("w", "form")])

    def entry(label: str, a: Column, b: Column, lev: int, text: str | None) -> Column:
        value = F.when(_has(F.col(text), words), F.col(text)) if text and words else F.lit(None)
        return F.struct(a.cast("int").alias("a"), b.cast("int").alias("b"), F.lit(lev).alias("lev"), F.lit(label).alias("label"), value.cast("string").alias("text"))

    rows = _orders(spark, sf_dir).select("p", "d", *[x[4] for x in head if x[4] and words]).join(line, "d", "left")
    root = [entry("order", F.lit(1), HEADER + F.coalesce("end", F.lit(0)), 1, None)] if labels is None or "order" in labels else []
    first = [*root, *[entry(label, F.lit(a), F.lit(b), lev, text) for label, a, b, lev, text in head]]
    inner = [entry(label, F.lit(a), F.lit(b) + (own if a == 0 else 0), lev, text) for label, a, b, lev, text in host]
    block = lambda base, lev, entries: F.struct(base.cast("int").alias("base"), F.lit(lev).alias("under"), entries.alias("entries"))
    blocks = []
    if first:
        blocks.append(block(F.lit(0), 0, F.when(F.coalesce("k", F.lit(1)) == 1, F.array(*first))))
    if inner:
        blocks.append(block(F.col("s"), 0, F.when(F.col("k").isNotNull(), F.array(*inner))))
    at = F.col("s") + CALL_LINE_WIDTH - 2
    for fn, _ in LINE_CALLS:
        rows = rows.join(_small(forms.select(F.col("form").alias(f"{fn}_form"), F.col("entries").alias(f"{fn}_entries")), n_forms, MOST_IN_FORMS), f"{fn}_form", "left")
        blocks.append(block(at, CALL_LINE[0][3], F.col(f"{fn}_entries")))
        at = at + F.col(f"{fn}_w")
    out = rows.select("p", "d", F.inline(F.array(*blocks))).select("p", "d", "base", "under", F.inline("entries"))
    if labels is not None:
        out = out.where(F.col("label").isin(sorted(labels)) | F.col("text").isNotNull())
    return out.select("p", "d", (F.col("base") + F.col("a")).alias("start_tag"), (F.col("base") + F.col("b")).alias("end_tag"), (F.col("under") + F.col("lev")).alias("lev"), "label", "text", F.lit("order").alias("doc_type"))


def _has(text: Column, words: list[str]) -> Column:
    return reduce(lambda x, y: x | y, [F.contains(F.lower(text), F.lit(w)) & F.array_contains(words_of(text), w) for w in words], F.lit(False))


def _forms(content: DataFrame, labels: set[str] | None, words: list[str]) -> tuple[DataFrame, DataFrame]:
    """``d, fn, width, form`` of each call and ``form, entries`` of each form: calls whose content looks alike share one, the least ``d`` of them.

    ``entries`` are the elements that count (see ``inline_orders``), ``width`` the number of all tags.
    """
    text = F.when(_has(F.col("text"), words), F.col("text"))
    pair = F.array(F.struct(F.col("start_tag").alias("pos"), F.lit(1).alias("step")), F.struct(F.col("end_tag").alias("pos"), F.lit(-1).alias("step")))
    tags = content.select("p", "d", "label", F.struct(text.alias("text"), "doc_type").alias("text"), F.inline(pair))
    rows = number_tags(tags).select("d", "p", "start_tag", "end_tag", "lev", "label", F.col("text.text").alias("text"), F.col("text.doc_type").alias("fn"))
    entry = F.struct(F.col("start_tag").alias("a"), F.col("end_tag").alias("b"), "lev", "label", "text")
    counts = F.lit(True) if labels is None else F.col("label").isin(sorted(labels)) | F.col("text").isNotNull()
    packed = rows.groupBy("p", "d").agg(F.min("fn").alias("fn"), (2 * F.count("*")).cast("int").alias("width"), F.array_sort(F.collect_list(F.when(counts, entry))).alias("entries"))
    forms = cut(packed.groupBy("entries").agg(F.min("d").alias("form")))
    n = forms.agg(F.sum(1 + F.size("entries"))).first()[0] or 0
    return cut(packed.join(_small(forms, n, MOST_IN_FORMS), "entries").select("d", "fn", "width", "form")), forms


def match_orders(pattern: Node, spark: SparkSession, sf_dir: str) -> DataFrame:
    """``match`` by ``inline`` over ``order_calls``: only what the pattern asks for is spliced, and no list is written."""
    nodes = flatten(pattern)
    words = sorted({f.term for f in nodes if f.kind == "W"})
    elements = inline_orders(spark, sf_dir, {f.term for f in nodes if f.kind == "L"}, words)
    of = lambda kind, term: F.array(*[F.lit(f.n) for f in nodes if (f.kind, f.term) == (kind, term)])
    none = F.array().cast("array<int>")
    numbers = [F.when(F.col("label") == x, of("L", x)).otherwise(none) for x in sorted({f.term for f in nodes if f.kind == "L"})]
    numbers += [F.when(_has(F.col("text"), [w]), of("W", w)).otherwise(none) for w in words]
    rows = elements.select(*SID, F.explode(F.concat(*numbers)).alias("node"))
    return matched_at_once(nodes, rows).select("p", "d").distinct()


def matched_at_once(nodes: list[Flat], rows: DataFrame) -> DataFrame:
    """The root's rows that ``matched`` finds without calls, from all lists in one frame (``node``: whose list).

    Every edge is one window over the documents, from behind; rows that have done their part are left out of the next.
    """
    for f in reversed(nodes):
        if f.parent is None:
            continue
        up, down = F.col("node") == f.parent, F.col("node") == f.n
        if f.axis == "self":
            next_start = F.min(F.when(down, F.col("start_tag"))).over(Window.partitionBy("p", "d", "start_tag"))
        else:
            key = [F.when(up, F.col("lev") + 1).otherwise(F.col("lev"))] if f.axis == "child" else []
            behind = Window.partitionBy("p", "d", *key).orderBy(F.col("start_tag").desc()).rangeBetween(Window.unboundedPreceding, 0 if f.axis == "or_self" else -1)
            next_start = F.min(F.when(down, F.col("start_tag"))).over(behind)
        met = F.coalesce(next_start < F.col("end_tag"), F.lit(False))
        rows = rows.withColumn("met", met).where(~down & (~up | F.col("met"))).drop("met")
    return rows.select(*SID)


def _splice(host: DataFrame, site: DataFrame, content: DataFrame) -> DataFrame:
    def tags(rows: DataFrame, key_open: Column, key_close: Column) -> DataFrame:
        pair = F.array(F.struct(key_open.alias("pos"), F.lit(1).alias("step")), F.struct(key_close.alias("pos"), F.lit(-1).alias("step")))
        return rows.select("p", "d", "doc_type", "label", "text", F.inline(pair))

    key = lambda tag, nth, sub: F.struct(tag.cast("int").alias("tag"), nth.cast("int").alias("nth"), sub.cast("int").alias("sub"))
    last = F.lit(1_000_000)
    own = tags(host, key(F.col("start_tag"), last, F.lit(0)), key(F.col("end_tag"), last, F.lit(0)))
    kinds = host.select("p", "d", "doc_type").distinct()
    called = content.select(F.col("p").alias("call_p"), F.col("d").alias("call_d"), F.col("start_tag").alias("a"), F.col("end_tag").alias("b"), "label", "text")
    inner = site.select("p", "d", "end_tag", "nth", "call_p", "call_d").join(kinds, ["p", "d"]).join(called, ["call_p", "call_d"])
    moved = tags(inner, key(F.col("end_tag"), F.col("nth"), F.col("a")), key(F.col("end_tag"), F.col("nth"), F.col("b")))
    # The type goes along with the text, so that it needs no join after the numbering.
    both = own.unionByName(moved).withColumn("text", F.struct("text", "doc_type"))
    numbered = number_tags(both.select("p", "d", "pos", "label", "step", "text"))
    return numbered.withColumns({"doc_type": F.col("text.doc_type"), "text": F.col("text.text")}).select(*ELEMENT)


def open_matches(pattern: Node, host: DataFrame, virtual: DataFrame, call_sites: DataFrame) -> DataFrame:
    """``p, d, open_nodes``: host matches of a root with children, and which children are met only inside a call."""
    nodes = flatten(pattern)
    closure = close(call_sites)
    postings = all_postings(host).unionByName(index_calls(call_sites, virtual))
    lists = lists_of(nodes, postings)
    full = matched(nodes, lists, closure, call_sites)
    plain = matched(nodes, lists_of(nodes, all_postings(host)), None, None)
    roots = full[0].where(F.col("p") != VIRTUAL)
    flags = []
    for f in nodes:
        if f.parent == 0 and f.kind == "L":
            met = keep_above(roots, plain[f.n], f.axis).select("p", "d", "start_tag").withColumn(f"m{f.n}", F.lit(True))
            roots = roots.join(met, ["p", "d", "start_tag"], "left")
            flags.append(F.coalesce(F.col(f"m{f.n}"), F.lit(False)))
    return roots.select("p", "d", F.array(*[~x for x in flags]).alias("open_nodes"))
