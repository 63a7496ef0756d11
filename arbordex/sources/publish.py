"""Collections of tree documents as ``elements`` rows.

A row is an element: ``p, d`` (publisher, document), ``start_tag, end_tag, lev`` (numbers of its tags and its depth, the
root's is 1), ``label``, ``text`` (its own text, null if none) and ``doc_type``. The collections built from the relational
tables have closed-form tag numbers: a fixed header and running sums of what comes before; ``labels`` restricts the
rows to those labels before anything is exploded, so a query pays for its own terms only.
"""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from arbordex.sources.catalog import page_hosts, source_number, table

WORD = r"[\p{L}\p{N}]+"

#: Label, first and last tag (relative), level, text. Header of an order document.
ORDER_HEADER = (
    ("status", 2, 3, 2, "o_orderstatus"), ("priority", 4, 5, 2, "o_orderpriority"), ("orderdate", 6, 7, 2, "o_day"), ("totalprice", 8, 9, 2, "o_price"),
    ("customer", 10, 15, 2, None), ("cname", 11, 12, 3, "c_name"), ("segment", 13, 14, 3, "c_mktsegment"),
)
#: The elements of one line, relative to its first tag.
ORDER_LINE = (
    ("line", 0, 29, 2, None), ("quantity", 1, 2, 3, "l_qty"), ("shipdate", 3, 4, 3, "l_day"), ("returnflag", 5, 6, 3, "l_returnflag"), ("linestatus", 7, 8, 3, "l_linestatus"),
    ("part", 9, 16, 3, None), ("pname", 10, 11, 4, "p_name"), ("brand", 12, 13, 4, "p_brand"), ("ptype", 14, 15, 4, "p_type"),
    ("supplier", 17, 28, 3, None), ("sname", 18, 19, 4, "s_name"), ("nation", 20, 27, 4, None), ("nname", 21, 22, 5, "n_name"), ("region", 23, 26, 5, None), ("rname", 24, 25, 6, "r_name"),
)
#: A line of the variant with calls, and what its calls lead to.
CALL_LINE = (("line", 0, 9, 2, None), ("quantity", 1, 2, 3, "l_qty"), ("shipdate", 3, 4, 3, "l_day"), ("returnflag", 5, 6, 3, "l_returnflag"), ("linestatus", 7, 8, 3, "l_linestatus"))
LINE_WIDTH, CALL_LINE_WIDTH, HEADER = 30, 10, 16
SIBLINGS = ("l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_extendedprice", "l_quantity")
ELEMENT = ("p", "d", "start_tag", "end_tag", "lev", "label", "text", "doc_type")


def _entry(label: str, start: Column, end: Column, lev: int, text: str | None) -> Column:
    value = F.col(text) if text else F.lit(None)
    return F.struct(start.cast("int").alias("start_tag"), end.cast("int").alias("end_tag"), F.lit(lev).alias("lev"), F.lit(label).alias("label"), value.cast("string").alias("text"))


def _exploded(df: DataFrame, entries: list[Column], doc_type: str | Column) -> DataFrame:
    kind = F.lit(doc_type) if isinstance(doc_type, str) else doc_type
    return df.select("p", "d", kind.alias("doc_type"), F.inline(F.array(*entries))).select(*ELEMENT)


def _wanted(labels: Iterable[str] | None, label: str) -> bool:
    return labels is None or label in labels


def _empty(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([], "p int, d long, start_tag int, end_tag int, lev int, label string, text string, doc_type string")


def _union(frames: list[DataFrame], spark: SparkSession) -> DataFrame:
    out = frames[0] if frames else _empty(spark)
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def _orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("d"), "o_custkey", "o_orderstatus", "o_orderpriority", F.date_format("o_orderdate", "yyyy-MM-dd").alias("o_day"), F.floor("o_totalprice").cast("string").alias("o_price"))
    customers = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), F.col("c_nationkey").alias("p"), "c_name", "c_mktsegment")
    return orders.join(customers, "o_custkey")


def _lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    nth = Window.partitionBy("l_orderkey").orderBy(*SIBLINGS)
    lines = table(spark, sf_dir, "lineitem").withColumn("k", F.row_number().over(nth))
    return lines.select(F.col("l_orderkey").alias("d"), "k", "l_partkey", "l_suppkey", F.floor("l_quantity").cast("string").alias("l_qty"), F.date_format("l_shipdate", "yyyy-MM-dd").alias("l_day"), "l_returnflag", "l_linestatus")


def order_tree(spark: SparkSession, sf_dir: str, labels: Iterable[str] | None = None, calls: bool = False) -> DataFrame:
    """Orders with their lines; with ``calls`` parts and suppliers are left out of the lines (they are called instead)."""
    labels = None if labels is None else set(labels)
    line, width = (CALL_LINE, CALL_LINE_WIDTH) if calls else (ORDER_LINE, LINE_WIDTH)
    frames = []
    orders = _orders(spark, sf_dir)
    header = [_entry(label, F.lit(a), F.lit(b), lev, text) for label, a, b, lev, text in ORDER_HEADER if _wanted(labels, label)]
    if _wanted(labels, "order"):
        counts = table(spark, sf_dir, "lineitem").groupBy(F.col("l_orderkey").alias("d")).agg(F.count("*").alias("n"))
        end = F.lit(HEADER) + F.coalesce("n", F.lit(0)) * width
        frames.append(_exploded(orders.join(counts, "d", "left"), [_entry("order", F.lit(1), end, 1, None), *header], "order"))
    elif header:
        frames.append(_exploded(orders, header, "order"))
    wanted = [x for x in line if _wanted(labels, x[0])]
    if wanted:
        lines = _lines(spark, sf_dir).join(orders.select("p", "d"), "d")
        texts = {x[4] for x in wanted}
        if not calls and texts & {"p_name", "p_brand", "p_type"}:
            parts = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), "p_name", "p_brand", "p_type")
            lines = lines.join(parts, "l_partkey")
        if not calls and texts & {"s_name", "n_name", "r_name"}:
            lines = lines.join(_suppliers(spark, sf_dir), "l_suppkey")
        s = F.lit(HEADER) + (F.col("k") - 1) * width
        frames.append(_exploded(lines, [_entry(label, s + a, s + b, lev, text) for label, a, b, lev, text in wanted], "order"))
    return _union(frames, spark)


def _suppliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    nations = table(spark, sf_dir, "nation").join(F.broadcast(table(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))  # regions and nations are fixed lists
    suppliers = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), "s_name", "s_nationkey")
    return suppliers.join(F.broadcast(nations), F.col("s_nationkey") == F.col("n_nationkey")).select("l_suppkey", "s_name", "n_name", "r_name")


def text_tree(spark: SparkSession, sf_dir: str, labels: Iterable[str] | None = None) -> DataFrame:
    """Documents as lines of sentences. A line with m sentences takes 2 + 2m tags."""
    labels = None if labels is None else set(labels)
    docs = table(spark, sf_dir, "documents").select(source_number().alias("p"), F.col("doc_id").alias("d"), "lang", "source", F.split("text", "\n").alias("lines"))
    width = F.aggregate("lines", F.lit(0), lambda acc, x: acc + 2 + 2 * F.size(F.split(x, r"\. ")))
    head = [
        x
        for x in (
            ("doc", F.struct(F.lit(1).alias("start_tag"), (width + 6).cast("int").alias("end_tag"), F.lit(1).alias("lev"), F.lit("doc").alias("label"), F.lit(None).cast("string").alias("text"))),
            ("lang", _entry("lang", F.lit(2), F.lit(3), 2, "lang")),
            ("source", _entry("source", F.lit(4), F.lit(5), 2, "source")),
        )
        if _wanted(labels, x[0])
    ]
    frames = []
    if head:
        frames.append(_exploded(docs, [e for _, e in head], F.col("lang")))
    if _wanted(labels, "line") or _wanted(labels, "sent"):
        sents = F.transform("lines", lambda x: F.split(x, r"\. "))
        rows = docs.select("p", "d", F.col("lang").alias("doc_type"), F.posexplode(sents).alias("i", "sents"), F.transform(sents, lambda s: 2 + 2 * F.size(s)).alias("widths"))
        before = F.aggregate(F.slice("widths", F.lit(1), F.col("i")), F.lit(0), lambda a, w: a + w)
        rows = rows.select("p", "d", "doc_type", "sents", (before + 6).alias("s"))
        entries = F.array()
        if _wanted(labels, "line"):
            entries = F.array(F.struct(F.col("s").cast("int").alias("start_tag"), (F.col("s") + 1 + 2 * F.size("sents")).cast("int").alias("end_tag"), F.lit(2).alias("lev"), F.lit("line").alias("label"), F.lit(None).cast("string").alias("text")))
        if _wanted(labels, "sent"):
            inner = F.transform("sents", lambda t, i: F.struct((F.col("s") + 1 + 2 * i).cast("int").alias("start_tag"), (F.col("s") + 2 + 2 * i).cast("int").alias("end_tag"), F.lit(3).alias("lev"), F.lit("sent").alias("label"), t.alias("text")))
            entries = F.concat(entries, inner) if _wanted(labels, "line") else inner
        frames.append(rows.select("p", "d", "doc_type", F.inline(entries)).select(*ELEMENT))
    return _union(frames, spark)


def dialog_tree(spark: SparkSession, sf_dir: str, labels: Iterable[str] | None = None) -> DataFrame:
    """Conversations as turns with a role and lines. A turn with m lines takes 4 + 2m tags."""
    labels = None if labels is None else set(labels)
    turns = table(spark, sf_dir, "conversations").select((F.col("conv_id") % 8).cast("int").alias("p"), F.col("conv_id").alias("d"), "turn", "role", F.split("text", "\n").alias("lines"))
    w = 4 + 2 * F.size("lines")
    before = Window.partitionBy("p", "d").orderBy("turn").rowsBetween(Window.unboundedPreceding, -1)
    turns = turns.withColumn("s", (2 + F.coalesce(F.sum(w).over(before), F.lit(0))).cast("int"))
    frames = []
    if _wanted(labels, "conv"):
        whole = turns.groupBy("p", "d").agg((2 + F.sum(w)).alias("e"))
        frames.append(_exploded(whole, [_entry("conv", F.lit(1), F.col("e"), 1, None)], "dialog"))
    entries = []
    if _wanted(labels, "turn"):
        entries.append(_entry("turn", F.col("s"), F.col("s") + w - 1, 2, None))
    if _wanted(labels, "role"):
        entries.append(_entry("role", F.col("s") + 1, F.col("s") + 2, 3, "role"))
    array = F.array(*entries) if entries else None
    if _wanted(labels, "line"):
        lines = F.transform("lines", lambda t, i: F.struct((F.col("s") + 3 + 2 * i).cast("int").alias("start_tag"), (F.col("s") + 4 + 2 * i).cast("int").alias("end_tag"), F.lit(3).alias("lev"), F.lit("line").alias("label"), t.alias("text")))
        array = lines if array is None else F.concat(array, lines)
    if array is not None:
        frames.append(turns.select("p", "d", F.lit("dialog").alias("doc_type"), F.inline(array)).select(*ELEMENT))
    return _union(frames, spark)


def geo_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One giant document per region: nations, customers, orders. Running sums go level by level, not over the whole document."""
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", F.floor("o_totalprice").cast("string").alias("price"))
    nation, region = table(spark, sf_dir, "nation"), table(spark, sf_dir, "region")
    counts = orders.groupBy("o_custkey").agg(F.count("*").alias("n"))
    cust = table(spark, sf_dir, "customer").join(counts, F.col("c_custkey") == F.col("o_custkey"), "left").drop("o_custkey").withColumn("w", 6 + 6 * F.coalesce("n", F.lit(0)))
    prev = lambda key, by: Window.partitionBy(key).orderBy(by).rowsBetween(Window.unboundedPreceding, -1)
    cust = cust.withColumn("off", F.coalesce(F.sum("w").over(prev("c_nationkey", "c_custkey")), F.lit(0)))
    per_nation = cust.groupBy("c_nationkey").agg(F.sum("w").alias("sw"))
    nats = nation.join(per_nation, F.col("n_nationkey") == F.col("c_nationkey"), "left").drop("c_nationkey").withColumn("nw", 4 + F.coalesce("sw", F.lit(0)))
    nats = nats.withColumn("ns", 4 + F.coalesce(F.sum("nw").over(prev("n_regionkey", "n_nationkey")), F.lit(0)))
    regs = region.join(nats.groupBy("n_regionkey").agg(F.sum("nw").alias("rw")), F.col("r_regionkey") == F.col("n_regionkey"), "left")
    root = regs.select(F.lit(0).alias("p"), F.col("r_regionkey").cast("long").alias("d"), (4 + F.coalesce("rw", F.lit(0))).alias("e"), "r_name")
    frames = [_exploded(root, [_entry("region", F.lit(1), F.col("e"), 1, None), _entry("rname", F.lit(2), F.lit(3), 2, "r_name")], "geo")]
    n = nats.select(F.lit(0).alias("p"), F.col("n_regionkey").cast("long").alias("d"), "n_nationkey", "n_name", "ns", "nw")
    frames.append(_exploded(n, [_entry("nation", F.col("ns"), F.col("ns") + F.col("nw") - 1, 2, None), _entry("nname", F.col("ns") + 1, F.col("ns") + 2, 3, "n_name")], "geo"))
    c = cust.join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).withColumn("s", F.col("ns") + 3 + F.col("off"))
    frames.append(_exploded(c, [_entry("customer", F.col("s"), F.col("s") + F.col("w") - 1, 3, None), _entry("cname", F.col("s") + 1, F.col("s") + 2, 4, "c_name"), _entry("segment", F.col("s") + 3, F.col("s") + 4, 4, "c_mktsegment")], "geo"))
    o = orders.join(c.select("p", "d", F.col("c_custkey").alias("o_custkey"), "s"), "o_custkey")
    nth = F.row_number().over(Window.partitionBy("o_custkey").orderBy("o_orderkey"))
    o = o.withColumn("s", F.col("s") + 5 + 6 * (nth - 1))
    frames.append(_exploded(o, [_entry("order", F.col("s"), F.col("s") + 5, 4, None), _entry("status", F.col("s") + 1, F.col("s") + 2, 5, "o_orderstatus"), _entry("totalprice", F.col("s") + 3, F.col("s") + 4, 5, "price")], "geo"))
    return _union(frames, spark)


def utc(column: str) -> Column:
    """A zone-less time read as UTC, whatever the session's zone is."""
    return F.concat(F.col(column).cast("string"), F.lit("Z")).cast("timestamp")


def event_rows(events: DataFrame) -> DataFrame:
    """Elements of events (batch or stream): the properties come from JSON; ``version`` is the time in microseconds."""
    e = events.select(
        (F.col("user_id") % 16).cast("int").alias("p"), F.col("event_id").alias("d"), F.col("event_type").alias("doc_type"), "event_type", F.col("user_id").cast("string").alias("user"),
        F.floor("value").cast("string").alias("amount"), F.from_json("props", "map<string,int>").getItem("k").cast("string").alias("k"), F.unix_micros(utc("ts")).alias("version"), utc("ts").alias("ts"),
    )
    entries = [_entry("event", F.lit(1), F.lit(10), 1, None), _entry("etype", F.lit(2), F.lit(3), 2, "event_type"), _entry("user", F.lit(4), F.lit(5), 2, "user"), _entry("value", F.lit(6), F.lit(7), 2, "amount"), _entry("k", F.lit(8), F.lit(9), 2, "k")]
    return e.select("p", "d", "doc_type", "version", "ts", F.inline(F.array(*entries)))


def event_feed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return event_rows(table(spark, sf_dir, "events")).select(*ELEMENT)


def array_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An array column as repeated children: ``vec{ x* }``."""
    vecs = table(spark, sf_dir, "embeddings").select(F.lit(0).alias("p"), F.col("vec_id").alias("d"), "embedding")
    n = F.size("embedding")
    root = _exploded(vecs, [_entry("vec", F.lit(1), 2 + 2 * n, 1, None)], "vector")
    child = vecs.select("p", "d", F.posexplode("embedding").alias("i", "x"))
    leaf = child.select("p", "d", (2 + 2 * F.col("i")).cast("int").alias("start_tag"), (3 + 2 * F.col("i")).cast("int").alias("end_tag"), F.lit(2).alias("lev"), F.lit("x").alias("label"), F.floor(F.col("x").cast("double") * 1000).cast("string").alias("text"), F.lit("vector").alias("doc_type"))
    return root.unionByName(leaf)


def page_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Raw pages through the tolerant scanner; the publisher is the host."""
    from arbordex.sources.markup import from_html

    pages = table(spark, sf_dir, "pages").select(F.regexp_extract("url", r"://([^/?#]+)", 1).alias("host"), F.col("page_id").alias("d"), "html")
    rows = pages.join(page_hosts(spark, sf_dir), "host").select("p", "d", "html")
    return from_html(rows, "html").withColumn("doc_type", F.lit("page")).select(*ELEMENT)


def mixed(collections: list[DataFrame]) -> DataFrame:
    """Collections indexed together: publishers of the k-th are moved up by 1000 k."""
    frames = [c.withColumn("p", (F.col("p") + 1000 * k).cast("int")) for k, c in enumerate(collections)]
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def copies(elements: DataFrame, k: int) -> DataFrame:
    """The collection k times, documents renumbered; for growing volumes."""
    if k == 1:
        return elements
    step = elements.agg(F.max("d")).first()[0] + 1
    return elements.join(F.broadcast(elements.sparkSession.range(k).withColumnRenamed("id", "copy")), how="cross").withColumn("d", F.col("d") + F.col("copy") * step).drop("copy")


def to_xml_text(elements: DataFrame) -> DataFrame:
    """``p, d, xml``: each document written out. A document's tags are gathered in its own group only."""
    esc = F.replace(F.replace(F.replace(F.coalesce("text", F.lit("")), F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;")), F.lit(">"), F.lit("&gt;"))
    opens = elements.select("p", "d", F.struct(F.col("start_tag").alias("at"), F.concat(F.lit("<"), "label", F.lit(">"), esc).alias("s")).alias("t"))
    closes = elements.select("p", "d", F.struct(F.col("end_tag").alias("at"), F.concat(F.lit("</"), "label", F.lit(">")).alias("s")).alias("t"))
    tags = opens.unionByName(closes).groupBy("p", "d").agg(F.array_sort(F.collect_list("t")).alias("tags"))
    return tags.select("p", "d", F.array_join(F.transform("tags", lambda t: t["s"]), "").alias("xml"))


def read_xml(spark: SparkSession, path: str, row_tag: str) -> DataFrame:
    return spark.read.format("xml").option("rowTag", row_tag).load(path)


def read_json(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.json(path)


def read_csv(spark: SparkSession, path: str, header: bool = True) -> DataFrame:
    return spark.read.option("header", header).csv(path)


def read_text(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.text(path)


def write_xml_text(elements: DataFrame, path: str) -> None:
    to_xml_text(elements).select("xml").write.mode("overwrite").text(path)
