"""Ordered posting blocks: long lists cut in document order under a directory of conditions.

A block's condition is its least and greatest posting. The default cut is by document (a block ends with the first
document that fills it), so the blocks of a list are disjoint document ranges. Positions in a list are found in two steps,
counts per slice of documents and a running number within the slice, so that no window runs over a whole hot list.
"""

from __future__ import annotations

from collections.abc import Iterator
from concurrent.futures import FIRST_COMPLETED, ThreadPoolExecutor, wait
from functools import reduce
from itertools import islice

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from arbordex import lineage
from arbordex.operators import twig
from arbordex.operators.postings import SID
from arbordex.plans.pattern import Flat, Node, flatten
from arbordex.sources.store import digest

#: Documents of one publisher per slice when positions are counted.
SLICE = 1024
#: Block vectors of a part of an answer at most.
MOST = 1 << 15
LIST = ("kind", "term")


def positions(postings: DataFrame) -> DataFrame:
    """Add ``pos``: the place (from 0) of a posting in its list."""
    rows = postings.withColumn("slice", F.floor(F.col("d") / SLICE))
    counts = rows.groupBy(*LIST, "p", "slice").agg(F.count("*").alias("n")).withColumn("range", F.floor(F.col("slice") / SLICE))
    # Offsets by ranges of slices: a window over a list holds one row for a million documents, one over a range SLICE rows.
    ranges = counts.groupBy(*LIST, "p", "range").agg(F.sum("n").alias("n"))
    before = Window.partitionBy(*LIST).orderBy("p", "range").rowsBetween(Window.unboundedPreceding, -1)
    starts = ranges.select(*LIST, "p", "range", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("start"))
    inside = Window.partitionBy(*LIST, "p", "range").orderBy("slice").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.withColumn("n", F.coalesce(F.sum("n").over(inside), F.lit(0))).join(starts, [*LIST, "p", "range"])
    offsets = offsets.select(*LIST, "p", "slice", (F.col("start") + F.col("n")).alias("offset"))
    local = Window.partitionBy(*LIST, "p", "slice").orderBy("d", "start_tag")
    numbered = rows.withColumn("at", F.row_number().over(local) - 1)
    return numbered.join(offsets, [*LIST, "p", "slice"]).withColumn("pos", F.col("offset") + F.col("at")).drop("slice", "at", "offset")


def build(postings: DataFrame, max_rows: int = 1000, cut: str = "document", max_bytes: int | None = None, posting_bytes: int = 22) -> DataFrame:
    """Postings with their ``block_no``; a bound in bytes becomes one in rows of modelled size."""
    bound = max_rows if max_bytes is None else max(1, max_bytes // posting_bytes)
    rows = positions(postings)
    if cut == "document":
        doc = Window.partitionBy(*LIST, "p", "d")
        rows = rows.withColumn("pos", F.min("pos").over(doc))
    return rows.withColumn("block_no", F.floor(F.col("pos") / bound).cast("int")).drop("pos")


def at_random(postings: DataFrame, k: int) -> DataFrame:
    """The alternative without order: k blocks by hash, which no condition can prune."""
    return postings.withColumn("block_no", F.pmod(digest(F.col("p"), F.col("d"), F.col("start_tag")), F.lit(k)).cast("int"))


def block_key(term: Column, block_no: Column) -> Column:
    return F.concat_ws(":", F.lit("overflow"), block_no, term)


def directory(blocks: DataFrame) -> DataFrame:
    """One row per block: its condition, size, documents and their types."""
    sid = F.struct("p", "d", "start_tag")
    out = blocks.groupBy(*LIST, "block_no").agg(F.min(sid).alias("lo"), F.max(sid).alias("hi"), F.count("*").alias("rows"), F.count_distinct("p", "d").alias("docs"), F.array_sort(F.collect_set("doc_type")).alias("doc_types"))
    return out.withColumn("block_key", block_key(F.col("term"), F.col("block_no")))


def doc_of(sid: str) -> Column:
    return F.struct(F.col(f"{sid}.p").alias("p"), F.col(f"{sid}.d").alias("d"))


def cond_within(lo_a: Column, hi_a: Column, lo_b: Column, hi_b: Column) -> Column:
    return (lo_b <= lo_a) & (hi_a <= hi_b)


def cond_meets(lo_a: Column, hi_a: Column, lo_b: Column, hi_b: Column) -> Column:
    return (lo_a <= hi_b) & (lo_b <= hi_a)


def cond_before(hi_a: Column, lo_b: Column) -> Column:
    return hi_a < lo_b


def tree_levels(dir_: DataFrame, fanout: int) -> DataFrame:
    """``kind, term, level, n_blocks`` of a directory whose inner blocks hold ``fanout`` conditions at most; level 0 are leaves."""
    leaves = dir_.groupBy(*LIST).agg(F.count("*").alias("n"))
    heights = F.aggregate(F.sequence(F.lit(1), F.lit(40)), F.array(F.col("n").cast("long")), lambda acc, _: F.when(F.element_at(acc, -1) > 1, F.concat(acc, F.array(F.ceil(F.element_at(acc, -1) / fanout).cast("long")))).otherwise(acc))
    levels = leaves.select(*LIST, F.posexplode(heights).alias("level", "n_blocks"))
    return levels


def interval(dir_: DataFrame, terms: list[tuple[str, str]]) -> DataFrame:
    """One row ``lo, hi``: documents outside the greatest least and the least greatest of the lists can't answer."""
    per_list = _of(dir_, terms).groupBy(*LIST).agg(F.min(doc_of("lo")).alias("lo"), F.max(doc_of("hi")).alias("hi"))
    return per_list.agg(F.max("lo").alias("lo"), F.min("hi").alias("hi"))


def _of(dir_: DataFrame, terms: list[tuple[str, str]]) -> DataFrame:
    return dir_.where(reduce(lambda a, b: a | b, [(F.col("kind") == k) & (F.col("term") == t) for k, t in terms]))


def prune(dir_: DataFrame, terms: list[tuple[str, str]], how: str = "interval") -> DataFrame:
    """Blocks that a query over these lists has to fetch, with ``kept`` for every block of the lists."""
    mine = _of(dir_, terms)
    if how == "interval":
        bounds = F.broadcast(interval(dir_, terms).withColumnsRenamed({"lo": "from_doc", "hi": "to_doc"}))  # one row
        return mine.crossJoin(bounds).withColumn("kept", (doc_of("lo") <= F.col("to_doc")) & (doc_of("hi") >= F.col("from_doc"))).drop("from_doc", "to_doc")
    mine = lineage.cut(mine)
    found = lineage.cut(vectors(mine, terms))
    used = reduce(DataFrame.unionByName, [found.select(F.lit(k).alias("kind"), F.lit(t).alias("term"), F.col(f"b{i}").alias("block_no")) for i, (k, t) in enumerate(terms)]).distinct()
    return mine.join(used.withColumn("used", F.lit(True)), [*LIST, "block_no"], "left").withColumn("kept", F.coalesce("used", F.lit(False))).drop("used")


def trim(blocks: DataFrame, dir_: DataFrame, terms: list[tuple[str, str]]) -> DataFrame:
    """Postings of the lists inside the interval: boundary blocks are cut to it."""
    bounds = F.broadcast(interval(dir_, terms))  # one row
    return _of(blocks, terms).crossJoin(bounds).where(F.struct("p", "d").between(F.col("lo"), F.col("hi"))).drop("lo", "hi")


def _swept(points: DataFrame, names: list[str]) -> DataFrame:
    """The last value of each column up to each point, in the order of ``lo``.

    Ranges of points are swept by themselves; what earlier ranges leave behind is carried in from one row a range.
    """
    placed = lineage.cut(points.repartitionByRange("lo").withColumn("range", F.spark_partition_id()))
    ends = placed.groupBy("range").agg(*[F.max_by(x, F.when(F.col(x).isNotNull(), F.col("lo"))).alias(x) for x in names])
    before = Window.orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    carry = ends.select("range", *[F.last(x, ignorenulls=True).over(before).alias(f"{x}_in") for x in names])
    inside = Window.partitionBy("range").orderBy("lo").rowsBetween(Window.unboundedPreceding, 0)
    own = placed.select("range", "lo", *[F.last(x, ignorenulls=True).over(inside).alias(x) for x in names])
    return own.join(F.broadcast(carry), "range").select("lo", *[F.coalesce(x, f"{x}_in").alias(x) for x in names])


def inner_levels(dir_: DataFrame, fanout: int) -> DataFrame:
    """``kind, term, level, node, lo, hi, rows``: the tree over a directory; an inner node's condition spans those of ``fanout`` nodes below.

    Level 0 are the blocks; each list's top level has one node.
    """
    level = lineage.cut(dir_.select(*LIST, F.lit(0).alias("level"), F.col("block_no").alias("node"), "lo", "hi", "rows"))
    out = level
    while (more := lineage.cut(level.groupBy(*LIST).agg(F.count("*").alias("n")).where("n > 1").select(*LIST))).count():
        below = level.join(more, list(LIST)).withColumn("node", F.floor(F.col("node") / fanout).cast("int"))
        level = below.groupBy(*LIST, (F.col("level") + 1).alias("level"), "node").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.sum("rows").alias("rows"))
        level = lineage.cut(level)
        out = out.unionByName(level)
    return out


def descend(levels: DataFrame, fanout: int, kind: str, term: str, lo: tuple[int, int], hi: tuple[int, int]) -> DataFrame:
    """``level, node`` that a search for documents from ``lo`` to ``hi`` looks at and that meet them: only children of nodes that meet are read."""
    # One list's nodes are a few numbers per block: written once, and so are the nodes of each level, or plans would hold all levels at each level.
    mine = lineage.cut(levels.where((F.col("kind") == kind) & (F.col("term") == term)).select("level", "node", "lo", "hi"))
    low, high = (F.struct(F.lit(x[0]).alias("p"), F.lit(x[1]).cast("long").alias("d")) for x in (lo, hi))
    meets = (doc_of("lo") <= high) & (doc_of("hi") >= low)
    top = mine.agg(F.max("level")).first()[0]
    at = lineage.cut(mine.where((F.col("level") == top) & meets).select("level", "node"))
    out = at
    for level in range((top or 0) - 1, -1, -1):
        children = mine.where((F.col("level") == level) & meets).withColumn("up", F.floor(F.col("node") / fanout).cast("int"))
        at = lineage.cut(children.join(at.select(F.col("node").alias("up")), "up", "left_semi").select("level", "node"))
        out = out.unionByName(at)
    return out


def vectors(dir_: DataFrame, terms: list[tuple[str, str]]) -> DataFrame:
    """``from_doc, to_doc, b0 ..``: block vectors that meet in some document range, by one sweep over all lower bounds.

    A new vector can only begin where some block begins; at each such point every list has at most one block that covers
    it, if blocks end with documents: a directory in which a document straddles blocks is refused. The sweep reads the
    directory only (a few numbers per block).
    """
    mine = lineage.cut(_of(dir_, terms).select(*LIST, "block_no", doc_of("lo").alias("lo"), doc_of("hi").alias("hi")))
    after = mine.select(*LIST, (F.col("block_no") - 1).alias("block_no"), F.col("lo").alias("next_lo"))
    if not mine.join(after, [*LIST, "block_no"]).where("hi >= next_lo").isEmpty():
        raise ValueError("block vectors need blocks that end with documents (cut='document')")
    events = mine.select("lo", *[F.when((F.col("kind") == k) & (F.col("term") == t), F.struct("hi", "block_no")).alias(f"x{i}") for i, (k, t) in enumerate(terms)])
    points = events.groupBy("lo").agg(*[F.max(f"x{i}").alias(f"x{i}") for i in range(len(terms))])
    at = _swept(points, [f"x{i}" for i in range(len(terms))])
    alive = reduce(lambda a, b: a & b, [F.col(f"x{i}.hi") >= F.col("lo") for i in range(len(terms))])
    ends = F.least(*[F.col(f"x{i}.hi") for i in range(len(terms))]) if len(terms) > 1 else F.col("x0.hi")
    return at.where(alive).select(F.col("lo").alias("from_doc"), ends.alias("to_doc"), *[F.col(f"x{i}.block_no").alias(f"b{i}") for i in range(len(terms))])


def match(pattern: Node | list[Flat], blocks: DataFrame, dir_: DataFrame, method: str = "reduced") -> DataFrame:
    """Answers over the block vectors: each posting goes to the one vector that holds its document, others are not read.

    The parallelism is that of the shuffle by document; a vector's rows are spread over as many tasks as they need.
    """
    nodes = flatten(pattern) if isinstance(pattern, Node) else pattern
    terms = sorted({(f.kind, f.term) for f in nodes})
    return _answers(nodes, terms, lineage.cut(vectors(dir_, terms)), blocks, method)


def match_in_waves(pattern: Node | list[Flat], blocks: DataFrame, dir_: DataFrame, degree: int = 8, wave: int = 1, method: str = "reduced") -> Iterator[DataFrame]:
    """Answers part by part, in the order in which the parts get ready: ``degree`` parts are at work, and the next one starts when one is done.

    The first parts have ``wave`` block vectors, each later one twice as many as the one before, up to ``MOST`` or ``wave``: a part
    reads all blocks, so first answers come early and the blocks are read a few times only.
    """
    nodes = flatten(pattern) if isinstance(pattern, Node) else pattern
    terms = sorted({(f.kind, f.term) for f in nodes})
    found = lineage.cut(vectors(dir_, terms))

    def part(rows: list) -> DataFrame:
        mine = dir_.sparkSession.createDataFrame(rows, found.schema)
        return lineage.cut(_answers(nodes, terms, F.broadcast(mine), blocks, method))  # a few vectors

    waiting = found.orderBy("from_doc").toLocalIterator(prefetchPartitions=True)
    size = wave
    with ThreadPoolExecutor(degree) as pool:
        at_work = {pool.submit(part, rows) for rows in islice(iter(lambda: list(islice(waiting, wave)), []), degree)}
        while at_work:
            done, at_work = wait(at_work, return_when=FIRST_COMPLETED)
            for one in done:
                size = max(wave, min(MOST, 2 * size))
                if rows := list(islice(waiting, size)):
                    at_work.add(pool.submit(part, rows))
                yield one.result()


def _answers(nodes: list[Flat], terms: list[tuple[str, str]], found: DataFrame, blocks: DataFrame, method: str) -> DataFrame:
    lists = {}
    for i, (kind, term) in enumerate(terms):
        ranges = found.select(F.col(f"b{i}").alias("block_no"), "from_doc", "to_doc")
        rows = blocks.where((F.col("kind") == kind) & (F.col("term") == term)).join(ranges, "block_no")
        # Ranges of vectors are closed at a block's last document; the next vector starts at a later document.
        lists[(kind, term)] = rows.where(F.struct("p", "d").between(F.col("from_doc"), F.col("to_doc"))).select(*SID).distinct()
    return twig.match(nodes, {f.n: lists[(f.kind, f.term)] for f in nodes}, method)


def insert(blocks: DataFrame, batch: DataFrame, max_rows: int = 1000) -> DataFrame:
    """Blocks after a batch: new postings go to the block with the greatest lower bound below them; overfull blocks alone are re-cut.

    ``block_no`` becomes ``(block_no, part)``; untouched blocks have part 0 only.
    """
    sid = F.struct("p", "d", "start_tag")
    lows = blocks.groupBy(*LIST, "block_no").agg(F.min(sid).alias("lo"))
    first = lows.groupBy(*LIST).agg(F.min("block_no").alias("first_no"))
    events = lows.select(*LIST, F.col("lo.p").alias("p"), F.col("lo.d").alias("d"), F.col("lo.start_tag").alias("start_tag"), F.lit(0).alias("role"), "block_no", F.lit(None).cast("int").alias("end_tag"), F.lit(None).cast("int").alias("lev"), F.lit(None).cast("string").alias("doc_type"))
    rows = batch.select(*LIST, "p", "d", "start_tag", F.lit(1).alias("role"), F.lit(None).cast("int").alias("block_no"), "end_tag", "lev", "doc_type")
    # Slices of documents are swept by themselves; the last block of earlier slices is carried in from one row a slice.
    both = events.unionByName(rows).withColumn("slice", F.floor(F.col("d") / SLICE))
    ends = both.groupBy(*LIST, "p", "slice").agg(F.max_by("block_no", F.when(F.col("role") == 0, F.struct("d", "start_tag"))).alias("last_no"))
    before = Window.partitionBy(*LIST).orderBy("p", "slice").rowsBetween(Window.unboundedPreceding, -1)
    carry = ends.select(*LIST, "p", "slice", F.last("last_no", ignorenulls=True).over(before).alias("carried"))
    asof = Window.partitionBy(*LIST, "p", "slice").orderBy("d", "start_tag", "role").rowsBetween(Window.unboundedPreceding, 0)
    placed = both.withColumn("block_no", F.last("block_no", ignorenulls=True).over(asof)).where("role = 1").drop("role").join(carry, [*LIST, "p", "slice"])
    placed = placed.join(first, list(LIST), "left").withColumn("block_no", F.coalesce("block_no", "carried", "first_no", F.lit(0))).drop("first_no", "carried", "slice")
    whole = blocks.select(*placed.columns).unionByName(placed)
    inside = Window.partitionBy(*LIST, "block_no").orderBy("p", "d", "start_tag")
    size = F.count("*").over(Window.partitionBy(*LIST, "block_no"))
    parts = F.ceil(F.col("size") / max_rows)
    return whole.withColumn("at", F.row_number().over(inside) - 1).withColumn("size", size).withColumn("part", F.floor(F.col("at") * parts / F.col("size")).cast("int")).drop("at", "size")


def compact(dir_: DataFrame, max_rows: int = 1000, fill: float = 0.5) -> DataFrame:
    """``kind, term, blocks_before, blocks_after``: neighbours that together stay under the bound are merged, if they are filled less than ``fill``."""
    run = Window.partitionBy(*LIST).orderBy("block_no").rowsBetween(Window.unboundedPreceding, 0)
    small = F.col("rows") < max_rows * fill
    marked = dir_.withColumn("group", F.sum(F.when(small, 0).otherwise(1)).over(run)).withColumn("small", small)
    merged = marked.withColumn("bin", F.floor((F.sum(F.when(F.col("small"), F.col("rows")).otherwise(0)).over(Window.partitionBy(*LIST, "group").orderBy("block_no").rowsBetween(Window.unboundedPreceding, 0)) - 1) / max_rows))
    after = merged.groupBy(*LIST).agg(F.count("*").alias("blocks_before"), F.count_distinct(F.when(F.col("small"), F.struct("group", "bin"))).alias("merged"), F.count_if(~F.col("small")).alias("whole"))
    return after.select(*LIST, "blocks_before", (F.col("merged") + F.col("whole")).alias("blocks_after"))


def validate(blocks: DataFrame, dir_: DataFrame, postings: DataFrame, max_rows: int | None = None) -> DataFrame:
    """``violation, n``: conditions out of order or overlapping, rows outside their condition, rows lost or added."""
    order = Window.partitionBy(*LIST).orderBy("block_no")
    overlap = dir_.withColumn("prev", F.lag("hi").over(order)).where(F.col("prev") >= F.col("lo"))
    outside = blocks.join(dir_.select(*LIST, "block_no", "lo", "hi"), [*LIST, "block_no"]).where(~F.struct("p", "d", "start_tag").between(F.col("lo"), F.col("hi")))
    columns = [*LIST, *SID]
    lost = postings.select(*columns).exceptAll(blocks.select(*columns))
    added = blocks.select(*columns).exceptAll(postings.select(*columns))
    frames = {"overlap": overlap, "outside": outside, "lost": lost, "added": added}
    return reduce(DataFrame.unionByName, [f.agg(F.count("*").alias("n")).select(F.lit(name).alias("violation"), "n") for name, f in frames.items()])


def replica_plan(dir_: DataFrame, accesses: DataFrame, base: int = 1, most: int = 4) -> DataFrame:
    """``block_key, accesses, copies``: one more copy for each doubling of a block's accesses, up to ``most``."""
    hot = dir_.join(accesses, [*LIST, "block_no"], "left").withColumn("accesses", F.coalesce("accesses", F.lit(0)))
    more = F.floor(F.log2(F.col("accesses").cast("double") + 1)).cast("int")
    return hot.select("block_key", "accesses", F.least(F.lit(most), F.lit(base) + more).cast("int").alias("copies"))


def bounds_of(dir_: DataFrame, terms: list[tuple[str, str]]) -> DataFrame:
    """``n_vectors, sum_m, product``: vectors to join against the sum and the product of the lists' block counts."""
    counts = _of(dir_, terms).groupBy(*LIST).agg(F.count("*").alias("m")).agg(F.sum("m").alias("sum_m"), F.round(F.exp(F.sum(F.log("m")))).cast("long").alias("product"))
    return vectors(dir_, terms).agg(F.count("*").alias("n_vectors")).crossJoin(counts)
