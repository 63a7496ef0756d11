"""Links inside buckets, and connected components, for tables of any size.

Rows that share a bucket are candidates. They are sorted by bucket and streamed; each comparison is made on arrays
inside the task and only a spanning set of the links comes out, never all pairs. A bucket with more than ``limit``
members is dealt out over pairs of member blocks, so no task holds more than two blocks of one bucket.

Components: each task first reduces its own links to stars, in the worker that found them. What is left goes to one task while it is small, and through
rounds over all tasks otherwise.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from arbordex.llm.common import cut_lineage, lean

#: Hot buckets up to this many (two numbers each) are broadcast; more are joined.
HOT_BROADCAST = 100_000
#: Up to so many links (16 bytes each) one task settles all of them, after each task has reduced its own.
ONE_TASK = 1_000_000
#: Up to so many links a task can hold all links of a node; and how many a partition gets.
FEW_LINKS, LINKS_A_PART = 4_000_000, 100_000
_SMALL = 48

Near = Callable[[np.ndarray, np.ndarray], np.ndarray]
Confirm = Callable[[bytes, bytes], bool]


def _dealt(rows: DataFrame, limit: int) -> DataFrame:
    """Add ``part``: 0 for most rows; rows of a hot bucket go to every pair of blocks that they belong to."""
    hot = rows.where("member").groupBy("b1", "b2").count().where(F.col("count") > limit).select("b1", "b2", F.ceil(F.col("count") / limit).cast("long").alias("k"))
    hot = cut_lineage(hot)
    n = hot.count()
    if not n:
        return rows.withColumn("part", F.lit(0).cast("long"))
    joined = rows.join(F.broadcast(hot) if n <= HOT_BROADCAST else hot, ["b1", "b2"], "left")
    k, block = F.col("k"), F.pmod(F.xxhash64("node", F.lit(7)), F.col("k"))
    pairs = F.transform(F.sequence(F.lit(0).cast("long"), k - 1), lambda j: F.least(j, block) * k + F.greatest(j, block))
    blocks = F.transform(F.sequence(F.lit(0).cast("long"), k - 1), lambda j: j * k + j)
    parts = F.when(k.isNull(), F.array(F.lit(0).cast("long"))).when(F.col("member"), pairs).otherwise(blocks)
    return joined.withColumn("part", F.explode(parts)).drop("k")


def bucket_links(rows: DataFrame, near: Near, width: int, limit: int = 4096, confirm: Confirm | None = None, loads: DataFrame | None = None) -> DataFrame:
    """``u, v``: links that connect whatever ``near`` connects inside the buckets, the stars of each task's.

    ``rows`` has b1, b2 (bucket), member (whether others are compared with this row), node (long) and, if ``width`` is
    over 0, payload (so many bytes); with 0 the node is its own payload. ``near(x, y)`` compares arrays elementwise.
    With ``confirm``, rows have proof (any bytes) too, and what is near is linked only if ``confirm`` of both proofs holds.
    ``loads`` (node, payload, proof) brings payload and proof if the rows lack them; it is worked out once.
    """
    dealt = _dealt(rows, limit)
    if loads is not None:
        dealt = dealt.join(loads, "node")
    order = ["b1", "b2", "part", F.col("member").desc(), "node"]
    placed = dealt.repartition("b1", "b2", "part").sortWithinPartitions(*order)
    placed = placed.select("b1", "b2", "part", "member", "node", *(["payload"] if width else []), *(["proof"] if confirm else []))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept: list[np.ndarray] | None = None
        for batch in batches:
            if not batch.num_rows:
                continue
            b1, b2, part = (batch.column(i).to_numpy() for i in range(3))
            member = batch.column(3).to_numpy(zero_copy_only=False)
            node = batch.column(4).to_numpy()
            load = np.frombuffer(b"".join(batch.column(5).to_pylist()), dtype=np.uint8).reshape(len(node), width) if width else node.view(np.uint64)
            proof = np.empty(len(node), dtype=object)
            if confirm:
                proof[:] = batch.column(batch.num_columns - 1).to_pylist()
            cols = [b1, b2, part, member, node, load, proof]
            if kept is not None:
                cols = [np.concatenate([a, b]) for a, b in zip(kept, cols, strict=True)]
            b1, b2, part, member, node, load, proof = cols
            starts = np.flatnonzero(np.r_[True, (b1[1:] != b1[:-1]) | (b2[1:] != b2[:-1]) | (part[1:] != part[:-1])])
            ends = np.r_[starts[1:], len(b1)]
            us, vs = [], []
            lengths = ends - starts
            end_of = np.repeat(ends, lengths)
            small = np.repeat(lengths <= _SMALL, lengths)
            base = np.flatnonzero(member & small)
            for step in range(1, _SMALL):
                base = base[base + step < end_of[base]]
                if not len(base):
                    break
                hit = base[near(load[base], load[base + step])]
                if confirm:
                    hit = hit[[confirm(proof[i], proof[i + step]) for i in hit]] if len(hit) else hit
                us.append(node[hit])
                vs.append(node[hit + step])
            for i in np.flatnonzero(lengths > _SMALL):
                a, b = int(starts[i]), int(ends[i])
                n_members = int(member[a:b].sum())
                if n_members:
                    u, v = _large(node[a:b], load[a:b], n_members, near, confirm, proof[a:b])
                    us.append(u)
                    vs.append(v)
            last = int(starts[-1])
            stay = np.arange(last, len(b1))[member[last:]]
            kept = [c[stay] for c in cols]
            u, v = np.concatenate(us or [node[:0]]), np.concatenate(vs or [node[:0]])
            other = u != v
            yield pa.RecordBatch.from_arrays([pa.array(u[other]), pa.array(v[other])], names=["u", "v"])

    # One operator, not two in a row: each would take a Python worker of its own for every task.
    return placed.mapInArrow(lean(lambda batches: _starred(run(batches))), "u long, v long")


def _large(node: np.ndarray, load: np.ndarray, n_members: int, near: Near, confirm: Confirm | None, proof: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links of one large bucket: each row against the members before it, one link per set of members not yet connected."""
    label = np.arange(n_members)
    us, vs = [], []
    members = load[:n_members]
    for r in range(1, len(node)):
        upto = min(r, n_members)
        hit = np.flatnonzero(near(members[:upto], np.broadcast_to(load[r], members[:upto].shape)))
        if not len(hit):
            continue
        if confirm:
            # One confirmed member of each set is enough; a set is left out only after all its near members failed.
            firsts = (next((i for i in hit[label[hit] == x] if confirm(proof[i], proof[r])), None) for x in np.unique(label[hit]))
            hit = np.array([i for i in firsts if i is not None], dtype=np.int64)
            if not len(hit):
                continue
        labels, first = np.unique(label[hit], return_index=True)
        us.append(np.full(len(first), node[r]))
        vs.append(node[hit[first]])
        if r < n_members:
            label[r] = labels[0]
        for x in labels[1:]:
            label[label == x] = labels[0]
    empty = node[:0]
    return np.concatenate(us or [empty]), np.concatenate(vs or [empty])


def stars(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each linked node but the least of its component, and that least node."""
    nodes, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    label = np.arange(len(nodes))
    a, b = at[: len(u)], at[len(u) :]
    while len(a):
        np.minimum.at(label, np.maximum(a, b), np.minimum(a, b))
        while not np.array_equal(label, further := label[label]):
            label = further
        a, b = label[a], label[b]
        a, b = a[a != b], b[a != b]
    below = np.flatnonzero(label != np.arange(len(nodes)))
    return nodes[below], nodes[label[below]]


def _starred(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The stars of a task's links, which connect what the links do; no more links are held than nodes and ``ONE_TASK``."""
    held: list[tuple[np.ndarray, np.ndarray]] = []
    n = 0
    for batch in batches:
        held.append((batch.column(0).to_numpy(), batch.column(1).to_numpy()))
        n += batch.num_rows
        if n > ONE_TASK:
            held, n = [stars(*map(np.concatenate, zip(*held, strict=True)))], 0
    if held:
        u, v = stars(*map(np.concatenate, zip(*held, strict=True)))
        yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(v)], names=["u", "v"])


def _round(edges: DataFrame, dealt: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """Neighbours above a node point at the least of its neighbours, then those below it do."""
    both = dealt(edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v"))))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    larger = dealt(both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v")).distinct()
    low = larger.groupBy("u").agg(F.min("v").alias("m"))
    small = larger.join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v").unionByName(low.select("u", F.col("m").alias("v")))
    return dealt(small).distinct()


def _settled(edges: DataFrame, dealt: Callable[[DataFrame], DataFrame]) -> bool:
    """Whether every node points at one node, which points at none: edges lead downwards, so that one is the component's least."""
    ends = edges.select("u", F.lit(1).alias("out"), F.lit(0).alias("into")).unionByName(edges.select(F.col("v").alias("u"), F.lit(0).alias("out"), F.lit(1).alias("into")))
    of_node = dealt(ends).groupBy("u").agg(F.sum("out").alias("out"), F.max("into").alias("into"))
    return not of_node.where("out > 1 OR out = 1 AND into = 1").agg(F.count("*")).first()[0]


def components(links: DataFrame, max_rounds: int = 60, starred: bool = False) -> DataFrame:
    """``node, root`` of every linked node but the roots; the root is the component's least node.

    Each task reduces its links to stars first, unless they are ``starred``. Up to ``ONE_TASK`` links that are left are settled by one task. With more,
    each round points the neighbours of a node at the least of them, first those above it, then those below it, until
    all are stars: the rounds grow with the logarithm of a component's width. Only counts reach the driver. Up to ``FEW_LINKS``
    links are dealt out by node over as many partitions as their number asks for, so that groupings and joins of a round share
    one exchange; more are left to the session's partitions, whose skewed joins can be split.
    """
    edges = links.select("u", "v")
    edges = cut_lineage(edges if starred else edges.mapInArrow(lean(_starred), "u long, v long"))
    n = edges.count()
    if n <= ONE_TASK:
        settled = cut_lineage(edges.coalesce(1).mapInArrow(lean(_starred), "u long, v long"))
        return settled.select(F.col("u").alias("node"), F.col("v").alias("root"))
    edges = cut_lineage(edges.distinct())
    k = max(8, -(-n // LINKS_A_PART))
    dealt = (lambda df: df.repartition(k, "u")) if n <= FEW_LINKS else (lambda df: df)
    for _ in range(max_rounds):
        if _settled(edges, dealt):
            return edges.select(F.col("u").alias("node"), F.col("v").alias("root"))
        edges = cut_lineage(_round(edges, dealt))
    raise RuntimeError("components did not settle")
