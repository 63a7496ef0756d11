"""Structural joins: semi-joins by one window, binary joins, and whole tree patterns by several methods.

Lists are frames with ``p, d, start_tag, end_tag, lev``. Regions of a document nest or lie apart, so "has an ancestor in A"
is a running maximum of end tags over earlier starts, and "has a descendant in B" a running minimum of starts from behind.
Both need one sort per document and no pair is made. All methods give the same set of answers:
``p, d, n0 .. nk`` with a struct of start, end and level for each pattern node.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from arbordex.functions.axes import AXES
from arbordex.lineage import cut
from arbordex.operators.postings import SID
from arbordex.plans.pattern import Flat, Node, flatten


def _both(a: DataFrame, b: DataFrame, axis: str, slices: int | None, keep: list[str]) -> tuple[DataFrame, list[str]]:
    """Rows of both lists with a role (0: ancestor side). For the child axis the level joins the partitioning."""
    key_a = F.col("lev") + 1 if axis == "child" else F.lit(0)
    key_b = F.col("lev") if axis == "child" else F.lit(0)
    left = a.select(*SID, F.lit(0).alias("role"), key_a.alias("key"), *[F.lit(None).cast(t).alias(c) for c, t in b.dtypes if c in keep])
    right = b.select(*SID, F.lit(1).alias("role"), key_b.alias("key"), *keep)
    if slices:
        left = left.withColumn("slice", F.explode(F.sequence(F.floor(F.col("start_tag") / slices), F.floor(F.col("end_tag") / slices))))
        right = right.withColumn("slice", F.floor(F.col("start_tag") / slices))
        return left.unionByName(right), ["p", "d", "key", "slice"]
    return left.unionByName(right), ["p", "d", "key"]


def has_ancestor(b: DataFrame, a: DataFrame, axis: str = "desc", or_self: bool = False, anti: bool = False, slices: int | None = None) -> DataFrame:
    """Rows of b below (child axis: directly below) some row of a. ``slices`` cuts giant documents into ranges of so many tags."""
    keep = [c for c in b.columns if c not in SID]
    both, by = _both(a, b, axis, slices, keep)
    before = Window.partitionBy(*by).orderBy("start_tag").rangeBetween(Window.unboundedPreceding, 0 if or_self else -1)
    open_until = F.max(F.when(F.col("role") == 0, F.col("end_tag"))).over(before)
    hit = F.coalesce(F.col("open_until") > F.col("start_tag"), F.lit(False))
    rows = both.withColumn("open_until", open_until).where(F.col("role") == 1).where(~hit if anti else hit)
    return rows.select(*b.columns)


def has_descendant(a: DataFrame, b: DataFrame, axis: str = "desc", or_self: bool = False, anti: bool = False, slices: int | None = None) -> DataFrame:
    """Rows of a above (child axis: directly above) some row of b. ``slices`` cuts giant documents into ranges of so many tags."""
    if slices:
        return _has_descendant_in_slices(a, b, axis, or_self, anti, slices)
    keep = [c for c in a.columns if c not in SID]
    key_a = F.col("lev") + 1 if axis == "child" else F.lit(0)
    key_b = F.col("lev") if axis == "child" else F.lit(0)
    left = a.select(*SID, F.lit(0).alias("role"), key_a.alias("key"), *keep)
    right = b.select(*SID, F.lit(1).alias("role"), key_b.alias("key"), *[F.lit(None).cast(t).alias(c) for c, t in a.dtypes if c in keep])
    behind = Window.partitionBy("p", "d", "key").orderBy(F.col("start_tag").desc()).rangeBetween(Window.unboundedPreceding, 0 if or_self else -1)
    next_start = F.min(F.when(F.col("role") == 1, F.col("start_tag"))).over(behind)
    hit = F.coalesce(F.col("next_start") < F.col("end_tag"), F.lit(False))
    rows = left.unionByName(right).withColumn("next_start", next_start).where(F.col("role") == 0).where(~hit if anti else hit)
    return rows.select(*a.columns)


def _has_descendant_in_slices(a: DataFrame, b: DataFrame, axis: str, or_self: bool, anti: bool, slices: int) -> DataFrame:
    """An upper element goes to every range that it reaches; it stands before the range where it began earlier. One hit suffices."""
    both, by = _both(a.select(*SID).distinct(), b, axis, slices, [])
    before = F.col("slice") * slices - (0 if or_self else 1)
    both = both.withColumn("at", F.when(F.col("role") == 0, F.greatest("start_tag", before)).otherwise(F.col("start_tag")))
    behind = Window.partitionBy(*by).orderBy(F.col("at").desc()).rangeBetween(Window.unboundedPreceding, 0 if or_self else -1)
    next_start = F.min(F.when(F.col("role") == 1, F.col("start_tag"))).over(behind)
    hits = both.withColumn("next_start", next_start).where("role = 0 AND next_start < end_tag").select(*SID).distinct()
    return a.join(hits, list(SID), "left_anti" if anti else "left_semi").select(*a.columns)


def has_self(b: DataFrame, a: DataFrame) -> DataFrame:
    return b.join(a.select("p", "d", "start_tag").distinct(), ["p", "d", "start_tag"], "left_semi").select(*b.columns)


def keep_below(b: DataFrame, a: DataFrame, axis: str, slices: int | None = None) -> DataFrame:
    return has_self(b, a) if axis == "self" else has_ancestor(b, a, "child" if axis == "child" else "desc", or_self=axis == "or_self", slices=slices)


def keep_above(a: DataFrame, b: DataFrame, axis: str, slices: int | None = None) -> DataFrame:
    return has_self(a, b) if axis == "self" else has_descendant(a, b, "child" if axis == "child" else "desc", or_self=axis == "or_self", slices=slices)


def pairs(a: DataFrame, b: DataFrame, axis: str = "desc", strategy: str = "equi_range") -> DataFrame:
    """``p, d, a, b``: pairs of structs. ``nested_loop`` compares everything with everything (baseline, tiny inputs only)."""
    x, y = a.select(*SID).alias("x"), b.select(*SID).alias("y")
    condition = AXES[axis]("x", "y")
    flat = lambda alias: F.struct(F.col(f"{alias}.start_tag"), F.col(f"{alias}.end_tag"), F.col(f"{alias}.lev"))
    same = (F.col("x.p") == F.col("y.p")) & (F.col("x.d") == F.col("y.d"))
    joined = x.crossJoin(y).where(same & condition) if strategy == "nested_loop" else x.join(y, same & condition)
    return joined.select(F.col("x.p").alias("p"), F.col("x.d").alias("d"), flat("x").alias("a"), flat("y").alias("b"))


def _nodes(pattern: Node | list[Flat]) -> list[Flat]:
    return pattern if isinstance(pattern, list) else flatten(pattern)


def reduced(nodes: list[Flat], lists: dict[int, DataFrame], slices: int | None = None) -> dict[int, DataFrame]:
    """Lists in which every row takes part in an answer: one pass up, one pass down, each edge tested exactly.

    Inner nodes are written after the way up: everything below would else be worked out again for each node on the way down.
    ``slices`` cuts giant documents into ranges of so many tags in both passes.
    """
    out = {f.n: lists[f.n].select(*SID) for f in nodes}
    for f in reversed(nodes):
        if any(g.parent == f.n for g in nodes):
            for g in nodes:
                if g.parent == f.n:
                    out[f.n] = keep_above(out[f.n], out[g.n], g.axis, slices)
            if len(nodes) > 2:
                out[f.n] = cut(out[f.n])
    for f in nodes:
        if f.parent is not None:
            out[f.n] = keep_below(out[f.n], out[f.parent], f.axis, slices)
    return out


def _edge(axis: str, parent: str, child: str) -> Column:
    up, down = F.col(parent), F.col(child)
    if axis == "self":
        return up["start_tag"] == down["start_tag"]
    lower = up["start_tag"] <= down["start_tag"] if axis == "or_self" else up["start_tag"] < down["start_tag"]
    inside = lower & (down["start_tag"] < up["end_tag"])
    return inside & (up["lev"] + 1 == down["lev"]) if axis == "child" else inside


def enumerate_answers(nodes: list[Flat], lists: dict[int, DataFrame], strategy: str = "equi_range") -> DataFrame:
    """Answers edge by edge: an equi-join by document with the containment as its residual."""
    side = lambda f: lists[f.n].select("p", "d", F.struct("start_tag", "end_tag", "lev").alias(f"n{f.n}"))
    out = side(nodes[0])
    for f in nodes[1:]:
        right = side(f)
        if strategy == "nested_loop":
            right = right.withColumnsRenamed({"p": "rp", "d": "rd"})
            out = out.crossJoin(right).where((F.col("p") == F.col("rp")) & (F.col("d") == F.col("rd")) & _edge(f.axis, f"n{f.parent}", f"n{f.n}")).drop("rp", "rd")
        else:
            left, right = out.alias("l"), right.alias("r")
            condition = (F.col("l.p") == F.col("r.p")) & (F.col("l.d") == F.col("r.d")) & _edge(f.axis, f"l.n{f.parent}", f"r.n{f.n}")
            out = left.join(right, condition).select("l.*", f"r.n{f.n}")
    return out


def stack_match(nodes: list[Flat], lists: dict[int, DataFrame]) -> DataFrame:
    """The holistic join as one sorted pass per document: documents stream by, each is reduced and enumerated on arrays."""
    side = [lists[f.n].select(*SID, F.lit(f.n).alias("node")) for f in nodes]
    rows = reduce(DataFrame.unionByName, side).repartition("p", "d").sortWithinPartitions("p", "d", "start_tag", "node")
    schema = "p int, d long, " + ", ".join(f"n{f.n} struct<start_tag:int,end_tag:int,lev:int>" for f in nodes)
    kind = pa.struct([("start_tag", pa.int32()), ("end_tag", pa.int32()), ("lev", pa.int32())])

    def below(axis: str, up: np.ndarray, down: np.ndarray) -> np.ndarray:
        """Indices (of up, of down) that fit, each up's run of starts found by binary search."""
        lo = np.searchsorted(down[:, 0], up[:, 0], "left" if axis in ("or_self", "self") else "right")
        hi = np.searchsorted(down[:, 0], up[:, 0], "right") if axis == "self" else np.searchsorted(down[:, 0], up[:, 1], "left")
        n = np.maximum(hi - lo, 0)
        u = np.repeat(np.arange(len(up)), n)
        v = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(lo, n)
        if axis == "child":
            ok = up[u, 2] + 1 == down[v, 2]
            u, v = u[ok], v[ok]
        return u, v

    def answers(doc: dict[int, np.ndarray]) -> list[np.ndarray] | None:
        if len(doc) < len(nodes):
            return None
        for f in reversed(nodes):
            if f.parent is not None:
                u, _ = below(f.axis, doc[f.parent], doc[f.n])
                doc[f.parent] = doc[f.parent][np.unique(u)]
        at = [np.arange(len(doc[nodes[0].n]))]
        for f in nodes[1:]:
            u, v = below(f.axis, doc[f.parent], doc[f.n])
            order = np.argsort(u, kind="stable")
            u, v = u[order], v[order]
            lo, hi = np.searchsorted(u, at[f.parent], "left"), np.searchsorted(u, at[f.parent], "right")
            n = hi - lo
            take = np.repeat(np.arange(len(at[0])), n)
            place = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(lo, n)
            at = [x[take] for x in at] + [v[place]]
        return [doc[f.n][i] for f, i in zip(nodes, at, strict=True)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []

        def flush(rows: np.ndarray) -> pa.RecordBatch | None:
            doc = {n: rows[rows[:, 5] == n][:, 2:5] for n in np.unique(rows[:, 5]).tolist()}
            got = answers(doc)
            if got is None or not len(got[0]):
                return None
            n = len(got[0])
            arrays = [pa.array(np.full(n, rows[0, 0]), pa.int32()), pa.array(np.full(n, rows[0, 1]), pa.int64())]
            arrays += [pa.StructArray.from_arrays([pa.array(x[:, k], pa.int32()) for k in range(3)], fields=list(kind)) for x in got]
            return pa.RecordBatch.from_arrays(arrays, names=["p", "d", *(f"n{f.n}" for f in nodes)])

        for batch in batches:
            rows = np.stack([c.to_numpy().astype(np.int64) for c in batch.columns], axis=1) if batch.num_rows else np.zeros((0, 6), np.int64)
            if held:
                rows = np.concatenate([*held, rows])
                held.clear()
            cuts = np.flatnonzero((rows[1:, 0] != rows[:-1, 0]) | (rows[1:, 1] != rows[:-1, 1])) + 1 if len(rows) else []
            pieces = np.split(rows, cuts)
            for piece in pieces[:-1]:
                if (out := flush(piece)) is not None:
                    yield out
            held.append(pieces[-1])
        rest = np.concatenate(held) if held else np.zeros((0, 6), np.int64)
        if len(rest) and (out := flush(rest)) is not None:
            yield out

    return rows.mapInArrow(run, schema)


def match(pattern: Node | list[Flat], lists: dict[int, DataFrame], method: str = "reduced", slices: int | None = None) -> DataFrame:
    """Answers of a pattern over the lists of its nodes: ``reduced`` (with ``slices`` for giant documents), ``cascade``, ``stack`` or ``nested_loop``."""
    nodes = _nodes(pattern)
    lists = {f.n: lists[f.n].select(*SID) for f in nodes}
    if method == "stack":
        return stack_match(nodes, lists)
    if method == "reduced":
        return enumerate_answers(nodes, reduced(nodes, lists, slices))
    return enumerate_answers(nodes, lists, "nested_loop" if method == "nested_loop" else "equi_range")


def project(answers: DataFrame, pattern: Node | list[Flat], keep: list[int] | None = None) -> DataFrame:
    """``p, d, s0 ..``: start tags of the label nodes (or of ``keep``), each combination once."""
    keep = [f.n for f in _nodes(pattern) if f.kind == "L"] if keep is None else keep
    return answers.select("p", "d", *[F.col(f"n{n}.start_tag").alias(f"s{k}") for k, n in enumerate(keep)]).distinct()


def stream_match(pattern: Node | list[Flat], lists: dict[int, DataFrame], ranges: list[tuple[tuple[int, int], tuple[int, int]]], method: str = "reduced") -> Iterator[DataFrame]:
    """Answers wave by wave over disjoint document ranges, so that the first come after the first range only."""
    for lo, hi in ranges:
        doc = F.struct("p", "d")
        low, high = (F.struct(F.lit(x[0]).alias("p"), F.lit(x[1]).cast("long").alias("d")) for x in (lo, hi))
        yield match(pattern, {n: rows.where(F.col("p").between(lo[0], hi[0]) & (doc >= low) & (doc <= high)) for n, rows in lists.items()}, method)
