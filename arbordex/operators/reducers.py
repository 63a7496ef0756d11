"""Whole-query reduction by structural filters, and what it moves.

Top-down, each list is filtered by the ancestor filter of its (already reduced) parent; bottom-up, each list by the descendant
filters of its (already reduced) children; the hybrid does both in turn. Volumes are modelled bytes: postings shipped to
the query's site plus filters shipped between owners. The final join on the reduced lists gives exact answers. A filter is
one array of bits at any size, as in the model, unless ``shards`` says otherwise.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field
from functools import reduce
from itertools import combinations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from arbordex.lineage import cut
from arbordex.operators import structfilter, twig
from arbordex.operators.structfilter import HEADER_BYTES, POSTING_BYTES
from arbordex.plans.pattern import Flat

#: Basic false-positive rates of the two sides, and the levels per trace.
FP_ANC, FP_DESC, LEVELS_PER_TRACE = 0.20, 0.01, 4


@dataclass
class Reduced:
    lists: dict[int, DataFrame]
    anc_bytes: int = 0
    desc_bytes: int = 0
    counts: dict[int, int] = field(default_factory=dict)

    @property
    def posting_bytes(self) -> int:
        return sum(self.counts.values()) * POSTING_BYTES


def conventional(nodes: list[Flat], lists: dict[int, DataFrame], l: int = 0) -> Reduced:
    return _counted(Reduced(dict(lists)))


def _counted(r: Reduced) -> Reduced:
    """Row counts of all lists in one job."""
    marked = [rows.select(F.lit(n).alias("n")) for n, rows in r.lists.items()]
    got = {x.n: x["count"] for x in reduce(DataFrame.unionByName, marked).groupBy("n").count().collect()} if marked else {}
    r.counts = {n: got.get(n, 0) for n in r.lists}
    return r


def _down(r: Reduced, nodes: list[Flat], l: int, fp: float, c: int | None, shards: int | None) -> None:
    for f in nodes:
        if f.parent is not None:
            filt = structfilter.build_anc(r.lists[f.parent], fp, l, c, shards)
            r.anc_bytes += filt.bytes
            r.lists[f.n] = cut(structfilter.probe(r.lists[f.n], filt))


def _up(r: Reduced, nodes: list[Flat], l: int, fp: float, shards: int | None) -> None:
    for f in reversed(nodes):
        if f.parent is not None:
            filt = structfilter.build_desc(r.lists[f.n], fp, l, "start", shards)
            r.desc_bytes += filt.bytes
            r.lists[f.parent] = cut(structfilter.probe(r.lists[f.parent], filt))


def reduce_topdown(nodes: list[Flat], lists: dict[int, DataFrame], l: int, fp: float = FP_ANC, c: int | None = LEVELS_PER_TRACE, shards: int | None = 1) -> Reduced:
    r = Reduced(dict(lists))
    _down(r, nodes, l, fp, c, shards)
    return _counted(r)


def reduce_bottomup(nodes: list[Flat], lists: dict[int, DataFrame], l: int, fp: float = FP_DESC, shards: int | None = 1) -> Reduced:
    r = Reduced(dict(lists))
    _up(r, nodes, l, fp, shards)
    return _counted(r)


def reduce_hybrid(nodes: list[Flat], lists: dict[int, DataFrame], l: int, fp_anc: float = FP_ANC, fp_desc: float = FP_DESC, c: int | None = LEVELS_PER_TRACE, shards: int | None = 1) -> Reduced:
    r = Reduced(dict(lists))
    _down(r, nodes, l, fp_anc, c, shards)
    _up(r, nodes, l, fp_desc, shards)
    return _counted(r)


STRATEGIES = {"conventional": conventional, "topdown": reduce_topdown, "bottomup": reduce_bottomup, "hybrid": reduce_hybrid}


def sub_pattern(nodes: list[Flat], keep: list[int]) -> list[Flat]:
    """The pattern restricted to some nodes; a node hangs below its nearest kept ancestor."""
    parent = {f.n: f.parent for f in nodes}

    def climb(n: int | None) -> int | None:
        while n is not None and n not in keep:
            n = parent[n]
        return n

    return [Flat(f.n, f.kind, f.term, climb(f.parent), f.axis if f.parent in keep else "desc", f.value) for f in nodes if f.n in keep]


def reduce_subquery(nodes: list[Flat], lists: dict[int, DataFrame], keep: list[int], l: int, strategy: str = "bottomup") -> Reduced:
    """Filters on a selective part of the pattern only; the other lists are shipped whole."""
    part = STRATEGIES[strategy](sub_pattern(nodes, keep), {n: lists[n] for n in keep}, l)
    rest = {f.n: lists[f.n] for f in nodes if f.n not in keep}
    whole = _counted(Reduced(rest))
    return Reduced(part.lists | rest, part.anc_bytes, part.desc_bytes, part.counts | whole.counts)


def reduce_exact(nodes: list[Flat], lists: dict[int, DataFrame]) -> Reduced:
    """No filters: every list cut down to rows that take part in an answer (the least that any reducer could ship)."""
    return _counted(Reduced(twig.reduced(nodes, lists)))


def evaluate(nodes: list[Flat], r: Reduced, method: str = "reduced") -> DataFrame:
    return twig.match(nodes, r.lists, method)


def volume_rows(spark: SparkSession, named: dict[str, Reduced]) -> DataFrame:
    """``strategy, component, bytes``."""
    rows = [(s, c, int(b)) for s, r in named.items() for c, b in (("anc_filters", r.anc_bytes), ("desc_filters", r.desc_bytes), ("postings", r.posting_bytes))]
    return spark.createDataFrame(rows, "strategy string, component string, bytes long")


def estimate(nodes: list[Flat], sizes: dict[int, int], strategy: str, l: int) -> float:
    """Modelled bytes of a strategy from list sizes alone: a child's list keeps at most as many rows as its parent side allows."""
    key_bits = lambda fp: -math.log(fp) / math.log(2) ** 2
    kept = dict(sizes)
    moved = 0.0
    if strategy in ("topdown", "hybrid"):
        for f in nodes:
            if f.parent is not None:
                moved += kept[f.parent] * 1.5 * 2 * key_bits(FP_ANC) / 8 + HEADER_BYTES
    if strategy in ("bottomup", "hybrid"):
        for f in reversed(nodes):
            if f.parent is not None:
                moved += kept[f.n] * (l + 1) / 2 * key_bits(FP_DESC) / 8 + HEADER_BYTES
                kept[f.parent] = min(kept[f.parent], kept[f.n])
    return moved + sum(kept.values()) * POSTING_BYTES


def choose(nodes: list[Flat], sizes: dict[int, int], l: int = 10, model: str = "bytes") -> tuple[str, list[int]]:
    """Strategy and node subset. ``sizes``: bottom-up over the lists that lie on a path to a list shorter than a tenth of the longest;
    ``bytes``: the least estimate over strategies and connected subsets, conventional among them."""
    everything = [f.n for f in nodes]
    if model == "sizes":
        parent = {f.n: f.parent for f in nodes}
        limit = max(sizes.values(), default=0) / 10
        keep: set[int] = set()
        for n in everything:
            if sizes[n] < limit:
                while n is not None:
                    keep.add(n)
                    n = parent[n]
        return ("bottomup", sorted(keep)) if len(keep) > 1 else ("conventional", everything)
    best = (float(sum(sizes.values()) * POSTING_BYTES), "conventional", everything)
    for r in range(2, len(nodes) + 1):
        for keep in combinations(everything, r):
            part = sub_pattern(nodes, list(keep))
            if sum(f.parent is None for f in part) > 1:
                continue
            rest = sum(sizes[n] for n in everything if n not in keep) * POSTING_BYTES
            for strategy in ("bottomup", "topdown", "hybrid"):
                cost = estimate(part, {n: sizes[n] for n in keep}, strategy, l) + rest
                if cost < best[0]:
                    best = (cost, strategy, list(keep))
    return best[1], best[2]
