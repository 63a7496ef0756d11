"""Index plans: which lists a pattern fetches, and whether the index query is complete and precise.

Stop words have no lists: their conditions are left to the second phase and the plan is not precise. A value condition
becomes the conjunction of its words, which is complete and not precise. A wildcard has no list: ``defer`` leaves it to the
second phase (its neighbours are joined across it), ``expand`` binds it to every element.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from arbordex.operators import twig
from arbordex.operators.postings import SID
from arbordex.plans.pattern import Flat, Node, flatten

_WORD = re.compile(r"[^\W_]+")


@dataclass
class IndexPlan:
    nodes: list[Flat]
    is_complete: bool = True
    is_precise: bool = True
    dropped: list[str] = field(default_factory=list)

    @property
    def terms(self) -> list[tuple[str, str]]:
        return sorted({(f.kind, f.term) for f in self.nodes if f.term != "*"})


def plan(root: Node, stop_words: Iterable[str] = (), wildcard: str = "defer", tight: bool = False) -> IndexPlan:
    stop = set(stop_words)
    out = IndexPlan([])
    nodes: list[Flat] = []
    extra: list[Flat] = []
    for f in flatten(root):
        if f.kind == "W" and f.term in stop:
            out.is_precise = False
            out.dropped.append(f.term)
            continue
        if f.value is not None:
            out.is_precise = False
            extra += [Flat(-1, "W", w.lower(), f.n, "or_self") for w in _WORD.findall(f.value) if w.lower() not in stop]
        nodes.append(Flat(f.n, f.kind, f.term, f.parent, f.axis))
    if wildcard == "defer" and any(f.term == "*" for f in nodes):
        out.is_precise = False
        out.dropped.append("*")
        stars = {f.n: f for f in nodes if f.term == "*"}

        def climb(n: int | None) -> int | None:
            while n in stars:
                n = stars[n].parent
            return n

        nodes = [Flat(f.n, f.kind, f.term, climb(f.parent), "desc" if f.parent in stars and f.axis != "or_self" else f.axis) for f in nodes if f.term != "*"]
        extra = [Flat(f.n, f.kind, f.term, climb(f.parent), f.axis) for f in extra]
    number = {f.n: k for k, f in enumerate(nodes)}
    out.nodes = [Flat(number[f.n], f.kind, f.term, number.get(f.parent), f.axis) for f in nodes]
    out.nodes += [Flat(len(nodes) + k, f.kind, f.term, number.get(f.parent), f.axis) for k, f in enumerate(extra)]
    return out


def fetch(p: IndexPlan, postings: DataFrame) -> dict[int, DataFrame]:
    """One list per node; a node ``*`` (expanded) gets every element."""
    wanted = postings.where(F.col("kind") == "L") if any(f.term == "*" for f in p.nodes) else postings
    return {f.n: (wanted if f.term == "*" else postings.where((F.col("kind") == f.kind) & (F.col("term") == f.term))).select(*SID) for f in p.nodes}


def candidates(p: IndexPlan, lists: dict[int, DataFrame], match: Callable = twig.match) -> DataFrame:
    """``p, d`` of the documents that the index query finds; parts without a common ancestor in the plan meet by document."""
    out = None
    for root in [f for f in p.nodes if f.parent is None]:
        members = [root.n]
        for f in p.nodes:
            if f.parent in members and f.n not in members:
                members.append(f.n)
        number = {n: k for k, n in enumerate(members)}
        part = [Flat(number[f.n], f.kind, f.term, number.get(f.parent), f.axis) for f in p.nodes if f.n in number]
        part.sort(key=lambda f: f.n)
        docs = twig.reduced(part, {number[n]: lists[n] for n in members})[0].select("p", "d").distinct()
        out = docs if out is None else out.join(docs, ["p", "d"], "left_semi")
    return out


def run(root: Node, postings: DataFrame, stop_words: Iterable[str] = (), wildcard: str = "defer", unavailable: Iterable[int] = (), buckets: int = 64, portable: bool = False) -> tuple[DataFrame, IndexPlan]:
    """Candidates and plan; buckets whose owner has failed are left out and the plan says that it is incomplete."""
    from arbordex.sources.store import locate

    p = plan(root, stop_words, wildcard)
    gone = list(unavailable)
    if gone:
        postings = postings.where(~locate(F.col("kind"), F.col("term"), buckets, portable).isin(gone))
        p.is_complete = False
    return candidates(p, fetch(p, postings)), p


def doc_types(p: IndexPlan, directory: DataFrame) -> list[str]:
    """Document types that every term of the plan occurs with; the directory's type arrays are bounded."""
    allowed: set[str] | None = None
    for kind, term in p.terms:
        rows = directory.where((F.col("kind") == kind) & (F.col("term") == term)).select(F.explode("doc_types").alias("t")).distinct().collect()
        got = {r.t for r in rows}
        allowed = got if allowed is None else allowed & got
    return sorted(allowed or ())


def place(sizes: dict[int, int], posting_bytes: int = 22) -> dict[str, int]:
    """Modelled bytes moved when all lists go to the query's site, or all but the longest go to the longest's owner."""
    total = sum(sizes.values())
    return {"query_site": total * posting_bytes, "longest_owner": (total - max(sizes.values(), default=0)) * posting_bytes}
