"""Benchmark decontamination: every training passage queries a BM25 index of the test items by block-max WAND.

Impacts are divided by the item's own score, so a passage's score is the share of the item's BM25 mass that it holds;
all items at ``least`` or more are retrieved. Passages are windows of words, twice as long as the longest item and
half overlapping, so that every item lies whole in some passage; they cover whole documents. WAND runs where it can
find something: each item's commonest words are set aside up to half of ``least``, so an item at ``least`` must have the
rest of it in its essential words, whose postings are summed up for all passages at once. The bound drops nothing that WAND would retrieve.

Retrieved items are verified: ``similarity`` of the item's five-word shingles must stand in the passage, and half of the
words of its question and of its answer (its last sentence). Words are lower-cased runs of letters and digits.

Null or empty texts and items without words match nothing. Repeated items are reported under each id, repeated
documents in each row; an item without an id is reported under null. The index is handed to every task; items beyond a
number or a size go into further indexes, one after the other. All scores rest on the statistics of all items, so that how the
items are dealt to indexes changes nothing.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from arbordex.llm.common import cut_lineage, lean, packed

LEAST, SIMILARITY, SHINGLE, PART = 0.6, 0.8, 5, 0.5
K1, B = 1.2, 0.75
POSTINGS_BLOCK, BLOCK_ITEMS, BLOCK_BYTES = 16, 20_000, 32 << 20
_WORD = re.compile(r"[^\W_]+")
_END = re.compile(r"[.!?]+\s+|\n+")


def words_of(text: str | None) -> list[str]:
    return _WORD.findall(text.lower()) if text else []


def shingles_of(words: list[str], size: int = SHINGLE) -> set[tuple[str, ...]]:
    return {tuple(words[i : i + size]) for i in range(max(1, len(words) - size + 1))} if words else set()


def parts_of(text: str) -> tuple[str, str]:
    """Question and answer: all but the last sentence, and the last one; of a single sentence its halves."""
    cuts = [m.end() for m in _END.finditer(text) if words_of(text[m.end() :]) and words_of(text[: m.start()])]
    if cuts:
        return text[: cuts[-1]], text[cuts[-1] :]
    words = words_of(text)
    return " ".join(words[: len(words) // 2]), " ".join(words[len(words) // 2 :])


@dataclass
class Statistics:
    """What scores rest on: of all items, however they are dealt to indexes. ``seen``: items that have a word."""

    n: int
    mean: float
    longest: int
    seen: dict[str, int]

    @classmethod
    def of(cls, items: list[tuple[int | None, str]]) -> Statistics:
        lists = [w for _, t in items if (w := words_of(t))]
        return cls(len(lists), sum(map(len, lists)) / max(len(lists), 1), max(map(len, lists), default=1), Counter(x for w in lists for x in set(w)))


class ItemIndex:
    """Posting lists by word, ordered by item, with the greatest impact of every block of postings."""

    def __init__(self, items: list[tuple[int | None, str]], least: float = LEAST, statistics: Statistics | None = None):
        known = statistics or Statistics.of(items)
        kept = [(i, t, w) for i, t in items if (w := words_of(t))]
        self.least = least
        self.ids = [i for i, _, _ in kept]
        self.shingles = [shingles_of(w) for _, _, w in kept]
        self.parts = [tuple(Counter(words_of(p)) for p in parts_of(t)) for _, t, _ in kept]
        self.longest = known.longest
        mean, seen = known.mean, known.seen
        self.terms = {x: k for k, x in enumerate(sorted({x for _, _, w in kept for x in w}))}
        lists: list[list[tuple[int, float]]] = [[] for _ in self.terms]
        for item, (_, _, w) in enumerate(kept):
            impact = {x: math.log(1 + (known.n - seen[x] + 0.5) / (seen[x] + 0.5)) * tf * (K1 + 1) / (tf + K1 * (1 - B + B * len(w) / mean)) for x, tf in Counter(w).items()}
            whole = sum(impact.values())
            for x, value in impact.items():
                lists[self.terms[x]].append((item, value / whole))
        self.items = [[i for i, _ in x] for x in lists]
        self.impacts = [[v for _, v in x] for x in lists]
        self.block_max = [[max(v[a : a + POSTINGS_BLOCK]) for a in range(0, len(v), POSTINGS_BLOCK)] for v in self.impacts]
        self.upper = np.array([max(v) for v in self.impacts] + [0.0])
        self._essential(len(kept))

    def _essential(self, n: int) -> None:
        """Postings that are left when each item's commonest words, up to half of ``least``, are set aside; by word.

        ``need`` is what an item at ``least`` must then have in its essential words.
        """
        spent = np.zeros(n)
        kept: list[list[tuple[int, float]]] = [[] for _ in self.items]
        for t in sorted(range(len(self.items)), key=lambda t: -len(self.items[t])):
            for item, value in zip(self.items[t], self.impacts[t], strict=True):
                if spent[item] + value <= self.least / 2:
                    spent[item] += value
                else:
                    kept[t].append((item, value))
        self.need = self.least - spent - 1e-6
        self.degree = np.array([len(x) for x in kept] + [0], dtype=np.int64)
        self.offset = np.concatenate([[0], np.cumsum(self.degree)])[:-1]
        self.pair_item = np.array([i for x in kept for i, _ in x], dtype=np.int64)
        self.pair_value = np.array([v for x in kept for _, v in x])

    def promising(self, terms: np.ndarray) -> np.ndarray:
        """Windows (of two steps) in which some item has what it needs in essential words."""
        at = np.flatnonzero(self.degree[terms])
        if not len(at):
            return at
        degree = self.degree[terms[at]]
        pair = np.repeat(self.offset[terms[at]], degree) + np.arange(degree.sum()) - np.repeat(np.cumsum(degree) - degree, degree)
        step = np.repeat(at // self.longest, degree)
        window = np.concatenate([step, step[step > 0] - 1])
        pair = np.concatenate([pair, pair[step > 0]])
        once = np.unique(window * len(self.pair_item) + pair)  # a word counts once a window
        window, pair = np.divmod(once, len(self.pair_item))
        key, inverse = np.unique(window * len(self.ids) + self.pair_item[pair], return_inverse=True)
        mass = np.bincount(inverse, weights=self.pair_value[pair])
        return np.unique(key[mass >= self.need[key % len(self.ids)]] // len(self.ids))

    def retrieve(self, terms: list[int]) -> list[tuple[int, float]]:
        """All items whose score is ``least`` or more, by block-max WAND over the lists of the passage's words."""
        lists = sorted(set(terms))
        at = {t: 0 for t in lists}
        out = []
        end = len(self.ids)
        floor = self.least - 1e-9
        current = lambda t: self.items[t][at[t]] if at[t] < len(self.items[t]) else end

        def skip(t: int, item: int) -> None:
            lo, hi = at[t], len(self.items[t])
            ids = self.items[t]
            while lo < hi:
                mid = (lo + hi) // 2
                lo, hi = (mid + 1, hi) if ids[mid] < item else (lo, mid)
            at[t] = lo

        while True:
            lists = sorted((t for t in lists if at[t] < len(self.items[t])), key=current)
            bound, pivot = 0.0, None
            for k, t in enumerate(lists):
                bound += self.upper[t]
                if bound >= floor:
                    pivot = k
                    break
            if pivot is None:
                return out
            item = current(lists[pivot])
            while pivot + 1 < len(lists) and current(lists[pivot + 1]) == item:
                pivot += 1
            inside, until = 0.0, end
            for t in lists[: pivot + 1]:  # the blocks that would hold the pivot's item
                skip_to = at[t]
                ids = self.items[t]
                while skip_to < len(ids) and ids[min((skip_to // POSTINGS_BLOCK + 1) * POSTINGS_BLOCK, len(ids)) - 1] < item:
                    skip_to = (skip_to // POSTINGS_BLOCK + 1) * POSTINGS_BLOCK
                if skip_to < len(ids):
                    block = skip_to // POSTINGS_BLOCK
                    inside += self.block_max[t][block]
                    until = min(until, ids[min((block + 1) * POSTINGS_BLOCK, len(ids)) - 1] + 1)
            if inside < floor:
                after = current(lists[pivot + 1]) if pivot + 1 < len(lists) else end
                goal = max(item + 1, min(until, after))
                for t in lists[: pivot + 1]:
                    skip(t, goal)
                continue
            score = 0.0
            for t in lists[: pivot + 1]:
                skip(t, item)
                if current(t) == item:
                    score += self.impacts[t][at[t]]
                    at[t] += 1
            if score >= floor:
                out.append((item, score))

    def matches(self, text: str | None) -> list[tuple[int, float, float, float, float]]:
        """(item id, score, overlap of shingles, of the question's words, of the answer's words), the best passage of each item."""
        if not text or not self.ids:
            return []
        words = words_of(text)
        unknown = len(self.terms)
        get = self.terms.get
        terms = np.fromiter((get(w, unknown) for w in words), dtype=np.int64, count=len(words))
        step = self.longest
        best: dict[int, tuple[int, float, float, float, float]] = {}
        for k in self.promising(terms).tolist():
            a, b = k * step, min((k + 2) * step, len(words))
            found = self.retrieve([t for t in terms[a:b].tolist() if t != unknown])
            if not found:
                continue
            passage = words[a:b]
            by_size: dict[int, set] = {}
            bag = Counter(passage)
            for item, score in found:
                own = self.shingles[item]
                size = len(next(iter(own)))
                if size not in by_size:
                    by_size[size] = shingles_of(passage, size)
                overlap = len(own & by_size[size]) / len(own)
                question, answer = ((p & bag).total() / p.total() if p else 1.0 for p in self.parts[item])
                if overlap >= SIMILARITY and question >= PART and answer >= PART:
                    if item not in best or (overlap, score) > (best[item][2], best[item][1]):
                        best[item] = (self.ids[item], score, overlap, question, answer)
        return list(best.values())


def indexes(benchmark: DataFrame, id_col: str = "item_id", text_col: str = "text", least: float = LEAST, block_items: int = BLOCK_ITEMS) -> Iterator[tuple[int, ItemIndex]]:
    """(number of indexes, index): indexes of about ``block_items`` items and ``BLOCK_BYTES`` bytes, so that what is handed to the tasks has a bound.

    The statistics are those of all items. With more than one index they are counted by the executors, and each index
    gets the counts of its own words.
    """
    items = benchmark.select(F.col(id_col).alias("i"), F.col(text_col).alias("t")).where("t IS NOT NULL")
    size = items.agg(F.count("*").alias("n"), F.coalesce(F.sum(F.octet_length("t")), F.lit(0)).alias("b")).first()
    n = max(1, -(-size.n // block_items), -(-size.b // BLOCK_BYTES))
    if n == 1:
        yield 1, ItemIndex([(r.i, r.t) for r in items.collect()], least)
        return
    items = cut_lineage(items.select("i", "t", F.pmod(F.xxhash64("i", "t"), F.lit(n)).cast("int").alias("k")))

    def occurrences(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a in range(0, batch.num_rows, 1000):
                part = batch.slice(a, 1000)
                k, w, size = [], [], []
                for block, text in zip(part.column(1).to_pylist(), part.column(0).to_pylist(), strict=True):
                    words = words_of(text)
                    distinct = sorted(set(words))
                    k += [block] * len(distinct)
                    w += distinct
                    size += [len(words) if x == distinct[0] else None for x in distinct]  # the length once an item
                yield pa.RecordBatch.from_arrays([pa.array(k, pa.int32()), pa.array(w, pa.string()), pa.array(size, pa.int64())], names=["k", "w", "size"])

    found = items.select("t", "k").mapInArrow(occurrences, "k int, w string, size long")
    counts = cut_lineage(found.groupBy("k", "w").agg(F.count("*").alias("seen"), F.count("size").alias("items"), F.sum("size").alias("words"), F.max("size").alias("longest")))
    every = counts.agg(F.sum("items").alias("n"), F.sum("words").alias("words"), F.max("longest").alias("longest")).first()
    seen = cut_lineage(counts.select("k", "w").join(counts.groupBy("w").agg(F.sum("seen").alias("seen")), "w"))
    for block in range(n):
        mine = {r.w: r.seen for r in seen.where(F.col("k") == block).collect()}
        statistics = Statistics(every.n or 0, (every.words or 0) / max(every.n or 0, 1), every.longest or 1, mine)
        yield n, ItemIndex([(r.i, r.t) for r in items.where(F.col("k") == block).select("i", "t").collect()], least, statistics)


def leaks(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", least: float = LEAST, block_items: int = BLOCK_ITEMS) -> DataFrame:
    """``doc_id, item_id, score, overlap, question_overlap, answer_overlap`` of every document that holds an item."""
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    kind = rows.schema["doc_id"].dataType.simpleString()
    out = None
    for n, index in indexes(benchmark, least=least, block_items=block_items):

        def run(batches: Iterator[pa.RecordBatch], index: ItemIndex = index) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                who, found = [], []
                for k, text in enumerate(batch.column(1)):
                    hits = index.matches(text.as_py())
                    who += [k] * len(hits)
                    found += hits
                columns = list(zip(*found, strict=True)) if found else [[]] * 5
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(who, pa.int64())), pa.array(columns[0], pa.int64()), *(pa.array(c, pa.float64()) for c in columns[1:])], names=["doc_id", "item_id", "score", "overlap", "question_overlap", "answer_overlap"])

        got = rows.mapInArrow(run, f"doc_id {kind}, item_id long, score double, overlap double, question_overlap double, answer_overlap double")
        got = cut_lineage(got) if n > 1 else got  # one index at a time
        out = got if out is None else out.unionByName(got)
    return out


def without_leaks(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", least: float = LEAST, block_items: int = BLOCK_ITEMS) -> DataFrame:
    """The documents that hold no item."""
    for n, index in indexes(benchmark, least=least, block_items=block_items):
        rows = packed(docs)

        def run(batches: Iterator[pa.RecordBatch], index: ItemIndex = index) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for a in range(0, batch.num_rows, 1000):
                    part = batch.slice(a, 1000)
                    clean = pa.array([not index.matches(t.as_py()) for t in part.column(0).field(text_col)], pa.bool_())
                    yield part.filter(clean)

        docs = rows.mapInArrow(lean(run), rows.schema).select("row.*")
        docs = cut_lineage(docs) if n > 1 else docs
    return docs


def op9_benchmark_leaks(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return leaks(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
