"""Structural filters: Bloom filters that answer "may this element have an ancestor, a descendant, in that list?".

Ancestor side: the covers of the list's intervals go in, each piece with as many traces as its level asks for; an element
may have an ancestor in the list if each piece of its cover lies in some piece of the filter. Descendant side: the
containers of the list's start positions go in; an element may have a descendant if some piece of its cover is among
them. Both keep everything that truly matches. Two other readings of the descendant side are kept for measuring:
``pieces`` inserts the containers of all cover pieces (complete, keeps more), ``enclosing`` only intervals that hold the whole
element (loses answers; no reducer uses it).
"""

from __future__ import annotations

import math
import mmap
import tempfile
from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from arbordex.functions import bloom, dyadic
from arbordex.lineage import cut
from arbordex.operators.postings import SID

#: Bytes of a shipped posting and of a filter's header.
POSTING_BYTES, HEADER_BYTES = 22, 16
#: Bytes of a filter's shard, and tasks that share the postings of one shard.
SHARD_BYTES, SPLITS = 32 << 20, 4
#: Bytes of a row that holds a part of a filter of one shard, and the most that goes along with the tasks; a larger one goes ahead of the postings.
PIECE_BYTES, SENT_BYTES = 1 << 20, 32 << 20


def psi(lvl: int, c: int | None) -> int:
    """Traces of a key at a level: growing with the level by one per c levels, or always one."""
    return 1 if not c else math.ceil(1 + lvl / c)


def psi_column(lvl: Column, c: int | None) -> Column:
    return F.lit(1) if not c else F.ceil(1 + lvl / c).cast("int")


def anc_keys(rows: DataFrame, l: int) -> DataFrame:
    """``p, d, lvl, idx``: the distinct cover pieces of a list."""
    return rows.select("p", "d", F.inline(dyadic.cover(F.col("start_tag"), F.col("end_tag"), l))).distinct()


def desc_keys(rows: DataFrame, l: int, mode: str = "start") -> DataFrame:
    """``p, d, lvl, idx``: the distinct containers that stand for a list on the descendant side."""
    if mode == "start":
        # In the order of starts the containers of a level come in order too: one is new where the start before lies in another.
        before = rows.select("p", "d", "start_tag", F.lag("start_tag").over(Window.partitionBy("p", "d").orderBy("start_tag")).alias("last"))
        here, last = dyadic.point_ancestors(F.col("start_tag"), l), dyadic.point_ancestors(F.col("last"), l)
        new = F.filter(here, lambda k, i: F.col("last").isNull() | (k["idx"] != F.get(last, i)["idx"]))
        return before.select("p", "d", F.inline(new))
    if mode == "enclosing":
        return rows.select("p", "d", F.inline(dyadic.enclosing(F.col("start_tag"), F.col("end_tag"), l))).distinct()
    pieces = rows.select("p", "d", F.inline(dyadic.cover(F.col("start_tag"), F.col("end_tag"), l)))
    return pieces.select("p", "d", F.inline(dyadic.ancestors(F.col("lvl"), F.col("idx"), l))).distinct()


def probe_anc_exact(b: DataFrame, a: DataFrame, l: int, test: str = "cover") -> DataFrame:
    """Rows of b each of whose pieces (or whose start) has a container among a's pieces, or-self; without hashing."""
    keys = anc_keys(a, l)
    piece = F.array(F.struct(F.lit(0).alias("lvl"), (F.col("start_tag") - 1).cast("long").alias("idx"))) if test == "start" else dyadic.cover(F.col("start_tag"), F.col("end_tag"), l)
    pieces = b.select(*SID, F.posexplode(piece).alias("piece", "k"))
    up = pieces.select(*SID, "piece", F.inline(dyadic.ancestors(F.col("k.lvl"), F.col("k.idx"), l)))
    found = up.join(keys, ["p", "d", "lvl", "idx"], "left_semi").select(*SID, "piece").distinct()
    need = pieces.groupBy(*SID).agg(F.count("*").alias("need"))
    have = found.groupBy(*SID).agg(F.count("*").alias("have"))
    return have.join(need, list(SID)).where("have = need").select(*SID)


def probe_desc_exact(a: DataFrame, b: DataFrame, l: int, mode: str = "start") -> DataFrame:
    """Rows of a some piece of whose cover is among b's containers; without hashing."""
    keys = desc_keys(b, l, mode)
    pieces = a.select(*SID, F.inline(dyadic.cover(F.col("start_tag"), F.col("end_tag"), l)))
    return pieces.join(keys, ["p", "d", "lvl", "idx"], "left_semi").select(*SID).distinct()


@dataclass
class StructFilter:
    """A built filter: its bits and what a prober has to know.

    Of one shard, it is one array of bits at any size, as rows ``at, bits`` (bytes from ``at * PIECE_BYTES`` on, where any is set). Of more
    shards, each is an array by itself with the keys of its documents, as rows ``shard, word_ix, bits``; answers then depend on the number.
    """

    stored: DataFrame
    side: str
    l: int
    max_lvl: int
    n_keys: int
    n_bits: int
    k: int
    c: int | None
    fp: float
    shards: int

    @property
    def bytes(self) -> int:
        return self.shards * math.ceil(self.n_bits / 8) + HEADER_BYTES

    @property
    def words(self) -> DataFrame:
        """``shard, word_ix, bits``: 32 bits a word, those that are not zero."""
        if self.shards > 1:
            return self.stored

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for at, bits in zip(batch.column("at").to_pylist(), batch.column("bits"), strict=True):
                    words = np.frombuffer(bits.as_buffer(), dtype="<u4")
                    ix = np.flatnonzero(words)
                    yield pa.record_batch({"shard": np.zeros(len(ix), dtype=np.int32), "word_ix": (ix + at * (PIECE_BYTES // 4)).astype(np.int32), "bits": words[ix].astype(np.int64)})

        return self.stored.mapInArrow(run, "shard int, word_ix int, bits long")


def _hashes(keys: DataFrame, c: int | None) -> DataFrame:
    """``n, top, h``: first hashes of many traced keys a row, four bytes each, with their count and greatest level."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            p, d, lvl, idx = (batch.column(i).to_numpy().astype(np.int64) for i in range(4))
            traces = np.ceil(1 + lvl / c).astype(np.int64) if c else np.ones(len(lvl), dtype=np.int64)
            row = np.repeat(np.arange(len(lvl)), traces)
            trace = np.arange(len(row)) - np.repeat(np.cumsum(traces) - traces, traces) + 1
            h = bloom.hash1(p[row], d[row], lvl[row], idx[row], trace)
            yield pa.record_batch({"n": [len(h)], "top": pa.array([int(lvl.max())], pa.int32()), "h": [h.astype("<u4").tobytes()]})

    return keys.select("p", "d", "lvl", "idx").mapInArrow(run, "n long, top int, h binary")


def _bits(hashes: DataFrame, n: int, n_bits: int, k: int) -> DataFrame:
    """``at, bits`` of the hashes: each task sets the bits of its own hashes in a range of the array, then the tasks' arrays are OR-ed piece by piece."""
    size = -(-n_bits // 8)
    tasks = max(1, min(hashes.sparkSession.sparkContext.defaultParallelism, 4 * n // max(size, SHARD_BYTES)))
    per_range = max(1, 2 * SHARD_BYTES // PIECE_BYTES) * PIECE_BYTES

    def setter(low: int, high: int):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            words = np.zeros(-(-(high - low) // PIECE_BYTES) * PIECE_BYTES, dtype=np.uint8)
            for batch in batches:
                for value in batch.column("h"):
                    bloom.set_bits(words, np.frombuffer(value.as_py(), dtype="<u4").astype(np.int64), k, n_bits, 8 * low, 8 * high)
            for i in range(0, len(words), PIECE_BYTES):
                piece = words[i : i + PIECE_BYTES]
                if piece.any():
                    piece = piece[: -(-min(PIECE_BYTES, size - low - i) // 4) * 4]
                    yield pa.record_batch({"at": pa.array([(low + i) // PIECE_BYTES], pa.int32()), "bits": [piece.tobytes()]})

        return run

    def either(pdf: pd.DataFrame) -> pd.DataFrame:
        words = np.frombuffer(pdf["bits"].iloc[0], dtype=np.uint8).copy()
        for other in pdf["bits"].iloc[1:]:
            words |= np.frombuffer(other, dtype=np.uint8)
        return pd.DataFrame({"at": pdf["at"].iloc[:1], "bits": [words.tobytes()]})

    few = hashes.select("h").coalesce(tasks)
    out = reduce(DataFrame.unionByName, [few.mapInArrow(setter(low, min(size, low + per_range)), "at int, bits binary") for low in range(0, size, per_range)])
    return cut(out if tasks == 1 else out.groupBy("at").applyInPandas(either, "at int, bits binary"))


@dataclass
class Hashed:
    """First hashes of a list's traced keys, written once; filters of several rates can be made of them."""

    hashes: DataFrame
    side: str
    l: int
    c: int | None
    n_keys: int
    max_lvl: int


def hashed(keys: DataFrame, side: str, l: int, c: int | None) -> Hashed:
    hashes = cut(_hashes(keys, c))
    n, top = hashes.agg(F.coalesce(F.sum("n"), F.lit(0)), F.coalesce(F.max("top"), F.lit(-1))).first()
    return Hashed(hashes, side, l, c, n, top)


def one_array(h: Hashed, fp: float, n_bits: int | None = None) -> StructFilter:
    """The filter of the keys as one array of bits."""
    bits, k = bloom.size(h.n_keys, fp)
    if n_bits is not None:
        bits, k = n_bits, max(1, round(n_bits / max(h.n_keys, 1) * math.log(2)))
    return StructFilter(_bits(h.hashes, h.n_keys, bits, k), h.side, h.l, h.max_lvl, h.n_keys, bits, k, h.c, fp, 1)


def _built(keys: DataFrame, side: str, fp: float, l: int, c: int | None, shards: int | None, n_bits: int | None = None) -> StructFilter:
    """The filter of the keys. Without ``shards`` there are as many as keep each below ``SHARD_BYTES``."""
    h = hashed(keys, side, l, c)
    shards = shards or max(1, -(-bloom.size(h.n_keys, fp)[0] // (8 * SHARD_BYTES)))
    if shards == 1:
        return one_array(h, fp, n_bits)
    bits, k = bloom.size(-(-h.n_keys // shards), fp)
    if n_bits is not None:
        bits, k = n_bits, max(1, round(n_bits * shards / max(h.n_keys, 1) * math.log(2)))
    traced = keys.select("p", "d", "lvl", "idx", F.explode(F.sequence(F.lit(1), psi_column(F.col("lvl"), c))).alias("trace"))
    return StructFilter(bloom.build(traced, k, bits, shards), side, l, h.max_lvl, h.n_keys, bits, k, c, fp, shards)


def build_anc(rows: DataFrame, fp: float, l: int, c: int | None = 4, shards: int | None = None, n_bits: int | None = None) -> StructFilter:
    return _built(anc_keys(rows, l), "anc", fp, l, c, shards, n_bits)


def build_desc(rows: DataFrame, fp: float, l: int, mode: str = "start", shards: int | None = None) -> StructFilter:
    return _built(desc_keys(rows, l, mode), "desc", fp, l, None, shards)


def build_doc(rows: DataFrame, fp: float, shards: int | None = None) -> StructFilter:
    """The conventional filter that knows documents only."""
    return _built(rows.select("p", "d", F.lit(0).alias("lvl"), F.lit(0).cast("long").alias("idx")).distinct(), "doc", fp, 0, None, shards)


def np_cover(x: np.ndarray, y: np.ndarray, l: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, lvl, idx) of all cover pieces of the intervals."""
    row, lvl, idx = [], [], []
    at = np.arange(len(x))
    for j in range(l + 1):
        left, right = (x - 1 + (1 << j) - 1) >> j, y >> j
        inside = left < right
        if j == l:
            n = np.maximum(right - left, 0)
            row.append(np.repeat(at, n))
            lvl.append(np.full(int(n.sum()), j))
            idx.append(np.repeat(left, n) + np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n))
            continue
        picks = [(inside & (left & 1 == 1), left), (inside & (right & 1 == 1), right - 1)]
        for keep, value in picks:
            row.append(at[keep])
            lvl.append(np.full(int(keep.sum()), j))
            idx.append(value[keep])
    return np.concatenate(row), np.concatenate(lvl), np.concatenate(idx)


def np_keep(f: StructFilter | dict, words: np.ndarray, p, d, start, end, test: str = "cover") -> np.ndarray:
    """Which of the postings the filter lets pass."""
    g = f if isinstance(f, dict) else vars(f)
    n = len(p)
    if g["side"] == "doc":
        return bloom.contains(words, bloom.hash1(p, d, 0, 0, 1), g["k"], g["n_bits"])
    if test == "start" and g["side"] == "anc":
        row, lvl, idx = np.arange(n), np.zeros(n, dtype=np.int64), start - 1
    else:
        row, lvl, idx = np_cover(start, end, g["l"])
    if g["side"] == "desc":
        hit = bloom.contains(words, bloom.hash1(p[row], d[row], lvl, idx, 1), g["k"], g["n_bits"])
        return np.bincount(row[hit], minlength=n) > 0
    ok = np.zeros(len(row), dtype=bool)
    for j in range(g["max_lvl"] + 1):
        at = np.flatnonzero((lvl <= j) & ~ok)
        hit = np.ones(len(at), dtype=bool)
        for t in range(1, psi(j, g["c"]) + 1):
            hit &= bloom.contains(words, bloom.hash1(p[row[at]], d[row[at]], j, idx[at] >> (j - lvl[at]), t), g["k"], g["n_bits"])
        ok[at] |= hit
    return np.bincount(row[~ok], minlength=n) == 0


def probe(rows: DataFrame, f: StructFilter, test: str = "cover") -> DataFrame:
    """Rows that the filter lets pass; of several shards, rows and filter words meet by shard."""
    meta = {k: v for k, v in vars(f).items() if k != "stored"}
    if f.shards > 1:
        placed = rows.select(*SID, bloom.shard_of(F.col("p").cast("long"), F.col("d"), f.shards).cast("int").alias("shard"))
        return _probe_by_shard(placed, f, meta, test)
    if f.bytes > SENT_BYTES:
        return _probe_behind(rows.select(*SID), f, meta, test)
    # A small filter goes along with the tasks, packed; each worker reads it once.
    packed = bytearray(-(-f.n_bits // 32) * 4)
    for at, bits in f.stored.toLocalIterator():
        packed[at * PIECE_BYTES : at * PIECE_BYTES + len(bits)] = bits
    sent = rows.sparkSession.sparkContext.broadcast(bytes(packed))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = np.frombuffer(sent.value, dtype="<u4")
        for batch in batches:
            p, d, start, end = (batch.column(i).to_numpy().astype(np.int64) for i in range(4))
            yield batch.filter(pa.array(np_keep(meta, words, p, d, start, end, test)))

    return rows.select(*SID).mapInArrow(run, "p int, d long, start_tag int, end_tag int, lev int")


def _probe_by_shard(placed: DataFrame, f: StructFilter, meta: dict, test: str) -> DataFrame:
    """Each shard's words, packed into one row, go ahead of its postings; a task holds one shard's filter and one batch of postings."""
    n_bits = f.n_bits
    size = n_bits // 32 + 1

    def pack(pdf: pd.DataFrame) -> pd.DataFrame:
        words = bloom.dense(pdf["word_ix"].to_numpy(dtype=np.int64), pdf["bits"].to_numpy(dtype=np.int64), n_bits)
        return pd.DataFrame({"shard": pdf["shard"].iloc[:1], "words": [words.astype("<u4").tobytes()]})

    none = [F.lit(None).cast(t).alias(c) for c, t in placed.dtypes if c != "shard"]
    filters = f.words.groupBy("shard").applyInPandas(pack, "shard int, words binary")
    filters = filters.select("shard", F.explode(F.sequence(F.lit(0), F.lit(SPLITS - 1))).alias("split"), F.lit(0).alias("kind"), *none, "words")
    split = F.pmod(F.xxhash64("p", "d", "start_tag"), F.lit(SPLITS)).cast("int")
    asked = placed.select("shard", split.alias("split"), F.lit(1).alias("kind"), *SID, F.lit(None).cast("binary").alias("words"))
    stream = filters.unionByName(asked).repartition("shard", "split").sortWithinPartitions("shard", "split", "kind")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, at = np.zeros(size, dtype=np.int64), None
        for batch in batches:
            shard, kind = batch.column("shard").to_numpy(), batch.column("kind").to_numpy()
            cuts = np.flatnonzero((np.diff(shard) != 0) | (np.diff(kind) != 0)) + 1
            for a, b in zip([0, *cuts.tolist()], [*cuts.tolist(), len(shard)], strict=True):
                if a == b:
                    continue
                if kind[a] == 0:
                    words, at = np.frombuffer(batch.column("words")[a].as_py(), dtype="<u4").astype(np.int64), shard[a]
                    continue
                if at != shard[a]:  # a shard without keys lets nothing pass
                    words, at = np.zeros(size, dtype=np.int64), shard[a]
                part = batch.slice(a, b - a).select(list(SID))
                p, d, start, end = (part.column(c).to_numpy().astype(np.int64) for c in ("p", "d", "start_tag", "end_tag"))
                yield part.filter(pa.array(np_keep(meta, words, p, d, start, end, test)))

    return stream.mapInArrow(run, "p int, d long, start_tag int, end_tag int, lev int")


def _probe_behind(rows: DataFrame, f: StructFilter, meta: dict, test: str) -> DataFrame:
    """The filter goes ahead of the postings of each of as many tasks as run at once; a task keeps it in an unnamed file, not in memory."""
    size = -(-f.n_bits // 32) * 4
    splits = rows.sparkSession.sparkContext.defaultParallelism
    none = [F.lit(None).cast(t).alias(c) for c, t in rows.dtypes]
    ahead = f.stored.select(F.explode(F.sequence(F.lit(0), F.lit(splits - 1))).alias("split"), "at", *none, "bits")
    split = F.pmod(F.xxhash64("p", "d", "start_tag"), F.lit(splits)).cast("int")
    asked = rows.select(split.alias("split"), F.lit(None).cast("int").alias("at"), *SID, F.lit(None).cast("binary").alias("bits"))
    stream = ahead.unionByName(asked).repartition(splits, "split").sortWithinPartitions("split", F.col("at").asc_nulls_last())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept = words = seen = None
        for batch in batches:
            split, mine = batch.column("split").to_numpy(), batch.column("at").is_valid().to_numpy(zero_copy_only=False)
            cuts = np.flatnonzero((np.diff(split) != 0) | (np.diff(mine) != 0)) + 1
            for a, b in zip([0, *cuts.tolist()], [*cuts.tolist(), len(split)], strict=True):
                if a == b:
                    continue
                if split[a] != seen:
                    kept, words, seen = tempfile.TemporaryFile(), None, split[a]
                    kept.truncate(size)
                if mine[a]:
                    for at, bits in zip(batch.column("at")[a:b].to_pylist(), batch.column("bits")[a:b], strict=True):
                        kept.seek(at * PIECE_BYTES)
                        kept.write(memoryview(bits.as_buffer()))
                    continue
                if words is None:
                    kept.flush()
                    words = np.frombuffer(mmap.mmap(kept.fileno(), size, access=mmap.ACCESS_READ), dtype="<u4")
                part = batch.slice(a, b - a).select(list(SID))
                p, d, start, end = (part.column(c).to_numpy().astype(np.int64) for c in ("p", "d", "start_tag", "end_tag"))
                yield part.filter(pa.array(np_keep(meta, words, p, d, start, end, test)))

    return stream.mapInArrow(run, "p int, d long, start_tag int, end_tag int, lev int")


def key_counts(postings: DataFrame, l: int) -> DataFrame:
    """Cover pieces per list: additive over batches, so kept up as postings arrive."""
    return postings.groupBy("kind", "term").agg(F.sum(dyadic.cover_size(F.col("start_tag"), F.col("end_tag"), l)).cast("long").alias("n_keys"))


def bound_conjunctive(fp: float, l: int, c: int | None, k: int = 1) -> float:
    """Bound on a false pass of the ancestor side: some level answers falsely, all its traces at once; k uncovered pieces."""
    clear = math.prod(1 - fp ** psi(j, c) for j in range(l + 1))
    return (1 - clear) ** k


def bound_printed(fp: float, l: int, c: int | None, k: int = 1) -> float:
    """The looser form, in which each trace may answer falsely by itself."""
    clear = math.prod((1 - fp) ** psi(j, c) for j in range(l + 1))
    return (1 - clear) ** k


def bound_desc(fp: float, pieces: int) -> float:
    return 1 - (1 - fp) ** pieces


def level_effect(fp: float, c: int | None, l: int) -> list[float]:
    """Weight of each level's false answers: the positions under an interval times the rate of all traces."""
    return [2**j * fp ** psi(j, c) for j in range(l + 1)]


def frame_of(spark, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(pd.DataFrame(rows, columns=[x.split()[0] for x in schema.split(", ")]), schema)
