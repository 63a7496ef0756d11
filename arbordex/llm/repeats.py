"""Removal of repeated byte strings by bucket-pointer refinement over anchored suffixes.

A byte goes if it is covered by a string of ``length`` bytes that also starts anywhere else. The refinement of suffix buckets
decides that, dealt out over a cluster:

* Initial buckets. A start ``p`` belongs to the place, among the q-grams (q is a third of the length) of the string at ``p``, of the
  least q-gram digest, the first of equals. Equal strings have it at equal offsets, so they meet in one q-gram bucket. All
  starts with one such place are a run of text positions; one row per run enters, not one per suffix.
* A bit map of the q-grams that several runs have (at most 32 MB) goes along with the tasks, so that most of the other runs are
  neither digested nor moved. It may let too many through, never too few.
* Runs that repeat each other as a whole (equal 128-bit digests of all that their strings cover) fall into one class, found
  by aggregation; one of them stands for the class from here on. Buckets with one run end here.
* The runs that are left are refined on their bytes: positions carry bucket identifiers, first by 8 bytes, and a bucket is
  sorted on its members' identifiers and those at the later offset up to which they are known. The identifiers that come out
  replace the old ones and serve as the keys of the next, deeper sort, so that the depth doubles; a bucket with one member is
  done. What shares a bucket at full depth is equal byte by byte.
* A bucket with more than ``BUCKET`` classes is not gathered: its strings are counted by their 128-bit digests.

The same refinement runs over words (split at white space, by their 64-bit digests) for ``n_passages``, the maximal runs of over 50 words
that also stand elsewhere, same document included; they remove nothing. Texts are taken as UTF-8 bytes, null as empty; no string crosses a
document. Nothing is capped. Rows with the same id and text repeat each other and get equal results; a null id stays null.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from arbordex.llm.common import spread_join, written

LENGTH, PASSAGE = 400, 51
#: Units that are hashed at a time, classes of a bucket that one task refines, and units that it refines at a time.
BLOCK, BUCKET, SORTED = 1 << 18, 4096, 1 << 20
#: Bits of the map of shared q-grams: so many a q-gram, but at most MAP_BITS (32 MB); bits of a part that one row carries.
BITS_EACH, MAP_BITS, PART_BITS = 16, 1 << 28, 1 << 18
_BASE = 0x9E3779B97F4A7C15
_U = np.uint64
_POS = _U(20)
#: What a string is made of.
BYTES, WORDS = 0, 1
_SPACE = np.zeros(256, dtype=bool)
_SPACE[list(b" \t\n\x0b\x0c\r")] = True


class Digests:
    """Digests of all windows of a block from prefix sums, modulo 2**64; independent of the place in the block."""

    def __init__(self, size: int):
        ones = np.ones(1, dtype=np.uint64)
        self.power = np.concatenate([ones, np.cumprod(np.full(size, _BASE, dtype=np.uint64))])
        self.inverse = np.concatenate([ones, np.cumprod(np.full(size, pow(_BASE, -1, 1 << 64), dtype=np.uint64))])

    def sums(self, data: np.ndarray) -> np.ndarray:
        return np.concatenate([np.zeros(1, dtype=np.uint64), np.cumsum((data.astype(np.uint64) + _U(1)) * self.power[: len(data)])])

    def windows(self, sums: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mixed((sums[end] - sums[start]) * self.inverse[start])


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> _U(31))) * _U(0xBF58476D1CE4E5B9)
    return x ^ (x >> _U(29))


_digests: dict[int, Digests] = {}


def digests(size: int) -> Digests:
    size = max(size, BLOCK + 4096)
    if size not in _digests:
        _digests.clear()
        _digests[size] = Digests(size)
    return _digests[size]


def units(text: bytes, kind: int) -> np.ndarray:
    """The bytes of a text, or the 64-bit digests of its words."""
    data = np.frombuffer(text, dtype=np.uint8)
    if kind == BYTES or not len(data):
        return data if kind == BYTES else np.zeros(0, dtype=np.uint64)
    edge = np.diff(np.r_[True, _SPACE[data], True].astype(np.int8))
    start, end = np.flatnonzero(edge < 0), np.flatnonzero(edge > 0)
    out = np.zeros(len(start), dtype=np.uint64)
    for a in range(0, len(data), BLOCK):  # words by the block that they start in
        inside = slice(*np.searchsorted(start, [a, a + BLOCK]))
        if inside.start < inside.stop:
            stop = int(end[inside][-1])
            d = digests(stop - a)
            out[inside] = d.windows(d.sums(data[a:stop]), start[inside] - a, end[inside] - a)
    return out


def _blocks(texts: list[np.ndarray], length: int) -> Iterator[tuple[np.ndarray, list[tuple[int, int, int, int]]]]:
    """Units of about BLOCK at a time and, for each text in them, (text, offset in the text, start and end in the block)."""
    data: list[np.ndarray] = []
    bounds, n = [], 0
    for i, text in enumerate(texts):
        for a in range(0, max(len(text) - length + 1, 0), BLOCK):
            part = text[a : a + BLOCK + length - 1]
            if n and n + len(part) > BLOCK + length:
                yield np.concatenate(data), bounds
                data, bounds, n = [], [], 0
            bounds.append((i, a, n, n + len(part)))
            data.append(part)
            n += len(part)
    if bounds:
        yield np.concatenate(data), bounds


def runs(texts: list[np.ndarray], length: int = LENGTH, digest: bool = True, keep: Callable[[np.ndarray], np.ndarray] | None = None) -> tuple[np.ndarray, ...]:
    """For each run of starts with one place of the least q-gram: text, first and last start, the q-gram's digest, two halves of the digest of all that the run covers (0 without ``digest``).

    ``keep`` tells from the q-grams' digests which runs are asked for (all without it).
    """
    q = max(length // 3, 1)
    width = length - q + 1
    out: list[list[np.ndarray]] = [[], [], [], [], [], []]
    for data, bounds in _blocks(texts, length):
        d = digests(len(data))
        sums = d.sums(data)
        n = len(data) - q + 1
        grams = mixed((sums[q:] - sums[:-q]) * d.inverse[:n])
        keys = (grams >> _POS << _POS) | np.arange(n, dtype=np.uint64)
        grid = np.concatenate([keys, np.full(-n % width, np.iinfo(np.uint64).max, dtype=np.uint64)]).reshape(-1, width)
        ahead = np.minimum.accumulate(grid, axis=1).ravel()
        behind = np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].ravel()
        starts = n - width + 1
        least = (np.minimum(behind[:starts], ahead[width - 1 : width - 1 + starts]) & _U((1 << 20) - 1)).astype(np.int64)
        first = np.array([s for _, _, s, _ in bounds])
        count = np.array([e - s - length + 1 for _, _, s, e in bounds])
        owner = np.repeat(np.arange(len(bounds)), count)
        at = np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count) + first[owner]
        place = least[at]
        begins = np.flatnonzero(np.r_[True, (place[1:] != place[:-1]) | (owner[1:] != owner[:-1])])
        ends = np.r_[begins[1:], len(at)] - 1
        if keep is not None:
            asked = keep(grams[place[begins]])
            begins, ends = begins[asked], ends[asked]
        lo, hi, who = at[begins], at[ends], owner[begins]
        raw, size = data.tobytes(), data.itemsize
        whole = b"".join([xxhash.xxh3_128_digest(raw[a:b]) for a, b in zip((lo * size).tolist(), ((hi + length) * size).tolist(), strict=True)]) if digest else b""
        whole = np.frombuffer(whole, dtype=np.uint64).reshape(-1, 2) if digest else np.zeros((len(lo), 2), dtype=np.uint64)
        shift = np.array([a - s for _, a, s, _ in bounds])[who]
        for column, values in zip(out, (np.array([i for i, *_ in bounds])[who], lo + shift, hi + shift, grams[place[begins]], whole[:, 0], whole[:, 1]), strict=True):
            column.append(values)
    empty = np.zeros(0, dtype=np.int64)
    return tuple(np.concatenate(c) if c else (empty if k < 3 else empty.view(np.uint64)) for k, c in enumerate(out))


@lru_cache(maxsize=8)
def schedule(first: int, length: int) -> tuple[tuple[int, ...], tuple[tuple[int, ...], ...]]:
    """Depths that the refinement goes through, and for each the offsets from a start at which identifiers of that depth are looked at."""
    depths = [first]
    while depths[-1] < length:
        depths.append(min(2 * depths[-1], length))
    needed: list[tuple[int, ...]] = [(0,)]
    for d, after in zip(depths[-2::-1], depths[:0:-1], strict=True):
        needed.append(tuple(sorted({o + s for o in needed[-1] for s in (0, after - d)})))
    return tuple(depths), tuple(reversed(needed))


def refine(pieces: list[np.ndarray], bucket: np.ndarray, length: int) -> np.ndarray:
    """For all starts of all pieces, in order: whether another start of the bucket has the same ``length`` units.

    A piece with n starts has ``n + length - 1`` units; ``bucket`` numbers the buckets of the pieces.
    """
    sizes = np.array([len(x) for x in pieces])
    starts = sizes - length + 1
    begin = np.cumsum(sizes) - sizes
    data = np.concatenate(pieces)
    if data.dtype == np.uint8:
        first = min(8, length)
        padded = np.concatenate([data, np.zeros(first, dtype=np.uint8)]).astype(np.uint64)
        value = np.zeros(len(data), dtype=np.uint64)
        for k in range(first):
            value |= padded[k : k + len(data)] << _U(8 * k)
    else:
        first, value = 1, data
    depths, needed = schedule(first, length)

    def wanted(offsets: tuple[int, ...]) -> np.ndarray:
        change = np.zeros(len(data) + 1, dtype=np.int32)
        for o in offsets:
            change[begin + o] += 1
            change[begin + o + starts] -= 1
        return np.cumsum(change[:-1]) > 0

    at = np.flatnonzero(wanted(needed[0]))
    _, name = np.unique(value[at], return_inverse=True)
    _, name, count = np.unique(np.repeat(bucket, sizes)[at] * (len(at) + 1) + name, return_inverse=True, return_counts=True)
    ident = np.zeros(len(data), dtype=np.int64)
    ident[at] = name
    top = len(count)
    is_open = np.zeros(len(data), dtype=bool)
    is_open[at] = count[name] > 1
    for d, after, offsets in zip(depths, depths[1:], needed[1:], strict=False):
        at = np.flatnonzero(is_open & wanted(offsets))
        # Sorted on the identifiers at the later offset; a member whose bucket is done keeps its own, which no other has.
        _, name, count = np.unique(ident[at] * top + ident[at + (after - d)], return_inverse=True, return_counts=True)
        ident[at] = top + name
        top += len(count)
        is_open[at] = count[name] > 1
    own = np.arange(starts.sum()) - np.repeat(np.cumsum(starts) - starts, starts) + np.repeat(begin, starts)
    return is_open[own]


def _small(batches: Iterator[pa.RecordBatch], rows: int) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for a in range(0, batch.num_rows, rows):
            yield batch.slice(a, rows)


def _bytes(column: pa.Array) -> list[bytes]:
    return column.cast(pa.binary()).to_pylist()


def _signed(x: np.ndarray) -> pa.Array:
    return pa.array(np.ascontiguousarray(x).view(np.int64))


Levels = list[tuple[int, int]]


def shared_map(shared: DataFrame) -> np.ndarray:
    """Bits, a power of two of them, one of which is set for each ``gram``: at its lowest digits."""
    size = PART_BITS
    wished = min(BITS_EACH * shared.count(), MAP_BITS)
    while size < wished:
        size *= 2

    def parts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        made: dict[int, np.ndarray] = {}
        for batch in batches:
            part, bit = (batch.column(k).to_numpy(zero_copy_only=False) for k in (0, 1))
            for p in np.unique(part).tolist():
                made.setdefault(p, np.zeros(PART_BITS, dtype=bool))[bit[part == p]] = True
        for p, bits in made.items():
            yield pa.RecordBatch.from_arrays([pa.array([p], pa.int64()), pa.array([np.packbits(bits, bitorder="little").tobytes()], pa.binary())], names=["part", "bits"])

    at = F.col("gram").bitwiseAND(F.lit(size - 1))
    cut = shared.select(F.floor(at / PART_BITS).cast("long").alias("part"), (at % PART_BITS).alias("bit"))
    out = np.zeros(size // 8, dtype=np.uint8)
    for row in cut.repartition("part").mapInArrow(parts, "part long, bits binary").collect():  # at most MAP_BITS in all
        a = row.part * (PART_BITS // 8)
        out[a : a + PART_BITS // 8] = np.frombuffer(row.bits, dtype=np.uint8)
    return out


def in_map(bits: np.ndarray, gram: np.ndarray) -> np.ndarray:
    at = gram & _U(8 * len(bits) - 1)
    return (bits[at >> _U(3)] >> (at & _U(7)).astype(np.uint8)) & 1 > 0


def repeated_starts(rows: DataFrame, levels: Levels) -> DataFrame:
    """``doc, th, kind, lo, hi``: ranges of starts of repeated strings; ``rows`` has ``doc, th, text`` and may have more, a level is (kind, length)."""

    def found_runs(batch: pa.RecordBatch, column: int, digest: bool, bits: np.ndarray | None = None) -> Iterator[tuple[int, tuple[np.ndarray, ...]]]:
        texts = _bytes(batch.column(column))
        for kind, length in levels:
            keep = None if bits is None else lambda gram, kind=kind: in_map(bits, gram if kind == BYTES else ~gram)
            who, lo, hi, gram, *whole = runs([units(t, kind) for t in texts], length, digest, keep)
            yield kind, (who, lo, hi, gram if kind == BYTES else ~gram, *whole)

    def anchors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _small(batches, 256):
            for _, (_, _, _, gram, *_) in found_runs(batch, 0, False):
                yield pa.RecordBatch.from_arrays([_signed(gram)], names=["gram"])

    def placed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _small(batches, 256):
            for kind, (who, lo, hi, gram, w1, w2) in found_runs(batch, 2, True, known.value):
                at = pa.array(who)
                yield pa.RecordBatch.from_arrays([batch.column(0).take(at), batch.column(1).take(at), pa.array(np.full(len(who), kind), pa.int32()), pa.array(lo), pa.array(hi), _signed(gram), _signed(w1), _signed(w2)], names=["doc", "th", "kind", "lo", "hi", "gram", "w1", "w2"])

    long_enough = rows.where(F.octet_length("text") >= min(n if kind == BYTES else 2 * n - 1 for kind, n in levels))
    # Buckets with one run end here: only their q-grams have been counted.
    shared = written(long_enough.select("text").mapInArrow(anchors, "gram long").groupBy("gram").agg(F.count("*").alias("n")).where("n > 1"))
    # The map spares most of the others the exchange; what it lets through the join decides.
    known = rows.sparkSession.sparkContext.broadcast(shared_map(shared))
    members = long_enough.select("doc", "th", "text").mapInArrow(placed, "doc long, th long, kind int, lo long, hi long, gram long, w1 long, w2 long")
    members = written(spread_join(members, shared, ["gram"], "n").drop("n"))
    key = ["gram", "w1", "w2"]
    classes = written(members.groupBy(*key).agg(F.count("*").alias("n"), F.min(F.struct("doc", "th", "kind", "lo", "hi")).alias("at")))
    found = spread_join(members, classes.where("n > 1").select(*key, "n"), key, "n").select("doc", "th", "kind", "lo", "hi")
    # To be refined: runs equal to no other, and one of each class of the same bucket.
    buckets = classes.groupBy("gram").agg(F.count("*").alias("classes"), F.count_if(F.col("n") == 1).alias("single")).where("classes > 1 AND single > 0").select("gram", "classes")
    buckets = written(buckets)
    todo = spread_join(classes.select("gram", "at.*", (F.col("n") == 1).alias("ask")), buckets, ["gram"], "classes")
    wanted = todo.groupBy("doc", "th").agg(F.collect_list(F.struct("gram", "kind", "lo", "hi", "classes", "ask")).alias("runs"))
    some_hot = not buckets.where(F.col("classes") > BUCKET).isEmpty()
    # All columns of the rows go along: the caller's join of the rows with the ranges then takes the same exchange of the texts.
    with_text = rows.join(wanted, ["doc", "th"]).select("doc", "th", "text", "runs", *[c for c in rows.columns if c not in ("doc", "th", "text")])
    return found.unionByName(_refined(with_text, levels, some_hot))


_PIECE = "gram long, doc long, th long, kind int, lo long, ask boolean, hot boolean, piece binary"
_FOUND = "doc long, th long, kind int, lo long, hi long"


def _ranges(doc: list, th: list, kind: list, lo: list, hits: list[np.ndarray]) -> pa.RecordBatch:
    """Maximal ranges of hit starts of each piece."""
    who, first, last = [], [], []
    for i, hit in enumerate(hits):
        at = np.flatnonzero(hit)
        if len(at):
            cut = np.flatnonzero(np.diff(at) > 1)
            first.append(at[np.r_[0, cut + 1]] + lo[i])
            last.append(at[np.r_[cut, len(at) - 1]] + lo[i])
            who.append(np.full(len(first[-1]), i))
    who, first, last = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (who, first, last))
    at = pa.array(who.astype(np.int64))
    return pa.RecordBatch.from_arrays([pa.array(doc, pa.int64()).take(at), pa.array(th, pa.int64()).take(at), pa.array(kind, pa.int32()).take(at), pa.array(first.astype(np.int64)), pa.array(last.astype(np.int64))], names=["doc", "th", "kind", "lo", "hi"])


def _refined(wanted: DataFrame, levels: Levels, some_hot: bool) -> DataFrame:
    """Ranges of repeated starts among the wanted runs: bucket by bucket on their units, by counted digests where a bucket is too large for one task."""
    length_of = dict(levels)
    names = [x.split()[0] for x in _PIECE.split(", ")]
    kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.bool_(), pa.bool_(), pa.binary()]

    def pieces(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _small(batches, 64):
            out: list[list] = [[] for _ in names]
            for doc, th, text, todo in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), _bytes(batch.column(2)), batch.column(3).to_pylist(), strict=True):
                cut = {kind: units(text, kind) for kind in {r["kind"] for r in todo}}
                for r in todo:
                    piece = cut[r["kind"]][r["lo"] : r["hi"] + length_of[r["kind"]]].tobytes()
                    for column, value in zip(out, (r["gram"], doc, th, r["kind"], r["lo"], r["ask"], r["classes"] > BUCKET, piece), strict=True):
                        column.append(value)
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds, strict=True)], names=names)

    def sort(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list] = [[] for _ in range(6)]  # gram, doc, th, lo, ask, piece of whole buckets of one kind
        size, now = 0, BYTES

        def result(upto: int) -> pa.RecordBatch:
            gram, doc, th, lo, ask, piece = (c[:upto] for c in held)
            for c in held:
                del c[:upto]
            length = length_of[now]
            starts = np.array([len(x) for x in piece]) - length + 1
            hit = refine(piece, np.unique(np.array(gram, dtype=np.int64), return_inverse=True)[1], length)
            hits = [h if a else h[:0] for h, a in zip(np.split(hit, np.cumsum(starts)[:-1]), ask, strict=True)]
            return _ranges(doc, th, [now] * upto, lo, hits)

        for batch in _small(batches, 1024):
            gram, doc, th, kind, lo, ask, _, piece = (c.to_pylist() for c in batch.columns)
            for g, d, t, k, low, a, p in zip(gram, doc, th, kind, lo, ask, piece, strict=True):
                if held[0] and g != held[0][-1] and (k != now or size >= SORTED):
                    yield result(len(held[0]))
                    size = 0
                now = k
                p = np.frombuffer(p, dtype=np.uint8 if k == BYTES else np.uint64)
                size += len(p)
                for column, value in zip(held, (g, d, t, low, a, p), strict=True):
                    column.append(value)
        if held[0]:
            yield result(len(held[0]))

    def strings(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _small(batches, 256):
            rows, start, names_ = [], [], []
            for i, (kind, lo, piece) in enumerate(zip(batch.column(3).to_pylist(), batch.column(4).to_pylist(), batch.column(7).to_pylist(), strict=True)):
                size = 1 if kind == BYTES else 8
                width = length_of[kind] * size
                n = (len(piece) - width) // size + 1
                names_ += [xxhash.xxh3_128_digest(piece[a * size : a * size + width]) for a in range(n)]
                rows.append(np.full(n, i))
                start.append(np.arange(n) + lo)
            at = pa.array(np.concatenate(rows) if rows else np.zeros(0, np.int64))
            h = np.frombuffer(b"".join(names_), dtype=np.int64).reshape(-1, 2)
            yield pa.RecordBatch.from_arrays([*(batch.column(c).take(at) for c in (1, 2, 3, 5)), pa.array(np.concatenate(start) if start else np.zeros(0, np.int64)), pa.array(np.ascontiguousarray(h[:, 0])), pa.array(np.ascontiguousarray(h[:, 1]))], names=["doc", "th", "kind", "ask", "lo", "h1", "h2"])

    made = wanted.mapInArrow(pieces, _PIECE)
    if some_hot:
        made = written(made)
    small = made.where("NOT hot").repartition("kind", "gram").sortWithinPartitions("kind", "gram").mapInArrow(sort, _FOUND)
    if not some_hot:
        return small
    single = written(made.where("hot").mapInArrow(strings, "doc long, th long, kind int, ask boolean, lo long, h1 long, h2 long"))
    again = single.groupBy("h1", "h2").agg(F.count("*").alias("n")).where("n > 1")
    return small.unionByName(spread_join(single.where("ask"), again, ["h1", "h2"], "n").select("doc", "th", "kind", "lo", F.col("lo").alias("hi")))


def removed_spans(lo: np.ndarray, hi: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Maximal covered runs as [start, end) from ranges of starts."""
    if not len(lo):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    order = np.argsort(lo, kind="stable")
    lo, end = lo[order], np.maximum.accumulate((hi + length)[order])
    first = np.flatnonzero(np.r_[True, lo[1:] > end[:-1]])
    return lo[first], end[np.r_[first[1:], len(lo)] - 1]


def shared_passages(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = PASSAGE) -> DataFrame:
    """``doc_id, n_passages``: maximal runs of ``words`` words or more that also stand elsewhere."""
    return _applied(docs, id_col, text_col, LENGTH, digest=True, passage=words).select("doc_id", "n_passages")


def without_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH) -> DataFrame:
    """``doc_id, n_bytes, n_removed, spans, kept`` of every row: removed runs as (start, end) and the bytes that stay."""
    return _applied(docs, id_col, text_col, length, digest=False)


def _applied(docs: DataFrame, id_col: str, text_col: str, length: int, digest: bool, passage: int | None = None) -> DataFrame:
    levels = [(BYTES, length)] + ([(WORDS, passage)] if passage else [])
    whole_number = dict(docs.dtypes)[id_col] in ("tinyint", "smallint", "int", "bigint")
    number = F.coalesce(F.col(id_col).cast("long"), F.lit(0)) if whole_number else F.xxhash64(id_col)
    text = F.coalesce(text_col, F.lit(""))
    rows = docs.select(F.col(id_col).alias("id"), number.alias("doc"), F.xxhash64(text, F.col(id_col).isNull()).alias("th"), text.alias("text"))
    ranges = repeated_starts(rows, levels).groupBy("doc", "th").agg(F.collect_list(F.struct("kind", "lo", "hi")).alias("ranges"))
    joined = rows.join(ranges, ["doc", "th"], "left").select("id", "text", "ranges")
    last = "n_spans long, kept_sha256 string, n_passages long" if digest else "spans array<struct<start:bigint,end:bigint>>, kept binary"

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _small(batches, 256):
            sizes, removed, counts, kept, spans, passages = [], [], [], [], [], []
            for text, found in zip(_bytes(batch.column(1)), batch.column(2), strict=True):
                kind = lo = hi = np.zeros(0, np.int64)
                if found.is_valid:
                    kind, lo, hi = (found.values.field(k).to_numpy() for k in (0, 1, 2))
                start, end = removed_spans(lo[kind == BYTES], hi[kind == BYTES], length)
                rest = b"".join(text[a:b] for a, b in zip([0, *end.tolist()], [*start.tolist(), len(text)], strict=True))
                sizes.append(len(text))
                removed.append(int((end - start).sum()))
                counts.append(len(start))
                kept.append(hashlib.sha256(rest).hexdigest() if digest else rest)
                if digest:
                    passages.append(len(removed_spans(lo[kind == WORDS], hi[kind == WORDS], passage or 1)[0]))
                else:
                    spans.append([{"start": a, "end": b} for a, b in zip(start.tolist(), end.tolist(), strict=True)])
            first = [batch.column(0), pa.array(sizes, pa.int64()), pa.array(removed, pa.int64())]
            if digest:
                yield pa.RecordBatch.from_arrays([*first, pa.array(counts, pa.int64()), pa.array(kept, pa.string()), pa.array(passages, pa.int64())], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "n_passages"])
            else:
                kind = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
                yield pa.RecordBatch.from_arrays([*first, pa.array(spans, kind), pa.array(kept, pa.binary())], names=["doc_id", "n_bytes", "n_removed", "spans", "kept"])

    return joined.mapInArrow(apply, f"doc_id {rows.schema['id'].dataType.simpleString()}, n_bytes long, n_removed long, {last}")


def op1_repeated_strings(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return _applied(docs, "doc_id", "text", LENGTH, digest=True, passage=PASSAGE)
