"""SimHash near-dedup with a generalised pigeonhole search.

A fingerprint's bit says whether more than half of the shingle hashes have that bit set. To find fingerprints within
``radius`` bits, the 64 bits are dealt into groups and each group gets a threshold of its own: if the thresholds add
up to ``radius - groups + 1``, two fingerprints within the radius agree within the threshold in one group at least
(a threshold of -1 leaves a group out). Correlated bits go to the same group, so that the other groups stay
selective, and a dynamic program over the estimated numbers of candidates picks the thresholds. The estimate comes from
a bounded sample of fingerprints and moves cost only, never results. A group's value is probed under every value
within its threshold; what meets there is verified over all bits.

Texts without words have the fingerprint zero and are linked like any other; null texts count as empty. Rows with
equal fingerprints meet as one node, so a large group of copies costs one probe. A null id never becomes a
component's name unless all its ids are null.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from arbordex.llm.common import cut_lineage, lean, packed, spread_join
from arbordex.llm.links import bucket_links, components

#: Fingerprints in the sample that the cost estimate is made on.
SAMPLE = 2048
#: Bins of the one-permutation sketch that candidates for the similarity of shingle sets are taken from, and bins per band.
BINS, BAND = 128, 4
#: Bands that are looked at first.
FIRST_BANDS = 6
_CHUNK = 1 << 16


def shingle_hashes(text: str | None, size: int) -> tuple[np.ndarray, bytes]:
    """XXH64 (seed 42) of every run of ``size`` words, repeats included, and the words joined by spaces."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.zeros(0, dtype=np.uint64), b""
    joined = b" ".join(words)
    if len(words) <= size:
        return np.array([xxhash.xxh64_intdigest(joined, 42)], dtype=np.uint64), joined
    ends = list(itertools.accumulate(map(len, words)))
    digest = xxhash.xxh64_intdigest
    starts = [0, *(e + i for i, e in enumerate(ends, 1))]
    return np.array([digest(joined[a : e + i], 42) for a, (i, e) in zip(starts, enumerate(ends[size - 1 :], size - 1), strict=False)], dtype=np.uint64), joined


def fingerprint(hashes: np.ndarray) -> int:
    if not len(hashes):
        return 0
    counts = np.zeros(64, dtype=np.int64)
    for i in range(0, len(hashes), _CHUNK):
        part = np.ascontiguousarray(hashes[i : i + _CHUNK])
        counts += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(counts * 2 > len(hashes), bitorder="little").view("<u8")[0])


def sketch(hashes: np.ndarray) -> np.ndarray:
    """16 bits of the least hash in each of BINS bins; 0 marks an empty bin."""
    out = np.zeros(BINS, dtype=np.uint16)
    if len(hashes):
        mixed = np.sort((hashes ^ (hashes >> np.uint64(29))) * np.uint64(0x9E3779B97F4A7C15))
        bins = (mixed >> np.uint64(57)).astype(np.int64)
        first = np.flatnonzero(np.r_[True, bins[1:] != bins[:-1]])
        out[bins[first]] = ((mixed[first] >> np.uint64(20)) & np.uint64(0xFFFF)).astype(np.uint16) | np.uint16(1)
    return out


def shingle_set(hashes: np.ndarray) -> bytes:
    """The distinct hashes by their upper 32 bits, sorted.

    Two sets of n and m shingles agree by chance in n * m / 2**32 of them: under one in a thousand up to a million words.
    """
    return np.unique((hashes >> np.uint64(32)).astype(np.uint32)).tobytes()


def _possible(least: float):
    """Whether sets may be similar by ``least``, from their sketches and sizes: never False for sets that are.

    Bins share no hash, so each bin whose least hash differs holds a hash that only one set has, and of
    those similar sets have ``(1 - least) / (1 + least)`` of the sum of their sizes at most.
    """
    share = (1 - least) / (1 + least)

    def near(x: np.ndarray, y: np.ndarray) -> np.ndarray:
        x, y = np.ascontiguousarray(x), np.ascontiguousarray(y)
        n, m = (np.ascontiguousarray(z[:, BINS * 2 :]).view(np.int64)[:, 0] for z in (x, y))
        apart = (np.ascontiguousarray(x[:, : BINS * 2]).view(np.uint16) != np.ascontiguousarray(y[:, : BINS * 2]).view(np.uint16)).sum(1)
        return np.maximum(apart, np.abs(n - m)) <= share * (n + m) + 1e-6

    return near


def _similar(least: float):
    """Whether the Jaccard similarity of two whole sets is ``least`` or more."""

    def confirm(x: bytes, y: bytes) -> bool:
        a, b = np.frombuffer(x, dtype=np.uint32), np.frombuffer(y, dtype=np.uint32)
        if len(a) > len(b):
            a, b = b, a
        if not len(a):
            return not len(b)
        both = int((b[np.minimum(np.searchsorted(b, a), len(b) - 1)] == a).sum())
        return both + 1e-9 >= least * (len(a) + len(b) - both)

    return confirm


def fingerprints(docs: DataFrame, text_col: str = "text", shingle: int = 4, sketches: bool = False) -> DataFrame:
    """``row`` (the input row without its text) and ``fp``; with ``sketches`` also ``node`` (digest of the words) and ``sketch``."""
    rest = [F.col(f"`{c}`") for c in docs.columns if c != text_col] or [F.lit(None).cast("int").alias("nothing")]
    rows = docs.select(F.struct(*rest).alias("row"), F.col(f"`{text_col}`").alias("text"))
    extra = ", node long, sketch binary" if sketches else ""
    schema = f"row {rows.schema['row'].dataType.simpleString()}, fp long{extra}"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fps, nodes, marks = [], [], []
            for text in batch.column(1):
                hashes, joined = shingle_hashes(text.as_py(), shingle)
                fps.append(fingerprint(hashes))
                if sketches:
                    nodes.append(xxhash.xxh3_64_intdigest(joined))
                    marks.append(sketch(hashes).tobytes())
            arrays = [batch.column(0), pa.array(np.array(fps, dtype=np.uint64).view(np.int64))]
            if sketches:
                arrays += [pa.array(np.array(nodes, dtype=np.uint64).view(np.int64)), pa.array(marks, pa.binary())]
            yield pa.RecordBatch.from_arrays(arrays, names=["row", "fp", "node", "sketch"][: len(arrays)])

    return rows.mapInArrow(lean(run), schema)


def bit_groups(sample: np.ndarray, groups: int) -> list[list[int]]:
    """The 64 bits in ``groups`` groups of near-equal size, each bit beside those it is most correlated with."""
    bits = np.unpackbits(np.ascontiguousarray(sample).view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").astype(float)
    tied = np.nan_to_num(np.abs(np.corrcoef(bits.T))) if len(sample) > 1 else np.eye(64)
    free, out = set(range(64)), []
    for g in range(groups):
        size = 64 // groups + (g < 64 % groups)
        seed = max(free, key=lambda b: (tied[b, sorted(free)].sum(), -b))
        group = [seed]
        free.remove(seed)
        while len(group) < size:
            best = max(free, key=lambda b: (tied[b, group].sum(), -b))
            group.append(best)
            free.remove(best)
        out.append(sorted(group))
    return out


def _ball(width: int, radius: int) -> int:
    total = step = 1
    for r in range(1, radius + 1):
        step = step * (width - r + 1) // r
        total += step
    return total if radius >= 0 else 0


def thresholds(sample: np.ndarray, n: int, groups: list[list[int]], radius: int) -> tuple[float, list[int]]:
    """The cheapest thresholds that add up to ``radius - len(groups) + 1``, and their estimated cost."""
    pick = np.random.default_rng(0).integers(0, max(len(sample), 1), (2, 200_000)) if len(sample) else np.zeros((2, 0), dtype=int)
    differ = sample[pick[0]] ^ sample[pick[1]]
    differ = differ[differ != 0]
    costs = []
    for group in groups:
        mask = np.uint64(sum(1 << b for b in group))
        apart = np.bitwise_count(differ & mask)
        share = [np.mean(apart <= r) if len(apart) else 2.0 ** -len(group) * _ball(len(group), r) for r in range(radius + 1)]
        costs.append([0.0] + [n * 30.0 * (1 + _ball(len(group), r)) + 0.5 * max(share[r], 2.0 ** -len(group)) * n * n for r in range(radius + 1)])
    goal = radius - len(groups) + 1
    best: dict[int, tuple[float, list[int]]] = {0: (0.0, [])}
    for cost in costs:
        step: dict[int, tuple[float, list[int]]] = {}
        for total, (spent, chosen) in best.items():
            for r, c in enumerate(cost, -1):
                if (total + r) not in step or spent + c < step[total + r][0]:
                    step[total + r] = (spent + c, [*chosen, r])
        best = step
    return best[goal]


def plan_search(sample: np.ndarray, n: int, radius: int) -> list[tuple[list[int], int]]:
    """Groups of bits with their thresholds, over the numbers of groups that keep a group under 33 bits."""
    options = []
    for groups in range(2, min(radius + 1, 5) + 1) if radius else [1]:
        dealt = bit_groups(sample, groups)
        options.append((thresholds(sample, n, dealt, radius), dealt))
    (_, chosen), dealt = min(options, key=lambda x: x[0][0])
    return [(g, r) for g, r in zip(dealt, chosen, strict=True) if r >= 0]


def fingerprint_links(prints: DataFrame, radius: int = 4) -> DataFrame:
    """``u, v``: fingerprints (column ``fp``, distinct) that are linked; connects whatever lies within ``radius`` bits."""
    n = prints.count()
    sample = np.array([r.fp for r in prints.orderBy(F.xxhash64("fp", F.lit(1)), "fp").limit(SAMPLE).collect()], dtype=np.int64).view(np.uint64)
    probes = []
    for g, (group, r) in enumerate(plan_search(sample, n, radius)):
        mask = np.int64(np.uint64(sum(1 << b for b in group)).view(np.int64))
        value = F.col("fp").bitwiseAND(F.lit(int(mask)))
        flips = [reduce(lambda a, b: a ^ (1 << b), c, 0) for k in range(1, r + 1) for c in itertools.combinations(group, k)]
        flips = [int(np.uint64(x).view(np.int64)) for x in flips]
        own = F.struct(value.alias("b2"), F.lit(True).alias("member"))
        if flips:
            near = F.transform(F.array(*map(F.lit, flips)), lambda x, value=value: F.struct(value.bitwiseXOR(x).alias("b2"), F.lit(False).alias("member")))
            found = F.concat(F.array(own), near)
        else:
            found = F.array(own)
        probes.append(prints.select(F.lit(g).cast("long").alias("b1"), F.col("fp").alias("node"), F.inline(found)))
    rows = reduce(DataFrame.unionByName, probes).select("b1", "b2", "member", "node")
    return bucket_links(rows, lambda x, y: np.bitwise_count(x ^ y) <= radius, 0)


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 4, radius: int = 4) -> DataFrame:
    """``doc_id, fingerprint, component_id`` of every row; the component's name is its smallest id."""
    prints = cut_lineage(fingerprints(docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")), "text", shingle).select("row.doc_id", "fp"))
    heads = cut_lineage(prints.groupBy("fp").agg(F.min("doc_id").alias("head"), F.count("*").alias("n")))
    named = components(fingerprint_links(heads.select("fp"), radius), starred=True)
    roots = heads.join(named, heads["fp"] == named["node"], "left").select("fp", "head", "n", F.coalesce("root", "fp").alias("root"))
    least = roots.groupBy("root").agg(F.min("head").alias("component_id"))
    names = cut_lineage(roots.join(least, "root").select("fp", "n", "component_id"))
    return spread_join(prints, names, ["fp"], "n").select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def one_of_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 5, radius: int = 4, similarity: float = 0.8) -> DataFrame:
    """The documents without near copies: of each group the row with the smallest id stays.

    Copies (equal words) are one node. Nodes are linked when the Jaccard similarity of their whole sets of ``shingle``-word
    shingles (64-bit hashes) is ``similarity`` or more. Candidates are fingerprints within ``radius`` bits and, as most near
    copies lie further apart than any radius that an index can afford, nodes that share a band of the sketch. The sets are
    worked out again for candidates only.
    """
    rows = docs.select(F.col(id_col).alias("doc"), F.col(text_col).alias("text"))
    marked = cut_lineage(fingerprints(rows, "text", shingle, sketches=True).select("row.doc", "fp", "node", "sketch"))
    nodes = cut_lineage(marked.groupBy("node").agg(F.min("doc").alias("head"), F.first("fp").alias("fp"), F.first("sketch").alias("sketch"), F.count("*").alias("n")))
    # Whatever lies within the radius is in one component of the fingerprints: each component is a bucket of all its nodes.
    prints = nodes.select("fp").distinct()
    named = components(fingerprint_links(prints, radius), starred=True)
    close = nodes.join(named.select(F.col("node").alias("fp"), "root"), "fp", "left")
    close = close.select(F.lit(-1).cast("long").alias("b1"), F.coalesce("root", "fp").alias("b2"), "node", F.lit(True).alias("member"))

    def bands(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            b1, b2, out = [], [], []
            for node, mark in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                for i in range(0, BINS * 2, BAND * 2):
                    part = mark[i : i + BAND * 2]
                    if any(part):
                        b1.append(i)
                        b2.append(xxhash.xxh3_64_intdigest(part))
                        out.append(node)
            yield pa.RecordBatch.from_arrays([pa.array(b1, pa.int64()), pa.array(np.array(b2, dtype=np.uint64).view(np.int64)), pa.array(out, pa.int64())], names=["b1", "b2", "node"])

    banded = nodes.select("node", "sketch").mapInArrow(lean(bands), "b1 long, b2 long, node long").withColumn("member", F.lit(True))
    # The first bands connect most copies; of the other bands only buckets that hold more than one component are left.
    first = F.col("b1") < FIRST_BANDS * BAND * 2
    linked = None
    for mine in (banded.where(first).unionByName(close), banded.where(~first)):
        met = _shared(mine)
        if linked is not None:
            met = _still_apart(met, linked)
        sets = _sets(rows, nodes.join(met.select("node").distinct(), "node", "left_semi"), shingle)
        found = bucket_links(met, _possible(similarity), BINS * 2 + 8, 2048, _similar(similarity), sets)
        linked = components(found if linked is None else found.unionByName(linked.select(F.col("node").alias("u"), F.col("root").alias("v"))), starred=True)
    rooted = nodes.select("node", "head").join(linked, "node", "left").select("node", "head", F.coalesce("root", "node").alias("root"))
    keepers = rooted.groupBy("root").agg(F.min_by("node", F.struct(F.col("head").isNull(), F.col("head"), F.col("node"))).alias("node"))
    keepers = cut_lineage(keepers.join(nodes.select("node", "head", "n"), "node").select("node", "head", "n"))
    # Of the rows of the kept node the one with the smallest id stays; of rows with that same id and words, one.
    stay = spread_join(marked.select("doc", "node"), keepers, ["node"], "n").where(F.col("doc").eqNullSafe(F.col("head"))).select("doc", "node").distinct()
    return _pick(docs, stay, id_col, text_col)


def _shared(rows: DataFrame) -> DataFrame:
    """The rows of buckets with two nodes or more, a member among them; of buckets with the same rows one stays."""
    of_bucket = rows.groupBy("b1", "b2").agg(F.count("*").alias("n"), F.max("member").alias("any"), *[F.bit_xor(F.xxhash64("node", "member", F.lit(k))).alias(f"x{k}") for k in (1, 2)])
    of_bucket = of_bucket.where("n > 1 AND any").groupBy("n", "x1", "x2").agg(F.min(F.struct("b1", "b2")).alias("b"))
    return cut_lineage(rows.join(of_bucket.select("b.b1", "b.b2"), ["b1", "b2"]))


def _still_apart(rows: DataFrame, linked: DataFrame) -> DataFrame:
    """The rows of buckets with nodes of more than one component: a link inside a component adds nothing."""
    rooted = rows.join(linked, "node", "left").withColumn("root", F.coalesce("root", "node"))
    mixed = rooted.groupBy("b1", "b2").agg(F.min("root").alias("least"), F.max("root").alias("most")).where("least != most").select("b1", "b2")
    return cut_lineage(rows.join(mixed, ["b1", "b2"], "left_semi"))


def _sets(rows: DataFrame, wanted: DataFrame, shingle: int) -> DataFrame:
    """``node, payload, proof``: sketch and size, and the whole shingle set, of the nodes in ``wanted`` (node, head)."""

    def node_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (b.slice(a, 1000) for b in batches for a in range(0, b.num_rows, 1000)):
            nodes = [xxhash.xxh3_64_intdigest(b" ".join((t or "").encode("utf-8", "surrogatepass").lower().split())) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(np.array(nodes, dtype=np.uint64).view(np.int64))], names=["doc", "text", "node"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (b.slice(a, 1000) for b in batches for a in range(0, b.num_rows, 1000)):
            loads, proofs = [], []
            for text in batch.column(1):
                hashes, _ = shingle_hashes(text.as_py(), shingle)
                proofs.append(shingle_set(hashes))
                loads.append(sketch(hashes).tobytes() + len(np.unique(hashes)).to_bytes(8, "little"))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(loads, pa.binary()), pa.array(proofs, pa.binary())], names=["node", "payload", "proof"])

    known = rows.select("doc", "text").mapInArrow(lean(node_of), f"doc {rows.schema['doc'].dataType.simpleString()}, text string, node long")
    heads = wanted.select("head", F.col("node").alias("want"))
    found = known.join(heads, F.col("doc").eqNullSafe(F.col("head")) & (F.col("node") == F.col("want")), "left_semi")
    return found.select("node", "text").dropDuplicates(["node"]).mapInArrow(lean(run), "node long, payload binary, proof binary")


def _pick(docs: DataFrame, stay: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """The rows of ``docs`` whose id is to stay; where an id repeats, the row whose words have the kept digest, of several the least text."""

    def node_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (b.slice(a, 1000) for b in batches for a in range(0, b.num_rows, 1000)):
            texts = batch.column(0).field(text_col).to_pylist()
            nodes = [xxhash.xxh3_64_intdigest(b" ".join((t or "").encode("utf-8", "surrogatepass").lower().split())) for t in texts]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.array(nodes, dtype=np.uint64).view(np.int64))], names=["row", "node"])

    rows = packed(docs)
    rows = rows.mapInArrow(lean(node_of), f"row {rows.schema['row'].dataType.simpleString()}, node long")
    # Ids are compared as structs, in which null equals null: a null-safe comparison of plain columns is dealt by expressions
    # that the window can't use, and the texts would move twice.
    rows = rows.withColumn("key", F.struct(F.col("row").getField(id_col).alias("doc")))
    kept = rows.join(stay.select(F.struct("doc").alias("kept_key"), F.col("node").alias("kept_node")), (F.col("key") == F.col("kept_key")) & (F.col("node") == F.col("kept_node")), "left_semi")
    text = F.col("row").getField(text_col)
    one = F.row_number().over(Window.partitionBy("key", "node").orderBy(F.xxhash64(text), text))
    return kept.withColumn("nth", one).where("nth = 1").select("row.*")


def op3_simhash_near_dedup(spark, sf_dir):
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
