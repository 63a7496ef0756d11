"""Line dedup: lines that many documents share stay only in one of them.

A line's key is the line without white space at its ends and with A-Z lower-cased; only keys of ``min_chars`` code
points or more count. Key digests are range-partitioned together with the document and the position, the largest
document first, and each partition is read once in that order. While a key's run streams by, its first document is
known to be the keeper; rows wait only until the run has shown ``min_docs`` documents, so a run of any length needs
bounded memory. A key that a partition boundary cuts can lie in many partitions: its rows are set aside with one
summary per partition, and decided from the summaries. No key is ever gathered in one task.

The result is a compressed keep bitmap per document, not text. Null and empty texts have one empty line. Rows without an
id are together one more document, the smallest (an id of -2**63 counts as none). Rows with the same id and text are the same
document and get the same bitmap. Keys are told apart by 128-bit digests, which are not compared text by text afterwards.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from arbordex.llm.common import BLANK, cut_lineage, lean, packed

MIN_CHARS, MIN_DOCS = 40, 5
NO_ID = -(2**63)


def line_key(line: str) -> bytes:
    return line.strip(BLANK).encode("utf-8", "surrogatepass").lower()


def _line_rows(docs: DataFrame, min_chars: int) -> DataFrame:
    """k1, k2 (128-bit digest of the key), doc, th (digest of the text), pos of every line that counts."""

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (b.slice(a, 1000) for b in batches for a in range(0, b.num_rows, 1000)):
            keys, docs_, hashes, places = [], [], [], []
            for doc, th, text in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                for pos, line in enumerate(text.split("\n")):
                    if len(line) >= min_chars and len(line.strip(BLANK)) >= min_chars:
                        keys.append(xxhash.xxh3_128_digest(line_key(line)))
                        docs_.append(doc)
                        hashes.append(th)
                        places.append(pos)
            digests = np.frombuffer(b"".join(keys), dtype=">i8").reshape(-1, 2).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(digests[:, 0]), pa.array(digests[:, 1]), pa.array(docs_, pa.int64()), pa.array(hashes, pa.int64()), pa.array(places, pa.int64())], names=["k1", "k2", "doc", "th", "pos"])

    return docs.select("doc", "th", "text").mapInArrow(lean(emit), "k1 long, k2 long, doc long, th long, pos long")


#: What a streamed partition puts out: a line to drop, a line to decide later, a summary of a cut key.
DROP, LATER, SUMMARY = 0, 1, 2
_DECIDED = "kind int, k1 long, k2 long, doc long, th long, pos long, n long, first_doc long, last_doc long"


def _stream(min_docs: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out: list[tuple] = []
        key, first_key = None, True  # first_key: the run may have begun in the partition before
        n, first_doc, last_doc = 0, 0, 0
        held: list[tuple] = []

        def take(k1: int, k2: int, rows: list[tuple[int, int, int]]) -> None:
            nonlocal n, first_doc, last_doc
            for doc, th, pos in rows:
                if not n:
                    n, first_doc, last_doc = 1, doc, doc
                elif doc != last_doc:
                    n, last_doc = n + 1, doc
                if first_key:
                    out.append((LATER, k1, k2, doc, th, pos, None, None, None))
                elif doc != first_doc:
                    if n < min_docs:
                        held.append((doc, th, pos))
                    else:
                        out.extend((DROP, k1, k2, *x, None, None, None) for x in held)
                        held.clear()
                        out.append((DROP, k1, k2, doc, th, pos, None, None, None))

        def flush() -> pa.RecordBatch:
            kinds = [pa.int32()] + [pa.int64()] * 8
            arrays = [pa.array(c, t) for c, t in zip(zip(*out, strict=True) if out else [[]] * 9, kinds, strict=True)]
            out.clear()
            return pa.RecordBatch.from_arrays(arrays, names=[x.split()[0] for x in _DECIDED.split(", ")])

        for batch in batches:
            if not batch.num_rows:
                continue
            k1, k2, doc, th, pos = (c.to_numpy() for c in batch.columns)
            starts = np.flatnonzero(np.r_[True, (k1[1:] != k1[:-1]) | (k2[1:] != k2[:-1])])
            ends = np.r_[starts[1:], len(k1)]
            for i in np.flatnonzero((ends - starts >= 2) | (np.arange(len(starts)) == 0) | (np.arange(len(starts)) == len(starts) - 1)):
                a, b = int(starts[i]), int(ends[i])
                this = (int(k1[a]), int(k2[a]))
                if key is None:
                    key = this
                elif this != key:
                    if first_key:
                        out.append((SUMMARY, *key, None, None, None, n, first_doc, last_doc))
                    key, first_key, n = this, False, 0
                    held.clear()
                take(*this, list(zip(doc[a:b].tolist(), th[a:b].tolist(), pos[a:b].tolist(), strict=True)))
            if i != len(starts) - 1:
                raise AssertionError("the last run of a batch is always looked at")
            yield flush()
        if key is not None:
            out.append((SUMMARY, *key, None, None, None, n, first_doc, last_doc))
            out.extend((LATER, *key, *x, None, None, None) for x in held)
        yield flush()

    return run


def dropped_lines(docs: DataFrame, min_chars: int = MIN_CHARS, min_docs: int = MIN_DOCS) -> DataFrame:
    """``doc, th, pos`` of every line to drop; ``docs`` has ``doc, th, text``."""
    lines = _line_rows(docs, min_chars)
    order = [F.col("k1"), F.col("k2"), F.col("doc").desc(), F.col("pos"), F.col("th")]
    placed = lines.repartitionByRange(*order).sortWithinPartitions(*order)
    decided = cut_lineage(placed.mapInArrow(lean(_stream(min_docs)), _DECIDED))
    # A document at the cut of two partitions is in both summaries.
    by_order = Window.partitionBy("k1", "k2").orderBy(F.col("first_doc").desc(), F.col("last_doc").desc())
    summaries = decided.where(F.col("kind") == SUMMARY).withColumn("again", (F.lag("last_doc").over(by_order) == F.col("first_doc")).cast("int"))
    whole = summaries.groupBy("k1", "k2").agg((F.sum("n") - F.coalesce(F.sum("again"), F.lit(0))).alias("n_docs"), F.max("first_doc").alias("keeper"))
    # A partition cuts two keys at most, so there are no more of these than twice the partitions: they go along with the tasks.
    whole = F.broadcast(whole.where(F.col("n_docs") >= min_docs))
    later = decided.where(F.col("kind") == LATER).select("k1", "k2", "doc", "th", "pos").join(whole, ["k1", "k2"]).where("doc != keeper")
    return decided.where(F.col("kind") == DROP).select("doc", "th", "pos").unionByName(later.select("doc", "th", "pos"))


def keep_bitmaps(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_chars: int = MIN_CHARS, min_docs: int = MIN_DOCS, derive: Callable[[str | None, bytes], str | None] | None = None) -> DataFrame:
    """``row`` (the input row), ``n_lines``, ``n_dropped`` and ``keep``: zlib-compressed bits, one per line, 1 for a line that stays.

    ``derive`` works out one more text, ``derived``, from a document's text and bitmap in the same pass; the row then goes without its text.
    """
    text = F.coalesce(F.col("row").getField(text_col), F.lit(""))
    rows = packed(docs).select("row", F.coalesce(F.col("row").getField(id_col).cast("long"), F.lit(NO_ID)).alias("doc"), text.alias("text"))
    rows = rows.withColumn("th", F.xxhash64("text"))
    dropped = dropped_lines(rows, min_chars, min_docs).distinct().groupBy("doc", "th").agg(F.collect_list("pos").alias("gone"))
    joined = rows.select("row", "doc", "th").join(dropped, ["doc", "th"], "left").select("row", "gone")
    names = ["row", "n_lines", "n_dropped", "keep"] + ["derived"] * (derive is not None)
    kinds = [T.LongType(), T.LongType(), T.BinaryType(), T.StringType()]
    row_type = joined.schema["row"].dataType
    if derive is not None:
        row_type = T.StructType([f for f in row_type.fields if f.name != text_col])
    schema = T.StructType([T.StructField("row", row_type), *(T.StructField(n, k) for n, k in zip(names[1:], kinds, strict=False))])

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (b.slice(a, 1000) for b in batches for a in range(0, b.num_rows, 1000)):
            texts = batch.column(0).field(text_col).to_pylist()
            n_lines, n_dropped, keeps = [], [], []
            for whole, gone in zip(texts, batch.column(1).to_pylist(), strict=True):
                n = (whole or "").count("\n") + 1
                bits = np.ones(n, dtype=np.uint8)
                if gone:
                    bits[gone] = 0
                n_lines.append(n)
                n_dropped.append(len(gone or ()))
                keeps.append(zlib.compress(np.packbits(bits).tobytes(), 1))
            row = batch.column(0)
            if derive is not None:
                fields = [i for i, f in enumerate(row.type) if f.name != text_col]
                row = pa.StructArray.from_arrays([row.field(i) for i in fields], fields=[row.type[i] for i in fields])
            arrays = [row, pa.array(n_lines, pa.int64()), pa.array(n_dropped, pa.int64()), pa.array(keeps, pa.binary())]
            if derive is not None:
                arrays.append(pa.array([derive(t, k) for t, k in zip(texts, keeps, strict=True)], pa.string()))
            yield pa.RecordBatch.from_arrays(arrays, names=names)

    return joined.mapInArrow(lean(pack), schema)


def kept_text(text: str, keep: bytes) -> str:
    lines = text.split("\n")
    bits = np.unpackbits(np.frombuffer(zlib.decompress(keep), dtype=np.uint8), count=len(lines))
    return text if bits.all() else "\n".join(x for x, bit in zip(lines, bits.tolist(), strict=True) if bit)


def without_repeated_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", chars_col: str | None = "n_chars", min_chars: int = MIN_CHARS, min_docs: int = MIN_DOCS) -> DataFrame:
    """The documents with the bitmaps applied to their texts; a null text stays null."""
    marked = keep_bitmaps(docs, id_col, text_col, min_chars, min_docs, derive=lambda text, keep: kept_text(text, keep) if text is not None else None)
    changed = {text_col: F.col("derived")} | ({chars_col: F.length("derived").cast("long")} if chars_col in docs.columns else {})
    return marked.select(*[changed[c].alias(c) if c in changed else F.col("row").getField(c).alias(c) for c in docs.columns])


def op10_line_dedup(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    marked = keep_bitmaps(docs, derive=lambda text, keep: hashlib.sha256(kept_text(text or "", keep).encode()).hexdigest())
    return marked.select(F.col("row.doc_id").alias("doc_id"), "n_lines", "n_dropped", F.col("derived").alias("kept_sha256"))


OP10_SQL = r"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, string_split(coalesce(text, ''), chr(10)) AS lines FROM documents),
l AS (SELECT r, doc_id, unnest(lines) AS line, generate_subscripts(lines, 1) AS pos FROM d),
k AS (SELECT *, translate(regexp_replace(line, '^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$', '', 'g'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key FROM l),
s AS (SELECT key, max(doc_id) AS keeper FROM k WHERE length(key) >= 40 GROUP BY key HAVING count(DISTINCT doc_id) + max((doc_id IS NULL)::INT) >= 5),
m AS (SELECT k.*, s.key IS NOT NULL AND k.doc_id IS DISTINCT FROM s.keeper AS gone FROM k LEFT JOIN s ON k.key = s.key)
SELECT doc_id, count(*)::BIGINT AS n_lines, count(*) FILTER (WHERE gone)::BIGINT AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM m GROUP BY r, doc_id
"""
