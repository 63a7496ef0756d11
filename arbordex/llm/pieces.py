"""Piece tokenization by best score: token counts, and encoding and decoding of documents of any length.

The vocabulary (pieces, scores, bytes) is read from a public tokenizer file, never trained. A segmentation's score is
the sum of its pieces' scores; a character that no piece of one character covers may stand alone at the price of
the least score less ten, and becomes its UTF-8 bytes. The tie rules are those of the public unigram tokenizers: for
each end position pieces are tried from the earliest start on, and a later start wins only with a strictly better
score. Sums are of doubles. A non-empty text gets one leading space; spaces are the vocabulary's space marks, and a
literal space mark in a text is an unknown character, so that decoding gives back every text exactly.

No piece crosses the start of a run of spaces or a newline, so the best segmentation of a text is made of those of
its segments, which are kept in a bounded cache: when it is full the older half goes, and what is asked for again stays. Documents longer than ``chunk`` characters are split at fixed
offsets. Each chunk yields a max-plus matrix from its boundary states (how far the last piece reaches into it) to those
of the next chunk; the matrices are combined associatively, level by level, which gives each chunk the exact scores at its entry; then all chunks are
traced back independently, for each state that they may end in, and a last pass picks the traces that meet.

Null texts count as empty and have no tokens. Rows are independent of each other: repeated rows get equal results.
"""

from __future__ import annotations

import hashlib
import os
import re
from array import array
from collections.abc import Iterator
from functools import cached_property, lru_cache
from itertools import chain

import ahocorasick
import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from arbordex.llm.common import cut_lineage, lean

#: Where the public tokenizer files are; the workers read the same path.
TOKENIZERS = "/opt/tokenizers"
MODEL = "piece_bpe_32k.model"
CHUNK = 32_768
#: Neighbouring matrices that one task combines.
FAN = 64
MARK = "▁"
UNKNOWN_PENALTY = 10.0
#: Segments in a cache; that of ids has two generations of so many.
_CACHE = 120_000
_SEGMENT = re.compile(r" *[^ \n]+|\n| +")
_LOW = -np.inf


class Vocabulary:
    """Pieces in an Aho-Corasick automaton; every match is enumerated, the longest of an end position first."""

    def __init__(self, pieces: list[tuple[str, float, int]], byte_ids: list[int], size: int):
        self.texts: list[bytes] = [b""] * size
        self.automaton = ahocorasick.Automaton()
        for text, score, i in pieces:
            self.automaton.add_word(text.replace(MARK, " "), (len(text), score, i))
            self.texts[i] = text.replace(MARK, " ").encode()
        self.automaton.make_automaton()
        self.byte_ids = byte_ids
        for b, i in enumerate(byte_ids):
            self.texts[i] = bytes([b])
        self.unknown = min((s for _, s, _ in pieces), default=0.0) - UNKNOWN_PENALTY
        self.longest = max((len(t) for t, _, _ in pieces), default=1)
        self.counts: dict[str, int] = {}
        self.known: dict[str, tuple[float, bytes]] = {}
        self.older: dict[str, tuple[float, bytes]] = {}
        self.alone = frozenset(t.replace(MARK, " ") for t, _, _ in pieces if len(t) == 1)
        self.pieces = [(t.replace(MARK, " "), score, i) for t, score, i in pieces]

    def forward(self, text: str, entry: list[float], limit: int | None = None) -> tuple[list[float], list]:
        """Best score at every position and the piece that ends there as (start, id); id -1 is a lone unknown character.

        ``entry`` gives scores that positions have from outside; pieces start before ``limit`` only.
        """
        n = len(text)
        limit = n if limit is None else limit
        best = entry + [_LOW] * (n + 1 - len(entry))
        back: list = [None] * (n + 1)
        single = bytearray(n + 1)
        done, unknown = 0, self.unknown
        for end, (length, score, i) in self.automaton.iter(text):
            end += 1
            while done < end - 1:  # positions before this end are complete once lone characters are looked at
                done += 1
                if not single[done] and done - 1 < limit and best[done - 1] + unknown > best[done]:
                    best[done], back[done] = best[done - 1] + unknown, (done - 1, -1)
            start = end - length
            if length == 1:
                single[end] = 1
            if start < limit and best[start] + score > best[end]:
                best[end], back[end] = best[start] + score, (start, i)
        while done < n:
            done += 1
            if not single[done] and done - 1 < limit and best[done - 1] + unknown > best[done]:
                best[done], back[done] = best[done - 1] + unknown, (done - 1, -1)
        return best, back

    def trace(self, text: str, back: list, end: int) -> tuple[int, list[int]]:
        """The ids up to ``end`` and the position that the path came in at."""
        out: list[int] = []
        while back[end] is not None:
            start, i = back[end]
            if i >= 0:
                out.append(i)
            else:
                out.extend(self.byte_ids[b] for b in reversed(text[start:end].encode("utf-8", "surrogatepass")))
            end = start
        return end, out[::-1]

    def count(self, segment: str) -> int:
        """Tokens of a segment, without naming them: the best score at each position carries its number of pieces."""
        got = self.counts.get(segment)
        if got is None:
            n = len(segment)
            best, pieces, single = [0.0] + [_LOW] * n, [0] * (n + 1), bytearray(n + 1)
            done, unknown = 0, self.unknown
            matches = chain(self.automaton.iter(segment), ((n, (0, 0.0, 0)),))
            for end, (length, score, _) in matches:
                end += 1
                while done < min(end - 1, n):
                    done += 1
                    if not single[done] and best[done - 1] + unknown > best[done]:
                        best[done] = best[done - 1] + unknown
                        pieces[done] = pieces[done - 1] + len(segment[done - 1].encode("utf-8", "surrogatepass"))
                if not length:
                    break
                if length == 1:
                    single[end] = 1
                start = end - length
                if best[start] + score > best[end]:
                    best[end], pieces[end] = best[start] + score, pieces[start] + 1
            got = pieces[n]
            if len(self.counts) >= _CACHE:
                self.counts.clear()
            if n <= 64:
                self.counts[segment] = got
        return got

    def segment(self, segment: str) -> tuple[float, bytes]:
        """Score and ids (as int32 bytes) of a segment."""
        got = self.known.get(segment)
        if got is None:
            got = self.older.pop(segment, None) or (self.plain(segment) if len(segment) <= 64 and self.alone.issuperset(segment) else self.any(segment))
            if len(self.known) >= _CACHE:
                self.older, self.known = self.known, {}
            if len(segment) <= 64:
                self.known[segment] = got
        return got

    def any(self, segment: str) -> tuple[float, bytes]:
        best, back = self.forward(segment, [0.0])
        return best[-1], array("i", self.trace(segment, back, len(segment))[1]).tobytes()

    @cached_property
    def useful(self) -> ahocorasick.Automaton:
        """The pieces without those whose own text other pieces make up at a better score, by more than sums can be rounded.

        Such a piece is never part of a best segmentation, and as it is strictly worse it decides no tie.
        """
        out = ahocorasick.Automaton()
        for text, score, i in self.pieces:
            n = len(text)
            best = [0.0] + [_LOW] * n
            for end, (length, s, _) in self.automaton.iter(text):
                if length < n:
                    best[end + 1] = max(best[end + 1], best[end + 1 - length] + s)
            if n == 1 or best[n] <= score + 1e-6 * max(1.0, abs(score)):
                out.add_word(text, (n, score, i))
        out.make_automaton()
        return out

    def plain(self, segment: str) -> tuple[float, bytes]:
        """``any`` of a short segment whose characters are all pieces, so that none can stand alone as unknown: the same sums in the same order."""
        n = len(segment)
        best, start_of, id_of = [0.0] + [_LOW] * n, [0] * (n + 1), [0] * (n + 1)
        for end, (length, score, i) in self.useful.iter(segment):
            end += 1
            start = end - length
            total = best[start] + score
            if total > best[end]:
                best[end], start_of[end], id_of[end] = total, start, i
        ids, end = [], n
        while end:
            ids.append(id_of[end])
            end = start_of[end]
        return best[n], array("i", ids[::-1]).tobytes()

    def count_text(self, text: str | None) -> int:
        return sum(map(self.count, _SEGMENT.findall(" " + text))) if text else 0

    def encode(self, text: str | None) -> np.ndarray:
        if not text:
            return np.zeros(0, dtype=np.int32)
        of, out = self.segment, []
        for s in _SEGMENT.findall(" " + text):
            got = self.known.get(s)
            out.append((of(s) if got is None else got)[1])
        return np.frombuffer(b"".join(out), dtype=np.int32)

    def decode(self, ids: np.ndarray) -> str:
        texts = self.texts
        return b"".join([texts[i] for i in ids.tolist()]).decode("utf-8", "surrogatepass")[1:]

    # The parts of a parallel scan. ``text`` reaches up to ``longest - 1`` characters beyond the chunk's ``limit``.

    def _cuts(self, text: str, limit: int) -> tuple[int, int] | None:
        """The first and last position, at ``longest`` or later and within the chunk, that no piece crosses."""
        cut = [m.start() for m in _SEGMENT.finditer(text) if self.longest <= m.start() <= limit and not (text[m.start()] == " " and text[m.start() - 1] == " ")]
        return (cut[0], cut[-1]) if cut else None

    def matrix(self, text: str, limit: int) -> np.ndarray:
        """Best scores from entering ``i`` characters into the chunk to leaving it ``j`` characters beyond its end."""
        width = self.longest
        cuts = self._cuts(text, limit)
        out = np.full((width, width), _LOW)

        def leave(best: list[float], shift: int) -> np.ndarray:
            got = np.full(width, _LOW)
            part = best[limit - shift : limit - shift + width]
            got[: len(part)] = part
            return got

        if cuts:
            first, last = cuts
            middle = sum(self.segment(s)[0] for s in _SEGMENT.findall(text[first:last]))
            tail = leave(self.forward(text[last:], [0.0], limit - last)[0], last)
        for i in range(min(width, len(text) + 1)):
            entry = [_LOW] * i + [0.0]
            if cuts:
                head = self.forward(text[:first], entry)[0][first]
                out[i] = head + middle + tail
            else:
                out[i] = leave(self.forward(text, entry, limit)[0], 0)
        return out

    def traces(self, text: str, limit: int, entry: np.ndarray) -> tuple[np.ndarray, list[np.ndarray], np.ndarray]:
        """Ids common to all ways out, ids that follow for each state at the end, and the state each came from (-1: none)."""
        width = self.longest
        cuts = self._cuts(text, limit)
        came = np.full(width, -1, dtype=np.int64)
        tails = [np.zeros(0, dtype=np.int32)] * width
        common = np.zeros(0, dtype=np.int32)
        start = entry[: len(text) + 1].tolist()
        base, source = 0, None
        if cuts:
            first, base = cuts
            best, back = self.forward(text[:first], start)
            source, head = self.trace(text, back, first)
            body = b"".join(self.segment(s)[1] for s in _SEGMENT.findall(text[first:base]))
            common = np.concatenate([np.array(head, dtype=np.int32), np.frombuffer(body, dtype=np.int32)])
            start = [0.0]
        best, back = self.forward(text[base:], start, limit - base)
        for j in range(width):
            at = limit + j - base
            if at <= len(text) - base and best[at] > _LOW:
                origin, ids = self.trace(text[base:], back, at)
                came[j] = origin if source is None else source
                tails[j] = np.array(ids, dtype=np.int32)
        return common, tails, came


@lru_cache(maxsize=4)
def vocabulary(folder: str = TOKENIZERS, model: str = MODEL) -> Vocabulary:
    from sentencepiece import SentencePieceProcessor

    sp = SentencePieceProcessor(model_file=os.path.join(folder, model))
    n = sp.get_piece_size()
    special = {i for i in range(n) if sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i) or sp.is_unused(i)}
    pieces = [(sp.id_to_piece(i), sp.get_score(i), i) for i in range(n) if i not in special]
    return Vocabulary(pieces, [sp.piece_to_id(f"<0x{b:02X}>") for b in range(256)], n)


def token_counts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", folder: str = TOKENIZERS) -> DataFrame:
    """``doc_id, n_tokens`` of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = vocabulary(folder)
        for batch in batches:
            counts = [words.count_text(t.as_py()) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(counts, pa.int64())], names=["doc_id", "n_tokens"])

    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, n_tokens long")


def _ids_array(parts: list[np.ndarray]) -> pa.Array:
    offsets = np.zeros(len(parts) + 1, dtype=np.int32)
    np.cumsum([len(p) for p in parts], out=offsets[1:])
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(parts) if parts else np.zeros(0, np.int32)))


def _digest(words: Vocabulary, ids: np.ndarray) -> str:
    return hashlib.sha256(words.decode(ids).encode("utf-8", "surrogatepass")).hexdigest()


def encoded_and_checked(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", folder: str = TOKENIZERS, chunk: int = CHUNK) -> DataFrame:
    """``doc_id, n_tokens, ids, decoded_sha256``: the ids of every row and the digest of what they decode to.

    Texts of more than ``chunk`` characters go through the parallel scan. Each stage has one Python worker per task.
    """
    kind = docs.schema[id_col].dataType.simpleString()
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    long = F.coalesce(F.length("text"), F.lit(0)) > chunk

    def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = vocabulary(folder)
        for batch in batches:
            for a in range(0, batch.num_rows, 500):
                part = batch.slice(a, 500)
                ids = [words.encode(t.as_py()) for t in part.column(1)]
                digests = [_digest(words, x) for x in ids]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([len(x) for x in ids], pa.int64()), _ids_array(ids), pa.array(digests, pa.string())], names=["doc_id", "n_tokens", "ids", "decoded_sha256"])

    short = rows.where(~long).mapInArrow(lean(whole), f"doc_id {kind}, n_tokens long, ids array<int>, decoded_sha256 string")
    return short.unionByName(_scanned(rows.where(long), kind, folder, chunk))


def encoded(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", folder: str = TOKENIZERS, chunk: int = CHUNK) -> DataFrame:
    """``doc_id, ids`` of every row."""
    return encoded_and_checked(docs, id_col, text_col, folder, chunk).select("doc_id", "ids")


def product(matrices: np.ndarray) -> np.ndarray:
    """The max-plus product of matrices in order, halves combined first (the product is associative)."""
    while len(matrices) > 1:
        pairs = len(matrices) // 2
        even, odd = matrices[: 2 * pairs : 2], matrices[1 : 2 * pairs : 2]
        joined = (even[:, :, :, None] + odd[:, None, :, :]).max(2)
        matrices = np.concatenate([joined, matrices[2 * pairs :]])
    return matrices[0]


def entry_states(made: DataFrame, width: int) -> DataFrame:
    """``uid, k, entry``: the scores of all states at the entry of each chunk, from the matrices ``m`` of the chunks (uid, k, m).

    A scan by levels: ``FAN`` neighbours are combined into one matrix until a document has ``FAN`` at most, then the states
    go down again level by level. No task has more than ``FAN`` matrices of a document.
    """

    def up(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("k")
        whole = product(np.stack([np.frombuffer(m, dtype=np.float64).reshape(width, width) for m in pdf["m"]]))
        return pd.DataFrame({"uid": pdf["uid"].iloc[:1], "k": pdf["k"].iloc[:1] // FAN, "m": [whole.tobytes()]})

    def down(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("k")
        state, entries = np.frombuffer(pdf["entry"].iloc[0], dtype=np.float64), []
        for m in pdf["m"]:
            entries.append(state.tobytes())
            state = (state[:, None] + np.frombuffer(m, dtype=np.float64).reshape(width, width)).max(0)
        return pd.DataFrame({"uid": pdf["uid"], "k": pdf["k"], "entry": entries})

    levels = [cut_lineage(made)]
    n = (levels[0].agg(F.max("k")).first()[0] or 0) + 1
    group = F.floor(F.col("k") / FAN).cast("int").alias("g")
    while n > FAN:
        levels.append(cut_lineage(levels[-1].groupBy("uid", group).applyInPandas(up, "uid long, k int, m binary")))
        n = -(-n // FAN)
    start = np.full(width, _LOW)
    start[0] = 0.0
    entries = levels[-1].select("uid", F.lit(0).alias("g")).distinct().withColumn("entry", F.lit(start.tobytes()))
    for level in reversed(levels):
        rows = level.withColumn("g", group).join(entries, ["uid", "g"])
        entries = rows.groupBy("uid", "g").applyInPandas(down, "uid long, k int, entry binary")
        if level is not levels[0]:
            entries = entries.withColumnRenamed("k", "g")
    return entries


def _scanned(rows: DataFrame, kind: str, folder: str, chunk: int) -> DataFrame:
    reach = vocabulary(folder).longest - 1

    def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for doc, uid, text in zip(*(c for c in batch.columns), strict=True):
                text = " " + text.as_py()
                for k, a in enumerate(range(0, len(text), chunk)):
                    part = text[a : a + chunk + reach]
                    yield pa.RecordBatch.from_arrays([pa.array([doc.as_py()], batch.schema.field(0).type), pa.array([uid.as_py()], pa.int64()), pa.array([k], pa.int32()), pa.array([min(chunk, len(text) - a)], pa.int32()), pa.array([part], pa.string())], names=["doc_id", "uid", "k", "n", "part"])

    numbered = rows.select("doc_id", F.monotonically_increasing_id().alias("uid"), "text")
    parts = cut_lineage(numbered.mapInArrow(lean(split), f"doc_id {kind}, uid long, k int, n int, part string").repartition("uid", "k"))

    def matrices(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = vocabulary(folder)
        for batch in batches:
            made = [words.matrix(p.as_py(), n.as_py()).tobytes() for p, n in zip(batch.column(3), batch.column(2), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(made, pa.binary())], names=["uid", "k", "m"])

    made = parts.select("uid", "k", "n", "part").mapInArrow(lean(matrices), "uid long, k int, m binary")
    entries = entry_states(made, reach + 1)

    def trace(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = vocabulary(folder)
        for batch in batches:
            for doc, uid, k, n, part, entry in zip(*(c for c in batch.columns), strict=True):
                common, tails, came = words.traces(part.as_py(), n.as_py(), np.frombuffer(entry.as_py(), dtype=np.float64))
                yield pa.RecordBatch.from_arrays(
                    [pa.array([doc.as_py()], batch.schema.field(0).type), pa.array([uid.as_py()], pa.int64()), pa.array([k.as_py()], pa.int32()), pa.array([common.tobytes()], pa.binary()), pa.array([[t.tobytes() for t in tails]], pa.list_(pa.binary())), pa.array([came.tolist()], pa.list_(pa.int64()))],
                    names=["doc_id", "uid", "k", "common", "tails", "came"],
                )

    traced = parts.join(entries, ["uid", "k"]).select("doc_id", "uid", "k", "n", "part", "entry").mapInArrow(lean(trace), f"doc_id {kind}, uid long, k int, common binary, tails array<binary>, came array<bigint>")

    def meet(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("k")
        state, out = 0, []
        for common, tails, came in zip(pdf["common"][::-1], pdf["tails"][::-1], pdf["came"][::-1], strict=True):
            out.append(common + tails[state])
            state = int(came[state])
        ids = np.frombuffer(b"".join(reversed(out)), dtype=np.int32)
        return pd.DataFrame({"doc_id": pdf["doc_id"].iloc[:1].tolist(), "n_tokens": [len(ids)], "ids": [ids], "decoded_sha256": [_digest(vocabulary(folder), ids)]})

    return traced.groupBy("uid").applyInPandas(meet, f"doc_id {kind}, n_tokens long, ids array<int>, decoded_sha256 string")


def decoded(rows: DataFrame, ids_col: str = "ids", folder: str = TOKENIZERS) -> DataFrame:
    """The columns of ``rows`` but the ids, and the ``text`` that the ids stand for."""
    rest = [c for c in rows.columns if c != ids_col]
    packed_rows = rows.select(F.struct(*[F.col(f"`{c}`") for c in rest]).alias("row"), F.col(f"`{ids_col}`").alias("ids"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = vocabulary(folder)
        for batch in batches:
            for a in range(0, batch.num_rows, 500):
                part = batch.slice(a, 500)
                texts = [words.decode(x.values.to_numpy()) if x.is_valid else None for x in part.column(1)]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(texts, pa.string())], names=["row", "text"])

    schema = f"row {packed_rows.schema['row'].dataType.simpleString()}, text string"
    return packed_rows.mapInArrow(run, schema).select("row.*", "text")


def op4_token_counts(spark, sf_dir):
    return token_counts(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))


def op5_piece_encoding(spark, sf_dir):
    return encoded_and_checked(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
