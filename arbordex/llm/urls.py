"""URL filters: a sorted array of 64-bit digests, mapped into memory and probed by binary search.

Each rule is a host, a path prefix and a verdict. Its key is the text ``host + path``; the keys' xxhash64 values
lie sorted in one file that a worker maps read-only, beside the texts themselves. A url makes one probe per
host suffix and rule path length; a digest that is found counts only when the stored text is the same, so a
collision can't give a verdict. The longest rule that fits wins; a url without one gets ``default``.

Nulls, texts without ``://`` and empty urls have an empty host and path, which no rule fits. The rule set is
handed to every task and therefore bounded: above ``max_rules`` the same probes run as an equi-join.
"""

from __future__ import annotations

import mmap
import os
import tempfile
from collections.abc import Iterable, Iterator, Sequence

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from arbordex.llm.common import packed

#: Host, path prefix, verdict.
RULES = (
    ("com", "/", "allow"),
    ("example.com", "/en/", "block"),
    ("www.example.com", "/en/", "allow"),
    ("net", "/es/", "block"),
    ("net", "/fr/", "block"),
)

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_and_path(url: Column) -> tuple[Column, Column]:
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substr(url, at + F.lit(3)))
    host = F.translate(F.regexp_extract(rest, r"^([^/?#]*)", 1), UPPER, LOWER)
    return F.coalesce(host, F.lit("")), F.coalesce(F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1), F.lit(""))


def digest(key: str) -> int:
    return xxhash.xxh64_intdigest(key.encode("utf-8", "surrogatepass"))


class DigestArray:
    """Sorted digests with their texts and verdicts; travels to the workers as bytes and is mapped there."""

    def __init__(self, rules: Iterable[tuple[str, str, str]]):
        last = {(host, path): verdict for host, path, verdict in rules}
        entries = sorted((digest(f"{h}\0{p}"), f"{h}\0{p}", v) for (h, p), v in last.items())
        self.size = len(entries)
        self.path_lengths = sorted({len(p) for _, p in last})
        self.texts = [t for _, t, _ in entries]
        self.verdicts = [v for _, _, v in entries]
        self.image = np.array([d for d, _, _ in entries], dtype=np.uint64).tobytes()
        self._keys: np.ndarray | None = None

    def __getstate__(self):
        return self.__dict__ | {"_keys": None}

    @property
    def keys(self) -> np.ndarray:
        if self._keys is None:
            if not self.size:
                self._keys = np.zeros(0, dtype=np.uint64)
            else:
                with tempfile.TemporaryFile() as f:  # has no name: nothing stays behind in the worker's folder
                    f.write(self.image)
                    f.flush()
                    self._keys = np.frombuffer(mmap.mmap(f.fileno(), os.fstat(f.fileno()).st_size, access=mmap.ACCESS_READ), dtype=np.uint64)
        return self._keys

    def find(self, keys: Sequence[str]) -> np.ndarray:
        """The entry of each key, -1 where there is none. Equal digests of different texts are walked through."""
        wanted = np.array([digest(k) for k in keys], dtype=np.uint64)
        at = np.searchsorted(self.keys, wanted)
        found = np.full(len(keys), -1, dtype=np.int64)
        for i in np.flatnonzero((at < self.size) & (self.keys[np.minimum(at, max(self.size - 1, 0))] == wanted) if self.size else np.zeros(len(keys), bool)):
            j = int(at[i])
            while j < self.size and self.keys[j] == wanted[i]:
                if self.texts[j] == keys[i]:
                    found[i] = j
                    break
                j += 1
        return found


def suffixes(host: str) -> list[str]:
    """The host and its parent domains, longest first."""
    out, at = [host], host.find(".")
    while at >= 0:
        out.append(host[at + 1 :])
        at = host.find(".", at + 1)
    return out


def probes(host: str, path: str, path_lengths: Sequence[int]) -> list[str]:
    """Keys of all rules that could fit, longest rule first (of one length, the longer host)."""
    pairs = [(h, path[:n]) for h in suffixes(host) for n in path_lengths if n <= len(path)]
    pairs.sort(key=lambda x: (-(len(x[0]) + len(x[1])), -len(x[0])))
    return [f"{h}\0{p}" for h, p in pairs]


def judge(df: DataFrame, url_col: str = "url", rules: Iterable[tuple[str, str, str]] = RULES, default: str = "allow", max_rules: int = 2_000_000) -> DataFrame:
    """``row`` (the input row), ``host``, ``path``, ``rule`` and ``verdict`` of every row."""
    rules = list(rules)
    host, path = host_and_path(F.col("row").getField(url_col))
    rows = packed(df).select("row", host.alias("host"), path.alias("path"))
    if len(rules) > max_rules:
        return _judge_by_join(rows, rules, default)
    array = DigestArray(rules)
    schema = rows.select("row", "host", "path", F.lit("").alias("rule"), F.lit("").alias("verdict")).schema
    for field in schema.fields:
        field.nullable = True

    def decide(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys: list[str] = []
            ends: list[int] = []
            for h, p in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                keys += probes(h, p, array.path_lengths)
                ends.append(len(keys))
            found = array.find(keys)
            hits = np.flatnonzero(found >= 0)
            first = np.searchsorted(hits, [0, *ends[:-1]] if ends else [])
            names: list[str | None] = []
            verdicts: list[str] = []
            for k, end in zip(first, ends, strict=True):
                entry = int(found[hits[k]]) if k < len(hits) and hits[k] < end else -1
                names.append(array.texts[entry].replace("\0", "") if entry >= 0 else None)
                verdicts.append(array.verdicts[entry] if entry >= 0 else default)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(names, pa.string()), pa.array(verdicts, pa.string())], names=["row", "host", "path", "rule", "verdict"])

    return rows.mapInArrow(decide, schema)


def _judge_by_join(rows: DataFrame, rules: list[tuple[str, str, str]], default: str) -> DataFrame:
    """The same verdicts for a rule set too large to hand out: distinct (host, path) pairs probe by an equi-join."""
    spark = rows.sparkSession
    last = {(h, p): v for h, p, v in rules}
    listed = spark.createDataFrame([(f"{h}\0{p}", h + p, v) for (h, p), v in last.items()], "key string, rule string, verdict string")
    lengths = F.array(*[F.lit(n) for n in sorted({len(p) for _, p in last})])
    parts = F.split("host", r"\.")
    pairs = rows.select("host", "path").distinct()
    keys = pairs.select("host", "path", F.explode(F.transform(F.sequence(F.lit(1), F.size(parts)), lambda i: F.array_join(F.slice(parts, i, F.size(parts)), "."))).alias("h"))
    keys = keys.select("host", "path", "h", F.explode(F.filter(lengths, lambda n: n <= F.length("path"))).alias("n"))
    keys = keys.withColumn("key", F.concat("h", F.lit("\0"), F.substring("path", F.lit(1), F.col("n"))))
    best = keys.join(listed, "key").groupBy("host", "path").agg(F.max_by(F.struct("rule", "verdict"), F.struct(F.length("rule"), F.length("h"))).alias("best"))
    joined = rows.join(best, ["host", "path"], "left")
    return joined.select("row", "host", "path", F.col("best.rule").alias("rule"), F.coalesce("best.verdict", F.lit(default)).alias("verdict"))


def op8_url_filter(spark, sf_dir):
    judged = judge(spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url"))
    return judged.select(F.col("row.page_id").alias("page_id"), "host", "path", "rule", "verdict")


OP8_SQL = """
WITH cut AS (
  SELECT page_id, CASE WHEN contains(url, '://') THEN substr(url, instr(url, '://') + 3) ELSE '' END AS rest FROM pages
), named AS (
  SELECT page_id,
         translate(regexp_extract(rest, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path
  FROM cut
), rules(h, p, v) AS (
  VALUES ('com', '/', 'allow'), ('example.com', '/en/', 'block'), ('www.example.com', '/en/', 'allow'), ('net', '/es/', 'block'), ('net', '/fr/', 'block')
), fits AS (
  SELECT n.page_id, n.host, n.path, arg_max(h || p, length(h || p)) AS rule, arg_max(v, length(h || p)) AS v
  FROM (SELECT DISTINCT * FROM named) n JOIN rules r ON (n.host = r.h OR ends_with(n.host, '.' || r.h)) AND starts_with(n.path, r.p)
  GROUP BY ALL
)
SELECT n.page_id AS page_id, n.host AS host, n.path AS path, f.rule AS rule, coalesce(f.v, 'allow') AS verdict
FROM named n LEFT JOIN fits f ON n.page_id IS NOT DISTINCT FROM f.page_id AND n.host = f.host AND n.path = f.path
"""
