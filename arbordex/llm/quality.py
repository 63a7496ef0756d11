"""Quality classifier with hierarchical empirical Bayes over hosts and paths.

Two classifiers (good quality, toxic) give each document its evidence: logistic regressions over binned measures of
the text and over a sum of word weights. They are fitted on a bounded sample of labelled rows (``SAMPLE``, the rows
with the least id digests); everything else covers all documents. The evidence of all documents is then summed up by
host and by path. A host's rate is shrunk toward the global one, a path's toward its host's, each by a strength that the
method of moments finds in the spread between hosts and between paths; a site with few documents stays near its parent.
A document's posterior is its evidence with the global prior odds replaced by its path's.

Rows without source count as one host. Null texts count as empty. Ids that repeat among the labels count once (the
worse label); null labels do not count. Without both classes in the labels a classifier has no say.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from arbordex.llm.common import cut_lineage, lean, packed, spread_join

#: Labelled rows that the classifiers are fitted on, and words that they weigh.
SAMPLE, WORDS, BINS = 12_000, 4_000, 8
#: A document goes at this posterior of good quality or less, or of being toxic or more.
CUT = 0.5
#: Sites up to this many are broadcast.
SITES = 100_000
_WORD = re.compile(r"[^\W\d_]+")
_CLASSES = [b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz", b"0123456789", b".,;:", b"!?", b"*$%#&@+=~^", b"|<>/\\_[]{}()", b"\n", b" \t"]
_CLASS_OF = np.zeros((256, len(_CLASSES) + 1))
for _k, _chars in enumerate(_CLASSES):
    _CLASS_OF[list(_chars), _k] = 1
_CLASS_OF[128:, -1] = 1


def measures(text: str, words: list[str], distinct: set[str]) -> list[float]:
    data = np.frombuffer(text.encode("utf-8", "surrogatepass"), dtype=np.uint8)
    kinds = np.bincount(data, minlength=256) @ _CLASS_OF / max(len(data), 1)
    lines = text.split("\n")
    n = max(len(words), 1)
    return [*kinds.tolist(), np.log1p(len(words)), len(distinct) / n / (1 + 0.1 * np.log1p(n)), len(data) / n, len(set(lines)) / len(lines), n / len(lines)]


@dataclass
class Classifier:
    """Logistic regression over one indicator per bin of each measure and over the mean and sum of word weights."""

    words: dict[str, float]
    cuts: np.ndarray | None = None
    beta: np.ndarray | None = None

    def word_scores(self, distinct: set[str]) -> tuple[float, float]:
        get = self.words.get
        found = [x for x in map(get, distinct) if x is not None]
        return (sum(found) / np.sqrt(1 + len(distinct)), max(map(abs, found), default=0.0))

    def design(self, x: np.ndarray) -> np.ndarray:
        parts = [np.ones((len(x), 1)), np.clip(x[:, -2:], -30, 30)]
        for k in range(x.shape[1]):
            parts.append((x[:, k : k + 1] > self.cuts[k][None, :]).astype(float))
        return np.concatenate(parts, axis=1)

    def fit(self, x: np.ndarray, y: np.ndarray, ridge: float = 1.0) -> None:
        self.cuts = np.quantile(x, np.linspace(0, 1, BINS + 1)[1:-1], axis=0).T
        z = self.design(x)
        beta = np.zeros(z.shape[1])
        penalty = np.full(z.shape[1], ridge)
        penalty[0] = 1e-6
        for _ in range(40):
            p = 1 / (1 + np.exp(-np.clip(z @ beta, -30, 30)))
            step = np.linalg.solve((z * (p * (1 - p))[:, None]).T @ z + np.diag(penalty), z.T @ (y - p) - penalty * beta)
            beta += step * min(1.0, 5.0 / max(np.abs(step).max(), 1e-9))
            if np.abs(step).max() < 1e-6:
                break
        self.beta = beta

    def probability(self, x: np.ndarray, default: float) -> np.ndarray:
        if self.beta is None:
            return np.full(len(x), default)
        return 1 / (1 + np.exp(-np.clip(self.design(x) @ self.beta, -30, 30)))


@dataclass
class Model:
    good: Classifier
    toxic: Classifier

    def evidence(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        base, good, toxic = [], [], []
        if not texts:
            return np.zeros(0), np.zeros(0)
        for text in texts:
            text = text or ""
            words = _WORD.findall(text.lower())
            distinct = set(words)
            base.append(measures(text, words, distinct))
            good.append(self.good.word_scores(distinct))
            toxic.append(self.toxic.word_scores(distinct))
        base = np.array(base)
        return self.good.probability(np.c_[base, good], 1.0), self.toxic.probability(np.c_[base, toxic], 0.0)


def labelled(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> DataFrame:
    """``text, good, toxic`` of at most ``sample`` labelled documents, those with the least digests of their ids."""
    one = labels.where("doc_id IS NOT NULL AND quality IS NOT NULL AND toxic IS NOT NULL").groupBy("doc_id").agg(F.min("quality").alias("good"), F.max("toxic").alias("toxic"))
    picked = one.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    return docs.select("doc_id", "text").join(F.broadcast(picked), "doc_id").select("text", (F.col("good") > 0).cast("int").alias("good"), (F.col("toxic") > 0).cast("int").alias("toxic")).where("text IS NOT NULL")


def _word_weights(rows: DataFrame, target: str, n: tuple[int, int]) -> dict[str, float]:
    """Log odds of the words that tell the classes apart most surely, from counts over the sample."""
    words = rows.select(F.col(target).alias("y"), F.explode(F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit(r"[^\W\d_]+"), F.lit(0)))).alias("w"))
    counts = words.groupBy("w").agg(F.sum("y").cast("double").alias("a"), F.count("*").cast("double").alias("all"))
    rate1 = (F.col("a") + 0.5) / (n[1] + 1.0)
    rate0 = (F.col("all") - F.col("a") + 0.5) / (n[0] + 1.0)
    mean = F.col("all") / float(n[0] + n[1])
    z = (rate1 - rate0) / F.sqrt(mean * (1 - mean) * (1.0 / n[0] + 1.0 / n[1]) + F.lit(1e-12))
    scored = counts.select("w", z.alias("z"), F.log(rate1 / rate0).alias("odds")).where(F.abs("z") >= 4)
    return {r.w: float(np.clip(r.odds, -6, 6)) for r in scored.orderBy(F.abs("z").desc(), "w").limit(WORDS).collect()}


def fit(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> Model:
    rows = cut_lineage(labelled(docs, labels, sample))
    totals = rows.agg(F.count("*").alias("n"), F.coalesce(F.sum("good"), F.lit(0)).alias("good"), F.coalesce(F.sum("toxic"), F.lit(0)).alias("toxic")).first()
    models = {}
    for target in ("good", "toxic"):
        n = (totals.n - totals[target], totals[target])
        models[target] = Classifier(_word_weights(rows, target, n) if min(n) else {})
    model = Model(models["good"], models["toxic"])

    def features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for text in batch.column(0).to_pylist():
                words = _WORD.findall(text.lower())
                distinct = set(words)
                out.append([*measures(text, words, distinct), *model.good.word_scores(distinct), *model.toxic.word_scores(distinct)])
            yield pa.RecordBatch.from_arrays([pa.array(out, pa.list_(pa.float64())), batch.column(1), batch.column(2)], names=["x", "good", "toxic"])

    got = rows.mapInArrow(lean(features), "x array<double>, good int, toxic int").collect()  # at most ``sample`` rows of numbers
    x = np.array([r.x for r in got], dtype=float)
    for target, pick in (("good", slice(-4, -2)), ("toxic", slice(-2, None))):
        y = np.array([r[target] for r in got], dtype=float)
        if len(y) and 0 < y.sum() < len(y):
            getattr(model, target).fit(np.c_[x[:, :-4], x[:, pick]], y)
    return model


def with_evidence(docs: DataFrame, model: Model, keep_text: bool) -> DataFrame:
    """``row``, ``host``, ``path``, ``good``, ``toxic``: the evidence of every document."""
    host = F.coalesce(F.regexp_extract(F.col("row.source").cast("string"), r"^([^/]*)", 1), F.lit(""))
    path = F.concat_ws("/", F.coalesce(F.col("row.source").cast("string"), F.lit("")), F.coalesce(F.col("row.lang").cast("string"), F.lit("")))
    rows = packed(docs).select("row", host.alias("host"), path.alias("path"))
    row_type = rows.schema["row"].dataType
    if not keep_text:
        row_type = T.StructType([f for f in row_type.fields if f.name != "text"])
    schema = T.StructType([T.StructField("row", row_type), T.StructField("host", T.StringType()), T.StructField("path", T.StringType()), T.StructField("good", T.DoubleType()), T.StructField("toxic", T.DoubleType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (b.slice(a, 1000) for b in batches for a in range(0, b.num_rows, 1000)):
            row = batch.column(0)
            good, toxic = model.evidence(row.field("text").to_pylist())
            if not keep_text:
                fields = [i for i, f in enumerate(row.type) if f.name != "text"]
                row = pa.StructArray.from_arrays([row.field(i) for i in fields], fields=[row.type[i] for i in fields])
            yield pa.RecordBatch.from_arrays([row, batch.column(1), batch.column(2), pa.array(good), pa.array(toxic)], names=["row", "host", "path", "good", "toxic"])

    return rows.mapInArrow(lean(run), schema)


def _logit(x):
    x = F.greatest(F.lit(1e-6), F.least(F.lit(1 - 1e-6), x))
    return F.log(x / (1 - x))


def _strength(groups: DataFrame, mean: str, parent, n: str = "n") -> float:
    """Pseudo-documents that a group's parent counts for: from the spread of group means beyond chance (method of moments)."""
    beyond = F.sum((F.col(mean) - parent) * (F.col(mean) - parent) * F.col(n) - parent * (1 - parent))
    r = groups.agg(beyond.alias("b"), (F.sum(n) - F.count("*")).cast("double").alias("w"), F.avg(parent * (1 - parent)).alias("v")).first()
    if r is None or r.w is None or not r.w or not r.v:
        return 1e6
    spread = max((r.b or 0.0) / r.w, 0.0)
    return float(np.clip(r.v / spread - 1, 1.0, 1e6)) if spread > 0 else 1e6


def site_posteriors(evidence: DataFrame) -> DataFrame:
    """``host, path`` with the shrunk rates and the global ones; one row per path that occurs."""
    paths = cut_lineage(evidence.groupBy("host", "path").agg(F.count("*").alias("n"), F.avg("good").alias("good"), F.avg("toxic").alias("toxic")))
    hosts = paths.groupBy("host").agg(F.sum("n").alias("hn"), (F.sum(F.col("good") * F.col("n")) / F.sum("n")).alias("h_good"), (F.sum(F.col("toxic") * F.col("n")) / F.sum("n")).alias("h_toxic"))
    total = hosts.agg((F.sum(F.col("h_good") * F.col("hn")) / F.sum("hn")).alias("good"), (F.sum(F.col("h_toxic") * F.col("hn")) / F.sum("hn")).alias("toxic")).first()
    both = paths.join(hosts, "host")
    out = both
    for target, default in (("good", 1.0), ("toxic", 0.0)):
        prior = total[target] if total[target] is not None else default
        k_host = _strength(hosts, f"h_{target}", F.lit(prior), "hn")
        host = (F.col(f"h_{target}") * F.col("hn") + k_host * prior) / (F.col("hn") + k_host)
        k_path = _strength(both.withColumn("p", host), target, F.col("p"))
        out = out.withColumn(f"path_{target}", (F.col(target) * F.col("n") + k_path * host) / (F.col("n") + k_path)).withColumn(f"all_{target}", F.lit(float(prior)))
    return out.select("host", "path", "n", "path_good", "path_toxic", "all_good", "all_toxic")


def _posterior(evidence: DataFrame, sites: DataFrame) -> DataFrame:
    """The evidence with its site's rates. Sites are broadcast up to a checked number, a few numbers each; beyond it the hot ones are."""
    sites = cut_lineage(sites)
    joined = evidence.join(F.broadcast(sites), ["host", "path"]) if sites.count() <= SITES else spread_join(evidence, sites, ["host", "path"], "n")
    joined = joined.drop("n")
    for target in ("good", "toxic"):
        odds = _logit(F.col(target)) - _logit(F.col(f"all_{target}")) + _logit(F.col(f"path_{target}"))
        joined = joined.withColumn(f"p_{target}", 1 / (1 + F.exp(-odds)))
    return joined.withColumn("keep", (F.col("p_good") > CUT) & (F.col("p_toxic") < CUT))


def judged(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> DataFrame:
    """``doc_id, host, path, good_evidence, toxic_evidence, p_good, p_toxic, keep`` of every row."""
    slim = docs.select("doc_id", "text", "source", "lang")
    evidence = cut_lineage(with_evidence(slim, fit(docs, labels, sample), keep_text=False).select("row.doc_id", "host", "path", "good", "toxic"))
    out = _posterior(evidence, site_posteriors(evidence))
    return out.select("doc_id", "host", "path", F.col("good").alias("good_evidence"), F.col("toxic").alias("toxic_evidence"), "p_good", "p_toxic", "keep")


def kept(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> DataFrame:
    """The documents that the classifier keeps, with their columns. The evidence is worked out twice rather than shuffling texts."""
    model = fit(docs, labels, sample)
    slim = docs.select("doc_id", "text", "source", "lang")
    sites = site_posteriors(cut_lineage(with_evidence(slim, model, keep_text=False).select("host", "path", "good", "toxic")))
    return _posterior(with_evidence(docs, model, keep_text=True), sites).where("keep").select("row.*")


def op7_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judged(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet"))
