"""Exact top-k by inner product: ball trees per shard, branch and bound over blocks of queries.

Vectors are dealt to shards; each shard's ball tree is built once and kept as arrays beside its ball. Queries go in blocks,
which have balls too. Shards are searched in waves of doubling size: one shard first, then two, four and so on. After each
wave the k-th scores found so far go along to the next one, and pairs of a block and a shard whose balls can't reach them
are left out before any vector is moved. Inside a shard a block goes down the tree together: a node's bound for a query is its
inner product with the centre plus the query's length times the radius, nodes with the higher bound come first, and a query
leaves a subtree whose bound lies below its current k-th score. A task holds one tree and one block at a time.

Components count as ``floor(scale * x)``, x as double, so that scores are integers and ties are exact, also where they are
too large for doubles; scores beyond 64 bits count as the nearest number of 64 bits. Ties go to the smaller id.
Vectors that are null or hold null or non-finite components take no part, nor do rows without an id. Vectors of
another length than a query's are no candidates of it. Rows that repeat a query's id are its own.
"""

from __future__ import annotations

import io
from collections.abc import Iterator
from math import floor, log2

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from arbordex.llm.common import cut_lineage

#: Rows of a shard, queries of a block, rows of a tree's leaf, and blocks that share one copy of a shard's tree.
SHARD, BLOCK, LEAF, SHARED = 8192, 1024, 256, 16
_EXACT, _MOST = 2.0**53, 2**63 - 1
_NONE = -(2**63)


class BallTree:
    """Balls around halves of the data, split at the median of the widest direction between two far points."""

    PARTS = ("x", "ids", "centre", "radius", "left", "right", "first", "last")

    def __init__(self, x: np.ndarray, ids: np.ndarray, leaf: int = LEAF):
        self.leaf = leaf
        self._nodes: list[list] = []  # centre, radius, left, right, first and last row
        order = self._build(x, np.argsort(ids, kind="stable"), 0) if len(x) else np.zeros(0, dtype=np.int64)
        self.x, self.ids = x[order], ids[order]
        columns = list(zip(*self._nodes, strict=True)) if self._nodes else [[]] * 6
        self.centre = np.array(columns[0]).reshape(len(self._nodes), x.shape[1] if len(self._nodes) else 0)
        self.radius = np.array(columns[1], dtype=float)
        self.left, self.right, self.first, self.last = (np.array(c, dtype=np.int64) for c in columns[2:])

    def _build(self, x: np.ndarray, rows: np.ndarray, first: int) -> np.ndarray:
        points = x[rows]
        centre = points.mean(0)
        apart = np.sqrt(((points - centre) ** 2).sum(1))
        node = [centre, float(apart.max()), -1, -1, first, first + len(rows)]
        self._nodes.append(node)
        if len(rows) > self.leaf and apart.max() > 0:
            far = points[apart.argmax()]
            other = points[((points - far) ** 2).sum(1).argmax()]
            half = np.argpartition(points @ (other - far), len(rows) // 2)
            middle = len(rows) // 2
            node[2] = len(self._nodes)
            low = self._build(x, rows[half[:middle]], first)
            node[3] = len(self._nodes)
            high = self._build(x, rows[half[middle:]], first + middle)
            rows = np.concatenate([low, high])
        return rows

    def to_bytes(self) -> bytes:
        out = io.BytesIO()
        np.savez(out, **{name: getattr(self, name) for name in self.PARTS})
        return out.getvalue()

    @classmethod
    def from_bytes(cls, data: bytes) -> BallTree:
        tree = cls.__new__(cls)
        with np.load(io.BytesIO(data)) as parts:
            for name in cls.PARTS:
                setattr(tree, name, parts[name])
        return tree

    def search(self, q: np.ndarray, q_ids: np.ndarray, k: int, floors: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Scores and ids of up to k candidates a query that score ``floors`` or more; missing ones have score -inf."""
        large = max(np.abs(self.x).max(initial=1), 1) * max(np.abs(q).max(initial=1), 1) * q.shape[1] >= _EXACT
        kind = np.longdouble if large else np.float64  # 64 bits of an integer are exact in the former
        score = np.full((len(q), k), -np.inf, dtype=kind)
        found = np.full((len(q), k), np.iinfo(np.int64).max)
        if not len(self.radius) or not len(q):
            return score, found
        least = np.where(floors == _NONE, -np.inf, floors.astype(kind)).astype(kind)
        length = np.sqrt((q**2).sum(1))
        slack = 1e-9 * (length.max() + 1)

        def bound(node: int, active: np.ndarray) -> np.ndarray:
            centre = self.centre[node]
            return q[active] @ centre + length[active] * self.radius[node] * (1 + 1e-12) + slack * (1 + np.abs(centre).max(initial=0))

        def visit(node: int, active: np.ndarray) -> None:
            if self.left[node] < 0:
                for a in range(self.first[node], self.last[node], 4096):
                    self._scan(slice(a, min(a + 4096, self.last[node])), q, q_ids, active, k, least, score, found, large)
                return
            bounds = {child: bound(child, active) for child in (self.left[node], self.right[node])}
            for child in sorted(bounds, key=lambda c: -bounds[c].mean()):
                stay = active[bounds[child] >= least[active]]
                if len(stay):
                    visit(child, stay)

        root = np.arange(len(q))
        root = root[bound(0, root) >= least]
        if len(root):
            visit(0, root)
        return score, found

    def _scan(self, rows, q, q_ids, active, k, least, score, found, large) -> None:
        points, ids = self.x[rows], self.ids[rows]
        if large:
            whole = np.frompyfunc(int, 1, 1)
            got = np.clip(whole(q[active]) @ whole(points).T, -_MOST, _MOST).astype(np.longdouble)
        else:
            got = q[active] @ points.T
        got[q_ids[active][:, None] == ids[None, :]] = -np.inf
        better = (got >= least[active][:, None]) & (got > -np.inf)
        some = np.flatnonzero(better.any(1))
        if not len(some):
            return
        who = active[some]
        all_scores = np.concatenate([score[who], np.where(better[some], got[some], -np.inf)], axis=1)
        all_ids = np.concatenate([found[who], np.broadcast_to(ids, (len(who), len(ids)))], axis=1)
        if all_scores.shape[1] > 2 * k:  # everything that ties with the k-th stays for the exact order below
            kth = -np.partition(-all_scores, k - 1, axis=1)[:, k - 1]
            width = int((all_scores >= kth[:, None]).sum(1).max())
            if width < all_scores.shape[1] and np.isfinite(kth).all():
                top = np.argpartition(-all_scores, width - 1, axis=1)[:, :width]
                all_scores, all_ids = np.take_along_axis(all_scores, top, 1), np.take_along_axis(all_ids, top, 1)
        order = np.lexsort((all_ids, -all_scores), axis=1)[:, :k]
        score[who] = np.take_along_axis(all_scores, order, 1)
        found[who] = np.take_along_axis(all_ids, order, 1)
        least[who] = np.maximum(least[who], score[who, -1])


def _vectors(df: DataFrame, id_col: str, vec_col: str, scale: float) -> DataFrame:
    value = F.transform(F.col(vec_col), lambda x: F.floor(x.cast("double") * F.lit(float(scale))).cast("double"))
    sound = F.col(vec_col).isNotNull() & F.col(id_col).isNotNull() & F.forall(F.col(vec_col), lambda x: x.isNotNull() & ~F.isnan(x.cast("double")) & (F.abs(x.cast("double")) < F.lit(float("inf"))))
    return df.where(F.coalesce(sound, F.lit(False))).select(F.col(id_col).cast("long").alias("id"), value.alias("v"), F.size(vec_col).alias("dim"))


def _packs(rows: DataFrame, size: int, parts: int, as_tree: bool) -> DataFrame:
    """``pack, dim, centre, radius, longest, ids, load``: rows in packs of about ``size``; the load is a tree's bytes or the vectors'."""

    def pack(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("id", kind="stable")
        dim, ids = int(pdf["dim"].iloc[0]), pdf["id"].to_numpy(np.int64)
        x = np.stack(pdf["v"].to_numpy()).astype(np.float64).reshape(len(pdf), dim)
        centre = x.mean(0)
        ball = {"centre": [centre], "radius": [float(np.sqrt(((x - centre) ** 2).sum(1)).max())], "longest": [float(np.sqrt((x**2).sum(1)).max())]}
        load = BallTree(x, ids, LEAF).to_bytes() if as_tree else x.tobytes()
        return pd.DataFrame({"pack": [pdf["pack"].iloc[0]], "dim": [dim], **ball, "ids": [b"" if as_tree else ids.tobytes()], "load": [load]})

    numbered = rows.withColumn("pack", F.pmod(F.xxhash64("id", "v"), F.lit(parts)).cast("int"))
    return numbered.groupBy("pack", "dim").applyInPandas(pack, "pack int, dim int, centre array<double>, radius double, longest double, ids binary, load binary")


def _dot(a: str, b: str) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda t, x: t + x)


def top_k(df: DataFrame, queries: DataFrame, k: int, id_col: str = "vec_id", vec_col: str = "embedding", scale: float = 64.0) -> DataFrame:
    """``query_id, rank, vec_id, score`` of the k best candidates of every query."""
    base, asked = _vectors(df, id_col, vec_col, scale), _vectors(queries, id_col, vec_col, scale).dropDuplicates(["id", "v"])
    n_shards, n_blocks = (max(1, -(-rows.count() // size)) for rows, size in ((base, SHARD), (asked, BLOCK)))
    shards = cut_lineage(_packs(base, SHARD, n_shards, True))
    blocks = cut_lineage(_packs(asked, BLOCK, n_blocks, False).withColumnRenamed("pack", "block"))

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tree = None
        for batch in batches:
            for i in range(batch.num_rows):
                dim, block, ids, load, floors = (batch.column(c)[i].as_py() for c in ("dim", "block", "ids", "load", "floors"))
                if block < 0:
                    tree = BallTree.from_bytes(load)
                    continue
                q_ids = np.frombuffer(ids, dtype=np.int64)
                q = np.frombuffer(load, dtype=np.float64).reshape(len(q_ids), dim)
                least = np.full(len(q_ids), _NONE) if floors is None else np.frombuffer(floors, dtype=np.int64)
                score, found = tree.search(q, q_ids, k, least)
                row, col = np.nonzero(np.isfinite(score))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(row), block), pa.int32()), pa.array(np.full(len(row), dim), pa.int32()), pa.array(row, pa.int32()), pa.array(q_ids[row]), pa.array(found[row, col]), pa.array(score[row, col].astype(np.int64))], names=["block", "dim", "at", "query_id", "vec_id", "score"])

    def kth(pdf: pd.DataFrame) -> pd.DataFrame:
        """k-th scores of a block's queries, and the least of them (none while a query has fewer)."""
        full = pdf.groupby("at")["score"].agg(["size", "min"])
        n = int(pdf["n"].iloc[0])
        floors = np.full(n, _NONE, dtype=np.int64)
        floors[full.index[full["size"] >= k]] = full["min"][full["size"] >= k]
        return pd.DataFrame([{"block": pdf["block"].iloc[0], "dim": pdf["dim"].iloc[0], "floors": floors.tobytes(), "least": float(floors.min()) if floors.min() > _NONE else None}])

    schema = "block int, dim int, at int, query_id long, vec_id long, score long"
    order = [F.col("score").desc(), F.col("vec_id")]
    splits = -(-n_blocks // SHARED)
    found = None
    for wave in range(floor(log2(n_shards)) + 1):
        now = blocks.withColumns({"floors": F.lit(None).cast("binary"), "least": F.lit(None).cast("double")})
        if found is not None:
            sizes = blocks.select("block", "dim", (F.octet_length("ids") / 8).cast("long").alias("n"))
            known = found.join(sizes, ["block", "dim"]).groupBy("block", "dim").applyInPandas(kth, "block int, dim int, floors binary, least double")
            now = blocks.join(cut_lineage(known), ["block", "dim"], "left")
        balls = shards.where(F.col("pack").between(2**wave - 1, 2 ** (wave + 1) - 2)).select(F.col("pack").alias("shard"), "dim", F.col("centre").alias("s_centre"), F.col("radius").alias("s_radius"))
        pairs = balls.withColumn("block", F.explode(F.sequence(F.lit(0), F.lit(n_blocks - 1)))).join(now.select("block", "dim", "centre", "radius", "longest", "least"), ["block", "dim"])
        reach = _dot("centre", "s_centre") + F.sqrt(_dot("s_centre", "s_centre")) * F.col("radius") + F.col("longest") * F.col("s_radius")
        pairs = pairs.where(F.col("least").isNull() | (reach + F.abs(reach) * 1e-9 + F.col("longest") * 1e-6 + 1e-6 >= F.col("least")))
        pairs = cut_lineage(pairs.select("dim", "shard", "block", F.pmod("block", F.lit(splits)).alias("split")))
        trees = pairs.select("dim", "shard", "split").distinct().join(shards.select(F.col("pack").alias("shard"), "dim", "load"), ["dim", "shard"])
        trees = trees.select("dim", "shard", "split", F.lit(-1).alias("block"), F.lit(None).cast("binary").alias("ids"), "load", F.lit(None).cast("binary").alias("floors"))
        asks = pairs.join(now.select("dim", "block", "ids", "load", "floors"), ["dim", "block"]).select(*trees.columns)
        # Each tree is followed by the blocks that ask it.
        stream = trees.unionByName(asks).repartition("dim", "shard", "split").sortWithinPartitions("dim", "shard", "split", "block")
        got = stream.mapInArrow(search, schema)
        both = got if found is None else found.unionByName(got)
        found = cut_lineage(both.withColumn("nth", F.row_number().over(Window.partitionBy("block", "dim", "at").orderBy(*order))).where(F.col("nth") <= k).drop("nth"))
    ranked = found.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy(*order))).where(F.col("rank") <= k)
    return ranked.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def op6_exact_top_k(spark, sf_dir):
    rows = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "embedding")
    return top_k(rows, rows.where("vec_id % 20 = 0"), 20)


OP6_SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(64 * x::DOUBLE)::BIGINT) AS e FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), s AS (
  SELECT q.vec_id AS query_id, c.vec_id AS vec_id, list_sum(list_transform(list_zip(q.e, c.e), lambda z: z[1] * z[2]))::BIGINT AS score
  FROM v q JOIN v c ON q.vec_id % 20 = 0 AND c.vec_id <> q.vec_id
), r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s)
SELECT query_id, rank::INT AS rank, vec_id, score FROM r WHERE rank <= 20
"""
