"""Sharding by a weighted hash tree of regions, racks and shards.

Every node takes, for a document, a draw that is exponentially distributed with the node's weight as its rate;
a document descends to the child with the least draw. A draw depends on the document's id and the node alone, so a
changed weight moves documents only into or out of the subtrees whose weights changed.

Added shards keep that promise to the letter. A shard that joins later has a draw of its own; its ancestors' draws
become the least of what they were and of the new one (the least of two exponential draws has the sum of their
rates). So a document either finds a draw of its old path to be the least and stays, or goes to the new shard.

Native: the plan has DataFrame functions only. Rows of a shard are numbered without a window over the shard: a
fixed number of hash buckets per shard is counted, the counts are summed up over the (bounded) bucket table, and
rows are numbered inside a bucket.

Null ids count as the text ``null``, null texts as no bytes. Repeated rows get the same shard and slots of their own.
Equal texts with different ids may lie in different shards: under the law ``key`` only the id decides.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Hash buckets per shard for numbering rows; shards x BUCKETS rows are broadcast.
BUCKETS = 1024
#: Draws use this many hexadecimal digits of a digest.
DIGITS = 13


@dataclass(frozen=True)
class ShardTree:
    """Regions of racks of shard weights; ``added`` are weights of shards that joined later, numbered on from the base."""

    regions: tuple[tuple[tuple[float, ...], ...], ...] = (((1.0,) * 4,) * 3,) * 2
    added: tuple[float, ...] = field(default=())

    @property
    def base(self) -> int:
        return sum(len(rack) for region in self.regions for rack in region)

    @property
    def count(self) -> int:
        return self.base + len(self.added)

    def grown(self, weight: float = 1.0) -> ShardTree:
        return ShardTree(self.regions, (*self.added, weight))


def _draw(key: Column, node: str, weight: float) -> Column:
    digits = F.conv(F.substring(F.md5(F.concat(key, F.lit(f"/{node}"))), 1, DIGITS), 16, 10).cast("double")
    return -F.log((digits + F.lit(0.5)) / F.lit(float(16**DIGITS))) / F.lit(float(weight))


def _least(options: list[tuple[Column, Column]]) -> Column:
    """The result that stands beside the least draw, the first of several."""
    pairs = [F.struct(draw.alias("draw"), F.lit(i).alias("i"), result.alias("result")) for i, (draw, result) in enumerate(options)]
    return reduce(lambda a, b: F.least(a, b), pairs).getField("result")


def assign(df: DataFrame, id_col: str, tree: ShardTree, out: str = "shard") -> DataFrame:
    """Add the shard number. Draws are columns of their own, so that each is worked out once."""
    key = F.coalesce(F.col(id_col).cast("string"), F.lit("null"))
    frame = df.withColumn("_key", key)
    region_draws = [(_draw(F.col("_key"), f"g{r}", sum(map(sum, region))), F.lit(r)) for r, region in enumerate(tree.regions)]
    late = [(_draw(F.col("_key"), f"s{tree.base + i}", w), F.lit(-1 - i)) for i, w in enumerate(tree.added)]
    frame = frame.withColumn("_region", _least(region_draws + late))
    racks = F.lit(None).cast("int")
    for r, region in enumerate(tree.regions):
        racks = F.when(F.col("_region") == r, _least([(_draw(F.col("_key"), f"g{r}.{k}", sum(rack)), F.lit(k)) for k, rack in enumerate(region)])).otherwise(racks)
    frame = frame.withColumn("_rack", racks)
    shard, first = F.lit(None).cast("int"), 0
    for r, region in enumerate(tree.regions):
        for k, rack in enumerate(region):
            draws = [(_draw(F.col("_key"), f"s{first + i}", w), F.lit(first + i)) for i, w in enumerate(rack)]
            shard = F.when((F.col("_region") == r) & (F.col("_rack") == k), _least(draws)).otherwise(shard)
            first += len(rack)
    for i in range(len(tree.added)):
        shard = F.when(F.col("_region") == -1 - i, F.lit(tree.base + i)).otherwise(shard)
    return frame.withColumn(out, shard.cast("int")).drop("_key", "_region", "_rack")


def shards(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", tree: ShardTree = ShardTree()) -> DataFrame:
    """``doc_id, size, text_crc32, law, shard, slot, grown_shard`` of every row; slots have no gaps within a shard."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    rows = docs.select(F.col(id_col).alias("doc_id"), (F.octet_length(text) + 8).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"))
    rows = assign(rows, "doc_id", tree)
    one_more = tree.grown()
    late = F.col("_grown").isNotNull()
    # With one more shard only its own draw can change the path: it is compared with the least draw of the regions.
    key = F.coalesce(F.col("doc_id").cast("string"), F.lit("null"))
    before = [_draw(key, f"g{r}", sum(map(sum, region))) for r, region in enumerate(tree.regions)] + [_draw(key, f"s{tree.base + i}", w) for i, w in enumerate(tree.added)]
    rows = rows.withColumn("_grown", F.when(_draw(key, f"s{tree.count}", one_more.added[-1]) < (F.least(*before) if len(before) > 1 else before[0]), F.lit(tree.count)))
    rows = rows.withColumn("grown_shard", F.when(late, F.col("_grown")).otherwise(F.col("shard")).cast("int")).drop("_grown")
    spread = F.conv(F.substring(F.md5(F.concat_ws("/", key, F.col("size"), F.col("text_crc32"))), 1, 8), 16, 10).cast("long")
    rows = rows.withColumn("bucket", F.pmod(spread, F.lit(BUCKETS)).cast("int"))
    counts = rows.groupBy("shard", "bucket").agg(F.count("*").alias("n"))
    before_it = Window.partitionBy("shard").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("shard", "bucket", F.coalesce(F.sum("n").over(before_it), F.lit(0)).alias("offset"))
    inside = Window.partitionBy("shard", "bucket").orderBy("doc_id", "size", "text_crc32")
    numbered = rows.withColumn("at", F.row_number().over(inside))
    out = numbered.join(F.broadcast(offsets), ["shard", "bucket"])  # at most shards x BUCKETS rows
    return out.select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", (F.col("offset") + F.col("at") - 1).cast("long").alias("slot"), "grown_shard")


def op2_sharding(spark, sf_dir):
    return shards(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))


def _sql_draw(node: str, weight: float) -> str:
    return f"(-ln((('0x' || substr(md5(k || '/{node}'), 1, {DIGITS}))::BIGINT + 0.5) / {16**DIGITS}.0) / {weight})"


def _sql_least(options: list[tuple[str, int]]) -> str:
    draws = [d for d, _ in options]
    return f"list_extract([{', '.join(str(r) for _, r in options)}], list_position([{', '.join(draws)}], least({', '.join(draws)})))"


def op2_sql(tree: ShardTree = ShardTree()) -> str:
    """The same placement as SQL; the checksum is worked out byte by byte from its polynomial."""
    regions = [(_sql_draw(f"g{r}", sum(map(sum, region))), r) for r, region in enumerate(tree.regions)]
    racks = " ".join(f"WHEN {r} THEN {_sql_least([(_sql_draw(f'g{r}.{k}', sum(rack)), k) for k, rack in enumerate(region)])}" for r, region in enumerate(tree.regions))
    leaves, first = [], 0
    for r, region in enumerate(tree.regions):
        for k, rack in enumerate(region):
            leaves.append(f"WHEN region = {r} AND rack = {k} THEN {_sql_least([(_sql_draw(f's{first + i}', w), first + i) for i, w in enumerate(rack)])}")
            first += len(rack)
    least = f"least({', '.join(d for d, _ in regions)})"
    step = "CASE WHEN v % 2 = 1 THEN xor(v >> 1, 3988292384) ELSE v >> 1 END"
    entry = "n::BIGINT"
    for _ in range(8):
        entry = step.replace("v", f"({entry})") if len(entry) < 40 else f"list_transform([{entry}], lambda v: {step})[1]"
    return f"""
WITH t0 AS (SELECT list({entry} ORDER BY n) AS a FROM range(256) r(n)),
t1 AS (SELECT a, list_transform(a, lambda x: xor(x >> 8, a[(x & 255) + 1])) AS b FROM t0),
t2 AS (SELECT a, b, list_transform(b, lambda x: xor(x >> 8, a[(x & 255) + 1])) AS c FROM t1),
t AS (SELECT a, b, c, list_transform(c, lambda x: xor(x >> 8, a[(x & 255) + 1])) AS e FROM t2),
raw AS (SELECT doc_id, coalesce(doc_id::VARCHAR, 'null') AS k, strlen(coalesce(text, '')) AS n, hex(encode(coalesce(text, ''))) AS x FROM documents),
w AS (
  SELECT doc_id, k, n, list_transform(range(0, n // 4), lambda i: ('0x' || x[8 * i + 7:8 * i + 8] || x[8 * i + 5:8 * i + 6] || x[8 * i + 3:8 * i + 4] || x[8 * i + 1:8 * i + 2])::BIGINT) AS words,
         list_transform(range(n - n % 4, n), lambda i: ('0x' || x[2 * i + 1:2 * i + 2])::BIGINT) AS rest
  FROM raw
), f AS (
  SELECT doc_id, k, n, rest, a, list_reduce(list_prepend(4294967295::BIGINT, words), lambda s, v: xor(xor(e[(xor(s, v) & 255) + 1], c[((xor(s, v) >> 8) & 255) + 1]), xor(b[((xor(s, v) >> 16) & 255) + 1], a[(xor(s, v) >> 24) + 1]))) AS s
  FROM w, t
), d AS (
  SELECT doc_id, k, n + 8 AS size, xor(list_reduce(list_prepend(s, rest), lambda s, v: xor(s >> 8, a[xor(s & 255, v) + 1])), 4294967295) AS text_crc32 FROM f
), g AS (SELECT *, {_sql_least(regions)} AS region, {_sql_draw(f's{tree.count}', 1.0)} < {least} AS late FROM d),
h AS (SELECT *, CASE region {racks} END AS rack FROM g),
s AS (SELECT *, (CASE {' '.join(leaves)} END)::INT AS shard, (('0x' || substr(md5(k || '/' || size || '/' || text_crc32), 1, 8))::BIGINT % {BUCKETS})::INT AS bucket FROM h)
SELECT doc_id, size::BIGINT AS size, text_crc32, 'key' AS law, shard,
       (row_number() OVER (PARTITION BY shard ORDER BY bucket, doc_id NULLS FIRST, size, text_crc32) - 1)::BIGINT AS slot,
       (CASE WHEN late THEN {tree.count} ELSE shard END)::INT AS grown_shard
FROM s
"""
