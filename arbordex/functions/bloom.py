"""Bloom filters over dyadic keys: sizes, hashes, building, testing.

A filter of one shard is one array of bits. A filter of several is rows ``shard, word_ix, bits`` (32 bits a word): all keys of a
document lie in one shard, so a posting probes one shard only and both sides meet by one shuffle on the shard. The hash is affine
arithmetic modulo a prime, the same in columns, in numpy and in any SQL.
"""

from __future__ import annotations

import math
from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Fixed values of the hash: the modulus and the multipliers.
M = 2147483647
A = (1000003, 69621, 8191, 131071, 48271)


def size(n_keys: int, fp: float) -> tuple[int, int]:
    """Bits and hash functions for so many keys at this rate of false positives."""
    n_bits = max(32, math.ceil(-max(n_keys, 1) * math.log(fp) / math.log(2) ** 2))
    return n_bits, max(1, round(n_bits / max(n_keys, 1) * math.log(2))) if n_keys else 1


def expected_fp(n_keys: int, n_bits: int, k: int) -> float:
    return (1 - math.exp(-k * n_keys / n_bits)) ** k


def hash1(p, d, lvl, idx, trace):
    """First hash of a key; works on columns, numpy arrays and integers alike."""
    h = (p * A[0] + 7) % M
    h = (h * A[0] + d % M) % M
    h = (h * A[2] + lvl * 64 + trace) % M
    return (h * A[3] + idx % M) % M


def hash2(h):
    return (h * A[4] + 11) % M


def shard_of(p, d, shards: int):
    return ((p * A[0] + 7) % M * A[1] + d % M) % M % shards


def positions(h: Column, k: int, n_bits: int) -> Column:
    second = hash2(h)
    return F.array(*[(h + i * second) % n_bits for i in range(k)])


def build(keys: DataFrame, k: int, n_bits: int, shards: int) -> DataFrame:
    """``shard, word_ix, bits`` from ``p, d, lvl, idx, trace``; ``n_bits`` is per shard. Partial aggregation ORs before the shuffle."""
    p, d, lvl, idx, trace = (F.col(c).cast("long") for c in ("p", "d", "lvl", "idx", "trace"))
    hashed = keys.select(shard_of(p, d, shards).cast("int").alias("shard"), hash1(p, d, lvl, idx, trace).alias("h"))
    bit = hashed.select("shard", F.explode(positions(F.col("h"), k, n_bits)).alias("at"))
    word = F.shiftright("at", 5).cast("int")
    one = F.call_function("shiftleft", F.lit(1).cast("long"), F.col("at").bitwiseAND(F.lit(31)).cast("int"))
    return bit.groupBy("shard", word.alias("word_ix")).agg(F.bit_or(one).alias("bits"))


def merge(*filters: DataFrame) -> DataFrame:
    """The union of filters of equal size and hashes."""
    return reduce(DataFrame.unionByName, filters).groupBy("shard", "word_ix").agg(F.bit_or("bits").alias("bits"))


def dense(word_ix: np.ndarray, bits: np.ndarray, n_bits: int) -> np.ndarray:
    out = np.zeros(n_bits // 32 + 1, dtype=np.int64)
    out[word_ix] = bits
    return out


def set_bits(packed: np.ndarray, h: np.ndarray, k: int, n_bits: int, low: int, high: int) -> None:
    """Set, in an array of bytes that begins at bit ``low``, those of the k bits of each hash that lie from ``low`` to before ``high``."""
    second = hash2(h)
    at = np.concatenate([(h + i * second) % n_bits for i in range(k)])
    if low > 0 or high < n_bits:
        at = at[(at >= low) & (at < high)] - low
    if not len(at):
        return
    at.sort()
    byte = at >> 3
    first = np.flatnonzero(np.concatenate([[True], byte[1:] != byte[:-1]]))
    packed[byte[first]] |= np.bitwise_or.reduceat(np.left_shift(1, at & 7).astype(np.uint8), first)


def contains(words: np.ndarray, h: np.ndarray, k: int, n_bits: int) -> np.ndarray:
    """Whether all k bits of each hash are set."""
    second = hash2(h)
    hit = np.ones(len(h), dtype=bool)
    for i in range(k):
        at = (h + i * second) % n_bits
        hit &= (words[at >> 5] >> (at & 31)) & 1 == 1
    return hit
