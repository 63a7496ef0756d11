"""Dyadic intervals over tag positions from 1 on, in levels 0 .. l, as columns without Python workers.

An interval at level j has 2**j positions and a 0-based index. A cover is the least set of disjoint dyadic intervals
whose union is [x, y]; the containers of an interval are itself and those above it. Positions may lie beyond 2**l: the
top level then has more intervals than one.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def _piece(lvl: int, idx: Column) -> Column:
    return F.struct(F.lit(lvl).alias("lvl"), idx.cast("long").alias("idx"))


def cover(x: Column, y: Column, l: int) -> Column:
    """array<struct<lvl, idx>>: at each level the piece at either end whose parent sticks out of [x, y]; at the top all that are left."""
    pieces = []
    for j in range(l + 1):
        width = 1 << j
        left = F.shiftright((x - 1 + (width - 1)).cast("long"), j)
        right = F.shiftright(y.cast("long"), j)
        inside = left < right
        odd_left = left.bitwiseAND(F.lit(1)) == 1
        if j == l:
            top = F.when(inside, F.transform(F.sequence(left, right - 1), lambda i: _piece(l, i)))
        else:
            pieces.append(F.when(inside & odd_left, _piece(j, left)))
            pieces.append(F.when(inside & (right.bitwiseAND(F.lit(1)) == 1), _piece(j, right - 1)))
    top = F.coalesce(top, F.array().cast("array<struct<lvl:int,idx:bigint>>"))
    return F.concat(F.array_compact(F.array(*pieces)), top) if pieces else top


def cover_size(x: Column, y: Column, l: int) -> Column:
    return F.size(cover(x, y, l))


def ancestors(lvl: Column, idx: Column, max_lvl: int) -> Column:
    """Containers of the dyadic interval (lvl, idx), itself first, up to ``max_lvl``."""
    levels = F.when(lvl <= max_lvl, F.sequence(lvl, F.lit(max_lvl))).otherwise(F.array().cast("array<int>"))
    return F.transform(levels, lambda j: F.struct(j.cast("int").alias("lvl"), F.call_function("shiftright", idx.cast("long"), j - lvl).alias("idx")))


def point_ancestors(x: Column, max_lvl: int) -> Column:
    """Containers of the single position x."""
    return F.array(*[_piece(j, F.shiftright((x - 1).cast("long"), j)) for j in range(max_lvl + 1)])


def enclosing(x: Column, y: Column, l: int) -> Column:
    """Dyadic intervals that hold the whole of [x, y]."""
    low = [F.shiftright((x - 1).cast("long"), j) for j in range(l + 1)]
    return F.array_compact(F.array(*[F.when(low[j] == F.shiftright((y - 1).cast("long"), j), _piece(j, low[j])) for j in range(l + 1)]))


def level_intervals(spark: SparkSession, l: int, j: int) -> DataFrame:
    """``lvl, idx, lo, hi`` of the 2**(l-j) intervals of level j."""
    return spark.range(1 << (l - j)).select(F.lit(j).alias("lvl"), F.col("id").alias("idx"), (F.col("id") * (1 << j) + 1).alias("lo"), ((F.col("id") + 1) * (1 << j)).alias("hi"))


def cover_of(x: int, y: int, l: int) -> list[tuple[int, int]]:
    """The cover in plain Python, by descent from the top level; for tests and planning."""
    out, todo = [], [(l, i) for i in range((x - 1) >> l, ((y - 1) >> l) + 1)]
    while todo:
        j, i = todo.pop()
        lo, hi = i * (1 << j) + 1, (i + 1) * (1 << j)
        if x <= lo and hi <= y:
            out.append((j, i))
        elif lo <= y and x <= hi and j:
            todo += [(j - 1, 2 * i), (j - 1, 2 * i + 1)]
    return sorted(out)
