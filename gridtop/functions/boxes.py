"""Predicates and algebra of boxes, and the greedy choice of disjoint ones."""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..spec import BoxQuery, GridSpec

#: Boxes that reach the driver at once.
MOST = 1 << 16


def overlaps(a: Sequence[int], b: Sequence[int], size: Sequence[int]) -> bool:
    return all(abs(x - y) < w for x, y, w in zip(a, b, size, strict=True))


def overlap_column(starts: Sequence[str], other: Sequence, size: Sequence[int]) -> Column:
    return reduce(lambda p, q: p & q, (F.abs(F.col(s) - o) < w for s, o, w in zip(starts, other, size, strict=True)))


def intersection_volume(a: Sequence[Column], b: Sequence[Column], size: Sequence[int]) -> Column:
    return reduce(lambda p, q: p * q, (F.greatest(F.lit(0), F.lit(w) - F.abs(x - y)) for x, y, w in zip(a, b, size, strict=True)))


def iou(a: Sequence[Column], b: Sequence[Column], size: Sequence[int]) -> Column:
    both, volume = intersection_volume(a, b, size), reduce(lambda p, q: p * q, size)
    return both.cast("double") / (2 * volume - both)


def covers_cell(starts: Sequence[str], cell: Sequence[Column], size: Sequence[int]) -> Column:
    return reduce(lambda p, q: p & q, ((c >= F.col(s)) & (c < F.col(s) + w) for s, c, w in zip(starts, cell, size, strict=True)))


def cells_of(boxes: DataFrame, spec: GridSpec, size: Sequence[int]) -> DataFrame:
    """One row for each cell of each box: d_* beside the box's own columns."""
    for d, w in zip(spec.dims, size, strict=True):
        boxes = boxes.withColumn(d.cell, F.explode(F.sequence(F.col(d.start), F.col(d.start) + (w - 1))))
    return boxes


def union_area(boxes: DataFrame, spec: GridSpec, size: Sequence[int]) -> DataFrame:
    """How many distinct cells the boxes cover together."""
    return cells_of(boxes.select(*spec.starts), spec, size).select(*spec.cells).distinct().agg(F.count("*").alias("n_cells"))


def ordering(spec: GridSpec, order: str = "desc") -> list[Column]:
    return [F.desc("score") if order == "desc" else F.asc("score"), *(F.asc(s) for s in spec.starts)]


def greedy(rows: Iterable, spec: GridSpec, size: Sequence[int], k: int, taken: list | None = None) -> list:
    """Rows in order, each one kept that shares no cell with an earlier one."""
    chosen: list = list(taken or [])
    for r in rows:
        if len(chosen) >= k:
            break
        at = tuple(r[s] for s in spec.starts)
        if not any(overlaps(at, tuple(c[s] for s in spec.starts), size) for c in chosen):
            chosen.append(r)
    return chosen


def clear_of(scored: DataFrame, spec: GridSpec, size: Sequence[int], taken: Iterable) -> DataFrame:
    """Boxes that share no cell with those taken. A few are literals; many become an anti join over coarse blocks of
    start cells, so that the plan doesn't grow with them."""
    taken = list(taken)
    if not taken:
        return scored
    if len(taken) <= 64:
        hit = reduce(lambda p, q: p | q, (overlap_column(spec.starts, [t[s] for s in spec.starts], size) for t in taken))
        return scored.where(~hit)
    spark = scored.sparkSession
    schema = ", ".join(f"x_{s} long" for s in spec.starts)
    other = spark.createDataFrame([tuple(int(t[s]) for s in spec.starts) for t in taken], schema)
    keyed, near = scored, other
    for s, w in zip(spec.starts, size, strict=True):
        keyed = keyed.withColumn(f"b_{s}", F.floor(F.col(s) / w).cast("long"))
        near = near.withColumn(f"b_{s}", F.explode(F.array(*(F.floor(F.col(f"x_{s}") / w).cast("long") + i for i in (-1, 0, 1)))))
    hit = reduce(lambda p, q: p & q, (F.abs(F.col(s) - F.col(f"x_{s}")) < w for s, w in zip(spec.starts, size, strict=True)))
    same = reduce(lambda p, q: p & q, (keyed[f"b_{s}"] == near[f"b_{s}"] for s in spec.starts))
    return keyed.join(near, same & hit, "left_anti").drop(*(f"b_{s}" for s in spec.starts))


def prefix_greedy(scored: DataFrame, spec: GridSpec, q: BoxQuery, taken: list | None = None, first: int | None = None, most: int = MOST) -> list:
    """The greedy disjoint choice over a distributed frame: ever longer prefixes of the ordered boxes reach the driver.

    Greedy over a complete prefix is exact. What remains after it, less the boxes that overlap a choice, is looked at
    next. A prefix holds at most `most` rows, whatever k is; the prefixes of partitions meet in one task, not on the driver.
    """
    chosen = list(taken or [])
    length = first or 4 * q.k
    while len(chosen) < q.k:
        rows = clear_of(scored, spec, q.size, chosen).orderBy(*ordering(spec, q.order)).limit(min(length, most)).coalesce(1).collect()
        chosen = greedy(rows, spec, q.size, q.k, chosen)
        if len(rows) < min(length, most):
            break
        length *= 4
    return chosen


def ranked(spark, chosen: list, spec: GridSpec, score_type: str) -> DataFrame:
    """Chosen rows as (rank, s_*, score, n_cells)."""
    schema = "rank int, " + ", ".join(f"{s} long" for s in spec.starts) + f", score {score_type}, n_cells long"
    return spark.createDataFrame([(i + 1, *(int(r[s]) for s in spec.starts), r["score"], int(r["n_cells"])) for i, r in enumerate(chosen)], schema)
