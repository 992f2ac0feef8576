"""Sweep baseline: the classical placement of a rectangle of most weight.

Each cell is a rectangle of start positions. A line sweeps along the first dim and holds the weight of every start on it.
`sweep` is the single-unit reference: a tree over the second dim, and a new sweep for each answer. `sweep_topk` cuts the
starts into slabs, each swept once by a task of its own, which gives out every start that can be among the answers.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.boxes import ranked
from ..functions.kernel import Block, contenders
from ..spec import BoxQuery, GridSpec, ResourceGuardError
from .chunks import score_type, start_columns
from .exhaustive import topk

#: Starts of a slab, and of its line, unless the box is larger.
SLAB, LINE = 1 << 19, 1 << 12


class MaxTree:
    """Adds to a range of positions; gives the largest value and the first position that has it."""

    def __init__(self, n: int):
        self.n = 1 << max(0, (n - 1).bit_length())
        self.top = [0] * (2 * self.n)
        self.lazy = [0] * (2 * self.n)
        for i in range(n, self.n):
            self.top[self.n + i] = float("-inf")
        for i in range(self.n - 1, 0, -1):
            self.top[i] = max(self.top[2 * i], self.top[2 * i + 1])

    def add(self, lo: int, hi: int, v) -> None:
        """Adds v to positions lo..hi."""
        left, right = lo + self.n, hi + self.n + 1
        first, last = left, right - 1
        while left < right:
            if left & 1:
                self.top[left] += v
                self.lazy[left] += v
                left += 1
            if right & 1:
                right -= 1
                self.top[right] += v
                self.lazy[right] += v
            left, right = left >> 1, right >> 1
        for i in (first, last):
            while (i := i >> 1) >= 1:
                self.top[i] = max(self.top[2 * i], self.top[2 * i + 1]) + self.lazy[i]

    def best(self) -> tuple:
        i = 1
        while i < self.n:
            i = 2 * i if self.top[2 * i] >= self.top[2 * i + 1] else 2 * i + 1
        return self.top[1], i - self.n


def sweep(at: np.ndarray, values: list, spec: GridSpec, q: BoxQuery) -> list[tuple]:
    """(s_1, s_2, score, n_cells) of up to k disjoint boxes; values must be above 0."""
    (d1, w1), (d2, w2) = zip(spec.dims, q.size, strict=True)
    (lo1, hi1), (lo2, hi2) = q.start_range(d1, w1), q.start_range(d2, w2)
    out: list[tuple] = []
    if lo1 > hi1 or lo2 > hi2:
        return out
    events: dict[int, list] = {}
    for (x, y), v in zip(at.tolist(), values, strict=True):
        first, last = max(y - w2 + 1, lo2), min(y, hi2)
        if first > last or x < lo1 or x - w1 + 1 > hi1:
            continue
        events.setdefault(max(x - w1 + 1, lo1), []).append((first - lo2, last - lo2, v))
        events.setdefault(x + 1, []).append((first - lo2, last - lo2, -v))
    huge = sum(values) + 1
    taken: list[tuple] = []
    while len(out) < q.k:
        now = {k: list(v) for k, v in events.items()}
        for a, b in taken:
            first, last = max(b - w2 + 1, lo2) - lo2, min(b + w2 - 1, hi2) - lo2
            now.setdefault(max(a - w1 + 1, lo1), []).append((first, last, -huge))
            now.setdefault(a + w1, []).append((first, last, huge))
        tree, best, where = MaxTree(hi2 - lo2 + 1), 0, None
        for s in sorted(now):
            if s > hi1:
                break
            for lo, hi, v in now[s]:
                tree.add(lo, hi, v)
            top, pos = tree.best()
            if top > best:
                best, where = top, (s, pos + lo2)
        if where is None:
            break
        taken.append(where)
        inside = ((at >= np.array(where)) & (at < np.array(where) + np.array(q.size))).all(1)
        out.append((*where, best, int(inside.sum())))
    return out


class Line:
    """Weights and numbers of cells of the starts on a line, whose box has the sides given. Cells that come under it are
    added, those behind it taken off, by one running sum."""

    def __init__(self, starts: int, side: int, kind):
        self.side = side
        self.weight, self.count = np.zeros(starts, kind), np.zeros(starts, np.int64)

    def move(self, new: tuple[np.ndarray, np.ndarray], old: tuple[np.ndarray, np.ndarray]) -> None:
        """(places, values) of the cells that come under the line and of those behind it."""
        if not len(new[0]) and not len(old[0]):
            return
        for line, plus, minus in ((self.weight, new[1], old[1]), (self.count, 1, 1)):
            change = np.zeros(len(line) + self.side, line.dtype)
            change[new[0] + 1] += plus
            change[old[0] + 1] -= minus
            np.cumsum(change, out=change)  # may wrap around; differences are right again, as each box's own sum fits
            line += change[self.side :]
            line -= change[: -self.side]


def lines(spec: GridSpec, q: BoxQuery, at: np.ndarray, values: np.ndarray, lo: tuple, hi: tuple) -> Iterator[tuple]:
    """(start, weights, counts) for each line of a slab with the starts lo..hi; weights are whole lines, to be copied.

    Doubles are summed box by box, since a line would carry the rounding errors of cells long gone; so are whole numbers
    that could leave 64 bits, which raises OverflowError if a box does.
    """
    near = at - np.array(lo)
    inside = ((near >= 0) & (near < np.array(hi) - np.array(lo) + np.array(q.size))).all(1)
    at, near, values = at[inside], near[inside], values[inside]
    if not np.issubdtype(values.dtype, np.integer) or np.abs(values.astype(float)).sum() >= 2.0**62:
        block = Block(spec, q, at, {q.measure: values}, (list(lo), list(hi)))
        for s in range(lo[0], hi[0] + 1):
            _, weight, count = block.score([s, lo[1]], [s, hi[1]])
            yield s, weight[0], count[0]
        return
    order = np.argsort(near[:, 0], kind="stable")
    rows, y, values = near[order, 0], near[order, 1], values[order].astype(np.int64)
    cut = np.searchsorted(rows, np.arange(hi[0] - lo[0] + q.size[0] + 1)).tolist()
    line, none = Line(hi[1] - lo[1] + 1, q.size[1], np.int64), slice(0, 0)
    for i in range(len(cut) - 1):
        new, old = slice(cut[i], cut[i + 1]), slice(cut[i - q.size[0]], cut[i - q.size[0] + 1]) if i >= q.size[0] else none
        line.move((y[new], values[new]), (y[old], values[old]))
        if i >= q.size[0] - 1:
            yield lo[0] + i - q.size[0] + 1, line.weight, line.count


def sweep_slab(spec: GridSpec, q: BoxQuery, at: np.ndarray, values: np.ndarray, lo: tuple, hi: tuple) -> tuple:
    """(starts, scores, counts) of a slab's boxes that can be among the k answers. What comes later on the line beats a
    bar, below which none can be."""
    kept, held, bar, room = [], 0, None, 1 << 14

    def thin() -> None:
        nonlocal kept, held, bar, room
        parts = [np.concatenate(x) for x in zip(*kept, strict=True)]
        best, closed = contenders(parts[0], parts[1], q)
        kept, held = [tuple(x[best] for x in parts)], len(best)
        bar, room = parts[1][best[-1]] if closed else None, max(1 << 14, 2 * held)

    for s, weight, count in lines(spec, q, at, values, lo, hi):
        score = count if q.score == "count" else weight
        good = np.flatnonzero(count > 0 if bar is None else (count > 0) & (score > bar))
        if len(good):
            kept.append((np.stack([np.full(len(good), s), good + lo[1]], 1), score[good], count[good]))
            held += len(good)
            if held > room:
                thin()
    if kept:
        thin()
    return kept[0] if kept else (np.zeros((0, 2), np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64))


def slabs(spec: GridSpec, q: BoxQuery) -> list[tuple[int, int, int, int]]:
    """(first start, last start, starts of a slab, slabs) by dim."""
    (lo1, hi1), (lo2, hi2) = (q.start_range(d, w) for d, w in zip(spec.dims, q.size, strict=True))
    line = min(hi2 - lo2 + 1, max(LINE, 2 * q.size[1]))
    deep = min(hi1 - lo1 + 1, max(SLAB // line, 2 * q.size[0]))
    return [(lo, hi, n, (hi - lo) // n + 1) for lo, hi, n in ((lo1, hi1, deep), (lo2, hi2, line))]


def sweep_topk(grid: DataFrame, spec: GridSpec, q: BoxQuery, max_objects: int | None = None) -> DataFrame:
    """(rank, s_*, score, n_cells). 2-D, disjoint, `sum` or `count`, no condition.

    Raises ResourceGuardError if the grid holds more than `max_objects`; without it, any number is swept.
    """
    if len(spec.dims) != 2 or q.score not in ("sum", "count") or q.condition or q.mode != "disjoint" or q.order != "desc":
        raise ValueError("the sweep takes two dims, sum or count, disjoint boxes and no condition")
    q.validate(spec)
    df = (grid.where(q.cell_filter) if q.cell_filter else grid).where(F.col(q.measure).isNotNull()).select(*spec.cells, q.measure)
    if max_objects is not None and (n := df.count()) > max_objects:
        raise ResourceGuardError(f"{n} objects; at most {max_objects}")
    kind = score_type(grid, q)
    if any(lo > hi for lo, hi in (q.start_range(d, w) for d, w in zip(spec.dims, q.size, strict=True))):
        return ranked(grid.sparkSession, [], spec, kind)
    cuts, at = slabs(spec, q), F.lit(0).cast("long")
    for d, w, (lo, hi, n, many) in zip(spec.dims, q.size, cuts, strict=True):
        df = df.where(F.col(d.cell).between(lo, hi + w - 1))
        number = lambda c, lo=lo, n=n: F.call_function("div", c - F.lit(lo), F.lit(n))  # noqa: E731  a quotient of doubles is wrong beyond 2**53
        first, last = F.greatest(number(F.col(d.cell) - (w - 1)), F.lit(0)), F.least(number(F.col(d.cell)), F.lit(many - 1))
        df = df.withColumn(f"__c_{d.name}", F.explode(F.sequence(first, last)))
        at = at * many + F.col(f"__c_{d.name}")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        place = divmod(int(pdf["slab"].iloc[0]), cuts[1][3])
        lo = tuple(first + i * n for i, (first, _, n, _) in zip(place, cuts, strict=True))
        hi = tuple(min(a + n - 1, last) for a, (_, last, n, _) in zip(lo, cuts, strict=True))
        starts, score, count = sweep_slab(spec, q, pdf[spec.cells].to_numpy(), pdf[q.measure].to_numpy(), lo, hi)
        return pd.DataFrame({**{s: starts[:, i] for i, s in enumerate(spec.starts)}, "score": score, "n_cells": count})

    swept = df.select(at.alias("slab"), *spec.cells, q.measure).groupBy("slab").applyInPandas(run, f"{start_columns(spec)}, score {kind}, n_cells long")
    return topk(swept, spec, q)
