"""Numpy kernels over one chunk's dense block; no Spark here, so each can be tested alone."""

from __future__ import annotations

import heapq
import itertools
import math
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
from numpy.lib.stride_tricks import sliding_window_view

from ..spec import BoxQuery, GridSpec
from .boxes import overlaps
from .scores import WINDOWS


def chunk_of(spec: GridSpec, chunk_id: int) -> tuple[list[int], list[int]]:
    """First and last cell of a chunk, clipped to the grid."""
    at = []
    for d in reversed(spec.dims):
        at.append(chunk_id % d.chunks)
        chunk_id //= d.chunks
    at.reverse()
    lo = [d.lo + c * d.chunk for d, c in zip(spec.dims, at, strict=True)]
    return lo, [min(a + d.chunk - 1, d.hi) for a, d in zip(lo, spec.dims, strict=True)]


def block_from_rows(coords: np.ndarray, values: np.ndarray, lo: list[int], shape: list[int]) -> tuple[np.ndarray, np.ndarray]:
    """(values, mask) of a dense block; integers stay integers. coords is (n, m), absolute; NaN values are empty cells."""
    whole = np.issubdtype(values.dtype, np.integer)
    data, mask = np.zeros(shape, np.int64 if whole else np.float64), np.zeros(shape, bool)
    for i in range(0, len(coords), 1 << 20):  # a slice at a time bounds the copies
        at, some = coords[i : i + (1 << 20)] - np.array(lo), values[i : i + (1 << 20)]
        inside = ((at >= 0) & (at < np.array(shape))).all(1) & (True if whole else ~np.isnan(some.astype(float)))
        where = tuple(at[inside].T)
        data[where], mask[where] = some[inside], True
    return data, mask


def window_sums(a: np.ndarray, size: tuple[int, ...], sliding: bool) -> np.ndarray:
    """Sums over all boxes. Sliding: along each axis what enters is added and what leaves subtracted (as differences of
    running sums), which costs the same for any box; else every box is summed by itself. Doubles slide without
    subtraction, one axis after the other, so that no rounding error of earlier cells stays in a box. Integer sums beyond
    64 bits raise OverflowError."""
    if not np.issubdtype(a.dtype, np.floating) and a.size:
        if max(-int(a.min()), int(a.max())) * math.prod(size) >= 1 << 63 and _overflows(a, size):
            raise OverflowError("a box's sum leaves 64 bits; cast the measure to DOUBLE or scale it down")
    if not sliding:
        axes = tuple(range(a.ndim, 2 * a.ndim))
        return sliding_window_view(a, size).sum(axis=axes)
    for axis, w in enumerate(size):
        if np.issubdtype(a.dtype, np.floating):
            a = sliding_window_view(a, w, axis=axis).sum(-1)
            continue
        c = np.cumsum(a, axis=axis)  # may wrap around; differences are right again, as each box's own sum fits
        zero = np.zeros_like(np.take(c, [0], axis=axis))
        c = np.concatenate([zero, c], axis=axis)
        n = c.shape[axis]
        a = np.take(c, range(w, n), axis=axis) - np.take(c, range(n - w), axis=axis)
    return a


def _overflows(a: np.ndarray, size: tuple[int, ...]) -> bool:
    near = a.astype(float)
    for axis, w in enumerate(size):
        near = sliding_window_view(near, w, axis=axis).sum(-1)
    return bool((np.abs(near) > 2.0**63 * (1 - 1e-12)).any())


def window_extreme(a: np.ndarray, size: tuple[int, ...], largest: bool) -> np.ndarray:
    """Largest or smallest value of each box, one axis after the other: slices are reused, nothing is subtracted."""
    for axis, w in enumerate(size):
        v = sliding_window_view(a, w, axis=axis)
        a = v.max(-1) if largest else v.min(-1)
    return a


def box_scores(data: np.ndarray, mask: np.ndarray, size: tuple[int, ...], fn: str, sliding: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """(scores, counts) for every legal start; where the count is 0 the score means nothing."""
    count = window_sums(mask.astype(np.int64), size, sliding)
    if fn == "count":
        return count, count
    if fn in ("sum", "avg"):
        total = window_sums(np.where(mask, data, 0), size, sliding)
        return (total if fn == "sum" else total / np.maximum(count, 1)), count
    if fn in ("min", "max"):
        worst = (np.iinfo(np.int64).max if data.dtype == np.int64 else np.inf) if fn == "min" else (np.iinfo(np.int64).min if data.dtype == np.int64 else -np.inf)
        return window_extreme(np.where(mask, data, worst), size, fn == "max"), count
    holes = np.where(mask, data.astype(float), np.nan)
    out = np.full(count.shape, np.nan)
    for i in range(count.shape[0]):  # one row of starts at a time bounds the memory
        w, some = sliding_window_view(holes[i : i + size[0]], size), count[i : i + 1] > 0
        out[i : i + 1][some] = WINDOWS[fn](w.reshape(*some.shape, -1)[some])
    return out, count


@dataclass
class Tri:
    """A Boolean that may be unknown, as in SQL; operators act on arrays."""

    true: np.ndarray
    known: np.ndarray

    def __and__(self, o):
        return Tri(self.true & o.true, (self.known & o.known) | (self.known & ~self.true) | (o.known & ~o.true))

    def __or__(self, o):
        return Tri(self.true | o.true, (self.known & o.known) | self.true | o.true)

    def __invert__(self):
        return Tri(self.known & ~self.true, self.known)


class Measured:
    """An aggregate array whose comparisons give Tri."""

    def __init__(self, value, known):
        self.value, self.known = value, known

    def _tri(self, hit):
        return Tri(hit & self.known, self.known)

    def __gt__(self, v):
        return self._tri(self.value > v)

    def __ge__(self, v):
        return self._tri(self.value >= v)

    def __lt__(self, v):
        return self._tri(self.value < v)

    def __le__(self, v):
        return self._tri(self.value <= v)

    def __eq__(self, v):
        return self._tri(self.value == v)

    def __ne__(self, v):
        return self._tri(self.value != v)

    __hash__ = None


@dataclass
class Boxes:
    """Qualifying boxes of a region: absolute starts (n, m), scores, counts; region tells where starts were looked for."""

    starts: np.ndarray
    score: np.ndarray
    count: np.ndarray
    region: tuple[list[int], list[int]]


def region_of(spec: GridSpec, q: BoxQuery, chunk_id: int, ownership: str = "start") -> tuple[list[int], list[int]]:
    """Legal starts a chunk scores: those in it, or (seam) those of all boxes that touch it."""
    c_lo, c_hi = chunk_of(spec, chunk_id)
    lo, hi = [], []
    for d, w, a, b in zip(spec.dims, q.size, c_lo, c_hi, strict=True):
        first, last = q.start_range(d, w)
        lo.append(max(a - (w - 1) if ownership == "seam" else a, first))
        hi.append(min(b, last))
    return lo, hi


class Block:
    """Dense arrays of a region's cells, made once; `score` computes the boxes of any part of the region's starts."""

    def __init__(self, spec: GridSpec, q: BoxQuery, coords: np.ndarray, columns: dict[str, np.ndarray], region: tuple[list[int], list[int]], sliding: bool = True):
        self.q, self.sliding, self.scored = q, sliding, 0
        self.lo, self.hi = region
        shape = [b - a + w for a, b, w in zip(self.lo, self.hi, q.size, strict=True)]
        self.arrays = {a: block_from_rows(coords, v, self.lo, shape) for a, v in columns.items()}
        if q.condition and any(a == "*" for _, a in q.condition.aggregates()):
            self.arrays["*"] = block_from_rows(coords, np.ones(len(coords), np.int64), self.lo, shape)

    def score(self, lo: list[int], hi: list[int]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(qualifies, score, count) of the starts lo..hi. Only cells of their boxes are touched; `scored` counts the boxes."""
        q = self.q
        cut = tuple(slice(a - o, b - o + w) for a, b, o, w in zip(lo, hi, self.lo, q.size, strict=True))
        self.scored += math.prod(b - a + 1 for a, b in zip(lo, hi, strict=True))

        def part(fn, a):
            data, mask = self.arrays[a]
            return box_scores(data[cut], mask[cut], q.size, fn, self.sliding)

        score, count = part(q.score, q.measure)
        ok = count > 0
        if q.condition:

            def of(fn, a):
                if a == "*":
                    n = part("count", "*")[0]
                    return Measured(n, np.ones(n.shape, bool))
                value, n = part(fn, a)
                return Measured(value, np.ones(n.shape, bool) if fn == "count" else n > 0)

            ok = ok & q.condition.holds(of).true
        return ok, score, count


class SlabScorer:
    """Scores a region tile by tile: for each tile only the starts of boxes that meet it and weren't scored before."""

    def __init__(self, spec: GridSpec, q: BoxQuery, coords: np.ndarray, columns: dict[str, np.ndarray], region: tuple[list[int], list[int]], sliding: bool = True):
        self.spec, self.block = spec, Block(spec, q, coords, columns, region, sliding)
        self.lo, self.hi = region
        self.checked = np.zeros([b - a + 1 for a, b in zip(self.lo, self.hi, strict=True)], bool)

    def slab(self, tile) -> tuple[slice, ...] | None:
        """The region's starts whose boxes meet the tile."""
        cut = []
        for t, a, b, w, d in zip(tile, self.lo, self.hi, self.block.q.size, self.spec.dims, strict=True):
            first, last = max(d.lo + int(t) * d.tile - w + 1, a), min(d.lo + (int(t) + 1) * d.tile - 1, b)
            if first > last:
                return None
            cut.append(slice(first - a, last - a + 1))
        return tuple(cut)

    def visit(self, tile) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(starts, scores, counts) of the tile's qualifying boxes that weren't scored yet."""
        m = len(self.lo)
        none = np.zeros((0, m), np.int64), np.zeros(0), np.zeros(0, np.int64)
        cut = self.slab(tile)
        new = None if cut is None else ~self.checked[cut]
        if new is None or not new.any():
            return none
        self.checked[cut] = True
        found = []
        for part in rectangles(new):
            lo = [a + c.start + s.start for a, c, s in zip(self.lo, cut, part, strict=True)]
            ok, score, count = self.block.score(lo, [a + s.stop - s.start - 1 for a, s in zip(lo, part, strict=True)])
            found.append((np.argwhere(ok) + np.array(lo), score[ok], count[ok]))
        return tuple(map(np.concatenate, zip(*found, strict=True)))


def rectangles(mask: np.ndarray) -> Iterator[tuple[slice, ...]]:
    """Disjoint boxes that cover just the true places: stretches of equal rows, then the same within a row."""
    if mask.ndim == 0:
        yield ()
        return
    rows = mask.reshape(len(mask), -1)
    cuts = [0, *(np.flatnonzero((rows[1:] != rows[:-1]).any(1)) + 1).tolist(), len(rows)]
    for a, b in itertools.pairwise(cuts):
        if rows[a].any():
            for rest in rectangles(mask[a]):
                yield (slice(a, b), *rest)


def chunk_boxes(spec: GridSpec, q: BoxQuery, chunk_id: int, coords: np.ndarray, columns: dict[str, np.ndarray], sliding: bool = True, ownership: str = "start", region=None) -> Boxes | None:
    """Scores all boxes of a chunk's region, or of a given part of it; None if it has no legal start."""
    lo, hi = region or region_of(spec, q, chunk_id, ownership)
    if any(a > b for a, b in zip(lo, hi, strict=True)):
        return None
    ok, score, count = Block(spec, q, coords, columns, (lo, hi), sliding).score(lo, hi)
    return Boxes(np.argwhere(ok) + np.array(lo), score[ok], count[ok], (lo, hi))


def owner_ceilings(spec: GridSpec, size: tuple[int, ...], lo: list[int], hi: list[int], tile_at: np.ndarray, ceilings: np.ndarray) -> np.ndarray:
    """For each start in lo..hi the best ceiling of the tiles its box meets; -inf if it meets none.

    tile_at holds global tile coordinates (n, m). Along an axis a box meets one of two numbers of tiles, by its start.
    """
    first = [(a - d.lo) // d.tile for a, d in zip(lo, spec.dims, strict=True)]
    last = [(b + w - 1 - d.lo) // d.tile for b, w, d in zip(hi, size, spec.dims, strict=True)]
    grid = np.full([b - a + 1 for a, b in zip(first, last, strict=True)], -np.inf)
    at = tile_at - np.array(first)
    inside = ((at >= 0) & (at < np.array(grid.shape))).all(1) if len(at) else np.zeros(0, bool)
    np.maximum.at(grid, tuple(at[inside].T), ceilings[inside])
    for axis, (a, b, w, d) in enumerate(zip(lo, hi, size, spec.dims, strict=True)):
        starts = np.arange(a, b + 1)
        f = (starts - d.lo) // d.tile - first[axis]
        n = (starts + w - 1 - d.lo) // d.tile - first[axis] - f + 1
        out = None
        for length in np.unique(n):
            v = sliding_window_view(grid, length, axis=axis).max(-1)
            got = np.take(v, np.minimum(f, v.shape[axis] - 1), axis=axis)
            if out is None:
                out = got
            else:
                pick = np.expand_dims(n == length, tuple(i for i in range(grid.ndim) if i != axis))
                out = np.where(pick, got, out)
        grid = out
    return grid


def contenders(starts: np.ndarray, score: np.ndarray, q: BoxQuery) -> tuple[np.ndarray, bool]:
    """(indices in order, closed) of a group's boxes that can be among the k answers, whatever boxes other groups hold;
    closed if the group's boxes that come after these in order can't.

    Overlap mode: the k best. Disjoint mode: a box shares cells with at most prod(2w - 1) starts, so no answer lies behind
    the first (k - 1) prod(2w - 1) + 1. Of boxes that share no cells it meets 2**m at most, one for each corner, so no answer
    lies behind (k - 1) 2**m + 1 such boxes either.
    """
    m, key = starts.shape[1], -score if q.order == "desc" else score
    most = q.k if q.mode == "overlap" else (q.k - 1) * math.prod(2 * w - 1 for w in q.size) + 1
    some = np.flatnonzero(key <= np.partition(key, most - 1)[most - 1]) if len(key) > most else np.arange(len(key))
    order = some[np.lexsort((*[starts[some, i] for i in range(m - 1, -1, -1)], key[some]))][:most]
    if q.mode == "overlap" or not len(order):
        return order, len(order) == most
    at, free, i = starts[order], np.ones(len(order), bool), 0
    for _ in range((q.k - 1) * 2**m + 1):
        i += int(free[i:].argmax())
        if not free[i]:
            return order, len(order) == most
        free[i:] &= (np.abs(at[i:] - at[i]) >= np.array(q.size)).any(1)
    return order[: i + 1], True


@dataclass
class Counters:
    tiles_visited: int = 0
    boxes_scored: int = 0
    chunks_read: int = 0


@dataclass(order=True)
class _Held:
    key: tuple
    start: tuple = field(compare=False)
    score: object = field(compare=False)
    count: int = field(compare=False)


class ChunkSearch:
    """Tile-wise search over one block: visit tiles by falling ceiling, score the unchecked boxes that meet the tile, keep
    the best as leader and the others in a pool. A displaced leader goes back to the pool, so none is lost. Boxes that meet
    no visited tile are never scored."""

    def __init__(self, spec: GridSpec, q: BoxQuery, coords, columns, tile_at, ceilings, chunk_id: int = 0, sliding: bool = True, ownership: str = "start"):
        self.spec, self.q, self.counters = spec, q, Counters()
        region = region_of(spec, q, chunk_id, ownership)
        self.open = all(a <= b for a, b in zip(*region, strict=True))
        self.sign = -1 if q.order == "desc" else 1
        self.pool: list[_Held] = []
        self.next = 0
        self.tile_at, self.ceilings = tile_at, ceilings
        self.order = np.zeros(0, np.int64)
        if self.open:
            self.scorer = SlabScorer(spec, q, coords, columns, region, sliding)
            self.order = np.lexsort((*[tile_at[:, i] for i in range(tile_at.shape[1] - 1, -1, -1)], -ceilings)) if len(tile_at) else self.order

    @property
    def bar(self) -> float:
        """The next tile's ceiling; -inf once all are visited."""
        return float(self.ceilings[self.order[self.next]]) if self.next < len(self.order) else -np.inf

    def visit(self, taken: list[tuple]) -> None:
        """Scores the unchecked boxes that meet the next tile and pools those clear of what was taken."""
        at = self.tile_at[self.order[self.next]]
        self.next += 1
        self.counters.tiles_visited += 1
        starts, scores, counts = self.scorer.visit(at)
        self.counters.boxes_scored = self.scorer.block.scored
        if taken and len(starts):  # in overlap mode, another chunk may have given the same box
            far = np.abs(starts[:, None, :] - np.array(taken)[None])
            clear = (far >= (np.array(self.q.size) if self.q.mode == "disjoint" else 1)).any(-1).all(-1)
            starts, scores, counts = starts[clear], scores[clear], counts[clear]
        for start, s, n in zip(starts.tolist(), scores.tolist(), counts.tolist(), strict=True):
            heapq.heappush(self.pool, _Held((self.sign * s, *start), tuple(start), s, n))

    def purge(self, taken: list[tuple]) -> None:
        """Takes what was announced out of the pool, and in disjoint mode all that overlaps it."""
        last = set(taken)
        keep = [h for h in self.pool if h.start not in last and (self.q.mode == "overlap" or not any(overlaps(h.start, t, self.q.size) for t in taken))]
        heapq.heapify(keep)
        self.pool = keep

    def best(self) -> _Held | None:
        return self.pool[0] if self.pool else None


def next_best(searches: list[ChunkSearch], taken: list[tuple]) -> _Held | None:
    """The best box of several chunks, once it beats every next ceiling strictly. The chunk with the highest next ceiling
    goes on; chunks whose next ceiling lies below the leader aren't touched."""
    while True:
        leaders = [s.best() for s in searches if s.pool]
        best = min(leaders, default=None)
        ahead = max((s for s in searches if s.open), key=lambda s: s.bar, default=None)
        if ahead is None or ahead.bar == -np.inf or (best is not None and best.score > ahead.bar):
            return best
        ahead.visit(taken)


def tile_loop(search: ChunkSearch) -> Iterator[_Held]:
    """Answers one by one; each is final when it is given."""
    taken: list[tuple] = []
    for _ in itertools.repeat(None, search.q.k):
        search.purge(taken[-1:])
        best = next_best([search], taken)
        if best is None:
            return
        taken.append(best.start)
        yield best
