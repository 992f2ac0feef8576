"""Kernels alone, on literal arrays and against brute force."""

import itertools

import numpy as np
import pytest

from gridtop.functions import kernel
from gridtop.functions.boxes import overlaps
from gridtop.functions.scores import ceiling_value
from gridtop.plans.sweep import MaxTree, sweep, sweep_slab
from gridtop.spec import BoxCondition, BoxQuery, Dim, GridSpec, cond_and, cond_not, cond_or

TRACE = np.array([[3, 5, 4, 10, 15, 16], [6, 2, 7, 8, 14, 16], [4, 9, 3, 7, 9, 6], [2, 8, 5, 11, 11, 4], [3, 6, 2, 13, 13, 5], [15, 1, 4, 6, 3, 7]])


def spec_of(shape, tile, chunk=None):
    return GridSpec(tuple(Dim(f"x{i}", 0, n - 1, c, t) for i, (n, t, c) in enumerate(zip(shape, tile, chunk or shape, strict=True))), ("v",))


def cells_of(a, mask=None):
    mask = np.ones(a.shape, bool) if mask is None else mask
    return np.argwhere(mask), a[mask]


def tiles_of(a, mask, spec, q):
    at, v = cells_of(a, mask)
    tiles = {}
    for c, x in zip(at, v, strict=True):
        key = tuple((int(i) - d.lo) // d.tile for i, d in zip(c, spec.dims, strict=True))
        tiles[key] = max(tiles.get(key, x), x)
    keys = np.array(sorted(tiles)).reshape(-1, a.ndim)
    return keys, np.array([float(ceiling_value(q.score, tiles[tuple(k)], q.volume, least=min, where=lambda c, x, y: x if c else y)) for k in keys])


def brute(a, mask, q, fn=None):
    """All boxes, then the choice as the query states it."""
    fns = {"sum": np.sum, "avg": np.mean, "min": np.min, "max": np.max, "median": np.median, "count": len, "p75": lambda v: np.quantile(v, 0.75)}
    boxes = []
    for start in itertools.product(*(range(n - w + 1) for n, w in zip(a.shape, q.size, strict=True))):
        cut = tuple(slice(s, s + w) for s, w in zip(start, q.size, strict=True))
        v = a[cut][mask[cut]]
        if len(v):
            boxes.append((fns[q.score](v).item() if q.score != "count" else len(v), start, len(v)))
    boxes.sort(key=lambda b: (-b[0], b[1]))
    if q.mode == "overlap":
        return boxes[: q.k]
    out = []
    for b in boxes:
        if len(out) < q.k and not any(overlaps(b[1], o[1], q.size) for o in out):
            out.append(b)
    return out


def search(a, q, tile, mask=None, sliding=True):
    mask = np.ones(a.shape, bool) if mask is None else mask
    spec = spec_of(a.shape, tile, [-(-n // t) * t for n, t in zip(a.shape, tile, strict=True)])
    keys, ceil = tiles_of(a, mask, spec, q)
    at, v = cells_of(a, mask)
    return kernel.ChunkSearch(spec, q, at, {"v": v}, keys, ceil, 0, sliding)


def answers(s):
    return [(h.score, h.start, h.count) for h in kernel.tile_loop(s)] if s.open else []


def test_progressive_trace():
    """Tiles in order T2, T5, T6: the first answer after one, the second after three; 16 of 25 boxes scored."""
    s = search(TRACE, BoxQuery(2, (2, 2), "sum", "v", mode="disjoint"), (2, 3))
    order = [tuple(int(x) for x in s.tile_at[i]) for i in s.order]
    assert order == [(0, 1), (2, 0), (2, 1), (1, 1), (1, 0), (0, 0)]
    assert [float(s.ceilings[i]) for i in s.order] == [64, 60, 52, 44, 36, 28]


def test_trace_answers():
    q = BoxQuery(2, (2, 2), "sum", "v", mode="disjoint")
    s = search(TRACE, q, (2, 3))
    seen = []
    for h in kernel.tile_loop(s):
        seen.append((h.start, h.score, s.counters.tiles_visited, s.counters.boxes_scored))
    assert [x[:3] for x in seen] == [((0, 4), 61, 1), ((3, 3), 48, 3)]
    assert seen[-1][3] == 16


def test_overlap_and_disjoint_on_trace():
    got = answers(search(TRACE, BoxQuery(4, (2, 2), "sum", "v"), (2, 3)))
    assert [(b, a) for a, b, _ in got] == [((0, 4), 61), ((3, 3), 48), ((0, 3), 47), ((1, 4), 45)]
    got = answers(search(TRACE, BoxQuery(5, (2, 2), "sum", "v", mode="disjoint"), (2, 3)))
    assert [(b, a) for a, b, _ in got] == [((0, 4), 61), ((3, 3), 48), ((0, 2), 29), ((2, 1), 25), ((4, 0), 25)]


def test_displaced_leader_is_kept():
    got = answers(search(np.array([10, 6, 8, 7]), BoxQuery(4, (1,), "sum", "v", mode="disjoint"), (2,)))
    assert [a for a, *_ in got] == [10, 8, 7, 6]


def test_negative_sparse_sum():
    a, mask = np.array([-4, -8, -8, -8, 0, -7]), np.array([1, 1, 1, 1, 0, 1], bool)
    assert answers(search(a, BoxQuery(1, (2,), "sum", "v"), (2,), mask)) == [(-7, (4,), 1)]
    assert a[mask][-1] * 2 < -7  # a bound by the whole box would be too low for the tile of that answer


def test_ties_go_to_the_smaller_start():
    ones = np.ones((4, 4), np.int64)
    assert [b for _, b, _ in answers(search(ones, BoxQuery(3, (2, 2), "sum", "v"), (2, 2)))] == [(0, 0), (0, 1), (0, 2)]
    assert [b for _, b, _ in answers(search(ones, BoxQuery(5, (2, 2), "sum", "v", mode="disjoint"), (2, 2)))] == [(0, 0), (0, 2), (2, 0), (2, 2)]


def test_slices_slide():
    assert TRACE[:2, 3:5].sum() == 47 and TRACE[:2, 4:6].sum() == 61
    assert [TRACE[:2, c].sum() for c in (3, 4, 5)] == [18, 29, 32] and 47 - 18 + 32 == 61
    assert kernel.window_sums(TRACE, (2, 2), True)[0, 3] == 47 and kernel.window_sums(TRACE, (2, 2), True)[0, 4] == 61


@pytest.mark.parametrize("seed", range(40))
def test_random_grids(seed):
    """Every score and mode, sparse and dense, signed, with ties; sliding changes nothing; counters follow the closed form."""
    rng = np.random.default_rng(seed)
    m = int(rng.integers(1, 5))
    shape = tuple(int(x) for x in rng.integers(1, (14, 9, 6, 5)[m - 1] + 1, m))
    tile, size = tuple(int(x) for x in rng.integers(1, 4, m)), tuple(int(x) for x in rng.integers(1, 4, m))
    a, mask = rng.integers(-20, 21, shape), rng.random(shape) < rng.choice([0.15, 0.5, 1.0])
    for fn, mode in itertools.product(("sum", "avg", "min", "max", "median", "count", "p75"), ("overlap", "disjoint")):
        q = BoxQuery(int(rng.integers(1, 8)), size, fn, "v", mode=mode)
        if any(w > n for w, n in zip(size, shape, strict=True)):
            assert answers(search(a, q, tile, mask)) == []
            continue
        want = brute(a, mask, q)
        for sliding in (True, False):
            s = search(a, q, tile, mask, sliding)
            got = answers(s)
            assert [(b, c) for _, b, c in got] == [(b, c) for _, b, c in want]
            assert [x for x, *_ in got] == pytest.approx([x for x, *_ in want])
        if len(want) == q.k:
            low = got[-1][0]
            assert s.counters.tiles_visited == int((s.ceilings >= low).sum())
        else:
            assert s.counters.tiles_visited == len(s.ceilings)


@pytest.mark.parametrize("seed", range(15))
def test_owner_ceilings(seed):
    """The best ceiling of the tiles a box meets bounds its score, and equals brute force."""
    rng = np.random.default_rng(seed)
    m = int(rng.integers(1, 4))
    shape = tuple(int(x) for x in rng.integers(4, 12, m))
    tile, size = tuple(int(x) for x in rng.integers(1, 4, m)), tuple(int(x) for x in rng.integers(1, 4, m))
    a, mask = rng.integers(-9, 10, shape), rng.random(shape) < 0.6
    spec, q = spec_of(shape, tile), BoxQuery(1, size, "sum", "v")
    keys, ceil = tiles_of(a, mask, spec, q)
    lo, hi = [0] * m, [n - w for n, w in zip(shape, size, strict=True)]
    own = kernel.owner_ceilings(spec, size, lo, hi, keys, ceil)
    score, count = kernel.box_scores(np.where(mask, a, 0), mask, size, "sum")
    of = {tuple(k): c for k, c in zip(keys.tolist(), ceil, strict=True)}
    for start in itertools.product(*(range(b + 1) for b in hi)):
        met = itertools.product(*(range(s // t, (s + w - 1) // t + 1) for s, w, t in zip(start, size, tile, strict=True)))
        want = max((of.get(t, -np.inf) for t in met), default=-np.inf)
        assert own[start] == want
        assert count[start] == 0 or score[start] <= want


def test_conditions_are_three_valued():
    at = np.array([[0], [1], [2]])
    spec = spec_of((3,), (1,))
    cols = {"v": np.array([1, 2, 3]), "w": np.array([5.0, np.nan, 1.0])}
    get = lambda c: [int(s[0]) for s in kernel.chunk_boxes(spec, BoxQuery(3, (1,), "sum", "v", c), 0, at, cols).starts]
    big, v1 = BoxCondition("avg", "w", ">", 3), BoxCondition("sum", "v", "=", 2)
    assert get(big) == [0] and get(cond_not(big)) == [2]
    assert get(cond_or(big, v1)) == [0, 1] and get(cond_and(big, cond_not(v1))) == [0]
    assert get(BoxCondition("count", "*", ">=", 1)) == [0, 1, 2] and get(BoxCondition("count", "w", "<>", 1)) == [1]


def test_blocks_keep_integers():
    big = (1 << 60) + 1
    data, mask = kernel.block_from_rows(np.array([[5], [9]]), np.array([big, 7]), [4], [3])
    assert data.dtype == np.int64 and data[1] == big and mask.tolist() == [False, True, False]


@pytest.mark.parametrize("seed", range(12))
def test_sweep(seed):
    rng = np.random.default_rng(seed)
    shape, size = tuple(int(x) for x in rng.integers(3, 12, 2)), tuple(int(x) for x in rng.integers(1, 4, 2))
    a, mask = rng.integers(1, 9, shape), rng.random(shape) < 0.4
    q = BoxQuery(4, size, "sum", "v", mode="disjoint")
    at, v = cells_of(a, mask)
    want = brute(a, mask, q) if all(w <= n for w, n in zip(size, shape, strict=True)) else []
    assert [(s, (x, y), n) for x, y, s, n in sweep(at, v.tolist(), spec_of(shape, (1, 1)), q)] == want


@pytest.mark.parametrize("kind", ["signed", "double", "big"])
@pytest.mark.parametrize("seed", range(6))
def test_contenders_of_slabs_hold_the_answers(seed, kind):
    """Values of both signs, none and very large ones: what slabs give out holds the greedy choice over all boxes."""
    rng = np.random.default_rng(seed)
    shape, size = tuple(int(x) for x in rng.integers(9, 20, 2)), tuple(int(x) for x in rng.integers(1, 4, 2))
    a, mask = rng.integers(-4, 5, shape), rng.random(shape) < 0.4
    a = a / 8 if kind == "double" else a * (1 << 57) if kind == "big" else a
    for q in (BoxQuery(3, size, "sum", "v", mode="disjoint"), BoxQuery(3, size, "count", "v", mode="disjoint")):
        (at, v), cut, out = cells_of(a, mask), shape[0] // 2, []
        for lo, hi in (((0, 0), (cut - 1, shape[1] - size[1])), ((cut, 0), (shape[0] - size[0], shape[1] - size[1]))):
            starts, score, count = sweep_slab(spec_of(shape, (1, 1)), q, at, v, lo, hi)
            out += [(s, tuple(x), n) for x, s, n in zip(starts.tolist(), score.tolist(), count.tolist(), strict=True)]
        chosen = []
        for r in sorted(out, key=lambda r: (-r[0], r[1])):
            if len(chosen) < q.k and not any(all(abs(x - y) < w for x, y, w in zip(r[1], c[1], size, strict=True)) for c in chosen):
                chosen.append(r)
        want = brute(a, mask, q)
        assert [r[1:] for r in chosen] == [tuple(r[1:]) for r in want] and np.allclose([float(r[0]) for r in chosen], [float(r[0]) for r in want])


def test_max_tree():
    rng = np.random.default_rng(0)
    t, a = MaxTree(13), np.zeros(13)
    for _ in range(200):
        lo, hi = sorted(rng.integers(0, 13, 2))
        v = int(rng.integers(-5, 6))
        t.add(int(lo), int(hi), v)
        a[lo : hi + 1] += v
        assert t.best() == (a.max(), int(a.argmax()))


def test_bad_queries():
    for bad in (dict(k=0, size=(1,)), dict(k=1, size=(0,)), dict(k=1, size=(1,), mode="x"), dict(k=1, size=(1,), order="up")):
        with pytest.raises(ValueError):
            BoxQuery(**bad)
    with pytest.raises(ValueError):
        BoxQuery(1, (1, 1)).validate(spec_of((3,), (1,)))
    with pytest.raises(ValueError):
        BoxCondition("sum", "v", "~", 1)
    assert GridSpec.from_json(spec_of((3, 4), (1, 2)).to_json()) == spec_of((3, 4), (1, 2))
