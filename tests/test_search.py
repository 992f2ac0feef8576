"""The methods on Spark: all agree with each other and with brute force."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from gridtop.functions import kernel
from gridtop.functions.boxes import clear_of, prefix_greedy
from gridtop.functions.scores import SCORES, ScoreFn, quantile
from gridtop.plans.density import estimate_density, tile_windows, window_size
from gridtop.plans.exhaustive import exhaustive_topk, local_disjoint_merge, score_blocks, score_boxes
from gridtop.plans.messages import MessageRun
from gridtop.plans.planner import run, visited_share
from gridtop.plans.progressive import ProgressiveRun, progressive_topk, tilewise
from gridtop.plans.sweep import sweep_topk
from gridtop.plans.tiles import build_tiles, load_tiles, save_tiles, with_ceiling
from gridtop.sources import layout
from gridtop.sources.grids import GRIDS, infer_spec, planted_grid, synthetic_grid, table_grid
from gridtop.spec import BoxCondition, BoxQuery, Dim, GridSpec, ResourceGuardError

from .test_kernel import TRACE, brute, spec_of, tiles_of


def frame(spark, a, mask=None, tile=None, chunk=None, more=None):
    mask = np.ones(a.shape, bool) if mask is None else mask
    rows = [(*map(int, at), int(a[tuple(at)]), int(at[0]) * 10) for at in np.argwhere(mask)]
    names = [f"d_x{i}" for i in range(a.ndim)]
    df = spark.createDataFrame(rows, ", ".join(f"{n} long" for n in names) + ", v long, tens long")
    tile, chunk = tile or (2,) * a.ndim, chunk or (4,) * a.ndim
    return df, GridSpec(tuple(Dim(f"x{i}", 0, n - 1, c, t) for i, (n, t, c) in enumerate(zip(a.shape, tile, chunk, strict=True))), ("v", "tens"))


def rows_of(df):
    return [(r["score"], tuple(r[c] for c in df.columns if c.startswith("s_")), r["n_cells"]) for r in sorted(df.collect(), key=lambda r: r["rank"])]


def random_grid(seed, m):
    rng = np.random.default_rng(seed)
    shape = tuple(int(x) for x in rng.integers(4, (20, 10, 7, 5)[m - 1], m))
    return rng.integers(1, 40, shape), rng.random(shape) < 0.6


@pytest.mark.parametrize("m", [1, 2, 3, 4])
@pytest.mark.parametrize("mode", ["overlap", "disjoint"])
def test_methods_agree(spark, m, mode):
    a, mask = random_grid(m, m)
    g, spec = frame(spark, a, mask)
    q = BoxQuery(4, (2,) * m, "sum", "v", mode=mode)
    want = brute(a, mask, q)
    assert rows_of(exhaustive_topk(g, spec, q)) == want
    assert rows_of(exhaustive_topk(g, spec, q, incremental=True)) == want
    assert rows_of(exhaustive_topk(g, spec, q, chunked=True)) == want
    for bound in ("max", "chunk", "tile", "tilesum"):
        assert rows_of(progressive_topk(g, spec, q, bound=bound, first=2, growth=2)) == want
    assert rows_of(progressive_topk(g, spec, q, protocol="tilewise", bound="chunk")) == want
    assert rows_of(progressive_topk(g, spec, q, protocol="messages", groups=3)) == want
    assert rows_of(run("auto", g, spec, q)) == want
    if m == 2 and mode == "disjoint":
        assert rows_of(sweep_topk(g, spec, q)) == want


@pytest.mark.parametrize("score", ["avg", "min", "max", "median", "count"])
def test_scores_agree(spark, score):
    a, mask = random_grid(7, 2)
    a = a - 20
    g, spec = frame(spark, a, mask)
    q = BoxQuery(5, (3, 2), score, "v", mode="disjoint")
    want = brute(a, mask, q)
    for df in (exhaustive_topk(g, spec, q), exhaustive_topk(g, spec, q, incremental=True), progressive_topk(g, spec, q, first=2), progressive_topk(g, spec, q, sliding=False)):
        got = rows_of(df)
        assert [r[1:] for r in got] == [r[1:] for r in want] and [r[0] for r in got] == pytest.approx([r[0] for r in want])


@pytest.mark.parametrize("chunk", [(2, 2), (4, 6), (50, 50)])
def test_boxes_larger_than_chunks(spark, chunk):
    a, mask = random_grid(11, 2)
    g, spec = frame(spark, a, mask, chunk=chunk)
    q = BoxQuery(3, (3, 4), "sum", "v", mode="disjoint")
    want = brute(a, mask, q)
    assert rows_of(exhaustive_topk(g, spec, q, chunked=True)) == want
    assert rows_of(progressive_topk(g, spec, q, first=1, growth=2)) == want
    assert rows_of(progressive_topk(g, spec, q, protocol="messages", groups=2)) == want


def cells_arrays(a):
    return np.argwhere(np.ones(a.shape, bool)), {"v": a.ravel()}


def test_conditions(spark):
    g, spec = frame(spark, TRACE, tile=(2, 3), chunk=(4, 6))
    q = BoxQuery(1, (2, 2), "sum", "v", BoxCondition("avg", "tens", ">", 30), "disjoint")
    for df in (exhaustive_topk(g, spec, q), exhaustive_topk(g, spec, q, incremental=True), progressive_topk(g, spec, q, first=1)):
        assert rows_of(df) == [(48, (3, 3), 4)]
    never = BoxQuery(1, (2, 2), "sum", "v", BoxCondition("min", "tens", ">", 999))
    assert exhaustive_topk(g, spec, never).count() == 0 and progressive_topk(g, spec, never).count() == 0


def test_edges(spark):
    g, spec = frame(spark, TRACE, tile=(2, 3), chunk=(4, 6))
    assert exhaustive_topk(g, spec, BoxQuery(2, (7, 1), "sum", "v")).count() == 0
    assert progressive_topk(g, spec, BoxQuery(2, (7, 1), "sum", "v")).count() == 0
    assert rows_of(progressive_topk(g, spec, BoxQuery(99, (6, 6), "sum", "v", mode="disjoint"))) == [(int(TRACE.sum()), (0, 0), 36)]
    for df in (exhaustive_topk(g.limit(0), spec, BoxQuery(2, (2, 2), "sum", "v", mode="disjoint")), progressive_topk(g.limit(0), spec, BoxQuery(2, (2, 2), "sum", "v")), progressive_topk(g.limit(0), spec, BoxQuery(2, (2, 2), "sum", "v"), protocol="tilewise")):
        assert df.count() == 0 and df.columns == ["rank", "s_x0", "s_x1", "score", "n_cells"]
    within = BoxQuery(1, (2, 2), "sum", "v", within={"x0": (2, 9)})
    assert rows_of(progressive_topk(g, spec, within)) == rows_of(exhaustive_topk(g, spec, within)) == [(48, (3, 3), 4)]
    low = BoxQuery(2, (2, 2), "sum", "v", order="asc")
    assert rows_of(progressive_topk(g, spec, low)) == rows_of(exhaustive_topk(g, spec, low))


def test_local_lists_do_not_merge(spark):
    """Merging chunks' own disjoint lists gives the wrong second answer; the message protocol gives the right one."""
    a = np.array([1, 1, 7, 8, 9, 10, 2, 2])
    g, spec = frame(spark, a, tile=(2,), chunk=(4,))
    q = BoxQuery(2, (2,), "sum", "v", mode="disjoint")
    want = [(19, (4,), 2), (15, (2,), 2)]
    assert rows_of(progressive_topk(g, spec, q, protocol="messages", groups=2)) == want
    assert rows_of(exhaustive_topk(g, spec, q)) == want
    assert [(r["score"], r["s_x0"]) for r in local_disjoint_merge(g, spec, q, 2)] != [(19, 4), (15, 2)]


def test_messages_stay_below_their_bound(spark):
    a, mask = random_grid(5, 2)
    g, spec = frame(spark, a, mask, chunk=(2, 2))
    q = BoxQuery(4, (2, 2), "sum", "v", mode="disjoint")
    r = MessageRun(g, spec, q, groups=4)
    n = sum(1 for _ in r)
    assert 0 < r.messages <= 3 * 3 * q.k and r.announcements == 3 * n


def test_answers_are_final_and_early(spark):
    a, mask = random_grid(3, 2)
    g, spec = frame(spark, a, mask)
    q = BoxQuery(5, (2, 2), "sum", "v", mode="disjoint")
    r = ProgressiveRun(g, spec, q, first=1, growth=1)
    first = next(iter(r))
    assert (first.score, first.start) == brute(a, mask, q)[0][:2] and r.metrics.waves <= 40
    whole = ProgressiveRun(g, spec, q, first=1, growth=2)
    got = list(whole)
    assert [a.score for a in got] == sorted((a.score for a in got), reverse=True) and len(whole.metrics.delays()) == len(got) - 1


def test_doubles_do_not_drift(spark):
    """Cells of 1e16 beside cells of 0.1: a running sum would carry the large ones' rounding errors into later boxes."""
    rng = np.random.default_rng(0)
    a = np.round(rng.random((12, 12)), 3)
    a[:, :3] = 1e16
    spec = spec_of(a.shape, (3, 3), (6, 6))
    g = spark.createDataFrame([(int(i), int(j), float(a[i, j])) for i, j in np.argwhere(a > -1)], "d_x0 long, d_x1 long, v double")
    q = BoxQuery(5, (2, 2), "sum", "v", mode="disjoint", within={"x1": (4, 9)})
    want = [(a[i : i + 2, j : j + 2].sum(), (i, j)) for i in range(11) for j in range(4, 10)]
    top = max(want)[0]
    runs = [exhaustive_topk(g, spec, q), exhaustive_topk(g, spec, q, incremental=True), exhaustive_topk(g, spec, q, True, True), progressive_topk(g, spec, q), progressive_topk(g, spec, q, protocol="tilewise"), progressive_topk(g, spec, q, protocol="messages", groups=2)]
    found = [rows_of(r) for r in runs]
    assert all([b for _, b, _ in f] == [b for _, b, _ in found[0]] for f in found)
    assert all(f[0][0] == pytest.approx(top, rel=1e-12) and [s for s, *_ in f] == pytest.approx([s for s, *_ in found[0]], rel=1e-12) for f in found)


def test_sums_beyond_64_bits_are_refused(spark):
    a = np.full((4, 4), 1 << 61)
    g, spec = frame(spark, a, tile=(2, 2), chunk=(4, 4))
    q = BoxQuery(1, (2, 2), "sum", "v")
    for run_it in (lambda: exhaustive_topk(g, spec, q).collect(), lambda: exhaustive_topk(g, spec, q, False, True).collect(), lambda: progressive_topk(g, spec, q).collect()):
        with pytest.raises(Exception, match="(?i)overflow|64 bits"):
            run_it()
    exact = (1 << 53) + 1  # whole numbers that no double holds
    b = np.full((4, 4), 3)
    b[1, 1] = exact
    g, spec = frame(spark, b, tile=(2, 2), chunk=(4, 4))
    assert rows_of(progressive_topk(g, spec, BoxQuery(1, (1, 1), "sum", "v")))[0][:2] == (exact, (1, 1))


def test_tiles_that_are_not_visited_are_not_scored(spark, monkeypatch):
    """Counted where boxes are computed: one hot spot, so most boxes are never looked at."""
    a = np.ones((60, 60), np.int64)
    a[30:33, 30:33] = 1000
    mask = np.ones(a.shape, bool)
    spec = spec_of(a.shape, (5, 5))
    q = BoxQuery(1, (3, 3), "sum", "v", mode="disjoint")
    keys, ceil = tiles_of(a, mask, spec, q)
    done = []
    plain = kernel.box_scores
    monkeypatch.setattr(kernel, "box_scores", lambda *x: done.append(1) or plain(*x))
    s = kernel.ChunkSearch(spec, q, *cells_arrays(a), keys, ceil)
    assert not done
    assert [h.start for h in kernel.tile_loop(s)] == [(30, 30)]
    assert len(done) == s.counters.tiles_visited == 1 and s.counters.boxes_scored == 49
    g, _ = frame(spark, a, tile=(5, 5), chunk=(20, 20))
    gspec = spec_of(a.shape, (5, 5), (20, 20))
    r = ProgressiveRun(g, gspec, q, first=1, growth=1.01, track=True)
    assert [x.start for x in r] == [(30, 30)] and r.metrics.boxes_scored == 49
    m = MessageRun(g, gspec, q, groups=3)
    got = [x.start for x in m]
    m.count_work()
    assert got == [(30, 30)] and m.metrics.boxes_scored < 58 * 58 and m.metrics.chunks_read < 9  # chunks of a group that holds the spot stay unread


def test_auto_choice_counts_boxes_once(spark):
    """Boxes around neighbouring tiles repeat; the k-th answer is taken over distinct ones."""
    a = np.ones((20, 20), np.int64)
    a[10, 10] = 100
    g, spec = frame(spark, a, tile=(2, 2), chunk=(20, 20))
    assert visited_share(g, spec, BoxQuery(4, (2, 2), "sum", "v")) < 0.1
    assert visited_share(g, spec, BoxQuery(5, (2, 2), "sum", "v", mode="disjoint")) > 0.9


@pytest.mark.parametrize("score", ["avg", "sum", "median"])
def test_blocks_score_each_box_once_and_store_none(spark, monkeypatch, score):
    """Several blocks, more tasks than lists; the shuffle carries cells, not cells times volume."""
    from gridtop.plans import exhaustive

    monkeypatch.setattr(exhaustive, "ROWS", 40)
    monkeypatch.setattr(exhaustive, "LISTS", 3)
    monkeypatch.setattr(exhaustive, "materialize", None)
    a, mask = np.random.default_rng(2).integers(1, 40, (40, 21)), np.random.default_rng(3).random((40, 21)) < 0.3
    g, spec = frame(spark, a, mask)
    q = BoxQuery(5, (2, 2), score, "v", BoxCondition("avg", "v", ">", 5), mode="disjoint", within={"x1": (3, 17)})
    boxes = score_blocks(g, spec, q)
    assert boxes._jdf.queryExecution().executedPlan().toString().count("Exchange") == 1
    assert sorted(map(tuple, boxes.collect())) == sorted(map(tuple, score_boxes(g, spec, q).collect()))
    assert rows_of(exhaustive_topk(g, spec, q)) == rows_of(progressive_topk(g, spec, q))


def test_tilewise_counts_and_guard(spark):
    g, spec = frame(spark, TRACE, tile=(2, 3), chunk=(6, 6))
    q = BoxQuery(2, (2, 2), "sum", "v", mode="disjoint")
    last = max(tilewise(g, spec, q).collect(), key=lambda r: r["rank"])
    ceilings = [r["ceiling"] for r in with_ceiling(build_tiles(g, spec, "v"), spec, q).collect()]
    assert last["tiles_visited"] == sum(c >= last["score"] for c in ceilings) and last["boxes_scored"] <= 25
    with pytest.raises(ResourceGuardError):
        tilewise(g, spec, q, most_slots=10)
    with pytest.raises(ResourceGuardError):
        sweep_topk(g, spec, q, max_objects=3)


def test_sweep_takes_any_number_of_cells(spark):
    """More cells than the two million that were refused before."""
    n, m = 1500, 1400
    g = spark.range(n * m).selectExpr(f"id div {m} as d_x0", f"id % {m} as d_x1", "hash(id) % 1000 + 1000 as v")
    spec = GridSpec((Dim("x0", 0, n - 1, 500, 10), Dim("x1", 0, m - 1, 500, 10)), ("v",))
    a = np.array([r[0] for r in g.orderBy("d_x0", "d_x1").select(F.col("v").cast("long")).toPandas().to_numpy()]).reshape(n, m)
    c = np.pad(a.cumsum(0).cumsum(1), ((1, 0), (1, 0)))
    sums = c[4:, 5:] - c[:-4, 5:] - c[4:, :-5] + c[:-4, :-5]
    want = []
    while len(want) < 5:
        x, y = np.unravel_index(sums.argmax(), sums.shape)
        want.append((int(sums[x, y]), (int(x), int(y)), 20))
        sums[max(0, x - 3) : x + 4, max(0, y - 4) : y + 5] = -1
    assert rows_of(sweep_topk(g, spec, BoxQuery(5, (4, 5), "sum", "v", mode="disjoint"))) == want


def test_sweep_sums_any_values(spark):
    """Values of 0 and below are summed like others; a box of zeros is a box."""
    a = np.array([[0, 0, 5, 0], [0, -3, 0, 0], [0, 0, 0, -7], [2, 0, 0, 0]])
    mask = np.array([[1, 1, 1, 0], [1, 1, 0, 0], [0, 0, 0, 1], [1, 0, 1, 1]], bool)
    g, spec = frame(spark, a, mask)
    q = BoxQuery(5, (2, 2), "sum", "v", mode="disjoint")
    assert rows_of(sweep_topk(g, spec, q)) == brute(a, mask, q)


@pytest.mark.parametrize("first", [(1 << 62) + 12345, (1 << 63) - 31])
def test_sweep_of_keys_beyond_doubles(spark, monkeypatch, first):
    """Cells go to their slabs by whole numbers: keys may be as large as 64 bits hold."""
    from gridtop.plans import sweep

    monkeypatch.setattr(sweep, "SLAB", 24)
    monkeypatch.setattr(sweep, "LINE", 6)
    a, mask = np.random.default_rng(6).integers(1, 9, (31, 9)), np.random.default_rng(7).random((31, 9)) < 0.5
    g, spec = frame(spark, a, mask)
    far = GridSpec((Dim("x0", 0, first + 30, 4, 2), spec.dims[1]), spec.attrs)
    q = BoxQuery(5, (4, 3), "sum", "v", mode="disjoint")
    assert rows_of(sweep_topk(g.withColumn("d_x0", F.col("d_x0") + first), far, q)) == [(s, (x + first, y), n) for s, (x, y), n in brute(a, mask, q)]


@pytest.mark.parametrize("user", ["cast(null as bigint)", "user_id"])
def test_sweep_of_no_cells(spark, sf_dir, tmp_path, user):
    """No row, or rows of which none has a key: no box, as SQL says."""
    from gridtop import workloads

    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    events.withColumn("user_id", F.expr(user)).where("user_id is null").write.parquet(f"{tmp_path}/events.parquet")
    got = workloads.workload("w_sweep_sparse")(spark, str(tmp_path))
    assert got.columns == ["rank", "s_user", "s_hour", "score", "n_cells"] and got.collect() == []


def test_sweep_in_small_slabs(spark, monkeypatch):
    from gridtop.plans import sweep

    monkeypatch.setattr(sweep, "SLAB", 24)
    monkeypatch.setattr(sweep, "LINE", 6)
    a, mask = np.random.default_rng(4).integers(1, 9, (31, 23)), np.random.default_rng(5).random((31, 23)) < 0.5
    g, spec = frame(spark, a, mask)
    for q in (BoxQuery(6, (2, 3), "sum", "v", mode="disjoint"), BoxQuery(4, (7, 5), "count", "v", mode="disjoint"), BoxQuery(3, (2, 2), "sum", "v", mode="disjoint", within={"x0": (5, 20)})):
        assert rows_of(sweep_topk(g, spec, q)) == rows_of(exhaustive_topk(g, spec, q))


def test_tilewise_cells_travel_as_one_number(spark):
    g, _ = frame(spark, TRACE)
    g = g.withColumn("d_x0", F.col("d_x0") - 3).withColumn("d_x1", F.col("d_x1") + 5)
    spec = GridSpec((Dim("x0", -3, 2, 4, 2), Dim("x1", 5, 10, 4, 3)), ("v", "tens"))
    q = BoxQuery(3, (2, 2), "sum", "v", mode="disjoint")
    assert rows_of(tilewise(g, spec, q).drop("tiles_visited", "boxes_scored")) == rows_of(exhaustive_topk(g, spec, q))
    assert "place" in tilewise(g, spec, q)._jdf.queryExecution().toString()


def test_waves_store_only_boxes_that_can_be_answers(spark):
    g, spec = frame(spark, np.random.default_rng(1).integers(1, 40, (40, 40)), tile=(4, 4), chunk=(40, 40))
    q = BoxQuery(2, (3, 3), "sum", "v", mode="disjoint")
    r = ProgressiveRun(g, spec, q)
    assert len(list(r)) == 2 and r.pool.count() < 200


def test_tiles(spark, tmp_path):
    a, mask = random_grid(9, 2)
    g, spec = frame(spark, a, mask, tile=(2, 3), chunk=(4, 6))
    t = build_tiles(g, spec, "v")
    assert t.agg(F.sum("n_cells")).first()[0] == int(mask.sum())
    for r in t.collect():
        cut = (slice(r["t_x0"] * 2, r["t_x0"] * 2 + 2), slice(r["t_x1"] * 3, r["t_x1"] * 3 + 3))
        v = a[cut][mask[cut]]
        assert (r["vmax"], r["vmin"], r["vsum"], r["n_cells"]) == (v.max(), v.min(), v.sum(), len(v))
        assert r["lo_x0"] >= cut[0].start and r["hi_x1"] < cut[1].stop
    save_tiles(t, f"{tmp_path}/t")
    assert load_tiles(spark, f"{tmp_path}/t").exceptAll(t).count() == 0


def test_density(spark):
    """Window of 2 x 2 tiles for a box of side 3 on tiles of side 2; density is at least that of any box."""
    spec = GridSpec((Dim("x0", 0, 7, 4, 2), Dim("x1", 0, 7, 4, 2)))
    assert window_size(spec, (3, 3)) == (2, 2) and window_size(spec, (99, 1)) == (4, 1)
    g = spark.createDataFrame([(0, 0, 5), (3, 3, 7)], "d_x0 long, d_x1 long, v long")
    t = build_tiles(g, spec, "v")
    got = {r["chunk_id"]: (r["maxcount"], r["density"]) for r in estimate_density(t, spec, (3, 3)).collect()}
    assert got[0] == (2, 2 / 9)
    dense = spark.range(64).select((F.col("id") % 8).alias("d_x0"), F.floor(F.col("id") / 8).alias("d_x1"), F.lit(1).cast("long").alias("v"))
    assert {r["density"] for r in estimate_density(build_tiles(dense, spec, "v"), spec, (3, 3)).collect()} == {1.0}
    assert tile_windows(t, spec, (3, 3), totals=True).where("maxsum >= 12").count() > 0


def test_density_is_refused_for_signed_sums(spark):
    g, spec = frame(spark, TRACE - 10, tile=(2, 3), chunk=(4, 6))
    q = BoxQuery(1, (2, 2), "sum", "v")
    t = build_tiles(g, spec, "v")
    a = with_ceiling(t, spec, q, "tile").select("ceiling").collect()
    assert sorted(a) == sorted(with_ceiling(t, spec, q).select("ceiling").collect())


def test_halo(spark):
    spec = GridSpec((Dim("x0", 0, 7, 4, 2), Dim("x1", 0, 7, 4, 2)))
    g = spark.range(64).select((F.col("id") % 8).alias("d_x0"), F.floor(F.col("id") / 8).alias("d_x1"), F.col("id").alias("v"))
    both = layout.with_halo(g, spec, (1, 1))
    first, last = both.where("chunk_id = 0"), both.where("chunk_id = 3")
    assert (first.count(), first.where("is_halo").count()) == (25, 9)
    assert last.agg(F.min("d_x0"), F.max("d_x0")).first() == (3, 7)
    assert layout.with_halo(g, spec, (0, 0)).where("is_halo").count() == 0
    far = layout.with_halo(g, spec, (6, 6), "high")
    assert far.where("chunk_id = 0").count() == 64 and far.where("chunk_id = 3").count() == 16
    c = layout.ChunkedGrid(g, spec)
    c.ensure_halo((3, 3))
    c.ensure_halo((2, 2))
    assert c.exchanges == 1
    c.ensure_halo((4, 3))
    assert c.exchanges == 2
    cat = layout.chunk_catalog(g, spec).collect()
    assert len(cat) == 4 and all(r["n_cells"] == 16 for r in cat)


def test_balanced_chunks(spark):
    g, spec = table_grid(spark, "/root/testdata/sf0.001", "page_blocks")
    cuts = layout.balanced_cuts(g, spec, 4)
    sizes = [r["count"] for r in layout.assign_balanced(g, spec, cuts).groupBy("chunk_id").count().collect()]
    assert sum(sizes) == g.count() and max(sizes) < g.count() / 2


def test_many_winners_by_anti_join(spark):
    a = np.arange(400).reshape(20, 20)
    g, spec = frame(spark, a, chunk=(20, 20))
    scored = score_boxes(g, spec, BoxQuery(1, (1, 2), "sum", "v"))
    taken = [{"s_x0": i // 8, "s_x1": 2 * (i % 8)} for i in range(70)]
    want = {(r["s_x0"], r["s_x1"]) for r in scored.collect() if not any(r["s_x0"] == t["s_x0"] and abs(r["s_x1"] - t["s_x1"]) < 2 for t in taken)}
    assert {(r["s_x0"], r["s_x1"]) for r in clear_of(scored, spec, (1, 2), taken).collect()} == want
    q = BoxQuery(90, (1, 2), "sum", "v", mode="disjoint")
    assert [(r["score"], (r["s_x0"], r["s_x1"]), r["n_cells"]) for r in prefix_greedy(scored, spec, q, first=8)] == brute(a, np.ones(a.shape, bool), q)


def test_user_scores(spark):
    a, mask = random_grid(13, 2)
    g, spec = frame(spark, a, mask)
    ScoreFn.from_pandas("second", lambda v: sorted(v)[-2] if len(v) > 1 else min(v))
    name = quantile(0.9).name
    for score in ("second", name):
        q = BoxQuery(3, (2, 2), score, "v")
        want, got = rows_of(exhaustive_topk(g, spec, q)), rows_of(progressive_topk(g, spec, q))
        assert [r[1:] for r in got] == [r[1:] for r in want] and [r[0] for r in got] == pytest.approx([r[0] for r in want])
    del SCORES["second"]


def test_planted_boxes_are_found(spark):
    g, spec, places = planted_grid(spark, (60, 60), (6, 6), planted=5, chunk=32, tile=6)
    r = ProgressiveRun(g, spec, BoxQuery(5, (6, 6), "sum", "v", mode="disjoint"), first=8, track=True)
    got = [a.start for a in r]
    assert all(any(all(abs(x - y) < 6 for x, y in zip(s, p, strict=True)) for p in places) for s in got)
    assert r.metrics.tiles_visited < r.metrics.tiles


def test_synthetic_is_stable(spark):
    a, _ = synthetic_grid(spark, (30, 20))
    b, _ = synthetic_grid(spark, (30, 20))
    assert a.repartition(7).exceptAll(b).count() == 0 and a.agg(F.min("attr2"), F.max("attr2")).first()[0] >= 300


def test_stored_grid(spark, tmp_path):
    g, spec = frame(spark, TRACE, tile=(2, 3), chunk=(4, 6))
    layout.save_grid(g, spec, f"{tmp_path}/g", per_folder=1)
    back, got = layout.load_grid(spark, f"{tmp_path}/g")
    assert got == spec and back.select(g.columns).exceptAll(g).count() == 0
    some, _ = layout.load_grid(spark, f"{tmp_path}/g", [1])
    assert some.count() == 12 and "PartitionFilters: [isnotnull(super_chunk" in some._jdf.queryExecution().toString()


def test_grids_are_valid(spark, sf_dir):
    from gridtop.sources.grids import cells_spec_check

    for name in GRIDS:
        g, spec = table_grid(spark, sf_dir, name)
        r = cells_spec_check(g, spec).first()
        assert r["n_cells"] == r["n_keys"] > 0 and r["n_outside"] == 0, name
    empty = infer_spec(table_grid(spark, sf_dir, "turn_len")[0].limit(0), list(GRIDS["turn_len"].dims))
    assert empty.dims[0].extent == 0


def test_scan_is_pruned(spark, sf_dir):
    g, spec = table_grid(spark, sf_dir, "sales_week")
    plan = score_boxes(g, spec, BoxQuery(1, (2, 2), "sum", "rev"))._jdf.queryExecution().toString()
    assert "l_extendedprice" in plan and "ReadSchema" in plan and "l_returnflag" not in plan.split("Physical Plan")[-1]
    assert 0 <= visited_share(g, spec, BoxQuery(3, (1, 1), "sum", "rev")) <= 1
