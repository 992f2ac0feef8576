"""The experiments as queries over the given tables, with DuckDB texts that check them."""

from __future__ import annotations

import time
from dataclasses import dataclass, replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .plans.chunks import balanced_scores, chunk_scores
from .plans.density import estimate_density
from .plans.exhaustive import score_boxes, topk
from .plans.messages import MessageRun
from .plans.planner import run
from .plans.progressive import ProgressiveRun, progressive_topk, tilewise
from .plans.sweep import sweep_topk
from .plans.tiles import build_tiles, load_tiles, save_tiles, visited, with_ceiling
from .sources.grids import GRIDS, DuckSql, duckdb_cells, planted_grid, planted_places, planted_sql, synthetic_grid, synthetic_sql, table_grid
from .sources.layout import ChunkedGrid, balanced_cuts, load_halo, save_halo
from .sources.tables import materialize, new_path
from .spec import BoxCondition, BoxQuery, GridSpec, ResourceGuardError


@dataclass(frozen=True)
class Workload:
    grid: str
    size: tuple[int, ...]
    measure: str
    score: str = "sum"
    k: int = 10
    mode: str = "overlap"
    condition: BoxCondition | None = None
    method: str = "progressive+slide"
    tile: tuple[int, ...] | None = None

    def query(self, spec: GridSpec | None = None) -> BoxQuery:
        size = tuple(min(w, max(1, d.extent)) for w, d in zip(self.size, spec.dims, strict=True)) if spec else self.size  # a grid without cells has no box
        return BoxQuery(self.k, size, self.score, self.measure, self.condition, self.mode)

    def prepare(self, spark: SparkSession, sf_dir: str):
        """The query's own columns of the cells, stored once: bounds, tiles, halo and boxes are all made from these."""
        attrs = [self.measure, *(a for _, a in (self.condition.aggregates() if self.condition else []) if a != "*")]
        grid, spec = table_grid(spark, sf_dir, self.grid, list(dict.fromkeys(attrs)))
        spec = spec.with_tiles(self.tile) if self.tile else spec
        return grid, spec, self.query(spec)


FILL = BoxCondition("avg", "qty", ">", 55)
W: dict[str, Workload] = {
    "w_sum_cond_overlap": Workload("sales_week", (10, 10), "rev", condition=FILL, method="exhaustive+slide"),
    "w_sum_cond_disjoint": Workload("sales_week", (10, 10), "rev", mode="disjoint", condition=FILL),
    "w_avg_overlap": Workload("part_supp", (10, 10), "qty", "avg", method="exhaustive+slide"),
    "w_avg_disjoint": Workload("part_supp", (10, 10), "qty", "avg", mode="disjoint", method="exhaustive"),
    "w_sparse_sum_overlap": Workload("activity_min", (8, 240), "val", method="progressive+slide+tilesum", tile=(2, 60)),
    "w_sparse_sum_disjoint": Workload("activity_min", (8, 240), "val", mode="disjoint", method="progressive+slide+tilesum", tile=(2, 60)),
    "w_sparse_hour_overlap": Workload("activity_hour", (8, 24), "val", method="progressive+slide+density"),
    "w_sparse_hour_disjoint": Workload("activity_hour", (8, 24), "val", mode="disjoint", method="progressive+slide+tiledensity"),
    "w_dims_1": Workload("bench_line", (3,), "chars", mode="disjoint", method="progressive"),
    "w_dims_2": Workload("sales_week", (5, 5), "rev", mode="disjoint"),
    "w_dims_3": Workload("line_week", (2, 5, 5), "rev", mode="disjoint"),
    "w_dims_4": Workload("orders4", (2, 2, 3, 3), "price", mode="disjoint", method="exhaustive+slide"),
    "w_sweep_dense": Workload("sales_week", (5, 5), "qty", mode="disjoint", method="sweep"),
    "w_sweep_sparse": Workload("activity_hour", (5, 12), "val", mode="disjoint", method="sweep"),
    "w_min": Workload("part_shape", (3, 3), "price_avg", "min", method="progressive"),
    "w_max": Workload("part_shape", (5, 5), "price_avg", "max"),
    "w_median": Workload("part_shape", (5, 5), "price_avg", "median"),
    "w_p75": Workload("part_shape", (4, 4), "price_avg", "p75", method="exhaustive"),
    "w_count": Workload("sales_day", (5, 5), "rev", "count", mode="disjoint", method="exhaustive+slide"),
    "w_signed": Workload("cust_balance", (5, 5), "bal", mode="disjoint"),
    "w_signed_dense": Workload("vec_matrix", (4, 4), "x", method="exhaustive+slide"),
    "w_ties": Workload("label_matrix", (4, 4), "toxic", mode="disjoint"),
    "w_text_hot": Workload("doc_blocks", (1, 4), "digits", mode="disjoint"),
    "w_text_hot_overlap": Workload("doc_blocks", (1, 4), "digits"),
    "w_html_hot": Workload("page_blocks", (4, 4), "lt", mode="disjoint"),
    "w_turns": Workload("turn_len", (5, 2), "chars", method="exhaustive"),
    "w_nation_region": Workload("nation_week", (5, 10), "rev", mode="disjoint"),
    "w_hot_overlap": Workload("sales_hot", (5, 5), "rev_hot"),
    "w_hot_disjoint": Workload("sales_hot", (5, 5), "rev_hot", mode="disjoint"),
    "w_density_off": Workload("cust_day", (10, 30), "price", mode="disjoint"),
    "w_density_on": Workload("cust_day", (10, 30), "price", mode="disjoint", method="progressive+slide+density"),
    "w_density_tile": Workload("cust_day", (10, 30), "price", mode="disjoint", method="progressive+slide+tiledensity"),
    "w_density_tilesum": Workload("cust_day", (10, 30), "price", mode="disjoint", method="progressive+slide+tilesum"),
    "w_auto": Workload("sales_week", (10, 10), "rev", method="auto"),
}
for side in (5, 10, 20, 30):
    for mode in ("overlap", "disjoint"):
        W[f"w_size_{side}_{mode}"] = Workload("sales_week", (side, side), "rev", mode=mode, method="exhaustive+slide" if side > 10 else "progressive+slide")
for k in (10, 30, 50, 90):
    for mode in ("overlap", "disjoint"):
        W[f"w_k_{k}_{mode}"] = Workload("sales_week", (10, 10), "rev", k=k, mode=mode, method="exhaustive+slide")
for t in (2, 5, 10, 25, 50):
    W[f"w_tile_size_{t}"] = Workload("sales_week", (5, 5), "rev", mode="disjoint", tile=(t, t))


def workload(name: str, method: str | None = None, **options):
    """The query (spark, sf_dir) -> DataFrame(rank, s_*, score, n_cells); any method gives the same rows."""
    w = W[name]

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        grid, spec, q = w.prepare(spark, sf_dir)
        return run(method or w.method, grid, spec, q, **options)

    return query


# --- oracles ----------------------------------------------------------------------------------------------------------

AGG = {"sum": "cast(sum({}) as bigint)", "avg": "cast(sum({0}) as double) / count({0})", "min": "min({})", "max": "max({})", "median": "median({})", "count": "count({})", "p75": "quantile_cont({}, 0.75)"}


def boxes_sql(w: Workload, cells: str | None = None) -> str:
    """CTEs cells and boxes(s_*, score, n_cells)."""
    g = GRIDS[w.grid]
    starts, where, sources = [], [], ["cells"]
    for i, ((name, lo, hi, *_), side) in enumerate(zip(g.dims, w.size, strict=True)):
        top = str(hi) if hi is not None else f"(select max(d_{name}) from cells)"
        starts.append(f"d_{name} - i{i} as s_{name}")
        where.append(f"d_{name} - i{i} between {lo} and {top} - {side - 1}")
        sources.append(f"range({side}) r{i}(i{i})")
    by = ", ".join(str(i + 1) for i in range(len(g.dims)))
    having = f"count({w.measure}) > 0"
    if w.condition:
        having += f" and {AGG[w.condition.fn].format(w.condition.attr)} {w.condition.op} {w.condition.value}"
    return f"cells as materialized ({cells or duckdb_cells(w.grid)}), boxes as materialized (select {', '.join(starts)}, {AGG[w.score].format(w.measure)} as score, count({w.measure}) as n_cells from {', '.join(sources)} where {' and '.join(where)} group by {by} having {having})"


def oracle(w: Workload) -> str:
    names = [f"s_{d[0]}" for d in GRIDS[w.grid].dims]
    order = ", ".join(["score desc", *names])
    cols = ", ".join([*names, "score", "n_cells"])
    if w.mode == "overlap":
        return f"with {boxes_sql(w)} select cast(row_number() over (order by {order}) as int) as rank, {cols} from (select * from boxes order by {order} limit {w.k}) t"
    parts = [boxes_sql(w), f"b1 as materialized (select {cols} from boxes)"]
    for i in range(1, w.k + 1):
        parts.append(f"p{i} as materialized (select {i} as rank, {cols} from b{i} order by {order} limit 1)")
        apart = " or ".join(f"abs(b.{n} - p.{n}) >= {side}" for n, side in zip(names, w.size, strict=True))
        if i < w.k:
            parts.append(f"b{i + 1} as materialized (select b.* from b{i} b, p{i} p where {apart})")
    return f"with {', '.join(parts)} " + " union all ".join(f"select cast(rank as int) as rank, {cols} from p{i}" for i in range(1, w.k + 1))


# --- measures and further experiments --------------------------------------------------------------------------------


def w_tiles(spark, sf_dir):
    grid, spec, _ = W["w_sum_cond_overlap"].prepare(spark, sf_dir)
    return build_tiles(grid, spec, "rev").drop("chunk_id", "vmin", "vsum")


W_TILES_SQL = f"with cells as ({duckdb_cells('sales_week')}) select d_supp // 10 as t_supp, d_week // 10 as t_week, min(d_supp) as lo_supp, max(d_supp) as hi_supp, min(d_week) as lo_week, max(d_week) as hi_week, max(rev) as vmax, count(rev) as n_cells from cells group by 1, 2"


def w_tiles_visited(spark, sf_dir):
    """Tiles and boxes that the tile-wise method looks at for the disjoint top-5 of the hot grid, as counted by it."""
    w = replace(W["w_hot_disjoint"], k=5)
    grid, spec, q = w.prepare(spark, sf_dir)
    rows = tilewise(grid, spec, q)
    n = build_tiles(grid, spec, q.measure).agg(F.count("*").alias("n_tiles"))
    return rows.agg(F.max("tiles_visited").alias("n_visited"), F.max("boxes_scored").alias("n_scored")).select("*").join(n)


def tiles_visited_sql() -> str:
    """The same by the closed form: tiles whose ceiling reaches the last score, and legal starts that meet one."""
    w = replace(W["w_hot_disjoint"], k=5)
    picks = oracle(w)
    hi = "(select max(d_supp) from cells0)"
    return f"""with a as materialized ({picks}), cells0 as materialized ({duckdb_cells('sales_hot')}),
t as (select d_supp // 5 as ts, d_week // 5 as tw, case when max(rev_hot) > 0 then max(rev_hot) * 25 else max(rev_hot) end as ceiling from cells0 group by 1, 2),
v as (select * from t where ceiling >= (select min(score) from a)),
s as (select distinct x, y from v, range({hi} - 3) rx(x), range(354) ry(y) where x between ts * 5 - 4 and ts * 5 + 4 and y between tw * 5 - 4 and tw * 5 + 4)
select (select count(*) from v) as n_visited, (select count(*) from s) as n_scored, (select count(*) from t) as n_tiles"""


def w_density_table(spark, sf_dir):
    grid, spec, q = W["w_density_on"].prepare(spark, sf_dir)
    return estimate_density(build_tiles(grid, spec, "price"), spec, q.size)


def density_sql() -> str:
    """Box 10x30 on tiles 10x30: windows of two by two tiles, chunks of 50 by 27 tiles."""
    return f"""with cells as materialized ({duckdb_cells('cust_day')}), t as (select d_cust // 10 as a, d_day // 30 as b, count(price) as n from cells group by 1, 2),
m as (select (select max(d_cust) from cells) // 10 + 1 as na, (select max(d_day) from cells) // 30 + 1 as nb),
win as (select a - i as wa, b - j as wb, sum(n) as n from t, m, range(2) x(i), range(2) y(j) where a - i between 0 and na - 2 and b - j between 0 and nb - 2 group by 1, 2),
c as (select distinct wa, wb, n, (wa + i) * 10 // 500 as ca, (wb + j) * 30 // 810 as cb from win, range(2) x(i), range(2) y(j))
select ca * ((select max(d_day) from cells) // 810 + 1) + cb as chunk_id, cast(max(n) as bigint) as maxcount, least(max(n)::double / 300, 1.0) as density from c group by 1"""


def w_overlap_depth(spark, sf_dir):
    """How many boxes score at least as much as the 10th, 50th and 90th disjoint answer: the overlap-mode ranks at which
    these appear."""
    w = W["w_k_90_disjoint"]
    grid, spec, q = w.prepare(spark, sf_dir)
    scored = materialize(score_boxes(grid, spec, q, incremental=True))
    last = topk(scored, spec, q).where(F.col("rank").isin(10, 50, 90)).select("rank", F.col("score").alias("last")).collect()  # three rows
    return reduce(DataFrame.union, [scored.agg(F.lit(r["rank"]).alias("rank"), F.count_if(F.col("score") >= F.lit(r["last"])).alias("depth")) for r in last])


def overlap_depth_sql() -> str:
    w = W["w_k_90_disjoint"]
    return f"with a as materialized ({oracle(w)}), {boxes_sql(w)} select rank, (select count(*) from boxes b where b.score >= a.score) as depth from a where rank in (10, 50, 90)"


def metrics_row(spark, run_: ProgressiveRun | MessageRun, **more) -> DataFrame:
    import statistics

    m = run_.metrics
    d = m.delays()
    row = {"n_answers": len(m.times), "waves": m.waves, "tiles_visited": m.tiles_visited, "boxes_scored": m.boxes_scored, "chunks_read": m.chunks_read, "tile_build_s": m.build_s, "halo_s": m.halo_s, "density_s": m.density_s, "delay_mean_s": statistics.mean(d) if d else 0.0, "delay_sd_s": statistics.stdev(d) if len(d) > 1 else 0.0, **more}
    return spark.createDataFrame([tuple(row.values())], list(row))


def w_delays(spark, sf_dir):
    """Mean and deviation of the delay between answers, disjoint top-10, with and without sliding, on two grids."""
    out = []
    synthetic, sspec = synthetic_grid(spark, (200, 200), chunk=100)
    grids = {"sales_hot": W["w_hot_disjoint"].prepare(spark, sf_dir), "synthetic": (synthetic, sspec, BoxQuery(10, (20, 20), "avg", "attr1", mode="disjoint"))}
    for name, (grid, spec, q) in grids.items():
        for sliding in (True, False):
            start = time.perf_counter()
            r = ProgressiveRun(grid, spec, q, sliding=sliding, first=4, growth=2, track=True)
            n = sum(1 for _ in r)
            out.append(metrics_row(spark, r, grid=name, sliding=sliding, total_s=time.perf_counter() - start, first_s=(r.metrics.times[0] - start) if n else 0.0))
    return reduce(DataFrame.unionByName, out)


def w_comm(spark, sf_dir):
    """Messages of the distributed method, their bound 3 (W - 1) k and their bytes, and those of the halo exchanged before:
    disjoint top-5 of the hot grid and top-10 of the 3-D grid over four worker groups."""
    rows = []
    for name, k in (("w_hot_disjoint", 5), ("w_dims_3", 10)):
        grid, spec, q = replace(W[name], k=k, mode="disjoint").prepare(spark, sf_dir)
        r = MessageRun(grid, spec, q, groups=4)
        n = sum(1 for _ in r)
        halo = r.cells.agg(F.count_if("is_halo")).first()[0] * 8 * (len(spec.dims) + 1)
        bound = 3 * (r.groups - 1) * q.k
        rows.append((W[name].grid, n, r.requests, r.replies, r.announcements, r.messages, bound, r.messages <= bound, r.reply_bytes, r.announced_bytes, halo))
    return spark.createDataFrame(rows, "grid string, n_answers int, requests int, replies int, announcements int, messages int, bound int, within boolean, reply_bytes long, announced_bytes long, halo_bytes long")


def w_messages(spark, sf_dir):
    grid, spec, q = replace(W["w_hot_disjoint"], k=5).prepare(spark, sf_dir)
    return progressive_topk(grid, spec, q, protocol="messages", groups=4)


def w_tilewise(spark, sf_dir):
    grid, spec, q = W["w_hot_disjoint"].prepare(spark, sf_dir)
    return progressive_topk(grid, spec, q, protocol="tilewise")


def w_exhaustive_chunked(spark, sf_dir):
    return workload("w_sum_cond_disjoint", "exhaustive+slide", chunked=True)(spark, sf_dir)


def w_exhaustive_chunked_overlap(spark, sf_dir):
    """Each chunk's own ten best, merged."""
    return workload("w_sum_cond_overlap", "exhaustive+slide", chunked=True)(spark, sf_dir)




# --- synthetic grids: dense, so that two window passes give every box in SQL ------------------------------------------


def dense_boxes_sql(cells: str, shape: tuple[int, int], size: tuple[int, int], measure: str, condition: BoxCondition | None = None, avg: bool = True) -> str:
    """CTEs cells and boxes(s_d0, s_d1, score, n_cells) of a full 2-D grid."""
    attrs = [measure, *([condition.attr] if condition else [])]
    rows = ", ".join(f"sum({a}) over (partition by d_d1 order by d_d0 rows between current row and {size[0] - 1} following) as {a}" for a in attrs)
    both = ", ".join(f"cast(sum({a}) over (partition by d_d0 order by d_d1 rows between current row and {size[1] - 1} following) as bigint) as {a}" for a in attrs)
    n = size[0] * size[1]
    keep = f"s_d0 <= {shape[0] - size[0]} and s_d1 <= {shape[1] - size[1]}" + (f" and cast({condition.attr} as double) / {n} {condition.op} {condition.value}" if condition else "")
    score = f"cast({measure} as double) / {n}" if avg else measure
    return f"cells as materialized ({cells}), strips as materialized (select d_d0, d_d1, {rows} from cells), sums as (select d_d0 as s_d0, d_d1 as s_d1, {both} from strips), boxes as materialized (select s_d0, s_d1, {score} as score, cast({n} as bigint) as n_cells from sums where {keep})"


def picks_sql(ctes: str, size: tuple[int, int], k: int, first: str) -> str:
    """The greedy disjoint choice from CTE boxes; `first` is put before the columns."""
    cols = "s_d0, s_d1, score, n_cells"
    parts = [ctes, f"b1 as materialized (select {cols} from boxes)"]
    for i in range(1, k + 1):
        parts.append(f"p{i} as materialized (select {i} as rank, {cols} from b{i} order by score desc, s_d0, s_d1 limit 1)")
        if i < k:
            parts.append(f"b{i + 1} as materialized (select b.* from b{i} b, p{i} p where abs(b.s_d0 - p.s_d0) >= {size[0]} or abs(b.s_d1 - p.s_d1) >= {size[1]})")
    return f"(with {', '.join(parts)} select {first} cast(rank as int) as rank, {cols} from (" + " union all ".join(f"select * from p{i}" for i in range(1, k + 1)) + ") x)"


SIZES, KS, FULL = (20, 40, 60, 80, 100), (10, 30, 50, 70, 90), BoxCondition("avg", "attr2", ">", 650)


def w_synth_sizes(spark, sf_dir):
    """Disjoint top-10 boxes of sides 20 to 100; one halo, exchanged for the largest side, serves all of them."""
    grid, spec = synthetic_grid(spark, (300, 300), chunk=100)
    stored, path, out = ChunkedGrid(materialize(grid), spec), new_path(spark), []
    stored.ensure_halo((max(SIZES),) * 2, "high")
    save_halo(stored, path)
    cells = load_halo(spark, path)
    for side in SIZES:
        q = BoxQuery(10, (side, side), "avg", "attr1", mode="disjoint")
        out.append(ProgressiveRun(cells.grid, spec, q, chunked=cells).frame().select(F.lit(side).alias("side"), "*"))
    if cells.exchanges:
        raise AssertionError("the stored halo was not reused")
    return reduce(DataFrame.union, out)


def synth_sizes_sql() -> str:
    shape = (300, 300)
    return " union all ".join(f"select * from {picks_sql(dense_boxes_sql(synthetic_sql(DuckSql, shape), shape, (n, n), 'attr1'), (n, n), 10, f'{n} as side,')}" for n in SIZES)


def w_synth_k(spark, sf_dir):
    """Disjoint top-k boxes for growing k."""
    grid, spec = synthetic_grid(spark, (200, 200), chunk=100)
    cells, out = ChunkedGrid(materialize(grid), spec), []
    for k in KS:
        q = BoxQuery(k, (10, 10), "avg", "attr1", mode="disjoint")
        out.append(ProgressiveRun(cells.grid, spec, q, chunked=cells).frame().select(F.lit(k).alias("k"), "*"))
    return reduce(DataFrame.union, out)


def synth_k_sql() -> str:
    shape = (200, 200)
    best = picks_sql(dense_boxes_sql(synthetic_sql(DuckSql, shape), shape, (10, 10), "attr1"), (10, 10), max(KS), "")
    return f"with picks as materialized (select * from {best} y) select cast(k as int) as k, picks.* from picks, (values {', '.join(f'({k})' for k in KS)}) ks(k) where rank <= k"


def w_synth_avg_cond(spark, sf_dir):
    grid, spec = synthetic_grid(spark, (300, 300), chunk=100)
    return progressive_topk(grid, spec, BoxQuery(10, (5, 5), "avg", "attr1", FULL, "disjoint"))


def synth_avg_cond_sql() -> str:
    shape = (300, 300)
    return f"select * from {picks_sql(dense_boxes_sql(synthetic_sql(DuckSql, shape), shape, (5, 5), 'attr1', FULL), (5, 5), 10, '')}"


EDGES, PLANTED = (128, 256, 512), 30


def w_scale(spark, sf_dir):
    """The ten best disjoint boxes of grids with 30 planted ones and doubling edges."""
    out = []
    for edge in EDGES:
        grid, spec, _ = planted_grid(spark, (edge, edge), (8, 8), PLANTED, chunk=128)
        out.append(progressive_topk(grid, spec, BoxQuery(10, (8, 8), "sum", "v", mode="disjoint")).select(F.lit(edge).alias("edge"), "*"))
    return reduce(DataFrame.union, out)


def scale_sql() -> str:
    texts = []
    for n in EDGES:
        cells = planted_sql(DuckSql, (n, n), (8, 8), planted_places((n, n), (8, 8), PLANTED))
        texts.append(f"select * from {picks_sql(dense_boxes_sql(cells, (n, n), (8, 8), 'v', avg=False), (8, 8), 10, f'{n} as edge,')}")
    return " union all ".join(texts)


def w_scale_work(spark, sf_dir):
    """Cells, tiles, tiles visited, boxes scored and seconds on the same grids: tiles take one pass, so their time follows
    the cells; what is visited follows the planted boxes, not the size."""
    rows = []
    for edge in EDGES:
        grid, spec, places = planted_grid(spark, (edge, edge), (8, 8), PLANTED, chunk=128)
        start = time.perf_counter()
        r = ProgressiveRun(materialize(grid), spec, BoxQuery(10, (8, 8), "sum", "v", mode="disjoint"), first=8, track=True)
        got = [a.start for a in r]
        near = sum(any(all(abs(x - y) < 8 for x, y in zip(a, p, strict=True)) for p in places) for a in got)
        rows.append((edge, edge * edge, len(got), near, r.metrics.tiles, r.metrics.tiles_visited, r.metrics.boxes_scored, r.metrics.build_s, time.perf_counter() - start))
    return spark.createDataFrame(rows, "edge int, n_cells long, n_answers int, n_planted int, tiles long, tiles_visited long, boxes_scored long, build_s double, total_s double")


# --- the sweep against the others, and what each refuses ---------------------------------------------------------------

SWEEPS = (("vec_matrix", "x", "count", (4, 8, 16)), ("cust_day", "price", "sum", (10, 30, 60)))


def w_sweep_sizes(spark, sf_dir):
    """The best box of a dense crop and a sparse grid by box side, by the sweep and by the progressive method."""
    out = []
    for name, measure, fn, sides in SWEEPS:
        grid, spec = table_grid(spark, sf_dir, name, [measure])
        for side in sides:
            q = BoxQuery(3, (side, side), fn, measure, mode="disjoint")
            for method in ("sweep", "progressive+slide"):
                out.append(run(method, grid, spec, q).select(F.lit(name).alias("grid"), F.lit(side).alias("side"), F.lit(method).alias("method"), "rank", "score", F.col("n_cells").cast("long").alias("n_cells")))
    return reduce(DataFrame.union, out)


def sweep_sizes_sql() -> str:
    texts = []
    for name, measure, fn, sides in SWEEPS:
        for side in sides:
            best = oracle(Workload(name, (side, side), measure, fn, 3, "disjoint"))
            texts.append(f"select '{name}' as grid, {side} as side, method, rank, cast(score as bigint) as score, n_cells from ({best}) x, (values ('sweep'), ('progressive+slide')) m(method)")
    return " union all ".join(texts)


def w_failures(spark, sf_dir):
    """Which methods refuse a grid that a task's memory can't hold, by the cells a task may take."""
    grid, spec, q = W["w_hot_disjoint"].prepare(spark, sf_dir)
    slots, n = spec.slots, grid.count()
    rows = []
    for name, most, go in (
        ("tilewise", slots, lambda: tilewise(grid, spec, q, most_slots=slots)), ("tilewise", slots // 2, lambda: tilewise(grid, spec, q, most_slots=slots // 2)),
        ("sweep", n, lambda: sweep_topk(grid, spec, q, max_objects=n)), ("sweep", n // 2, lambda: sweep_topk(grid, spec, q, max_objects=n // 2)),
        ("progressive+slide", n // 2, lambda: run("progressive+slide", grid, spec, q)),
    ):
        try:
            rows.append((name, most, "ok", go().count()))
        except ResourceGuardError:
            rows.append((name, most, "refused", 0))
    return spark.createDataFrame(rows, "method string, most long, status string, n_answers long")


def failures_sql() -> str:
    cells = duckdb_cells("sales_hot")
    return f"""with cells as materialized ({cells}), m as (select (max(d_supp) + 1) * 358 as slots, count(*) as n from cells)
select * from (select 'tilewise' as method, slots as most, 'ok' as status, cast(10 as bigint) as n_answers from m union all select 'tilewise', slots // 2, 'refused', 0 from m
union all select 'sweep', n, 'ok', 10 from m union all select 'sweep', n // 2, 'refused', 0 from m union all select 'progressive+slide', n // 2, 'ok', 10 from m) x"""


NODES = (1, 2, 4, 8)


def w_nodes(spark, sf_dir):
    """Disjoint top-5 by the message protocol over 1 to 8 worker groups: the same answers from any number."""
    grid, spec, q = replace(W["w_hot_disjoint"], k=5).prepare(spark, sf_dir)
    return reduce(DataFrame.union, [MessageRun(grid, spec, q, groups=n).frame().select(F.lit(n).alias("nodes"), "*") for n in NODES])


def nodes_sql() -> str:
    return f"select nodes, x.* from ({oracle(replace(W['w_hot_disjoint'], k=5))}) x, (values {', '.join(f'({n})' for n in NODES)}) n(nodes)"


def w_balanced(spark, sf_dir):
    """Disjoint top-10 over irregular chunks that hold about equally many cells."""
    grid, spec, q = W["w_hot_disjoint"].prepare(spark, sf_dir)
    return topk(balanced_scores(grid, spec, q, balanced_cuts(grid, spec, 3)), spec, q)


def w_slices(spark, sf_dir):
    """Top-3 boxes of each line number on its own: the slice dim has side 1."""
    from .operators.ops import topk_per_slice

    grid, spec = table_grid(spark, sf_dir, "line_week")
    return topk_per_slice(grid, spec, "line", BoxQuery(3, (1, 5, 5), "sum", "rev"))


W_SLICES = Workload("line_week", (1, 5, 5), "rev", k=3)


def slices_sql() -> str:
    return f"with {boxes_sql(W_SLICES)} select * from (select cast(row_number() over (partition by s_line order by score desc, s_supp, s_week) as int) as rank, s_line, s_supp, s_week, score, n_cells from boxes) t where rank <= 3"


def w_delta(spark, sf_dir):
    """The boxes with the largest rise of sales from one week to the next."""
    from .operators.ops import slice_delta

    grid, spec = table_grid(spark, sf_dir, "sales_week")
    return run("exhaustive+slide", slice_delta(grid, spec, "week", "rev"), spec, BoxQuery(10, (5, 5), "sum", "rev_delta"))


W_DELTA = Workload("sales_week", (5, 5), "rev_delta")


def delta_sql() -> str:
    cells = f"select a.d_supp, a.d_week, a.rev - b.rev as rev_delta from ({duckdb_cells('sales_week')}) a join ({duckdb_cells('sales_week')}) b on a.d_supp = b.d_supp and a.d_week = b.d_week + 1"
    return oracle(W_DELTA).replace(duckdb_cells("sales_week"), cells, 1)


def w_lowest(spark, sf_dir):
    grid, spec = table_grid(spark, sf_dir, "cust_balance")
    return progressive_topk(grid, spec, BoxQuery(10, (3, 3), "sum", "bal", order="asc"))


def lowest_sql() -> str:
    return oracle(Workload("cust_balance", (3, 3), "bal")).replace("score desc", "score asc")


def w_within(spark, sf_dir):
    grid, spec = table_grid(spark, sf_dir, "sales_week")
    return run("progressive+slide", grid, spec, BoxQuery(10, (5, 5), "sum", "rev", within={"week": (100, 200)}))


def within_sql() -> str:
    return oracle(Workload("sales_week", (5, 5), "rev")).replace("between 0 and 357 - 4", "between 100 and 200")


def w_cell_filter(spark, sf_dir):
    grid, spec = table_grid(spark, sf_dir, "sales_week")
    return run("exhaustive+slide", grid, spec, BoxQuery(10, (5, 5), "sum", "rev", cell_filter="disc_pct > 5", mode="disjoint"))


def cell_filter_sql() -> str:
    return oracle(Workload("sales_week", (5, 5), "rev", mode="disjoint")).replace("r1(i1) where ", "r1(i1) where disc_pct > 5 and ")


def w_methods(spark, sf_dir):
    """The variants side by side on the sparse grid: answers, and tiles looked at where tiles are used."""
    grid, spec, q = W["w_density_on"].prepare(spark, sf_dir)
    tiles = build_tiles(grid, spec, q.measure)
    last = run("exhaustive+slide", grid, spec, q).agg(F.min("score")).first()[0]
    rows = []
    for bound in ("max", "chunk", "tile", "tilesum"):
        density = estimate_density(tiles, spec, q.size) if bound == "chunk" else None
        n, hit = visited(with_ceiling(tiles, spec, q, bound, density), last).first()
        rows.append((bound, n, hit, hit / n))
    return spark.createDataFrame(rows, "bound string, n_tiles long, n_visited long, share double")


def w_seam(spark, sf_dir):
    """Boxes that several chunks score when each scores all boxes that touch it: the redundancy that start ownership avoids."""
    w = W["w_dims_2"]
    grid, spec, q = w.prepare(spark, sf_dir)
    by_box = chunk_scores(grid, spec, q, ownership="seam").groupBy(*spec.starts).agg(F.count("*").alias("n"))
    return by_box.agg(F.count("*").alias("n_boxes"), F.sum("n").alias("n_scored"), F.count_if(F.col("n") > 1).alias("n_seam"))


def seam_sql() -> str:
    w = W["w_dims_2"]
    chunks = "((s_supp + 4) // 50 - s_supp // 50 + 1) * ((s_week + 4) // 120 - s_week // 120 + 1)"
    return f"with {boxes_sql(w)} select count(*) as n_boxes, cast(sum({chunks}) as bigint) as n_scored, count(*) filter ({chunks} > 1) as n_seam from boxes"


def w_tile_storage(spark, sf_dir):
    """Tiles, build time and stored size of the tile table by tile side."""
    grid, spec = table_grid(spark, sf_dir, "sales_week")
    rows = []
    for t in (2, 5, 10, 25, 50):
        path, start = new_path(spark), time.perf_counter()
        save_tiles(build_tiles(grid, spec.with_tiles((t, t)), "rev"), path)
        took = time.perf_counter() - start
        n, size = load_tiles(spark, path).count(), spark.read.format("binaryFile").option("pathGlobFilter", "*.parquet").load(path).agg(F.sum("length")).first()[0]
        rows.append((t, n, took, size / 1024))
    return spark.createDataFrame(rows, "tile int, n_tiles long, build_s double, kb double")


def w_groups(spark, sf_dir):
    """Messages, tiles visited and time by the number of worker groups, disjoint top-5; answers are the same for all."""
    grid, spec, q = replace(W["w_hot_disjoint"], k=5).prepare(spark, sf_dir)
    rows, first = [], None
    for n in (1, 2, 4, 8):
        start = time.perf_counter()
        r = MessageRun(grid, spec, q, groups=n)
        got = [(a.start, a.score) for a in r]
        first = first or got
        r.count_work()
        rows.append((n, r.messages, 3 * (n - 1) * q.k, r.metrics.tiles_visited, r.metrics.boxes_scored, r.seam_copies, time.perf_counter() - start, got == first))
    return spark.createDataFrame(rows, "groups int, messages int, bound int, tiles_visited long, boxes_scored long, seam_copies long, seconds double, same boolean")


def w_variants(spark, sf_dir):
    """Seconds of each variant on the sparse grid; all return the same answers."""
    grid, spec, q = W["w_density_on"].prepare(spark, sf_dir)
    rows, first = [], None
    for method in ("exhaustive", "exhaustive+slide", "progressive", "progressive+slide", "progressive+slide+density", "progressive+slide+tilesum", "sweep"):
        start = time.perf_counter()
        got = sorted(map(tuple, run(method, grid, spec, q).collect()))
        first = first or got
        rows.append((method, time.perf_counter() - start, got == first))
    return spark.createDataFrame(rows, "method string, seconds double, same boolean")


QUERIES = {name: workload(name) for name in W} | {
    "w_tiles": w_tiles, "w_tiles_visited": w_tiles_visited, "w_density_table": w_density_table, "w_overlap_depth": w_overlap_depth, "w_delays": w_delays, "w_comm": w_comm, "w_messages": w_messages,
    "w_tilewise": w_tilewise, "w_exhaustive_chunked": w_exhaustive_chunked, "w_exhaustive_chunked_overlap": w_exhaustive_chunked_overlap, "w_balanced": w_balanced,
    "w_synth_avg_cond": w_synth_avg_cond, "w_synth_sizes": w_synth_sizes, "w_synth_k": w_synth_k, "w_scale": w_scale, "w_scale_work": w_scale_work, "w_nodes": w_nodes, "w_sweep_sizes": w_sweep_sizes, "w_failures": w_failures,
    "w_slices": w_slices, "w_delta": w_delta, "w_lowest": w_lowest, "w_within": w_within, "w_cell_filter": w_cell_filter, "w_methods": w_methods,
    "w_seam": w_seam, "w_tile_storage": w_tile_storage, "w_groups": w_groups, "w_variants": w_variants,
}

ORACLES = {name: oracle(w) for name, w in W.items()} | {
    "w_tiles": W_TILES_SQL, "w_tiles_visited": tiles_visited_sql(), "w_density_table": density_sql(), "w_overlap_depth": overlap_depth_sql(), "w_messages": oracle(replace(W["w_hot_disjoint"], k=5)),
    "w_tilewise": oracle(W["w_hot_disjoint"]), "w_exhaustive_chunked": oracle(W["w_sum_cond_disjoint"]), "w_exhaustive_chunked_overlap": oracle(W["w_sum_cond_overlap"]), "w_balanced": oracle(W["w_hot_disjoint"]),
    "w_synth_avg_cond": synth_avg_cond_sql(), "w_synth_sizes": synth_sizes_sql(), "w_synth_k": synth_k_sql(), "w_scale": scale_sql(), "w_nodes": nodes_sql(), "w_sweep_sizes": sweep_sizes_sql(), "w_failures": failures_sql(),
    "w_slices": slices_sql(), "w_delta": delta_sql(), "w_lowest": lowest_sql(), "w_within": within_sql(), "w_cell_filter": cell_filter_sql(), "w_seam": seam_sql(),
}
