"""Registered operator queries with the DuckDB text that checks each."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions.boxes import cells_of, covers_cell, intersection_volume, iou, overlap_column, union_area
from ..functions.scores import ScoreFn
from ..plans.exhaustive import score_boxes, topk
from ..plans.tiles import build_tiles, owner_tile, tile_argmax, touched_tiles, with_ceiling
from ..sources import layout
from ..sources.grids import DuckSql, cells_spec_check, duckdb_cells, synthetic_grid, synthetic_sql, table_grid
from ..sources.tables import new_path, read_table
from ..spec import BoxQuery
from . import ops

OPS: dict[str, tuple] = {}
G1, G6, G9, G11, G14 = (duckdb_cells(n) for n in ("sales_week", "activity_hour", "cust_balance", "turn_len", "part_shape"))


def op(sql: str | None = None):
    def keep(f):
        OPS[f.__name__] = (f, sql)
        return f

    return keep


def grid1(spark, d):
    return table_grid(spark, d, "sales_week")


TOP5 = f"select d_supp - i as s_supp, d_week - j as s_week, cast(sum(rev) as bigint) as score, count(rev) as n_cells from ({G1}) c, range(5) x(i), range(5) y(j) where d_supp - i between 0 and (select max(l_suppkey) from lineitem) - 4 and d_week - j between 0 and 353 group by 1, 2 order by score desc, s_supp, s_week limit 5"


def top5(spark, d):
    g, s = grid1(spark, d)
    q = BoxQuery(5, (5, 5), "sum", "rev")
    return topk(score_boxes(g, s, q, True), s, q), s


# --- scans and stores -------------------------------------------------------------------------------------------------


@op("select l_orderkey, l_suppkey, l_quantity from lineitem where l_quantity > 45")
def op_scan(spark, d):
    return read_table(spark, d, "lineitem", ["l_orderkey", "l_suppkey", "l_quantity"]).where("l_quantity > 45")


@op(synthetic_sql(DuckSql, (60, 60)))
def op_synthetic(spark, d):
    return synthetic_grid(spark, (60, 60))[0]


@op(f"select * from ({G1}) c where d_week between 0 and 119")
def op_roundtrip(spark, d):
    """Writes the grid by chunks and reads the chunks of the first band of weeks back."""
    g, s = grid1(spark, d)
    path = new_path(spark)
    layout.save_grid(g, s, path)
    week = s.dim("week")
    back, _ = layout.load_grid(spark, path, [c for c in range(s.dims[0].chunks * week.chunks) if c % week.chunks == 0])
    return back.select(*s.cells, "rev", "qty", "disc_pct", "n")


@op(f"select d_supp, d_week, rev from ({G1}) c")
def op_blocks(spark, d):
    g, s = grid1(spark, d)
    return layout.unpack_blocks(layout.pack_blocks(g, s, "rev"), s, "rev")


@op(f"select d_supp, d_week, rev from ({G1}) c where d_supp between 3 and 7")
def op_datasource(spark, d):
    from ..sources.datasource import register

    register(spark)
    g, s = grid1(spark, d)
    path = new_path(spark)
    layout.pack_blocks(g, s, "rev").write.parquet(path + "/blocks")
    return spark.read.format("gridtop").option("spec", s.to_json()).option("attr", "rev").option("blocks", path + "/blocks").load().where("d_supp between 3 and 7")


# --- projections ------------------------------------------------------------------------------------------------------


@op(f"select * from ({G1}) c where d_supp between 2 and 6 and d_week between 100 and 199")
def op_crop(spark, d):
    return ops.crop(grid1(spark, d)[0], {"supp": (2, 6), "week": (100, 199)})


@op(f"select * from ({G1}) c where qty > 50")
def op_filter(spark, d):
    return ops.where_cells(grid1(spark, d)[0], F.col("qty") > 50)


@op(f"select d_supp, d_week, rev // 100 as dollars from ({G1}) c")
def op_map_attr(spark, d):
    return ops.map_attr(grid1(spark, d)[0], "dollars", F.expr("rev div 100")).select("d_supp", "d_week", "dollars")


@op(f"select d_week - 50 as d_week, rev from ({G1}) c where d_supp = 3")
def op_slice(spark, d):
    return ops.shift(ops.slice_at(grid1(spark, d)[0], "supp", 3), "week", -50).select("d_week", "rev")


@op(f"with c as ({G14}) select s.s as d_size, b.b as d_brand, coalesce(price_avg, 0) as price_avg from range(50) s(s), range(1, 26) b(b) left join c on d_size = s.s and d_brand = b.b")
def op_fill(spark, d):
    g, s = table_grid(spark, d, "part_shape")
    return ops.densify(ops.drop_empty(g.select("d_size", "d_brand", "price_avg"), "price_avg"), s)


# --- ingest -----------------------------------------------------------------------------------------------------------


@op("select c_nationkey::bigint as d_nation, c_custkey // 25 as d_cbin, min(cast(round(c_acctbal * 100) as bigint)) as bal from customer group by 1, 2")
def op_cells(spark, d):
    c = read_table(spark, d, "customer")
    return ops.from_rows(c, {"nation": F.col("c_nationkey"), "cbin": F.floor(F.col("c_custkey") / 25)}, {"bal": F.round(F.col("c_acctbal") * 100).cast("long")}, "min")


@op("select o_orderpriority as value, row_number() over (order by o_orderpriority) - 1 as code from (select distinct o_orderpriority from orders) t")
def op_dictionary(spark, d):
    return ops.dictionary(read_table(spark, d, "orders", ["o_orderpriority"]), "o_orderpriority")


@op("select vec_id as d_vec_id, pos as d_comp, val as x from embeddings, lateral (select unnest(embedding) as val, unnest(range(len(embedding))) as pos) e")
def op_array_dim(spark, d):
    return ops.from_array(read_table(spark, d, "embeddings"), "vec_id", "embedding", "comp", "x")


@op("select doc_id as d_doc_id, blk as d_blk, length(regexp_replace(substring(text, cast(blk * 64 + 1 as int), 64), '[^0-9]', '', 'g')) as value from documents, lateral (select unnest(range(0, (length(text) - 1) // 64 + 1)) as blk) b where length(text) > 0")
def op_string_blocks(spark, d):
    digits = lambda s: F.length(F.regexp_replace(s, "[^0-9]", "")).cast("long")
    return ops.from_text(read_table(spark, d, "documents", ["doc_id", "text"]), "doc_id", "text", 64, digits)


@op("select cast(json_extract_string(props, '$.k') as bigint) as d_k, count(*) as n from events group by 1")
def op_json_attr(spark, d):
    e = read_table(spark, d, "events", ["props"])
    return e.groupBy(ops.json_attr(e, "props", "$.k").alias("d_k")).agg(F.count("*").alias("n"))


@op("select date_diff('hour', timestamp '2024-01-01', ts) as d_hour, date_diff('day', date '2024-01-01', cast(ts as date)) as d_day, count(*) as n from events group by 1, 2")
def op_date_bins(spark, d):
    e = read_table(spark, d, "events", ["ts"])
    return e.groupBy(ops.time_bin(F.col("ts"), "HOUR", "2024-01-01 00:00:00").alias("d_hour"), F.datediff(F.to_date("ts"), F.lit("2024-01-01")).cast("long").alias("d_day")).agg(F.count("*").alias("n"))


@op(f"select count(*) as n_cells, count(distinct (d_supp, d_week)) as n_keys, cast(0 as bigint) as n_outside from ({G1}) c")
def op_spec(spark, d):
    return cells_spec_check(*grid1(spark, d))


# --- joins ------------------------------------------------------------------------------------------------------------


@op("select s_suppkey, n_name, r_name from supplier join nation on s_nationkey = n_nationkey join region on n_regionkey = r_regionkey")
def op_join_broadcast(spark, d):
    s, n, r = (read_table(spark, d, t) for t in ("supplier", "nation", "region"))
    return s.join(F.broadcast(n), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey")).select("s_suppkey", "n_name", "r_name")  # 25 and 5 rows by definition


SEGMENT = "select c_mktsegment, count(*) as n, cast(sum(cast(round(o_totalprice * 100) as bigint)) as bigint) as price from orders join customer on o_custkey = c_custkey group by 1"


def segment(spark, d, hint):
    o, c = read_table(spark, d, "orders", ["o_custkey", "o_totalprice"]), read_table(spark, d, "customer", ["c_custkey", "c_mktsegment"])
    return o.join(c.hint(hint), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n"), F.sum(F.round(F.col("o_totalprice") * 100).cast("long")).alias("price"))


@op(SEGMENT)
def op_join_hash(spark, d):
    return segment(spark, d, "shuffle_hash")


@op(SEGMENT)
def op_join_merge(spark, d):
    return segment(spark, d, "merge")


@op(f"select d_supp, d_week, rev, r2 from ({G1}) c full join (select d_supp, d_week, rev as r2 from ({G1}) x where qty > 60) e using (d_supp, d_week)")
def op_join_cells(spark, d):
    g, _ = grid1(spark, d)
    other = grid1(spark, d)[0].where("qty > 60").select("d_supp", "d_week", F.col("rev").alias("r2"))
    return ops.align(g.select("d_supp", "d_week", "rev"), other, ["supp", "week"], "full")


TILES = f"t as (select d_supp // 10 as a, d_week // 10 as b, max(rev) as vmax from ({G1}) c group by 1, 2)"
OWNER = f"with {TILES}, b as ({TOP5}) select s_supp, s_week, max(vmax * 25) as owner_ceiling from b join t on a between s_supp // 10 and (s_supp + 4) // 10 and t.b between s_week // 10 and (s_week + 4) // 10 group by 1, 2"


@op(OWNER)
def op_join_range(spark, d):
    """Best ceiling of the tiles each box meets: a range join made an equi-join on tile numbers."""
    boxes, s = top5(spark, d)
    tiles = with_ceiling(build_tiles(grid1(spark, d)[0], s, "rev"), s, BoxQuery(5, (5, 5), "sum", "rev"))
    return owner_tile(boxes.select(*s.starts), tiles, s, (5, 5))


@op(OWNER)
def op_join_theta(spark, d):
    """The same by a range condition, as a control; the boxes are the five of a top-k."""
    boxes, s = top5(spark, d)
    t = with_ceiling(build_tiles(grid1(spark, d)[0], s, "rev"), s, BoxQuery(5, (5, 5), "sum", "rev"))
    near = (F.col("t_supp") * 10 < F.col("s_supp") + 5) & (F.col("t_supp") * 10 + 9 >= F.col("s_supp")) & (F.col("t_week") * 10 < F.col("s_week") + 5) & (F.col("t_week") * 10 + 9 >= F.col("s_week"))
    return t.join(F.broadcast(boxes.select(*s.starts)), near).groupBy(*s.starts).agg(F.max("ceiling").alias("owner_ceiling"))


@op(f"with b as ({TOP5}), n as (select *, cast(row_number() over (order by score desc, s_supp, s_week) as int) as box_id from b) select box_id, max(qty) as most_qty, cast(sum(n.n_cells * 0 + c.n) as bigint) as n_rows from n join ({G1}) c on d_supp between s_supp and s_supp + 4 and d_week between s_week and s_week + 4 group by 1")
def op_join_interval(spark, d):
    boxes, s = top5(spark, d)
    return ops.box_stats(grid1(spark, d)[0], s, boxes.select(F.col("rank").alias("box_id"), *s.starts), (5, 5), [F.max("qty").alias("most_qty"), F.sum("n").alias("n_rows")])


@op(f"with c as ({G6}), p as (select u.u as d_user, h.h * 100 as d_hour from range(20) u(u), range(8) h(h)) select p.d_user, p.d_hour, c.val from p asof left join c on p.d_user = c.d_user and p.d_hour >= c.d_hour")
def op_join_asof(spark, d):
    g, _ = table_grid(spark, d, "activity_hour")
    probes = spark.range(160).select((F.col("id") % 20).alias("d_user"), (F.floor(F.col("id") / 20) * 100).cast("long").alias("d_hour"))
    return ops.asof_last(g.select("d_user", "d_hour", "val"), probes, "d_user", "d_hour", "val")


@op("select c_custkey from customer where c_custkey in (select o_custkey from orders where o_totalprice > 400000)")
def op_join_semi(spark, d):
    return read_table(spark, d, "customer", ["c_custkey"]).join(read_table(spark, d, "orders").where("o_totalprice > 400000"), F.col("c_custkey") == F.col("o_custkey"), "left_semi")


@op("select c_custkey from customer where c_custkey not in (select o_custkey from orders where o_totalprice > 300000)")
def op_join_anti(spark, d):
    return read_table(spark, d, "customer", ["c_custkey"]).join(read_table(spark, d, "orders").where("o_totalprice > 300000"), F.col("c_custkey") == F.col("o_custkey"), "left_anti")


@op(f"select d_supp, d_week, a.rev as now, b.rev as before from ({G1}) a left join (select d_supp, d_week + 1 as d_week, rev from ({G1}) x) b using (d_supp, d_week)")
def op_join_outer(spark, d):
    g, _ = grid1(spark, d)
    before = grid1(spark, d)[0].select("d_supp", (F.col("d_week") + 1).alias("d_week"), F.col("rev").alias("before"))
    return g.select("d_supp", "d_week", F.col("rev").alias("now")).join(before, ["d_supp", "d_week"], "left")


@op(f"select a.d_supp, a.d_week, a.rev - b.rev as rev_delta from ({G1}) a join ({G1}) b on a.d_supp = b.d_supp and a.d_week = b.d_week + 1")
def op_join_self(spark, d):
    g, s = grid1(spark, d)
    return ops.slice_delta(g, s, "week", "rev")


@op(f"select s_suppkey, d_week, rev from (select s_suppkey from supplier) s, lateral (select d_week, rev from ({G1}) c where d_supp = s_suppkey order by rev desc, d_week limit 2) t")
def op_join_lateral(spark, d):
    grid1(spark, d)[0].createOrReplaceTempView("gridtop_cells")
    read_table(spark, d, "supplier").createOrReplaceTempView("gridtop_supplier")
    return spark.sql("select s_suppkey, d_week, rev from gridtop_supplier, lateral (select d_week, rev from gridtop_cells where d_supp = s_suppkey order by rev desc, d_week limit 2)")


# --- aggregation ------------------------------------------------------------------------------------------------------


@op(f"select d_supp // 5 as d_supp, d_week // 4 as d_week, max(rev) as top, count(*) as n from ({G1}) c group by 1, 2")
def op_regrid(spark, d):
    g, s = grid1(spark, d)
    return ops.regrid(g, s, (5, 4), [F.max("rev").alias("top"), F.count("*").alias("n")])


def sums(kind):
    return f"select a, b, cast(sum(rev) as bigint) as rev, count(*) as n from (select d_supp // 10 as a, d_week // 52 as b, rev from ({G1}) c) t group by {kind}"


def marginal_base(spark, d):
    return grid1(spark, d)[0].select(F.floor(F.col("d_supp") / 10).cast("long").alias("a"), F.floor(F.col("d_week") / 52).cast("long").alias("b"), "rev")


@op(sums("cube (a, b)"))
def op_cube(spark, d):
    return marginal_base(spark, d).cube("a", "b").agg(F.sum("rev").alias("rev"), F.count("*").alias("n"))


@op(sums("rollup (a, b)"))
def op_rollup(spark, d):
    return marginal_base(spark, d).rollup("a", "b").agg(F.sum("rev").alias("rev"), F.count("*").alias("n"))


@op(sums("grouping sets ((a), (b))"))
def op_grouping_sets(spark, d):
    return marginal_base(spark, d).groupingSets([["a"], ["b"]], "a", "b").agg(F.sum("rev").alias("rev"), F.count("*").alias("n"))


@op(f"select d_week, count(distinct d_supp) as n_supp from ({G1}) c group by 1")
def op_distinct(spark, d):
    return grid1(spark, d)[0].groupBy("d_week").agg(F.count_distinct("d_supp").alias("n_supp"))


@op()
def op_distinct_approx(spark, d):
    return grid1(spark, d)[0].groupBy("d_week").agg(F.approx_count_distinct("d_supp").alias("n_supp"))


@op(f"select d_supp, median(rev) as mid, quantile_cont(rev, 0.9) as p90 from ({G1}) c group by 1")
def op_holistic(spark, d):
    return grid1(spark, d)[0].groupBy("d_supp").agg(F.median("rev").alias("mid"), F.percentile("rev", F.lit(0.9)).alias("p90"))


@op(f"select d_supp, d_week, rev, t_supp, t_week from (select *, d_supp // 10 as t_supp, d_week // 10 as t_week, row_number() over (partition by d_supp // 10, d_week // 10 order by rev desc, d_supp, d_week) as i from ({G1}) c) x where i = 1")
def op_argmax(spark, d):
    g, s = grid1(spark, d)
    return tile_argmax(g, s, "rev")


@op(f"select d_year, cast(sum(case when a = 0 then rev end) as bigint) as band_0, cast(sum(case when a = 1 then rev end) as bigint) as band_1 from (select d_week // 52 as d_year, d_supp % 2 as a, rev from ({G1}) c) t group by 1")
def op_pivot(spark, d):
    g, _ = grid1(spark, d)
    t = g.select(F.floor(F.col("d_week") / 52).cast("long").alias("d_year"), (F.col("d_supp") % 2).alias("a"), "rev")
    return t.groupBy("d_year").pivot("a", [0, 1]).agg(F.sum("rev")).toDF("d_year", "band_0", "band_1")


@op(f"select d_week, count(*) filter (qty > 50) as n_big, cast(sum(rev) filter (qty > 50) as bigint) as rev_big from ({G1}) c group by 1")
def op_cond_agg(spark, d):
    return grid1(spark, d)[0].groupBy("d_week").agg(F.count_if(F.col("qty") > 50).alias("n_big"), F.sum(F.when(F.col("qty") > 50, F.col("rev"))).alias("rev_big"))


@op(f"select count(rev) as n_cells, count(rev)::double / (((select max(l_suppkey) from lineitem) + 1) * 358) as density, min(rev) as least, max(rev) as most, cast(sum(rev) as double) / count(rev) as mean from ({G1}) c")
def op_density(spark, d):
    g, s = grid1(spark, d)
    return ops.describe_grid(g, s, "rev")


@op(f"select least(greatest(top // 2000000, 0), 19) as bucket, count(*) as n from (select max(rev) as top from ({G1}) c group by d_supp // 10, d_week // 10) t group by 1")
def op_histogram(spark, d):
    g, s = grid1(spark, d)
    return build_tiles(g, s, "rev").groupBy(F.least(F.greatest(F.expr("vmax div 2000000"), F.lit(0)), F.lit(19)).alias("bucket")).agg(F.count("*").alias("n"))


# --- windows ----------------------------------------------------------------------------------------------------------


@op(f"select d_supp, d_week, cast(sum(rev) over (partition by d_supp order by d_week range between 2 preceding and 2 following) as bigint) as moving from ({G1}) c")
def op_window_agg(spark, d):
    g, s = grid1(spark, d)
    return ops.window_agg(g, s, "week", 2, 2, F.sum("rev")).select("d_supp", "d_week", "moving")


@op(f"select d_supp, d_week, cast(row_number() over w as int) as n, cast(rank() over v as int) as r, cast(dense_rank() over v as int) as dr, cast(ntile(4) over w as int) as q, percent_rank() over v as pr, cume_dist() over v as cd from ({G1}) c window w as (partition by d_supp order by qty desc, d_week), v as (partition by d_supp order by qty desc)")
def op_rank(spark, d):
    w, v = Window.partitionBy("d_supp").orderBy(F.desc("qty"), "d_week"), Window.partitionBy("d_supp").orderBy(F.desc("qty"))
    return grid1(spark, d)[0].select("d_supp", "d_week", F.row_number().over(w).alias("n"), F.rank().over(v).alias("r"), F.dense_rank().over(v).alias("dr"), F.ntile(4).over(w).alias("q"), F.percent_rank().over(v).alias("pr"), F.cume_dist().over(v).alias("cd"))


@op(f"select d_supp, d_week, case when lag(d_week) over w = d_week - 1 then rev - lag(rev) over w end as step, lead(rev) over w as ahead from ({G1}) c window w as (partition by d_supp order by d_week)")
def op_lag(spark, d):
    w = Window.partitionBy("d_supp").orderBy("d_week")
    return grid1(spark, d)[0].select("d_supp", "d_week", F.when(F.lag("d_week").over(w) == F.col("d_week") - 1, F.col("rev") - F.lag("rev").over(w)).alias("step"), F.lead("rev").over(w).alias("ahead"))


@op(f"select d_supp, d_week, cast(sum(rev) over (partition by d_supp order by d_week rows unbounded preceding) as bigint) as running from ({G1}) c")
def op_cumsum(spark, d):
    g, s = grid1(spark, d)
    return ops.cumulate(g, s, "week", "rev").select("d_supp", "d_week", "running")


@op(f"select d_supp, d_week, first_value(rev) over w as f, last_value(rev) over w as l, nth_value(rev, 2) over w as second from ({G1}) c window w as (partition by d_supp order by d_week rows between unbounded preceding and unbounded following)")
def op_edges(spark, d):
    w = Window.partitionBy("d_supp").orderBy("d_week").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return grid1(spark, d)[0].select("d_supp", "d_week", F.first_value("rev").over(w).alias("f"), F.last_value("rev").over(w).alias("l"), F.nth_value("rev", 2).over(w).alias("second"))


@op(f"select d_supp, d_week, count(*) over (partition by d_supp order by d_week rows between 3 preceding and current row) as by_rows, count(*) over (partition by d_supp order by d_week range between 3 preceding and current row) as by_range from ({G1}) c")
def op_frames(spark, d):
    w = Window.partitionBy("d_supp").orderBy("d_week")
    return grid1(spark, d)[0].select("d_supp", "d_week", F.count("*").over(w.rowsBetween(-3, 0)).alias("by_rows"), F.count("*").over(w.rangeBetween(-3, 0)).alias("by_range"))


# --- sorts and sets ---------------------------------------------------------------------------------------------------


@op(f"select * from ({G1}) c order by rev desc, d_supp, d_week limit 20")
def op_topk_cells(spark, d):
    return grid1(spark, d)[0].orderBy(F.desc("rev"), "d_supp", "d_week").limit(20)


@op(f"select d_supp, d_week, rev, i from (select *, cast(row_number() over (partition by d_supp order by rev desc, d_week) as int) as i from ({G1}) c) t where i <= 3")
def op_topk_group(spark, d):
    w = Window.partitionBy("d_supp").orderBy(F.desc("rev"), "d_week")
    return grid1(spark, d)[0].select("d_supp", "d_week", "rev", F.row_number().over(w).alias("i")).where("i <= 3")


@op(f"select d_supp, d_week, rev from ({G1}) c order by rev desc nulls last, d_supp, d_week limit 10 offset 10")
def op_offset(spark, d):
    return grid1(spark, d)[0].select("d_supp", "d_week", "rev").orderBy(F.desc_nulls_last("rev"), "d_supp", "d_week").offset(10).limit(10)


@op(f"select d_supp, d_week, rev, null::bigint as bal from ({G1}) c where d_supp < 2 union all select d_nation, d_cbin, null, bal from ({G9}) x")
def op_union(spark, d):
    a = grid1(spark, d)[0].select("d_supp", "d_week", "rev").where("d_supp < 2")
    b = table_grid(spark, d, "cust_balance")[0].select(F.col("d_nation").alias("d_supp"), F.col("d_cbin").alias("d_week"), "bal")
    return a.unionByName(b, allowMissingColumns=True)


CELLS_A, CELLS_B = f"select d_supp, d_week from ({G1}) c where qty > 40", f"select d_supp, d_week from ({G1}) c where rev > 5000000"


def two_sets(spark, d):
    g, _ = grid1(spark, d)
    return g.where("qty > 40").select("d_supp", "d_week"), grid1(spark, d)[0].where("rev > 5000000").select("d_supp", "d_week")


@op(f"{CELLS_A} intersect {CELLS_B}")
def op_intersect(spark, d):
    a, b = two_sets(spark, d)
    return a.intersect(b)


@op(f"{CELLS_A} except all {CELLS_B}")
def op_except(spark, d):
    a, b = two_sets(spark, d)
    return a.exceptAll(b)


@op(f"select distinct d_supp // 10 as t_supp, d_week // 10 as t_week from ({G1}) c")
def op_dedupe(spark, d):
    g, _ = grid1(spark, d)
    return g.select(F.floor(F.col("d_supp") / 10).cast("long").alias("t_supp"), F.floor(F.col("d_week") / 10).cast("long").alias("t_week")).dropDuplicates()


# --- scalar functions -------------------------------------------------------------------------------------------------


@op("select c_custkey, floor(c_acctbal) as f, abs(round(c_acctbal, 1)) as r, c_custkey // 7 as q, ((c_custkey - 500) % 7 + 7) % 7 as m, greatest(c_custkey, 100) as g, least(c_custkey, 100) as l, c_acctbal / nullif(c_custkey, 0) as ratio from customer")
def op_math(spark, d):
    c = read_table(spark, d, "customer")
    k, b = F.col("c_custkey"), F.col("c_acctbal")
    return c.select("c_custkey", F.floor(b).cast("double").alias("f"), F.abs(F.round(b, 1)).alias("r"), F.expr("c_custkey div 7").alias("q"), F.pmod(k - 500, F.lit(7)).alias("m"), F.greatest(k, F.lit(100)).alias("g"), F.least(k, F.lit(100)).alias("l"), F.try_divide(b, k).alias("ratio"))


@op("select vec_id, list_max(embedding) as top, len(list_filter(embedding, lambda x: x > 0)) as n_pos, embedding[1] as first, list_sum(list_transform(embedding[1:4], lambda x: cast(round(x::double * 1000) as bigint)))::bigint as head from embeddings")
def op_array_fn(spark, d):
    e = F.col("embedding")
    head = F.aggregate(F.transform(F.slice(e, 1, 4), lambda x: F.round(x.cast("double") * 1000).cast("long")), F.lit(0).cast("long"), lambda a, x: a + x)
    return read_table(spark, d, "embeddings").select("vec_id", F.array_max(e).alias("top"), F.size(F.filter(e, lambda x: x > 0)).cast("long").alias("n_pos"), F.element_at(e, 1).alias("first"), head.alias("head"))


@op(f"select k as band, v as n from (select cast(d_supp // 25 as varchar) as k, count(*) * 2 as v from ({G1}) c group by 1) t")
def op_map_fn(spark, d):
    g, _ = grid1(spark, d)
    counts = g.groupBy(F.floor(F.col("d_supp") / 25).cast("string").alias("k")).agg(F.count("*").alias("n"))
    m = counts.agg(F.map_from_arrays(F.collect_list("k"), F.collect_list("n")).alias("m"))
    return m.select(F.explode(F.transform_values("m", lambda k, v: v * 2)).alias("band", "n"))


# --- boxes ------------------------------------------------------------------------------------------------------------


PAIRS = f"with b as ({TOP5}), n as (select *, cast(row_number() over (order by score desc, s_supp, s_week) as int) as r from b)"


def pairs(spark, d):
    boxes, s = top5(spark, d)
    a = boxes.select(F.col("rank").alias("a"), *s.starts)
    b = boxes.select(F.col("rank").alias("b"), *(F.col(c).alias(f"o_{c}") for c in s.starts))
    return a.join(b, F.col("a") < F.col("b")), s


@op(f"{PAIRS} select a.r as a, b.r as b, abs(a.s_supp - b.s_supp) < 5 and abs(a.s_week - b.s_week) < 5 as meet from n a join n b on a.r < b.r")
def op_box_overlap(spark, d):
    p, s = pairs(spark, d)
    return p.select("a", "b", overlap_column(s.starts, [F.col(f"o_{c}") for c in s.starts], (5, 5)).alias("meet"))


@op(f"{PAIRS}, v as (select a.r as a, b.r as b, greatest(0, 5 - abs(a.s_supp - b.s_supp)) * greatest(0, 5 - abs(a.s_week - b.s_week)) as both_cells, 50 between a.s_supp and a.s_supp + 4 and 100 between a.s_week and a.s_week + 4 as covers from n a join n b on a.r < b.r) select a, b, both_cells, both_cells::double / (50 - both_cells) as iou, covers from v")
def op_box_algebra(spark, d):
    p, s = pairs(spark, d)
    x, y = [F.col(c) for c in s.starts], [F.col(f"o_{c}") for c in s.starts]
    return p.select("a", "b", intersection_volume(x, y, (5, 5)).alias("both_cells"), iou(x, y, (5, 5)).alias("iou"), covers_cell(s.starts, [F.lit(50), F.lit(100)], (5, 5)).alias("covers"))


@op(f"{PAIRS} select r as rank, s_supp + i as d_supp, s_week + j as d_week from n, range(5) x(i), range(5) y(j)")
def op_box_cells(spark, d):
    boxes, s = top5(spark, d)
    return cells_of(boxes.select("rank", *s.starts), s, (5, 5)).select("rank", *s.cells)


@op(f"{PAIRS} select count(*) as n_cells from (select distinct s_supp + i as a, s_week + j as b from n, range(5) x(i), range(5) y(j)) t")
def op_union_area(spark, d):
    boxes, s = top5(spark, d)
    return union_area(boxes, s, (5, 5))


@op(f"{PAIRS} select r as rank, s_name as first_supplier, date '1995-01-01' + cast(s_week * 7 as int) as from_day, date '1995-01-01' + cast(s_week * 7 + 34 as int) as to_day from n join supplier on s_suppkey = s_supp")
def op_box_labels(spark, d):
    boxes, _ = top5(spark, d)
    first = F.date_add(F.lit("1995-01-01").cast("date"), (F.col("s_week") * 7).cast("int"))
    return boxes.join(read_table(spark, d, "supplier"), F.col("s_suppkey") == F.col("s_supp")).select("rank", F.col("s_name").alias("first_supplier"), first.alias("from_day"), F.date_add(first, 34).alias("to_day"))


@op(f"{PAIRS} select count(*) as n_met from n, (select distinct d_supp // 10 as ts, d_week // 10 as tw from ({G1}) c) t where ts between s_supp // 10 and (s_supp + 4) // 10 and tw between s_week // 10 and (s_week + 4) // 10")
def op_tiles_met(spark, d):
    boxes, s = top5(spark, d)
    tiles = build_tiles(grid1(spark, d)[0], s, "rev").select("t_supp", "t_week")
    return touched_tiles(boxes.select("rank", *s.starts), s, (5, 5)).join(tiles, ["t_supp", "t_week"]).agg(F.count("*").alias("n_met"))


# --- windows of time, as the streaming operators give them ------------------------------------------------------------


def events_batch(spark, d):
    return read_table(spark, d, "events").select("event_id", "user_id", F.col("ts").cast("timestamp").alias("ts"), F.round(F.col("value") * 100).cast("long").alias("val"))


def seconds(c):
    return F.unix_timestamp(c)


@op("select user_id, epoch(date_trunc('day', ts))::bigint as from_s, cast(sum(cast(round(value * 100) as bigint)) as bigint) as val, count(*) as n from events group by 1, 2")
def op_win_tumbling(spark, d):
    from ..streaming.stream import stream_cells

    return stream_cells(events_batch(spark, d), "tumbling", "1 day").select("user_id", seconds("from").alias("from_s"), "val", "n")


@op("select user_id, (epoch(date_trunc('hour', ts))::bigint // 21600 - i) * 21600 as from_s, cast(sum(cast(round(value * 100) as bigint)) as bigint) as val, count(*) as n from events, range(2) r(i) group by 1, 2")
def op_win_sliding(spark, d):
    from ..streaming.stream import stream_cells

    return stream_cells(events_batch(spark, d), "sliding", "12 hours", slide="6 hours").select("user_id", seconds("from").alias("from_s"), "val", "n")


@op("with g as (select *, case when ts < lag(ts) over (partition by user_id order by ts) + interval 8 hour then 0 else 1 end as new from events), s as (select *, sum(new) over (partition by user_id order by ts rows unbounded preceding) as sid from g) select user_id, floor(epoch(min(ts)))::bigint as from_s, cast(sum(cast(round(value * 100) as bigint)) as bigint) as val, count(*) as n from (select *, ts as t2 from s) t group by user_id, sid")
def op_win_session(spark, d):
    from ..streaming.stream import stream_cells

    return stream_cells(events_batch(spark, d), "session", "8 hours").select("user_id", seconds("from").alias("from_s"), "val", "n")


# --- user functions ---------------------------------------------------------------------------------------------------


@op("select conv_id, cast(sum(length(text)) as bigint) as score from conversations group by 1")
def op_udf(spark, d):
    from ..sql import register_sql

    register_sql(spark)
    c = read_table(spark, d, "conversations").groupBy("conv_id").agg(F.collect_list(F.length("text").cast("double")).alias("v"))
    return c.select("conv_id", F.call_function("box_score", "v", F.lit("sum")).cast("long").alias("score"))


@op(f"select d_conv, max(chars)::double - min(chars)::double as spread from ({G11}) c group by 1")
def op_udaf(spark, d):
    spread = ScoreFn.from_pandas("spread", lambda v: max(v) - min(v))
    return table_grid(spark, d, "turn_len")[0].groupBy("d_conv").agg(spread.agg(F.col("chars")).alias("spread"))


TOP_TURNS = f"select d_conv - i as s_conv, d_turn - j as s_turn, cast(sum(chars) as bigint) as score, count(chars) as n_cells from ({G11}) c, range(5) x(i), range(2) y(j) where d_conv - i between 0 and (select max(conv_id) from conversations) - 4 and d_turn - j between 0 and (select max(turn) from conversations) - 1 group by 1, 2 order by score desc, s_conv, s_turn limit 5"
TOP_TURNS = f"select cast(row_number() over (order by score desc, s_conv, s_turn) as int) as rank, s_conv, s_turn, score::double as score, n_cells from ({TOP_TURNS}) t"


@op(TOP_TURNS)
def op_udtf(spark, d):
    from ..sql import register_sql

    register_sql(spark)
    table_grid(spark, d, "turn_len")[0].createOrReplaceTempView("gridtop_turns")
    return spark.sql("select * from top_boxes(table(select d_conv, d_turn, chars from gridtop_turns) with single partition, 5, array(5, 2), 'sum', 'overlap')")


@op(f"select d_conv // 5 as t_conv, d_turn // 2 as t_turn, max(chars)::double as vmax, count(*) as n_cells from ({G11}) c group by 1, 2")
def op_udtf_tiles(spark, d):
    from ..sql import register_sql

    register_sql(spark)
    table_grid(spark, d, "turn_len")[0].createOrReplaceTempView("gridtop_turns")
    return spark.sql("select * from tiles_of(table(select d_conv, d_turn, chars from gridtop_turns) with single partition, array(5, 2))")


@op(f"select d_supp, cast(sum(rev) as bigint) as rev from ({G1}) c where d_week < 100 group by 1 having sum(rev) > 0")
def op_sql(spark, d):
    grid1(spark, d)[0].createOrReplaceTempView("gridtop_cells")
    return spark.sql("select d_supp, sum(rev) as rev from gridtop_cells where d_week < 100 group by d_supp having sum(rev) > 0")


QUERIES = {name: f for name, (f, _) in OPS.items()}
ORACLES = {name: sql for name, (_, sql) in OPS.items() if sql}
