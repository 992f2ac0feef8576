"""Grids over the given tables, each stated once as SQL that Spark runs and DuckDB can check."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..spec import Dim, GridSpec
from .tables import materialize, read_table

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


class SparkSql:
    name = "spark"
    day = staticmethod(lambda c: f"cast(datediff(to_date({c}), date'1995-01-01') as bigint)")
    minute = staticmethod(lambda c: f"cast(timestampdiff(MINUTE, timestamp_ntz'2024-01-01 00:00:00', {c}) as bigint)")
    div = staticmethod(lambda a, b: f"(({a}) div {b})")
    total = staticmethod(lambda e: f"sum({e})")
    strip = staticmethod(lambda s, keep: f"regexp_replace({s}, '[^{keep}]', '')")
    blocks = staticmethod(lambda t, w: f"lateral view explode(sequence(0L, (greatest(length({t}), 1) - 1) div {w})) b as blk")
    components = staticmethod(lambda: "lateral view posexplode(embedding) e as pos, val")
    table = staticmethod(lambda t: "{" + t + "}")


class DuckSql:
    name = "duckdb"
    day = staticmethod(lambda c: f"date_diff('day', date '1995-01-01', cast({c} as date))")
    minute = staticmethod(lambda c: f"date_diff('minute', timestamp '2024-01-01 00:00:00', {c})")
    div = staticmethod(lambda a, b: f"(({a}) // {b})")
    total = staticmethod(lambda e: f"cast(sum({e}) as bigint)")
    strip = staticmethod(lambda s, keep: f"regexp_replace({s}, '[^{keep}]', '', 'g')")
    blocks = staticmethod(lambda t, w: f", lateral (select unnest(range(0, (greatest(length({t}), 1) - 1) // {w} + 1)) as blk) b")
    components = staticmethod(lambda: ", lateral (select unnest(embedding) as val, unnest(range(len(embedding))) as pos) e")
    table = staticmethod(lambda t: t)


def cents(c: str) -> str:
    return f"cast(round({c} * 100) as bigint)"


def sales(s, extra: str, keys: list[str]) -> str:
    """Line items summed up by the keys given."""
    d = s.day("l_shipdate")
    dims = {"supp": "l_suppkey", "week": s.div(d, 7), "day": d, "line": "cast(l_linenumber as bigint) - 1", "pbin": s.div("l_partkey", 10)}
    named = ", ".join(f"{dims[k]} as d_{k}" for k in keys)
    by = ", ".join(dims[k] for k in keys)
    return f"select {named}, {s.total(cents('l_extendedprice'))} as rev, {s.total('cast(l_quantity as bigint)')} as qty, {s.total('cast(round(l_discount * 100) as bigint)')} as disc_pct, count(*) as n{extra} from {s.table('lineitem')} group by {by}"


def orders4(s) -> str:
    prio, status, week = "cast(substring(o_orderpriority, 1, 1) as bigint) - 1", "cast(case o_orderstatus when 'F' then 0 when 'O' then 1 else 2 end as bigint)", s.div(s.day("o_orderdate"), 7)
    return f"select {prio} as d_prio, {status} as d_status, cast(c_nationkey as bigint) as d_nation, {week} as d_week, {s.total(cents('o_totalprice'))} as price, count(*) as n from {s.table('orders')} join {s.table('customer')} on o_custkey = c_custkey group by {prio}, {status}, c_nationkey, {week}"


def activity(s, unit: int, name: str) -> str:
    at = s.div(s.minute("ts"), unit)
    return f"select user_id as d_user, {at} as d_{name}, {s.total(cents('value'))} as val, count(*) as n from {s.table('events')} group by user_id, {at}"


def vectors(s) -> str:
    return f"select vec_id as d_vec, cast(pos as bigint) as d_comp, cast(round(cast(val as double) * 1000000) as bigint) as x from {s.table('embeddings')} {s.components()} where vec_id is not null and val is not null"


def text_blocks(s, table: str, key: str, text: str, name: str, width: int = 64) -> str:
    cut = f"substring({text}, cast(blk * {width} + 1 as int), {width})"
    counts = f"length({s.strip(cut, '0-9')}) as digits, length({s.strip(cut, 'A-Za-z')}) as letters, length({cut}) as n_chars" if table == "documents" else f"length({cut}) - length(replace({cut}, '<', '')) as lt"
    cast = ", ".join(f"cast({c.rsplit(' as ', 1)[0]} as bigint) as {c.rsplit(' as ', 1)[1]}" for c in _split(counts))
    return f"select {key} as d_{name}, cast(blk as bigint) as d_blk, {cast} from {s.table(table)} {s.blocks(text, width)} where {text} is not null and length({text}) > 0"


def _split(columns: str) -> list[str]:
    """Cuts a select list at commas outside brackets."""
    out, depth, last = [], 0, 0
    for i, c in enumerate(columns):
        depth += (c == "(") - (c == ")")
        if c == "," and depth == 0:
            out.append(columns[last:i].strip())
            last = i + 1
    return [*out, columns[last:].strip()]


def nation_week(s) -> str:
    week = s.div(s.day("l_shipdate"), 7)
    rank = f"(select n_nationkey, cast(row_number() over (order by r_regionkey, n_nationkey) as bigint) - 1 as nrank from {s.table('nation')} join {s.table('region')} on n_regionkey = r_regionkey) r"
    return f"select nrank as d_nrank, {week} as d_week, {s.total(cents('l_extendedprice'))} as rev, count(*) as n from {s.table('lineitem')} join {s.table('supplier')} on l_suppkey = s_suppkey join {rank} on s_nationkey = n_nationkey group by nrank, {week}"


def sales_hot(s, centres: int = 30, reach: int = 9) -> str:
    """Sales times an integer bump of 1..reach around fixed centres, so that neighbouring cells are alike."""
    n_supp = f"(select count(*) from {s.table('supplier')})"
    far = [f"greatest(abs(d_supp - {s.div(f'{i * 37 % 100} * {n_supp}', 100)}), abs(d_week - {(i * 101 + 13) % 358}))" for i in range(centres)]
    return f"select d_supp, d_week, rev * greatest(1, {reach} - least({', '.join(far)})) as rev_hot, qty from ({sales(s, '', ['supp', 'week'])}) g"


@dataclass(frozen=True)
class GridDef:
    sql: Callable
    dims: tuple[tuple[str, int, int | None, int, int], ...]  # name, lo, hi (None: the largest found), chunk, tile
    attrs: tuple[str, ...]

    def columns(self) -> list[str]:
        return [f"d_{d[0]}" for d in self.dims]


GRIDS: dict[str, GridDef] = {
    "sales_week": GridDef(lambda s: sales(s, "", ["supp", "week"]), (("supp", 0, None, 50, 10), ("week", 0, 357, 120, 10)), ("rev", "qty", "disc_pct", "n")),
    "sales_day": GridDef(lambda s: sales(s, "", ["supp", "day"]), (("supp", 0, None, 50, 10), ("day", 0, 2499, 500, 10)), ("rev", "qty", "n")),
    "line_week": GridDef(lambda s: sales(s, "", ["line", "supp", "week"]), (("line", 0, 6, 1, 1), ("supp", 0, None, 50, 10), ("week", 0, 357, 120, 10)), ("rev", "qty", "n")),
    "orders4": GridDef(orders4, (("prio", 0, 4, 5, 1), ("status", 0, 2, 3, 1), ("nation", 0, 24, 25, 5), ("week", 0, 343, 90, 10)), ("price", "n")),
    "activity_min": GridDef(lambda s: activity(s, 1, "minute"), (("user", 0, None, 50, 10), ("minute", 0, 43199, 7200, 60)), ("val", "n")),
    "activity_hour": GridDef(lambda s: activity(s, 60, "hour"), (("user", 0, None, 50, 5), ("hour", 0, 719, 240, 12)), ("val", "n")),
    "vec_matrix": GridDef(vectors, (("vec", 0, None, 100, 2), ("comp", 0, 63, 64, 2)), ("x",)),
    "part_supp": GridDef(lambda s: sales(s, "", ["pbin", "supp"]), (("pbin", 0, None, 100, 10), ("supp", 0, None, 50, 10)), ("rev", "qty", "n")),
    "cust_balance": GridDef(lambda s: f"select cast(c_nationkey as bigint) as d_nation, {s.div('c_custkey', 25)} as d_cbin, {s.total(cents('c_acctbal'))} as bal, count(*) as n from {s.table('customer')} group by c_nationkey, {s.div('c_custkey', 25)}", (("nation", 0, 24, 25, 5), ("cbin", 0, None, 30, 5)), ("bal", "n")),
    "label_matrix": GridDef(lambda s: f"select {s.div('l.doc_id', 25)} as d_r, l.doc_id % 25 as d_c, {s.total('quality')} as quality, {s.total('toxic')} as toxic, {s.total('n_chars')} as n_chars from {s.table('labels')} l join {s.table('documents')} d on l.doc_id = d.doc_id group by {s.div('l.doc_id', 25)}, l.doc_id % 25", (("r", 0, None, 20, 4), ("c", 0, 24, 25, 5)), ("quality", "toxic", "n_chars")),
    "turn_len": GridDef(lambda s: f"select conv_id as d_conv, turn as d_turn, {s.total('length(text)')} as chars from {s.table('conversations')} group by conv_id, turn", (("conv", 0, None, 50, 5), ("turn", 0, 7, 8, 2)), ("chars",)),
    "doc_blocks": GridDef(lambda s: text_blocks(s, "documents", "doc_id", "text", "doc"), (("doc", 0, None, 250, 1), ("blk", 0, None, 128, 8)), ("digits", "letters", "n_chars")),
    "page_blocks": GridDef(lambda s: text_blocks(s, "pages", "page_id", "html", "page"), (("page", 0, None, 125, 1), ("blk", 0, None, 128, 8)), ("lt",)),
    "part_shape": GridDef(lambda s: f"select cast(p_size as bigint) - 1 as d_size, cast(substring(p_brand, 7) as bigint) as d_brand, {s.div(s.total(cents('p_retailprice')), 'count(*)')} as price_avg, count(*) as n from {s.table('part')} group by cast(p_size as bigint) - 1, cast(substring(p_brand, 7) as bigint)", (("size", 0, 49, 25, 5), ("brand", 1, 25, 25, 5)), ("price_avg", "n")),
    "cust_day": GridDef(lambda s: f"select o_custkey as d_cust, {s.day('o_orderdate')} as d_day, {s.total(cents('o_totalprice'))} as price, count(*) as n from {s.table('orders')} group by o_custkey, {s.day('o_orderdate')}", (("cust", 0, None, 500, 10), ("day", 0, None, 810, 30)), ("price", "n")),
    "bench_line": GridDef(lambda s: f"select item_id as d_item, {s.total('length(text)')} as chars from {s.table('benchmark')} group by item_id", (("item", 0, None, 40, 5),), ("chars",)),
    "nation_week": GridDef(nation_week, (("nrank", 0, 24, 25, 5), ("week", 0, 357, 120, 10)), ("rev", "n")),
    "sales_hot": GridDef(sales_hot, (("supp", 0, None, 50, 5), ("week", 0, 357, 120, 5)), ("rev_hot", "qty")),
}


def infer_spec(grid: DataFrame, dims: list[tuple], attrs: tuple[str, ...] = ()) -> GridSpec:
    """Fills in bounds that aren't stated by one aggregate over the cells."""
    open_dims = [d for d in dims if d[2] is None]
    found = grid.agg(*(F.max(f"d_{d[0]}").alias(d[0]) for d in open_dims)).first().asDict() if open_dims else {}
    made = []
    for name, lo, hi, chunk, tile in dims:
        hi = hi if hi is not None else (found[name] if found[name] is not None else lo - 1)
        made.append(Dim(name, lo, int(hi), chunk, tile))
    return GridSpec(tuple(made), attrs)


def table_grid(spark: SparkSession, sf_dir: str, name: str, store: list[str] | None = None) -> tuple[DataFrame, GridSpec]:
    """A grid of GRIDS as (cells, spec). With `store`, cells with these attrs are written once and read from there; else
    they are a plan over the tables, made anew by each use."""
    g = GRIDS[name]
    text = g.sql(SparkSql)
    used = {t: read_table(spark, sf_dir, t) for t in TABLES if "{" + t + "}" in text}
    cells = spark.sql(text, **used)
    if store:
        cells = materialize(cells.select(*g.columns(), *store))
    return cells, infer_spec(cells, list(g.dims), g.attrs)


def duckdb_cells(name: str) -> str:
    return GRIDS[name].sql(DuckSql)


def cells_spec_check(grid: DataFrame, spec: GridSpec) -> DataFrame:
    """(n_cells, n_keys, n_outside): cells are unique and inside the bounds if n_cells = n_keys and n_outside = 0."""
    inside = F.lit(True)
    for d in spec.dims:
        inside = inside & F.col(d.cell).between(d.lo, d.hi)
    return grid.agg(F.count("*").alias("n_cells"), F.count_distinct(*spec.cells).alias("n_keys"), F.count_if(~inside).alias("n_outside"))


def noise(at: list[str], salt: int, n: int) -> str:
    """Whole numbers 0..n-1 from coordinates, by arithmetic that every SQL engine does alike."""
    mixed = " + ".join(f"{c} * {m}" for c, m in zip(at, (73_856_093, 19_349_663, 83_492_791, 40_503_061), strict=False))
    return f"((({mixed} + {salt * 6_700_417}) % 1000003) * (({mixed} + {salt * 6_700_417}) % 1000003) % 2147483647 % {n})"


def dense_cells(s, shape: tuple[int, ...]) -> str:
    """Every cell of a box of the given shape, as d_d0, d_d1, ..."""
    stride, cols = 1, []
    for i, n in reversed(list(enumerate(shape))):
        cols.append(f"{s.div('id', stride)} % {n} as d_d{i}")
        stride *= n
    return f"(select {', '.join(reversed(cols))} from range({stride}) t(id)) c"


def synthetic_sql(s, shape: tuple[int, int], blobs: int = 12, seed: int = 1) -> str:
    """A mixture of Gaussian bumps plus noise as attr1, and attr2 uniform 300..1000."""
    import random

    rng = random.Random(seed)
    bumps = []
    for _ in range(blobs):
        x, y, w, h = rng.randrange(shape[0]), rng.randrange(shape[1]), max(2.0, rng.uniform(0.02, 0.08) * min(shape)), rng.randrange(300, 900)
        bumps.append(f"cast(round({h:.1e} * exp(-(cast((d_d0 - {x}) * (d_d0 - {x}) + (d_d1 - {y}) * (d_d1 - {y}) as double) / {2 * w * w:.17e}))) as bigint)")
    at = ["d_d0", "d_d1"]
    return f"select d_d0, d_d1, {' + '.join([noise(at, seed, 100), *bumps])} as attr1, {noise(at, seed + 500, 701)} + 300 as attr2 from {dense_cells(s, shape)}"


def synthetic_grid(spark: SparkSession, shape: tuple[int, int], blobs: int = 12, seed: int = 1, chunk: int = 1500, tile: int = 10) -> tuple[DataFrame, GridSpec]:
    """A full 2-D grid of `synthetic_sql`; any partitioning gives the same cells."""
    return spark.sql(synthetic_sql(SparkSql, shape, blobs, seed)), GridSpec(tuple(Dim(f"d{i}", 0, n - 1, chunk, tile) for i, n in enumerate(shape)), ("attr1", "attr2"))


def planted_places(shape: tuple[int, ...], size: tuple[int, ...], planted: int, seed: int = 3) -> list[tuple[int, ...]]:
    """Starts of disjoint boxes, at random."""
    import random

    rng, places = random.Random(seed), []
    for _ in range(100_000):
        if len(places) == planted:
            break
        p = tuple(rng.randrange(0, n - w + 1) for n, w in zip(shape, size, strict=True))
        if not any(all(abs(x - y) < w for x, y, w in zip(p, o, size, strict=True)) for o in places):
            places.append(p)
    return places


def planted_sql(s, shape: tuple[int, ...], size: tuple[int, ...], places: list[tuple[int, ...]], seed: int = 3) -> str:
    """Values 500..1000 in the planted boxes, 0..499 elsewhere (ranges of our own)."""
    at = [f"d_d{i}" for i in range(len(shape))]
    hot = " or ".join("(" + " and ".join(f"{c} between {x} and {x + w - 1}" for c, x, w in zip(at, p, size, strict=True)) + ")" for p in places) or "false"
    return f"select {', '.join(at)}, case when {hot} then {noise(at, seed, 501)} + 500 else {noise(at, seed + 500, 500)} end as v from {dense_cells(s, shape)}"


def planted_grid(spark: SparkSession, shape: tuple[int, ...], size: tuple[int, ...], planted: int = 30, seed: int = 3, chunk: int = 256, tile: int = 8) -> tuple[DataFrame, GridSpec, list[tuple[int, ...]]]:
    """A full grid of m dims with disjoint hot boxes, and where these are."""
    places = planted_places(shape, size, planted, seed)
    return spark.sql(planted_sql(SparkSql, shape, size, places, seed)), GridSpec(tuple(Dim(f"d{i}", 0, n - 1, min(chunk, n), min(tile, n)) for i, n in enumerate(shape)), ("v",)), places
