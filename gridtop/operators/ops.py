"""Operators around the search: ingest, projections, joins, regridding, windows and sets over grids."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.exhaustive import score_boxes
from ..sources.tables import materialize
from ..spec import BoxQuery, GridSpec

# --- ingest -----------------------------------------------------------------------------------------------------------

POLICIES = {"sum": F.sum, "avg": F.avg, "min": F.min, "max": F.max, "count": F.count}


def from_rows(df: DataFrame, dims: dict[str, Column], attrs: dict[str, Column], on_duplicate: str = "sum", order_by: Column | None = None) -> DataFrame:
    """Rows to cells; duplicates of a cell are merged by policy, 'first' taking the row smallest in order_by, 'error' failing."""
    at = [c.cast("long").alias(f"d_{n}") for n, c in dims.items()]
    keys = [f"d_{n}" for n in dims]
    if on_duplicate == "first":
        rows = df.select(*at, *(c.alias(n) for n, c in attrs.items()), order_by.alias("__o"))
        return rows.groupBy(*keys).agg(*(F.min_by(n, "__o").alias(n) for n in attrs))
    rows = df.select(*at, *(c.alias(n) for n, c in attrs.items()))
    if on_duplicate == "error":
        got = rows.groupBy(*keys).agg(F.count("*").alias("__n"), *(F.first(n).alias(n) for n in attrs))
        return got.withColumn("__ok", F.when(F.col("__n") > 1, F.raise_error(F.lit("duplicate cell"))).otherwise(F.lit(True))).where("__ok").drop("__n", "__ok")
    return rows.groupBy(*keys).agg(*(POLICIES[on_duplicate](n).alias(n) for n in attrs))


def dictionary(df: DataFrame, column: str) -> DataFrame:
    """(value, code): the distinct values numbered from 0 in order. Values are sorted in ranges, and each range starts
    where the ones before it end, so no task sees them all; only a count per range reaches the driver."""
    values = df.select(F.col(column).alias("value")).where(F.col("value").isNotNull()).distinct()
    stored = materialize(values.repartitionByRange("value").select("value", F.spark_partition_id().alias("part")))
    sizes = sorted((r["part"], r["count"]) for r in stored.groupBy("part").count().collect())
    before, rows = 0, []
    for part, n in sizes:
        rows.append((part, before))
        before += n
    offsets = df.sparkSession.createDataFrame(rows, "part int, before long")
    nth = F.row_number().over(Window.partitionBy("part").orderBy("value")) - 1
    return stored.withColumn("nth", nth).join(offsets, "part").select("value", (F.col("before") + F.col("nth")).alias("code"))


def from_array(df: DataFrame, key: str, column: str, dim: str, attr: str) -> DataFrame:
    return df.select(F.col(key).alias(f"d_{key}"), F.posexplode(column).alias(f"d_{dim}", attr)).withColumn(f"d_{dim}", F.col(f"d_{dim}").cast("long"))


def from_text(df: DataFrame, key: str, column: str, width: int, measure) -> DataFrame:
    """Blocks of `width` characters; measure maps a block's text to a column."""
    blocks = F.sequence(F.lit(0), F.floor((F.greatest(F.length(column), F.lit(1)) - 1) / width).cast("int"))
    cut = df.where(F.length(column) > 0).select(F.col(key).alias(f"d_{key}"), F.explode(blocks).alias("d_blk"), column)
    return cut.select(f"d_{key}", F.col("d_blk").cast("long").alias("d_blk"), measure(F.col(column).substr(F.col("d_blk") * width + 1, F.lit(width))).alias("value"))


def json_attr(df: DataFrame, column: str, path: str, kind: str = "long") -> Column:
    return F.get_json_object(column, path).try_cast(kind)


def time_bin(column: Column, unit: str, origin: str) -> Column:
    """Whole units since the origin."""
    return F.timestamp_diff(unit, F.lit(origin).cast("timestamp_ntz"), column)


def densify(grid: DataFrame, spec: GridSpec, value=0) -> DataFrame:
    """All slots; empty ones hold `value`. The slots are the product of the dims' own ranges, not of rows."""
    spark = grid.sparkSession
    slots = spark.range(spec.slots)
    rest, cols = F.col("id"), []
    for d in reversed(spec.dims):
        cols.append((rest % d.extent + d.lo).cast("long").alias(d.cell))
        rest = F.floor(rest / d.extent)
    out = slots.select(*reversed(cols)).join(grid, spec.cells, "left")
    return out.select(*spec.cells, *(F.coalesce(F.col(a), F.lit(value)).alias(a) for a in grid.columns if a not in spec.cells))


# --- projections ------------------------------------------------------------------------------------------------------


def crop(grid: DataFrame, ranges: dict[str, tuple[int, int]]) -> DataFrame:
    return grid.where(reduce(lambda a, b: a & b, (F.col(f"d_{n}").between(lo, hi) for n, (lo, hi) in ranges.items())))


def where_cells(grid: DataFrame, condition: Column) -> DataFrame:
    return grid.where(condition)


def map_attr(grid: DataFrame, name: str, value: Column) -> DataFrame:
    return grid.withColumn(name, value)


def slice_at(grid: DataFrame, dim: str, value: int) -> DataFrame:
    return grid.where(F.col(f"d_{dim}") == value).drop(f"d_{dim}")


def shift(grid: DataFrame, dim: str, by: int) -> DataFrame:
    return grid.withColumn(f"d_{dim}", F.col(f"d_{dim}") + by)


def swap_dims(grid: DataFrame, a: str, b: str) -> DataFrame:
    return grid.withColumnsRenamed({f"d_{a}": f"d_{b}", f"d_{b}": f"d_{a}"})


def drop_empty(grid: DataFrame, attr: str) -> DataFrame:
    """Cells whose attr is neither null nor NaN."""
    c = F.col(attr)
    return grid.where(c.isNotNull() & ~F.isnan(c.cast("double")))


def fill_empty(grid: DataFrame, attr: str, value) -> DataFrame:
    return grid.withColumn(attr, F.when(F.col(attr).isNull() | F.isnan(F.col(attr).cast("double")), F.lit(value)).otherwise(F.col(attr)))


# --- joins ------------------------------------------------------------------------------------------------------------


def align(a: DataFrame, b: DataFrame, dims: Sequence[str], how: str = "inner") -> DataFrame:
    """Attrs of two grids side by side, cell by cell."""
    return a.join(b, [f"d_{d}" for d in dims], how)


def slice_delta(grid: DataFrame, spec: GridSpec, dim: str, attr: str) -> DataFrame:
    """attr_delta: the change from the slice before, where both slices have the cell."""
    d = spec.dim(dim).cell
    before = grid.select(*(F.col(c) + 1 if c == d else F.col(c) for c in spec.cells), F.col(attr).alias("__b")).toDF(*spec.cells, "__b")
    return grid.join(before, spec.cells).select(*spec.cells, (F.col(attr) - F.col("__b")).alias(f"{attr}_delta"))


def topk_per_slice(grid: DataFrame, spec: GridSpec, dim: str, q: BoxQuery) -> DataFrame:
    """(rank, s_*, score, n_cells): the k best boxes of each slice, in overlap mode; the box has side 1 on the slice dim.

    Spark keeps k rows per slice before the shuffle (a window group limit).
    """
    if q.size[[d.name for d in spec.dims].index(dim)] != 1:
        raise ValueError("the box must have side 1 on the slice dim")
    rest = [s for s in spec.starts if s != spec.dim(dim).start]
    order = Window.partitionBy(spec.dim(dim).start).orderBy(F.desc("score"), *rest)
    return score_boxes(grid, spec, q, True).withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= q.k).select("rank", *spec.starts, "score", "n_cells")


def box_stats(grid: DataFrame, spec: GridSpec, boxes: DataFrame, size: Sequence[int], aggs: Sequence[Column]) -> DataFrame:
    """Aggregates of given boxes (box_id, s_*): an interval join of cells and boxes by coarse blocks of start cells."""
    left, right = grid, boxes
    for d, w in zip(spec.dims, size, strict=True):
        left = left.withColumn(f"__b_{d.name}", F.floor(F.col(d.cell) / w).cast("long"))
        right = right.withColumn(f"__b_{d.name}", F.explode(F.sequence(F.floor(F.col(d.start) / w).cast("long"), F.floor((F.col(d.start) + (w - 1)) / w).cast("long"))))
    inside = reduce(lambda a, b: a & b, ((F.col(d.cell) >= F.col(d.start)) & (F.col(d.cell) < F.col(d.start) + w) for d, w in zip(spec.dims, size, strict=True)))
    return left.join(right, [f"__b_{d.name}" for d in spec.dims]).where(inside).groupBy("box_id").agg(*aggs)


def asof_last(events: DataFrame, probes: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """Each probe (key, at) with the latest value of its key at or before it, by one ordered window over both."""
    both = events.select(key, at, value, F.lit(0).alias("__probe")).unionByName(probes.select(key, at, F.lit(None).cast(events.schema[value].dataType).alias(value), F.lit(1).alias("__probe")))
    order = Window.partitionBy(key).orderBy(at, "__probe").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last(value, ignorenulls=True).over(order)).where("__probe = 1").drop("__probe")


# --- aggregation and windows ------------------------------------------------------------------------------------------


def regrid(grid: DataFrame, spec: GridSpec, factors: Sequence[int], aggs: Sequence[Column]) -> DataFrame:
    """A coarser grid; blocks start at the lower bounds."""
    at = [F.floor((F.col(d.cell) - d.lo) / f).cast("long").alias(d.cell) for d, f in zip(spec.dims, factors, strict=True)]
    return grid.groupBy(*at).agg(*aggs)


def window_agg(grid: DataFrame, spec: GridSpec, dim: str, before: int, after: int, agg: Column) -> DataFrame:
    """A moving aggregate along one dim, by coordinate distance, so gaps count as empty cells."""
    rest = [d.cell for d in spec.dims if d.name != dim]
    return grid.withColumn("moving", agg.over(Window.partitionBy(*rest).orderBy(spec.dim(dim).cell).rangeBetween(-before, after)))


def cumulate(grid: DataFrame, spec: GridSpec, dim: str, attr: str) -> DataFrame:
    rest = [d.cell for d in spec.dims if d.name != dim]
    return grid.withColumn("running", F.sum(attr).over(Window.partitionBy(*rest).orderBy(spec.dim(dim).cell).rowsBetween(Window.unboundedPreceding, 0)))


def describe_grid(grid: DataFrame, spec: GridSpec, attr: str) -> DataFrame:
    """Number of cells, share of non-empty slots and moments of an attr."""
    return grid.agg(F.count(attr).alias("n_cells"), (F.count(attr) / F.lit(spec.slots)).alias("density"), F.min(attr).alias("least"), F.max(attr).alias("most"), F.avg(attr).alias("mean"))
