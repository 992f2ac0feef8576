"""The tile table: for each block of the grid the box around its cells, extremes, total and number of cells."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.scores import ceiling_column
from ..sources.layout import assign_chunks
from ..spec import BoxQuery, GridSpec


def tile_coordinates(spec: GridSpec) -> list:
    return [F.floor((F.col(d.cell) - d.lo) / d.tile).cast("long").alias(f"t_{d.name}") for d in spec.dims]


def build_tiles(grid: DataFrame, spec: GridSpec, measure: str) -> DataFrame:
    """(chunk_id, t_*, lo_*, hi_*, vmax, vmin, vsum, n_cells), shrunk to the measure's cells; halos play no part.

    One aggregation with a partial step; nothing is sorted here, since a query sorts by its own ceiling.
    """
    df = assign_chunks(grid.where(F.col(measure).isNotNull()), spec).select("chunk_id", *tile_coordinates(spec), *spec.cells, F.col(measure).alias("__v"))
    around = [f(d.cell).alias(f"{n}_{d.name}") for d in spec.dims for n, f in (("lo", F.min), ("hi", F.max))]
    return df.groupBy("chunk_id", *(f"t_{d.name}" for d in spec.dims)).agg(*around, F.max("__v").alias("vmax"), F.min("__v").alias("vmin"), F.sum("__v").alias("vsum"), F.count("*").alias("n_cells"))


def save_tiles(tiles: DataFrame, path: str) -> None:
    """Sorted by falling maximum in each file, so that a bound skips row groups."""
    tiles.sortWithinPartitions(F.desc("vmax")).write.parquet(path)


def load_tiles(spark, path: str) -> DataFrame:
    return spark.read.parquet(path)


def with_ceiling(tiles: DataFrame, spec: GridSpec, q: BoxQuery, bound: str = "max", density: DataFrame | None = None) -> DataFrame:
    """Adds ceiling, an upper bound of the score of any box whose best tile this is.

    bound: 'max' uses the maximum alone; 'chunk' (with density from estimate_density) and 'tile' also bound how many
    cells a box there can have; 'tilesum' bounds a sum by the totals of the tiles a box meets. The last three hold only
    for functions that grow with each cell and values above 0; elsewhere 'max' is used.
    """
    from .density import tile_windows

    if q.order == "asc":
        raise ValueError("lowest boxes are searched on a negated measure")
    volume, fn = q.volume, q.score
    if bound == "max" or not sound(tiles, fn):
        return tiles.withColumn("ceiling", ceiling_column(fn, volume))
    if bound == "chunk":
        return tiles.join(density.select("chunk_id", "maxcount"), "chunk_id").withColumn("ceiling", ceiling_column(fn, volume, F.col("maxcount"))).drop("maxcount")
    around = tile_windows(tiles, spec, q.size, totals=bound == "tilesum")
    out = tiles.join(around, [f"t_{d.name}" for d in spec.dims])
    by_count = ceiling_column(fn, volume, F.col("maxcount"))
    if bound == "tilesum" and fn == "sum":
        return out.withColumn("ceiling", F.least(by_count, F.col("maxsum"))).drop("maxcount", "maxsum")
    return out.withColumn("ceiling", by_count).drop("maxcount", "maxsum")


def as_double(table: DataFrame):
    """The table's ceiling as DOUBLE, no lower than any score it bounds: whole numbers beyond 2**53 are rounded up, and
    ceilings of DOUBLE measures leave room for the rounding errors of a sum."""
    d = F.col("ceiling").cast("double")
    if table.schema["ceiling"].dataType.typeName() in ("double", "float"):
        return d + F.abs(d) * F.lit(1e-12)
    return F.when(F.abs(d) >= F.lit(2.0**53), d + F.abs(d) * F.lit(2.0**-51)).otherwise(d)


def sound(tiles: DataFrame, fn: str) -> bool:
    """Whether cell counts may bound the score: always for count, for sum if all values are above 0."""
    if fn == "count":
        return True
    low = tiles.agg(F.min("vmin")).first()[0]
    return fn == "sum" and low is not None and low > 0


def touched_tiles(boxes: DataFrame, spec: GridSpec, size) -> DataFrame:
    """A row for each tile that each box meets, with t_*: the range join of boxes and tiles made an equi-join."""
    for d, w in zip(spec.dims, size, strict=True):
        first, last = F.floor((F.col(d.start) - d.lo) / d.tile).cast("long"), F.floor((F.col(d.start) + (w - 1) - d.lo) / d.tile).cast("long")
        boxes = boxes.withColumn(f"t_{d.name}", F.explode(F.sequence(first, last)))
    return boxes


def owner_tile(boxes: DataFrame, tiles: DataFrame, spec: GridSpec, size) -> DataFrame:
    """Each box with the best ceiling among the tiles it meets."""
    keys = [f"t_{d.name}" for d in spec.dims]
    met = touched_tiles(boxes, spec, size).join(tiles.select(*keys, "ceiling"), keys)
    return met.groupBy(*boxes.columns).agg(F.max("ceiling").alias("owner_ceiling"))


def visited(tiles: DataFrame, kth_score) -> DataFrame:
    """How many tiles the tile-wise method visits until the k-th answer of that score: those whose ceiling reaches it."""
    return tiles.agg(F.count("*").alias("n_tiles"), F.count_if(F.col("ceiling") >= kth_score).alias("n_visited"))


def tile_argmax(grid: DataFrame, spec: GridSpec, measure: str) -> DataFrame:
    """The first cell with the largest measure in each tile."""
    order = Window.partitionBy(*(f"t_{d.name}" for d in spec.dims)).orderBy(F.desc(measure), *spec.cells)
    return grid.select(*spec.cells, measure, *tile_coordinates(spec)).where(F.col(measure).isNotNull()).withColumn("__n", F.row_number().over(order)).where("__n = 1").drop("__n")
