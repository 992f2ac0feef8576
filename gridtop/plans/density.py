"""How many cells a box can hold, from the counts of the tiles it can meet."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.layout import chunk_number
from ..spec import BoxQuery, Dim, GridSpec
from .exhaustive import score_boxes


def window_size(spec: GridSpec, size) -> tuple[int, ...]:
    """Tiles that a box can meet along each dim, at most those there are."""
    return tuple(min(-(-(w - 1) // d.tile) + 1, d.tiles) for d, w in zip(spec.dims, size, strict=True))


def tile_spec(spec: GridSpec) -> GridSpec:
    return GridSpec(tuple(Dim(d.name, 0, d.tiles - 1) for d in spec.dims))


def windows(tiles: DataFrame, spec: GridSpec, size, column: str) -> DataFrame:
    """(s_*, score): the total of a tile column over every window of tiles; the engine applied to its own tile table."""
    at = tile_spec(spec)
    grid = tiles.select(*(F.col(f"t_{d.name}").alias(d.cell) for d in spec.dims), F.col(column).alias("total"))
    q = BoxQuery(1, window_size(spec, size), "sum", "total")
    return score_boxes(grid, replace(at, attrs=("total",)), q).select(*at.starts, "score")


def estimate_density(tiles: DataFrame, spec: GridSpec, size) -> DataFrame:
    """(chunk_id, maxcount, density): the most cells in any window that touches the chunk, and that over the volume."""
    win = windows(tiles, spec, size, "n_cells")
    for d, n in zip(spec.dims, window_size(spec, size), strict=True):
        first, last = F.floor(F.col(d.start) * d.tile / d.chunk).cast("long"), F.floor((F.col(d.start) + (n - 1)) * d.tile / d.chunk).cast("long")
        win = win.withColumn(f"__c_{d.name}", F.explode(F.sequence(first, last)))
    volume = 1
    for w in size:
        volume *= w
    most = win.groupBy(chunk_number(spec, [F.col(f"__c_{d.name}") for d in spec.dims]).alias("chunk_id")).agg(F.max("score").alias("maxcount"))
    return most.select("chunk_id", "maxcount", F.least(F.col("maxcount") / F.lit(volume), F.lit(1.0)).alias("density"))


def tile_windows(tiles: DataFrame, spec: GridSpec, size, totals: bool = False) -> DataFrame:
    """(t_*, maxcount[, maxsum]): the most cells, and the largest total, of any window that touches the tile."""
    out = None
    keys = [f"t_{d.name}" for d in spec.dims]
    for column, name in (("n_cells", "maxcount"), ("vsum", "maxsum"))[: 2 if totals else 1]:
        win = windows(tiles, spec, size, column)
        for d, n in zip(spec.dims, window_size(spec, size), strict=True):
            win = win.withColumn(f"t_{d.name}", F.explode(F.sequence(F.col(d.start), F.col(d.start) + (n - 1))))
        most = win.groupBy(*keys).agg(F.max("score").alias(name))
        out = most if out is None else out.join(most, keys)
    return out if totals else out.withColumn("maxsum", F.lit(None).cast("long"))
