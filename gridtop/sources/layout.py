"""Chunks, halos and the stored form of a grid."""

from __future__ import annotations

import json
from collections.abc import Sequence
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..spec import GridSpec
from .tables import materialize


def chunk_number(spec: GridSpec, at: Sequence[Column]) -> Column:
    return reduce(lambda acc, x: acc * x[0].chunks + x[1], zip(spec.dims, at, strict=True), F.lit(0).cast("long"))


def chunk_coordinate(d, shift: int = 0) -> Column:
    return F.floor((F.col(d.cell) + shift - d.lo) / d.chunk).cast("long")


def assign_chunks(grid: DataFrame, spec: GridSpec) -> DataFrame:
    """Adds chunk_id, the chunk that owns the cell."""
    return grid.withColumn("chunk_id", chunk_number(spec, [chunk_coordinate(d) for d in spec.dims]))


def with_halo(grid: DataFrame, spec: GridSpec, reach: Sequence[int], sides: str = "both") -> DataFrame:
    """A row for each chunk that needs the cell: chunk_id and is_halo. Reaches may exceed a chunk.

    'high': cells after the chunk only, as a chunk that owns the boxes starting in it needs; 'both': on either side.
    """
    owner = assign_chunks(grid, spec).withColumnRenamed("chunk_id", "__own")
    names = []
    for d, r in zip(spec.dims, reach, strict=True):
        first = F.greatest(chunk_coordinate(d, -r), F.lit(0))
        last = F.least(chunk_coordinate(d, r if sides == "both" else 0), F.lit(d.chunks - 1))
        owner = owner.withColumn(f"__c_{d.name}", F.explode(F.sequence(first, last)))
        names.append(f"__c_{d.name}")
    out = owner.withColumn("chunk_id", chunk_number(spec, [F.col(n) for n in names]))
    return out.withColumn("is_halo", F.col("chunk_id") != F.col("__own")).drop("__own", *names)


def chunk_catalog(grid: DataFrame, spec: GridSpec) -> DataFrame:
    """One row for each chunk with cells: chunk_id, n_cells, and the box around these."""
    around = [f(c).alias(f"{n}_{c}") for c in spec.cells for n, f in (("min", F.min), ("max", F.max))]
    return assign_chunks(grid, spec).groupBy("chunk_id").agg(F.count("*").alias("n_cells"), *around)


class ChunkedGrid:
    """A grid with a stored halo. ensure_halo reuses it while its reach suffices and exchanges cells anew if not."""

    def __init__(self, grid: DataFrame, spec: GridSpec):
        self.grid, self.spec = grid, spec
        self.reach: tuple[int, ...] | None = None
        self.sides = ""
        self.stored: DataFrame | None = None
        self.exchanges = 0

    def ensure_halo(self, size: Sequence[int], sides: str = "high") -> DataFrame:
        need = tuple(w - 1 for w in size)
        enough = self.stored is not None and all(r >= n for r, n in zip(self.reach, need, strict=True)) and self.sides in ("both", sides)
        if not enough:
            self.stored, self.reach, self.sides = materialize(with_halo(self.grid, self.spec, need, sides)), need, sides
            self.exchanges += 1
        return self.stored


def save_halo(cells: ChunkedGrid, path: str) -> None:
    """Stores a grid with the halo exchanged so far, for later queries and sessions."""
    if cells.stored is None:
        raise ValueError("no halo was exchanged yet")
    cells.stored.sortWithinPartitions("chunk_id").write.parquet(f"{path}/cells")
    row = [(cells.spec.to_json(), list(cells.reach), cells.sides)]
    cells.grid.sparkSession.createDataFrame(row, "spec string, reach array<long>, sides string").coalesce(1).write.parquet(f"{path}/halo")


def load_halo(spark: SparkSession, path: str) -> ChunkedGrid:
    """A stored grid with its halo; queries whose boxes the reach suffices for exchange nothing."""
    row = spark.read.parquet(f"{path}/halo").first()
    cells = spark.read.parquet(f"{path}/cells")
    out = ChunkedGrid(cells.where("NOT is_halo").drop("chunk_id", "is_halo"), GridSpec.from_json(row["spec"]))
    out.stored, out.reach, out.sides = cells, tuple(row["reach"]), row["sides"]
    return out


def balanced_cuts(grid: DataFrame, spec: GridSpec, parts: int, error: float = 0.001) -> dict[str, list[int]]:
    """Cut points for each dim by which chunks hold about equally many cells: irregular chunking."""
    probs = [i / parts for i in range(1, parts)]
    got = grid.approxQuantile(spec.cells, probs, error)
    return {d.name: sorted({int(x) for x in q}) for d, q in zip(spec.dims, got, strict=True)}


def assign_balanced(grid: DataFrame, spec: GridSpec, cuts: dict[str, list[int]]) -> DataFrame:
    """chunk_id by irregular cut points: the number of points at or below the cell, in mixed radix."""
    at = F.lit(0).cast("long")
    for d in spec.dims:
        points = cuts[d.name]
        here = sum((F.when(F.col(d.cell) >= p, 1).otherwise(0) for p in points), F.lit(0))
        at = at * (len(points) + 1) + here
    return grid.withColumn("chunk_id", at)


def save_grid(grid: DataFrame, spec: GridSpec, path: str, per_folder: int = 64) -> None:
    """Parquet by super-chunk folders, cells of a chunk together; the spec lies in a one-row table beside it."""
    df = assign_chunks(grid, spec).withColumn("super_chunk", F.floor(F.col("chunk_id") / per_folder))
    df.repartition("super_chunk", "chunk_id").sortWithinPartitions("chunk_id", *spec.cells).write.partitionBy("super_chunk").parquet(f"{path}/cells")
    grid.sparkSession.createDataFrame([(spec.to_json(), per_folder)], "spec string, per_folder int").coalesce(1).write.parquet(f"{path}/spec")


def load_grid(spark: SparkSession, path: str, chunks: Sequence[int] | None = None) -> tuple[DataFrame, GridSpec]:
    """Reads a stored grid, or some chunks of it: folders and row groups of others aren't read."""
    row = spark.read.parquet(f"{path}/spec").first()
    df = spark.read.parquet(f"{path}/cells")
    if chunks is not None:
        df = df.where(F.col("super_chunk").isin(sorted({c // row["per_folder"] for c in chunks})) & F.col("chunk_id").isin(list(chunks)))
    return df.drop("super_chunk", "chunk_id"), GridSpec.from_json(row["spec"])


def pack_blocks(grid: DataFrame, spec: GridSpec, attr: str) -> DataFrame:
    """(chunk_id, lo, shape, data, mask): one dense block for each chunk, 8 bytes a slot, for grids that are mostly full."""
    from ..functions.kernel import block_from_rows, chunk_of

    cells = spec.cells

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        c = int(pdf["chunk_id"].iloc[0])
        lo, hi = chunk_of(spec, c)
        data, mask = block_from_rows(pdf[cells].to_numpy(), pdf[attr].to_numpy(), lo, [b - a + 1 for a, b in zip(lo, hi, strict=True)])
        return pd.DataFrame({"chunk_id": [c], "lo": [lo], "shape": [list(data.shape)], "data": [data.tobytes()], "mask": [np.packbits(mask).tobytes()]})

    df = assign_chunks(grid.select(*cells, F.col(attr).cast("long").alias(attr)).where(F.col(attr).isNotNull()), spec)
    return df.groupBy("chunk_id").applyInPandas(run, "chunk_id long, lo array<long>, shape array<long>, data binary, mask binary")


def unpack_blocks(blocks: DataFrame, spec: GridSpec, attr: str) -> DataFrame:
    """Cells from dense blocks."""
    cells = spec.cells

    def run(batches):
        for b in batches:
            for r in b.to_pylist():
                shape = tuple(r["shape"])
                mask = np.unpackbits(np.frombuffer(r["mask"], np.uint8), count=int(np.prod(shape))).astype(bool).reshape(shape)
                data, at = np.frombuffer(r["data"], np.int64).reshape(shape), np.argwhere(mask)
                yield pa.RecordBatch.from_arrays([*(pa.array(at[:, i] + r["lo"][i]) for i in range(len(shape))), pa.array(data[mask])], names=[*cells, attr])

    return blocks.mapInArrow(run, ", ".join(f"{c} long" for c in cells) + f", {attr} long")


def describe_spec(spec: GridSpec) -> str:
    return json.dumps(json.loads(spec.to_json()), indent=1)
