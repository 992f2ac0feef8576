"""The progressive method: tiles by falling ceiling, answers as soon as no unseen box can beat them.

Three protocols give the same answers: 'waves' (the default: many tiles to a Spark job), 'tilewise' (one task, one tile
at a time; the reference) and 'messages' (worker groups and a coordinator, in messages.py).
"""

from __future__ import annotations

import math
import time
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.boxes import clear_of, ordering, prefix_greedy, ranked
from ..functions.kernel import ChunkSearch, SlabScorer, contenders, owner_ceilings, rectangles, region_of, tile_loop
from ..sources.layout import ChunkedGrid, chunk_number, with_halo
from ..sources.tables import materialize
from ..spec import Answer, BoxQuery, Dim, GridSpec, ResourceGuardError
from .chunks import columns_of, kernel_input, score_type, start_columns
from .density import estimate_density
from .exhaustive import needed
from .tiles import as_double, build_tiles, with_ceiling


@dataclass
class RunMetrics:
    waves: int = 0
    tiles_visited: int = 0
    tiles: int = 0
    boxes_scored: int = 0
    chunks_read: int = 0
    build_s: float = 0.0
    halo_s: float = 0.0
    density_s: float = 0.0
    times: list[float] = field(default_factory=list)

    def delays(self) -> list[float]:
        return [b - a for a, b in zip(self.times, self.times[1:], strict=False)]


def tile_rows_by_chunk(tiles: DataFrame, spec: GridSpec, size) -> DataFrame:
    """(chunk_id, t_*, ceiling): each tile, its ceiling a DOUBLE, beside every chunk in which a box that meets it can start."""
    out = tiles.select(*(f"t_{d.name}" for d in spec.dims), "ceiling")
    names = []
    for d, w in zip(spec.dims, size, strict=True):
        begin = F.col(f"t_{d.name}") * d.tile
        first, last = F.greatest(F.floor((begin - (w - 1)) / d.chunk).cast("long"), F.lit(0)), F.floor(begin / d.chunk).cast("long")
        out = out.withColumn(f"__c_{d.name}", F.explode(F.sequence(first, last)))
        names.append(f"__c_{d.name}")
    return out.withColumn("chunk_id", chunk_number(spec, [F.col(n) for n in names])).drop(*names)


def slab_boxes(spec: GridSpec, q: BoxQuery, coords: np.ndarray, columns, region, tiles: np.ndarray, sliding: bool):
    """(starts, scores, counts, boxes scored) of a region's boxes that meet one of some tiles: the slabs' union in rectangles, or
    one sweep of the region where the slabs together are no smaller."""
    scorer = SlabScorer(spec, q, coords, columns, region, sliding)
    cuts = [c for c in map(scorer.slab, tiles) if c is not None]
    for cut in cuts:
        scorer.checked[cut] = True
    whole = sum(math.prod(s.stop - s.start for s in c) for c in cuts) >= scorer.checked.size
    found = []
    for part in [tuple(slice(0, n) for n in scorer.checked.shape)] if whole else rectangles(scorer.checked):
        lo = [a + s.start for a, s in zip(region[0], part, strict=True)]
        ok, score, count = scorer.block.score(lo, [a + s.stop - 1 for a, s in zip(region[0], part, strict=True)])
        found.append((np.argwhere(ok) + np.array(lo), score[ok], count[ok]))
    if not found:
        return (*scorer.visit(tiles[0]), 0)
    return (*map(np.concatenate, zip(*found, strict=True)), scorer.block.scored)


class ProgressiveRun:
    """Iterator over answers. Each wave lowers the threshold, scores the boxes whose best tile lies between it and the one
    before, and gives out every box that beats the best ceiling left. A consumer may stop after any answer."""

    def __init__(self, grid: DataFrame, spec: GridSpec, q: BoxQuery, bound: str = "max", sliding: bool = True, first: int | None = None, growth: float = 4, chunked: ChunkedGrid | None = None, tiles: DataFrame | None = None, track: bool = False):
        """track counts boxes and chunks too, at the price of two more jobs a wave."""
        q.validate(spec)
        self.spec, self.q, self.sliding, self.track = spec, q, sliding, track
        self.metrics, self.spark = RunMetrics(), grid.sparkSession
        clock = time.perf_counter
        t = clock()
        table = tiles if tiles is not None else build_tiles(grid.where(q.cell_filter) if q.cell_filter else grid, spec, q.measure)
        table = table if tiles is not None or bound == "max" else materialize(table)
        self.metrics.build_s = clock() - t
        t = clock()
        density = estimate_density(table, spec, q.size) if bound == "chunk" else None
        bounded = with_ceiling(table, spec, q, bound, density)
        self.tiles = materialize(bounded.withColumn("ceiling", as_double(bounded)))
        if bound == "max":
            self.metrics.build_s += clock() - t
        else:
            self.metrics.density_s = clock() - t
        t = clock()
        self.chunked = chunked or ChunkedGrid(kernel_input(grid, spec, q), spec)
        self.cells = self.chunked.ensure_halo(q.size, "high")
        self.metrics.halo_s = clock() - t
        self.rows = tile_rows_by_chunk(self.tiles, spec, q.size)
        self.theta = np.inf
        self.pool: DataFrame | None = None
        self.chosen: list = []
        self.kind = score_type(grid, q)
        self.waves = self._schedule(first or max(64, 2 * q.k), max(growth, 1.01))

    def _schedule(self, first: int, growth: float) -> list[tuple[float, float]]:
        """(threshold, best ceiling below it) of every wave: waves of about `first`, first * growth, ... tiles.

        Thresholds are ceilings that occur, taken at approximate ranks by one aggregation; a second finds what lies below
        each. Their number grows with the logarithm of the number of tiles (growth 1.01 and up).
        """
        n = self.tiles.count()
        self.metrics.tiles = n
        if not n:
            return []
        shares, done, size = [], 0, first
        while done + size < n and len(shares) < 200:
            done += size
            shares.append(1 - (done - 1) / n)
            size = max(size + 1, int(size * growth))
        lows = self.tiles.agg(F.percentile_approx("ceiling", shares, 100_000)).first()[0] if shares else []
        lows = sorted(set(lows), reverse=True)
        below = self.tiles.agg(F.min("ceiling"), *(F.max(F.when(F.col("ceiling") < F.lit(x), F.col("ceiling"))) for x in lows)).first()
        least = below[0]
        waves = [(x, b) for x, b in zip(lows, below[1:], strict=True) if x > least]
        return [*waves, (least, -np.inf)]

    def _wave(self, low: float, high: float) -> DataFrame:
        spec, q, sliding = self.spec, self.q, self.sliding
        inside = (F.col("ceiling") >= F.lit(low)) & (F.col("ceiling") < F.lit(high)) if np.isfinite(high) else F.col("ceiling") >= F.lit(low)
        hot = self.rows.where(inside).select("chunk_id").distinct()
        if self.track:
            self.metrics.chunks_read += hot.count()
        cells, rows = self.cells.join(hot, "chunk_id", "left_semi"), self.rows.join(hot, "chunk_id", "left_semi")
        keys = [f"t_{d.name}" for d in spec.dims]

        def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
            names = [*spec.starts, "score", "n_cells", "scored"]
            empty = pd.DataFrame({c: [] for c in names})
            if not len(left) or not len(right):
                return empty
            chunk = int(left["chunk_id"].iloc[0])
            at, ceil = right[keys].to_numpy(), right["ceiling"].to_numpy()
            mine = at[(ceil >= low) & (ceil < high)]
            lo, hi = region_of(spec, q, chunk)
            # only cells of boxes that can meet one of this wave's tiles
            lo = [max(a, d.lo + int(mine[:, i].min()) * d.tile - w + 1) for i, (a, d, w) in enumerate(zip(lo, spec.dims, q.size, strict=True))]
            hi = [min(b, d.lo + int(mine[:, i].max() + 1) * d.tile - 1) for i, (b, d) in enumerate(zip(hi, spec.dims, strict=True))]
            if any(a > b for a, b in zip(lo, hi, strict=True)):
                return empty
            starts, score, count, scored = slab_boxes(spec, q, left[spec.cells].to_numpy(), columns_of(left, q), (lo, hi), mine, sliding)
            owner = owner_ceilings(spec, q.size, lo, hi, at, ceil)[tuple((starts - np.array(lo)).T)]
            keep = np.flatnonzero((owner >= low) & (owner < high))
            keep = keep[contenders(starts[keep], score[keep], q)[0]]
            out = pd.DataFrame({**{s: starts[keep, i] for i, s in enumerate(spec.starts)}, "score": score[keep], "n_cells": count[keep], "scored": 0})
            note = pd.DataFrame({**{s: [0] for s in names[:-1]}, "scored": [scored]})  # a row that only says how much was done
            return pd.concat([out, note], ignore_index=True) if scored else out

        return cells.groupBy("chunk_id").cogroup(rows.groupBy("chunk_id")).applyInPandas(run, f"{start_columns(spec)}, score {self.kind}, n_cells long, scored long")

    def __iter__(self) -> Iterator[Answer]:
        q, spec = self.q, self.spec
        for low, bar in self.waves:
            if len(self.chosen) >= q.k:
                break
            made = materialize(self._wave(low, self.theta))
            new = made.where("scored = 0").drop("scored")
            self.metrics.waves += 1
            if self.track:
                self.metrics.boxes_scored += made.agg(F.sum("scored")).first()[0] or 0
            self.pool = new if self.pool is None else self.pool.unionByName(new)
            self.theta = low
            ready = self.pool.where(F.col("score") > F.lit(bar)) if np.isfinite(bar) else self.pool
            before = len(self.chosen)
            if q.mode == "disjoint":
                self.chosen = prefix_greedy(ready, spec, q, self.chosen)
            else:
                self.chosen = ready.orderBy(*ordering(spec)).limit(q.k).collect()
            for i, r in enumerate(self.chosen[before:], before + 1):
                self.metrics.times.append(time.perf_counter())
                yield Answer(i, tuple(int(r[s]) for s in spec.starts), r["score"], int(r["n_cells"]))
            if self.chosen[before:] and q.mode == "disjoint" and len(self.chosen) < q.k:
                self.pool = clear_of(self.pool, spec, q.size, self.chosen[before:])
        self.metrics.tiles_visited = self.tiles.where(F.col("ceiling") >= F.lit(self.theta)).count() if self.track and np.isfinite(self.theta) else 0

    def frame(self) -> DataFrame:
        for _ in self:
            pass
        return ranked(self.spark, self.chosen, self.spec, self.kind)


def tilewise(grid: DataFrame, spec: GridSpec, q: BoxQuery, bound: str = "max", sliding: bool = True, most_slots: int = 1 << 26) -> DataFrame:
    """(rank, s_*, score, n_cells, tiles_visited, boxes_scored): the single-unit method, all in one task by definition.

    Raises ResourceGuardError if the grid's dense block would exceed `most_slots`.
    """
    q.validate(spec)
    if spec.slots > most_slots:
        raise ResourceGuardError(f"{spec.slots} slots in one task; at most {most_slots}")
    tiles = build_tiles(grid.where(q.cell_filter) if q.cell_filter else grid, spec, q.measure)
    density = estimate_density(tiles, spec, q.size) if bound == "chunk" else None
    table = with_ceiling(tiles, spec, q, bound, density)
    whole = GridSpec(tuple(Dim(d.name, d.lo, d.hi, d.tiles * d.tile, d.tile) for d in spec.dims), spec.attrs)
    keys = [f"t_{d.name}" for d in spec.dims]
    names = ["rank", *spec.starts, "score", "n_cells", "tiles_visited", "boxes_scored"]

    schema = f"rank int, {start_columns(spec)}, score {score_type(grid, q)}, n_cells long, tiles_visited long, boxes_scored long"
    kinds = pa.schema([("rank", pa.int32()), *((s, pa.int64()) for s in spec.starts), ("score", pa.int64() if score_type(grid, q) == "long" else pa.float64()), *((c, pa.int64()) for c in names[-3:])])
    extents = tuple(d.extent for d in spec.dims)

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        out = []
        if len(left) and len(right):
            place = left["place"].to_numpy()
            at = np.empty((len(place), len(extents)), np.int32 if max(d.hi for d in spec.dims) < 1 << 31 else np.int64)
            for i in range(0, len(place), 1 << 20):
                at[i : i + (1 << 20)] = np.stack(np.unravel_index(place[i : i + (1 << 20)], extents), 1) + np.array([d.lo for d in spec.dims])
            columns = {a: left[a].to_numpy() for a in needed(q)}
            s = ChunkSearch(whole, q, at, columns, np.stack([right[c].to_numpy() for c in keys], 1), right["ceiling"].to_numpy().astype(float), 0, sliding)
            del at, columns, place, left
            if s.open:
                out = [(i + 1, *h.start, h.score, h.count, s.counters.tiles_visited, s.counters.boxes_scored) for i, h in enumerate(tile_loop(s))]
        return pa.table([pa.array([r[i] for r in out], f.type) for i, f in enumerate(kinds)], schema=kinds)

    one = F.lit(0).alias("one")
    # a cell goes to the task as one number, so that the largest grid allowed fits
    place = reduce(lambda acc, d: acc * d.extent + (F.col(d.cell) - d.lo), spec.dims, F.lit(0).cast("long"))
    cells = kernel_input(grid, spec, q).select(one, place.cast("int" if spec.slots < 1 << 31 else "long").alias("place"), *needed(q))
    rows = table.select(one, *keys, as_double(table).alias("ceiling"))
    return cells.groupBy("one").cogroup(rows.groupBy("one")).applyInArrow(run, schema)


def progressive_topk(grid: DataFrame, spec: GridSpec, q: BoxQuery, protocol: str = "waves", bound: str = "max", sliding: bool = True, **options) -> DataFrame:
    """(rank, s_*, score, n_cells). order='asc' searches the negated measure."""
    if q.order == "asc":
        return lowest(grid, spec, q, protocol, bound, sliding, **options)
    if protocol == "waves":
        return ProgressiveRun(grid, spec, q, bound, sliding, **options).frame()
    if protocol == "tilewise":
        return tilewise(grid, spec, q, bound, sliding, **options).drop("tiles_visited", "boxes_scored")
    if protocol == "messages":
        from .messages import MessageRun

        return MessageRun(grid, spec, q, bound, sliding, **options).frame()
    raise ValueError(f"unknown protocol {protocol}")


def lowest(grid: DataFrame, spec: GridSpec, q: BoxQuery, *args, **options) -> DataFrame:
    from dataclasses import replace

    if q.score not in ("sum", "avg", "min", "max", "median"):
        raise ValueError("lowest boxes need a score that changes sign with its values")
    if q.condition and any(a == q.measure for _, a in q.condition.aggregates()):
        grid = grid.withColumn("__neg", -F.col(q.measure))
        flipped = replace(q, order="desc", measure="__neg", score={"min": "max", "max": "min"}.get(q.score, q.score))
    else:
        grid = grid.withColumn(q.measure, -F.col(q.measure))
        flipped = replace(q, order="desc", score={"min": "max", "max": "min"}.get(q.score, q.score))
    return progressive_topk(grid, spec, flipped, *args, **options).withColumn("score", -F.col("score"))


__all__ = ["ProgressiveRun", "RunMetrics", "progressive_topk", "tilewise", "with_halo"]
