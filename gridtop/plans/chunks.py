"""Chunk-wise scoring: halo exchange, then one kernel call for each chunk."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.kernel import chunk_boxes
from ..sources.layout import with_halo
from ..spec import BoxQuery, GridSpec
from .exhaustive import needed, prepared


def score_type(grid: DataFrame, q: BoxQuery) -> str:
    whole = grid.schema[q.measure].dataType.simpleString() in ("bigint", "int", "smallint", "tinyint")
    return "long" if q.score == "count" or (whole and q.score in ("sum", "min", "max")) else "double"


def kernel_input(grid: DataFrame, spec: GridSpec, q: BoxQuery) -> DataFrame:
    """Cells ready for numpy: attrs that can be null go as doubles with NaN, others keep their integers."""
    df = prepared(grid, spec, q)
    return df.where(F.col(q.measure).isNotNull()) if needed(q) == [q.measure] else df


def columns_of(pdf: pd.DataFrame, q: BoxQuery) -> dict[str, np.ndarray]:
    return {a: pdf[a].to_numpy() for a in needed(q)}


def start_columns(spec: GridSpec) -> str:
    return ", ".join(f"{s} long" for s in spec.starts)


def box_frame(spec: GridSpec, boxes, keep) -> pd.DataFrame:
    out = {s: boxes.starts[keep, i] for i, s in enumerate(spec.starts)}
    return pd.DataFrame({**out, "score": boxes.score[keep], "n_cells": boxes.count[keep]})


def best_rows(boxes, k: int, order: str) -> np.ndarray:
    sign = -1 if order == "desc" else 1
    return np.lexsort((*[boxes.starts[:, i] for i in range(boxes.starts.shape[1] - 1, -1, -1)], sign * boxes.score))[:k]


def chunk_scores(grid: DataFrame, spec: GridSpec, q: BoxQuery, sliding: bool = True, local_top: bool = False, ownership: str = "start", cells: DataFrame | None = None) -> DataFrame:
    """(chunk_id, s_*, score, n_cells) of qualifying boxes, each scored by the chunk it starts in; with seam ownership by
    every chunk it touches. local_top keeps a chunk's k best only, enough for the overlap mode's merge."""
    q.validate(spec)
    if cells is None:
        cells = with_halo(kernel_input(grid, spec, q), spec, [w - 1 for w in q.size], "high" if ownership == "start" else "both")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        chunk = int(pdf["chunk_id"].iloc[0])
        got = chunk_boxes(spec, q, chunk, pdf[spec.cells].to_numpy(), columns_of(pdf, q), sliding, ownership)
        if got is None or not len(got.score):
            return pd.DataFrame({c: [] for c in ("chunk_id", *spec.starts, "score", "n_cells")})
        keep = best_rows(got, q.k, q.order) if local_top else slice(None)
        return box_frame(spec, got, keep).assign(chunk_id=chunk)[["chunk_id", *spec.starts, "score", "n_cells"]]

    return cells.groupBy("chunk_id").applyInPandas(run, f"chunk_id long, {start_columns(spec)}, score {score_type(grid, q)}, n_cells long")


def balanced_scores(grid: DataFrame, spec: GridSpec, q: BoxQuery, cuts: dict[str, list[int]], sliding: bool = True) -> DataFrame:
    """(chunk_id, s_*, score, n_cells) of qualifying boxes over irregular chunks, such as layout.balanced_cuts gives.

    A chunk owns the boxes that start in it. A cell goes to its own chunk and to those before it whose boxes reach it.
    """
    q.validate(spec)
    df, at = kernel_input(grid, spec, q), F.lit(0).cast("long")
    for d, w in zip(spec.dims, q.size, strict=True):
        points = cuts[d.name]
        number = lambda c, points=points: sum((F.when(c >= p, 1).otherwise(0) for p in points), F.lit(0))
        df = df.withColumn(f"__c_{d.name}", F.explode(F.sequence(number(F.col(d.cell) - (w - 1)), number(F.col(d.cell)))))
        at = at * (len(points) + 1) + F.col(f"__c_{d.name}")
    edges = [[d.lo, *cuts[d.name], d.hi + 1] for d in spec.dims]
    legal = [q.start_range(d, w) for d, w in zip(spec.dims, q.size, strict=True)]

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        chunk = rest = int(pdf["chunk_id"].iloc[0])
        lo, hi = [], []
        for e, (first, last) in zip(reversed(edges), reversed(legal), strict=True):
            rest, i = divmod(rest, len(e) - 1)
            lo.insert(0, max(e[i], first))
            hi.insert(0, min(e[i + 1] - 1, last))
        got = chunk_boxes(spec, q, 0, pdf[spec.cells].to_numpy(), columns_of(pdf, q), sliding, region=(lo, hi))
        if got is None or not len(got.score):
            return pd.DataFrame({c: [] for c in ("chunk_id", *spec.starts, "score", "n_cells")})
        return box_frame(spec, got, slice(None)).assign(chunk_id=chunk)[["chunk_id", *spec.starts, "score", "n_cells"]]

    cells = df.withColumn("chunk_id", at).drop(*(f"__c_{d.name}" for d in spec.dims))
    return cells.groupBy("chunk_id").applyInPandas(run, f"chunk_id long, {start_columns(spec)}, score {score_type(grid, q)}, n_cells long")
