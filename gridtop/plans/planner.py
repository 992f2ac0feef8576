"""Methods by name, and the choice between them."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, Row
from pyspark.sql import functions as F

from ..functions.boxes import greedy, ordering
from ..spec import BoxQuery, GridSpec
from .exhaustive import exhaustive_topk, score_boxes
from .progressive import progressive_topk
from .sweep import sweep_topk
from .tiles import build_tiles, with_ceiling

METHODS = ("exhaustive", "exhaustive+slide", "progressive", "progressive+slide", "progressive+slide+density", "progressive+slide+tiledensity", "progressive+slide+tilesum", "sweep", "auto")


def run(method: str, grid: DataFrame, spec: GridSpec, q: BoxQuery, **options) -> DataFrame:
    """(rank, s_*, score, n_cells) by one of METHODS; all give the same rows."""
    if method.startswith("exhaustive"):
        return exhaustive_topk(grid, spec, q, incremental=method.endswith("+slide"), **options)
    if method.startswith("progressive"):
        bound = {"density": "chunk", "tiledensity": "tile", "tilesum": "tilesum"}.get(method.rpartition("+")[2], "max")
        return progressive_topk(grid, spec, q, bound=bound, sliding="+slide" in method, **options)
    if method == "sweep":
        return sweep_topk(grid, spec, q, **options)
    if method == "auto":
        return run("exhaustive+slide" if visited_share(grid, spec, q) > 0.5 else "progressive+slide", grid, spec, q, **options)
    raise ValueError(f"unknown method {method}")


def visited_share(grid: DataFrame, spec: GridSpec, q: BoxQuery, warm: int = 16) -> float:
    """About the share of tiles that can't be ruled out: those whose ceiling reaches the k-th answer among the boxes around
    the best tiles. In overlap mode this bounds the true share from above; in disjoint mode it's an estimate, since a
    better box may hide several of these. It only chooses the method; answers don't depend on it."""
    if q.order == "asc":
        return 1.0
    tiles = with_ceiling(build_tiles(grid, spec, q.measure), spec, q)
    best = tiles.orderBy(F.desc("ceiling")).limit(warm).collect()
    found: dict[tuple, Row] = {}
    for t in best[:4]:
        near = {d.name: (t[f"lo_{d.name}"] - w + 1, t[f"hi_{d.name}"]) for d, w in zip(spec.dims, q.size, strict=True)}
        for r in score_boxes(grid, spec, replace(q, within=near), True).orderBy(*ordering(spec)).limit(q.k * (4 if q.mode == "disjoint" else 1)).collect():
            found[tuple(r[s] for s in spec.starts)] = r
    rows = sorted(found.values(), key=lambda r: (-r["score"], *(r[s] for s in spec.starts)))
    chosen = greedy(rows, spec, q.size, q.k) if q.mode == "disjoint" else rows[: q.k]
    if len(chosen) < q.k:
        return 1.0 if best else 0.0
    n, hit = tiles.agg(F.count("*"), F.count_if(F.col("ceiling") >= chosen[-1]["score"])).first()
    return hit / n
