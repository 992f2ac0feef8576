"""Scoring functions: what each may be bounded by, how Spark computes it and how numpy does."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class ScoreFn:
    """mergeable: partial results combine; slide: a leaving slice can be subtracted; grows: dropping a cell of positive
    value lowers the score, so that a density bound is sound."""

    name: str
    agg: Callable[[Column], Column]
    mergeable: bool
    slide: bool
    grows: bool

    @staticmethod
    def from_pandas(name: str, fn: Callable, *, mergeable: bool = False, slide: bool = False, grows: bool = False) -> ScoreFn:
        """A user's scoring function over a series of values; it must not fall when a value rises."""
        def scored(boxes: pd.Series) -> pd.Series:
            return pd.Series([float(fn(pd.Series(v))) if len(v) else None for v in boxes], dtype="float64")

        scored.__annotations__ = {"boxes": pd.Series, "return": pd.Series}
        # a box's values, at most its volume, go to Python at once; unlike a pandas aggregate this mixes with Spark's own
        udf = F.pandas_udf(scored, "double")

        def windowed(w: np.ndarray) -> np.ndarray:
            flat = w.reshape(-1, w.shape[-1])
            return np.array([fn(r[~np.isnan(r)]) if (~np.isnan(r)).any() else np.nan for r in flat], float).reshape(w.shape[:-1])

        SCORES[name] = ScoreFn(name, lambda c: udf(F.collect_list(c.cast("double"))), mergeable, slide, grows)
        WINDOWS[name] = windowed
        return SCORES[name]


SCORES: dict[str, ScoreFn] = {
    "sum": ScoreFn("sum", F.sum, True, True, True),
    "avg": ScoreFn("avg", lambda c: F.sum(c).cast("double") / F.count(c), True, True, False),
    "min": ScoreFn("min", F.min, True, False, False),
    "max": ScoreFn("max", F.max, True, False, False),
    "median": ScoreFn("median", F.median, False, False, False),
    "count": ScoreFn("count", F.count, True, True, True),
    "p75": ScoreFn("p75", lambda c: F.percentile(c, F.lit(0.75)), False, False, False),
}

#: Holistic functions over the last axis, NaN being an empty cell. Apart from SCORES, since these travel to executors.
WINDOWS: dict[str, Callable[[np.ndarray], np.ndarray]] = {
    "median": lambda w: np.nanmedian(w, axis=-1),
    "p75": lambda w: np.nanquantile(w, 0.75, axis=-1),
}


def quantile(q: float) -> ScoreFn:
    name = f"quantile_{q:g}"
    SCORES[name] = ScoreFn(name, lambda c: F.percentile(c, F.lit(q)), False, False, False)
    WINDOWS[name] = lambda w: np.nanquantile(w, q, axis=-1)
    return SCORES[name]


def weighted_sum(attrs: dict[str, int]) -> Callable[[str], Column]:
    """A derived measure: the weighted sum of attrs, an empty one counting 0; score it with 'sum'."""
    return lambda _: sum((F.coalesce(F.col(a), F.lit(0)) * w for a, w in attrs.items()), F.lit(0))


def ceiling_value(fn: str, vmax, volume: int, most_cells=None, where=np.where, least=np.minimum):
    """The largest score of any box whose largest cell is vmax. For a sum of values of both signs fewer cells can be
    better, so a maximum of 0 or less bounds the box by itself. most_cells bounds the number of non-empty cells."""
    cells = volume if most_cells is None else least(most_cells, volume)
    if fn == "count":
        return cells + vmax * 0
    if fn == "sum":
        return where(vmax > 0, vmax * cells, vmax)
    return vmax


def ceiling_column(fn: str, volume: int, most_cells: Column | None = None, vmax: Column | None = None) -> Column:
    v = F.col("vmax") if vmax is None else vmax
    cells = F.lit(volume) if most_cells is None else F.least(most_cells, F.lit(volume))
    if fn == "count":
        return cells.cast("long")
    if fn == "sum":
        return F.when(v > 0, v * cells).otherwise(v)
    return v
