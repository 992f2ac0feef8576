"""The exhaustive method: score every box, then choose. Relational, sliding and chunk-wise forms."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.boxes import MOST, ordering, prefix_greedy, ranked
from ..functions.scores import SCORES
from ..sources.tables import materialize
from ..spec import BoxQuery, GridSpec

#: Rows of cells by boxes that a task of `score_blocks` aggregates, and tasks that hand their best boxes on.
ROWS, LISTS = 1 << 21, 128


def needed(q: BoxQuery) -> list[str]:
    attrs = [q.measure] + [a for _, a in (q.condition.aggregates() if q.condition else []) if a != "*"]
    return list(dict.fromkeys(attrs))


def prepared(grid: DataFrame, spec: GridSpec, q: BoxQuery) -> DataFrame:
    """Only the columns that the query reads; its cell filter reaches the scan."""
    grid = grid.where(q.cell_filter) if q.cell_filter else grid
    return grid.select(*spec.cells, *needed(q))


def aggregates(q: BoxQuery) -> list:
    score = SCORES[q.score].agg(F.col(q.measure)).alias("score")
    out = [score, F.count(q.measure).alias("n_cells")]
    if q.condition:
        out += [(F.count("*") if a == "*" else SCORES[fn].agg(F.col(a))).alias(f"__{fn}_{a}") for fn, a in dict.fromkeys(q.condition.aggregates())]
    return out


def having(df: DataFrame, q: BoxQuery) -> DataFrame:
    """Boxes with a measure cell at all that meet the condition; an aggregate of nothing meets none."""
    df = df.where("n_cells > 0")
    if q.condition:
        df = df.where(q.condition.holds(lambda fn, a: F.col(f"`__{fn}_{a}`")))
    return df.drop(*[c for c in df.columns if c.startswith("__")])


def explode_starts(df: DataFrame, spec: GridSpec, q: BoxQuery, dims) -> DataFrame:
    """A row for each start, in the dims given, of a box that holds the cell; dims whose range is empty give no rows."""
    for d, w in dims:
        lo, hi = q.start_range(d, w)
        first, last = F.greatest(F.col(d.cell) - (w - 1), F.lit(lo)), F.least(F.col(d.cell), F.lit(hi))
        df = df.where(first <= last).withColumn(d.start, F.explode(F.sequence(first, last)))
    return df


def slides(df: DataFrame, q: BoxQuery) -> bool:
    """Whether boxes can be scored by adding and taking off: by function, and by the types of what is summed."""
    can_slide = SCORES[q.score].slide and all(fn in ("sum", "avg", "count") for fn, _ in (q.condition.aggregates() if q.condition else []))
    return can_slide and not any(isinstance(df.schema[a].dataType, (T.DoubleType, T.FloatType)) for a in needed(q))


def score_blocks(grid: DataFrame, spec: GridSpec, q: BoxQuery) -> DataFrame:
    """(s_*, score, n_cells) of every qualifying box, as the plain form of score_boxes gives them.

    Cells are shuffled rather than the rows made of them: each goes to the blocks of starts, of eight box sides, in which
    its boxes start, and is exploded and aggregated there. Tasks grow in number with cells times volume.
    """
    q.validate(spec)
    df = prepared(grid, spec, q)
    tasks = max(int(grid.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-df.count() * q.volume // ROWS))
    blocks = []
    for d, w in zip(spec.dims, q.size, strict=True):
        lo, hi = q.start_range(d, w)
        first, last = F.greatest(F.col(d.cell) - (w - 1), F.lit(lo)), F.least(F.col(d.cell), F.lit(hi))
        number = lambda c, lo=lo, w=w: F.floor((c - lo) / (8 * w)).cast("long")
        df = df.where(first <= last).withColumn(f"__b_{d.name}", F.explode(F.sequence(number(first), number(last))))
        blocks.append((f"__b_{d.name}", lo, hi, 8 * w))
    names = [b[0] for b in blocks]
    df = df.repartition(tasks, *names)
    for d, w, (name, lo, hi, side) in zip(spec.dims, q.size, blocks, strict=True):
        begin = F.col(name) * side + lo
        first, last = F.greatest(F.col(d.cell) - (w - 1), begin), F.least(F.col(d.cell), begin + (side - 1), F.lit(hi))
        df = df.withColumn(d.start, F.explode(F.sequence(first, last)))
    out = having(df.groupBy(*names, *spec.starts).agg(*aggregates(q)), q).select(*spec.starts, "score", "n_cells")
    return out.coalesce(LISTS) if tasks > LISTS else out


def score_boxes(grid: DataFrame, spec: GridSpec, q: BoxQuery, incremental: bool = False) -> DataFrame:
    """(s_*, score, n_cells) of every qualifying box.

    Plain: each cell goes to the boxes that hold it, n * volume rows before the partial aggregation. Incremental, for
    functions that allow subtraction: along the longest side a cell only enters one box and leaves another, so there are
    2 * n * volume / side rows, and running sums give runs of starts with a constant score. Attrs of type DOUBLE are summed
    box by box all the same: a running sum would carry the rounding errors of cells long gone. Chunk kernels slide over them
    without subtraction. Sums of whole numbers beyond 64 bits raise Spark's overflow error.
    """
    q.validate(spec)
    df = prepared(grid, spec, q)
    sides = list(zip(spec.dims, q.size, strict=True))
    if not (incremental and slides(df, q)):
        return having(explode_starts(df, spec, q, sides).groupBy(*spec.starts).agg(*aggregates(q)), q)
    minor, w = max(reversed(sides), key=lambda s: s[1])
    others = [(d, s) for d, s in sides if d is not minor]
    lo, hi = q.start_range(minor, w)
    df = explode_starts(df, spec, q, others).where((F.col(minor.cell) >= lo) & (F.col(minor.cell) - (w - 1) <= hi))
    attrs = needed(q)
    delta = lambda sign: [F.lit(sign) * F.coalesce(F.col(a), F.lit(0)) for a in attrs] + [F.lit(sign) * F.col(a).isNotNull().cast("long") for a in attrs] + [F.lit(sign).cast("long")]
    names = [f"v_{a}" for a in attrs] + [f"n_{a}" for a in attrs] + ["n_all"]
    event = lambda at, sign: F.struct(at.alias("at"), *(c.alias(n) for c, n in zip(delta(sign), names, strict=True)))
    rest = [d.start for d, _ in others]
    # runs are cut into blocks of starts, so that no group grows with the extent of the longest side
    block = max(8 * w, 1 << 14)
    last = F.least(F.col(minor.cell), F.lit(hi))
    # what enters before the first start counts there at once; what leaves after the last start never matters
    enter, leave = F.greatest(F.col(minor.cell) - (w - 1), F.lit(lo)), F.col(minor.cell) + 1
    number = lambda c: F.floor((c - lo) / block).cast("long")
    df = df.withColumn("__blk", F.explode(F.sequence(number(enter), number(last))))
    first_in, last_in = F.col("__blk") * block + lo, F.least(F.col("__blk") * block + (lo + block - 1), F.lit(hi))
    events = df.select(*rest, "__blk", F.explode(F.array(event(F.greatest(enter, first_in), 1), event(leave, -1))).alias("e")).select(*rest, "__blk", "e.*").where(F.col("at") <= last_in)
    keys = [*rest, "__blk"]
    steps = events.groupBy(*keys, "at").agg(*(F.sum(n).alias(n) for n in names))
    by = Window.partitionBy(*keys).orderBy("at")
    run = by.rowsBetween(Window.unboundedPreceding, 0)
    sums = steps.select(*keys, "at", F.lead("at").over(by).alias("next"), *(F.sum(n).over(run).alias(n) for n in names))

    def of(fn: str, a: str):
        if a == "*":
            return F.col("n_all")
        v, n = F.col(f"v_{a}"), F.col(f"n_{a}")
        return n if fn == "count" else F.when(n > 0, v if fn == "sum" else v.cast("double") / n)

    kept = sums.where(F.col(f"n_{q.measure}") > 0)
    if q.condition:
        kept = kept.where(q.condition.holds(of))
    starts = F.sequence(F.col("at"), F.coalesce(F.col("next") - 1, last_in))
    return kept.select(*rest, F.explode(starts).alias(minor.start), of(q.score, q.measure).alias("score"), F.col(f"n_{q.measure}").alias("n_cells")).select(*spec.starts, "score", "n_cells")


def topk(scored: DataFrame, spec: GridSpec, q: BoxQuery) -> DataFrame:
    """(rank, s_*, score, n_cells). Overlap mode: Spark's local and global top-k. Disjoint mode: greedy over prefixes.

    A box shares cells with at most prod(2w - 1) starts, so the choice ends within a prefix of (k - 1) prod(2w - 1) + 1
    boxes. Where one prefix may be as long, boxes are scored once and not stored.
    """
    spark = scored.sparkSession
    if q.mode == "disjoint":
        enough = (q.k - 1) * math.prod(2 * w - 1 for w in q.size) + 1
        if enough <= MOST:
            return ranked(spark, prefix_greedy(scored, spec, q, first=enough), spec, scored.schema["score"].dataType.simpleString())
        stored = materialize(scored)
        return ranked(spark, prefix_greedy(stored, spec, q), spec, stored.schema["score"].dataType.simpleString())
    best = scored.orderBy(*ordering(spec, q.order)).limit(q.k)
    order = Window.partitionBy(F.lit(0)).orderBy(*ordering(spec, q.order))
    return best.select(F.row_number().over(order).alias("rank"), *spec.starts, "score", F.col("n_cells").cast("long").alias("n_cells"))


def exhaustive_topk(grid: DataFrame, spec: GridSpec, q: BoxQuery, incremental: bool = False, chunked: bool = False) -> DataFrame:
    if chunked:
        from .chunks import chunk_scores

        return topk(chunk_scores(grid, spec, q, sliding=incremental, local_top=q.mode == "overlap"), spec, q)
    return topk(score_boxes(grid, spec, q, True) if incremental and slides(grid, q) else score_blocks(grid, spec, q), spec, q)


def local_disjoint_merge(grid: DataFrame, spec: GridSpec, q: BoxQuery, most: int) -> list:
    """Negative control: merging each chunk's own disjoint list is wrong, since a chunk's choice may hide the true one."""
    from ..functions.boxes import greedy
    from .chunks import chunk_scores

    rows = chunk_scores(grid, spec, q, ownership="seam").orderBy(*ordering(spec, q.order)).collect()
    by: dict[int, list] = {}
    for r in rows:
        by.setdefault(r["chunk_id"], []).append(r)
    local = [b for own in by.values() for b in greedy(own, spec, q.size, most)]
    sign = -1 if q.order == "desc" else 1
    return greedy(sorted({tuple(r[s] for s in spec.starts): r for r in local}.values(), key=lambda r: (sign * r["score"], *(r[s] for s in spec.starts))), spec, q.size, q.k)
