"""The progressive method as messages between a coordinator and worker groups.

The coordinator asks groups for their best box, announces the best of all as the next answer, and then asks again only
those groups whose best it displaces. A group opens its chunks by falling next ceiling and reads no chunk whose ceiling
lies below its best box. Cursors, checked boxes and pools are rows of a stored frame, one for each chunk; only a group's
best box and the numbers of the chunks it opens next reach the driver.
"""

from __future__ import annotations

import pickle
import time
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.boxes import overlaps, ranked
from ..functions.kernel import ChunkSearch, _Held
from ..sources.layout import with_halo
from ..sources.tables import materialize
from ..spec import Answer, BoxQuery, GridSpec
from .chunks import columns_of, kernel_input, score_type
from .density import estimate_density
from .progressive import RunMetrics
from .tiles import as_double, build_tiles, with_ceiling


class MessageRun:
    def __init__(self, grid: DataFrame, spec: GridSpec, q: BoxQuery, bound: str = "max", sliding: bool = True, groups: int = 4):
        q.validate(spec)
        self.spec, self.q, self.sliding, self.groups = spec, q, sliding, groups
        self.spark, self.kind = grid.sparkSession, score_type(grid, q)
        self.metrics = RunMetrics()
        self.requests = self.replies = self.announcements = 0
        self.reply_bytes = self.announced_bytes = 0
        t = time.perf_counter()
        tiles = build_tiles(grid.where(q.cell_filter) if q.cell_filter else grid, spec, q.measure)
        density = estimate_density(tiles, spec, q.size) if bound == "chunk" else None
        named = lambda df: df.withColumn("group_id", F.pmod(F.xxhash64("chunk_id"), F.lit(groups)).cast("int"))
        table = with_ceiling(tiles, spec, q, bound, density)
        self.tiles = materialize(named(table.select("chunk_id", *(f"t_{d.name}" for d in spec.dims), as_double(table).alias("ceiling"))))
        self.metrics.build_s = time.perf_counter() - t
        t = time.perf_counter()
        self.cells = materialize(with_halo(kernel_input(grid, spec, q), spec, [w - 1 for w in q.size], "both").repartition("chunk_id").sortWithinPartitions("chunk_id"))  # so that row groups of other chunks are skipped
        self.metrics.halo_s = time.perf_counter() - t
        self.best: dict[int, tuple | None] = {}
        self.taken: list[tuple] = []
        self.seam_copies = 0
        first = self.tiles.groupBy("chunk_id").agg(F.first("group_id").alias("group_id"), F.max("ceiling").alias("bar"))
        self.schema = f"chunk_id long, group_id int, bar double, score {self.kind}, at array<long>, n_cells long, version int, blob binary, tiles long, boxes long"
        none = [F.lit(None).cast(t).alias(c) for c, t in (("score", self.kind), ("at", "array<long>"), ("n_cells", "long"))]
        start = first.select("chunk_id", "group_id", "bar", *none, F.lit(0).alias("version"), F.lit(None).cast("binary").alias("blob"), *(F.lit(0).cast("long").alias(c) for c in ("tiles", "boxes")))
        self.steps = [materialize(start)]
        self.version = 0

    @property
    def messages(self) -> int:
        return self.requests + self.replies + self.announcements

    def _state(self) -> DataFrame:
        """The newest stored row of each chunk; older ones are dropped for good after some steps."""
        if len(self.steps) > 16:
            self.steps = [materialize(self._newest(True))]
        return self._newest(False)

    def _newest(self, blobs: bool) -> DataFrame:
        every = reduce(DataFrame.unionByName, self.steps)
        cols = [c for c in every.columns if c != "chunk_id" and (blobs or c != "blob")]
        return every.groupBy("chunk_id").agg(F.max_by(F.struct(*cols), "version").alias("s")).select("chunk_id", "s.*")

    def _step(self, chunks: dict[int, float | None], read: bool) -> None:
        """Chunks purge their pools of what was announced and, if cells are read, visit tiles until their best box beats
        their next ceiling or that falls below the score to beat. One job; their new state is stored, not collected."""
        spec, q, sliding, taken, floors = self.spec, self.q, self.sliding, list(self.taken), dict(chunks)
        keys = [f"t_{d.name}" for d in spec.dims]
        self.version += 1
        version, names = self.version, [c.split()[0] for c in self.schema.split(", ")]

        def step(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
            own = right[right["ceiling"].isna()].iloc[0]
            tiles, chunk = right[right["ceiling"].notna()], int(own["chunk_id"])
            s = ChunkSearch(spec, q, left[spec.cells].to_numpy(), columns_of(left, q), tiles[keys].to_numpy(), tiles["ceiling"].to_numpy(), chunk, sliding, "seam")
            if not s.open:
                return pd.DataFrame([(chunk, int(own["group_id"]), -np.inf, None, None, None, version, None, 0, 0)], columns=names)
            if own["blob"] is not None:
                s.next, bits, pool = pickle.loads(own["blob"])
                s.scorer.checked = np.unpackbits(np.frombuffer(bits, np.uint8), count=s.scorer.checked.size).astype(bool).reshape(s.scorer.checked.shape)
                s.pool = [_Held(*h) for h in pool]
            s.purge(taken)
            while read and s.bar > -np.inf and (s.best() is None or s.best().score <= s.bar) and (floors[chunk] is None or s.bar >= floors[chunk]):
                s.visit(taken)
            b = s.best()
            kept = pickle.dumps((s.next, np.packbits(s.scorer.checked).tobytes(), [(h.key, h.start, h.score, h.count) for h in s.pool]))
            lead = (b.score, list(b.start), b.count) if b else (None, None, None)
            return pd.DataFrame([(chunk, int(own["group_id"]), s.bar, *lead, version, kept, s.next, int(s.scorer.checked.sum()))], columns=names)

        some = F.col("chunk_id").isin(list(chunks))
        tiles = self.tiles.where(some).select("chunk_id", "group_id", *keys, "ceiling", F.lit(None).cast("binary").alias("blob"))
        held = self._newest(True).where(some).select("chunk_id", "group_id", *(F.lit(0).cast("long").alias(k) for k in keys), F.lit(None).cast("double").alias("ceiling"), "blob")
        cells = self.cells.where(some) if read else self.cells.limit(0)
        done = materialize(cells.groupBy("chunk_id").cogroup(tiles.union(held).groupBy("chunk_id")).applyInPandas(step, self.schema))
        self.steps.append(done)
        self.metrics.chunks_read += len(chunks) if read else 0

    def _request(self, asked: list[int]) -> None:
        """The groups asked purge what was announced, search on, and answer with their best box.

        A group opens its chunk with the highest next ceiling first, then twice as many at a time. Chunks whose next
        ceiling lies below the group's best box are left unread.
        """
        q = self.q
        if self.taken:
            side = q.size if q.mode == "disjoint" else (1,) * len(q.size)
            near = [reduce(lambda a, b: a & b, (F.abs(F.col("at")[i] - x) < w for i, (x, w) in enumerate(zip(t, side, strict=True)))) for t in self.taken]
            stale = self._state().where(F.col("group_id").isin(asked) & reduce(lambda a, b: a | b, near)).select("chunk_id").collect()
            if stale:
                self._step({r["chunk_id"]: None for r in stale}, False)
        width = 1
        while True:
            mine = Window.partitionBy("group_id")
            lead = F.min(F.when(F.col("score").isNotNull(), F.struct((-F.col("score")).alias("key"), F.col("at"), F.col("n_cells")))).over(mine)
            ordered = self._state().where(F.col("group_id").isin(asked)).withColumn("lead", lead).withColumn("nth", F.row_number().over(mine.orderBy(F.desc("bar"), "chunk_id")))
            rows = ordered.where(F.col("nth") <= width).select("chunk_id", "group_id", "bar", "lead").collect()
            hot = {r["chunk_id"]: None if r["lead"] is None else -r["lead"]["key"] for r in rows if r["bar"] > -np.inf and (r["lead"] is None or r["bar"] >= -r["lead"]["key"])}
            if not hot:
                break
            self._step(hot, True)
            width = min(2 * width, 256)
        found = {r["group_id"]: r["lead"] for r in rows}
        for g in asked:
            lead = found.get(g)
            self.best[g] = None if lead is None else (tuple(lead["at"]), -lead["key"], lead["n_cells"])
            self.reply_bytes += len(pickle.dumps(self.best[g])) if g else 0
        away = [g for g in asked if g]  # group 0 lives at the coordinator
        self.requests += len(away)
        self.replies += len(away)

    def count_work(self) -> None:
        """Tiles visited and boxes scored so far, as the chunks' state has them."""
        work = self._newest(False).agg(F.sum("tiles"), F.sum("boxes")).first()
        self.metrics.tiles_visited, self.metrics.boxes_scored = work[0] or 0, work[1] or 0

    def __iter__(self) -> Iterator[Answer]:
        asked = list(range(self.groups))
        while len(self.taken) < self.q.k:
            self._request(asked)
            self.metrics.waves += 1
            bids = [b for b in self.best.values() if b is not None]
            if not bids:
                return
            start, score, count = min(bids, key=lambda b: (-b[1], *b[0]))
            self.seam_copies += sum(b[0] == start for b in bids) - 1
            self.taken.append(start)
            self.announcements += self.groups - 1
            self.announced_bytes += (self.groups - 1) * len(pickle.dumps((start, score, count)))
            self.metrics.times.append(time.perf_counter())
            same = (lambda b: b[0] == start) if self.q.mode == "overlap" else (lambda b: overlaps(b[0], start, self.q.size))
            asked = [g for g, b in self.best.items() if b is not None and same(b)]
            yield Answer(len(self.taken), start, score, count)

    def frame(self) -> DataFrame:
        rows = [{**dict(zip(self.spec.starts, a.start, strict=True)), "score": a.score, "n_cells": a.n_cells} for a in self]
        return ranked(self.spark, rows, self.spec, self.kind)
