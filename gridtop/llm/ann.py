"""Nearest neighbours by multi-index hashing (operator 5).

A rotation learned on a bounded sample turns each vector into 64 bits. The bits are cut into substrings and each
substring is indexed. A code within a Hamming radius r of a query can't differ by more than t_i bits in every substring i if
the t_i + 1 add up to over r, so probing all values within t_i in each substring finds every such code. These are reranked by
inner product of the original vectors. Vectors are indexed and searched where they are read; queries go to them in passes of
bounded size, and a first pass over one vector in eight tells each query the score that others have to reach.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import batch_of, materialize, sample_by_hash

PARTS, WIDTH = 4, 16


@dataclass
class Codes:
    mean: np.ndarray
    turn: np.ndarray
    radius: int

    def of(self, x: np.ndarray) -> np.ndarray:
        """uint16 substrings (n, PARTS) of the bits; directions only, so that long vectors code like short ones."""
        unit = x / np.linalg.norm(x, axis=1, keepdims=True)
        bits = (unit - self.mean) @ self.turn > 0
        return np.packbits(bits, axis=1, bitorder="little").view("<u2")


def usable(embeddings: DataFrame) -> DataFrame:
    """(vec_id, embedding array<double>) of vectors that take part: not null, not zero, all components finite."""
    e = F.col("embedding").cast("array<double>")
    fine = F.forall(e, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < F.lit(float("inf")))) & F.exists(e, lambda v: v != 0)
    return embeddings.select(F.col("vec_id").cast("long").alias("vec_id"), e.alias("embedding")).where(F.col("vec_id").isNotNull() & F.col("embedding").isNotNull() & fine)


def matrix(column) -> np.ndarray:
    return np.array(list(column), dtype=np.float64)


def learn(vectors: DataFrame, sample: int = 8192, k: int = 20, recall: float = 0.96, rounds: int = 30, seed: int = 5, n: int | None = None) -> Codes:
    """Iterative quantisation on at most `sample` vectors, chosen by a hash of the id.

    The radius is the smallest at which the sample's own nearest are met at the given recall: as many of these as the k
    nearest among all n vectors would leave in the sample, since more vectors have nearer neighbours.
    """
    rows = sample_by_hash(vectors, "vec_id", sample).collect()
    if not rows:
        return Codes(np.zeros(1), np.zeros((1, PARTS * WIDTH)), 0)
    x = matrix(r["embedding"] for r in rows)
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    mean = unit.mean(0)
    bits, dim = PARTS * WIDTH, x.shape[1]
    rng = np.random.default_rng(seed)
    if dim > bits:
        _, _, axes = np.linalg.svd(unit - mean, full_matrices=False)
        basis = axes[:bits].T
    else:
        basis = np.eye(dim)
    v = (unit - mean) @ basis
    turn = np.linalg.qr(rng.standard_normal((bits, bits)))[0][: basis.shape[1]]
    if basis.shape[1] == bits:
        for _ in range(rounds):
            u, _, w = np.linalg.svd(np.where(v @ turn > 0, 1.0, -1.0).T @ v, full_matrices=False)
            turn = (u @ w).T
    codes = Codes(mean, basis @ turn, 0)
    got = codes.of(x)
    some = slice(0, min(len(x), 256))
    near = unit[some] @ unit.T if np.ptp(np.linalg.norm(x, axis=1)) < 1e-6 else unit[some] @ x.T
    np.fill_diagonal(near[:, : near.shape[0]], -np.inf)
    k = max(1, -(-k * len(x) // max(n or 0, len(x))))
    top = np.argsort(-near, axis=1)[:, : max(1, min(k, len(x) - 1))]
    dist = hamming(got[some], got)
    codes.radius = int(np.ceil(np.quantile(np.take_along_axis(dist, top, 1), recall))) if len(x) > 1 else bits
    return codes


def hamming(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Distances of all rows of a to all of b."""
    pop = np.bitwise_count
    out = np.zeros((len(a), len(b)), np.uint8)
    for p in range(a.shape[1]):
        out += pop(a[:, p, None] ^ b[None, :, p])
    return out


@dataclass
class Index:
    """For each substring: rows in order of its value, and where each value's rows begin."""

    codes: np.ndarray
    order: list[np.ndarray]
    start: list[np.ndarray]

    @staticmethod
    def build(codes: np.ndarray) -> Index:
        order = [np.argsort(codes[:, p], kind="stable") for p in range(codes.shape[1])]
        start = [np.searchsorted(codes[o, p], np.arange((1 << WIDTH) + 1)) for p, o in enumerate(order)]
        return Index(codes, order, start)

    def probed(self, code: np.ndarray, radius: int) -> np.ndarray:
        """Which rows share a probed value with the code in some substring."""
        found = np.zeros(len(self.codes), bool)
        for p, (c, t) in enumerate(zip(code, thresholds(radius, len(code)), strict=True)):
            if t < 0:
                continue
            values = ball(t) ^ c
            begin, end = self.start[p][values], self.start[p][values.astype(np.int64) + 1]
            full = end > begin
            sizes = (end - begin)[full]
            if len(sizes):
                at = np.repeat(begin[full] - np.concatenate([[0], sizes[:-1]]).cumsum(), sizes) + np.arange(sizes.sum())
                found[self.order[p][at]] = True
        return found

    def within(self, code: np.ndarray, radius: int) -> np.ndarray:
        """Rows whose codes are at most `radius` away: every probe's rows, then the whole distance."""
        rows = np.flatnonzero(self.probed(code, radius))
        return rows[np.bitwise_count(self.codes[rows] ^ code).sum(1) <= radius]


def thresholds(radius: int, parts: int) -> list[int]:
    """Bits to probe in each substring: as even as can be, each plus one adding up to radius + 1; -1 is no probe."""
    less, more = divmod(radius + 1, parts)
    return [less - (p >= more) for p in range(parts)]


_BALLS: dict[int, np.ndarray] = {}


def ball(radius: int) -> np.ndarray:
    """All substring masks of at most `radius` bits."""
    if radius not in _BALLS:
        every = np.arange(1 << WIDTH, dtype=np.uint32).astype(np.uint16)
        _BALLS[radius] = every[np.bitwise_count(every) <= radius]
    return _BALLS[radius]


@dataclass
class Asked:
    """A pass's queries, and the score each has to reach."""

    ids: np.ndarray
    vectors: np.ndarray
    least: np.ndarray


def shard_nearest(vectors: DataFrame, asked, codes: Codes, k: int, per_shard: int) -> DataFrame:
    """(query_id, vec_id, score): the k best of each task's vectors for each query, but none below its `least`.

    Shards are runs of at most `per_shard` vectors of a task. Where a query has no score to reach and fewer than k codes lie
    within the radius, it's widened until there are k or all, so that no query comes back short.
    """
    schema = pa.schema([("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.float64())])

    def run(batches):
        a: Asked = asked.value
        qcodes, least = codes.of(a.vectors), a.least.copy()
        best: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        held: list[tuple[np.ndarray, np.ndarray]] = []

        def search_shard():
            ids, x = np.concatenate([i for i, _ in held]), np.concatenate([v for _, v in held])
            held.clear()
            index = Index.build(codes.of(x))
            for i, q in enumerate(a.ids):
                radius = codes.radius
                rows = index.within(qcodes[i], radius)
                while least[i] == -np.inf and len(rows) < min(k + 1, len(ids)) and radius < PARTS * WIDTH:
                    radius = min(PARTS * WIDTH, radius + PARTS)
                    rows = index.within(qcodes[i], radius)
                rows = rows[ids[rows] != q]
                score = x[rows] @ a.vectors[i]
                fine = score >= least[i] - 1e-12
                found, score = ids[rows[fine]], score[fine]
                if not len(found):
                    continue
                if i in best:
                    found, score = np.append(best[i][0], found), np.append(best[i][1], score)
                order = np.lexsort((found, -score))[:k]
                best[i] = found[order], score[order]
                if len(order) == k:
                    least[i] = max(least[i], score[order[-1]])

        for batch in batches:
            for at in range(0, batch.num_rows, per_shard):
                part = batch.slice(at, per_shard)
                ids, column = part.column(0).to_numpy(zero_copy_only=False), part.column(1)
                held.append((ids, column.flatten().to_numpy(zero_copy_only=False).reshape(len(ids), -1).astype(np.float64)))
                if sum(len(i) for i, _ in held) >= per_shard:
                    search_shard()
        if held:
            search_shard()
        for at in range(0, len(best), 4096):
            some = list(best)[at : at + 4096]
            sizes = [len(best[i][0]) for i in some]
            yield batch_of(schema, [np.repeat(a.ids[some], sizes), np.concatenate([best[i][0] for i in some]), np.concatenate([best[i][1] for i in some])])

    return vectors.select("vec_id", "embedding").mapInArrow(run, "query_id long, vec_id long, score double")


def ranked(found: DataFrame, k: int) -> DataFrame:
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def nearest(vectors: DataFrame, queries: DataFrame, k: int = 20, codes: Codes | None = None, per_shard: int = 65_536, per_pass: int = 16_384, first: int = 8) -> DataFrame:
    """(query_id, rank, vec_id, score): up to k nearest by inner product, ties to the smaller id, the query's own row left out.

    `vectors` must be stored. Queries are sent in passes of about `per_pass`, which bounds the broadcast; each pass searches
    one vector in `first` by a hash of the id, and then the others, where they are read. Of repeated rows with one id each
    counts. Vectors of another length than the first sampled take no part. An empty table gives an empty result.
    """
    spark = vectors.sparkSession
    codes = learn(vectors, k=k, n=vectors.count()) if codes is None else codes
    vectors = vectors.where(F.size("embedding") == len(codes.mean))
    queries = queries.where(F.size("embedding") == len(codes.mean)).select("vec_id", "embedding")
    early = F.pmod(F.xxhash64("vec_id", F.lit(1)), F.lit(first)) == 0
    some = vectors.where(early).repartition(max(1, -(-vectors.count() // (first * per_shard))))
    passes = max(1, -(-queries.count() // per_pass))
    done = spark.createDataFrame([], "query_id long, vec_id long, score double")
    for i in range(passes):
        rows = queries.where(F.pmod(F.xxhash64("vec_id", F.lit(2)), F.lit(passes)) == i).dropDuplicates(["vec_id", "embedding"]).toArrow()
        if not rows.num_rows:
            continue
        ids = rows["vec_id"].to_numpy()
        asked = Asked(ids, matrix(rows["embedding"].to_pylist()), np.full(len(ids), -np.inf))
        found = materialize(ranked(shard_nearest(some, spark.sparkContext.broadcast(asked), codes, k, per_shard), k))
        known = found.where(F.col("rank") == k).select("query_id", "score").toArrow()
        score = dict(zip(known["query_id"].to_pylist(), known["score"].to_pylist(), strict=True))
        asked.least = np.array([score.get(q, -np.inf) for q in ids.tolist()])
        rest = shard_nearest(vectors.where(~early), spark.sparkContext.broadcast(asked), codes, k, per_shard)
        done = done.union(found.select("query_id", "vec_id", "score")).union(rest)
    return ranked(done, k)


def nearest_documents(embeddings: DataFrame, every: int = 20, k: int = 20) -> DataFrame:
    """Queries are the rows whose id is divisible by `every`."""
    v = materialize(usable(embeddings))
    return nearest(v, v.where(F.col("vec_id") % every == 0), k)
