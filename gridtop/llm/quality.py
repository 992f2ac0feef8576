"""Quality by importance resampling (operator 4).

Two bags of hashed n-grams, one of text known to be good, one of all raw text, give each document the log ratio of its
likelihoods. Adding Gumbel noise to these log weights and taking the largest k draws k documents without replacement in
proportion to their weights.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Lookup, batch_of, doc_texts, held_out, largest, materialize, sample_by_hash, slices, utf8

TOKENS = re.compile(r"[^\W_]+|[^\w\s]+|_+")
BUCKETS = 1 << 14
#: Buckets set apart: a token met again at once, and an upper-cased token of over one letter.
AGAIN, SHOUT, FIRST = 0, 1, 2


def token_number(token: str) -> int:
    """A hash of the lower-cased token; its sign bit says that it's written in capitals."""
    import xxhash

    h = xxhash.xxh64_intdigest(token.lower().encode(), 7) >> 1
    return h | (1 << 63) if len(token) > 1 and token.isupper() else h


def buckets(text: bytes | None, numbers: Lookup) -> np.ndarray:
    """Buckets of all unigrams and bigrams of a whole text, repeats included."""
    toks = TOKENS.findall(utf8(text))
    if not toks:
        return np.zeros(0, np.int64)
    h = np.fromiter(map(numbers.__getitem__, toks), np.uint64, len(toks))
    shout = h >> np.uint64(63) > 0
    h = h & np.uint64((1 << 63) - 1)
    room = np.uint64(BUCKETS - FIRST)
    one = (h % room).astype(np.int64) + FIRST
    two = (((h[:-1] * np.uint64(0x9E3779B97F4A7C15)) ^ h[1:]) % room).astype(np.int64) + FIRST
    return np.concatenate([np.where(shout, SHOUT, one), np.where(h[:-1] == h[1:], AGAIN, two)])


def bucket_counts(texts: DataFrame) -> DataFrame:
    """(bucket, n) over a frame whose only column is text; each task sends at most one row per bucket."""
    schema = pa.schema([("bucket", pa.int32()), ("n", pa.int64())])

    def run(batches):
        total, numbers = np.zeros(BUCKETS, np.int64), Lookup(token_number)
        for (rows,) in slices(batches):
            for t in rows:
                total += np.bincount(buckets(t, numbers), minlength=BUCKETS)
        some = np.flatnonzero(total)
        yield batch_of(schema, [some, total[some]])

    return texts.mapInArrow(run, "bucket int, n long").groupBy("bucket").agg(F.sum("n").alias("n"))


@dataclass
class Model:
    ratio: np.ndarray
    cutoff: float
    mean_of: float


def labelled(docs: DataFrame, labels: DataFrame, limit: int, trainable: bool) -> DataFrame:
    """(text, quality) of at most `limit` labelled documents, chosen by a hash of the id."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("quality")).where(F.col("quality").isin(0, 1) & F.col("doc_id").isNotNull())
    known = known.where(~held_out(F.col("doc_id"))) if trainable else known
    few = sample_by_hash(known, "doc_id", limit).groupBy("doc_id").agg(F.max("quality").alias("quality"))
    return doc_texts(docs).join(F.broadcast(few), "doc_id").select("text", "quality")


def _vector(rows) -> np.ndarray:
    """Smoothed counts of all buckets."""
    out = np.full(BUCKETS, 0.5)
    for r in rows:
        out[r["bucket"]] += r["n"]
    return out


def _logs(counts: np.ndarray) -> np.ndarray:
    return np.log(counts) - np.log(counts.sum())


def log_weight(text: bytes | None, numbers: Lookup, ratio: np.ndarray) -> tuple[float, int]:
    b = buckets(text, numbers)
    return (float(ratio[b].sum()), len(b)) if len(b) else (0.0, 0)


def train(docs: DataFrame, labels: DataFrame, limit: int = 12_000) -> Model:
    """The raw model counts n-grams of all documents; the target model those of at most `limit` labelled documents.

    The cutoff on the mean log ratio is the one that errs least on that sample, where turning away a good document costs
    five times as much as keeping a bad one. A good document is weighed without its own counts in the target model, as an
    unseen one would be. Without labels of both kinds nothing is turned away.
    """
    sample = materialize(labelled(docs, labels, limit, trainable=True))
    target = _vector(bucket_counts(sample.where("quality = 1").select("text")).collect())  # <= BUCKETS rows
    raw = _vector(bucket_counts(doc_texts(docs).select("text")).collect())
    raw = _logs(raw)
    ratio = _logs(target) - raw
    schema = pa.schema([("quality", pa.int32()), ("mean", pa.float64())])

    def run(batches):
        numbers = Lookup(token_number)
        for texts, ys in slices(batches):
            means = []
            for t, y in zip(texts, ys, strict=True):
                b = buckets(t, numbers)
                own = ratio if not y else _logs(target - np.bincount(b, minlength=BUCKETS)) - raw
                means.append(float(own[b].mean()) if len(b) else 0.0)
            yield batch_of(schema, [ys, means])

    seen = [(r["mean"], r["quality"]) for r in sample.mapInArrow(run, "quality int, mean double").collect()]  # <= limit rows
    return Model(ratio, *choose_cutoff(seen))


def choose_cutoff(seen: list[tuple[float, int]], dear: float = 5.0) -> tuple[float, float]:
    """(cutoff, mean of the good): midway between the last document turned away and the first kept."""
    good = [m for m, y in seen if y]
    if not good or len(good) == len(seen):
        return -np.inf, float(np.mean(good)) if good else 0.0
    rows = sorted(seen)
    bad_left, good_lost, best, at = len(rows) - len(good), 0, float(len(rows) - len(good)), 0
    for i, (_, y) in enumerate(rows):
        good_lost, bad_left = good_lost + y, bad_left - (1 - y)
        if (i + 1 == len(rows) or rows[i + 1][0] > rows[i][0]) and good_lost * dear + bad_left < best:
            best, at = good_lost * dear + bad_left, i + 1
    cutoff = -np.inf if at == 0 else np.inf if at == len(rows) else (rows[at - 1][0] + rows[at][0]) / 2
    return float(cutoff), float(np.mean(good))


def weigh(docs: DataFrame, model: Model) -> DataFrame:
    """(doc_id, log_weight, n_grams, kept): a text is kept if its mean log ratio reaches the cutoff.

    Texts without n-grams (null, empty, blank) weigh 0 and are kept: nothing speaks against them.
    """
    sent = docs.sparkSession.sparkContext.broadcast(model)
    schema = pa.schema([("doc_id", pa.int64()), ("log_weight", pa.float64()), ("n_grams", pa.int64()), ("kept", pa.bool_())])

    def run(batches):
        m, numbers = sent.value, Lookup(token_number)
        for ids, texts in slices(batches):
            w = [log_weight(t, numbers, m.ratio) for t in texts]
            yield batch_of(schema, [ids, [s for s, _ in w], [n for _, n in w], [n == 0 or s / n >= m.cutoff for s, n in w]])

    return doc_texts(docs).mapInArrow(run, "doc_id long, log_weight double, n_grams long, kept boolean")


def gumbel(doc_id: Column, seed: int) -> Column:
    """Gumbel noise drawn from a hash of the id, equal in every run."""
    u = (F.shiftrightunsigned(F.xxhash64(F.lit(seed), doc_id), 11) + F.lit(0.5)) / F.lit(float(1 << 53))
    return -F.log(-F.log(u))


def resample(weights: DataFrame, cutoff: float, k: int | None = None, seed: int = 11) -> DataFrame:
    """Adds gumbel_key and selected: the k largest keys, a key being the log weight above the cutoff's plus noise.

    k is the number of kept documents by default. Equal keys at the end are all taken. `weights` must be stored.
    """
    k = weights.where("kept").count() if k is None else k
    floor = cutoff if np.isfinite(cutoff) else 0.0
    keyed = materialize(weights.withColumn("gumbel_key", F.col("log_weight") - F.lit(floor) * F.col("n_grams") + gumbel(F.coalesce("doc_id", F.lit(-1)), seed)))
    least = largest(keyed, "gumbel_key", k) if k > 0 else np.inf
    return keyed.withColumn("selected", F.col("gumbel_key") >= F.lit(float(least)))


def resample_documents(docs: DataFrame, labels: DataFrame) -> DataFrame:
    model = train(docs, labels)
    return resample(materialize(weigh(docs, model)), model.cutoff)
