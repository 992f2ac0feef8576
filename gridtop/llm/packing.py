"""Best-fit packing by the configuration linear program (operator 8).

Only the histogram of piece lengths reaches the driver (one count per length, at most `capacity` rows). The covering
program over configurations (multisets of lengths that fit a sequence) is solved by multiplicative weights with a
knapsack dynamic program as pricing step, rounded to whole sequences, and the little that is left is packed by best fit on
the histogram. Pieces then find their place by rank within their length, without meeting each other in one task.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .bpe import encode_text, encoder
from .common import batch_of, doc_texts, materialize, slices, utf8

PIECE = pa.schema([("doc_id", pa.int64()), ("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64())])


def cut(n: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces of n ids: full ones, but for a shorter first one."""
    head = n % capacity
    return ([(0, head)] if head else []) + [(s, capacity) for s in range(head, n, capacity)]


#: The vocabulary's added token, which stands for itself wherever its text occurs.
END_TEXT, END_TEXT_ID = "<|endoftext|>", 50256


def token_ids(text: str, enc) -> list[int]:
    """Ids of a whole text; what stands between added tokens is encoded by itself."""
    first, *others = text.split(END_TEXT)
    ids = encode_text(first, enc)
    for part in others:
        ids += [END_TEXT_ID, *encode_text(part, enc)]
    return ids


def pieces(docs: DataFrame, capacity: int = 1024, end_id: int = 2, ranks_path: str | None = None) -> DataFrame:
    """The pieces of every whole document; null and empty texts hold the end id only."""

    def run(batches) -> Iterator[pa.RecordBatch]:
        enc = encoder(ranks_path)
        for ids, texts in slices(batches, 256):
            out: list[list] = [[], [], [], [], []]
            for doc, text in zip(ids, texts, strict=True):
                toks = np.array([*token_ids(utf8(text), enc), end_id], dtype="<u4")
                for k, (start, length) in enumerate(cut(len(toks), capacity)):
                    for col, v in zip(out, (doc, k, start, length, zlib.crc32(toks[start : start + length].tobytes())), strict=True):
                        col.append(v)
            yield batch_of(PIECE, out)

    return doc_texts(docs).mapInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long")


Config = tuple[tuple[int, int], ...]  # (length, copies), rising


def _price(worth: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Knapsack by dynamic programming over the fill: (best worth, last length put in; 0: none) for every room.

    worth[n] is the price of a piece of length n, -inf where there is none; pieces may be taken more than once.
    """
    room = len(worth) - 1
    best, last = np.zeros(room + 1), np.zeros(room + 1, np.int64)
    for w in range(1, room + 1):
        got = worth[1 : w + 1] + best[w - 1 :: -1] if w > 1 else worth[1:2] + best[0]
        n = int(got.argmax())
        best[w] = best[w - 1]
        if got[n] > best[w]:
            best[w], last[w] = got[n], n + 1
    return best, last


def _columns(worth: np.ndarray, have: np.ndarray, eps: float) -> tuple[list[Config], float]:
    """Configurations worth at least 1 - eps of the best one, for each length the best that holds it; and the best's worth.

    A configuration takes no more copies of a length than there are.
    """
    best, last = _price(worth)
    room = len(worth) - 1
    out = []
    for n in np.flatnonzero(worth + best[room - np.arange(room + 1)] >= (1 - eps) * best[room]).tolist():
        made, w = {n: 1}, room - n
        while w > 0:
            k = int(last[w])
            if k and made.get(k, 0) < have[k]:
                made[k] = made.get(k, 0) + 1
            w -= k or 1
        out.append(tuple(sorted(made.items())))
    return list(dict.fromkeys(out)), float(best[room])


def fractional(have: np.ndarray, eps: float = 0.03, near: float = 0.004, steepness: float = 30.0) -> dict[Config, float]:
    """A fractional cover of have[n] pieces of each length n by configurations: how often each is used.

    Multiplicative weights: the price of a length falls exponentially with how often it's covered already, and pricing by
    knapsack finds the configurations worth most. Prices are a dual solution, so they bound the optimum from below; rounds
    end when the cover is within 1 + eps of the best bound. Should the gap not close in 200 rounds, prices get steeper and the
    gap allowed grows by half, so that rounds end.
    """
    room = len(have) - 1
    lengths = np.flatnonzero(have)
    need = have[lengths].astype(float)
    covered, weights, bound = np.zeros(len(lengths)), {}, need @ lengths / room
    at = np.zeros(room + 1, np.int64)
    at[lengths] = np.arange(len(lengths))
    total, rounds, patience = 0.0, 0, 200
    while True:
        low = covered.min()
        if low > 0 and total / low <= (1 + eps) * bound:
            break
        if rounds == patience:
            steepness, patience, eps, near = steepness * 2, patience + 200, eps * 1.5, near * 1.5
        rounds += 1
        worth = np.full(room + 1, -np.inf)
        mean = max(float(need @ covered) / need.sum(), 1e-9)
        worth[lengths] = lengths / room * np.exp(np.clip(steepness * (1 - covered / mean) / max(1.0, math.sqrt(rounds)) if rounds > 1 else 0.0, -30, 30))
        columns, most = _columns(worth, have, near)
        bound = max(bound, float(need @ worth[lengths]) / most)
        gain = np.zeros(len(lengths))
        shares = []
        for c in columns:
            share = min(have[n] / k for n, k in c)
            shares.append(share)
            for n, k in c:
                gain[at[n]] += share * k
        step = 1 / float((gain / need).max())  # no length is covered more than once again
        for c, share in zip(columns, shares, strict=True):
            weights[c] = weights.get(c, 0.0) + step * share
            total += step * share
        covered += step * gain / need
    return {c: x / low for c, x in weights.items()}


def rounded(have: np.ndarray, x: dict[Config, float], spare: int) -> list[tuple[Config, int]]:
    """Whole sequences from a fractional cover. The longest pieces come first, as they are hardest to place: each takes the
    configurations it leads, the heaviest first, each as often as its weight says, and then as often as pieces last."""
    room, out, left = len(have) - 1, {}, have.copy()
    led: dict[int, list[Config]] = {}
    for c in sorted(x, key=lambda c: (-x[c], c)):
        if sum(n * k for n, k in c) >= room - spare:
            led.setdefault(c[-1][0], []).append(c)
    for lead in sorted(led, reverse=True):
        for most in (1, 1 << 62):
            for c in led[lead]:
                if not left[lead]:
                    break
                times = min(max(most, round(x[c])), *(int(left[n]) // k for n, k in c))
                if times > 0:
                    out[c] = out.get(c, 0) + times
                    for n, k in c:
                        left[n] -= times * k
    return list(out.items())


def plan(histogram: dict[int, int], capacity: int, rest: float = 0.1) -> list[tuple[dict[int, int], int]]:
    """(length -> copies, number of sequences) that together hold exactly the histogram.

    Covers are rounded to full sequences first, then to nearly full ones, then to any; what the program leaves, less than the
    share `rest` of all tokens, is packed by best fit.
    """
    left = np.zeros(capacity + 1, np.int64)
    for n, c in histogram.items():
        left[n] = max(c, 0)
    done: list[tuple[dict[int, int], int]] = []
    if left[capacity]:
        done.append(({capacity: 1}, int(left[capacity])))
        left[capacity] = 0
    sizes = np.arange(capacity + 1)
    most, cover = rest * float(left @ sizes), None
    for spare in (0, capacity // 128, capacity):
        if left @ sizes <= most or not left.any():
            break
        cover = cover or fractional(left)
        for c, times in rounded(left, cover, spare):
            done.append((dict(c), times))
            for n, k in c:
                left[n] -= times * k
            cover = None
    return done + best_fit({int(n): int(left[n]) for n in np.flatnonzero(left)}, capacity)


def best_fit(left: dict[int, int], capacity: int) -> list[tuple[dict[int, int], int]]:
    """The largest piece first, the tightest filling of the room beside it."""
    left, done = dict(left), []
    while left:
        first = max(left)
        lengths = np.array(sorted(left))
        have = np.array([left[n] - (n == first) for n in lengths])
        fill = _fill(lengths, have, capacity - first)
        made = {first: 1}
        for n, c in fill.items():
            made[n] = made.get(n, 0) + c
        times = max(1, min(left[n] // c for n, c in made.items()))
        done.append((made, times))
        for n, c in made.items():
            left[n] -= times * c
        left = {n: c for n, c in left.items() if c}
    return done


def _fill(lengths: np.ndarray, have: np.ndarray, room: int) -> dict[int, int]:
    """A multiset of at most `have` of each length that fills the room as far as one can (bounded subset sums)."""
    reach = np.full(room + 1, -1)
    reach[0] = len(lengths)
    for k in range(len(lengths) - 1, -1, -1):
        n = int(lengths[k])
        for _ in range(min(int(have[k]), room // n if n else 0)):
            new = np.flatnonzero((reach[:-n] >= 0) & (reach[n:] < 0)) + n if n <= room else []
            new = [w for w in new if _fits(reach, lengths, have, w - n, k)]
            if not len(new):
                break
            reach[new] = k
        if reach[room] >= 0:
            break
    w = int(np.flatnonzero(reach >= 0).max())
    out: dict[int, int] = {}
    while w:
        n = int(lengths[reach[w]])
        out[n] = out.get(n, 0) + 1
        w -= n
    return out


def _fits(reach, lengths, have, w: int, k: int) -> bool:
    """Whether the chain that reaches w leaves a copy of length k over."""
    used = 0
    while w > 0 and reach[w] == k:
        used, w = used + 1, w - int(lengths[k])
    return used < have[k]


def places(configs: list[tuple[dict[int, int], int]]) -> dict[int, list[tuple[int, int, int, int]]]:
    """By length, in order of rank: (first rank, first sequence, copies in a sequence, offset of the first copy)."""
    out: dict[int, list] = {}
    ranks: dict[int, int] = {}
    seq = 0
    for made, times in configs:
        offset = 0
        for n, c in sorted(made.items(), reverse=True):
            out.setdefault(n, []).append((ranks.get(n, 0), seq, c, offset))
            ranks[n] = ranks.get(n, 0) + times * c
            offset += n * c
        seq += times
    return out


def pack(rows: DataFrame, capacity: int = 1024, per_bucket: int = 200_000) -> DataFrame:
    """Adds sequence_id and offset to pieces (doc_id, piece, length, ...); `rows` must be stored, since it's read twice.

    Full pieces need no company: each gets a negative number of its own where it stands. Others are ranked within their length
    in buckets of about `per_bucket` rows by a hash of the id. An empty table gives an empty result.
    """
    spark = rows.sparkSession
    histogram = {r["length"]: r["n"] for r in rows.groupBy("length").agg(F.count("*").alias("n")).collect()}  # <= capacity rows
    full = rows.where(F.col("length") == capacity).select(*rows.columns, (F.lit(-1) - F.monotonically_increasing_id()).alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    histogram.pop(capacity, 0)
    at = places(plan(histogram, capacity))
    sent = spark.sparkContext.broadcast({n: tuple(np.array(c, dtype=np.int64) for c in zip(*v, strict=True)) for n, v in at.items()})
    buckets = max(1, -(-sum(histogram.values()) // per_bucket))
    spread = rows.where(F.col("length") < capacity).withColumn("bucket", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(buckets)))
    before = (
        spread.groupBy("length", "bucket").agg(F.count("*").alias("n"))
        .select("length", "bucket", F.coalesce(F.sum("n").over(Window.partitionBy("length").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    )
    ranked = spread.withColumn("nth", F.row_number().over(Window.partitionBy("length", "bucket").orderBy("doc_id", "piece")) - 1).join(before, ["length", "bucket"])

    names = [c for c in rows.columns]
    kept = ranked.select(*names, (F.col("before") + F.col("nth")).cast("long").alias("rank_in_length"))

    def locate(batches):
        for b in batches:
            length, rank = b.column(names.index("length")).to_numpy(), b.column(len(names)).to_numpy()
            seq, offset = np.zeros(len(rank), np.int64), np.zeros(len(rank), np.int64)
            for n in np.unique(length):
                m = length == n
                first, base, copies, begin = sent.value[int(n)]
                k = np.searchsorted(first, rank[m], side="right") - 1
                q = rank[m] - first[k]
                seq[m], offset[m] = base[k] + q // copies[k], begin[k] + (q % copies[k]) * n
            yield pa.RecordBatch.from_arrays([*b.columns[: len(names)], pa.array(seq), pa.array(offset)], names=[*names, "sequence_id", "offset"])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema) + ", sequence_id long, offset long"
    return kept.mapInArrow(locate, schema).union(full)


def pack_documents(docs: DataFrame, capacity: int = 1024, end_id: int = 2, ranks_path: str | None = None) -> DataFrame:
    """Cuts and packs whole documents. The pieces are stored first: encoding, the dear part, is done once."""
    return pack(materialize(pieces(docs, capacity, end_id, ranks_path)), capacity)
