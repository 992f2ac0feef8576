"""Small helpers shared by the training-data operators."""

from __future__ import annotations

import re
import sys
import tempfile
import types
import uuid
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII blanks: space, tab, line feed, vertical tab, form feed, carriage return.
BLANKS = " \t\n\x0b\x0c\r"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def doc_texts(docs: DataFrame) -> DataFrame:
    """(doc_id, text) only, so that no extra column can clash; text as UTF-8 bytes, null kept."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").cast("binary").alias("text"))


def utf8(text: bytes | None) -> str:
    """A text as read from UTF-8; null is empty, and bytes that are no UTF-8 become U+FFFD."""
    return (text or b"").decode("utf-8", "replace")


def held_out(doc_id: Column) -> Column:
    """True where crc32 of the id's decimal digits leaves 1 modulo 3; a null id is never held out."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def shared_dir(spark: SparkSession) -> str:
    """The folder in spark.checkpoint.dir, which driver and executors share. Where none is set, a temporary one stands in on
    a single machine; a cluster has no such folder, and is refused."""
    sc = spark.sparkContext
    where = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if not where:
        if not re.match(r"local(\[|$)", sc.master):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="gridtop-"))
        where = sc.getCheckpointDir()
    return where.rstrip("/")


def until_exit(spark: SparkSession, path: str) -> None:
    """Has a stored path deleted when the driver ends."""
    jvm, jsc = spark.sparkContext._jvm, spark.sparkContext._jsc
    at = jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(jsc.hadoopConfiguration()).deleteOnExit(at)


def materialize(df: DataFrame) -> DataFrame:
    """Writes df as Parquet to the shared folder and reads it back: lineage is cut and survives lost executors."""
    path = f"{shared_dir(df.sparkSession)}/gridtop-{uuid.uuid4().hex}"
    df.write.parquet(path)
    until_exit(df.sparkSession, path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def once(key: object, make: Callable[[], object]) -> object:
    """A value made once in each worker process, whichever tasks ask for it."""
    held = sys.modules.setdefault("_gridtop_worker", types.ModuleType("_gridtop_worker"))
    store = held.__dict__.setdefault("store", {})
    if key not in store:
        store[key] = make()
    return store[key]


def slices(batches: Iterable[pa.RecordBatch], step: int = 512) -> Iterator[list[list]]:
    """Columns as Python lists, at most `step` rows at a time, so that long texts never pile up."""
    for batch in batches:
        for at in range(0, batch.num_rows, step):
            part = batch.slice(at, step)
            yield [c.to_pylist() for c in part.columns]


def batch_of(schema: pa.Schema, columns: list) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(columns, schema, strict=True)], schema=schema)


def sample_by_hash(df: DataFrame, key: str, most: int) -> DataFrame:
    """At most `most` rows, those with the smallest hashes of a key. Rows whose hash is far too large go before the sort,
    so that tasks together pass on about half as many again, however many tasks there are."""
    n = df.count()
    h = F.pmod(F.xxhash64(key), F.lit(1 << 30))
    return df.where(h < int(min(1.0, 1.5 * most / max(n, 1) + 1e-7) * (1 << 30))).orderBy(h, key).limit(most)


def largest(df: DataFrame, value: str, k: int, digits: int = 14) -> float:
    """The k-th largest value of a stored frame, by counting: 2**digits counts a pass reach the driver, never the rows."""
    lo, hi = df.agg(F.min(value), F.max(value)).first()
    while lo is not None and lo < hi:
        width = (hi - lo) / (1 << digits)
        if width <= 0 or lo + width <= lo:
            break
        slot = F.least(F.floor((F.col(value) - lo) / width), F.lit((1 << digits) - 1))
        rows = df.where((F.col(value) >= lo) & (F.col(value) <= hi)).groupBy(slot.alias("s")).agg(F.count("*").alias("n"), F.min(value).alias("lo"), F.max(value).alias("hi")).collect()
        for r in sorted(rows, key=lambda r: -r["s"]):
            if r["n"] >= k:
                if (r["lo"], r["hi"]) == (lo, hi):
                    return lo
                lo, hi = r["lo"], r["hi"]
                break
            k -= r["n"]
        else:
            return lo
    return lo if lo is not None else 0.0


#: Bits of a filter: 8 MB, whatever the data. What it lets through wrongly is removed by a join later on.
FILTER_BITS = 1 << 26


def hash_filter(hashes: DataFrame) -> np.ndarray:
    """A bitmap of 64-bit hashes (the only column), put together from at most 2049 bitmaps of 4 KB."""
    at = F.pmod(F.col(hashes.columns[0]), F.lit(FILTER_BITS))
    rows = hashes.select(at.alias("at")).groupBy(F.bitmap_bucket_number("at").alias("b")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("at")).alias("m")).collect()
    out = np.zeros(FILTER_BITS // 8 + 2 * 4096, np.uint8)
    for r in rows:
        out[r["b"] * 4096 : (r["b"] + 1) * 4096] = np.frombuffer(r["m"], np.uint8)
    return out


def in_filter(bits: np.ndarray, h: int) -> bool:
    """Whether a hash may be among them. Spark numbers buckets from 1, and position 0 stands alone in bucket 0."""
    at = h % FILTER_BITS  # a power of two, so the sign doesn't matter
    bucket, pos = (1 + (at - 1) // 32768, (at - 1) % 32768) if at > 0 else (0, 0)
    return bool(bits[bucket * 4096 + pos // 8] >> (pos % 8) & 1)


def filter_places(hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The byte and the bit of each hash, a signed 64-bit number, in a filter."""
    at = hashes & (FILTER_BITS - 1)
    bucket, pos = np.where(at > 0, 1 + (at - 1) // 32768, 0), np.where(at > 0, (at - 1) % 32768, 0)
    return bucket * 4096 + pos // 8, (pos % 8).astype(np.uint8)


def filter_of(hashes: np.ndarray) -> np.ndarray:
    """`hash_filter` of hashes that the driver holds."""
    out = np.zeros(FILTER_BITS // 8 + 2 * 4096, np.uint8)
    byte, bit = filter_places(hashes)
    np.bitwise_or.at(out, byte, np.uint8(1) << bit)
    return out


def which_in_filter(bits: np.ndarray, hashes: np.ndarray) -> np.ndarray:
    """`in_filter` for many hashes."""
    byte, bit = filter_places(hashes)
    return (bits[byte] >> bit & 1).astype(bool)


class Lookup(dict):
    """A dict that fills itself: `make(key)` gives a missing value. It empties itself beyond `most` keys."""

    def __init__(self, make: Callable, most: int = 400_000):
        super().__init__()
        self.make, self.most = make, most

    def __missing__(self, key):
        value = self.make(key)
        if len(self) >= self.most:
            self.clear()
        self[key] = value
        return value
