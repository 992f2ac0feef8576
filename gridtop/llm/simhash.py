"""SimHash near-duplicate groups through BK-trees (operator 2).

A fingerprint has 64 bits. Codes at distance 2 or less agree in at least two of their four 16-bit blocks, so every pair
of blocks (six in all) makes a shard key under which such codes surely meet: the trees are sharded by content and need
no broadcast. In each shard a BK-tree, children keyed by their distance to the parent, is searched for codes within the
radius, following only edges that can lead there. A shard that many codes share is split again by pairs of 8-bit parts
of the other 32 bits; then 48 bits agree and a shard holds at most 65,536 codes.
Equal fingerprints count once, and each shard returns a spanning forest of links, never all pairs.
"""

from __future__ import annotations

from itertools import combinations, repeat

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import batch_of, doc_texts, hash_filter, in_filter, materialize, slices
from .components import components

PAIRS = list(combinations(range(4), 2))


def shingle_hashes(text: bytes | None, words: int) -> np.ndarray:
    """XXH64 (seed 42) of each run of `words` words, repeats included; of all words if there are fewer; none if none."""
    import xxhash

    w = (text or b"").lower().split()
    if not w:
        return np.zeros(0, np.uint64)
    if len(w) <= words:
        return np.array([xxhash.xxh64_intdigest(b" ".join(w), 42)], np.uint64)
    rows = map(b" ".join, zip(*(w[i:] for i in range(words)), strict=False))
    return np.fromiter(map(xxhash.xxh64_intdigest, rows, repeat(42)), np.uint64, len(w) - words + 1)


def fingerprint(h: np.ndarray, step: int = 1 << 16) -> int:
    """A bit is 1 if set in over half of the hashes; no hashes: 0."""
    ones = np.zeros(64, np.int64)
    for at in range(0, len(h), step):
        ones += np.unpackbits(h[at : at + step].astype(">u8").view(np.uint8)).reshape(-1, 64).sum(0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > len(h)).tobytes(), "big")


def fingerprints(docs: DataFrame, words: int = 3) -> DataFrame:
    """(doc_id, code long): the fingerprint of every whole text, its bits read as a signed number. Null text: 0."""
    schema = pa.schema([("doc_id", pa.int64()), ("code", pa.int64())])

    def run(batches):
        for ids, texts in slices(batches):
            codes = np.array([fingerprint(shingle_hashes(t, words)) for t in texts], np.uint64).view(np.int64)
            yield batch_of(schema, [ids, codes])

    return doc_texts(docs).mapInArrow(run, "doc_id long, code long")


class BKTree:
    """Codes by Hamming distance. A node is [code, {distance: node}]."""

    def __init__(self):
        self.root: list | None = None

    def add(self, code: int) -> None:
        if self.root is None:
            self.root = [code, {}]
            return
        node = self.root
        while d := (node[0] ^ code).bit_count():
            if d not in node[1]:
                node[1][d] = [code, {}]
                return
            node = node[1][d]

    def within(self, code: int, radius: int):
        """Codes at most `radius` away; only edges whose distance differs by no more from the code's own are followed."""
        todo = [self.root] if self.root else []
        while todo:
            at, edges = todo.pop()
            d = (at ^ code).bit_count()
            if d <= radius:
                yield at
            if len(edges) <= 2 * radius + 1:
                todo += [n for e, n in edges.items() if d - radius <= e <= d + radius]
            else:
                todo += [edges[e] for e in range(d - radius, d + radius + 1) if e in edges]


class Forest:
    """Union-find over a shard's members; the smallest member is the root."""

    def __init__(self):
        self.up: dict = {}

    def root(self, x):
        while self.up.setdefault(x, x) != x:
            self.up[x] = self.up[self.up[x]]
            x = self.up[x]
        return x

    def join(self, x, y) -> bool:
        a, b = self.root(x), self.root(y)
        if a != b:
            self.up[max(a, b)] = min(a, b)
        return a != b


def shard_links(codes: list[int], radius: int) -> list[tuple[int, int]]:
    """A spanning forest of the links among a shard's distinct codes."""
    tree, forest, out = BKTree(), Forest(), []
    for c in sorted(codes):
        out += [(c, near) for near in tree.within(c & 0xFFFFFFFFFFFFFFFF, radius) if forest.join(c & 0xFFFFFFFFFFFFFFFF, near)]
        tree.add(c & 0xFFFFFFFFFFFFFFFF)
    signed = lambda x: x - (1 << 64) if x >> 63 else x
    return [(signed(a & 0xFFFFFFFFFFFFFFFF), signed(b)) for a, b in out]


def _bits(col, low: int, width: int):
    return F.shiftrightunsigned(col, low).bitwiseAND(F.lit((1 << width) - 1).cast("long"))


def shard_keys(codes: DataFrame) -> DataFrame:
    """(code, k, key): six rows for each code, one for each pair of its 16-bit blocks."""
    c = F.col("code")
    keys = [F.struct(F.lit(i).alias("k"), F.shiftleft(_bits(c, 16 * a, 16), 16).bitwiseOR(_bits(c, 16 * b, 16)).alias("key")) for i, (a, b) in enumerate(PAIRS)]
    return codes.select("code", F.explode(F.array(*keys)).alias("s")).select("code", "s.k", "s.key")


def refine(keyed: DataFrame) -> DataFrame:
    """Six keys in place of each key: two of four 8-bit parts of the bits it doesn't cover, which must agree as well."""
    c = F.col("code")
    rows = []
    for i, pair in enumerate(PAIRS):
        parts = [16 * b + 8 * h for b in range(4) if b not in pair for h in range(2)]
        rows.append(F.array(*(F.struct(F.lit(10 + 6 * i + j).alias("k"), F.shiftleft(F.col("key"), 16).bitwiseOR(F.shiftleft(_bits(c, parts[a], 8), 8).bitwiseOR(_bits(c, parts[b], 8))).alias("key")) for j, (a, b) in enumerate(PAIRS))))
    chosen = F.element_at(F.array(*rows), F.col("k") + 1)
    return keyed.select("code", F.explode(chosen).alias("s")).select("code", "s.k", "s.key")


def code_links(codes: DataFrame, radius: int = 2, hot: int = 2000) -> DataFrame:
    """(a, b): links that join all distinct codes within `radius` (2 at most) of each other, directly or in steps.

    Shards of one code are dropped before any Python runs; those of over `hot` codes are split again, to at most the
    65,536 codes that agree in 48 bits.
    """
    if radius > 2:
        raise ValueError("pairs of blocks find distances of 2 at most")
    keyed = shard_keys(codes.select("code").distinct())
    sizes = keyed.groupBy("k", "key").agg(F.count("*").alias("n")).where("n > 1")
    met = materialize(keyed.join(sizes, ["k", "key"]))
    shards = met.where(F.col("n") <= hot).select("code", "k", "key").union(refine(met.where(F.col("n") > hot)))
    lists = shards.groupBy("k", "key").agg(F.collect_list("code").alias("codes")).where(F.size("codes") > 1).select("codes")
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])

    def run(batches):
        for (rows,) in slices(batches):
            found = [e for codes in rows for e in shard_links(codes, radius)]
            yield batch_of(schema, [[a for a, _ in found], [b for _, b in found]])

    return lists.mapInArrow(run, "a long, b long")


def near_duplicate_groups(docs: DataFrame, words: int = 3, radius: int = 2, hot: int = 2000) -> DataFrame:
    """(doc_id, fingerprint, component_id) for every row of docs.

    component_id is the smallest doc_id reachable by links between fingerprints at `radius` or fewer differing bits.
    Empty and null texts have fingerprint zero and link like others; rows with a null id get a component too. Copies
    meet through their common fingerprint and are never expanded into pairs.
    """
    own = materialize(fingerprints(docs, words))
    firsts = own.groupBy("code").agg(F.min("doc_id").alias("first"))  # partial first: a hot code sends one row per task
    roots = components(code_links(firsts, radius, hot)).select(F.col("node").alias("code"), "root")
    classes = firsts.join(roots, "code", "left").select("code", "first", F.coalesce("root", "code").alias("root"))
    ids = classes.groupBy("root").agg(F.min("first").alias("component_id"))
    named = classes.join(ids, "root").select("code", "component_id")
    return own.join(named, "code").select("doc_id", F.lower(F.lpad(F.hex("code"), 16, "0")).alias("fingerprint"), "component_id")


# --- groups of documents whose shingle sets are alike, for the pipeline ------------------------------------------------


def sketch(text: bytes | None, words: int, bands: int) -> tuple[int, bytes, list[int]]:
    """(fingerprint of the distinct shingle hashes, these sorted, shard keys): a key mixes two minima of rehashed shingles.

    Repeats don't count, as they don't in `alike`: a passage that stands there often must not rule the fingerprint."""
    s = np.unique(shingle_hashes(text, words))
    if not len(s):
        return 0, b"", [0]
    odd = np.random.default_rng(7).integers(1, 1 << 62, 2 * bands, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
    low = np.array([((s ^ (s >> np.uint64(29))) * m).min() for m in odd])
    return fingerprint(s), s.tobytes(), [int(x) for x in ((low[::2] * np.uint64(0x9E3779B97F4A7C15)) ^ (low[1::2] + np.arange(bands, dtype=np.uint64))).view(np.int64)]


def alike(a: np.ndarray, b: np.ndarray, similarity: float) -> bool:
    if min(len(a), len(b)) < similarity * max(len(a), len(b)):
        return False
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both >= similarity * (len(a) + len(b) - both)


def far_links(data: list[np.ndarray], group: np.ndarray, similarity: float) -> list[tuple[int, int]]:
    """Links between alike sets of different groups, whatever their fingerprints, as few as join the groups; exact.

    Common hashes are counted for a set against all others at once, over hashes that several groups hold.
    """
    group, out = group.copy(), []
    total = np.array([len(x) for x in data])
    if not total.sum() or (group == group[0]).all():
        return out
    holder = np.repeat(np.arange(len(data)), total)
    _, h = np.unique(np.concatenate(data), return_inverse=True)
    low, high = np.full(h.max() + 1, len(data)), np.full(h.max() + 1, -1)
    np.minimum.at(low, h, group[holder])
    np.maximum.at(high, h, group[holder])
    several = (low < high)[h]
    hash_of, holder = h[several], holder[several]  # by holder
    order = np.argsort(hash_of, kind="stable")
    holders, begin = holder[order], np.searchsorted(hash_of[order], np.arange(len(low) + 1))
    own = np.searchsorted(holder, np.arange(len(data) + 1))
    for i in range(len(data)):
        if (group == group[i]).all():
            break
        mine = hash_of[own[i] : own[i + 1]]
        both = np.zeros(len(data), np.int64)
        for at in range(0, len(mine), 512):
            both += np.bincount(np.concatenate([holders[begin[x] : begin[x + 1]] for x in mine[at : at + 512].tolist()]), minlength=len(data))
        # hashes of one group only can't be common to members of two, so counts between groups are whole
        for j in np.flatnonzero((group != group[i]) & (both > 0) & (both >= similarity * (total + total[i] - both))).tolist():
            if group[i] != group[j]:
                out.append((i, j))
                group[group == group[j]] = group[i]
    return out


def similar_groups(docs: DataFrame, words: int = 5, similarity: float = 0.8, bands: int = 10, spread: int = 24, hot: int = 2000) -> DataFrame:
    """(doc_id, component_id): groups linked by a Jaccard similarity of `similarity` or more over `words`-word shingles.

    Exact copies collapse first (equal shingle sets). Distinct sets meet in shards by pairs of minima (at 0.8, ten pairs
    miss one link in 27,000); in a shard, a BK-tree of fingerprints proposes codes within `spread` bits, nearest first,
    and each proposal is checked on the whole sets; members of one group already are not compared again. What is left in
    different groups is then compared whole, so that `spread` sets the order of work and loses no link. Texts without
    words form one group. The sets themselves are made in a second pass, only for members of shards of two or more, so
    that no text and few sets are shuffled. A shard of over `hot` members is dealt to blocks, and each two blocks meet in
    a task of their own: nothing is left out, and no task holds more than twice `hot`.
    """
    first_schema = pa.schema([("doc_id", pa.int64()), ("code", pa.int64()), ("content", pa.binary()), ("keys", pa.list_(pa.int64()))])

    def run(batches):
        import hashlib

        for ids, texts in slices(batches, 128):
            rows = [sketch(t, words, bands) for t in texts]
            yield batch_of(first_schema, [ids, np.array([r[0] for r in rows], np.uint64).view(np.int64), [hashlib.md5(r[1]).digest() for r in rows], [r[2] for r in rows]])

    own = materialize(doc_texts(docs).mapInArrow(run, "doc_id long, code long, content binary, keys array<long>"))
    firsts = own.groupBy("content").agg(F.min("doc_id").alias("first"))
    keyed = own.select("doc_id", "content", "code", F.posexplode("keys").alias("band", "key")).join(firsts, "content").where("doc_id = first")
    keyed = materialize(keyed.select("first", "code", "band", "key").dropDuplicates(["first", "band"]))
    sizes = keyed.groupBy("band", "key").agg(F.count("*").alias("n")).where("n > 1")
    met = keyed.join(sizes, ["band", "key"])
    # a member of several shards with the same company needs to be looked at only once: shards with equal member sums are equal
    meet = met.groupBy("band", "key").agg(F.sum(F.xxhash64("first").cast("decimal(38,0)")).alias("who"), F.count("*").alias("n"))
    shards = meet.groupBy("who", "n").agg(F.min(F.struct("band", "key")).alias("s")).select("s.band", "s.key")
    blocks = F.ceil(F.col("n") / hot).cast("int")
    dealt = met.join(shards, ["band", "key"]).withColumn("own", F.pmod(F.xxhash64("first"), blocks).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), blocks - 1)))
    members = materialize(dealt.select("band", "key", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "first", "code"))
    bits = docs.sparkSession.sparkContext.broadcast(hash_filter(members.select(F.xxhash64("first"))))
    set_schema = pa.schema([("first", pa.int64()), ("hashes", pa.binary())])

    def sets(batches):
        import xxhash

        for ids, texts in slices(batches, 128):
            some = [(d, t) for d, t in zip(ids, texts, strict=True) if d is not None and in_filter(bits.value, xxhash.xxh64_intdigest(d.to_bytes(8, "little", signed=True), 42))]
            yield batch_of(set_schema, [[d for d, _ in some], [np.unique(shingle_hashes(t, words)).tobytes() for _, t in some]])

    shingled = doc_texts(docs).mapInArrow(sets, "first long, hashes binary").dropDuplicates(["first"])
    rows = members.join(shingled, "first")

    def link(pdf: pd.DataFrame) -> pd.DataFrame:
        tree, forest, out = BKTree(), Forest(), []
        holders: dict[int, list[int]] = {}
        data = [np.frombuffer(x, np.uint64) for x in pdf["hashes"]]
        ids = pdf["first"].tolist()
        for i, c in enumerate(int(x) & 0xFFFFFFFFFFFFFFFF for x in pdf["code"]):
            for near in sorted(tree.within(c, spread), key=lambda x: (x ^ c).bit_count()):
                for j in holders[near]:
                    if forest.root(i) != forest.root(j) and alike(data[i], data[j], similarity):
                        forest.join(i, j)
                        out.append((ids[i], ids[j]))
            tree.add(c)
            holders.setdefault(c, []).append(i)
        far = far_links(data, np.array([forest.root(i) for i in range(len(ids))]), similarity)
        out += [(ids[i], ids[j]) for i, j in far]
        return pd.DataFrame(out, columns=["a", "b"], dtype="int64")

    edges = rows.groupBy("band", "key", "i", "j").applyInPandas(link, "a long, b long")
    roots = components(edges).select(F.col("node").alias("first"), "root")
    named = firsts.join(roots, "first", "left").select("content", F.coalesce("root", "first").alias("component_id"))
    return own.select("doc_id", "content").join(named, "content").select("doc_id", "component_id")
