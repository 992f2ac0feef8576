"""Exact BM25 top-k by block-max WAND over a sharded inverted index (operator 3).

Document frequencies, document count and mean length are global, so shards score alike and their winners merge exactly.
In a shard all lists are cut at the same rows into blocks, and each list keeps its largest score in each block. The sum of
these over a query's terms bounds a block; the cursors of all lists jump together from one block that can reach the k-th
score (the pivot) to the next such block. A first pass over one document in eight gives every query a k-th score that the
second pass, over the others, starts from: so it skips blocks from its first row on, and returns few rows for a query however
many shards there are.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import batch_of, doc_texts, filter_of, hash_filter, materialize, slices, which_in_filter
from .licenses import WORD_BYTES



#: Reading a listed posting takes as long as so many cells of a matrix product; columns of a group at most; the error allowed
#: for sums in single precision (of COLUMNS positive numbers and a list's sum: under 1e-4 of the sum).
LIST_COST, COLUMNS, SLACK = 256, 1024, 2e-4


def terms(text: bytes | None) -> list[bytes]:
    return (text or b"").lower().translate(WORD_BYTES).split()


def pieces(batches, rows: int = 512, octets: int = 4 << 20) -> Iterator[tuple[pa.Array, np.ndarray, np.ndarray, pa.Array]]:
    """(doc ids, document of each word, code of each word, words by code) of some documents at a time.

    Words are those of `terms`, found for many texts at once; documents are numbered from 0 within a piece, which has at most
    `rows` of them and `octets` of text, or a single text.
    """
    for batch in batches:
        texts = pc.fill_null(batch.column(1).cast(pa.binary()), b"")
        ends = np.cumsum(pc.binary_length(texts).to_numpy(zero_copy_only=False), dtype=np.int64)
        low = 0
        while low < len(texts):
            before = ends[low - 1] if low else 0
            high = min(low + rows, max(low + 1, int(np.searchsorted(ends, before + octets, "right"))))
            _, offsets, data = texts.slice(low, high - low).buffers()
            offsets = np.frombuffer(offsets, np.int32)[texts.offset + low : texts.offset + high + 1]
            plain = bytes(memoryview(data)[offsets[0] : offsets[-1]]) if data is not None else b""
            plain = plain.lower().translate(WORD_BYTES)
            lists = pc.ascii_split_whitespace(pa.Array.from_buffers(pa.string(), high - low, [None, pa.py_buffer(offsets - offsets[0]), pa.py_buffer(plain)]))
            words = lists.flatten()
            real = pc.binary_length(words).to_numpy(zero_copy_only=False) > 0
            of = np.repeat(np.arange(high - low), lists.value_lengths().to_numpy(zero_copy_only=False))[real]
            coded = words.filter(pa.array(real)).dictionary_encode()
            yield batch.column(0).slice(low, high - low), of, coded.indices.to_numpy(zero_copy_only=False).astype(np.int64), coded.dictionary
            low = high


def octets_of(words: pa.Array) -> list[bytes]:
    """The bytes of each of some strings, none null; cut from one buffer, several times faster than to_pylist()."""
    _, offsets, data = words.buffers()
    at = np.frombuffer(offsets, np.int32)[words.offset : words.offset + len(words) + 1].tolist() if len(words) else [0]
    plain = data.to_pybytes() if data is not None else b""
    return [plain[x:y] for x, y in zip(at, at[1:], strict=False)]


def word_hashes(words: pa.Array) -> np.ndarray:
    """A hash of each of some words, none null, by its length, first and last eight bytes: enough for a filter, and quick."""
    _, offsets, data = words.buffers()
    if not len(words):
        return np.zeros(0, np.int64)
    at = np.frombuffer(offsets, np.int32)[words.offset : words.offset + len(words) + 1].astype(np.int64)
    plain = bytes(8) + (data.to_pybytes() if data is not None else b"") + bytes(8)
    eight = np.ndarray(len(plain) - 7, "<u8", plain, strides=(1,))
    size = np.diff(at)
    spare = (8 * (8 - np.minimum(size, 8))).astype(np.uint64)
    keep = np.where(size > 0, np.uint64(2**64 - 1) >> np.minimum(spare, 63), np.uint64(0))
    h = (eight[at[:-1] + 8] & keep) * np.uint64(0x9E3779B97F4A7C15)
    h = (h ^ (h >> np.uint64(29)) ^ (eight[at[1:]] >> np.minimum(spare, 63))) * np.uint64(0xBF58476D1CE4E5B9) + size.astype(np.uint64)
    h = (h ^ (h >> np.uint64(32))) * np.uint64(0x94D049BB133111EB)
    return (h ^ (h >> np.uint64(31))).view(np.int64)


def vocabulary_filter(words: DataFrame) -> np.ndarray:
    schema = pa.schema([("h", pa.int64())])

    def run(batches):
        for b in batches:
            yield batch_of(schema, [word_hashes(b.column(0).cast(pa.binary()))])

    return hash_filter(words.select("term").mapInArrow(run, "h long"))


def might_hold(bits: np.ndarray, words: pa.Array) -> np.ndarray:
    """Numbers of the words that the filter lets through."""
    return np.flatnonzero(which_in_filter(bits, word_hashes(words)))


def document_frequencies(docs: DataFrame, bits, every: int = 2048) -> DataFrame:
    """(term, df, len): documents that hold each term of the filter; the empty term counts documents and their words.

    Counts leave Python after each `every` documents or less, so their rows follow the documents, and Spark adds them up in the task.
    """
    schema = pa.schema([("term", pa.binary()), ("df", pa.int64()), ("len", pa.int64())])

    def run(batches):
        for keys, of, code, words in pieces(batches, every, 8 << 20):
            some = might_hold(bits.value, words)
            number = np.full(len(words), -1)
            number[some] = np.arange(len(some))
            held = number[code]
            pair = np.sort(of[held >= 0] * len(some) + held[held >= 0])
            df = np.bincount(pair[np.append(True, pair[1:] != pair[:-1])[: len(pair)]] % max(len(some), 1), minlength=len(some))
            yield batch_of(schema, [words.take(pa.array(some)).cast(pa.binary()), df, np.zeros(len(some), np.int64)])
            yield batch_of(schema, [[b""], [len(keys)], [len(code)]])

    return doc_texts(docs).mapInArrow(run, "term binary, df long, len long").groupBy("term").agg(F.sum("df").alias("df"), F.sum("len").alias("len"))


def query_terms(queries: DataFrame) -> DataFrame:
    """(query_id, term): each query's distinct terms, over whole texts."""
    schema = pa.schema([("query_id", pa.int64()), ("term", pa.binary())])

    def run(batches):
        for ids, texts in slices(batches):
            rows = [(q, w) for q, t in zip(ids, texts, strict=True) for w in set(terms(t))]
            yield batch_of(schema, [[q for q, _ in rows], [w for _, w in rows]])

    return doc_texts(queries).mapInArrow(run, "query_id long, term binary")


class Shard:
    """Inverted lists of one shard, over rows in order of their leading term and word count, so that neighbours are alike.

    Rows stand in blocks of `block`, and 32 blocks make a group. Terms that a group's rows and the queries often share are
    columns of a matrix of the group, with the largest score of each column in each block; in other groups and for all other
    terms postings stand in lists by term. Scores are already weighted, as a term's weight is the same for every query.
    `asked` has the number of queries with each term, which is how often its postings would be read; it decides what is cheaper
    as a column. Each posting is in a column or a list, and by row besides, for exact scores.
    """

    def __init__(self, ids: np.ndarray, lengths: np.ndarray, lead: np.ndarray, term: np.ndarray, row: np.ndarray, tf: np.ndarray, weights: np.ndarray, mean_len: float, k1: float, b: float, block: int = 32, asked: np.ndarray | None = None, queries: int = 1):
        order = np.lexsort((ids, lengths, lead))
        place = np.empty_like(order)
        place[order] = np.arange(len(order))
        self.docs, lengths, row = ids[order], lengths[order], place[row]
        order = np.argsort(row * len(weights) + term)
        term, row, tf = term[order], row[order], tf[order].astype(float)
        self.score = weights[term] * (tf * (k1 + 1) / (tf + k1 * (1 - b + b * lengths[row] / mean_len)))
        self.term, self.row_begin = term, np.searchsorted(row, np.arange(len(ids) + 1))
        self.block, self.blocks, self.vocabulary = block, -(-len(ids) // block), len(weights)
        self.groups, listed = [], np.ones(len(term), bool)
        for low in range(0, len(ids), 32 * block):
            high = min(len(ids), low + 32 * block)
            here = slice(self.row_begin[low], self.row_begin[high])
            gain = np.bincount(term[here], minlength=len(weights)) * (1 if asked is None else asked)
            often = np.flatnonzero(gain * LIST_COST > (high - low) * queries)
            if len(often) > COLUMNS:
                often = np.sort(often[np.argpartition(-gain[often], COLUMNS)[:COLUMNS]])
            column = np.full(len(weights), -1, np.int32)
            column[often] = np.arange(len(often))
            at = column[term[here]]
            inside = at >= 0
            listed[here] = ~inside
            matrix = np.zeros((-(-(high - low) // block) * block, len(often)), np.float32)
            matrix[row[here][inside] - low, at[inside]] = self.score[here][inside]
            self.groups.append((low, often, matrix, matrix.reshape(len(matrix) // block, block, len(often)).max(axis=1)))
        order = np.flatnonzero(listed)
        order = order[np.argsort(term[order], kind="stable")]
        self.at, self.listed = row[order], self.score[order]
        self.begin = np.append(0, np.cumsum(np.bincount(term[order], minlength=len(weights))))
        self.asked = np.zeros(len(weights), bool)

    def top(self, query: np.ndarray, k: int, skip: int | None, least: float = 0.0) -> tuple[np.ndarray, np.ndarray, int]:
        """(doc ids, scores, blocks opened) of the k best rows of at least `least`; ties to the smaller id; `skip` is left out."""
        found, opened = self.tops(np.array([0, len(query)]), query, k, [skip], np.array([least]))
        return (*found.get(0, (np.zeros(0, np.int64), np.zeros(0))), int(opened[0]))

    def tops(self, begin: np.ndarray, term: np.ndarray, k: int, skip: list, least: np.ndarray) -> tuple[dict[int, tuple[np.ndarray, np.ndarray]], np.ndarray]:
        """What `top` finds for each of some queries, if anything, and how many blocks each opened. Query i has the terms
        from begin[i] to begin[i + 1].

        Lists are added up first. In a block, their largest sum and the columns' largest scores bound what a row can reach:
        the cursors of all lists go from one block that can reach the k-th score (the pivot) to the next, and only there are
        columns multiplied. A query without a k-th score opens its most promising blocks first, which gives it one.
        Sums are in single precision; rows that come within its error of the k-th score are scored again in double.
        """
        n, rows = len(begin) - 1, self.blocks * self.block
        query = np.repeat(np.arange(n), np.diff(begin))
        total = self.sums(begin, term, query, n, rows)
        lists = total.reshape(n, self.blocks, self.block).max(axis=2)
        asks, bound = [], np.empty((n, self.blocks), np.float32)
        column = np.full(self.vocabulary, -1, np.int32)
        for low, often, _, most in self.groups:
            column[often] = np.arange(len(often))
            at = column[term]
            column[often] = -1
            ask = np.zeros((n, len(often)), np.float32)
            ask[query[at >= 0], at[at >= 0]] = 1
            asks.append(ask)
            bound[:, low // self.block : low // self.block + len(most)] = ask @ most.T
        bound = (bound + lists) * (1 + SLACK)
        reach = least.astype(float) * (1 - SLACK)
        opened = np.zeros((n, self.blocks), bool)
        new = np.flatnonzero(least <= 0)
        first = max(16, 2 * k)
        if len(new) and self.blocks > first:
            best = np.argpartition(-bound[new], first - 1, axis=1)[:, :first]
            now = np.zeros_like(opened)
            now[new[:, None], best] = bound[new[:, None], best] > 0
            self.open(now, asks, total)
            opened |= now
            for i in new:
                seen = np.flatnonzero(np.repeat(opened[i], self.block)[: len(self.docs)])
                ids, score = leaders(*self.but(skip[i], seen, total[i, seen]), k)
                reach[i] = score[-1] * (1 - SLACK) if len(ids) == k else 0.0
        now = (bound >= reach[:, None]) & (bound > 0) & ~opened
        self.open(now, asks, total)
        opened |= now
        out = {}
        for i in range(n):
            at = np.flatnonzero((total[i, : len(self.docs)] >= reach[i]) & (total[i, : len(self.docs)] > 0))
            if len(at) > 4 * k:
                ids, score = leaders(*self.but(skip[i], at, total[i, at]), k)
                if len(ids) == k:
                    at = at[total[i, at] >= score[-1] * (1 - 2 * SLACK)]
            if len(at):
                found = self.exact(term[begin[i] : begin[i + 1]], at)
                keep = (found >= least[i]) & (found > 0)
                ids, score = leaders(*self.but(skip[i], at[keep], found[keep]), k)
                if len(ids):
                    out[i] = ids, score
        return out, opened.sum(axis=1)

    def sums(self, begin: np.ndarray, term: np.ndarray, query: np.ndarray, n: int, rows: int) -> np.ndarray:
        """What each query's listed postings add up to in each row, some queries at a time."""
        total = np.empty((n, rows), np.float32)
        for low in range(0, n, 16):
            high = min(n, low + 16)
            here = slice(begin[low], begin[high])
            start, end = self.begin[term[here]], self.begin[term[here] + 1]
            some = np.flatnonzero(end > start)
            start, end = start[some], end[some]
            p = ranges(start, end)
            total[low:high] = np.bincount(self.at[p] + np.repeat((query[here][some] - low) * rows, end - start), self.listed[p], (high - low) * rows).reshape(-1, rows)
        return total

    def open(self, now: np.ndarray, asks: list[np.ndarray], total: np.ndarray) -> None:
        """Adds the columns' scores to the rows of the blocks that `now` marks for each query."""
        for (low, _, matrix, most), ask in zip(self.groups, asks, strict=True):
            for j in range(len(most)):
                who = np.flatnonzero(now[:, low // self.block + j])
                if len(who):
                    part = matrix[j * self.block : (j + 1) * self.block]
                    total[who, low + j * self.block : low + (j + 1) * self.block] += ask[who] @ part.T

    def exact(self, query: np.ndarray, rows: np.ndarray) -> np.ndarray:
        """Scores of some rows in double precision, terms added in their order."""
        self.asked[query] = True
        size = self.row_begin[rows + 1] - self.row_begin[rows]
        p = ranges(self.row_begin[rows], self.row_begin[rows + 1])
        p, of = p[self.asked[self.term[p]]], np.repeat(np.arange(len(rows)), size)[self.asked[self.term[p]]]
        self.asked[query] = False
        return np.bincount(of, self.score[p], len(rows))

    def but(self, skip: int | None, rows: np.ndarray, score: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids and scores of some rows, without the document `skip`."""
        ids = self.docs[rows]
        return (ids, score) if skip is None else (ids[ids != skip], score[ids != skip])


def ranges(begin: np.ndarray, end: np.ndarray) -> np.ndarray:
    """All numbers of some ranges, one range after another."""
    n = end - begin
    total = int(n.sum())
    return np.arange(total) + np.repeat(begin - np.cumsum(n) + n, n)


def leaders(ids: np.ndarray, score: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The k best, best first, ties to the smaller id; of rows with one id the best counts."""
    order = np.lexsort((ids, -score))
    _, first = np.unique(ids[order], return_index=True)
    order = order[np.sort(first)[:k]]
    return ids[order], score[order]


#: Postings of a shard, beyond which the next begins; it bounds a task's memory to some 150 MB whatever the texts.
POSTINGS = 2_000_000

#: Rows times queries whose sums a shard holds at once, 16 MB.
CELLS = 4_000_000


@dataclass
class Asked:
    """A pass's queries: distinct terms with weights, each query's terms by number, in order of the terms, and the score to reach."""

    terms: list[bytes]
    weights: np.ndarray
    queries: np.ndarray
    begin: np.ndarray
    term: np.ndarray
    least: np.ndarray


def asked_of(chosen: pa.Table) -> Asked:
    t = chosen.sort_by([("query_id", "ascending"), ("term", "ascending")])
    names = pc.unique(t["term"]).sort()
    term = pc.index_in(t["term"].combine_chunks(), names).to_numpy(zero_copy_only=False).astype(np.int64)
    weights = np.zeros(len(names))
    weights[term] = t["weight"].to_numpy()
    queries, begin = np.unique(t["query_id"].to_numpy(), return_index=True)
    return Asked(names.to_pylist(), weights, queries, np.append(begin, len(term)), term, np.zeros(len(queries)))


def shard_tops(docs: DataFrame, asked, bits, mean_len: float, k: int, k1: float, b: float, per_shard: int, exclude_self: bool) -> DataFrame:
    """(query_id, doc_id, score): the k best of each task's documents for each query, but none below the query's `least`.

    Shards are runs of at most `per_shard` documents of a task, or fewer if they hold over POSTINGS postings; their inverted
    lists are made and searched where the documents are read, so no posting is ever shuffled. The k-th score of a query goes
    on from one shard of a task to the next.
    """
    schema = pa.schema([("query_id", pa.int64()), ("doc_id", pa.int64()), ("score", pa.float64())])

    def run(batches):
        a: Asked = asked.value
        number = {t: i for i, t in enumerate(a.terms)}
        least, times = a.least.copy(), np.bincount(a.term, minlength=len(a.terms))
        best: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        ids, lengths, lead, term, tf = [], [], [], [], []

        def search_shard():
            if not ids:
                return
            row = np.repeat(np.arange(len(ids)), [len(x) for x in term])
            shard = Shard(np.array(ids), np.array(lengths), np.array(lead), np.concatenate(term), row, np.concatenate(tf), a.weights, mean_len, k1, b, asked=times, queries=len(a.queries))
            step = max(1, min(256, CELLS // (shard.blocks * shard.block)))
            for low in range(0, len(a.queries), step):
                high = min(len(a.queries), low + step)
                skip = a.queries[low:high].tolist() if exclude_self else [None] * (high - low)
                found, _ = shard.tops(a.begin[low : high + 1] - a.begin[low], a.term[a.begin[low] : a.begin[high]], k, skip, least[low:high])
                for i, (docs_, score) in found.items():
                    i += low
                    if i in best:
                        docs_, score = leaders(np.append(best[i][0], docs_), np.append(best[i][1], score), k)
                    best[i] = docs_, score
                    if len(docs_) == k:
                        least[i] = max(least[i], score[-1])
            for x in (ids, lengths, lead, term, tf):
                x.clear()

        held = 0
        for keys, of, code, words in pieces(batches):
            some = might_hold(bits.value, words)
            known = np.full(len(words), -1)
            known[some] = [number.get(w, -1) for w in octets_of(words.take(pa.array(some)))]
            known = known[code]
            key, counts = np.unique(of[known >= 0] * len(a.terms) + known[known >= 0], return_counts=True)
            at = np.searchsorted(key, np.arange(len(keys) + 1) * len(a.terms))
            size = np.bincount(of, minlength=len(keys)).tolist()
            for i, doc in enumerate(keys.to_pylist()):
                if doc is not None and at[i] < at[i + 1]:
                    names = key[at[i] : at[i + 1]] - i * len(a.terms)
                    term.append(names)
                    tf.append(counts[at[i] : at[i + 1]])
                    lead.append(names[tf[-1].argmax()])
                    held += len(names)
                    ids.append(doc)
                    lengths.append(size[i])
                    if len(ids) >= per_shard or held >= POSTINGS:
                        search_shard()
                        held = 0
        search_shard()
        for at in range(0, len(best), 4096):
            some = list(best)[at : at + 4096]
            sizes = [len(best[i][0]) for i in some]
            yield batch_of(schema, [np.repeat(a.queries[some], sizes), np.concatenate([best[i][0] for i in some]), np.concatenate([best[i][1] for i in some])])

    return doc_texts(docs).mapInArrow(run, "query_id long, doc_id long, score double")


def ranked(tops: DataFrame, k: int) -> DataFrame:
    """The k best of each query; of repeated rows of one doc_id the best counts."""
    best = tops.groupBy("query_id", "doc_id").agg(F.max("score").alias("score"))
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "doc_id")
    return best.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "doc_id", "score")


def search(docs: DataFrame, queries: DataFrame, k: int = 10, most_terms: int | None = None, k1: float = 1.2, b: float = 0.75, per_shard: int = 32_000, per_pass: int = 200_000, exclude_self: bool = True, terms_per_pass: int = 2_000_000, first: int = 8, among: bool = False) -> DataFrame:
    """(query_id, rank, doc_id, score): the k best documents for each query text, ties to the smaller id.

    A query is the whole text's distinct terms, or with `most_terms` the rarest of them (ties: the smaller term); every
    document is scored on all of them. Queries without terms and null ids return no rows, and so do documents that share
    no term. Of repeated rows of one doc_id the best counts. Queries are sent to the shards in passes of about `per_pass`
    queries or `terms_per_pass` terms of queries at most, which bounds the broadcast. Each pass first searches one document
    in `first`, by a hash of the id; the k-th scores found there bind what the others must reach, and are exact bounds, so
    nothing is lost. With `among`, all queries are rows of docs: then a term of one document is only in the query that has it,
    which is left out, so that it can't count and isn't looked up.
    """
    spark = docs.sparkSession
    texts = materialize(query_terms(queries).where("query_id IS NOT NULL").distinct())
    bits = spark.sparkContext.broadcast(vocabulary_filter(texts.select("term").distinct()))
    freq = materialize(document_frequencies(docs, bits))
    whole = freq.where(F.octet_length("term") == 0).first()
    n, mean_len = (whole["df"], max(whole["len"], 1) / max(whole["df"], 1)) if whole else (0, 1.0)
    idf = F.log(1 + (F.lit(float(n)) - F.col("df") + 0.5) / (F.col("df") + 0.5))
    chosen = texts.join(freq.where(F.octet_length("term") > 0), "term")
    own = among and exclude_self
    if most_terms is not None:
        rare = Window.partitionBy("query_id").orderBy("df", "term")
        chosen = chosen.withColumn("nth", F.row_number().over(rare)).where(F.col("nth") <= most_terms)
    chosen = materialize((chosen.where(F.col("df") > 1) if own else chosen).select("query_id", "term", idf.alias("weight")))
    passes = max(1, -(-queries.count() // per_pass), -(-chosen.count() // terms_per_pass))
    chosen = chosen.withColumn("pass", F.pmod(F.xxhash64("query_id"), F.lit(passes)))
    early = F.pmod(F.xxhash64(F.col("doc_id").cast("long"), F.lit(1)), F.lit(first)) == 0
    some = docs.select("doc_id", "text").where(early).repartition(max(1, -(-4 * n // (first * per_shard))))
    others = docs.select("doc_id", "text").where(~early)
    done = None
    for i in range(passes):
        asked = asked_of(chosen.where(F.col("pass") == i).select("query_id", "term", "weight").toArrow())
        sent = spark.sparkContext.broadcast(asked)
        bits = spark.sparkContext.broadcast(filter_of(word_hashes(pa.array(asked.terms, pa.binary()))))
        found = materialize(ranked(shard_tops(some, sent, bits, mean_len, k, k1, b, per_shard, exclude_self), k))
        known = found.where(F.col("rank") == k).select("query_id", "score").toArrow()
        asked.least[np.searchsorted(asked.queries, known["query_id"].to_numpy())] = known["score"].to_numpy()
        again = spark.sparkContext.broadcast(asked)
        part = shard_tops(others, again, bits, mean_len, k, k1, b, per_shard, exclude_self).union(found.select("query_id", "doc_id", "score"))
        done = part if done is None else done.union(part)
    return ranked(done, k)


def search_documents(docs: DataFrame, every: int = 100, k: int = 10) -> DataFrame:
    """Queries are the whole texts of the rows whose id is divisible by `every`, each by all its distinct terms."""
    return search(docs, docs.where(F.col("doc_id") % every == 0), k, among=True)
