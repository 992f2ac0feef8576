"""Language identification: known words first, else ever shorter character n-grams (operator 1)."""

from __future__ import annotations

import math
from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Lookup, batch_of, doc_texts, held_out, materialize, slices, utf8

# Bytes that part words: ASCII but for letters. Bytes of other letters stay.
LETTERS = bytes(c if 0x61 <= c <= 0x7A or c >= 0x80 else 0x20 for c in range(256))


def words_of(text: bytes | None) -> list[bytes]:
    """Lower-cased runs of letters, as UTF-8 (other symbols beyond ASCII count as letters here)."""
    return utf8(text).lower().encode().translate(LETTERS).split()


def grams(word: str, most: int) -> list[str]:
    """All n-grams of the word between blanks, but for those that are its first blank."""
    w = f" {word} "
    return [w[e - n : e] for n in range(1, most + 1) for e in range(max(2, n), len(w) + 1)]


@dataclass
class Model:
    langs: list[str]
    words: dict[bytes, int]  # rows in logs
    grams: dict[str, int]
    logs: np.ndarray
    most: int
    floor: float

    def word(self, word: bytes) -> np.ndarray:
        """Log frequency by language: the word's own, or the mean over its positions of the longest n-gram known there."""
        known = self.words.get(word)
        if known is not None:
            return self.logs[known]
        w, rows = f" {word.decode()} ", []
        for e in range(2, len(w) + 1):
            for n in range(min(self.most, e), 0, -1):
                at = self.grams.get(w[e - n : e])
                if at is not None:
                    rows.append(at)
                    break
        return self.logs[rows].mean(0) if rows else np.full(len(self.langs), self.floor)


def word_counts(docs: DataFrame, lang: Column, train: Column) -> DataFrame:
    """(lang, word, n) over all documents that may be learned from, whole texts; counted in the task before the shuffle."""
    rows = docs.where(train & lang.isNotNull() & F.col("text").isNotNull()).select(lang.cast("string").alias("lang"), F.col("text").cast("string").cast("binary").alias("text"))
    schema = pa.schema([("lang", pa.string()), ("word", pa.binary()), ("n", pa.int64())])

    def run(batches):
        seen: dict[str, Counter] = {}

        def out():
            for lang, c in seen.items():
                keys = list(c)
                for at in range(0, len(keys), 50_000):
                    part = keys[at : at + 50_000]
                    yield batch_of(schema, [[lang] * len(part), part, [c[k] for k in part]])
            seen.clear()

        for langs, texts in slices(batches):
            for name, t in zip(langs, texts, strict=True):
                seen.setdefault(name, Counter()).update(words_of(t))
            if sum(map(len, seen.values())) > 500_000:
                yield from out()
        yield from out()

    return rows.mapInArrow(run, "lang string, word binary, n long").groupBy("lang", "word").agg(F.sum("n").alias("n"))


def share(tokens: int, least: int = 30_000, steepness: float = 2.0) -> int:
    """Words, or n-grams, that a language keeps: `least` and `steepness` times the root of what was counted for it, so that
    it grows with the text as vocabularies do, and no language pushes out another."""
    return least + int(steepness * math.sqrt(tokens))


def commonest(counts: DataFrame, key: str, most: dict[str, int]) -> DataFrame:
    """(key, by): counts by language of every key that is among the `most` commonest of some language.

    Keys of about one count (a hundredth apart) come in or stay out together. A few thousand counts a language reach the
    driver. `counts` must be stored.
    """
    spark = counts.sparkSession
    size = F.floor(F.log("n") * 100).cast("int")
    ranks: dict[str, list] = {}
    for r in counts.groupBy("lang", size.alias("size")).agg(F.count("*").alias("n")).collect():
        ranks.setdefault(r["lang"], []).append((r["size"], r["n"]))
    least = []
    for lang, room in most.items():
        low = 1 << 30
        for at, n in sorted(ranks.get(lang, []), reverse=True):
            room -= n
            if room < 0:
                break
            low = at
        least.append((lang, low))
    kept = counts.withColumn("size", size).join(F.broadcast(spark.createDataFrame(least, "lang string, least int")), "lang").where("size >= least").select(key).distinct()
    return counts.where(F.col("lang").isin(list(most))).join(kept, key).groupBy(key).agg(F.collect_list(F.struct("lang", "n")).alias("by"))


def train(docs: DataFrame, trainable: Column, gram: int = 4, most_langs: int = 4096, least: int = 30_000) -> Model:
    """Counts cover all training documents; the model keeps `share` words and n-grams of each language.

    Labels beyond the `most_langs` commonest aren't learned. Null texts and languages teach nothing; without training text the
    model knows no language.
    """
    counts = materialize(word_counts(docs, F.col("lang"), trainable))
    total = {r["lang"]: (r["n"], r["v"]) for r in counts.groupBy("lang").agg(F.sum("n").alias("n"), F.count("*").alias("v")).orderBy(F.desc("n"), "lang").limit(most_langs).collect()}
    langs = sorted(total)
    if not langs:
        return Model([], {}, {}, np.zeros((0, 0)), gram, 0.0)
    room = {name: share(n, least) for name, (n, _) in total.items()}

    schema = pa.schema([("lang", pa.string()), ("g", pa.string()), ("n", pa.int64())])

    def cut(batches):
        for names, words, ns in slices(batches, 50_000):
            seen: dict[str, dict[str, int]] = {}
            for name, w, n in zip(names, words, ns, strict=True):
                c = seen.setdefault(name, {})
                for g in grams(w.decode(), gram):
                    c[g] = c.get(g, 0) + n
            for name, c in seen.items():
                yield batch_of(schema, [[name] * len(c), list(c), list(c.values())])

    by_gram = materialize(counts.select("lang", "word", "n").mapInArrow(cut, "lang string, g string, n long").groupBy("lang", "g").agg(F.sum("n").alias("n")))
    size = np.array([total[name][0] for name in langs], float)
    words, of_words = matrix_of(commonest(counts, "word", room), "word", langs)
    known, gram_counts = matrix_of(commonest(by_gram, "g", room), "g", langs)
    per = gram_counts[[len(g) == 1 for g in known]].sum(0)
    logs = np.vstack([np.log((gram_counts + 0.05) / (np.maximum(per, size) + 1)), np.log((of_words + 0.05) / (size + 1))])
    return Model(langs, {w: len(known) + i for i, w in enumerate(words)}, {g: i for i, g in enumerate(known)}, logs, gram, -math.log(max(size.max(), 2)))


def matrix_of(counts: DataFrame, key: str, langs: list[str]) -> tuple[list, np.ndarray]:
    """Keys, and a row of counts by language for each."""
    t = counts.toArrow()
    by = t["by"].combine_chunks()
    out = np.zeros((t.num_rows, len(langs)))
    each = by.flatten()
    rows = np.repeat(np.arange(t.num_rows), np.diff(by.offsets.to_numpy()))
    out[rows, pc.index_in(each.field("lang"), pa.array(langs)).to_numpy(zero_copy_only=False)] = each.field("n").to_numpy(zero_copy_only=False)
    return t[key].to_pylist(), out


SCHEMA = "doc_id long, held_out boolean, lang_pred string, score double"


def identify(docs: DataFrame, model: Model) -> DataFrame:
    """(doc_id, lang_pred, score): the language with the best mean log frequency over all words of the whole text.

    `und`, score 0: null text, a text without letters, or a model of no language. The score is the posterior at up to
    20 words' evidence, so that long texts don't all round to 1.
    """
    sent = docs.sparkSession.sparkContext.broadcast(model)
    schema = pa.schema([("doc_id", pa.int64()), ("lang_pred", pa.string()), ("score", pa.float64())])

    def run(batches):
        m = sent.value
        rows = np.zeros((1024, max(1, len(m.langs))))
        used = 0

        def number(word: bytes) -> int:
            nonlocal rows, used
            if used == len(rows):
                rows = np.vstack([rows, np.zeros_like(rows)])
            rows[used] = m.word(word)
            used += 1
            return used - 1

        ids = Lookup(number, most=1 << 62)
        for docs_, texts in slices(batches):
            if used > 400_000:
                ids.clear()
                used = 0
            names, scores = [], []
            for t in texts:
                w = words_of(t)
                if not m.langs or not w or not any(c.isalpha() for c in utf8(t)):
                    names.append("und")
                    scores.append(0.0)
                    continue
                total = np.zeros(len(m.langs))
                for at in range(0, len(w), 100_000):
                    part = np.fromiter(map(ids.__getitem__, w[at : at + 100_000]), np.int64)  # may grow rows
                    total += rows[part].sum(0)
                mean = total / len(w)
                best = int(mean.argmax())
                p = np.exp((mean - mean[best]) * min(len(w), 20))
                names.append(m.langs[best])
                scores.append(float(1 / p.sum()))
            yield batch_of(schema, [docs_, names, scores])

    return doc_texts(docs).mapInArrow(run, "doc_id long, lang_pred string, score double")


def predict_documents(docs: DataFrame) -> DataFrame:
    """Trains on documents that aren't held out and predicts all."""
    model = train(docs, ~held_out(F.col("doc_id")))
    return identify(docs, model).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")
