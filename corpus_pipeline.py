"""The corpus pipeline: five stages, each on all that the one before kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridtop.llm import linededup, packing, quality, simhash, toxicity
from gridtop.llm.common import materialize, table

#: Columns of documents; all stages but the last return them.
COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def keep(docs: DataFrame, verdicts: DataFrame) -> DataFrame:
    """Rows whose id stands in verdicts (doc_id). Null ids can't be judged and stay."""
    ids = verdicts.select(F.col("doc_id").alias("__id")).where("__id IS NOT NULL").distinct()
    return docs.join(ids.hint("shuffle_hash"), docs["doc_id"].cast("long") == F.col("__id"), "left").where(F.col("__id").isNotNull() | docs["doc_id"].isNull()).select(*(docs[f"`{c}`"] for c in COLUMNS))


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that score 0.7 or more go. Null and empty texts have no toxic word and stay, as do rows without an id;
    rows that share an id stay or go together by any of them. Without labels of both kinds nothing scores that high."""
    model = toxicity.train(docs, table(spark, sf_dir, "labels"))
    return keep(docs, toxicity.score(docs, model).where("predicted = 0"))


def drop_poor(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose mean log ratio falls below the learned cutoff go. Texts without n-grams (null, empty, blank) and rows
    without an id stay; without labels of both kinds all stay."""
    model = quality.train(docs, table(spark, sf_dir, "labels"))
    return keep(docs, quality.weigh(docs, model).where("kept"))


def drop_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeated lines go; n_chars counts the code points that stay. Every row stays; null texts become empty."""
    return linededup.dedup_texts(docs.select(*COLUMNS)).withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType)).select(*COLUMNS)


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The smallest id of each group of near duplicates (five words, similarity 0.8) stays. Texts without words are one group;
    texts of fewer words count as one shingle; rows without an id stay."""
    return keep(docs, simhash.similar_groups(docs).where("doc_id = component_id"))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents with their place in a sequence of 1024 tokens; a null or empty text is its end token alone."""
    return packing.pack_documents(docs)


STAGES = [("toxicity", drop_toxic), ("quality", drop_poor), ("line_dedup", drop_lines), ("simhash_dedup", drop_copies), ("packing", pack)]

#: Models, fingerprints and packing have no SQL form; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        docs = docs if i == len(STAGES) - 1 else materialize(docs)
    return docs
