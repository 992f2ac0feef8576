"""Registered queries of this folder: one per operator, over whole tables."""

from __future__ import annotations

from pyspark.sql import functions as F

from . import ann, bm25, bpe, langid, licenses, linededup, packing, quality, simhash, toxicity
from .common import table


def op1_language_id(spark, sf_dir):
    return langid.predict_documents(table(spark, sf_dir, "documents"))


def op2_simhash(spark, sf_dir):
    return simhash.near_duplicate_groups(table(spark, sf_dir, "documents"))


def op3_bm25_topk(spark, sf_dir):
    return bm25.search_documents(table(spark, sf_dir, "documents"))


def op4_quality(spark, sf_dir):
    return quality.resample_documents(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op5_nearest(spark, sf_dir):
    return ann.nearest_documents(table(spark, sf_dir, "embeddings"))


def op6_line_dedup(spark, sf_dir):
    kept = linededup.dedup_texts(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return kept.select("doc_id", "n_lines", "n_dropped", F.sha2(F.col("text"), 256).alias("kept_sha256"))


def op7_license_scan(spark, sf_dir):
    return licenses.license_scan(table(spark, sf_dir, "documents"))


def op8_packing(spark, sf_dir):
    return packing.pack_documents(table(spark, sf_dir, "documents"))


def op9_toxicity(spark, sf_dir):
    return toxicity.score_documents(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op10_bpe(spark, sf_dir):
    return bpe.digests(table(spark, sf_dir, "documents"))


def pipeline(spark, sf_dir):
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {f.__name__: f for f in (op1_language_id, op2_simhash, op3_bm25_topk, op4_quality, op5_nearest, op6_line_dedup, op7_license_scan, op8_packing, op9_toxicity, op10_bpe, pipeline)}

ORACLES = {"op6_line_dedup": linededup.ORACLE.format(min_chars=40, min_docs=5)}
