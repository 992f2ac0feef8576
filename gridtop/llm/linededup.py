"""Line deduplication with DataFrame functions only (operator 6).

Lines are split and hashed once. Their hashes are range-partitioned and sorted by hash, document and position; a pass over
each sorted range streams the first occurrence of every line, and what the others lose comes back as positions, packed per
document into run-length keep bitmaps. No text goes that way. Lines so common that they would fill a range by themselves
are told by their counts and judged by partial aggregation instead.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import BLANKS, LOWER, UPPER, materialize


def line_key(line: Column) -> Column:
    """Blanks off both ends, A-Z lower-cased. lower() does that for pure ASCII; other letters must stay as they are."""
    bare = F.btrim(line, F.lit(BLANKS))
    return F.when(F.octet_length(bare) == F.char_length(bare), F.lower(bare)).otherwise(F.translate(bare, UPPER, LOWER))


def own_text(docs: DataFrame) -> Column:
    return F.coalesce(F.col("text").cast("string"), F.lit(""))


def line_count(text: Column) -> Column:
    return (F.char_length(text) - F.char_length(F.replace(text, F.lit("\n"), F.lit(""))) + 1).cast("long")


def occurrences(docs: DataFrame, min_chars: int) -> DataFrame:
    """(h1, h2, doc_id, version, pos) of each line that is long enough; version tells rows apart that share an id but not a
    text. Null text: one empty line."""
    text = own_text(docs)
    lines = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(text).alias("version"), F.posexplode(F.split(text, "\n", -1)).alias("pos", "line"))
    keyed = lines.select("doc_id", "version", "pos", line_key(F.col("line")).alias("key")).where(F.char_length("key") >= min_chars)
    return keyed.select(F.xxhash64("key").alias("h1"), F.xxhash64(F.lit(1), F.col("key")).alias("h2"), "doc_id", "version", "pos")


def common(occ: DataFrame, n: int, least: int) -> DataFrame:
    """(h1) of lines with over a thousandth of all n occurrences, or over a million: at most 1000 rows, or n in a million.
    Lines of up to `least` occurrences are never among them."""
    most = max(least, min(n // 1000, 1_000_000))
    return occ.groupBy("h1").agg(F.count("*").alias("n")).where(F.col("n") > most).select("h1")


def dropped_positions(occ: DataFrame, min_docs: int, hot: int) -> DataFrame:
    """(doc_id, version, pos) of lines that go: those of a key in at least `min_docs` documents, but in its largest doc_id.

    `occ` must be stored. A document's own repeats count once; rows without an id count as one document, the smallest.
    """
    often = F.broadcast(materialize(common(occ, occ.count(), hot)))
    ranges = occ.join(often, "h1", "left_anti").repartitionByRange("h1")
    key = Window.partitionBy("h1", "h2")
    streamed = ranges.withColumn("nth", F.dense_rank().over(key.orderBy(F.desc("doc_id")))).withColumn("n_docs", F.max("nth").over(key))
    rare = streamed.where((F.col("nth") > 1) & (F.col("n_docs") >= min_docs)).select("doc_id", "version", "pos")
    many = occ.join(often, "h1", "left_semi")
    judged = many.groupBy("h1", "h2", "doc_id").agg(F.lit(1).alias("one")).groupBy("h1", "h2").agg(F.count("*").alias("n_docs"), F.max("doc_id").alias("keep")).where(F.col("n_docs") >= min_docs)
    rest = many.join(F.broadcast(judged), ["h1", "h2"]).where(~F.col("doc_id").eqNullSafe(F.col("keep"))).select("doc_id", "version", "pos")
    return rare.union(rest)


def dropped_lines(docs: DataFrame, min_chars: int, min_docs: int, hot: int) -> DataFrame:
    """(doc_id, version, dropped): the sorted positions a document loses; stored."""
    occ = materialize(occurrences(docs, min_chars))
    gone = dropped_positions(occ, min_docs, hot)
    return materialize(gone.groupBy("doc_id", "version").agg(F.array_sort(F.collect_set("pos")).alias("dropped")))


#: Bytes of dropped positions up to which they go to the texts; beyond, texts and positions meet by a shuffle.
SMALL = 32 << 20


def beside(rows: DataFrame, gone: DataFrame) -> DataFrame:
    """rows (with __id, __version) and what each loses, as dropped; null if nothing. Positions are sent to the rows where
    their measured size allows it, so that texts stay where they are."""
    size = gone.agg(F.coalesce(F.sum(F.size("dropped") * 4 + 48), F.lit(0))).first()[0]
    gone = gone.select(F.col("doc_id").alias("__of"), F.col("version").alias("__at"), F.col("dropped").alias("__dropped"))
    gone = F.broadcast(gone) if size <= SMALL else gone.hint("shuffle_hash")
    return rows.join(gone, F.col("__id").eqNullSafe(F.col("__of")) & (F.col("__version") == F.col("__at")), "left").drop("__of", "__at")


def kept_runs(dropped: Column, n_lines: Column) -> Column:
    """Run-length keep bitmap: (first line, length) of each stretch that stays."""
    before, after = F.concat(F.array(F.lit(-1)), dropped), F.concat(dropped, F.array(n_lines))
    return F.filter(F.zip_with(before, after, lambda a, b: F.struct((a + 1).alias("first"), (b - a - 1).alias("length"))), lambda r: r["length"] > 0)


def line_dedup(docs: DataFrame, min_chars: int = 40, min_docs: int = 5, hot: int = 2000) -> DataFrame:
    """(doc_id, version, n_lines, n_dropped, runs) for every row of docs; the text itself is not carried.

    Of a key with at least `min_chars` code points in at least `min_docs` documents, only the lines of the largest
    doc_id that has it stay. Null or empty text: one line, kept. Rows with equal id and text get equal answers.
    """
    text = own_text(docs)
    rows = docs.select(F.col("doc_id").cast("long").alias("__id"), F.xxhash64(text).alias("__version"), line_count(text).alias("n_lines"))
    both = beside(rows, dropped_lines(docs, min_chars, min_docs, hot)).withColumn("__dropped", F.coalesce("__dropped", F.array().cast("array<int>")))
    runs = kept_runs(F.col("__dropped"), F.col("n_lines").cast("int"))
    return both.select(F.col("__id").alias("doc_id"), F.col("__version").alias("version"), "n_lines", F.size("__dropped").cast("long").alias("n_dropped"), runs.alias("runs"))


def apply_runs(lines: Column, runs: Column) -> Column:
    """The text that stays, by its runs."""
    return F.array_join(F.flatten(F.transform(runs, lambda r: F.slice(lines, r["first"] + 1, r["length"]))), "\n")


def dedup_texts(docs: DataFrame, min_chars: int = 40, min_docs: int = 5, hot: int = 2000) -> DataFrame:
    """docs with the kept text in place of text, all other columns as they are, and n_lines, n_dropped beside them.

    The keep bitmaps of `line_dedup` applied; documents that lose nothing get their own text back unsplit.
    """
    text = own_text(docs)
    both = beside(docs.withColumn("__id", F.col("doc_id").cast("long")).withColumn("__version", F.xxhash64(text)), dropped_lines(docs, min_chars, min_docs, hot))
    lines = F.split(text, "\n", -1)
    kept = F.when(F.col("__dropped").isNull(), text).otherwise(apply_runs(lines, kept_runs(F.col("__dropped"), F.size(lines))))
    rest = [F.col(f"`{c}`") for c in docs.columns if c not in ("text", "n_lines", "n_dropped")]
    return both.select(*rest, kept.alias("text"), line_count(text).alias("n_lines"), F.coalesce(F.size("__dropped"), F.lit(0)).cast("long").alias("n_dropped"))


ORACLE = """
WITH src AS (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents),
l AS (SELECT doc_id, unnest(ls) AS line, unnest(range(len(ls))) AS pos FROM src),
k AS (SELECT doc_id, pos, line, translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key FROM l),
g AS (SELECT key, max(doc_id) AS keep FROM k WHERE length(key) >= {min_chars} GROUP BY key HAVING count(DISTINCT doc_id) >= {min_docs}),
f AS (SELECT k.doc_id, k.pos, k.line, g.key IS NOT NULL AND k.doc_id <> g.keep AS gone FROM k LEFT JOIN g USING (key))
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (gone) AS n_dropped,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT gone), '')) AS kept_sha256
FROM f GROUP BY doc_id
"""
