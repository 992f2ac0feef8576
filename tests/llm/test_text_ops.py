"""Line dedup, licences, BPE, packing and language id against brute force and odd inputs."""

import base64
import hashlib
import math
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from gridtop.llm import bpe, langid, licenses, linededup, packing
from gridtop.llm.common import held_out, materialize, table

ODD = [(1, None, "en"), (2, "", "en"), (3, "   ", None), (4, "\n\n", "de"), (5, "x" * 70_000, "fr"), (6, "12 34 !!", "en"), (7, "É été Ça", "fr"), (7, "É été Ça", "fr"), (None, "kein Schlüssel", "de")]
SCHEMA = "doc_id long, text string, lang string"


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and long texts, repeated rows, and extra columns whose names clash with inner ones."""
    return spark.createDataFrame(ODD, SCHEMA).withColumn("version", F.lit(1)).withColumn("pos", F.lit(2)).withColumn("h1", F.lit(3)).withColumn("score", F.lit("s")).withColumn("n", F.lit(0))


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


# --- line dedup -------------------------------------------------------------------------------------------------------


def brute_lines(rows, min_chars=40, min_docs=5):
    low = str.maketrans(linededup.UPPER, linededup.LOWER)
    key = lambda line: line.strip(" \t\n\x0b\x0c\r").translate(low)
    holders = defaultdict(set)
    for doc, text in rows:
        for line in (text or "").split("\n"):
            if len(key(line)) >= min_chars:
                holders[key(line)].add(doc)
    gone = {k: max(v) for k, v in holders.items() if len(v) >= min_docs}
    out = {}
    for doc, text in rows:
        lines = (text or "").split("\n")
        kept = [x for x in lines if gone.get(key(x), doc) == doc]
        out[doc] = (len(lines), len(lines) - len(kept), hashlib.sha256("\n".join(kept).encode()).hexdigest())
    return out


def run_lines(df, **options):
    got = linededup.dedup_texts(df.select("doc_id", "text"), **options).select("doc_id", "n_lines", "n_dropped", F.sha2("text", 256).alias("sha"))
    return {r[0]: tuple(r[1:]) for r in got.collect()}


def test_lines_on_table(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    rows = [(r["doc_id"], r["text"]) for r in docs.collect()]
    assert run_lines(docs) == brute_lines(rows)
    assert run_lines(docs, min_docs=2, min_chars=5) == brute_lines(rows, 5, 2)


@pytest.mark.parametrize("small", [0, 1 << 20])
@pytest.mark.parametrize("hot", [0, 3])
def test_common_lines(spark, sf_dir, hot, small, monkeypatch):
    """Lines judged by counts, all or some of them, with positions sent to the texts or met by a shuffle."""
    monkeypatch.setattr(linededup, "SMALL", small)
    docs = table(spark, sf_dir, "documents")
    assert run_lines(docs, min_docs=2, min_chars=5, hot=hot) == brute_lines([(r["doc_id"], r["text"]) for r in docs.collect()], 5, 2)


def test_ranges_are_streamed(spark, sf_dir):
    """Between the ranges and the first occurrences nothing is dealt anew."""
    occ = materialize(linededup.occurrences(table(spark, sf_dir, "documents"), 40))
    plan = linededup.dropped_positions(occ, 5, 2000)._jdf.queryExecution().executedPlan().toString()
    ranges = plan[: plan.index("rangepartitioning(h1")]
    assert "Window" in ranges and "hashpartitioning" not in ranges


def test_lines_by_case_and_blanks(spark):
    a, b = "Ähnlich UND gleich " * 3, "  ähnlich und gleich " * 3
    rows = [(i, f"{a.strip()}\nown {i}\n\t{a.strip().replace('UND', 'und')}  ") for i in range(5)] + [(9, b)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert run_lines(df) == brute_lines(rows)
    got = linededup.line_dedup(df).where("doc_id = 0").first()
    assert (got["n_lines"], got["n_dropped"], [tuple(r) for r in got["runs"]]) == (3, 2, [(1, 1)])


def test_lines_odd(odd, none):
    got = linededup.dedup_texts(odd)
    assert got.count() == len(ODD) and {"version", "pos", "h1", "score"} <= set(got.columns)
    assert {r["doc_id"]: r["n_lines"] for r in got.collect()}[4] == 3
    assert linededup.dedup_texts(none).count() == 0


def test_lines_plan_is_native(spark, sf_dir):
    plan = linededup.dedup_texts(table(spark, sf_dir, "documents").select("doc_id", "text"))._jdf.queryExecution().toString()
    assert not re.search("Python|Pandas|MapInArrow", plan)


# --- licences ---------------------------------------------------------------------------------------------------------


def brute_scan(text):
    low = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")
    words = re.findall("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+", low)
    hits = []
    for phrase, label in licenses.PHRASES.items():
        p = phrase.split()
        hits += [(i, label) for i in range(len(words)) if words[i : i + len(p)] == p]
    at = [i for i, _ in hits]
    return len(words), len(hits), min(at, default=None), max(at, default=None), ",".join(sorted({x for _, x in hits}))


def test_licences_on_table(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    want = {r["doc_id"]: brute_scan(r["text"]) for r in docs.collect()}
    got = {r["doc_id"]: tuple(r[c] for c in ("n_words", "n_base", "first_word", "last_word", "base_labels")) for r in licenses.license_scan(docs).collect()}
    assert got == want and any(v[1] for v in want.values())


@pytest.mark.parametrize("text", ["CC BY, cc-by (CC BY) MIT license", "the mit  License.\n apache license", "gnu general public license gnu general public license", "ümit license", "mit licenses", "", None, "cc\x00by \x7f cc by"])
def test_licences_by_words(text):
    assert licenses.scan(text.encode() if text is not None else None)[:5] == brute_scan(text)


def test_expressions():
    assert licenses.to_postfix("MIT OR Apache-2.0 AND GPL-2.0") == ["MIT", "Apache-2.0", "GPL-2.0", "and", "or"]
    assert licenses.to_postfix("(MIT OR Apache-2.0) AND GPL-2.0 WITH Classpath-exception-2.0") == ["MIT", "Apache-2.0", "or", "GPL-2.0", "Classpath-exception-2.0", "with", "and"]
    assert licenses.evaluate("MIT OR GPL-3.0") == ({"mit", "gpl"}, True)
    assert licenses.evaluate("MIT AND GPL-3.0") == ({"mit", "gpl"}, False)
    assert licenses.evaluate("GPL-2.0 WITH Classpath-exception-2.0") == ({"gpl"}, False)
    assert licenses.evaluate("") == (set(), False)
    got = licenses.scan(b"x\n// SPDX-License-Identifier: (MIT OR Apache-2.0)\ncode")
    assert got[5] == "apache,mit" and got[6] > 0.9


def test_licences_odd(odd, none):
    rows = licenses.license_scan(odd).collect()
    assert len(rows) == len(ODD) and all(0 <= r["score"] <= 1 for r in rows)
    assert licenses.license_scan(none).count() == 0


# --- byte-level BPE ---------------------------------------------------------------------------------------------------


def odd_texts():
    rng = random.Random(3)
    alphabet = ["a", "bc", " ", "  ", "\n", "'s", "é", "😀", "9", "!!", " ", "ß", "\t"]
    return ["".join(rng.choice(alphabet) for _ in range(n)) for n in (0, 1, 50, 700, 3000)] + ["a" * 5000, " " * 3000 + "x", "\n \n" * 1500 + "y", "it's we'll " * 400]


@pytest.mark.parametrize("chunk,overlap", [(64, 16), (100, 40), (512, 64)])
def test_chunks_resynchronise(chunk, overlap):
    enc = bpe.encoder()
    for t in odd_texts():
        assert bpe.encode_text(t, enc, chunk, overlap) == enc.encode_ordinary(t)
        cuts = bpe.cut_points(t, chunk, overlap)
        assert cuts == sorted(set(cuts)) and all(0 < c < len(t) for c in cuts)
    assert bpe.cut_points("word " * 400, chunk, overlap)


def test_huge_runs():
    """Runs beyond what the encoder takes at once; shorter ones show what they must give."""
    enc = bpe.encoder()
    for t in (" " * 1_000_000 + "x", "\n" * 300_000, "ab " + "\t" * 200_000 + " cd", "\x1c" * 50_000 + "a"):
        assert enc.decode_bytes(bpe.encode_text(t, enc)) == t.encode()
    for t in (" " * 9000 + "x", "ab\n" + " \n" * 4000 + "cd", "q " + "\t" * 7000, "a" + "\x1d" * 6000 + " b"):
        assert bpe.encode_text(t, enc, 64, 16) == enc.encode_ordinary(t)


def test_bpe_digests(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    enc = bpe.encoder()
    for r in bpe.digests(docs).join(docs, "doc_id").collect():
        ids = enc.encode_ordinary(r["text"])
        assert (r["n_tokens"], r["ids_sha256"]) == (len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest())
        assert r["decoded_sha256"] == hashlib.sha256(r["text"].encode()).hexdigest()


def test_bpe_round_trip(odd, none):
    back = bpe.decode(bpe.encode(odd)).collect()
    assert Counter((r["doc_id"], bytes(r["data"]).decode()) for r in back) == Counter((d, t or "") for d, t, _ in ODD)
    assert bpe.digests(none).count() == 0


# --- packing ----------------------------------------------------------------------------------------------------------


def check_packing(rows, capacity):
    seqs = defaultdict(list)
    for r in rows:
        seqs[r["sequence_id"]].append((r["offset"], r["length"]))
    for s in seqs.values():
        at = 0
        for offset, length in sorted(s):
            assert offset == at
            at += length
        assert at <= capacity
    return len(seqs)


def test_packing_on_table(spark, sf_dir):
    from gridtop import _tokenizer_assets
    from tokenizers import Tokenizer

    tk = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    docs = table(spark, sf_dir, "documents")
    rows = packing.pack_documents(docs).collect()
    by = defaultdict(list)
    for r in rows:
        by[r["doc_id"]].append(r)
    for d in docs.collect():
        ids = [*tk.encode(d["text"], add_special_tokens=False).ids, 2]
        mine = sorted(by[d["doc_id"]], key=lambda r: r["piece"])
        assert [r["start"] for r in mine] == list(np.cumsum([0, *(r["length"] for r in mine)])[:-1])
        assert sum(r["length"] for r in mine) == len(ids) and all(r["length"] == 1024 for r in mine[1:])
        assert all(r["ids_crc32"] == zlib.crc32(np.array(ids[r["start"] : r["start"] + r["length"]], "<u4").tobytes()) for r in mine)
    n = check_packing(rows, 1024)
    least = -(-sum(r["length"] for r in rows) // 1024)
    assert n <= least * 1.01 + 1


@pytest.mark.parametrize("text", ["a<|endoftext|>b", "<|endoftext|>", " x <|endoftext|> y\n<|endoftext|><|endoftext|>", "<|endoftext|", "plain text", "", "word " * 5000 + "<|endoftext|>" + " end" * 5000])
def test_added_token(text):
    """With the tokenizer's default setting."""
    from gridtop import _tokenizer_assets
    from tokenizers import Tokenizer

    tk = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    assert packing.token_ids(text, bpe.encoder()) == tk.encode(text, add_special_tokens=False).ids


@pytest.mark.parametrize("seed", range(6))
def test_plan_holds_the_histogram(seed):
    rng = random.Random(seed)
    capacity = rng.choice([7, 20, 64])
    h = Counter(rng.randint(1, capacity) for _ in range(rng.randint(1, 300)))
    configs = packing.plan(dict(h), capacity)
    used = Counter()
    for made, times in configs:
        assert times > 0 and sum(n * c for n, c in made.items()) <= capacity
        for n, c in made.items():
            used[n] += c * times
    assert used == h
    first_fit = []
    for n in sorted(h.elements(), reverse=True):
        i = next((i for i, room in enumerate(first_fit) if room >= n), None)
        if i is None:
            first_fit.append(capacity - n)
        else:
            first_fit[i] -= n
    assert sum(t for _, t in configs) <= len(first_fit) + 1


@pytest.mark.parametrize("low,high,mean", [(1, 1023, 5.5), (600, 1023, 6.7)])
def test_the_program_places_most(low, high, mean):
    """Sequences of the program, not of best fit, which gets at most a tenth of the tokens."""
    sizes = np.clip(np.random.default_rng(0).lognormal(mean, 1, 20_000).astype(int), low, high)
    have = np.bincount(sizes, minlength=1025)
    seen = []
    whole = packing.best_fit
    packing.best_fit = lambda left, capacity: seen.append(sum(n * c for n, c in left.items())) or whole(left, capacity)
    try:
        n = sum(t for _, t in packing.plan({int(n): int(have[n]) for n in np.flatnonzero(have)}, 1024))
    finally:
        packing.best_fit = whole
    assert seen[0] <= 0.1 * sizes.sum()
    assert n <= 1.01 * max(sizes.sum() / 1024, (sizes > 512).sum()) + 1


def test_packing_odd(odd, none):
    rows = packing.pack_documents(odd).collect()
    check_packing(rows, 1024)
    assert sum(r["length"] == 1 for r in rows if r["doc_id"] in (1, 2)) == 2
    assert packing.pack_documents(none).count() == 0


# --- language id ------------------------------------------------------------------------------------------------------


def test_language_held_out(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    got = langid.predict_documents(docs)
    rows = got.join(docs.select("doc_id", "lang"), "doc_id").collect()
    assert len(rows) == docs.count() and all(0 <= r["score"] <= 1 for r in rows)
    out = [r for r in rows if r["held_out"]]
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1) for r in rows)
    assert np.mean([r["lang"] == r["lang_pred"] for r in out]) >= 0.97


def brute_language(rows, gram=4):
    """Predictions by plain loops, where no language has more words than its share."""
    words = lambda t: re.findall("[a-z\x80-\U0010ffff]+", (t or "").lower())
    learn = [(t, lang) for d, t, lang in rows if lang is not None and zlib.crc32(str(d).encode()) % 3 != 1]
    langs = sorted({lang for t, lang in learn if words(t)})
    seen, grams = defaultdict(Counter), defaultdict(Counter)
    for t, lang in learn:
        for w in words(t):
            seen[lang][w] += 1
            for g in [f" {w} "[e - n : e] for n in range(1, gram + 1) for e in range(max(2, n), len(w) + 3)]:
                grams[lang][g] += 1
    size = {x: sum(seen[x].values()) for x in langs}
    per = {x: max(size[x], sum(n for g, n in grams[x].items() if len(g) == 1)) for x in langs}
    floor = -math.log(max(max(size.values()), 2))
    out = {}
    for d, t, _ in rows:
        total = np.zeros(len(langs))
        for w in words(t):
            if any(w in seen[x] for x in langs):
                total += [math.log((seen[x][w] + 0.05) / (size[x] + 1)) for x in langs]
                continue
            found = []
            for e in range(2, len(w) + 3):
                g = next((g for n in range(min(gram, e), 0, -1) if any((g := f" {w} "[e - n : e]) in grams[x] for x in langs)), None)
                if g is not None:
                    found.append([math.log((grams[x][g] + 0.05) / (per[x] + 1)) for x in langs])
            total += np.mean(found, axis=0) if found else floor
        if not words(t):
            out[d] = ("und", 0.0)
            continue
        mean = total / len(words(t))
        p = np.exp((mean - mean.max()) * min(len(words(t)), 20))
        out[d] = (langs[int(mean.argmax())], 1 / p.sum())
    return out


def test_language_against_brute_force(spark, sf_dir):
    docs = table(spark, sf_dir, "documents").where("doc_id % 2 = 0")
    want = brute_language([(r["doc_id"], r["text"], r["lang"]) for r in docs.collect()])
    got = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in langid.predict_documents(docs).collect()}
    assert {d: x for d, (x, _) in got.items()} == {d: x for d, (x, _) in want.items()}
    assert all(got[d][1] == pytest.approx(want[d][1], abs=1e-9) for d in want)


def test_each_language_has_its_share(spark):
    """The commonest of each language stay; a large language pushes out no other."""
    rows = [("big", f"b{i}", 1000 - i) for i in range(300)] + [("small", f"s{i}", 30 - i) for i in range(20)] + [("small", "b299", 1)]
    df = spark.createDataFrame(rows, "lang string, word string, n long")
    got = {r["word"]: {x["lang"]: x["n"] for x in r["by"]} for r in langid.commonest(df, "word", {"big": 100, "small": 20}).collect()}
    assert {f"s{i}" for i in range(20)} <= set(got) and "b0" in got and "b299" not in got and sum(w[0] == "b" for w in got) <= 100
    assert langid.share(10**12) > langid.share(10**6) > langid.share(0) == 30_000


def test_language_learns_from_training_rows_only(spark):
    """Languages of held-out rows are never learned."""
    rows = [(i, "alpha beta gamma", "xx" if zlib.crc32(str(i).encode()) % 3 == 1 else "yy") for i in range(30)]
    df = spark.createDataFrame(rows, SCHEMA)
    assert {r["lang_pred"] for r in langid.predict_documents(df).collect()} == {"yy"}


def test_language_backoff():
    m = langid.Model(["de", "en"], {b"haus": 2}, {"us ": 0, "a": 1}, np.array([[-2.0, -8.0], [-5.0, -4.0], [-1.0, -9.0]]), 4, -20.0)
    assert langid.grams("ab", 2) == ["a", "b", " ", " a", "ab", "b "]
    assert m.word(b"haus").tolist() == [-1.0, -9.0]
    assert m.word(b"maus").argmax() == 0 and m.word(b"zzz").tolist() == [-20.0, -20.0]


def test_language_odd(odd, none):
    got = {r["doc_id"]: r["lang_pred"] for r in langid.predict_documents(odd).collect()}
    assert got[1] == got[2] == got[3] == got[4] == got[6] == "und" and got[7] != "und"
    assert langid.predict_documents(none).count() == 0


def test_held_out_rule(spark):
    rows = spark.createDataFrame([(i,) for i in (0, 1, 17, 123456, None)], "doc_id long").select("doc_id", held_out(F.col("doc_id")).alias("h")).collect()
    assert all(r["h"] == (r["doc_id"] is not None and zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1) for r in rows)
    assert base64.b64decode("YQ==") == b"a"
