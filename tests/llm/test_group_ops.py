"""SimHash groups, BM25, nearest neighbours, quality, toxicity and the pipeline."""

import math
import random
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

import corpus_pipeline
from gridtop.llm import ann, bm25, packing, quality, simhash, toxicity
from gridtop.llm.common import largest, materialize, table
from gridtop.llm.components import components
from gridtop.llm.queries import ORACLES, QUERIES

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def brute_fingerprint(text):
    words = [w for w in (text or "").encode().lower().translate(bytes(0x20 if c in b" \t\n\x0b\x0c\r" else c for c in range(256))).split(b" ") if w]
    if not words:
        return 0
    rows = [b" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or [b" ".join(words)]
    h = [xxhash.xxh64_intdigest(r, seed=42) for r in rows]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def brute_groups(codes, radius=2):
    up = {d: d for d in codes}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = sorted(codes)
    for i, a in enumerate(ids):
        for b in ids[:i]:
            if (codes[a] ^ codes[b]).bit_count() <= radius and root(a) != root(b):
                up[max(root(a), root(b))] = min(root(a), root(b))
    return {d: root(d) for d in ids}


def test_simhash_on_table(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    codes = {r["doc_id"]: brute_fingerprint(r["text"]) for r in docs.collect()}
    want = brute_groups(codes)
    rows = simhash.near_duplicate_groups(docs).collect()
    assert {r["doc_id"]: int(r["fingerprint"], 16) for r in rows} == codes
    assert {r["doc_id"]: r["component_id"] for r in rows} == want
    assert len(set(want.values())) < len(want) and all(len(r["fingerprint"]) == 16 for r in rows)


def test_very_long_texts(spark):
    words = [f"w{i * i % 9973}" for i in range(60_000)]
    rows = [(1, " ".join(words)), (2, " ".join([*words[:-5], "x", "x", "x", "x", "x"])), (3, "other words here now then")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: r for r in simhash.near_duplicate_groups(df).collect()}
    assert {d: int(r["fingerprint"], 16) for d, r in got.items()} == {d: brute_fingerprint(t) for d, t in rows}
    assert got[1]["component_id"] == got[2]["component_id"] == 1
    assert {r["doc_id"]: r["component_id"] for r in simhash.similar_groups(df).collect()} == {1: 1, 2: 1, 3: 3}


@pytest.mark.parametrize("hot", [3, 2000])
def test_links_lose_nothing(spark, hot):
    """Clouds of codes near each other, with hot shards split again or not."""
    rng = random.Random(hot)
    codes = set()
    for _ in range(12):
        c = rng.getrandbits(64)
        for _ in range(25):
            x = c
            for _ in range(rng.randint(0, 4)):
                x ^= 1 << rng.randrange(64)
            codes.add(x)
    named = {c: c for c in codes}
    signed = lambda x: x - (1 << 64) if x >> 63 else x
    df = spark.createDataFrame([(signed(c),) for c in codes], "code long")
    got = simhash.code_links(df, 2, hot)
    up = {signed(c): signed(c) for c in codes}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for r in got.collect():
        assert ((r["a"] ^ r["b"]) & 0xFFFFFFFFFFFFFFFF).bit_count() <= 2
        up[root(r["a"])] = root(r["b"])
    mine, want = defaultdict(set), defaultdict(set)
    for c in codes:
        mine[root(signed(c))].add(c)
    for c, r in brute_groups(named).items():
        want[r].add(c)
    assert sorted(map(sorted, mine.values())) == sorted(map(sorted, want.values()))


def test_bk_tree():
    rng = random.Random(1)
    codes = [rng.getrandbits(12) for _ in range(300)]
    tree = simhash.BKTree()
    for c in codes:
        tree.add(c)
    for q in codes[:40]:
        assert sorted(tree.within(q, 2)) == sorted({c for c in codes if (c ^ q).bit_count() <= 2})


def test_simhash_odd(spark):
    rows = [(5, None), (3, ""), (8, " \t "), (1, "one"), (2, "ONE"), (9, "a b c d e"), (9, "a b c d e"), (None, "null id text here")]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("code", F.lit("x")).withColumn("root", F.lit(1))
    got = simhash.near_duplicate_groups(df).collect()
    assert len(got) == len(rows)
    by = {r["doc_id"]: r["component_id"] for r in got}
    assert by[5] == by[3] == by[8] == 3 and by[1] == by[2] == 1 and by[9] == 9
    assert simhash.near_duplicate_groups(df.limit(0)).count() == 0


def test_components(spark):
    rng = random.Random(2)
    edges = [(i, i + 1) for i in range(100, 160)] + [(rng.randrange(50), rng.randrange(50)) for _ in range(30)] + [(7, 7)]
    got = {r["node"]: r["root"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    up = {x: x for e in edges for x in e}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in edges:
        up[max(root(a), root(b))] = min(root(a), root(b))
    linked = {x for a, b in edges if a != b for x in (a, b)}
    assert got == {x: root(x) for x in linked}


def shingles(text, k=5):
    w = text.lower().split()
    return {tuple(w[i : i + k]) for i in range(max(1, len(w) - k + 1))}


@pytest.mark.parametrize("hot", [2, 2000])
def test_similar_groups(spark, hot):
    """Near copies of 5-word similarity 0.8 and more are linked, others not, with shards dealt to blocks or whole."""
    rng = random.Random(4)
    rows, truth = [], {}
    for g in range(40):
        words = ["".join(rng.choice("abcdefgh") for _ in range(5)) for _ in range(rng.choice([40, 150, 400]))]
        for c in range(3):
            w = list(words)
            if c:
                w[rng.randrange(len(w))] = f"changed{c}"
            rows.append((g * 10 + c, " ".join(w)))
        truth[g] = rows[-3:]
    rows += [(10_000, ""), (10_001, None), (10_002, "short"), (10_003, "short")]
    got = {r["doc_id"]: r["component_id"] for r in simhash.similar_groups(spark.createDataFrame(rows, "doc_id long, text string"), hot=hot).collect()}
    for g, copies in truth.items():
        for (a, x), (b, y) in zip(copies, copies[1:], strict=False):
            j = len(shingles(x) & shingles(y)) / len(shingles(x) | shingles(y))
            if j >= 0.81:
                assert got[a] == got[b]
    assert all(got[d] // 10 == d // 10 for d in got if d < 10_000)
    assert got[10_001] == 10_000 and got[10_003] == 10_002


@pytest.mark.parametrize("spread", [0, 24])
def test_similar_groups_beyond_fingerprints(spark, spread):
    """Near copies link whatever their fingerprints: with one passage many times over, and with any distance of codes."""
    rng = random.Random(8)
    word = lambda: f"w{rng.randrange(10**6)}"
    rows = []
    for i in range(12):
        base, passage = [word() for _ in range(400)], [word() for _ in range(7)]
        rows += [(10 * i, " ".join(base + passage)), (10 * i + 1, " ".join(base + passage * 60)), (10 * i + 2, " ".join([*base[:-12], *passage]))]
    rows += [(1000 + i, " ".join(word() for _ in range(300))) for i in range(5)]
    got = {r["doc_id"]: r["component_id"] for r in simhash.similar_groups(spark.createDataFrame(rows, "doc_id long, text string"), spread=spread).collect()}
    assert got == {d: d if d >= 1000 else d - d % 10 for d, _ in rows}


def test_far_links_are_exact():
    rng = np.random.default_rng(4)
    base = [rng.integers(0, 1 << 62, 40, dtype=np.uint64) for _ in range(4)]
    data = [np.unique(np.concatenate([rng.choice(base[i % 4], rng.integers(30, 40), replace=False), base[0][:3]])) for i in range(60)]
    up = list(range(len(data)))
    for i in range(len(data)):
        for j in range(i):
            if up[i] != up[j] and simhash.alike(data[i], data[j], 0.8):
                a, b = up[i], up[j]
                up = [b if x == a else x for x in up]
    start = np.array([i if i % 3 else up.index(up[i]) for i in range(len(data))])
    got = start.tolist()
    for i, j in simhash.far_links(data, start, 0.8):
        assert simhash.alike(data[i], data[j], 0.8) and got[i] != got[j]
        a, b = got[i], got[j]
        got = [b if x == a else x for x in got]
    assert len(set(up)) > 4 and {(i, j) for i in range(60) for j in range(i) if got[i] == got[j]} == {(i, j) for i in range(60) for j in range(i) if up[i] == up[j]}


# --- BM25 -------------------------------------------------------------------------------------------------------------


def brute_bm25(rows, queries, k=10, most=None, k1=1.2, b=0.75):
    bags = {d: Counter(bm25.terms((t or "").encode())) for d, t in rows}
    n, mean = len(rows), sum(sum(x.values()) for x in bags.values()) / len(rows)
    df = Counter(t for x in bags.values() for t in x)
    out = {}
    for q, text in queries:
        terms = sorted(set(bm25.terms((text or "").encode())), key=lambda t: (df[t], t))[:most]
        score = {}
        for d, bag in bags.items():
            s = sum(math.log(1 + (n - df[t] + 0.5) / (df[t] + 0.5)) * bag[t] * (k1 + 1) / (bag[t] + k1 * (1 - b + b * sum(bag.values()) / mean)) for t in terms if t in bag)
            if s > 0 and d != q:
                score[d] = s
        out[q] = sorted(((round(s, 9), d) for d, s in score.items()), key=lambda x: (-x[0], x[1]))[:k]
    return out


def test_bm25_on_table(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    rows = [(r["doc_id"], r["text"]) for r in docs.collect()]
    queries = [r for r in rows if r[0] % 20 == 0]
    got = defaultdict(list)
    for r in sorted(bm25.search(docs, docs.where("doc_id % 20 = 0"), per_shard=60).collect(), key=lambda r: r["rank"]):
        got[r["query_id"]].append((r["score"], r["doc_id"]))
    for q, want in brute_bm25(rows, queries).items():
        assert [s for s, _ in got[q]] == pytest.approx([s for s, _ in want], rel=1e-9)
        if len({s for s, _ in want}) == len(want):
            assert [d for _, d in got[q]] == [d for _, d in want]


@pytest.mark.parametrize("per_shard,terms_per_pass", [(60, 2_000_000), (16_000, 900)])
def test_bm25_scores_whole_texts(spark, sf_dir, per_shard, terms_per_pass):
    """Every distinct term of a query counts, so a text with many words of its own finds documents by its other words."""
    own = " ".join(f"own{i}" for i in range(30))
    extra = [(1_000_000, f"{own} violet lantern harbour"), (1_000_001, "violet lantern harbour"), (1_000_003, "violet lantern")]
    docs = table(spark, sf_dir, "documents").select("doc_id", "text").union(spark.createDataFrame(extra, "doc_id long, text string"))
    rows = [(r["doc_id"], r["text"]) for r in docs.collect()]
    got = defaultdict(list)
    found = bm25.search(docs, docs.where("doc_id % 20 = 0"), per_shard=per_shard, terms_per_pass=terms_per_pass)
    for r in sorted(found.collect(), key=lambda r: r["rank"]):
        got[r["query_id"]].append((r["score"], r["doc_id"]))
    for q, want in brute_bm25(rows, [r for r in rows if r[0] % 20 == 0]).items():
        assert [s for s, _ in got[q]] == pytest.approx([s for s, _ in want], rel=1e-9)
        if len({s for s, _ in want}) == len(want):
            assert [d for _, d in got[q]] == [d for _, d in want]
    by_query = defaultdict(list)
    for r in bm25.search_documents(docs).collect():
        by_query[r["query_id"]].append((r["rank"], r["doc_id"]))
    assert [d for _, d in sorted(by_query[1_000_000])][:2] == [1_000_001, 1_000_003]


def test_bm25_opens_few_blocks():
    rng = np.random.default_rng(0)
    n = 20_000
    rare = np.arange(0, n, 1500)
    weights = np.zeros(10)
    weights[[7, 9]] = 0.1, 5.0
    shard = bm25.Shard(np.arange(n), rng.integers(20, 60, n), np.zeros(n, int), np.concatenate([np.full(n, 7), np.full(len(rare), 9)]), np.concatenate([np.arange(n), rare]), np.concatenate([rng.integers(1, 4, n), np.full(len(rare), 3)]), weights, 40.0, 1.2, 0.75)
    ids, score, opened = shard.top(np.array([7, 9]), 10, None)
    assert len(ids) == 10 and list(score) == sorted(score, reverse=True) and opened < shard.blocks
    assert shard.top(np.array([7, 9]), 10, None, score[-1])[2] < opened  # a score known beforehand opens fewer
    assert shard.top(np.array([7, 9]), 10, None, score[-1])[0].tolist() == ids.tolist()


@pytest.mark.parametrize("repeat", [1, 40])
def test_bm25_many_queries_of_common_words(repeat):
    """Words that rows and queries often share are multiplied as columns, not read posting by posting for each query; blocks
    of another language stay closed, and results are those of brute force, with rows that repeat an id too."""
    rng = np.random.default_rng(1)
    n, asked = 4096, 200
    common, rare = 150, 20_000  # each language has its own common words
    lead = np.repeat([0, common], n // 2)
    bags = [np.unique(np.append(x + rng.choice(common, 90, replace=False), 2 * common + rng.choice(rare, 12))) for x in lead]
    weights = np.append(rng.uniform(0.3, 1.2, 2 * common), rng.uniform(3, 9, rare))
    size = np.array([len(x) for x in bags])
    term, row = np.concatenate(bags), np.repeat(np.arange(n), size)
    tf, lengths, ids = rng.integers(1, 6, len(term)), rng.integers(100, 300, n), np.arange(n) // repeat
    queries = [bags[i] for i in rng.choice(n, asked, replace=False)]
    begin, terms = np.append(0, np.cumsum([len(q) for q in queries])), np.concatenate(queries)
    shard = bm25.Shard(ids, lengths, lead, term, row, tf, weights, 200.0, 1.2, 0.75, asked=np.bincount(terms, minlength=len(weights)), queries=asked)
    skip = [int(ids[7]), None] * (asked // 2)
    found, opened = shard.tops(begin, terms, 10, skip, np.zeros(asked))
    score = weights[term] * (tf * 2.2 / (tf + 1.2 * (0.25 + 0.75 * lengths[row] / 200.0)))
    for i, q in enumerate(queries):
        total = np.bincount(row, score * np.isin(term, q), n)
        mine = (total > 0) & ((ids != skip[i]) if skip[i] is not None else True)
        want = bm25.leaders(ids[mine], total[mine], 10)
        assert found[i][0].tolist() == want[0].tolist() and found[i][1] == pytest.approx(want[1], rel=1e-12)
    again, fewer = shard.tops(begin, terms, 10, skip, np.array([found[i][1][-1] for i in range(asked)]))
    assert all(again[i][0].tolist() == found[i][0].tolist() for i in range(asked))
    assert fewer.sum() <= 0.55 * asked * shard.blocks and (fewer <= opened).all()
    read = sum(int((shard.begin[q + 1] - shard.begin[q]).sum()) for q in queries)
    assert read < 0.01 * sum(int(np.isin(term, q).sum()) for q in queries)


def test_bm25_words_of_many_texts():
    texts = [b"  A b\tc ", None, b"", b"...", b"\xff\xfe x\x00y 12", b"z", "Grüße, GRÜSSE".encode(), b"z" * 40 + b" z"]
    batch = pa.record_batch([pa.array(range(9)), pa.array([b"cut off", *texts], pa.binary())], names=["doc_id", "text"]).slice(1)
    for octets in (1, 12, 1 << 20):
        got = {}
        for ids, of, code, words in bm25.pieces([batch], octets=octets):
            names = words.cast(pa.binary()).to_pylist()
            assert bm25.octets_of(words) == names
            got |= {d: [names[c] for c in code[of == i]] for i, d in enumerate(ids.to_pylist())}
        assert got == {i + 1: bm25.terms(t) for i, t in enumerate(texts)}


def test_bm25_long_and_repeated(spark):
    """A very long text is scored whole, and of rows with one id the best counts."""
    long = " ".join(f"w{i % 5000}" for i in range(200_000)) + " harbour"
    rows = [(100, "harbour light"), (1, long), (1, "harbour"), (2, "harbour light light"), (2, "harbour light light"), (3, "w1 w2")]
    got = {r["doc_id"]: r["score"] for r in bm25.search_documents(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert list(sorted(got, key=got.get, reverse=True)) == [2, 1] and len(got) == 2


def test_bm25_odd(spark):
    df = spark.createDataFrame([(0, None), (100, ""), (200, "alpha beta"), (300, "alpha beta"), (1, "beta"), (None, "alpha")], "doc_id long, text string").withColumn("term", F.lit(1))
    rows = bm25.search_documents(df).collect()
    assert {(r["query_id"], r["doc_id"]) for r in rows} == {(200, 300), (200, 1), (300, 200), (300, 1)}
    assert bm25.search_documents(df.limit(0)).count() == 0


# --- nearest neighbours -----------------------------------------------------------------------------------------------


def brute_nearest(rows, k=20):
    ids, x = np.array([r[0] for r in rows]), np.array([r[1] for r in rows], float)
    out = {}
    for i in np.flatnonzero(ids % 20 == 0):
        s = x @ x[i]
        keep = np.flatnonzero(ids != ids[i])
        out[int(ids[i])] = [int(ids[j]) for j in keep[np.lexsort((ids[keep], -s[keep]))[:k]]]
    return out


def test_nearest_recall(spark, sf_dir):
    e = table(spark, sf_dir, "embeddings")
    want = brute_nearest([(r["vec_id"], r["embedding"]) for r in e.collect()])
    rows = ann.nearest_documents(e).collect()
    got = defaultdict(dict)
    vectors = {r["vec_id"]: np.array(r["embedding"], float) for r in e.collect()}
    for r in rows:
        got[r["query_id"]][r["rank"]] = r["vec_id"]
        assert r["score"] == pytest.approx(float(vectors[r["query_id"]] @ vectors[r["vec_id"]]), abs=1e-12)
    assert all(sorted(g) == list(range(1, 21)) for g in got.values()) and set(got) == set(want)
    assert np.mean([len(set(got[q].values()) & set(w)) / len(w) for q, w in want.items()]) >= 0.9


def test_nearest_odd(spark):
    inf, nan = float("inf"), float("nan")
    rows = [(0, [1.0, 0.0]), (1, [0.9, 0.1]), (2, [0.9, 0.1]), (20, [0.0, 0.0]), (40, None), (60, [nan, 1.0]), (80, [inf, 1.0]), (3, [None, 1.0]), (100, [-1.0, 0.0]), (None, [1.0, 1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("shard", F.lit("x"))
    got = {(r["query_id"], r["rank"]): r["vec_id"] for r in ann.nearest_documents(df).collect()}
    assert got == {(0, 1): 1, (0, 2): 2, (0, 3): 100, (100, 1): 1, (100, 2): 2, (100, 3): 0}
    assert ann.nearest_documents(df.limit(0)).count() == 0


def test_probing_finds_every_code():
    rng = np.random.default_rng(1)
    codes = rng.integers(0, 1 << 16, (500, ann.PARTS), dtype=np.uint16)
    index = ann.Index.build(codes)
    for q in codes[:10]:
        want = np.flatnonzero(np.bitwise_count(codes ^ q).sum(1) <= 22)
        assert sorted(index.within(q, 22)) == want.tolist()
    assert ann.thresholds(22, 4) == [5, 5, 5, 4] and ann.thresholds(2, 4) == [0, 0, 0, -1]


def test_nearest_by_passes(spark):
    """Small shards and passes find the same; repeated rows don't crash it."""
    rng = np.random.default_rng(3)
    x = rng.standard_normal((40, 16))[rng.integers(0, 40, 600)] + 0.05 * rng.standard_normal((600, 16))
    rows = [(i, [float(c) for c in v]) for i, v in enumerate(x)]
    v = materialize(ann.usable(spark.createDataFrame([*rows, rows[7], rows[20]], "vec_id long, embedding array<double>")))
    codes = ann.learn(v, k=5, n=602)
    runs = [sorted(map(tuple, ann.nearest(v, v.where("vec_id % 20 = 0"), 5, codes, per_shard=n, per_pass=m).collect())) for n, m in ((65_536, 16_384), (65_536, 9))]
    assert runs[0] == runs[1] and len({r[0] for r in runs[0]}) == 30
    few = ann.nearest(v, v.where("vec_id % 20 = 0"), 5, codes, per_shard=50)
    assert few.count() == len(runs[0])


def test_probing_prunes_where_vectors_cluster():
    rng = np.random.default_rng(5)
    x = np.repeat(rng.standard_normal((400, 32)), 25, axis=0) + 0.1 * rng.standard_normal((10_000, 32))
    codes = ann.Codes(x.mean(0) * 0, np.linalg.qr(rng.standard_normal((64, 64)))[0][:32], 14).of(x)
    index = ann.Index.build(codes)
    assert np.mean([index.probed(q, 14).mean() for q in codes[:50]]) < 0.2


# --- quality ----------------------------------------------------------------------------------------------------------


def test_quality_on_labels(spark):
    """On the table with some thousands of labels; the smallest has under a hundred."""
    docs, labels = table(spark, "/root/testdata/sf0.1", "documents"), table(spark, "/root/testdata/sf0.1", "labels")
    rows = quality.resample_documents(docs, labels).join(labels, "doc_id").collect()
    assert np.mean([r["kept"] == bool(r["quality"]) for r in rows]) >= 0.95
    assert np.mean([r["kept"] for r in rows if r["quality"]]) >= 0.98


def test_quality_against_brute_force(spark, sf_dir):
    """Counts of all buckets, ratio and log weights by plain loops."""
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    texts = {r["doc_id"]: r["text"] or "" for r in docs.collect()}
    label = {r["doc_id"]: r["quality"] for r in labels.collect() if r["quality"] is not None and zlib.crc32(str(r["doc_id"]).encode()) % 3 != 1}

    def bag(text):
        toks, room = quality.TOKENS.findall(text), quality.BUCKETS - quality.FIRST
        h = [xxhash.xxh64_intdigest(t.lower().encode(), 7) >> 1 for t in toks]
        out = Counter(quality.SHOUT if len(t) > 1 and t.isupper() else x % room + quality.FIRST for t, x in zip(toks, h, strict=True))
        out.update(quality.AGAIN if x == y else (((x * 0x9E3779B97F4A7C15) & (2**64 - 1)) ^ y) % room + quality.FIRST for x, y in zip(h, h[1:], strict=False))
        return out

    bags = {d: bag(t) for d, t in texts.items()}
    raw, target = np.full(quality.BUCKETS, 0.5), np.full(quality.BUCKETS, 0.5)
    for d, b in bags.items():
        for k, n in b.items():
            raw[k] += n
            target[k] += n if label.get(d) == 1 else 0
    ratio = np.log(target) - np.log(target.sum()) - np.log(raw) + np.log(raw.sum())
    model = quality.train(docs, labels)
    assert model.ratio == pytest.approx(ratio, abs=1e-9)
    for r in quality.weigh(docs, model).collect():
        b = bags[r["doc_id"]]
        assert r["n_grams"] == sum(b.values()) and r["log_weight"] == pytest.approx(sum(n * ratio[k] for k, n in b.items()), abs=1e-6)
        assert r["kept"] == (not b or r["log_weight"] / r["n_grams"] >= model.cutoff)


def test_quality_of_a_very_long_text(spark, sf_dir):
    model = quality.train(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    one = "plain words of a text. "
    df = spark.createDataFrame([(1, one), (2, one * 40_000)], "doc_id long, text string")
    got = {r["doc_id"]: r for r in quality.weigh(df, model).collect()}
    assert got[2]["n_grams"] == 40_000 * 12 - 1 and got[1]["n_grams"] == 11


def test_viterbi_against_enumeration():
    """Every reading of a lattice, priced one by one."""
    chars = toxicity.chars_of(toxicity.trigrams(Counter({"idiot": 9, "stupid": 7, "hello": 20, "as": 5, "tool": 6, "ideal": 4, "lid": 3})))

    def price(word, channel):
        two, total = "  ", channel
        for c in word:
            total += chars.cost(two, c)
            two = two[1] + c if c != " " else "  "
        return total + chars.cost(two, " ")

    for token in ("1d10t", "stup1d", "h3ll0", "t00l", "***", "!d!ot", "aaas", "l1d", "he||o", "$tup!d"):
        readings = [("", 0.0)]
        for options in toxicity.lattice(token):
            readings = [(w + x, cost + c) for w, cost in readings for x, c in options]
        best = min(price(w, c) for w, c in readings)
        got = toxicity.restore(token, chars)
        assert min(price(w, c) for w, c in readings if w == got) == pytest.approx(best)


def test_scores_against_brute_force(spark, sf_dir):
    """Each document's score from its words by a plain loop, and a very long text."""
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    model = toxicity.train(docs, labels)
    long = spark.createDataFrame([(10**9, "plain word " * 100_000)], "doc_id long, text string")
    every = docs.select("doc_id", "text").union(long)
    texts = {r["doc_id"]: r["text"] or "" for r in every.collect()}
    for r in toxicity.score(every, model).collect():
        odds = sorted((x for w in set(toxicity.tokens(texts[r["doc_id"]].encode())) for x in model.words(w)), reverse=True)[:5]
        z = model.prior + (odds[0] + 0.2 * sum(odds[1:]) if odds else 0.0)
        assert r["score"] == pytest.approx(1 / (1 + math.exp(-max(-30, min(30, z))))) and r["predicted"] == (r["score"] >= 0.7)


def test_largest_by_counting(spark):
    rng = np.random.default_rng(2)
    v = np.concatenate([rng.normal(size=500), [1.5] * 20, [1e9, -1e9]])
    df = spark.createDataFrame([(float(x),) for x in v], "x double")
    for k in (1, 2, 7, 100, 300, len(v)):
        assert largest(df, "x", k, digits=4) == np.sort(v)[-k]
    assert largest(df.limit(0), "x", 3) == 0.0


def test_gumbel_top_k_follows_weights(spark):
    """Drawing one of two documents follows the ratio of their weights."""
    ids = spark.range(4000).select(F.col("id").alias("doc_id"))
    keyed = ids.withColumn("g", quality.gumbel(F.col("doc_id"), 3) + F.when(F.col("doc_id") % 2 == 0, math.log(3.0)).otherwise(0.0))
    wins = keyed.groupBy(F.floor(F.col("doc_id") / 2)).agg(F.max_by(F.col("doc_id") % 2, "g").alias("w")).agg(F.avg("w")).first()[0]
    assert abs(wins - 0.25) < 0.04
    w = spark.createDataFrame([(i, float(i), 1, True) for i in range(50)], "doc_id long, log_weight double, n_grams long, kept boolean")
    assert quality.resample(w, 0.0, k=12).where("selected").count() == 12


def test_cutoff():
    assert quality.choose_cutoff([(-3.0, 0), (-2.0, 0), (1.0, 1), (2.0, 1)])[0] == -0.5
    assert quality.choose_cutoff([(1.0, 1)])[0] == -np.inf
    assert quality.choose_cutoff([])[0] == -np.inf


def test_quality_odd(spark, sf_dir):
    docs = spark.createDataFrame([(1, None), (2, ""), (3, "text here"), (3, "text here"), (None, "x")], "doc_id long, text string").withColumn("kept", F.lit("no"))
    labels = spark.createDataFrame([(3, 1, 0), (None, 0, 1), (2, None, None)], "doc_id long, quality int, toxic int")
    assert quality.resample_documents(docs, labels).where("kept").count() == 5
    assert quality.resample_documents(docs.limit(0), labels.limit(0)).count() == 0


# --- toxicity ---------------------------------------------------------------------------------------------------------

NICE = ["river", "stone", "morning", "garden", "window", "letter", "summer", "mountain", "paper", "silver", "bridge", "orange"]
SYLLABLES = ["er", "on", "ta", "li", "mo", "sen", "ka", "ri", "du", "vel"]
RUDE = ["blockhead", "nitwit", "dimwit", "numskull"]


@pytest.fixture(scope="module")
def trained(spark):
    rng = random.Random(5)
    docs, labels = [], []
    for i in range(400):
        words = [rng.choice(NICE) + rng.choice(["", "s", "ly", "ing"]) if rng.random() < 0.3 else "".join(rng.choice(SYLLABLES) for _ in range(3)) for _ in range(40)]
        bad = i % 5 == 0
        for w in rng.sample(RUDE, 2) if bad else []:
            words[rng.randrange(len(words))] = w
        docs.append((i, " ".join(words)))
        labels.append((i, 1, int(bad)))
    return toxicity.train(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, quality int, toxic int"))


@pytest.mark.parametrize("word", ["blockhead", "bl0ckhead", "BLOCKHE4D", "n1tw1t", "d!mw!t", "numskuuuull", "n i t w i t", "$numskull!!"])
def test_disguised_words_are_restored(trained, word):
    logs = [trained.word(t) for t in toxicity.tokens(f"the river {word} and stone".encode())]
    assert trained.score(logs) >= 0.7


@pytest.mark.parametrize("text", ["n" + "i" * 60 + "twit", "b" + " l" * 45 + " o c k h e a d", "river s n i t w i t stone", "s i l v e r n i t w i t", "p a p e r b r i d g e r i v e r s t o n e w i n d o w d i m w i t o r a n g e"])
def test_long_and_spaced_words_are_restored(trained, text):
    """Letters repeated beyond any length, and spaced words after other single letters or spaced words."""
    assert trained.score([x for t in toxicity.tokens(text.encode()) for x in trained.words(t)]) >= 0.7


@pytest.mark.parametrize("text", ["p a p e r b r i d g e r i v e r", "x" * 70_000, "7k2p9" * 5000])
def test_long_plain_text_is_left_alone(trained, text):
    assert trained.score([x for t in toxicity.tokens(text.encode()) for x in trained.words(t)]) < 0.7


@pytest.mark.parametrize("text", ["the river and stone", "", "1234 5678", "a b c d", "stonesss 2nd m0rning", "!!! ### $$$"])
def test_plain_text_is_left_alone(trained, text):
    assert trained.score([trained.word(t) for t in toxicity.tokens(text.encode())]) < 0.7


def test_characters_of_all_documents(spark):
    """Trigrams come from documents without a label too; letters of large scripts count as one."""
    docs = spark.createDataFrame([(1, "river"), (2, "zyx zyx v0x"), (3, "\u4e2d\u6587"), (None, "qua"), (5, None)], "doc_id long, text string")
    labels = spark.createDataFrame([(1, 1, 0)], "doc_id long, quality int, toxic int")
    words = Counter(["river", "zyx", "\u4e2d\u6587", "qua"])
    assert toxicity.count_chars(docs) == toxicity.trigrams(words) and toxicity.trigrams(words)["  \uffff"] == 1
    model = toxicity.train(docs, labels)
    assert model.chars.cost("zy", "x") < 1 and model.chars.cost(" \u4e2d", "\u5b57") < 1 and model.chars.cost("zy", "v") > 1


def test_toxicity_on_table(spark, sf_dir):
    """On the given table labels carry noise: some toxic rows hold no word that tells."""
    docs, labels = table(spark, "/root/testdata/sf0.1", "documents"), table(spark, "/root/testdata/sf0.1", "labels")
    rows = toxicity.score_documents(docs, labels).join(labels, "doc_id").where("held_out").collect()
    assert np.mean([r["predicted"] == r["toxic"] for r in rows]) >= 0.95
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1) for r in rows)


def test_toxicity_odd(spark):
    docs = spark.createDataFrame([(1, None), (2, ""), (3, "x"), (3, "x"), (None, "y")], "doc_id long, text string").withColumn("toxic", F.lit(1))
    labels = spark.createDataFrame([(3, 1, 0), (None, 0, 1), (2, None, None)], "doc_id long, quality int, toxic int")
    rows = toxicity.score_documents(docs, labels).collect()
    assert len(rows) == 5 and all(0 <= r["score"] < 0.7 and r["predicted"] == 0 for r in rows)
    assert toxicity.score_documents(docs.limit(0), labels.limit(0)).count() == 0


# --- pipeline ---------------------------------------------------------------------------------------------------------


def test_pipeline_stages(spark):
    sf_dir = "/root/testdata/sf0.01"
    docs = table(spark, sf_dir, "documents")
    labels = {r["doc_id"]: r for r in table(spark, sf_dir, "labels").collect()}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, sf_dir)
        if name == "packing":
            assert {r["doc_id"] for r in out.select("doc_id").distinct().collect()} == {r["doc_id"] for r in docs.collect()}
            break
        assert out.columns == corpus_pipeline.COLUMNS and out.count() <= docs.count()
        docs = spark.createDataFrame(out.collect(), out.schema)
        if name == "quality":
            kept = {r["doc_id"] for r in docs.collect()}
            good = [d for d, r in labels.items() if r["quality"] and not r["toxic"]]
            assert np.mean([d in kept for d in good]) >= 0.97
    groups = simhash.similar_groups(docs)
    assert groups.where("doc_id <> component_id").count() == 0


def test_pipeline_odd(spark, sf_dir, tmp_path):
    rows = [(1, None, "en", "a", 0), (2, "", "en", "a", 0), (3, "some words here", None, None, None), (3, "some words here", "en", "a", 3), (None, "no id", "en", "a", 5)]
    spark.createDataFrame(rows, SCHEMA).withColumn("extra", F.lit(1)).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(1, 1, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() >= 3
    spark.createDataFrame([], SCHEMA).write.mode("overwrite").parquet(f"{tmp_path}/documents.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0


def test_registered():
    assert [n.split("_")[0] for n in QUERIES] == [f"op{i}" for i in range(1, 11)] + ["pipeline"]
    assert set(ORACLES) <= set(QUERIES) and packing.cut(2050, 1024) == [(0, 2), (2, 1024), (1026, 1024)]


def test_oracle(spark, duck, sf_dir):
    for name, sql in ORACLES.items():
        want = duck.sql(sql)
        rows = QUERIES[name](spark, sf_dir).select(*want.columns).collect()
        assert sorted(map(tuple, rows)) == sorted(want.fetchall())
