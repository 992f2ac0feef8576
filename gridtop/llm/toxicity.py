"""Toxicity behind a noisy channel: restore disguised words, then score the restored text (operator 9).

A token with digits or signs among its letters, a letter repeated three times or more, or a run of single letters with
blanks between them may be a disguised word. Each such token becomes a lattice: a sign may stand for itself or for the
letters it looks like, a run of one letter for one or two of them, and in a spaced run words may end anywhere. Viterbi decoding under a character trigram model
picks the likeliest plain word, which is scored like any other.
"""

from __future__ import annotations

import itertools
import math
import re
from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Lookup, batch_of, doc_texts, held_out, sample_by_hash, slices, utf8

# Letters that a digit or sign may stand for.
LOOKS = {"0": "o", "1": "il", "2": "z", "3": "e", "4": "a", "5": "s", "6": "g", "7": "t", "8": "b", "9": "g", "@": "a", "$": "s", "!": "il", "|": "il", "+": "t", "(": "c", "€": "e", "*": "aeiou", "#": "h", "%": "o", "&": "a"}
# Bytes that part tokens; signs that may stand for letters stay.
PARTS = bytes(0x20 if c < 0x20 or c in b" \"',.:;?)[]{}<>=~^`\\/_-" else c for c in range(256)).lower()
SPACED = re.compile(r"(?<!\S)(?:\S ){2,}\S(?!\S)")
PLAIN = re.compile(r"[^\W\d_]+\Z")
MARGIN = 4.0  # in log likelihood
JOINT = "\0"  # between the characters of a spaced run; texts have none left, as control characters part tokens
EDGES = "!|+(*#%&$@€"
NONLETTER_COST, CHANGE_COST = 12.0, 0.7


def tokens(text: bytes | None) -> list[str]:
    """Lower-cased tokens of a whole text; a run of three or more single characters between blanks counts as one token, with
    JOINT between them."""
    flat = utf8(text).lower().encode().translate(PARTS)
    words = flat.decode().split()
    if flat.count(b" ") and SINGLE.search(flat):
        joined = " ".join(words)
        words = SPACED.sub(lambda m: m.group().replace(" ", JOINT), joined).split()
    return words


SINGLE = re.compile(rb"\s[^\s\x80-\xff]\s+[^\s\x80-\xff]\s+[^\s\x80-\xff](?:\s|\Z)")


@dataclass
class CharModel:
    """Character trigrams with backoff; `logs` holds log probabilities of the trigrams seen, `low` of the bigrams."""

    logs: dict[str, float]
    low: dict[str, float]

    def cost(self, two: str, c: str) -> float:
        if c >= "\u0700" or two[0] >= "\u0700" or two[1] >= "\u0700":
            two, c = "".join(map(alphabetic, two)), alphabetic(c)
        got = self.logs.get(two + c)
        if got is not None:
            return -got
        return 1.0 - self.low.get(two[1:] + c, -9.0)


def trigrams(words: Counter) -> Counter:
    out = Counter()
    for w, n in words.items():
        s = f"  {''.join(map(alphabetic, w))} "
        for i in range(2, len(s)):
            out[s[i - 2 : i + 1]] += n
    return out


def alphabetic(c: str) -> str:
    """Letters of alphabets as they are; those of larger scripts, which no sign stands for, as one, so that trigrams stay few."""
    return c if c < "\u0700" else "\uffff"


def chars_of(tri: Counter) -> CharModel:
    bi, ctx, one = Counter(), Counter(), Counter()
    for s, n in tri.items():
        bi[s[1:]] += n
        ctx[s[:2]] += n
        one[s[1]] += n
    return CharModel({k: math.log(n / ctx[k[:2]]) for k, n in tri.items()}, {k: math.log(n / one[k[0]]) for k, n in bi.items()})


def count_chars(docs: DataFrame) -> Counter:
    """Character trigrams of the plain words of all documents, each word once a document; counted in the tasks first."""
    schema = pa.schema([("gram", pa.string()), ("n", pa.int64())])

    def run(batches):
        seen = Counter()

        def out():
            tri = trigrams(Counter({w: n for w, n in seen.items() if not disguised(w)}))
            seen.clear()
            return batch_of(schema, [list(tri), list(tri.values())])

        for _, texts in slices(batches):
            for t in texts:
                seen.update(set(tokens(t)))
            if len(seen) > 300_000:
                yield out()
        yield out()

    rows = doc_texts(docs).mapInArrow(run, "gram string, n long").groupBy("gram").agg(F.sum("n").alias("n")).collect()
    return Counter({r["gram"]: r["n"] for r in rows})


def lattice(token: str, breaks: bool = False) -> list[list[tuple[str, float]]]:
    """For each run of one character: what it may stand for, with the channel's cost; with `breaks`, words may end anywhere."""
    out = []
    for run in re.finditer(r"(.)\1*", token, re.S):
        c, n = run.group(1), len(run.group())
        letters = [(x, CHANGE_COST) for x in LOOKS.get(c, "")] + [(c, 0.0 if c.isalpha() else NONLETTER_COST)]
        options = []
        for x, cost in letters:
            for k in {1, 2, n} if n <= 2 else {1, 2}:
                if k <= n:
                    options.append((x * k, cost * min(n, 2) + (0.0 if k == n else 1.2)))
            if breaks and n > 1:
                options.append((f"{x} {x}", cost * min(n, 2) + (0.0 if n == 2 else 1.2)))
        out.append(options + [(f"{x} ", cost) for x, cost in options] if breaks else options)
    return out


def restore(token: str, chars: CharModel, breaks: bool = False, lead: list | None = None) -> str:
    """The likeliest plain word behind a token (with `breaks`: words, blanks between), by exact Viterbi over (last two letters).

    `lead` takes, for each run of one letter, how much dearer it is to end a word there than not to."""
    best: dict[str, tuple[float, tuple]] = {"  ": (0.0, ())}  # what was said is chained, so that long tokens take linear time
    for options in lattice(token, breaks):
        step: dict[str, tuple[float, tuple]] = {}
        for two, (cost, said) in best.items():
            for letters, channel in options:
                state, total = two, cost + channel
                for c in letters:
                    total += chars.cost(state, c)
                    state = state[1] + c if c != " " else "  "
                if state not in step or total < step[state][0]:
                    step[state] = (total, (said, letters))
        if lead is not None:
            lead.append(step["  "][0] - min(cost for two, (cost, _) in step.items() if two != "  "))
        best = step  # at most the square of the letters that signs may stand for
    ends = {two: cost + chars.cost(two, " ") for two, (cost, _) in best.items()}
    return min(unchained(best[two][1]) for two, cost in ends.items() if cost == min(ends.values()))


def unchained(said: tuple) -> str:
    out = []
    while said:
        said, letters = said
        out.append(letters)
    return "".join(reversed(out)).strip(" ")


def disguised(token: str) -> bool:
    return not PLAIN.match(token) or bool(re.search(r"(.)\1\1", token))


def readings(token: str, chars: CharModel) -> list[str]:
    """The token as it stands, without signs at its ends, and restored if it looks disguised; a spaced run as one word."""
    token = token.replace(JOINT, "")
    bare = token.strip(EDGES)
    if not disguised(bare) and bare == token:
        return [token]
    out = [bare] if bare else []
    trim = token.replace(bare, " ", 1) if bare else token
    for t in {bare} if re.search(r"(\S)\1", trim) else {bare, token}:  # two like signs at an end are decoration
        if len(t) > 2 and any(c.isalpha() or c in LOOKS for c in t) and disguised(t) and sum(c.isdigit() for c in t) < len(t):
            out.append(restore(t, chars))
    return out


def said(token: str, chars: CharModel) -> list[list[str]]:
    """Readings of each word behind a token: one word, but for a spaced run, which may hold several. These are the words of
    its likeliest breaks, and the first word after any break that is nearly as likely as none."""
    out = [readings(token, chars)]
    if JOINT in token:
        run = token.replace(JOINT, "")
        if any(c.isalpha() for c in run):
            lead: list[float] = []
            words = restore(run, chars, True, lead).split(" ")
            words = words if len(words) > 1 else []
            ends = [m.end() for m in re.finditer(r"(.)\1*", run, re.S)]
            words += [restore(run[e : e + 24], chars, True).split(" ")[0] for e, x in zip(ends[:-1], lead[:-1], strict=True) if x < MARGIN]
            out += [[w] for w in dict.fromkeys(words)]
    return out


def features(word: str) -> list[str]:
    """The whole word and its beginnings of four to eight letters."""
    return [f"={word}", *(word[:n] for n in range(4, min(8, len(word)) + 1))]


@dataclass
class Model:
    chars: CharModel
    weights: dict[str, float]
    prior: float

    def word(self, token: str) -> float:
        """The largest log odds of any of its words' readings' features; 0 if none is known."""
        return max(self.words(token), default=0.0)

    def words(self, token: str) -> list[float]:
        """For each word behind the token, the largest log odds of any of its readings' features, if above 0. A spaced run
        counts as one word or as its words, whichever is surer."""
        whole, *parts = [max((self.weights.get(f, 0.0) for w in ws for f in features(w)), default=0.0) for ws in said(token, self.chars)]
        return [x for x in (parts if parts and max(parts) >= whole else [whole]) if x > 0]

    def score(self, logs: list[float]) -> float:
        """The surest word counts in full, others support it a little."""
        top = sorted((x for x in logs if x > 0), reverse=True)[:5]
        z = self.prior + (top[0] + 0.2 * sum(top[1:]) if top else 0.0)
        return 1 / (1 + math.exp(-max(-30.0, min(30.0, z))))


def sample(docs: DataFrame, labels: DataFrame, per_class: int) -> tuple[list[tuple[int, str]], float]:
    """(label, distinct tokens in one string) of at most `per_class` training documents of each label, chosen by a hash of the id, and the share
    of label 1 among all training labels. Copies of one text count once."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic")).where(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    share = known.agg(F.avg("toxic").alias("p")).first()["p"]
    picked = [sample_by_hash(known.where(F.col("toxic") == y), "doc_id", per_class) for y in (0, 1)]
    few = picked[0].union(picked[1]).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    schema = pa.schema([("toxic", pa.int32()), ("words", pa.string())])

    def run(batches):
        for _, texts, ys in slices(batches):
            yield batch_of(schema, [ys, [" ".join(sorted(set(tokens(t)))) for t in texts]])

    rows = doc_texts(docs).join(F.broadcast(few), "doc_id").select("doc_id", "text", "toxic").mapInArrow(run, "toxic int, words string").groupBy("words").agg(F.max("toxic").alias("toxic")).collect()
    return [(r["toxic"], r["words"]) for r in rows], float(share or 0.0)


def train(docs: DataFrame, labels: DataFrame, per_class: int = 4000) -> Model:
    """Learns the character model from all documents, which takes no labels, and a small lexicon from a bounded sample
    (`per_class` documents of each label).

    The lexicon is a greedy multiple cover of the toxic sample by features that clean documents hardly have: each next
    feature is the one that, weighed by its log odds, most toxic documents have which aren't explained `DEMAND` times yet.
    Beginnings that add no document to those of a chosen one are left out. Near copies count once,
    and features of under one in a hundred toxic documents stay out, so chance features find no support.
    """
    rows, share = sample(docs, labels, per_class)
    chars = chars_of(count_chars(docs))
    token = Lookup(lambda t: np.array([number(f) for ws in said(t, chars) for w in ws for f in features(w)], np.uint64), most=50_000)
    of = lambda ws: np.unique(np.concatenate([np.zeros(0, np.uint64), *map(token.__getitem__, ws.split())]))
    worst = unlike([ws for y, ws in rows if y])
    bad, clean = [of(ws) for ws in worst], [ws for y, ws in rows if not y]
    least = max(3, math.ceil(0.01 * len(bad)))
    found, df = np.unique(np.concatenate([np.zeros(0, np.uint64), *bad]), return_counts=True)
    near, df = found[df >= least], df[df >= least]
    good = np.zeros(len(near), np.int64)
    for ws in clean:
        good += np.isin(near, of(ws), assume_unique=True)
    few = good * 50 * len(bad) <= df * len(clean)
    near, df, good = near[few], df[few], good[few]
    prior = math.log(max(share, 0.005) / max(1 - share, 0.005))
    lift = np.log((df + 0.1) / (len(bad) + 0.2)) - np.log((good + 0.1) / (len(clean) + 0.2))
    at = {int(f): i for i, f in enumerate(near)}
    names: dict[int, str] = {}  # the features' texts, for those in question only
    for ws in worst:
        for t in ws.split():
            for w in itertools.chain(*said(t, chars)) if not at.keys().isdisjoint(token[t].tolist()) else ():
                names.update((at[number(f)], f) for f in features(w) if number(f) in at)
    holders = {i: [] for i in range(len(near))}
    for d, own in enumerate(bad):
        for f in own[np.isin(own, near, assume_unique=True)].tolist():
            holders[at[f]].append(d)
    need, weights = [DEMAND] * len(bad), {}
    left = {i: len(h) for i, h in holders.items()}
    while left:
        i = min(left, key=lambda x: (-left[x] * float(lift[x]), -len(names[x]), names[x]))
        now = sum(need[d] > 0 for d in holders[i])
        if now < left[i]:  # it explains less than when it was last looked at
            left[i] = now
            if now < least:
                del left[i]
            continue
        weights[names[i]] = max(float(lift[i]), 0.0)
        stem = names[i].strip("=")
        for d in holders[i]:
            need[d] -= 1
        for g in [g for g in left if same_words(names[g].strip("="), stem) and (len(names[g]) > len(stem) or len(holders[g]) <= 1.1 * len(holders[i]))]:
            del left[g]
    return Model(chars, weights, prior)


def same_words(a: str, b: str) -> bool:
    """One begins the other."""
    return a.startswith(b) or b.startswith(a)


def number(feature: str) -> int:
    import xxhash

    return xxhash.xxh64_intdigest(feature)


DEMAND = 4


def unlike(sets: list[str]) -> list[str]:
    """One of each group of near copies: a set goes if it shares three minima of hashed words with an earlier one."""
    import xxhash

    seen: set[tuple] = set()
    out = []
    for ws in sets:
        h = np.array([xxhash.xxh64_intdigest(w) for w in ws.split()] or [0], np.uint64)
        low = [int((((h ^ (h >> np.uint64(31))) * m) >> np.uint64(1)).min()) for m in MIXERS]
        keys = {(s, *low[s : s + 3]) for s in range(0, 12, 3)}
        if not keys & seen:
            out.append(ws)
        seen |= keys
    return out


MIXERS = np.random.default_rng(9).integers(1, 1 << 62, 12, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def score(docs: DataFrame, model: Model, threshold: float = 0.7) -> DataFrame:
    """(doc_id, score, predicted) of every whole text; null and empty texts score as a text without known words."""
    sent = docs.sparkSession.sparkContext.broadcast(model)
    schema = pa.schema([("doc_id", pa.int64()), ("score", pa.float64()), ("predicted", pa.int32())])

    def run(batches):
        m = sent.value
        logs = Lookup(m.words)
        for ids, texts in slices(batches):
            s = [m.score([x for w in set(tokens(t)) for x in logs[w]]) for t in texts]
            yield batch_of(schema, [ids, s, [int(x >= threshold) for x in s]])

    return doc_texts(docs).mapInArrow(run, "doc_id long, score double, predicted int")


def score_documents(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """Trains on labels of documents that aren't held out and scores all."""
    return score(docs, train(docs, labels)).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", "predicted")
