"""Licence scan: phrases and tags by Aho-Corasick, licence expressions by a shunting-yard parser (operator 7)."""

from __future__ import annotations

import re

import pyarrow as pa
from pyspark.sql import DataFrame

from .common import batch_of, doc_texts, once, slices

# Base phrases and their labels.
PHRASES = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}
# Further notices by which the method itself labels a text.
NOTICES = {
    "gnu lesser general public license": "lgpl", "gnu affero general public license": "agpl", "mozilla public license": "mpl", "eclipse public license": "epl",
    "bsd license": "bsd", "cc0": "cc0", "creative commons zero": "cc0", "isc license": "isc", "unlicense": "unlicense", "cc by nc": "cc-by-nc", "cc by sa": "cc-by-sa", "cc by nd": "cc-by-nd",
    "all rights reserved": "all-rights-reserved", "redistribution and use in source and binary forms": "bsd", "permission is hereby granted free of charge": "mit",
}
# Identifier beginnings in tags and their labels, the longest first where one begins another.
FAMILIES = [("cc-by-nc", "cc-by-nc"), ("cc-by-sa", "cc-by-sa"), ("cc-by-nd", "cc-by-nd"), ("cc-by", "cc-by"), ("cc0", "cc0"), ("agpl", "agpl"), ("lgpl", "lgpl"), ("gpl", "gpl"), ("apache", "apache"), ("mit", "mit"), ("bsd", "bsd"), ("mpl", "mpl"), ("epl", "epl"), ("isc", "isc"), ("unlicense", "unlicense")]
#: Labels under which text may be reused without asking; they decide what an expression is worth.
OPEN = {"apache", "mit", "bsd", "isc", "unlicense", "cc0", "cc-by", "mpl"}
TAG = b"spdx-license-identifier:"
# Everything but 0-9, a-z and bytes of other letters becomes a space once A-Z is lowered.
WORD_BYTES = bytes(c if 0x30 <= c <= 0x39 or 0x61 <= c <= 0x7A or c >= 0x80 else 0x20 for c in range(256))
TOKEN = re.compile(r"[()]|[A-Za-z0-9.+:-]+")
RANK = {"or": 1, "and": 2, "with": 3}


def automaton():
    """Phrases between spaces, as Latin-1 text of their bytes; the value is (label, words, base?)."""

    def make():
        import ahocorasick

        a = ahocorasick.Automaton()
        for phrases, base in ((NOTICES, False), (PHRASES, True)):
            for p, label in phrases.items():
                a.add_word(f" {p} ", (label, len(p) + 2, base))
        a.make_automaton()
        return a

    return once("licence phrases", make)


def family(identifier: str) -> str:
    low = identifier.lower()
    return next((label for begin, label in FAMILIES if low.startswith(begin)), low)


def to_postfix(expression: str) -> list[str]:
    """Operands and operators in postfix order; reading stops at the first token that can't continue the expression."""
    out: list[str] = []
    stack: list[str] = []
    operand = True
    for token in TOKEN.findall(expression):
        low = token.lower()
        if low in RANK:
            if operand:
                break
            while stack and stack[-1] != "(" and RANK[stack[-1]] >= RANK[low]:
                out.append(stack.pop())
            stack.append(low)
            operand = True
        elif token == "(":
            if not operand:
                break
            stack.append(token)
        elif token == ")":
            if operand or "(" not in stack:
                break
            while stack[-1] != "(":
                out.append(stack.pop())
            stack.pop()
        elif operand:
            out.append(token)
            operand = False
        else:
            break
    while stack:
        top = stack.pop()
        if top != "(":
            out.append(top)
    return out


def evaluate(expression: str) -> tuple[set[str], bool]:
    """(labels named, whether some choice of alternatives is open): OR needs one open side, AND both, WITH its licence."""
    labels: set[str] = set()
    values: list[bool] = []
    named: list[str] = []
    for token in to_postfix(expression):
        if token in RANK:
            if len(values) < 2:
                continue
            right, left = values.pop(), values.pop()
            values.append(left or right if token == "or" else left and right if token == "and" else left)
        else:
            named.append(token)
            values.append(family(token) in OPEN)
    exceptions = {b.lower() for a, b in re.findall(r"(?i)(\bwith)\s+([A-Za-z0-9.+:-]+)", expression)}
    labels.update(family(t) for t in named if t.lower() not in exceptions)
    return labels, bool(values and values[-1])


def scan(text: bytes | None) -> tuple:
    """(n_words, n_base, first_word, last_word, base labels, all labels, score) of one text."""
    low = (text or b"").lower()
    words = low.translate(WORD_BYTES).split()
    n_base, first, last = 0, None, None
    base: set[str] = set()
    labels: set[str] = set()
    chance = 0.0
    if words:
        flat = f" {b' '.join(words).decode('latin-1')} "
        seen_at, seen_words = 0, 0
        for end, (label, length, is_base) in automaton().iter(flat):
            at = end - length + 1
            labels.add(label)
            if is_base:
                seen_words += flat.count(" ", seen_at, at) if at >= seen_at else -flat.count(" ", at, seen_at)
                seen_at = at
                n_base += 1
                first, last = seen_words if first is None else min(first, seen_words), seen_words if last is None else max(last, seen_words)
                base.add(label)
                chance = 1 - (1 - chance) * 0.1
            else:
                chance = 1 - (1 - chance) * 0.2
    at = low.find(TAG)
    while at >= 0:
        end, again = low.find(b"\n", at), low.find(TAG, at + 1)
        line = low[at + len(TAG) : min(x for x in (end, again, len(low)) if x >= 0)]  # up to the line's end or the next tag
        named, free = evaluate(line.decode("utf-8", "replace"))
        labels |= named
        if named:
            chance = 1 - (1 - chance) * (0.02 if free else 0.05)
        at = low.find(TAG, at + 1)
    return len(words), n_base, first, last, ",".join(sorted(base)), ",".join(sorted(labels)), min(1.0, chance)


OUT = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("n_base", pa.int64()), ("first_word", pa.int64()), ("last_word", pa.int64()), ("base_labels", pa.string()), ("labels", pa.string()), ("score", pa.float64())])


def license_scan(docs: DataFrame) -> DataFrame:
    """One row per row of docs. Null or empty text: no words, no labels, score 0. One narrow stage; texts are whole."""

    def run(batches):
        for ids, texts in slices(batches):
            yield batch_of(OUT, [ids, *zip(*map(scan, texts), strict=True)])

    return doc_texts(docs).mapInArrow(run, "doc_id long, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double")
