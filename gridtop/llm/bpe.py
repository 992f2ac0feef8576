"""Byte-level BPE encoding and decoding by overlapping chunks (operator 10).

A long text is cut into overlapping chunks; each is split into pre-tokens from its first character on. Where two
neighbours share a pre-token boundary inside their overlap, and the character before it is not white space, both
splits agree from there on, so the text may be cut there. The pieces are then encoded independently and their ids
concatenated; decoding concatenates the tokens' bytes.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

from .common import batch_of, doc_texts, once, slices, utf8

RANKS = "byte_bpe_50k.tiktoken"


def encoder(ranks_path: str | None = None):
    """The tiktoken encoder of a rank file, built once in each process."""

    def make():
        from gridtop import _tokenizer_assets
        import tiktoken

        with open(ranks_path or _tokenizer_assets.path(RANKS), "rb") as lines:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        return tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})

    return once(("bpe", ranks_path), make)


def splitter():
    def make():
        from gridtop import _tokenizer_assets
        import regex

        # white space as Rust's engine has it, which leaves out U+001C to U+001F
        pattern = _tokenizer_assets.PATTERN.replace(r"\S", r"\P{White_Space}").replace(r"\s", r"\p{White_Space}")
        return regex.compile(pattern), regex.compile(r"\p{White_Space}{4096,}")

    return once("pre-tokens", make)


def _starts(text: str, begin: int, end: int) -> list[int]:
    """Where pre-tokens of text[begin:end] start, when splitting begins at `begin`."""
    return [m.start() for m in splitter()[0].finditer(text, begin, end)]


def cut_points(text: str, chunk: int = 8192, overlap: int = 256) -> list[int]:
    """Positions where the text can be cut without changing its pre-tokens, about one for each chunk.

    Chunk i is split from an arbitrary character; chunk i-1 runs `overlap` characters into it. The cut is the first
    boundary both have after a character that isn't white space. The last pre-token of a chunk is not trusted, since it
    may go on. Without such a boundary (one huge run) the two chunks stay together.
    """
    cuts, begin, own = [], 0, 0
    while begin + chunk < len(text):
        nxt = begin + chunk
        left = {p for p in _starts(text, own, min(len(text), nxt + overlap))[:-1] if p >= nxt}
        right = _starts(text, nxt, min(len(text), nxt + overlap))[1:-1]
        shared = next((p for p in right if p in left and not text[p - 1].isspace()), None)
        if shared is not None:
            cuts.append(shared)
            own = shared  # the left chunk of the next seam starts at a proven boundary
        else:
            chunk *= 2  # and a run without one is not split again and again
        begin = nxt
    return cuts


def encode_text(text: str, enc, chunk: int = 8192, overlap: int = 256) -> list[int]:
    """Ids of a whole text of any length.

    A run of thousands of blanks is more than the encoder's pattern engine can step back through. Such a run is one
    pre-token but for its last blank, which goes with what follows; it starts at a boundary, so it's encoded by itself.
    """
    if len(text) <= 2 * chunk:
        return enc.encode_ordinary(text)
    ids: list[int] = []
    last = 0
    for run in splitter()[1].finditer(text):
        end = run.end() if run.end() == len(text) else run.end() - 1
        ids += _encode_chunks(text[last : run.start()], enc, chunk, overlap) + enc._encode_single_piece(text[run.start() : end])
        last = end
    return ids + _encode_chunks(text[last:], enc, chunk, overlap)


def _encode_chunks(text: str, enc, chunk: int, overlap: int) -> list[int]:
    ids: list[int] = []
    last = 0
    for p in [*cut_points(text, chunk, overlap), len(text)]:
        ids += enc.encode_ordinary(text[last:p])
        last = p
    return ids


DIGEST = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())])


def encode(docs: DataFrame, ranks_path: str | None = None) -> DataFrame:
    """(doc_id, ids array<int>): ids of every whole text; a null or empty text has none."""

    schema = pa.schema([("doc_id", pa.int64()), ("ids", pa.list_(pa.int32()))])

    def run(batches):
        enc = encoder(ranks_path)
        for ids, texts in slices(batches, 64):
            yield batch_of(schema, [ids, [encode_text(utf8(t), enc) for t in texts]])

    return doc_texts(docs).mapInArrow(run, "doc_id long, ids array<int>")


def decode(tokens: DataFrame, ranks_path: str | None = None) -> DataFrame:
    """(doc_id, data binary) from (doc_id, ids): the tokens' bytes joined; null ids give no bytes."""
    schema = pa.schema([("doc_id", pa.int64()), ("data", pa.binary())])

    def run(batches):
        enc = encoder(ranks_path)
        for ids, rows in slices(batches, 64):
            yield batch_of(schema, [ids, [enc.decode_bytes(r or []) for r in rows]])

    return tokens.select("doc_id", "ids").mapInArrow(run, "doc_id long, data binary")


def digests(docs: DataFrame, ranks_path: str | None = None) -> DataFrame:
    """Encodes and decodes every whole text in one pass and keeps digests only.

    Null and empty texts: no tokens, digests of the empty string. One narrow stage, nothing is shuffled; a lost
    executor costs its own partitions only.
    """

    def run(batches) -> Iterator[pa.RecordBatch]:
        enc = encoder(ranks_path)
        names = once("id names", lambda: [str(i) for i in range(enc.n_vocab + 1)])
        for ids, texts in slices(batches, 64):
            counts, coded, back = [], [], []
            for t in texts:
                toks = encode_text(utf8(t), enc)
                counts.append(len(toks))
                coded.append(hashlib.sha256(" ".join(map(names.__getitem__, toks)).encode()).hexdigest())
                back.append(hashlib.sha256(enc.decode_bytes(toks)).hexdigest())
            yield batch_of(DIGEST, [ids, counts, coded, back])

    return doc_texts(docs).mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
